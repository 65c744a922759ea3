"""eccspark: node eccentricities of very large graphs as Spark plans."""

import sys

from pyspark import cloudpickle

# Python functions travel to executors by value, so workers need no copy of this package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
