"""Connected components of a link table, without bringing links to the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written


def connected_components(links: DataFrame) -> DataFrame:
    """node, component (its smallest node) for every node in the links (a, b).

    Each round every node takes the smallest label among its neighbours and then the label of that label, so paths
    shrink by half.  Every round is a table in the shared folder; only a count comes to the driver.
    """
    both = written(links.select("a", "b").union(links.select(F.col("b"), F.col("a"))), "links")
    labels = both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("m")).select("node", F.least("node", "m").alias("component"))
    labels = written(labels, "labels")
    if labels.isEmpty():
        return labels
    while True:
        near = both.join(labels, both["b"] == labels["node"]).groupBy(F.col("a").alias("n")).agg(F.min("component").alias("near"))
        step = labels.join(near, labels["node"] == near["n"]).select("node", "component", F.least("component", "near").alias("to"))
        up = labels.select(F.col("node").alias("top"), F.col("component").alias("above"))
        step = step.join(up, step["to"] == up["top"]).select("node", F.col("component").alias("old"), F.least("to", "above").alias("component"))
        step = written(step, "labels")
        changed = step.where("old <> component").count()
        labels = step.select("node", "component")
        if not changed:
            return labels
