"""Methods by name for SQL users: results become temp views."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import estimators, exact
from ..operators.graph import build

CALL = re.compile(r"^\s*(\w+)\s*\(\s*([\w.]+)\s*((?:,\s*\w+\s*=>\s*[\w.']+\s*)*)\)\s*$")
METHODS = {
    "ecc_sampled": lambda g, **a: estimators.sampled_ecc(g, **a).est,
    "ecc_two_phase": lambda g, **a: estimators.two_phase_ecc(g, **a).est,
    "ecc_cover": lambda g, **a: estimators.cover_ecc(g, **a).est,
    "ecc_truncated": lambda g, **a: estimators.truncated_ecc(g, **a).est,
    "ecc_exact": lambda g: exact.exact_all_bfs(g).select("id", F.col("e").alias("est")),
}


def _value(text: str) -> int | float | str:
    text = text.strip().strip("'")
    for kind in (int, float):
        try:
            return kind(text)
        except ValueError:
            pass
    return text


def run(spark: SparkSession, call: str, view: str | None = None) -> DataFrame:
    """label, est of a call such as ``ecc_cover(my_edges, k => 16)`` on a table with src_label and dst_label.

    Iteration needs jobs, which no table function can start, so the call is made here; ``view`` names the result.
    """
    m = CALL.match(call)
    if not m or m[1] not in METHODS:
        raise ValueError(f"not a call of {', '.join(METHODS)}: {call!r}")
    args = {k.strip(): _value(v) for k, v in (x.split("=>") for x in m[3].split(",") if x.strip())}
    g = build(spark.table(m[2]))
    out = METHODS[m[1]](g, **args).join(g.nodes.select("id", "label"), "id").select("label", "est")
    if view:
        out.createOrReplaceTempView(view)
    return out
