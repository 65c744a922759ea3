"""Registered queries against brute force on small tables."""

import datetime
import hashlib
import random

import pytest

from eccspark import catalog
from eccspark.operators import exact, graph

DAYS = [datetime.datetime(1995, 2, 1), datetime.datetime(1995, 8, 1), datetime.datetime(2001, 10, 1)]


@pytest.fixture(scope="module")
def items(spark, tmp_path_factory):
    """lineitem of 90 parts, most of them first shipped late; the folder and its distinct (part, supplier) pairs."""
    rng = random.Random(5)
    rows = [(p, rng.randrange(12), DAYS[0 if p < 20 else rng.randrange(1, 3)]) for p in range(90) for _ in range(3)]
    folder = tmp_path_factory.mktemp("items")
    spark.createDataFrame(rows, "l_partkey long, l_suppkey long, l_shipdate timestamp").write.parquet(f"{folder}/lineitem.parquet")
    return str(folder), {(p, s) for p, s, _ in rows}


def plain_greedy(pairs):
    left, picks = {p for p, _ in pairs}, []
    while left:
        gain = {s: sum(p in left for p, t in pairs if t == s) for _, s in pairs}
        best = min(gain, key=lambda s: (-gain[s], s))
        picks.append((best, gain[best]))
        left -= {p for p, s in pairs if s == best}
    return picks


def first_by_md5(values, n):
    return sorted(values, key=lambda v: (hashlib.md5(f"7:{v}".encode()).hexdigest(), v))[:n]


def test_covers_hold_every_part(spark, items):
    d, pairs = items
    got = catalog.QUERIES["greedy_cover_generic_parts"](spark, d).collect()
    assert [(r["set_id"], r["gain"]) for r in got] == plain_greedy(pairs) and got[-1]["covered_total"] == 90
    taken = {r["set_id"] for r in catalog.QUERIES["parallel_cover_parts"](spark, d).collect()}
    assert {p for p, s in pairs if s in taken} == set(range(90))


def test_sampled_covers_draw_from_all_parts(spark, items):
    d, pairs = items
    some = set(first_by_md5({p for p, _ in pairs}, 40))
    want = plain_greedy({(p, s) for p, s in pairs if p in some})
    got = catalog.QUERIES["element_sampling_cover_all"](spark, d).collect()
    assert [(r["set_id"], r["gain"]) for r in got] == want
    drawn = first_by_md5({s for _, s in pairs}, 10)
    assert {r["set_id"] for r in catalog.QUERIES["set_sampling_cover_all"](spark, d).collect()} == set(drawn)
    assert {r["set_id"] for r in catalog.QUERIES["stream_cover_parts_all"](spark, d).collect()} == {*drawn, *(s for s, _ in want)}


def test_bounds_read_the_tables(spark):
    d = "/root/testdata/sf0.001"
    got = {r["id"]: r["e"] for r in catalog.QUERIES["exact_bounds_sp_q1"](spark, d).collect()}
    assert got == {r["id"]: r["e"] for r in catalog.QUERIES["exact_ecc_sp_q1"](spark, d).collect()} and len(got) == 129


def test_bounds_of_two_components(spark):
    g = graph.build(spark.createDataFrame([("a", "b"), ("b", "c"), ("c", "d"), ("x", "y")], "src_label string, dst_label string"))
    found, searches = exact.exact_bounds(g, batch=2)
    assert [r["e"] for r in found.orderBy("id").collect()] == [3, 2, 2, 3, 1, 1] and searches <= 6


def test_streams_equal_their_batch_form(spark):
    import duckdb

    d = "/root/testdata/sf0.001"
    con = duckdb.connect()
    for t in ("events", "customer"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{d}/{t}.parquet'")
    for name in ("stream_static_join", "stream_stream_join", "stream_dedup_edges"):
        got = catalog.QUERIES[name](spark, d)
        want = con.sql(catalog.ORACLE_SQL[name])
        assert sorted(got.columns) == sorted(want.columns)
        assert sorted(map(tuple, got.select(*want.columns).collect())) == sorted(want.fetchall()), name
