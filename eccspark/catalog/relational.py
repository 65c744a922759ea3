"""Relational operators around the methods: joins, aggregates, windows, sets, strings, dates, arrays, JSON, UDFs."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..experiments import graph_of, truth_of
from ..functions import udx
from ..sources.views import table
from . import sql

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}


def register(name: str, run, oracle: str | None = None) -> None:
    QUERIES[name] = run
    if oracle is not None:
        ORACLE_SQL[name] = oracle


def N():
    """How many rows."""
    return F.count(F.lit(1))


_E = f"WITH RECURSIVE {sql.exact('sp_q1')}"

# Joins
register(
    "join_semi_anti",
    lambda spark, d: table(spark, d, "part").join(table(spark, d, "lineitem").where("l_quantity >= 49"), F.col("p_partkey") == F.col("l_partkey"), "left_semi").groupBy("p_brand").agg(N().alias("n")),
    "SELECT p_brand, count(*) AS n FROM part WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity >= 49) GROUP BY p_brand",
)
register(
    "join_full_outer",
    lambda spark, d: table(spark, d, "labels").select(F.col("doc_id").alias("a"), "quality").join(table(spark, d, "documents").where("lang = 'fr'").select(F.col("doc_id").alias("b"), "lang"), F.col("a") == F.col("b"), "full").groupBy("quality", "lang").agg(N().alias("n")),
    "SELECT quality, lang, count(*) AS n FROM labels FULL JOIN (SELECT doc_id AS b, lang FROM documents WHERE lang = 'fr') ON doc_id = b GROUP BY ALL",
)


def _interval_users(spark, d):
    e = table(spark, d, "events").where("event_type = 'purchase'").select("user_id", "ts", F.date_trunc("hour", "ts").alias("h"))
    a = e.select(F.col("user_id").alias("a"), F.col("ts").alias("ta"), F.col("h").alias("ha"))
    # Within 30 minutes means the same hour or the next: an equi-join on hours, then the exact test.
    b = e.select(F.col("user_id").alias("b"), F.col("ts").alias("tb"), F.explode(F.array("h", F.col("h") - F.expr("interval 1 hour"))).alias("hb"))
    near = (F.col("tb") > F.col("ta")) & (F.col("tb") <= F.col("ta") + F.expr("interval 30 minutes")) & (F.col("a") != F.col("b"))
    return a.join(b, (F.col("ha") == F.col("hb")) & near).select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).distinct()


register("join_interval_users", _interval_users, "SELECT DISTINCT least(a.user_id, b.user_id) AS src, greatest(a.user_id, b.user_id) AS dst FROM events a JOIN events b ON b.ts > a.ts AND b.ts <= a.ts + INTERVAL 30 MINUTE AND a.user_id <> b.user_id WHERE a.event_type = 'purchase' AND b.event_type = 'purchase'")


def _asof(spark, d):
    e = table(spark, d, "events")
    rows = e.select("user_id", "ts", F.when(F.col("event_type") == "purchase", F.col("event_id")).alias("buy"), "event_id", "event_type")
    last = F.last("buy", ignorenulls=True).over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1))
    return rows.withColumn("last_buy", last).where("event_type = 'error'").select("event_id", "last_buy")


register("join_asof", _asof, "SELECT event_id, last_buy FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_buy FROM events) WHERE event_type = 'error'")
register(
    "join_range_balls",
    lambda spark, d: truth_of(spark, d, "sp_q1").join(F.broadcast(spark.createDataFrame([(0, 5, "low"), (6, 7, "mid"), (8, 99, "high")], "lo int, hi int, band string")), F.col("e").between(F.col("lo"), F.col("hi"))).groupBy("band").agg(N().alias("n")),
    f"{_E} SELECT band, count(*) AS n FROM ecc JOIN (VALUES (0, 5, 'low'), (6, 7, 'mid'), (8, 99, 'high')) b(lo, hi, band) ON e BETWEEN lo AND hi GROUP BY band",
)
# Aggregates
register(
    "agg_rollup_nations",
    lambda spark, d: table(spark, d, "customer").join(F.broadcast(table(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).rollup("n_regionkey", "n_nationkey").agg(N().alias("n"), F.round(F.sum("c_acctbal"), 2).alias("bal")),
    "SELECT n_regionkey, n_nationkey, count(*) AS n, round(sum(c_acctbal), 2) AS bal FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY ROLLUP (n_regionkey, n_nationkey)",
)
register("agg_cube_segments", lambda spark, d: table(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(N().alias("n")), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
register(
    "agg_pivot_events",
    lambda spark, d: table(spark, d, "events").groupBy(F.date_trunc("day", "ts").alias("day")).pivot("event_type", ["click", "error", "purchase"]).agg(N()).na.fill(0),
    "SELECT date_trunc('day', ts)::TIMESTAMP AS day, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'error') AS error, count(*) FILTER (event_type = 'purchase') AS purchase FROM events GROUP BY 1",
)
register(
    "agg_distinct_having",
    lambda spark, d: table(spark, d, "lineitem").groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("parts"), F.max_by("l_partkey", F.struct("l_quantity", "l_partkey")).alias("top_part")).where("parts > 5"),
    "SELECT l_suppkey, count(DISTINCT l_partkey) AS parts, arg_max(l_partkey, (l_quantity, l_partkey)) AS top_part FROM lineitem GROUP BY l_suppkey HAVING count(DISTINCT l_partkey) > 5",
)
register(
    "agg_bits",
    lambda spark, d: table(spark, d, "lineitem").groupBy("l_suppkey").agg(F.bit_or(F.expr("shiftleft(1L, cast(l_partkey % 60 as int))")).alias("m")).select("l_suppkey", F.bit_count("m").alias("n")),
    "SELECT l_suppkey, bit_count(bit_or(1::BIGINT << (l_partkey % 60)::INT))::INT AS n FROM lineitem GROUP BY l_suppkey",
)
# Windows
def _rank_degrees(spark, d):
    nodes = graph_of(spark, d, "sp_q1").nodes
    # Ranks are found among the distinct degrees, of which m edges allow no more than the root of 2m, and joined back.
    order = Window.orderBy(F.desc("deg"))
    above = F.coalesce(F.sum("n").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    ranks = nodes.groupBy("deg").agg(N().alias("n")).select(F.col("deg").alias("_deg"), (above + 1).cast("int").alias("rk"), F.row_number().over(order).alias("dr"))
    return nodes.join(ranks, F.col("deg") == F.col("_deg")).select("id", "rk", "dr")


_deg = "SELECT s AS id, count(*) AS deg FROM arcs GROUP BY s"
register(
    "win_rank_degrees",
    _rank_degrees,
    f"WITH {sql.graph('sp_q1')}, dg AS ({_deg}) SELECT id, rank() OVER (ORDER BY deg DESC)::INT AS rk, dense_rank() OVER (ORDER BY deg DESC)::INT AS dr FROM dg",
)
register(
    "win_lag_event_gaps",
    lambda spark, d: table(spark, d, "events").select("event_id", (F.unix_micros(F.col("ts").cast("timestamp")) - F.unix_micros(F.lag(F.col("ts").cast("timestamp")).over(Window.partitionBy("user_id").orderBy("ts", "event_id")))).alias("gap")),
    "SELECT event_id, epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) AS gap FROM events",
)
register(
    "win_top_per_segment",
    lambda spark, d: table(spark, d, "customer").withColumn("rn", F.row_number().over(Window.partitionBy("c_mktsegment").orderBy(F.desc("c_acctbal"), "c_custkey"))).where("rn <= 3").select("c_mktsegment", "c_custkey", "rn"),
    "SELECT c_mktsegment, c_custkey, rn::INT AS rn FROM (SELECT *, row_number() OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal DESC, c_custkey) AS rn FROM customer) WHERE rn <= 3",
)
register(
    "win_moving_hours",
    lambda spark, d: table(spark, d, "events").groupBy(F.date_trunc("hour", "ts").alias("h")).agg(N().alias("n")).select("h", F.sum("n").over(Window.orderBy(F.unix_seconds("h")).rangeBetween(-7200, 0)).alias("n3")),
    "SELECT h, sum(n) OVER (ORDER BY h RANGE BETWEEN INTERVAL 2 HOUR PRECEDING AND CURRENT ROW)::BIGINT AS n3 FROM (SELECT date_trunc('hour', ts)::TIMESTAMP AS h, count(*) AS n FROM events GROUP BY 1)",
)
register(
    "win_ntile_balances",
    lambda spark, d: table(spark, d, "supplier").select("s_suppkey", F.ntile(4).over(Window.partitionBy("s_nationkey").orderBy("s_acctbal", "s_suppkey")).alias("q")),
    "SELECT s_suppkey, ntile(4) OVER (PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey)::INT AS q FROM supplier",
)
# Sets, sorting
_p = lambda spark, d, f: table(spark, d, "lineitem").where(f).select("l_partkey")
register("set_union_distinct", lambda spark, d: _p(spark, d, "l_tax = 0").union(_p(spark, d, "l_discount = 0")).distinct(), "SELECT l_partkey FROM lineitem WHERE l_tax = 0 UNION SELECT l_partkey FROM lineitem WHERE l_discount = 0")
register("set_intersect", lambda spark, d: _p(spark, d, "l_tax = 0").intersect(_p(spark, d, "l_discount = 0")), "SELECT l_partkey FROM lineitem WHERE l_tax = 0 INTERSECT SELECT l_partkey FROM lineitem WHERE l_discount = 0")
register("set_except_all", lambda spark, d: _p(spark, d, "l_tax = 0").exceptAll(_p(spark, d, "l_discount = 0")), "SELECT l_partkey FROM lineitem WHERE l_tax = 0 EXCEPT ALL SELECT l_partkey FROM lineitem WHERE l_discount = 0")
register("topk_periphery", lambda spark, d: truth_of(spark, d, "sp_q1").orderBy(F.desc("e"), "id").limit(20), f"{_E} SELECT id, e FROM ecc ORDER BY e DESC, id LIMIT 20")
# Strings, dates, numbers
register(
    "str_links",
    lambda spark, d: table(spark, d, "pages").select("page_id", F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"), F.size(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), F.lit(1))).alias("links"), F.md5("url").alias("digest")),
    """SELECT page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title, len(regexp_extract_all(html, 'href="([^"]+)"', 1))::INT AS links, md5(url) AS digest FROM pages""",
)
register("str_names", lambda spark, d: table(spark, d, "nation").select("n_nationkey", F.lower(F.substring("n_name", 1, 3)).alias("short"), F.levenshtein("n_name", F.lit("INDIA")).alias("lev")), "SELECT n_nationkey, lower(substr(n_name, 1, 3)) AS short, levenshtein(n_name, 'INDIA')::INT AS lev FROM nation")
register("date_parts", lambda spark, d: table(spark, d, "orders").groupBy(F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q")).agg(N().alias("n"), F.max(F.datediff("o_orderdate", F.lit("1995-01-01").cast("date"))).alias("days")), "SELECT year(o_orderdate)::INT AS y, quarter(o_orderdate)::INT AS q, count(*) AS n, max(date_diff('day', DATE '1995-01-01', o_orderdate::DATE))::INT AS days FROM orders GROUP BY 1, 2")
register("math_buckets", lambda spark, d: table(spark, d, "orders").where("o_totalprice > 0").groupBy(F.floor(F.log(2.0, F.col("o_totalprice"))).cast("long").alias("b")).agg(N().alias("n")), "SELECT floor(ln(o_totalprice) / ln(2))::BIGINT AS b, count(*) AS n FROM orders WHERE o_totalprice > 0 GROUP BY 1")
# Arrays, maps, JSON
register(
    "array_ops",
    lambda spark, d: table(spark, d, "lineitem").groupBy("l_orderkey").agg(F.array_sort(F.collect_set("l_partkey")).alias("p")).select("l_orderkey", F.size("p").alias("n"), F.array_join(F.slice("p", 1, 3), ",").alias("head"), F.aggregate("p", F.lit(0).cast("long"), lambda a, x: a + x).alias("total")),
    "SELECT l_orderkey, len(p)::INT AS n, array_to_string(p[1:3], ',') AS head, list_sum(p)::BIGINT AS total FROM (SELECT l_orderkey, list_sort(list(DISTINCT l_partkey)) AS p FROM lineitem GROUP BY 1)",
)
register("json_props", lambda spark, d: table(spark, d, "events").groupBy(F.get_json_object("props", "$.k").cast("int").alias("k")).agg(N().alias("n")), "SELECT json_extract_string(props, '$.k')::INT AS k, count(*) AS n FROM events GROUP BY 1")
# UDFs and UDTFs
register("udf_bit_or_words", lambda spark, d: table(spark, d, "lineitem").select("l_suppkey", (F.col("l_partkey") % 8).alias("w")).groupBy("l_suppkey").agg(udx.bit_or_words(F.col("w")).alias("m")), "SELECT l_suppkey, bit_or(l_partkey % 8) AS m FROM lineitem GROUP BY 1")
register("udtf_unpack_mask", lambda spark, d: udx.unpack_masks(spark, "SELECT id, CAST(id * 37 AS BIGINT) AS mask FROM range(50)"), "SELECT r.id, b::INT AS bit FROM range(50) r(id), range(62) s(b) WHERE ((r.id * 37) >> b::INT) & 1 = 1")
register("udtf_component_ecc", lambda spark, d: udx.component_eccentricities(graph_of(spark, d, "conv")), f"WITH RECURSIVE {sql.exact('conv')} SELECT id, e FROM ecc")
register("sql_recursive_bfs", lambda spark, d: udx.recursive_bfs(graph_of(spark, d, "geo"), 0, 6), f"WITH RECURSIVE {sql.graph('geo')}, one AS (SELECT 0::BIGINT AS src), {sql.dist('d1', 'one')} SELECT id, d FROM d1")
