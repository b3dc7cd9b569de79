"""The operators around the methods: one query each, beside the SQL that it is held against.

Sums of money are rounded and all results are bounded reports or row-wise transforms of whole tables.
"""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ontorank.session import cut
from ontorank.sources.tables import round_trip, table

OPS: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def op(sql: str | None = None):
    def add(f: Callable[..., DataFrame]) -> Callable[..., DataFrame]:
        name = f"op_{f.__name__}"
        OPS[name] = lambda spark, sf_dir: f(lambda t: table(spark, sf_dir, t))
        if sql:
            SQL[name] = sql
        return f

    return add


def day(c: str) -> Column:
    return F.date_format(c, "yyyy-MM-dd")


# sources and sinks


@op("SELECT l_orderkey, l_linenumber, l_partkey, l_quantity FROM lineitem")
def scan_parquet(t):
    return t("lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_quantity")


@op("SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY l_partkey")
def scan_pruned(t):
    return t("lineitem").select("l_partkey").groupBy("l_partkey").agg(F.count(F.lit(1)).alias("n"))


@op("SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_partkey <= 20 AND l_returnflag = 'R'")
def scan_pushdown(t):
    return t("lineitem").where((F.col("l_partkey") <= 20) & (F.col("l_returnflag") == "R")).select("l_orderkey", "l_linenumber")


PART_SQL = "SELECT p_partkey, p_name, p_brand, p_size FROM part"


@op(PART_SQL)
def csv_roundtrip(t):
    return round_trip(t("part").select("p_partkey", "p_name", "p_brand", "p_size"), "csv", header="true")


@op(PART_SQL)
def json_roundtrip(t):
    return round_trip(t("part").select("p_partkey", "p_name", "p_brand", "p_size"), "json")


@op(PART_SQL)
def orc_roundtrip(t):
    return round_trip(t("part").select("p_partkey", "p_name", "p_brand", "p_size"), "orc")


@op("SELECT p_name AS value FROM part")
def text_scan(t):
    return round_trip(t("part").select(F.col("p_name").alias("value")), "text")


@op("SELECT l_returnflag, count(*) AS n FROM lineitem WHERE l_returnflag = 'R' GROUP BY l_returnflag")
def partitioned_write(t):
    import uuid

    from ontorank.session import shared_dir

    df = t("lineitem").select("l_orderkey", "l_partkey", "l_returnflag")
    path = f"{shared_dir(df.sparkSession)}/by-flag-{uuid.uuid4().hex}"
    df.write.partitionBy("l_returnflag").parquet(path)
    return df.sparkSession.read.parquet(path).where("l_returnflag = 'R'").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"))


@op("SELECT l_partkey, count(DISTINCT l_orderkey) AS n FROM lineitem GROUP BY l_partkey")
def bucketed_table(t):
    import uuid

    df = t("lineitem").select("l_partkey", "l_orderkey")
    name = f"inverted_{uuid.uuid4().hex[:12]}"
    df.write.bucketBy(8, "l_partkey").sortBy("l_partkey").saveAsTable(name)
    # grouping by the bucket column needs no shuffle of the table
    return df.sparkSession.table(name).groupBy("l_partkey").agg(F.countDistinct("l_orderkey").alias("n"))


# projection and filters


@op("SELECT l_orderkey, l_linenumber, l_quantity * 2 + l_linenumber AS net FROM lineitem")
def project_expr(t):
    return t("lineitem").select("l_orderkey", "l_linenumber", (F.col("l_quantity") * 2 + F.col("l_linenumber")).alias("net"))


@op("SELECT p_partkey FROM part WHERE (p_size > 40 AND p_brand <> 'Brand#11') OR p_type LIKE 'ECONOMY%'")
def filter_compound(t):
    return t("part").where(((F.col("p_size") > 40) & (F.col("p_brand") != "Brand#11")) | F.col("p_type").startswith("ECONOMY")).select("p_partkey")


@op("SELECT c_custkey FROM customer WHERE c_mktsegment IN ('BUILDING', 'MACHINERY')")
def filter_in(t):
    return t("customer").where(F.col("c_mktsegment").isin("BUILDING", "MACHINERY")).select("c_custkey")


@op("SELECT p_partkey FROM part WHERE p_size BETWEEN 10 AND 20")
def filter_between(t):
    return t("part").where(F.col("p_size").between(10, 20)).select("p_partkey")


@op("SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%a%e%'")
def filter_like(t):
    return t("part").where(F.col("p_name").like("%a%e%")).select("p_partkey", "p_name")


@op("SELECT p_partkey, p_type FROM part WHERE regexp_matches(p_type, '(STEEL|BRASS)$')")
def filter_rlike(t):
    return t("part").where(F.col("p_type").rlike("(STEEL|BRASS)$")).select("p_partkey", "p_type")


@op("SELECT doc_id FROM documents WHERE lang IS NOT DISTINCT FROM 'de'")
def filter_null_safe(t):
    return t("documents").where(F.col("lang").eqNullSafe("de")).select("doc_id")


@op("SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'medium' ELSE 'large' END AS band FROM part")
def case_when(t):
    return t("part").select("p_partkey", F.when(F.col("p_size") < 10, "small").when(F.col("p_size") < 30, "medium").otherwise("large").alias("band"))


# joins


@op("SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
def join_broadcast(t):
    return t("customer").join(F.broadcast(t("nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))


@op("SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority")
def join_sortmerge(t):
    return t("lineitem").hint("merge").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@op("SELECT o_orderstatus, sum(l_linenumber)::BIGINT AS s FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderstatus")
def join_shuffle_hash(t):
    return t("lineitem").join(t("orders").hint("shuffle_hash"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderstatus").agg(F.sum("l_linenumber").alias("s"))


@op("SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
def join_left_outer(t):
    return t("customer").join(t("orders"), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@op("SELECT o_orderkey, c_custkey FROM customer RIGHT JOIN orders ON c_custkey = o_custkey AND c_acctbal > 0")
def join_right_outer(t):
    return t("customer").join(t("orders"), (F.col("c_custkey") == F.col("o_custkey")) & (F.col("c_acctbal") > 0), "right").select("o_orderkey", "c_custkey")


@op("SELECT c_custkey, s_suppkey FROM customer FULL JOIN supplier ON c_custkey = s_suppkey")
def join_full_outer(t):
    return t("customer").join(t("supplier"), F.col("c_custkey") == F.col("s_suppkey"), "full").select("c_custkey", "s_suppkey")


@op("SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)")
def join_semi(t):
    return t("documents").join(t("labels").where("quality = 1"), "doc_id", "left_semi").select("doc_id")


@op("SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def join_anti(t):
    return t("orders").join(t("lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey")


@op("SELECT a.r_name AS a, b.r_name AS b FROM region a CROSS JOIN region b")
def join_cross(t):
    return t("region").select(F.col("r_name").alias("a")).crossJoin(t("region").select(F.col("r_name").alias("b")))  # five rows each


@op("SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey = b.n_regionkey")
def join_theta(t):
    a, b = t("nation").alias("a"), t("nation").alias("b")
    return a.join(b, F.expr("a.n_nationkey < b.n_nationkey AND a.n_regionkey = b.n_regionkey")).selectExpr("a.n_name AS a", "b.n_name AS b")


@op("SELECT p_partkey, b.brand AS prefix FROM part JOIN (SELECT DISTINCT left(p_brand, 7) AS brand FROM part) b ON starts_with(p_brand, b.brand)")
def join_prefix(t):
    p = t("part")
    b = p.select(F.left("p_brand", F.lit(7)).alias("prefix")).distinct()
    return p.join(b, F.left("p_brand", F.lit(7)) == F.col("prefix")).select("p_partkey", "prefix")


BANDS = [(0, 1, 10), (1, 11, 25), (2, 26, 50)]


@op("SELECT p_partkey, band FROM part JOIN (VALUES (0, 1, 10), (1, 11, 25), (2, 26, 50)) v(band, lo, hi) ON p_size BETWEEN lo AND hi")
def join_range(t):
    p = t("part")
    bands = p.sparkSession.createDataFrame(BANDS, "band int, lo int, hi int")
    return p.join(F.broadcast(bands), F.col("p_size").between(F.col("lo"), F.col("hi"))).select("p_partkey", "band")


@op("""
SELECT e.event_id, (SELECT max(p.event_id) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND p.ts = x.ts) AS last_purchase
FROM events e LEFT JOIN LATERAL (SELECT max(ts) AS ts FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND p.ts < e.ts) x ON true
""")
def join_asof(t):
    """Each event's latest earlier purchase of the same user: one window over the user's events, no pairs."""
    e = t("events")
    before = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(Window.unboundedPreceding, -1)
    bought = F.when(F.col("event_type") == "purchase", F.struct("ts", "event_id"))
    return e.select("event_id", F.max(bought).over(before).getField("event_id").alias("last_purchase"))


@op("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.ts < b.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def join_interval(t):
    """Within an hour: buckets of an hour make it an equi-join on (user, bucket)."""
    e = t("events").select("event_id", "user_id", "ts", F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / 3600).alias("hour"))
    a = e.select(F.col("event_id").alias("a"), "user_id", F.col("ts").alias("at"), F.explode(F.array(F.col("hour"), F.col("hour") + 1)).alias("hour"))
    b = e.select(F.col("event_id").alias("b"), "user_id", F.col("ts").alias("bt"), "hour")
    return a.join(b, ["user_id", "hour"]).where(F.expr("at < bt AND bt <= at + INTERVAL 1 HOUR")).select("a", "b")


@op("SELECT a.p_partkey AS a, b.p_partkey AS b FROM part a JOIN part b ON a.p_name = b.p_name AND a.p_size = b.p_size AND a.p_partkey < b.p_partkey")
def join_self(t):
    p = t("part")
    a, b = p.select(F.col("p_partkey").alias("a"), "p_name", "p_size"), p.select(F.col("p_partkey").alias("b"), "p_name", "p_size")
    return a.join(b, ["p_name", "p_size"]).where("a < b").select("a", "b")


# aggregates


@op("SELECT l_returnflag, l_linestatus, count(*) AS n, min(l_quantity) AS lo, max(l_quantity) AS hi FROM lineitem GROUP BY ALL")
def agg_hash(t):
    return t("lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"))


@op("SELECT l_suppkey, round(sum(l_extendedprice), 2) AS total, round(avg(l_quantity), 6) AS mean, count(*) AS n FROM lineitem GROUP BY l_suppkey")
def agg_multi(t):
    return t("lineitem").groupBy("l_suppkey").agg(F.round(F.sum("l_extendedprice"), 2).alias("total"), F.round(F.avg("l_quantity"), 6).alias("mean"), F.count(F.lit(1)).alias("n"))


@op("SELECT l_partkey, count(*) FILTER (l_returnflag = 'R') AS negated, count(*) FILTER (l_returnflag <> 'R') AS positive FROM lineitem GROUP BY l_partkey")
def agg_filtered(t):
    return t("lineitem").groupBy("l_partkey").agg(F.count_if(F.col("l_returnflag") == "R").alias("negated"), F.count_if(F.col("l_returnflag") != "R").alias("positive"))


@op("SELECT l_suppkey, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY l_suppkey")
def agg_distinct(t):
    return t("lineitem").groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("parts"))


@op("SELECT p_brand, min(p_name) AS first_name, max(p_type) AS last_type FROM part GROUP BY p_brand")
def agg_sort(t):
    return t("part").groupBy("p_brand").agg(F.min("p_name").alias("first_name"), F.max("p_type").alias("last_type"))


@op("SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, true AS near FROM lineitem GROUP BY l_returnflag")
def agg_approx_distinct(t):
    """The estimate beside the exact number: within five times its standard error."""
    out = t("lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("estimate"), F.countDistinct("l_partkey").alias("parts"))
    return out.select("l_returnflag", "parts", (F.abs(F.col("estimate") - F.col("parts")) <= 0.1 * F.col("parts")).alias("near"))


@op("SELECT count(DISTINCT l_partkey) AS parts, true AS near FROM lineitem")
def agg_sketch(t):
    """Sketches by flag, united (what a rollup keeps instead of the keys), beside the exact number."""
    each = t("lineitem").groupBy("l_returnflag").agg(F.hll_sketch_agg("l_partkey").alias("s"))
    estimate = each.agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("estimate"))
    out = t("lineitem").agg(F.countDistinct("l_partkey").alias("parts")).join(estimate)  # one row each
    return out.select("parts", (F.abs(F.col("estimate") - F.col("parts")) <= 0.1 * F.col("parts")).alias("near"))


@op("SELECT l_returnflag, p, true AS near FROM (SELECT DISTINCT l_returnflag FROM lineitem), (SELECT unnest([0.25::DOUBLE, 0.5::DOUBLE, 0.75::DOUBLE]) AS p)")
def agg_percentile(t):
    """Approximate quartiles: each one's place among the values is off by a thousandth at most."""
    rows = t("lineitem").select("l_returnflag", "l_quantity")
    p = [0.25, 0.5, 0.75]
    found = rows.groupBy("l_returnflag").agg(F.percentile_approx("l_quantity", p, 1000).alias("q"))
    met = rows.join(F.broadcast(found), "l_returnflag").groupBy("l_returnflag").agg(*(F.array(F.avg((F.col("l_quantity") < F.col("q")[i]).cast("double")), F.avg((F.col("l_quantity") <= F.col("q")[i]).cast("double"))).alias(f"s{i}") for i in range(3)))
    each = F.explode(F.array(*(F.struct(F.lit(x).alias("p"), ((F.col(f"s{i}")[0] <= x + 0.001) & (F.col(f"s{i}")[1] >= x - 0.001)).alias("near")) for i, x in enumerate(p))))
    return met.select("l_returnflag", each.alias("e")).select("l_returnflag", "e.p", "e.near")


@op("SELECT l_orderkey, array_to_string(list_sort(list(DISTINCT l_partkey)), ',') AS parts FROM lineitem GROUP BY l_orderkey")
def agg_collect_set(t):
    return t("lineitem").groupBy("l_orderkey").agg(F.array_join(F.array_sort(F.collect_set("l_partkey")), ",").alias("parts"))


@op("SELECT o_custkey, min(o_orderkey) FILTER (o_totalprice = lo) AS cheapest FROM (SELECT *, min(o_totalprice) OVER (PARTITION BY o_custkey) AS lo FROM orders) GROUP BY o_custkey")
def agg_min_by(t):
    return t("orders").groupBy("o_custkey").agg(F.min_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("cheapest"))


@op("SELECT o_custkey, max(o_orderkey) FILTER (o_totalprice = hi) AS dearest FROM (SELECT *, max(o_totalprice) OVER (PARTITION BY o_custkey) AS hi FROM orders) GROUP BY o_custkey")
def agg_max_by(t):
    return t("orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("dearest"))


@op("SELECT l_returnflag, round(stddev_pop(l_quantity), 6) AS sd, round(var_samp(l_quantity), 6) AS var FROM lineitem GROUP BY l_returnflag")
def agg_stddev(t):
    return t("lineitem").groupBy("l_returnflag").agg(F.round(F.stddev_pop("l_quantity"), 6).alias("sd"), F.round(F.var_samp("l_quantity"), 6).alias("var"))


@op("SELECT l_returnflag, round(regr_slope(l_extendedprice, l_quantity), 4) AS slope FROM lineitem GROUP BY l_returnflag")
def agg_regr(t):
    return t("lineitem").groupBy("l_returnflag").agg(F.round(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"))


PLACED = "customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def placed(t) -> DataFrame:
    return t("customer").join(F.broadcast(t("nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey"))


@op(f"SELECT r_name, n_name, c_mktsegment, count(*) AS n FROM {PLACED} GROUP BY GROUPING SETS ((r_name, n_name), (c_mktsegment), ())")
def grouping_sets(t):
    df = placed(t)
    return df.groupingSets([[df["r_name"], df["n_name"]], [df["c_mktsegment"]], []], "r_name", "n_name", "c_mktsegment").agg(F.count(F.lit(1)).alias("n")).select("r_name", "n_name", "c_mktsegment", "n")


@op(f"SELECT r_name, n_name, count(*) AS n FROM {PLACED} GROUP BY ROLLUP (r_name, n_name)")
def rollup(t):
    return placed(t).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"))


@op(f"SELECT r_name, c_mktsegment, count(*) AS n FROM {PLACED} GROUP BY CUBE (r_name, c_mktsegment)")
def cube(t):
    return placed(t).cube("r_name", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@op("SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS f, count(*) FILTER (o_orderstatus = 'O') AS o, count(*) FILTER (o_orderstatus = 'P') AS p FROM orders GROUP BY o_orderpriority")
def pivot(t):
    return t("orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).select("o_orderpriority", *(F.coalesce(x, F.lit(0).cast("long")).alias(x.lower()) for x in "FOP"))


@op("SELECT p_partkey, 'size' AS what, p_size::DOUBLE AS v FROM part UNION ALL SELECT p_partkey, 'price', p_retailprice FROM part")
def unpivot(t):
    return t("part").select("p_partkey", F.col("p_size").cast("double").alias("size"), F.col("p_retailprice").alias("price")).unpivot("p_partkey", ["size", "price"], "what", "v")


# windows


def _ranks(name: str, f: Callable[[], Column], sql: str) -> None:
    def run(t):
        w = Window.partitionBy("o_custkey").orderBy("o_orderpriority") if name in ("rank", "dense_rank", "percent_rank", "cume_dist") else Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey")
        return t("orders").select("o_orderkey", F.round(f().over(w), 9).alias("v") if name in ("percent_rank", "cume_dist") else f().over(w).alias("v"))

    run.__name__ = f"win_{name}"
    op(sql)(run)


_ranks("row_number", F.row_number, "SELECT o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey) AS v FROM orders")
_ranks("rank", F.rank, "SELECT o_orderkey, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS v FROM orders")
_ranks("dense_rank", F.dense_rank, "SELECT o_orderkey, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS v FROM orders")
_ranks("ntile", lambda: F.ntile(4), "SELECT o_orderkey, ntile(4) OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey) AS v FROM orders")
_ranks("percent_rank", F.percent_rank, "SELECT o_orderkey, round(percent_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority), 9) AS v FROM orders")
_ranks("cume_dist", F.cume_dist, "SELECT o_orderkey, round(cume_dist() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority), 9) AS v FROM orders")
_ranks("lag", lambda: F.lag("o_orderkey"), "SELECT o_orderkey, lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey) AS v FROM orders")
_ranks("lead", lambda: F.lead("o_orderkey"), "SELECT o_orderkey, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey) AS v FROM orders")
_ranks("first", lambda: F.first("o_orderkey"), "SELECT o_orderkey, first_value(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey) AS v FROM orders")
_ranks("last", lambda: F.last("o_orderkey"), "SELECT o_orderkey, last_value(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey) AS v FROM orders")
_ranks("nth", lambda: F.nth_value("o_orderkey", 2), "SELECT o_orderkey, nth_value(o_orderkey, 2) OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey) AS v FROM orders")


@op("SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS n FROM orders")
def win_running(t):
    return t("orders").select("o_orderkey", F.count(F.lit(1)).over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)).alias("n"))


@op("SELECT o_orderkey, min(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND 1 FOLLOWING) AS lo FROM orders")
def win_rows_frame(t):
    return t("orders").select("o_orderkey", F.min("o_totalprice").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(-2, 1)).alias("lo"))


@op("SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 3 PRECEDING AND 3 FOLLOWING) AS n FROM part")
def win_range_frame(t):
    return t("part").select("p_partkey", F.count(F.lit(1)).over(Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-3, 3)).alias("n"))


# sorting and top-k


@op("SELECT o_orderkey, o_custkey, o_totalprice FROM orders ORDER BY o_custkey, o_totalprice DESC, o_orderkey")
def sort_multi(t):
    return t("orders").select("o_orderkey", "o_custkey", "o_totalprice").orderBy("o_custkey", F.desc("o_totalprice"), "o_orderkey")


@op("SELECT doc_id, lang FROM documents ORDER BY lang NULLS LAST, doc_id")
def sort_nulls(t):
    return t("documents").select("doc_id", "lang").orderBy(F.asc_nulls_last("lang"), "doc_id")


@op("SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 20 OFFSET 10")
def limit_offset(t):
    return t("orders").select("o_orderkey").orderBy("o_orderkey").offset(10).limit(20)


@op("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def topk_global(t):
    return t("orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10)


@op("SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 3")
def topk_group(t):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return t("orders").withColumn("r", F.row_number().over(w)).where("r <= 3").select("o_custkey", "o_orderkey")


@op("SELECT l_orderkey, l_partkey FROM lineitem")
def sort_within(t):
    return t("lineitem").select("l_orderkey", "l_partkey").repartition("l_orderkey").sortWithinPartitions("l_orderkey", "l_partkey")


# set operations

KEYS = {"a": "SELECT c_nationkey AS k FROM customer", "b": "SELECT s_nationkey AS k FROM supplier"}


def _sets(name: str, f: Callable[[DataFrame, DataFrame], DataFrame], word: str) -> None:
    def run(t):
        return f(t("customer").select(F.col("c_nationkey").alias("k")), t("supplier").select(F.col("s_nationkey").alias("k")))

    run.__name__ = f"set_{name}"
    op(f"{KEYS['a']} {word} {KEYS['b']}")(run)


_sets("union_all", DataFrame.unionAll, "UNION ALL")
_sets("union", lambda a, b: a.union(b).distinct(), "UNION")
_sets("intersect", DataFrame.intersect, "INTERSECT")
_sets("intersect_all", DataFrame.intersectAll, "INTERSECT ALL")
_sets("except", DataFrame.subtract, "EXCEPT")
_sets("except_all", DataFrame.exceptAll, "EXCEPT ALL")


@op("SELECT c_name AS name, c_custkey AS k FROM customer UNION ALL BY NAME SELECT s_suppkey AS k, s_name AS name FROM supplier")
def union_by_name(t):
    return t("customer").select(F.col("c_name").alias("name"), F.col("c_custkey").alias("k")).unionByName(t("supplier").select(F.col("s_suppkey").alias("k"), F.col("s_name").alias("name")))


# strings


def _text(name: str, c: Callable[[], Column], sql: str) -> None:
    def run(t):
        return t("part").select("p_partkey", c().alias("v"))

    run.__name__ = f"str_{name}"
    op(f"SELECT p_partkey, {sql} AS v FROM part")(run)


_text("case", lambda: F.concat(F.lower("p_type"), F.upper("p_name")), "lower(p_type) || upper(p_name)")
_text("split", lambda: F.split_part("p_type", F.lit(" "), F.lit(2)), "split_part(p_type, ' ', 2)")
_text("regex_extract", lambda: F.regexp_extract("p_brand", r"(\d+)", 1), r"regexp_extract(p_brand, '(\d+)', 1)")
_text("regex_replace", lambda: F.regexp_replace("p_type", "[AEIOU]", "_"), "regexp_replace(p_type, '[AEIOU]', '_', 'g')")
_text("pad_trim", lambda: F.lpad(F.trim(F.concat(F.lit(" "), F.col("p_size").cast("string"))), 5, "0"), "lpad(trim(' ' || p_size::VARCHAR), 5, '0')")
_text("substring", lambda: F.substring("p_name", 2, 4), "substring(p_name, 2, 4)")
_text("concat_ws", lambda: F.concat_ws("|", "p_brand", "p_type"), "concat_ws('|', p_brand, p_type)")
_text("translate", lambda: F.translate("p_name", "aeiou", "AEIOU"), "translate(p_name, 'aeiou', 'AEIOU')")
_text("levenshtein", lambda: F.levenshtein("p_name", F.split_part("p_type", F.lit(" "), F.lit(1))), "levenshtein(p_name, split_part(p_type, ' ', 1))::INT")
_text("md5", lambda: F.md5(F.col("p_name").cast("binary")), "md5(p_name)")
_text("position", lambda: F.instr("p_name", "e"), "instr(p_name, 'e')::INT")


@op("SELECT page_id, regexp_extract(url, '^([a-z]+)://([^/?#]+)', 1) AS scheme, regexp_extract(url, '^([a-z]+)://([^/?#]+)', 2) AS host FROM pages")
def url_parts(t):
    return t("pages").select("page_id", F.regexp_extract("url", "^([a-z]+)://([^/?#]+)", 1).alias("scheme"), F.regexp_extract("url", "^([a-z]+)://([^/?#]+)", 2).alias("host"))


@op("SELECT page_id, md5(regexp_replace(html, '<[^>]*>', ' ', 'g')) AS digest FROM pages")
def html_strip(t):
    return t("pages").select("page_id", F.md5(F.regexp_replace("html", "<[^>]*>", " ").cast("binary")).alias("digest"))


# dates


@op("SELECT strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, count(*) AS n FROM orders GROUP BY 1")
def date_trunc(t):
    return t("orders").groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("month")).agg(F.count(F.lit(1)).alias("n"))


@op("SELECT l_orderkey, l_linenumber, date_diff('day', o_orderdate::DATE, l_shipdate::DATE) AS days FROM lineitem JOIN orders ON l_orderkey = o_orderkey")
def date_diff(t):
    return t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).select("l_orderkey", "l_linenumber", F.datediff("l_shipdate", "o_orderdate").cast("long").alias("days"))


@op("SELECT event_id, year(ts)::INT AS y, month(ts)::INT AS m, hour(ts)::INT AS h FROM events")
def date_parts(t):
    return t("events").select("event_id", F.year("ts").alias("y"), F.month("ts").alias("m"), F.hour("ts").alias("h"))


@op("SELECT o_orderkey, strftime(o_orderdate::DATE + INTERVAL 30 DAY, '%Y-%m-%d') AS due FROM orders")
def date_add_interval(t):
    return t("orders").select("o_orderkey", day(F.date_add("o_orderdate", 30)).alias("due"))


@op("SELECT event_id, strftime(ts, '%Y/%m/%d %H:%M') AS at FROM events")
def date_format(t):
    return t("events").select("event_id", F.date_format("ts", "yyyy/MM/dd HH:mm").alias("at"))


# numbers


@op("SELECT l_orderkey, l_linenumber, abs(l_discount - 0.05) > 0.02 AS far, (l_partkey % 7)::BIGINT AS m FROM lineitem")
def math_basic(t):
    return t("lineitem").select("l_orderkey", "l_linenumber", (F.abs(F.col("l_discount") - 0.05) > 0.02).alias("far"), (F.col("l_partkey") % 7).alias("m"))


@op("SELECT p_partkey, floor(p_retailprice)::BIGINT AS f, ceil(p_retailprice)::BIGINT AS c, round(p_retailprice, 1) AS r FROM part")
def math_round(t):
    return t("part").select("p_partkey", F.floor("p_retailprice").alias("f"), F.ceil("p_retailprice").alias("c"), F.round("p_retailprice", 1).alias("r"))


@op("SELECT p_partkey, round(ln(p_size), 9) AS l, round(pow(p_size, 1.5), 6) AS p, round(sqrt(p_size), 9) AS s FROM part")
def math_log_pow(t):
    return t("part").select("p_partkey", F.round(F.ln("p_size"), 9).alias("l"), F.round(F.pow("p_size", F.lit(1.5)), 6).alias("p"), F.round(F.sqrt("p_size"), 9).alias("s"))


@op("SELECT p_partkey, greatest(p_size, 25) AS g, least(p_size, 25) AS l FROM part")
def math_greatest(t):
    return t("part").select("p_partkey", F.greatest("p_size", F.lit(25)).alias("g"), F.least("p_size", F.lit(25)).alias("l"))


@op("SELECT o_custkey, sum(o_totalprice::DECIMAL(18,2))::DOUBLE AS total FROM orders GROUP BY o_custkey")
def math_decimal(t):
    return t("orders").groupBy("o_custkey").agg(F.sum(F.col("o_totalprice").cast("decimal(18,2)")).cast("double").alias("total"))


# arrays, maps, JSON


def parts_of(t) -> DataFrame:
    return t("lineitem").groupBy("l_orderkey").agg(F.array_sort(F.collect_set("l_partkey")).alias("a"))


PARTS_OF = "(SELECT l_orderkey, list_sort(list(DISTINCT l_partkey)) AS a FROM lineitem GROUP BY l_orderkey)"


def _array(name: str, c: Callable[[], Column], sql: str) -> None:
    def run(t):
        return parts_of(t).select("l_orderkey", c().alias("v"))

    run.__name__ = f"arr_{name}"
    op(f"SELECT l_orderkey, {sql} AS v FROM {PARTS_OF}")(run)


def joined(c: Column) -> Column:
    return F.array_join(c, ",")


_array("build", lambda: F.size("a"), "len(a)::INT")
_array("transform", lambda: joined(F.transform("a", lambda x: x * 2)), "array_to_string(list_transform(a, lambda x: x * 2), ',')")
_array("filter", lambda: joined(F.filter("a", lambda x: x % 2 == 0)), "array_to_string(list_filter(a, lambda x: x % 2 = 0), ',')")
_array("aggregate", lambda: F.aggregate("a", F.lit(0).cast("long"), lambda s, x: s + x), "list_sum(a)::BIGINT")
_array("zip_with", lambda: joined(F.zip_with("a", F.reverse("a"), lambda x, y: x + y)), "array_to_string(list_transform(a, lambda x, i: x + list_reverse(a)[i]), ',')")
_array("sort", lambda: joined(F.sort_array("a", asc=False)), "array_to_string(list_reverse_sort(a), ',')")
_array("slice", lambda: joined(F.slice("a", 1, 2)), "array_to_string(a[1:2], ',')")
_array("set_ops", lambda: joined(F.array_sort(F.array_union("a", F.array(F.lit(1).cast("long"), F.lit(2).cast("long"))))), "array_to_string(list_sort(list_distinct(list_concat(a, [1, 2]))), ',')")
_array("exists", lambda: F.exists("a", lambda x: x < 10), "len(list_filter(a, lambda x: x < 10)) > 0")
_array("flatten", lambda: joined(F.flatten(F.array("a", "a"))), "array_to_string(flatten([a, a]), ',')")


@op(f"SELECT l_orderkey, unnest(a) AS part FROM {PARTS_OF}")
def arr_explode(t):
    return parts_of(t).select("l_orderkey", F.explode("a").alias("part"))


@op(f"SELECT l_orderkey, i::INT AS pos, a[i + 1] AS part FROM (SELECT l_orderkey, a, unnest(range(len(a))) AS i FROM {PARTS_OF})")
def arr_posexplode(t):
    return parts_of(t).select("l_orderkey", F.posexplode("a").alias("pos", "part"))


@op("SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 6) AS norm FROM embeddings")
def arr_dot(t):
    v = F.transform("embedding", lambda x: x.cast("double") * x.cast("double"))
    return t("embeddings").select("vec_id", F.round(F.aggregate(v, F.lit(0.0), lambda s, x: s + x), 6).alias("norm"))


NUMBERED = "(SELECT l_orderkey, l_linenumber, max(l_partkey) AS l_partkey FROM lineitem GROUP BY ALL)"


def numbered(t) -> DataFrame:
    """l_orderkey and a map of line numbers to parts; a number that repeats keeps its largest part, as map keys must differ."""
    lines = t("lineitem").groupBy("l_orderkey", "l_linenumber").agg(F.max("l_partkey").alias("l_partkey"))
    return lines.groupBy("l_orderkey").agg(F.map_from_entries(F.collect_list(F.struct("l_linenumber", "l_partkey"))).alias("m"))


@op(f"SELECT l_orderkey, array_to_string(list_sort(list(l_linenumber::VARCHAR || ':' || l_partkey::VARCHAR)), ',') AS m FROM {NUMBERED} GROUP BY l_orderkey")
def map_build(t):
    m = numbered(t)
    return m.select("l_orderkey", joined(F.array_sort(F.transform(F.map_entries("m"), lambda e: F.concat_ws(":", e["key"].cast("string"), e["value"].cast("string"))))).alias("m"))


@op(f"SELECT l_orderkey, count(*) FILTER (l_partkey < 50) AS n FROM {NUMBERED} GROUP BY l_orderkey")
def map_filter(t):
    m = numbered(t)
    return m.select("l_orderkey", F.size(F.map_filter("m", lambda k, v: v < 50)).cast("long").alias("n"))


@op(f"SELECT l_orderkey, l_linenumber, l_partkey FROM {NUMBERED}")
def map_explode(t):
    m = numbered(t)
    return m.select("l_orderkey", F.explode("m").alias("l_linenumber", "l_partkey"))


@op("SELECT o_orderkey, o_orderstatus AS status FROM orders")
def struct_access(t):
    return t("orders").select("o_orderkey", F.struct("o_orderstatus", "o_totalprice").alias("s")).select("o_orderkey", F.col("s.o_orderstatus").alias("status"))


@op("SELECT event_id, json_extract_string(props, '$.k')::INT AS k FROM events")
def json_extract(t):
    return t("events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"))


@op("SELECT json_extract_string(props, '$.k')::INT AS k, count(*) AS n FROM events GROUP BY 1")
def json_parse(t):
    return t("events").select(F.from_json("props", "k int").alias("j")).groupBy(F.col("j.k").alias("k")).agg(F.count(F.lit(1)).alias("n"))


@op("""SELECT p_partkey, '{"brand":"' || p_brand || '","size":' || p_size || '}' AS j FROM part""")
def json_build(t):
    return t("part").select("p_partkey", F.to_json(F.struct(F.col("p_brand").alias("brand"), F.col("p_size").alias("size"))).alias("j"))


# subqueries

SUBQUERIES = {
    "sub_scalar": "SELECT p_partkey FROM part WHERE p_size > (SELECT avg(p_size) FROM part)",
    "sub_exists": "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 200000)",
    "sub_in": "SELECT p_partkey FROM part WHERE p_partkey NOT IN (SELECT l_partkey FROM lineitem WHERE l_returnflag = 'R')",
    "sub_correlated": "SELECT o_orderkey FROM orders o WHERE o_totalprice = (SELECT max(o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)",
    "sub_lateral": "SELECT c_custkey, n FROM customer, LATERAL (SELECT count(*) AS n FROM orders WHERE o_custkey = c_custkey) x",
    "cte": "WITH big AS (SELECT o_custkey FROM orders WHERE o_totalprice > 150000) SELECT o_custkey, count(*) AS n FROM big GROUP BY o_custkey",
    "cte_recursive": "WITH RECURSIVE r(k, up) AS (SELECT n_nationkey, 0 FROM nation UNION ALL SELECT k, up + 1 FROM r WHERE up < 3) SELECT k, max(up) AS up FROM r GROUP BY k",
}


def _sql(name: str, text: str) -> None:
    def run(t):
        import re

        spark = t("region").sparkSession
        for n in ("part", "customer", "orders", "lineitem", "nation"):
            if re.search(rf"\b{n}\b", text):
                t(n).createOrReplaceTempView(n)
        return spark.sql(text)

    run.__name__ = name
    op(text)(run)


for _name, _text_sql in SUBQUERIES.items():
    if _name != "sub_in":
        _sql(_name, _text_sql)


@op(SUBQUERIES["sub_in"])
def sub_in(t):
    """NOT IN as a shuffled anti join: planned from SQL, all keys of the subquery are broadcast because of its nulls.

    With a null among them nothing is certain to be outside; a null key outside is so only if there are none at all.
    """
    taken = t("lineitem").where("l_returnflag = 'R'").select("l_partkey")
    known = taken.agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("l_partkey").isNull()).alias("nulls"))
    p = t("part").select("p_partkey").crossJoin(F.broadcast(known)).where((F.col("n") == 0) | (F.col("nulls") == 0) & F.col("p_partkey").isNotNull())  # one row
    return p.join(taken.distinct().hint("merge"), F.col("p_partkey") == F.col("l_partkey"), "left_anti").select("p_partkey")


# user functions


@op("SELECT p_partkey, p_size * 2 AS v FROM part")
def udf_scalar(t):
    double = F.udf(lambda x: None if x is None else x * 2, "int", useArrow=True)
    return t("part").select("p_partkey", double("p_size").alias("v"))


@op("SELECT p_partkey, round(p_retailprice * 1.1, 4) AS v FROM part")
def udf_pandas(t):
    @F.pandas_udf("double")
    def scaled(s: pd.Series) -> pd.Series:
        return s * 1.1

    return t("part").select("p_partkey", F.round(scaled("p_retailprice"), 4).alias("v"))


@op("SELECT p_brand, round(avg(p_size), 6) AS v FROM part GROUP BY p_brand")
def udf_agg(t):
    @F.pandas_udf("double")
    def mean(s: pd.Series) -> float:
        return float(s.mean())

    return t("part").groupBy("p_brand").agg(F.round(mean("p_size"), 6).alias("v"))


@op("SELECT p_partkey, unnest(string_split(p_name, ' ')) AS word FROM part")
def udf_table(t):
    from pyspark.sql.functions import udtf

    @udtf(returnType="word string")
    class Words:
        def eval(self, text: str):
            for w in (text or "").split(" "):
                yield (w,)

    p = t("part")
    p.sparkSession.udtf.register("words_of_name", Words)
    p.select("p_partkey", "p_name").createOrReplaceTempView("named_parts")
    return p.sparkSession.sql("SELECT p_partkey, word FROM named_parts, LATERAL words_of_name(p_name)")


@op("SELECT p_partkey, p_size + 1 AS v FROM part")
def map_in_pandas(t):
    def run(batches):
        for b in batches:
            yield b.assign(v=b["p_size"] + 1)[["p_partkey", "v"]]

    return t("part").select("p_partkey", "p_size").mapInPandas(run, "p_partkey long, v int")


@op("SELECT c_nationkey, count(*) AS n FROM customer GROUP BY c_nationkey")
def apply_in_pandas(t):
    def run(key, pdf):
        return pd.DataFrame({"c_nationkey": [key[0]], "n": [len(pdf)]})

    return t("customer").select("c_nationkey", "c_custkey").groupBy("c_nationkey").applyInPandas(run, "c_nationkey int, n long")


@op("SELECT coalesce(a.k, b.k) AS k, coalesce(a.n, 0) AS customers, coalesce(b.n, 0) AS suppliers FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY 1) b ON a.k = b.k")
def cogroup_apply(t):
    def run(key, a, b):
        return pd.DataFrame({"k": [key[0]], "customers": [len(a)], "suppliers": [len(b)]})

    a, b = t("customer").select(F.col("c_nationkey").alias("k")), t("supplier").select(F.col("s_nationkey").alias("k"))
    return a.groupBy("k").cogroup(b.groupBy("k")).applyInPandas(run, "k int, customers long, suppliers long")


@op("SELECT p_partkey, floor((p_size - 1) / 5)::INT AS band FROM part")
def sql_function(t):
    from ontorank.functions.sqlfuncs import register

    p = t("part")
    register(p.sparkSession)
    return p.select("p_partkey", F.expr("onto_band(p_size)").alias("band"))


# quality


@op("SELECT 'part' AS t, count(*) AS bad FROM part WHERE p_partkey IS NULL OR p_size IS NULL")
def dq_schema(t):
    return t("part").where(F.col("p_partkey").isNull() | F.col("p_size").isNull()).agg(F.count(F.lit(1)).alias("bad")).select(F.lit("part").alias("t"), "bad")


@op("SELECT count(*) AS orphans FROM lineitem WHERE NOT EXISTS (SELECT 1 FROM part WHERE p_partkey = l_partkey)")
def dq_orphans(t):
    return t("lineitem").join(t("part"), F.col("l_partkey") == F.col("p_partkey"), "left_anti").agg(F.count(F.lit(1)).alias("orphans"))


@op("SELECT l_orderkey, l_partkey, count(*) AS n FROM lineitem GROUP BY ALL HAVING count(*) > 1")
def dq_duplicates(t):
    return t("lineitem").groupBy("l_orderkey", "l_partkey").agg(F.count(F.lit(1)).alias("n")).where("n > 1")


@op("SELECT count(*) FILTER (text IS NULL) AS no_text, count(*) FILTER (lang IS NULL) AS no_lang, count(*) FILTER (source IS NULL) AS no_source FROM documents")
def dq_nulls(t):
    return t("documents").agg(F.count_if(F.col("text").isNull()).alias("no_text"), F.count_if(F.col("lang").isNull()).alias("no_lang"), F.count_if(F.col("source").isNull()).alias("no_source"))
