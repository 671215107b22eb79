"""Relational operators around the linkage methods, each with its SQL twin."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from idlink.functions import registered
from idlink.operators import nearest
from idlink.plans.state import materialised
from idlink.sources import tables
from idlink.sources.tables import table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
c = F.col


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return put


def _folder(spark: SparkSession) -> str:
    """A new folder that driver and executors share."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if base is None:
        materialised(spark.range(1))
        base = spark.sparkContext.getCheckpointDir()
    import uuid

    return f"{base}/{uuid.uuid4().hex}"


def money(x):
    return F.round(x, 2)


# scans


@query("scan_parquet", "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 45 AND l_shipdate >= TIMESTAMP '1996-01-01'")
def _(s, d):
    return table(s, d, "lineitem").where("l_quantity > 45 and l_shipdate >= timestamp_ntz'1996-01-01'").select("l_orderkey", "l_quantity")


@query("scan_pruned", "SELECT o_orderkey, o_totalprice, year(o_orderdate)::INT AS y FROM orders WHERE year(o_orderdate) = 1995")
def _(s, d):
    by_year = table(s, d, "orders").select("o_orderkey", "o_totalprice", F.year("o_orderdate").alias("y"))
    return tables.write_partitioned(by_year, _folder(s), "y").where("y = 1995")


for _fmt in ("csv", "json", "orc"):
    query(f"scan_{_fmt}", "SELECT n_nationkey, n_name, n_regionkey FROM nation")(lambda s, d, f=_fmt: tables.roundtrip(table(s, d, "nation", ["n_nationkey", "n_name", "n_regionkey"]), _folder(s), f))


# projections and filters


@query("proj_basic", "SELECT l_orderkey AS k, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) AS revenue, CAST(l_quantity AS INTEGER) AS qty FROM lineitem")
def _(s, d):
    return table(s, d, "lineitem").select(c("l_orderkey").alias("k"), "l_linenumber", F.round(c("l_extendedprice") * (1 - c("l_discount")), 4).alias("revenue"), c("l_quantity").cast("int").alias("qty"))


@query("proj_case", "SELECT o_orderkey, CASE WHEN o_totalprice > 200000 THEN 'big' WHEN o_totalprice > 50000 THEN 'mid' ELSE 'small' END AS size, coalesce(nullif(o_orderstatus, 'O'), '?') AS status, o_orderstatus IS NOT DISTINCT FROM 'F' AS done FROM orders")
def _(s, d):
    size = F.when(c("o_totalprice") > 200000, "big").when(c("o_totalprice") > 50000, "mid").otherwise("small")
    return table(s, d, "orders").select("o_orderkey", size.alias("size"), F.coalesce(F.nullif("o_orderstatus", F.lit("O")), F.lit("?")).alias("status"), c("o_orderstatus").eqNullSafe("F").alias("done"))


@query("filter_mixed", "SELECT p_partkey, p_name FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand IN ('Brand#11', 'Brand#12', 'Brand#1', 'Brand#2') AND p_name LIKE '%a%' AND regexp_matches(p_type, '^[A-Z]')")
def _(s, d):
    return table(s, d, "part").where(c("p_size").between(5, 20) & c("p_brand").isin("Brand#11", "Brand#12", "Brand#1", "Brand#2") & c("p_name").like("%a%") & c("p_type").rlike("^[A-Z]")).select("p_partkey", "p_name")


@query("distinct_pairs", "SELECT DISTINCT l_suppkey, l_partkey FROM lineitem")
def _(s, d):
    return table(s, d, "lineitem", ["l_suppkey", "l_partkey"]).distinct()


@query("decimal_revenue", "SELECT l_returnflag, sum(CAST(l_extendedprice AS DECIMAL(18, 2)))::VARCHAR AS total FROM lineitem GROUP BY l_returnflag")
def _(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(F.sum(c("l_extendedprice").cast("decimal(18,2)")).cast("string").alias("total"))


# joins

ORDER_LINES = "SELECT o_orderpriority, count(*) AS n, round(sum(l_quantity), 2) AS qty FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1"


def _order_lines(s, d, hint=None):
    lines = table(s, d, "lineitem", ["l_orderkey", "l_quantity"])
    orders = table(s, d, "orders", ["o_orderkey", "o_orderpriority"])
    orders = orders.hint(hint) if hint else orders
    return orders.join(lines, c("o_orderkey") == c("l_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n"), money(F.sum("l_quantity")).alias("qty"))


query("join_merge", ORDER_LINES)(lambda s, d: _order_lines(s, d, "merge"))
query("join_hash", ORDER_LINES)(lambda s, d: _order_lines(s, d, "shuffle_hash"))


@query("join_broadcast", "SELECT r_name, count(*) AS n, round(avg(s_acctbal), 4) AS mean FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def _(s, d):
    nation, region = (tables.bounded(table(s, d, t), 1 << 20) for t in ("nation", "region"))
    return table(s, d, "supplier").join(nation, c("s_nationkey") == c("n_nationkey")).join(region, c("n_regionkey") == c("r_regionkey")).groupBy("r_name").agg(F.count("*").alias("n"), F.round(F.avg("s_acctbal"), 4).alias("mean"))


# unmatched are customers none of whose orders is within twenty times their balance, and orders beyond it
WITHIN = "c_custkey = o_custkey AND o_totalprice < 20 * c_acctbal"
for _how in ("left", "right", "full"):
    query(f"join_{_how}", f"SELECT c_custkey, o_orderkey FROM customer {_how.upper()} JOIN orders ON {WITHIN}")(
        lambda s, d, h=_how: table(s, d, "customer").join(table(s, d, "orders"), F.expr(WITHIN), h).select("c_custkey", "o_orderkey")
    )
query("join_semi", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 300000)")(lambda s, d: table(s, d, "customer", ["c_custkey"]).join(table(s, d, "orders").where("o_totalprice > 300000"), c("c_custkey") == c("o_custkey"), "left_semi"))
query("join_anti", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_custkey IS NOT NULL)")(lambda s, d: table(s, d, "customer", ["c_custkey"]).join(table(s, d, "orders"), c("c_custkey") == c("o_custkey"), "left_anti"))
query("join_cross", "SELECT n_name, r_name FROM nation, region")(lambda s, d: table(s, d, "nation", ["n_name"]).crossJoin(table(s, d, "region", ["r_name"])))


@query("join_theta", "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_acctbal < b.s_acctbal")
def _(s, d):
    x, y = (table(s, d, "supplier").alias(n) for n in "ab")
    return x.join(y, (c("a.s_nationkey") == c("b.s_nationkey")) & (c("a.s_acctbal") < c("b.s_acctbal"))).select(c("a.s_suppkey").alias("a"), c("b.s_suppkey").alias("b"))


@query("join_self_pairs", "SELECT a.l_partkey AS a, b.l_partkey AS b, count(*) AS n FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey GROUP BY 1, 2 HAVING count(*) > 1")
def _(s, d):
    x, y = (table(s, d, "lineitem", ["l_orderkey", "l_partkey"]).alias(n) for n in "ab")
    return x.join(y, (c("a.l_orderkey") == c("b.l_orderkey")) & (c("a.l_partkey") < c("b.l_partkey"))).groupBy(c("a.l_partkey").alias("a"), c("b.l_partkey").alias("b")).agg(F.count("*").alias("n")).where("n > 1")


@query("join_range", "SELECT p_partkey, band FROM part JOIN (SELECT i AS band, i * 100.0 AS low, i * 100.0 + 60 AS high FROM range(0, 30) t(i)) ON p_retailprice >= low AND p_retailprice < high")
def _(s, d):
    """Both sides get the bins of the band's width; equal bins, then the exact test."""
    bands = s.range(0, 30).select(c("id").alias("band"), (c("id") * 100.0).alias("low"), (c("id") * 100.0 + 60).alias("high"))
    binned = bands.withColumn("bin", F.explode(F.sequence(F.floor(c("low") / 100), F.floor((c("high") - 1e-9) / 100))))
    parts = table(s, d, "part", ["p_partkey", "p_retailprice"]).withColumn("bin", F.floor(c("p_retailprice") / 100))
    return parts.join(binned, "bin").where("p_retailprice >= low and p_retailprice < high").select("p_partkey", "band")


@query("join_asof", "SELECT p.event_id AS purchase, v.event_id AS view FROM events p ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'view' GROUP BY user_id, ts) v ON p.user_id = v.user_id AND p.ts >= v.ts WHERE p.event_type = 'purchase'")
def _(s, d):
    """One sort per user: the last view at or before each purchase."""
    ev = table(s, d, "events", ["event_id", "ts", "user_id", "event_type"]).where("event_type in ('view', 'purchase')")
    seen = F.last(F.when(c("event_type") == "view", c("event_id")), True).over(W.partitionBy("user_id").orderBy("ts", F.desc("event_type"), "event_id").rowsBetween(W.unboundedPreceding, W.currentRow))
    return ev.withColumn("view", seen).where("event_type = 'purchase'").select(c("event_id").alias("purchase"), "view")


@query("join_interval", "SELECT a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts - INTERVAL 15 MINUTE AND a.ts + INTERVAL 15 MINUTE WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
def _(s, d):
    ev = table(s, d, "events", ["event_id", "ts", "user_id", "event_type"]).withColumn("at", F.unix_micros(c("ts").cast("timestamp")))
    wide = 900 * 1_000_000
    click = ev.where("event_type = 'click'").select(c("event_id").alias("click"), "user_id", c("at").alias("t"), F.explode(F.array(*(F.floor(c("at") / wide) + i for i in (-1, 0, 1)))).alias("bin"))
    buy = ev.where("event_type = 'purchase'").select(c("event_id").alias("purchase"), "user_id", "at", F.floor(c("at") / wide).alias("bin"))
    return click.join(buy, ["user_id", "bin"]).where(F.abs(c("t") - c("at")) <= wide).select("click", "purchase")


@query("join_nullsafe", "WITH a AS (SELECT CASE WHEN o_orderstatus <> 'P' THEN o_orderpriority END AS k, count(*) AS n FROM orders GROUP BY 1), b AS (SELECT CASE WHEN o_orderstatus <> 'O' THEN o_orderpriority END AS k, count(*) AS n FROM orders GROUP BY 1) SELECT sum(a.n * b.n)::BIGINT AS n FROM a JOIN b ON a.k IS NOT DISTINCT FROM b.k")
def _(s, d):
    """Pairs of all orders with equal keys, nulls among them, from the counts of each key."""
    side = lambda status, k, n: table(s, d, "orders").groupBy(F.when(c("o_orderstatus") != status, c("o_orderpriority")).alias(k)).agg(F.count("*").alias(n))
    return side("P", "k", "x").join(side("O", "j", "y"), c("k").eqNullSafe(c("j"))).agg(F.sum(c("x") * c("y")).alias("n"))


@query("join_salted", "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand")
def _(s, d):
    """A hot part's rows go to eight tasks, and the part to each of them.

    Parts are eightfold, which the estimate of their size doesn't know, so that
    they are never sent whole.
    """
    lines = table(s, d, "lineitem", ["l_orderkey", "l_linenumber", "l_partkey"]).withColumn("salt", F.pmod(F.xxhash64("l_orderkey", "l_linenumber"), F.lit(8)))
    parts = table(s, d, "part", ["p_partkey", "p_brand"]).withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(7).cast("long"))))
    return lines.join(parts.hint("merge"), (c("l_partkey") == c("p_partkey")) & (lines["salt"] == parts["salt"])).groupBy("p_brand").agg(F.count("*").alias("n"))


@query("join_lateral", "SELECT c_custkey, o_orderkey FROM customer JOIN orders ON o_custkey = c_custkey QUALIFY row_number() OVER (PARTITION BY c_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 2")
def _(s, d):
    best = table(s, d, "orders").where(c("o_custkey") == c("c_custkey").outer()).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(2).select("o_orderkey")
    return table(s, d, "customer", ["c_custkey"]).lateralJoin(best)


# aggregates


@query("agg_basic", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS qty, round(avg(l_discount), 6) AS disc, min(l_extendedprice) AS low, max(l_extendedprice) AS high FROM lineitem GROUP BY 1, 2 HAVING count(*) > 10")
def _(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), money(F.sum("l_quantity")).alias("qty"), F.round(F.avg("l_discount"), 6).alias("disc"), F.min("l_extendedprice").alias("low"), F.max("l_extendedprice").alias("high")).where("n > 10")


@query("agg_collect", "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names, list_sort(list(n_nationkey)) AS keys FROM nation GROUP BY n_regionkey")
def _(s, d):
    return table(s, d, "nation").groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("names"), F.array_sort(F.collect_list("n_nationkey")).alias("keys"))


@query("agg_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS sites, sum(DISTINCT l_linenumber)::BIGINT AS lines FROM lineitem GROUP BY 1")
def _(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("sites"), F.sum_distinct("l_linenumber").alias("lines"))


@query("agg_approx", "SELECT count(DISTINCT l_partkey) AS parts, quantile_disc(l_quantity, 0.5) AS median, true AS counted_near, true AS sketched_near, true AS median_near, true AS sketch_bounded FROM lineitem")
def _(s, d):
    """Sketches beside the exact values, and whether each is within its stated error."""
    sketches = table(s, d, "lineitem").agg(
        F.count_distinct("l_partkey").alias("parts"),
        F.approx_count_distinct("l_partkey", 0.02).alias("counted"),
        F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("sketched"),
        F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY l_quantity)").alias("median"),
        F.percentile_approx("l_quantity", 0.5).alias("near"),
        F.octet_length(F.count_min_sketch("l_partkey", F.lit(0.01), F.lit(0.95), F.lit(7))).alias("bytes"),
    )
    within = lambda x: F.abs(c(x) - c("parts")) <= 0.08 * c("parts") + 1
    return sketches.select("parts", "median", within("counted").alias("counted_near"), within("sketched").alias("sketched_near"), (F.abs(c("near") - c("median")) <= 1).alias("median_near"), (c("bytes") < 1 << 16).alias("sketch_bounded"))


@query("agg_stats", "SELECT l_linestatus, median(l_quantity) AS med, quantile_cont(l_quantity, 0.9) AS p90, round(stddev_samp(l_quantity), 6) AS sd, round(corr(l_quantity, l_extendedprice), 6) AS r FROM lineitem GROUP BY 1")
def _(s, d):
    return table(s, d, "lineitem").groupBy("l_linestatus").agg(F.percentile("l_quantity", F.lit(0.5)).alias("med"), F.percentile("l_quantity", F.lit(0.9)).alias("p90"), F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"))


@query("agg_argmax", "SELECT o_custkey, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS best, arg_min(o_orderkey, (o_totalprice, o_orderkey)) AS worst FROM orders GROUP BY 1")
def _(s, d):
    return table(s, d, "orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("best"), F.min_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("worst"))


@query("agg_filter", "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS done, bool_and(o_totalprice > 0) AS paid, bool_or(o_totalprice > 400000) AS big FROM orders GROUP BY 1")
def _(s, d):
    return table(s, d, "orders").groupBy("o_orderpriority").agg(F.count_if(c("o_orderstatus") == "F").alias("done"), F.bool_and(c("o_totalprice") > 0).alias("paid"), F.bool_or(c("o_totalprice") > 400000).alias("big"))


GROUPED = "SELECT c_mktsegment AS seg, o_orderstatus AS st, grouping_id(c_mktsegment, o_orderstatus) AS gid, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY {}"


def _joined(s, d):
    return table(s, d, "orders").join(table(s, d, "customer"), c("o_custkey") == c("c_custkey")).select(c("c_mktsegment").alias("seg"), c("o_orderstatus").alias("st"))


query("agg_gsets", GROUPED.format("GROUPING SETS ((c_mktsegment), (o_orderstatus), ())"))(lambda s, d: _joined(s, d).groupingSets([["seg"], ["st"], []], "seg", "st").agg(F.grouping_id().alias("gid"), F.count("*").alias("n")))
query("agg_cube", GROUPED.format("CUBE (c_mktsegment, o_orderstatus)"))(lambda s, d: _joined(s, d).cube("seg", "st").agg(F.grouping_id().alias("gid"), F.count("*").alias("n")))
query("agg_rollup", GROUPED.format("ROLLUP (c_mktsegment, o_orderstatus)"))(lambda s, d: _joined(s, d).rollup("seg", "st").agg(F.grouping_id().alias("gid"), F.count("*").alias("n")))


@query("agg_pivot", "SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS \"view\" FROM events GROUP BY user_id")
def _(s, d):
    return table(s, d, "events").groupBy("user_id").pivot("event_type", ["click", "view"]).count().na.fill(0)


@query("agg_unpivot", "SELECT p_partkey, 'size' AS name, p_size::DOUBLE AS value FROM part UNION ALL SELECT p_partkey, 'price', p_retailprice FROM part")
def _(s, d):
    return table(s, d, "part").select("p_partkey", c("p_size").cast("double").alias("size"), c("p_retailprice").alias("price")).unpivot("p_partkey", ["size", "price"], "name", "value")


# windows


@query("win_rank", "SELECT p_partkey, row_number() OVER w::INT AS rn, rank() OVER v::INT AS rk, dense_rank() OVER v::INT AS dr, round(percent_rank() OVER v, 6) AS pr, round(cume_dist() OVER v, 6) AS cd, ntile(4) OVER w::INT AS nt FROM part WINDOW w AS (PARTITION BY p_type ORDER BY p_retailprice, p_partkey), v AS (PARTITION BY p_type ORDER BY p_size)")
def _(s, d):
    w, v = W.partitionBy("p_type").orderBy("p_retailprice", "p_partkey"), W.partitionBy("p_type").orderBy("p_size")
    return table(s, d, "part").select("p_partkey", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.round(F.percent_rank().over(v), 6).alias("pr"), F.round(F.cume_dist().over(v), 6).alias("cd"), F.ntile(4).over(w).alias("nt"))


@query("win_shift", "SELECT o_orderkey, lag(o_orderkey) OVER w AS prev, lead(o_orderkey, 2) OVER w AS next2, first_value(o_orderkey) OVER w AS first, nth_value(o_orderkey, 2) OVER w AS second FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def _(s, d):
    w = W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return table(s, d, "orders").select("o_orderkey", F.lag("o_orderkey").over(w).alias("prev"), F.lead("o_orderkey", 2).over(w).alias("next2"), F.first("o_orderkey").over(w).alias("first"), F.nth_value("o_orderkey", 2).over(w).alias("second"))


@query("win_rows", "SELECT event_id, count(*) OVER (w ROWS UNBOUNDED PRECEDING) AS n, round(avg(value) OVER (w ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS mean FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def _(s, d):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    return table(s, d, "events").select("event_id", F.count("*").over(w.rowsBetween(W.unboundedPreceding, 0)).alias("n"), F.round(F.avg("value").over(w.rowsBetween(-2, 0)), 6).alias("mean"))


@query("win_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS n FROM events")
def _(s, d):
    at = F.unix_micros(c("ts").cast("timestamp"))
    return table(s, d, "events").withColumn("at", at).select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy("at").rangeBetween(-3_600_000_000, 0)).alias("n"))


# sorting, sets, subqueries


@query("topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC NULLS LAST, o_orderkey LIMIT 25 OFFSET 5")
def _(s, d):
    return table(s, d, "orders", ["o_orderkey", "o_totalprice"]).orderBy(c("o_totalprice").desc_nulls_last(), "o_orderkey").offset(5).limit(25)


@query("topk_group", "SELECT p_type, p_partkey FROM part QUALIFY row_number() OVER (PARTITION BY p_type ORDER BY p_retailprice DESC, p_partkey) <= 3")
def _(s, d):
    rn = F.row_number().over(W.partitionBy("p_type").orderBy(F.desc("p_retailprice"), "p_partkey"))
    return table(s, d, "part").withColumn("rn", rn).where("rn <= 3").select("p_type", "p_partkey")


def _buyers(s, d, done):
    """Customers of the finished orders, or of all others: each order is on one side."""
    return table(s, d, "orders").where(c("o_orderstatus").eqNullSafe("F") == F.lit(done)).select(c("o_custkey").alias("k"))


def _buyers_sql(op):
    return f"SELECT o_custkey AS k FROM orders WHERE o_orderstatus IS NOT DISTINCT FROM 'F' {op} SELECT o_custkey FROM orders WHERE o_orderstatus IS DISTINCT FROM 'F'"


query("set_union_all", _buyers_sql("UNION ALL"))(lambda s, d: _buyers(s, d, True).unionByName(_buyers(s, d, False)))
query("set_union", _buyers_sql("UNION"))(lambda s, d: _buyers(s, d, True).union(_buyers(s, d, False)).distinct())
query("set_intersect", _buyers_sql("INTERSECT"))(lambda s, d: _buyers(s, d, True).intersect(_buyers(s, d, False)))
query("set_intersect_all", _buyers_sql("INTERSECT ALL"))(lambda s, d: _buyers(s, d, True).intersectAll(_buyers(s, d, False)))
query("set_except", _buyers_sql("EXCEPT"))(lambda s, d: _buyers(s, d, True).subtract(_buyers(s, d, False)))
query("set_except_all", _buyers_sql("EXCEPT ALL"))(lambda s, d: _buyers(s, d, True).exceptAll(_buyers(s, d, False)))


def _sql(s, d, text, *names):
    for n in names:
        table(s, d, n).createOrReplaceTempView(n)
    return s.sql(text)


for _name, _text, _tables in (
    ("subq_scalar", "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders) * 1.5", ("orders",)),
    ("subq_in", "SELECT s_suppkey FROM supplier WHERE s_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 1)", ("supplier", "nation")),
    ("subq_exists", "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 250000)", ("customer", "orders")),
    ("subq_correlated", "SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT avg(i.o_totalprice) * 1.2 FROM orders i WHERE i.o_custkey = o.o_custkey)", ("orders",)),
    ("recursive_seq", "WITH RECURSIVE held AS (SELECT l_linenumber AS n, count(*) AS lines FROM lineitem GROUP BY l_linenumber), t(n, f) AS (SELECT n, lines FROM held WHERE n = 1 UNION ALL SELECT held.n, f + lines FROM t JOIN held ON held.n = t.n + 1) SELECT n, f FROM t", ("lineitem",)),
):
    query(_name, _text)(lambda s, d, t=_text, n=_tables: _sql(s, d, t, *n))


@query("sample_hash", "SELECT o_orderkey FROM orders WHERE ('0x' || substr(md5('s' || o_orderkey), 1, 4))::BIGINT % 10 = 0")
def _(s, d):
    return table(s, d, "orders", ["o_orderkey"]).where(F.conv(F.substring(F.md5(F.concat(F.lit("s"), c("o_orderkey").cast("string"))), 1, 4), 16, 10).cast("long") % 10 == 0)


# functions


@query("fn_string", r"SELECT p_partkey, upper(p_name) AS u, length(trim(p_name))::INT AS n, substr(p_type, 2, 3) AS sub, concat_ws('-', p_brand, p_type) AS cat, split_part(p_brand, '#', 2) AS part2, regexp_extract(p_brand, '([0-9]+)', 1) AS digits, regexp_replace(p_name, '[aeiou]', '*', 'g') AS masked, translate(p_type, 'AEIOU', '12345') AS tr, lpad(p_size::VARCHAR, 4, '0') AS padded, instr(p_name, 'a')::INT AS pos, levenshtein(p_brand, p_type)::INT AS lev, md5(p_name) AS m, sha256(p_name) AS sha, base64(encode(p_brand)) AS b64 FROM part")
def _(s, d):
    p = table(s, d, "part")
    return p.select("p_partkey", F.upper("p_name").alias("u"), F.length(F.trim("p_name")).alias("n"), F.substring("p_type", 2, 3).alias("sub"), F.concat_ws("-", "p_brand", "p_type").alias("cat"), F.split_part("p_brand", F.lit("#"), F.lit(2)).alias("part2"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("digits"), F.regexp_replace("p_name", "[aeiou]", "*").alias("masked"), F.translate("p_type", "AEIOU", "12345").alias("tr"), F.lpad(c("p_size").cast("string"), 4, "0").alias("padded"), F.instr("p_name", "a").alias("pos"), F.levenshtein("p_brand", "p_type").alias("lev"), F.md5("p_name").alias("m"), F.sha2("p_name", 256).alias("sha"), F.base64(F.encode("p_brand", "UTF-8")).alias("b64"))


@query("fn_url", r"SELECT page_id, regexp_extract(url, '(?s)^[^:/?#]+://([^/?#]*)', 1) AS host, regexp_extract(url, '(?s)^([^:/?#]+)://', 1) AS scheme, regexp_extract(url, '(?s)\?([^#]*)', 1) AS query FROM pages")
def _(s, d):
    return table(s, d, "pages", ["page_id", "url"]).select("page_id", F.coalesce(F.try_parse_url("url", F.lit("HOST")), F.lit("")).alias("host"), F.coalesce(F.try_parse_url("url", F.lit("PROTOCOL")), F.lit("")).alias("scheme"), F.coalesce(F.try_parse_url("url", F.lit("QUERY")), F.lit("")).alias("query"))


@query("fn_date", "SELECT o_orderkey, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS mon, strftime(o_orderdate + INTERVAL 30 DAY, '%Y-%m-%d') AS later, date_diff('day', o_orderdate::DATE, DATE '1999-01-01')::INT AS age, dayofyear(o_orderdate)::INT AS doy FROM orders")
def _(s, d):
    o = c("o_orderdate")
    return table(s, d, "orders").select("o_orderkey", F.year(o).alias("y"), F.month(o).alias("m"), F.date_format(F.date_trunc("month", o), "yyyy-MM-dd").alias("mon"), F.date_format(o + F.expr("make_dt_interval(30)"), "yyyy-MM-dd").alias("later"), F.date_diff(F.lit("1999-01-01").cast("date"), o.cast("date")).alias("age"), F.dayofyear(o).alias("doy"))


@query("fn_math", "SELECT l_orderkey, l_linenumber, round(ln(l_quantity), 6) AS lg, round(exp(l_discount), 6) AS e, round(pow(l_quantity, 1.5), 4) AS p, round(sqrt(l_extendedprice), 6) AS r, abs(l_tax - l_discount) > 0.02 AS far, floor(l_extendedprice / 1000)::BIGINT AS k, greatest(l_tax, l_discount) AS g, CASE WHEN l_discount <> 0 THEN round(l_tax / l_discount, 6) END AS ratio FROM lineitem")
def _(s, d):
    return table(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.round(F.ln("l_quantity"), 6).alias("lg"), F.round(F.exp("l_discount"), 6).alias("e"), F.round(F.pow("l_quantity", F.lit(1.5)), 4).alias("p"), F.round(F.sqrt("l_extendedprice"), 6).alias("r"), (F.abs(c("l_tax") - c("l_discount")) > 0.02).alias("far"), F.floor(c("l_extendedprice") / 1000).alias("k"), F.greatest("l_tax", "l_discount").alias("g"), F.round(F.try_divide("l_tax", "l_discount"), 6).alias("ratio"))


@query("fn_array", "SELECT vec_id, len(embedding)::INT AS n, len(list_filter(embedding, lambda x: x > 0))::INT AS positive, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x)), 4) AS norm2, round(embedding[1]::DOUBLE, 5) AS head FROM embeddings")
def _(s, d):
    e = c("embedding")
    return table(s, d, "embeddings").select("vec_id", F.size(e).alias("n"), F.size(F.filter(e, lambda x: x > 0)).alias("positive"), F.round(F.aggregate(e, F.lit(0.0), lambda a, x: a + x.cast("double") * x), 4).alias("norm2"), F.round(F.element_at(e, 1).cast("double"), 5).alias("head"))


@query("fn_map", "SELECT p_partkey, 2 AS n, p_brand AS brand, upper(p_type) AS kind FROM part")
def _(s, d):
    m = F.map_from_entries(F.array(*(F.struct(F.lit(k).alias("k"), c(v).alias("v")) for k, v in (("brand", "p_brand"), ("type", "p_type")))))
    up = F.transform_values(m, lambda k, v: F.when(k == "type", F.upper(v)).otherwise(v))
    return table(s, d, "part").withColumn("m", up).select("p_partkey", F.size(F.map_keys("m")).alias("n"), c("m")["brand"].alias("brand"), F.element_at("m", "type").alias("kind"))


@query("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, json_extract_string(props, '$.missing') AS missing FROM events")
def _(s, d):
    return table(s, d, "events", ["event_id", "props"]).select("event_id", F.from_json("props", "k long")["k"].alias("k"), F.get_json_object("props", "$.missing").alias("missing"))


@query("cosine_topk", "SELECT a.vec_id AS a, b.vec_id AS b FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id WHERE a.vec_id % 20 = 0 QUALIFY row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 9) DESC, b.vec_id) <= 3")
def _(s, d):
    """Vectors whose id is divisible by 20 against all rows; three stay of each query in every task before the shuffle."""
    e = table(s, d, "embeddings", ["vec_id", "embedding"])
    rn = F.row_number().over(W.partitionBy("a").orderBy(F.desc("near"), "b"))
    return nearest.tops(e.where("vec_id % 20 = 0"), e, 3).withColumn("rn", rn).where("rn <= 3").select("a", "b")


# windows over time (the streaming operators run the same plans)


@query("stream_tumbling", "SELECT event_type, strftime(time_bucket(INTERVAL 1 HOUR, ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM events GROUP BY 1, 2")
def _(s, d):
    from idlink.streaming import streams

    return streams.tumbling(streams.timed(table(s, d, "events")), "1 hour").select("event_type", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


@query("stream_sliding", "SELECT event_type, strftime(w, '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 30 MINUTE, ts), time_bucket(INTERVAL 30 MINUTE, ts) - INTERVAL 30 MINUTE]) AS w FROM events) GROUP BY 1, 2")
def _(s, d):
    from idlink.streaming import streams

    return streams.tumbling(streams.timed(table(s, d, "events")), "1 hour", "30 minutes").select("event_type", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


@query("stream_session", "WITH g AS (SELECT user_id, ts, sum(CASE WHEN prev IS NULL OR ts >= prev + INTERVAL 30 MINUTE THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS prev FROM events)) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM g GROUP BY user_id, g")
def _(s, d):
    from idlink.streaming import streams

    return streams.sessions(streams.timed(table(s, d, "events")), "30 minutes").select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


# functions of this engine under SQL


@query("udf_shape", r"SELECT p_partkey, regexp_replace(regexp_replace(p_brand, '\p{L}', 'A', 'g'), '\p{N}', '9', 'g') AS shape FROM part")
def _(s, d):
    return table(s, d, "part").select("p_partkey", registered.shape_of(c("p_brand")).alias("shape"))


@query("udtf_leaves")
def _(s, d):
    registered.register(s)
    return _sql(s, d, "SELECT page_id, l.place, l.text FROM pages, LATERAL page_leaves(html) l", "pages")


@query("sql_functions", "SELECT p_partkey, round(ln(1000.0 / p_size), 9) AS rare, round(1.0::DOUBLE / (1 + p_size % 2 + p_size % 3 % 2), 9) AS trust FROM part")
def _(s, d):
    registered.register(s)
    return _sql(s, d, "SELECT p_partkey, round(token_rarity(p_size, 1000), 9) AS rare, round(edge_trust(p_size % 2, p_size % 3 % 2), 9) AS trust FROM part", "part")


@query("win_mass_median", """WITH sizes AS (SELECT n_regionkey AS region, s_nationkey AS nation, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY 1, 2),
above AS (SELECT *, sum(n) OVER (PARTITION BY region ORDER BY n DESC RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) - n * count(*) OVER (PARTITION BY region, n) AS above, sum(n) OVER (PARTITION BY region) AS total FROM sizes)
SELECT region, nation, n, min(CASE WHEN 2 * above < total THEN n END) OVER (PARTITION BY region) AS threshold FROM above""")
def _(s, d):
    """The size at which a region's largest nations together hold half of its suppliers, beside each nation, by windows alone."""
    nation = tables.bounded(table(s, d, "nation", ["n_nationkey", "n_regionkey"]), 1 << 20)
    sizes = table(s, d, "supplier", ["s_nationkey"]).join(nation, c("s_nationkey") == c("n_nationkey")).groupBy(c("n_regionkey").alias("region"), c("s_nationkey").alias("nation")).agg(F.count("*").alias("n"))
    upto = W.partitionBy("region").orderBy(F.desc("n")).rangeBetween(W.unboundedPreceding, W.currentRow)
    every = W.partitionBy("region")
    above = F.sum("n").over(upto) - c("n") * F.count("*").over(W.partitionBy("region", "n"))
    rows = sizes.withColumns({"above": above, "total": F.sum("n").over(every)})
    return rows.select("region", "nation", "n", F.min(F.when(2 * c("above") < c("total"), c("n"))).over(every).alias("threshold"))
