"""Operators around the engine, one query each, with the same statement in SQL."""

from __future__ import annotations

import sys
import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession, Window as W, functions as F

from ..facts.entities import stage_folder
from ..models.similarity import jaccard, tokens
from ..sources.readers import edge_lists, read
from ..sources.sinks import write

cloudpickle.register_pickle_by_value(sys.modules[__name__])  # executors need no copy of this package

QUERIES: dict = {}
ORACLE_SQL: dict = {}


def op(sql: str | None = None):
    def add(fn):
        QUERIES[fn.__name__] = fn
        if sql:
            ORACLE_SQL[fn.__name__] = sql
        return fn

    return add


def t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


# Sources and sinks -----------------------------------------------------------


@op("SELECT count(*) AS n, sum(l_quantity) AS quantity FROM lineitem WHERE l_shipdate < TIMESTAMP '1996-01-01'")
def op_scan_pruned(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").where("l_shipdate < timestamp_ntz'1996-01-01'").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"))


def _roundtrip(form):
    def fn(spark, sf_dir):
        path, nation = stage_folder(spark), t(spark, sf_dir, "nation")
        write(nation, path, form)
        return read(spark, path, form, nation.schema)

    fn.__name__ = f"op_scan_{form}_roundtrip"
    return fn


for _form in ("csv", "json", "orc"):
    op("SELECT * FROM nation")(_roundtrip(_form))


@op("SELECT l_returnflag, count(*) AS n FROM lineitem WHERE l_returnflag = 'R' GROUP BY 1")
def op_sink_partitioned(spark, sf_dir):
    path = stage_folder(spark)
    write(t(spark, sf_dir, "lineitem").select("l_orderkey", "l_returnflag"), path, by=["l_returnflag"])
    return spark.read.parquet(path).where("l_returnflag = 'R'").groupBy("l_returnflag").agg(F.count("*").alias("n"))


# Filters ---------------------------------------------------------------------


@op("SELECT count(*) FILTER (WHERE p_size = 10) AS eq, count(*) FILTER (WHERE p_size <> 10) AS ne, count(*) FILTER (WHERE p_size < 10) AS lt, count(*) FILTER (WHERE p_size <= 10) AS le, count(*) FILTER (WHERE p_size > 10) AS gt, count(*) FILTER (WHERE p_size >= 10) AS ge FROM part")
def op_filter_six_ops(spark, sf_dir):
    s = F.col("p_size")
    return t(spark, sf_dir, "part").agg(*[F.count_if(c).alias(n) for n, c in (("eq", s == 10), ("ne", s != 10), ("lt", s < 10), ("le", s <= 10), ("gt", s > 10), ("ge", s >= 10))])


@op("SELECT count(*) FILTER (WHERE quality = 1) AS n_true, count(*) FILTER (WHERE NOT quality = 1) AS n_false, count(*) FILTER (WHERE (quality = 1) IS NULL) AS n_null FROM documents LEFT JOIN labels USING (doc_id)")
def op_null_semantics(spark, sf_dir):
    test = F.col("quality") == 1
    both = t(spark, sf_dir, "documents").select("doc_id").join(t(spark, sf_dir, "labels"), "doc_id", "left")
    return both.agg(F.count_if(test).alias("n_true"), F.count_if(~test).alias("n_false"), F.count_if(test.isNull()).alias("n_null"))


@op("SELECT p_partkey FROM part WHERE p_name LIKE '%a%' AND regexp_matches(p_brand, '#[1-3]$') AND p_size BETWEEN 5 AND 40 AND p_type IN ('PROMO', 'ECONOMY')")
def op_filter_like_rlike_in_between(spark, sf_dir):
    part = t(spark, sf_dir, "part")
    return part.where(F.col("p_name").like("%a%") & F.col("p_brand").rlike("#[1-3]$") & F.col("p_size").between(5, 40) & F.col("p_type").isin("PROMO", "ECONOMY")).select("p_partkey")


@op("SELECT CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'medium' ELSE 'large' END AS class, count(*) AS n FROM part GROUP BY 1")
def op_case_when(spark, sf_dir):
    s = F.col("p_size")
    return t(spark, sf_dir, "part").groupBy(F.when(s < 10, "small").when(s < 30, "medium").otherwise("large").alias("class")).agg(F.count("*").alias("n"))


@op("SELECT doc_id, coalesce(quality, -1) AS quality, nullif(lang, 'en') AS other_lang FROM documents LEFT JOIN labels USING (doc_id)")
def op_coalesce_nullif(spark, sf_dir):
    both = t(spark, sf_dir, "documents").select("doc_id", "lang").join(t(spark, sf_dir, "labels"), "doc_id", "left")
    return both.select("doc_id", F.coalesce("quality", F.lit(-1)).alias("quality"), F.nullif("lang", F.lit("en")).alias("other_lang"))


# Joins -----------------------------------------------------------------------


def _docs_labels(kind):
    def fn(spark, sf_dir):
        return t(spark, sf_dir, "documents").select("doc_id", "lang").join(t(spark, sf_dir, "labels"), "doc_id", kind)

    fn.__name__ = f"op_join_{kind}"
    return fn


for _kind in ("inner", "left", "right", "full"):
    op(f"SELECT doc_id, lang, quality, toxic FROM documents {_kind.upper()} JOIN labels USING (doc_id)")(_docs_labels(_kind))


@op("SELECT doc_id, lang FROM documents SEMI JOIN labels USING (doc_id)")
def op_join_semi(spark, sf_dir):
    return t(spark, sf_dir, "documents").select("doc_id", "lang").join(t(spark, sf_dir, "labels"), "doc_id", "left_semi")


@op("SELECT doc_id, lang FROM documents ANTI JOIN labels USING (doc_id)")
def op_join_anti(spark, sf_dir):
    return t(spark, sf_dir, "documents").select("doc_id", "lang").join(t(spark, sf_dir, "labels"), "doc_id", "left_anti")


def _hinted(hint):
    def fn(spark, sf_dir):
        c, n = t(spark, sf_dir, "customer"), t(spark, sf_dir, "nation")
        return c.join(n.hint(hint), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))

    fn.__name__ = f"op_join_{hint}"
    return fn


for _hint in ("broadcast", "merge", "shuffle_hash"):
    op("SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")(_hinted(_hint))


@op("SELECT count(*) AS n FROM supplier JOIN customer ON s_acctbal < c_acctbal")
def op_join_theta(spark, sf_dir):
    return t(spark, sf_dir, "supplier").select("s_acctbal").join(t(spark, sf_dir, "customer").select("c_acctbal"), F.col("s_acctbal") < F.col("c_acctbal")).agg(F.count("*").alias("n"))


@op("SELECT a.r_name AS a, b.r_name AS b FROM region a CROSS JOIN region b")
def op_join_cross(spark, sf_dir):
    r = t(spark, sf_dir, "region")
    return r.select(F.col("r_name").alias("a")).crossJoin(r.select(F.col("r_name").alias("b")))


@op("SELECT band, count(*) AS n FROM orders JOIN (SELECT band, band * 20000.0 AS low, (band + 1) * 20000.0 AS high FROM range(0, 30) r(band)) ON o_totalprice >= low AND o_totalprice < high GROUP BY 1")
def op_join_range(spark, sf_dir):
    """Intervals of one width: the interval's number is an equi-join key, the bounds are then tested."""
    bands = spark.range(0, 30).select(F.col("id").alias("band"), (F.col("id") * 20000.0).alias("low"), ((F.col("id") + 1) * 20000.0).alias("high"))
    orders = t(spark, sf_dir, "orders").select("o_totalprice", F.floor(F.col("o_totalprice") / 20000.0).alias("band"))
    return orders.join(F.broadcast(bands), "band").where("o_totalprice >= low and o_totalprice < high").groupBy("band").agg(F.count("*").alias("n"))


@op("SELECT p.event_id AS purchase, s.event_id AS signup FROM events p JOIN events s ON p.user_id = s.user_id AND p.event_type = 'purchase' AND s.event_type = 'signup' AND p.ts BETWEEN s.ts AND s.ts + INTERVAL 24 HOUR")
def op_join_interval(spark, sf_dir):
    e = t(spark, sf_dir, "events")
    p = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase"), F.col("ts").alias("p_ts"))
    s = e.where("event_type = 'signup'").select("user_id", F.col("event_id").alias("signup"), F.col("ts").alias("s_ts"))
    return p.join(s, "user_id").where("p_ts between s_ts and s_ts + interval 24 hours").select("purchase", "signup")


@op("SELECT p.event_id AS purchase, v.ts AS view_ts FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT user_id, ts FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND p.ts >= v.ts")
def op_join_asof(spark, sf_dir):
    """Both sides in one pass by user and time; the latest view is carried forward."""
    e = t(spark, sf_dir, "events").where("event_type in ('purchase', 'view')")
    w = W.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "view", 0).otherwise(1)).rowsBetween(W.unboundedPreceding, 0)
    seen = e.withColumn("view_ts", F.last(F.when(F.col("event_type") == "view", F.col("ts")), ignorenulls=True).over(w))
    return seen.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "view_ts")


@op("SELECT l.l_orderkey AS orderkey, count(*) AS n FROM lineitem l JOIN lineitem r ON l.l_orderkey = r.l_orderkey AND l.l_linenumber < r.l_linenumber GROUP BY 1")
def op_join_self_lt(spark, sf_dir):
    li = t(spark, sf_dir, "lineitem")
    a, b = li.select(F.col("l_orderkey").alias("orderkey"), F.col("l_linenumber").alias("i")), li.select(F.col("l_orderkey").alias("orderkey"), F.col("l_linenumber").alias("j"))
    return a.join(b, "orderkey").where("i < j").groupBy("orderkey").agg(F.count("*").alias("n"))


@op("SELECT r_name, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1")
def op_join_multiway(spark, sf_dir):
    li, o, c, n, r = (t(spark, sf_dir, x) for x in ("lineitem", "orders", "customer", "nation", "region"))
    j = li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey"))
    j = j.join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey"))
    return j.groupBy("r_name").agg(F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))


# Aggregates ------------------------------------------------------------------


@op("SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity) AS quantity, round(avg(l_extendedprice), 4) AS price, min(l_tax) AS low, max(l_tax) AS high FROM lineitem GROUP BY ALL")
def op_agg_basic(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(
        F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"), F.round(F.avg("l_extendedprice"), 4).alias("price"), F.min("l_tax").alias("low"), F.max("l_tax").alias("high"))


@op("SELECT user_id, count(*) FILTER (WHERE event_type = 'purchase') AS purchases, count(*) FILTER (WHERE event_type = 'view') AS views FROM events GROUP BY 1")
def op_agg_filter(spark, sf_dir):
    kind = F.col("event_type")
    return t(spark, sf_dir, "events").groupBy("user_id").agg(F.count_if(kind == "purchase").alias("purchases"), F.count_if(kind == "view").alias("views"))


@op("SELECT user_id, count(*) AS n FROM events GROUP BY 1 HAVING count(*) >= 60")
def op_agg_having(spark, sf_dir):
    return t(spark, sf_dir, "events").groupBy("user_id").agg(F.count("*").alias("n")).where("n >= 60")


@op("SELECT l_partkey, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
def op_agg_distinct(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").groupBy("l_partkey").agg(F.count_distinct("l_suppkey").alias("suppliers"))


@op("SELECT l_returnflag, count(DISTINCT l_suppkey) AS suppliers, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY 1")
def op_agg_multi_distinct(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_suppkey").alias("suppliers"), F.count_distinct("l_partkey").alias("parts"))


@op("SELECT l_partkey, string_agg(DISTINCT CAST(l_suppkey AS VARCHAR), ',' ORDER BY CAST(l_suppkey AS VARCHAR)) AS suppliers FROM lineitem GROUP BY 1")
def op_agg_collect_sorted(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").groupBy("l_partkey").agg(F.array_join(F.sort_array(F.collect_set(F.col("l_suppkey").cast("string"))), ",").alias("suppliers"))


@op("SELECT p_brand, first(p_partkey ORDER BY p_retailprice DESC, p_partkey) AS dearest FROM part GROUP BY 1")
def op_agg_max_by(spark, sf_dir):
    return t(spark, sf_dir, "part").groupBy("p_brand").agg(F.max_by("p_partkey", F.struct("p_retailprice", -F.col("p_partkey"))).alias("dearest"))


@op("SELECT p_brand, round(avg(p_retailprice), 4) AS mean, round(stddev_samp(p_retailprice), 4) AS deviation FROM part GROUP BY 1")
def op_agg_stats(spark, sf_dir):
    return t(spark, sf_dir, "part").groupBy("p_brand").agg(F.round(F.avg("p_retailprice"), 4).alias("mean"), F.round(F.stddev_samp("p_retailprice"), 4).alias("deviation"))


@op("SELECT p_brand, round(quantile_cont(p_retailprice, 0.5), 4) AS median FROM part GROUP BY 1")
def op_agg_percentile(spark, sf_dir):
    return t(spark, sf_dir, "part").groupBy("p_brand").agg(F.round(F.percentile("p_retailprice", 0.5), 4).alias("median"))


@op("SELECT p_brand, first(p_type ORDER BY n DESC, p_type) AS mode_type FROM (SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY ALL) GROUP BY 1")
def op_agg_mode(spark, sf_dir):
    n = t(spark, sf_dir, "part").groupBy("p_brand", "p_type").agg(F.count("*").alias("n"))
    return n.groupBy("p_brand").agg(F.min(F.struct(-F.col("n"), F.col("p_type"))).alias("m")).select("p_brand", F.col("m.p_type").alias("mode_type"))


@op("SELECT o_custkey, bool_and(o_orderstatus = 'F') AS every_f, bool_or(o_orderstatus = 'F') AS any_f FROM orders GROUP BY 1")
def op_agg_bool(spark, sf_dir):
    f = F.col("o_orderstatus") == "F"
    return t(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.every(f).alias("every_f"), F.some(f).alias("any_f"))


@op("SELECT p_brand, bit_or(p_size) AS ored, bit_and(p_size) AS anded, bit_xor(p_size) AS xored FROM part GROUP BY 1")
def op_agg_bit(spark, sf_dir):
    return t(spark, sf_dir, "part").groupBy("p_brand").agg(F.bit_or("p_size").alias("ored"), F.bit_and("p_size").alias("anded"), F.bit_xor("p_size").alias("xored"))


@op()
def op_agg_approx(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.05).alias("estimate"), F.count_distinct("l_partkey").alias("exact"))




@op("SELECT o_orderstatus, o_orderpriority, count(*) AS n, grouping(o_orderstatus) * 2 + grouping(o_orderpriority) AS gid FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def op_cube(spark, sf_dir):
    return t(spark, sf_dir, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"), F.grouping_id().alias("gid"))


@op("SELECT o_orderstatus, o_orderpriority, count(*) AS n, grouping(o_orderstatus) * 2 + grouping(o_orderpriority) AS gid FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
def op_rollup(spark, sf_dir):
    return t(spark, sf_dir, "orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"), F.grouping_id().alias("gid"))


@op("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))")
def op_grouping_sets(spark, sf_dir):
    o = t(spark, sf_dir, "orders")
    s, p = F.col("o_orderstatus"), F.col("o_orderpriority")
    return o.groupingSets([[s], [p]], s, p).agg(F.count("*").alias("n"))


_KINDS = ["view", "click", "purchase", "signup"]


@op("SELECT user_id, " + ", ".join(f"nullif(count(*) FILTER (WHERE event_type = '{k}'), 0) AS \"{k}\"" for k in _KINDS) + " FROM events GROUP BY 1")
def op_pivot(spark, sf_dir):
    return t(spark, sf_dir, "events").groupBy("user_id").pivot("event_type", _KINDS).agg(F.count("event_id"))


@op("SELECT p_partkey, attr, value FROM (SELECT p_partkey, p_name, p_brand, p_type FROM part) UNPIVOT (value FOR attr IN (p_name, p_brand, p_type))")
def op_unpivot(spark, sf_dir):
    return t(spark, sf_dir, "part").unpivot("p_partkey", ["p_name", "p_brand", "p_type"], "attr", "value")


# Windows ---------------------------------------------------------------------

_W = "PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey"


def _by_customer():
    return W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")


@op(f"SELECT o_orderkey, row_number() OVER ({_W}) AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderstatus) AS rk, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderstatus) AS dr, round(percent_rank() OVER ({_W}), 6) AS pr FROM orders")
def op_win_rank(spark, sf_dir):
    status = W.partitionBy("o_custkey").orderBy("o_orderstatus")
    return t(spark, sf_dir, "orders").select("o_orderkey", F.row_number().over(_by_customer()).alias("rn"), F.rank().over(status).alias("rk"), F.dense_rank().over(status).alias("dr"), F.round(F.percent_rank().over(_by_customer()), 6).alias("pr"))


@op(f"SELECT o_orderkey, ntile(3) OVER ({_W}) AS third FROM orders")
def op_win_ntile(spark, sf_dir):
    return t(spark, sf_dir, "orders").select("o_orderkey", F.ntile(3).over(_by_customer()).alias("third"))


@op(f"SELECT o_orderkey, lag(o_orderkey) OVER ({_W}) AS before, lead(o_orderkey) OVER ({_W}) AS after FROM orders")
def op_win_lag(spark, sf_dir):
    return t(spark, sf_dir, "orders").select("o_orderkey", F.lag("o_orderkey").over(_by_customer()).alias("before"), F.lead("o_orderkey").over(_by_customer()).alias("after"))


@op(f"SELECT o_orderkey, round(sum(o_totalprice) OVER ({_W} ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 2) AS moving FROM orders")
def op_win_rows(spark, sf_dir):
    return t(spark, sf_dir, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(_by_customer().rowsBetween(-2, 0)), 2).alias("moving"))


@op("SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY date_diff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE)) RANGE BETWEEN 90 PRECEDING AND CURRENT ROW) AS recent FROM orders")
def op_win_range(spark, sf_dir):
    day = F.datediff(F.to_date("o_orderdate"), F.lit("1990-01-01").cast("date"))
    return t(spark, sf_dir, "orders").withColumn("day", day).select("o_orderkey", F.count("*").over(W.partitionBy("o_custkey").orderBy("day").rangeBetween(-90, 0)).alias("recent"))


@op(f"SELECT o_orderkey, first_value(o_orderkey) OVER ({_W}) AS first_order, last_value(o_orderkey) OVER ({_W} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last_order FROM orders")
def op_win_first_last(spark, sf_dir):
    return t(spark, sf_dir, "orders").select("o_orderkey", F.first("o_orderkey").over(_by_customer()).alias("first_order"), F.last("o_orderkey").over(_by_customer().rowsBetween(W.unboundedPreceding, W.unboundedFollowing)).alias("last_order"))


# Order and sets --------------------------------------------------------------


@op("SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 20")
def op_topk(spark, sf_dir):
    return t(spark, sf_dir, "part").select("p_partkey", "p_retailprice").orderBy(F.desc("p_retailprice"), "p_partkey").limit(20)


@op("SELECT p_brand, p_partkey FROM part QUALIFY row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) <= 3")
def op_topk_group(spark, sf_dir):
    w = W.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")
    return t(spark, sf_dir, "part").withColumn("rn", F.row_number().over(w)).where("rn <= 3").select("p_brand", "p_partkey")


@op("SELECT doc_id, quality FROM documents LEFT JOIN labels USING (doc_id) ORDER BY quality NULLS FIRST, doc_id LIMIT 25")
def op_sort_nulls(spark, sf_dir):
    both = t(spark, sf_dir, "documents").select("doc_id").join(t(spark, sf_dir, "labels"), "doc_id", "left")
    return both.select("doc_id", "quality").orderBy(F.asc_nulls_first("quality"), "doc_id").limit(25)


@op("SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 10 OFFSET 20")
def op_limit_offset(spark, sf_dir):
    return t(spark, sf_dir, "orders").select("o_orderkey").orderBy("o_orderkey").offset(20).limit(10)


def _keys(spark, sf_dir):
    """Nations of customers in credit, and of suppliers in debt."""
    credit = t(spark, sf_dir, "customer").where("c_acctbal > 0").select(F.col("c_nationkey").alias("k"))
    return credit, t(spark, sf_dir, "supplier").where("s_acctbal < 0").select(F.col("s_nationkey").alias("k"))


_C, _S = "SELECT c_nationkey AS k FROM customer WHERE c_acctbal > 0", "SELECT s_nationkey AS k FROM supplier WHERE s_acctbal < 0"


@op(f"{_C} UNION {_S}")
def op_union(spark, sf_dir):
    a, b = _keys(spark, sf_dir)
    return a.union(b).distinct()


@op(f"SELECT k, count(*) AS n FROM ({_C} UNION ALL {_S}) GROUP BY 1")
def op_union_all(spark, sf_dir):
    a, b = _keys(spark, sf_dir)
    return a.unionByName(b).groupBy("k").agg(F.count("*").alias("n"))


@op(f"{_C} INTERSECT {_S}")
def op_intersect(spark, sf_dir):
    a, b = _keys(spark, sf_dir)
    return a.intersect(b)


@op(f"{_C} EXCEPT {_S}")
def op_except(spark, sf_dir):
    a, b = _keys(spark, sf_dir)
    return a.subtract(b)


@op(f"SELECT k, count(*) AS n FROM ({_C} EXCEPT ALL {_S}) GROUP BY 1")
def op_except_all(spark, sf_dir):
    a, b = _keys(spark, sf_dir)
    return a.exceptAll(b).groupBy("k").agg(F.count("*").alias("n"))


# Functions -------------------------------------------------------------------


@op("SELECT p_partkey, upper(p_name) AS up, lower(p_brand) AS low, trim('  ' || p_type || ' ') AS trimmed, length(p_name) AS n FROM part")
def op_str_case_trim(spark, sf_dir):
    return t(spark, sf_dir, "part").select("p_partkey", F.upper("p_name").alias("up"), F.lower("p_brand").alias("low"), F.trim(F.concat(F.lit("  "), "p_type", F.lit(" "))).alias("trimmed"), F.length("p_name").cast("long").alias("n"))


@op("SELECT page_id, regexp_extract(url, '://([^/]+)', 1) AS host, regexp_replace(url, '[0-9]+', '#', 'g') AS masked FROM pages")
def op_str_regexp(spark, sf_dir):
    return t(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", "://([^/]+)", 1).alias("host"), F.regexp_replace("url", "[0-9]+", "#").alias("masked"))


@op("SELECT token, count(*) AS n FROM (SELECT unnest(string_split(p_name, ' ')) AS token FROM part) GROUP BY 1")
def op_str_split_tokens(spark, sf_dir):
    return t(spark, sf_dir, "part").select(F.explode(F.split("p_name", " ")).alias("token")).groupBy("token").agg(F.count("*").alias("n"))


@op("SELECT a.n_name AS a, b.n_name AS b, levenshtein(a.n_name, b.n_name) AS d FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey")
def op_str_levenshtein(spark, sf_dir):
    n = t(spark, sf_dir, "nation")
    a, b = n.select(F.col("n_nationkey").alias("i"), F.col("n_name").alias("a")), n.select(F.col("n_nationkey").alias("j"), F.col("n_name").alias("b"))
    return a.join(F.broadcast(b), F.col("i") < F.col("j")).select("a", "b", F.levenshtein("a", "b").cast("long").alias("d"))


@op("SELECT p_partkey, lpad(CAST(p_size AS VARCHAR), 5, '0') AS padded, concat_ws('/', p_brand, p_type) AS joined, substr(p_name, 2, 3) AS part FROM part")
def op_str_pad_concat(spark, sf_dir):
    return t(spark, sf_dir, "part").select("p_partkey", F.lpad(F.col("p_size").cast("string"), 5, "0").alias("padded"), F.concat_ws("/", "p_brand", "p_type").alias("joined"), F.substring("p_name", 2, 3).alias("part"))


@op("SELECT doc_id, md5(text) AS m, sha256(text) AS s FROM documents")
def op_str_md5(spark, sf_dir):
    return t(spark, sf_dir, "documents").select("doc_id", F.md5("text").alias("m"), F.sha2("text", 256).alias("s"))


@op("SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, count(*) AS n FROM orders GROUP BY ALL")
def op_date_parts(spark, sf_dir):
    return t(spark, sf_dir, "orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count("*").alias("n"))


@op("SELECT date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE)) AS days, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def op_date_diff(spark, sf_dir):
    j = t(spark, sf_dir, "lineitem").join(t(spark, sf_dir, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    return j.groupBy(F.datediff(F.to_date("l_shipdate"), F.to_date("o_orderdate")).cast("long").alias("days")).agg(F.count("*").alias("n"))


@op("SELECT date_trunc('hour', ts) AS hour, count(*) AS n FROM events GROUP BY 1")
def op_date_trunc(spark, sf_dir):
    return t(spark, sf_dir, "events").groupBy(F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("hour")).agg(F.count("*").alias("n"))


@op("SELECT o_orderkey, CAST(CAST(o_orderdate + INTERVAL 1 MONTH AS DATE) AS VARCHAR) AS due FROM orders")
def op_date_add_interval(spark, sf_dir):
    return t(spark, sf_dir, "orders").select("o_orderkey", F.add_months(F.to_date("o_orderdate"), 1).cast("string").alias("due"))


@op("SELECT p_partkey, round(sqrt(p_retailprice), 4) AS root, round(ln(p_retailprice), 4) AS logged, p_partkey % 7 AS rest, greatest(p_size, 25) AS high, abs(p_size - 25) AS gap, round(pow(p_size, 2), 1) AS squared FROM part")
def op_math(spark, sf_dir):
    return t(spark, sf_dir, "part").select("p_partkey", F.round(F.sqrt("p_retailprice"), 4).alias("root"), F.round(F.log("p_retailprice"), 4).alias("logged"), (F.col("p_partkey") % 7).alias("rest"), F.greatest("p_size", F.lit(25)).alias("high"), F.abs(F.col("p_size") - 25).alias("gap"), F.round(F.pow("p_size", F.lit(2)), 1).alias("squared"))


_PARTS = "(SELECT l_orderkey, list(DISTINCT l_partkey) AS p FROM lineitem GROUP BY 1)"


@op(f"SELECT count(*) AS n FROM {_PARTS} a JOIN {_PARTS} b ON a.l_orderkey + 1 = b.l_orderkey AND list_has_any(a.p, b.p)")
def op_array_overlap(spark, sf_dir):
    p = t(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.collect_set("l_partkey").alias("p"))
    a, b = p.select((F.col("l_orderkey") + 1).alias("k"), F.col("p").alias("a")), p.select(F.col("l_orderkey").alias("k"), F.col("p").alias("b"))
    return a.join(b, "k").where(F.arrays_overlap("a", "b")).agg(F.count("*").alias("n"))


_TOK = "list_distinct(string_split(lower(p_name), ' '))"


@op(f"SELECT p_partkey, len(list_intersect({_TOK}, ['red', 'blue', 'green'])) AS common, len(list_distinct(list_concat({_TOK}, ['red']))) AS united FROM part")
def op_array_setops(spark, sf_dir):
    words = F.array_distinct(F.split(F.lower("p_name"), " "))
    colours = F.array(*[F.lit(c) for c in ("red", "blue", "green")])
    return t(spark, sf_dir, "part").select("p_partkey", F.size(F.array_intersect(words, colours)).cast("long").alias("common"), F.size(F.array_union(words, F.array(F.lit("red")))).cast("long").alias("united"))


@op("SELECT vec_id, round(list_sum(list_transform(CAST(embedding AS DOUBLE[]), lambda x: x * x)), 5) AS square, len(list_filter(embedding, lambda x: x > 0)) AS positive FROM embeddings")
def op_array_higher_order(spark, sf_dir):
    square = F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, x: a + x)
    return t(spark, sf_dir, "embeddings").select("vec_id", F.round(square, 5).alias("square"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"))


@op("SELECT p_partkey, i - 1 AS place, string_split(p_name, ' ')[i] AS word FROM part, range(1, 20) r(i) WHERE i <= len(string_split(p_name, ' '))")
def op_array_explode_pos(spark, sf_dir):
    return t(spark, sf_dir, "part").select("p_partkey", F.posexplode(F.split("p_name", " ")).alias("place", "word")).withColumn("place", F.col("place").cast("long"))


@op("SELECT p_partkey, array_to_string(list_sort(string_split(p_name, ' '))[1:2], ' ') AS firsts FROM part")
def op_array_sort_slice(spark, sf_dir):
    return t(spark, sf_dir, "part").select("p_partkey", F.array_join(F.slice(F.sort_array(F.split("p_name", " ")), 1, 2), " ").alias("firsts"))


@op("SELECT a.vec_id AS a, round(list_dot_product(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 5) AS dot FROM embeddings a JOIN embeddings b ON a.vec_id + 1 = b.vec_id")
def op_array_zip_dot(spark, sf_dir):
    e = t(spark, sf_dir, "embeddings")
    a, b = e.select((F.col("vec_id") + 1).alias("k"), F.col("vec_id").alias("a"), F.col("embedding").alias("u")), e.select(F.col("vec_id").alias("k"), F.col("embedding").alias("v"))
    dot = F.aggregate(F.zip_with("u", "v", lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)
    return a.join(b, "k").select("a", F.round(dot, 5).alias("dot"))


@op("SELECT p_partkey, map_extract(m, 'brand')[1] AS brand, cardinality(m) AS n FROM (SELECT p_partkey, MAP {'brand': p_brand, 'type': p_type} AS m FROM part)")
def op_map(spark, sf_dir):
    m = F.create_map(F.lit("brand"), "p_brand", F.lit("type"), "p_type")
    return t(spark, sf_dir, "part").select("p_partkey", m.alias("m")).select("p_partkey", F.element_at("m", "brand").alias("brand"), F.size("m").cast("long").alias("n"))


@op("SELECT p_partkey, s.brand AS brand, s.size + 1 AS larger FROM (SELECT p_partkey, {'brand': p_brand, 'size': p_size} AS s FROM part)")
def op_struct(spark, sf_dir):
    s = F.struct(F.col("p_brand").alias("brand"), F.col("p_size").alias("size"))
    return t(spark, sf_dir, "part").select("p_partkey", s.alias("s")).select("p_partkey", "s.brand", (F.col("s.size") + 1).alias("larger"))


@op("SELECT event_type, CAST(sum(CAST(json_extract(props, '$.k') AS BIGINT)) AS BIGINT) AS total FROM events GROUP BY 1")
def op_json(spark, sf_dir):
    return t(spark, sf_dir, "events").groupBy("event_type").agg(F.sum(F.from_json("props", "k long")["k"]).alias("total"))


# SQL front end ---------------------------------------------------------------


def _sql(name: str, text: str, tables: tuple[str, ...]):
    """The same statement in both engines, over temporary views with names of their own."""
    def fn(spark, sf_dir):
        own = {x: f"{x}_{uuid.uuid4().hex[:8]}" for x in tables}
        for x, view in own.items():
            t(spark, sf_dir, x).createOrReplaceTempView(view)
        here = text
        for x, view in own.items():
            here = here.replace("{" + x + "}", view)
        return spark.sql(here)

    fn.__name__ = name
    plain = text
    for x in tables:
        plain = plain.replace("{" + x + "}", x)
    op(plain)(fn)


_sql("op_cte", "WITH big AS (SELECT o_custkey, count(*) AS n FROM {orders} GROUP BY o_custkey) SELECT n, count(*) AS customers FROM big GROUP BY n", ("orders",))
_sql("op_subquery_scalar", "SELECT p_partkey FROM {part} WHERE p_retailprice > (SELECT avg(p_retailprice) FROM {part})", ("part",))
_sql("op_subquery_exists", "SELECT c_custkey FROM {customer} c WHERE EXISTS (SELECT 1 FROM {orders} o WHERE o.o_custkey = c.c_custkey AND o.o_orderstatus = 'P')", ("customer", "orders"))
_sql("op_subquery_in", "SELECT s_suppkey FROM {supplier} WHERE s_nationkey IN (SELECT n_nationkey FROM {nation} WHERE n_regionkey = 1)", ("supplier", "nation"))
_sql("op_lateral", "SELECT c_custkey, x.n FROM {customer} c, LATERAL (SELECT count(*) AS n FROM {orders} o WHERE o.o_custkey = c.c_custkey) x", ("customer", "orders"))
_sql("op_sql_view", "SELECT l.p_partkey AS x, r.p_partkey AS y FROM {part} l JOIN {part} r ON l.p_name = r.p_name AND l.p_brand = r.p_brand AND l.p_type = r.p_type AND l.p_partkey < r.p_partkey", ("part",))


# Python functions ------------------------------------------------------------

_JACCARD = "SELECT a.n_nationkey AS a, b.n_nationkey AS b, round(CAST(len(list_intersect(string_split(lower(a.n_name), '_'), string_split(lower(b.n_name), '_'))) AS DOUBLE) / len(list_distinct(list_concat(string_split(lower(a.n_name), '_'), string_split(lower(b.n_name), '_')))), 6) AS j FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey"


def _name_pairs(spark, sf_dir):
    n = t(spark, sf_dir, "nation")
    a, b = n.select(F.col("n_nationkey").alias("a"), F.col("n_name").alias("s")), n.select(F.col("n_nationkey").alias("b"), F.col("n_name").alias("u"))
    return a.join(F.broadcast(b), F.col("a") < F.col("b"))


def _overlap(s: str, u: str) -> float:
    x, y = set(s.lower().split("_")), set(u.lower().split("_"))
    return round(len(x & y) / len(x | y), 6)


@op(_JACCARD)
def op_udf_scalar(spark, sf_dir):
    return _name_pairs(spark, sf_dir).select("a", "b", F.udf(_overlap, "double")("s", "u").alias("j"))


@op(_JACCARD)
def op_udf_vectorised(spark, sf_dir):
    def batch(s: pd.Series, u: pd.Series) -> pd.Series:
        return pd.Series([_overlap(a, b) for a, b in zip(s, u, strict=True)])

    return _name_pairs(spark, sf_dir).select("a", "b", F.pandas_udf(batch, "double")("s", "u").alias("j"))


@op("SELECT p_brand, round(median(p_retailprice), 4) AS mid FROM part GROUP BY 1")
def op_udaf(spark, sf_dir):
    def mid(v: pd.Series) -> float:
        return round(float(v.median()), 4)

    return t(spark, sf_dir, "part").groupBy("p_brand").agg(F.pandas_udf(mid, "double", F.PandasUDFType.GROUPED_AGG)("p_retailprice").alias("mid"))


@op("SELECT p_partkey, i AS step, substr(p_name, 1, i) AS prefix FROM part, range(1, 4) r(i)")
def op_udtf(spark, sf_dir):
    class Prefixes:
        def eval(self, key: int, name: str) -> Iterator[tuple]:
            for i in range(1, 4):
                yield key, i, name[:i]

    name = f"prefixes_{uuid.uuid4().hex[:8]}"
    spark.udtf.register(name, F.udtf(Prefixes, returnType="p_partkey: bigint, step: bigint, prefix: string"))
    view = f"part_{uuid.uuid4().hex[:8]}"
    t(spark, sf_dir, "part").select("p_partkey", "p_name").createOrReplaceTempView(view)
    return spark.sql(f"SELECT x.* FROM {view} p, LATERAL {name}(p.p_partkey, p.p_name) x")


@op("SELECT doc_id, len(string_split(text, ' ')) AS n_words FROM documents")
def op_map_in_pandas(spark, sf_dir):
    def count(batches):
        for pdf in batches:
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "n_words": pdf["text"].str.count(" ") + 1})

    return t(spark, sf_dir, "documents").select("doc_id", "text").mapInPandas(count, "doc_id long, n_words long")


@op("SELECT coalesce(a.k, b.k) AS k, coalesce(x, 0) AS customers, coalesce(y, 0) AS suppliers FROM (SELECT c_nationkey AS k, count(*) AS x FROM customer GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS y FROM supplier GROUP BY 1) b ON a.k = b.k")
def op_cogroup(spark, sf_dir):
    def both(key, a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"k": [key[0]], "customers": [len(a)], "suppliers": [len(b)]})

    c = t(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k")).groupBy("k")
    s = t(spark, sf_dir, "supplier").select(F.col("s_nationkey").alias("k")).groupBy("k")
    return c.cogroup(s).applyInPandas(both, "k int, customers long, suppliers long")


@op("SELECT o_orderkey FROM orders WHERE (o_orderkey * 7919 + 13) % 100 < 10")
def op_sample_deterministic(spark, sf_dir):
    return t(spark, sf_dir, "orders").where(F.pmod(F.col("o_orderkey") * 7919 + 13, F.lit(100)) < 10).select("o_orderkey")


@op()
def op_sample_random(spark, sf_dir):
    return t(spark, sf_dir, "orders").sample(0.1, seed=5).agg(F.count("*").alias("n"))


@op()
def op_similarity_builtin(spark, sf_dir):
    """The built-in word Jaccard that the vectorised functions stand beside."""
    pairs = _name_pairs(spark, sf_dir).select("a", "b", tokens(F.col("s")).alias("s"), tokens(F.col("u")).alias("u"))
    return pairs.select("a", "b", jaccard(F.col("s"), F.col("u")).alias("j"))


@op("SELECT c_custkey AS src, 'customer_nation' AS elabel, c_nationkey AS dst FROM customer")
def op_source_edgelist(spark, sf_dir):
    """Edges of the given customers as lines of text, read back as an edge list."""
    path = stage_folder(spark)
    write(t(spark, sf_dir, "customer").select(F.concat_ws(" ", "c_custkey", F.lit("customer_nation"), "c_nationkey").alias("value")), path, "text")
    return edge_lists(spark, path)


@op("SELECT c_nationkey, count(*) AS n FROM customer JOIN orders ON o_custkey = c_custkey GROUP BY 1")
def op_sink_bucketed(spark, sf_dir):
    """Both sides bucketed by the join key: the join reads buckets side by side, without a shuffle."""
    from ..sources.sinks import write_bucketed

    tag = uuid.uuid4().hex[:8]
    write_bucketed(t(spark, sf_dir, "customer").select("c_custkey", "c_nationkey"), f"customers_{tag}", "c_custkey", 8)
    write_bucketed(t(spark, sf_dir, "orders").select("o_custkey", "o_orderkey"), f"orders_{tag}", "o_custkey", 8)
    joined = spark.table(f"customers_{tag}").join(spark.table(f"orders_{tag}"), F.col("c_custkey") == F.col("o_custkey"))
    return joined.groupBy("c_nationkey").agg(F.count("*").alias("n"))


