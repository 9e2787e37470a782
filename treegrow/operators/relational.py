"""Relational operators a user of the tree engine needs, each with the same query in SQL."""

from __future__ import annotations

import os
import uuid
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from urllib.parse import urlparse

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, InputPartition, WriterCommitMessage

from treegrow.session import shared_dir
from treegrow.sources.tables import NAMES, load

Query = Callable[[SparkSession, str], DataFrame]
REGISTRY: dict[str, tuple[Query, str | None]] = {}


class Tables:
    """Tables of one folder by attribute, read when named."""

    def __init__(self, spark: SparkSession, sf: str):
        self._spark, self._sf = spark, sf

    def __getattr__(self, name: str) -> DataFrame:
        return load(self._spark, self._sf, name)


def op(name: str, f: Callable[[Tables], DataFrame], sql: str | None) -> None:
    REGISTRY[name] = (lambda spark, sf: f(Tables(spark, sf)), sql)


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        REGISTRY[name] = (f, sql)
        return f

    return add


cents = lambda c: F.round(F.col(c) * 100).cast("long")
CENTS = "cast(round({} * 100) AS BIGINT)"

# sources and sinks
op("op_scan_pruned", lambda t: t.lineitem.where("l_quantity > 45").select("l_orderkey", "l_quantity"), "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 45")


@query("op_format_roundtrip", "SELECT f AS format, n_nationkey, n_name, n_regionkey FROM nation, (SELECT unnest(['csv', 'json', 'orc']) AS f)")
def _formats(spark, sf):
    nation, out = load(spark, sf, "nation"), None
    for f in ("csv", "json", "orc"):
        at = f"{shared_dir(spark)}/nation-{f}"
        w = nation.write.mode("overwrite").format(f)
        (w.option("header", True) if f == "csv" else w).save(at)
        back = spark.read.format(f).schema(nation.schema).option("header", True).load(at).select(F.lit(f).alias("format"), "n_nationkey", "n_name", "n_regionkey")
        out = back if out is None else out.unionAll(back)
    return out


@query("op_views", " UNION ALL ".join(f"SELECT '{n}' AS name, count(*) AS n FROM {n}" for n in NAMES))
def _views(spark, sf):
    out = None
    for n in NAMES:
        load(spark, sf, n).createOrReplaceTempView(n)
        one = spark.sql(f"SELECT '{n}' AS name, count(*) AS n FROM {n}")
        out = one if out is None else out.unionAll(one)
    return out


@query("op_partitioned_sink", "SELECT o_orderkey, o_totalprice FROM orders WHERE o_orderstatus = 'F'")
def _partitioned(spark, sf):
    at = f"{shared_dir(spark)}/orders-by-status"
    load(spark, sf, "orders").write.mode("overwrite").partitionBy("o_orderstatus").parquet(at)
    return spark.read.parquet(at).where("o_orderstatus = 'F'").select("o_orderkey", "o_totalprice")


@query("op_bucketed", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey")
def _bucketed(spark, sf):
    """A bucketed table answers a grouping on its key without a shuffle."""
    spark.sql("DROP TABLE IF EXISTS treegrow_orders_bucketed")
    load(spark, sf, "orders").write.mode("overwrite").bucketBy(8, "o_custkey").option("path", f"{shared_dir(spark)}/orders-bucketed").saveAsTable("treegrow_orders_bucketed")
    return spark.table("treegrow_orders_bucketed").groupBy("o_custkey").agg(F.count("*").alias("n"))


# predicates
op("op_filter_lt", lambda t: t.lineitem.where("l_extendedprice < 2000").select("l_orderkey", "l_extendedprice"), "SELECT l_orderkey, l_extendedprice FROM lineitem WHERE l_extendedprice < 2000")
op("op_filter_in", lambda t: t.part.where(F.col("p_type").isin("ECONOMY", "PROMO")).select("p_partkey", "p_type"), "SELECT p_partkey, p_type FROM part WHERE p_type IN ('ECONOMY', 'PROMO')")
op("op_filter_between", lambda t: t.lineitem.where(F.col("l_discount").between(0.03, 0.05)).agg(F.count("*").alias("n")), "SELECT count(*) AS n FROM lineitem WHERE l_discount BETWEEN 0.03::DOUBLE AND 0.05::DOUBLE")
op("op_filter_like", lambda t: t.part.where(F.col("p_name").like("%ring%")).select("p_partkey", "p_name"), "SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%ring%'")
op("op_filter_null", lambda t: t.documents.join(t.labels, "doc_id", "left").where(F.col("toxic").isNull()).select("doc_id"), "SELECT d.doc_id FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id WHERE toxic IS NULL")
op("op_filter_bool", lambda t: t.customer.where(((F.col("c_acctbal") < 0) | (F.col("c_nationkey") == 3)) & ~F.col("c_mktsegment").isin("BUILDING")).select("c_custkey"), "SELECT c_custkey FROM customer WHERE (c_acctbal < 0 OR c_nationkey = 3) AND NOT c_mktsegment = 'BUILDING'")

# joins
_REVENUE = f"SELECT r_name, sum({CENTS.format('l_extendedprice')})::BIGINT AS cents, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name"


def _revenue(hint: str):
    def f(t: Tables) -> DataFrame:
        j = t.lineitem.join(t.orders.hint(hint), F.col("l_orderkey") == F.col("o_orderkey")).join(t.customer.hint(hint), F.col("o_custkey") == F.col("c_custkey"))
        j = j.join(t.nation, F.col("c_nationkey") == F.col("n_nationkey")).join(t.region, F.col("n_regionkey") == F.col("r_regionkey"))
        return j.groupBy("r_name").agg(F.sum(cents("l_extendedprice")).alias("cents"), F.count("*").alias("n"))

    return f


op("op_join_auto", lambda t: _revenue("REBALANCE")(t), _REVENUE)
op("op_join_shuffle_hash", _revenue("SHUFFLE_HASH"), _REVENUE)
op("op_join_merge", _revenue("MERGE"), _REVENUE)
op("op_join_broadcast", lambda t: t.customer.join(F.broadcast(t.nation), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n")), "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
op("op_semi", lambda t: t.customer.join(t.orders, F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)")
op("op_anti", lambda t: t.customer.join(t.orders, F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey"), "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
for _k, _how in (("op_left", "left"), ("op_right", "right"), ("op_full", "full")):
    op(_k, (lambda how: lambda t: t.documents.where("n_chars < 2000").select("doc_id", "lang").join(t.labels, "doc_id", how).groupBy("lang", "toxic").agg(F.count("*").alias("n")))(_how), f"SELECT lang, toxic, count(*) AS n FROM (SELECT doc_id, lang FROM documents WHERE n_chars < 2000) d {_how} JOIN labels l USING (doc_id) GROUP BY ALL")
op("op_cross", lambda t: t.region.alias("a").crossJoin(t.region.alias("b")).select(F.col("a.r_name").alias("x"), F.col("b.r_name").alias("y")), "SELECT a.r_name AS x, b.r_name AS y FROM region a, region b")


@query("op_theta_range", f"SELECT b.range AS band, count(*) AS n FROM lineitem JOIN range(0, 11) b ON l_extendedprice >= b.range * 10000 AND l_extendedprice < (b.range + 1) * 10000 GROUP BY 1")
def _theta(spark, sf):
    """A range join as an equi-join on the band that the value falls in."""
    bands = spark.range(11).select(F.col("id").alias("band"))
    rows = load(spark, sf, "lineitem").select(F.floor(F.col("l_extendedprice") / 10000).cast("long").alias("band"))
    return rows.join(F.broadcast(bands), "band").groupBy("band").agg(F.count("*").alias("n"))


op("op_asof", lambda t: t.events.select("event_id", "event_type", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)).alias("purchase_id")).where("event_type <> 'purchase' and purchase_id is not null").select("event_id", "purchase_id"),
   "SELECT event_id, purchase_id FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS purchase_id FROM events) WHERE event_type <> 'purchase' AND purchase_id IS NOT NULL")


@query("op_interval", "SELECT a.event_id AS x, b.event_id AS y FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def _interval(spark, sf):
    """Events of a user within an hour: hour buckets make it an equi-join, each event looks at its own and the next."""
    e = load(spark, sf, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    hour = 3_600_000_000
    a = e.select(F.col("event_id").alias("x"), "user_id", F.col("us").alias("u1"), F.explode(F.array(F.floor(F.col("us") / hour), F.floor(F.col("us") / hour) + 1)).alias("h"))
    b = e.select(F.col("event_id").alias("y"), "user_id", F.col("us").alias("u2"), F.floor(F.col("us") / hour).alias("h"))
    return a.join(b, ["user_id", "h"]).where(f"u2 > u1 and u2 <= u1 + {hour}").select("x", "y")


op("op_self_sibling", lambda t: t.nation.alias("a").join(t.nation.alias("b"), F.expr("a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")).select(F.col("a.n_nationkey").alias("x"), F.col("b.n_nationkey").alias("y")), "SELECT a.n_nationkey AS x, b.n_nationkey AS y FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")

# aggregates
_CLASS = "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ALL"
op("op_hash_agg", lambda t: t.lineitem.groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")), _CLASS)
op("op_sort_agg", lambda t: t.lineitem.groupBy("l_suppkey").agg(F.min("l_returnflag").alias("lo"), F.max("l_returnflag").alias("hi")), "SELECT l_suppkey, min(l_returnflag) AS lo, max(l_returnflag) AS hi FROM lineitem GROUP BY 1")
op("op_distinct", lambda t: t.lineitem.groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("n")), "SELECT l_returnflag, count(DISTINCT l_partkey) AS n FROM lineitem GROUP BY 1")
op("op_filtered_agg", lambda t: t.lineitem.groupBy("l_returnflag").agg(F.count_if(F.col("l_discount") > 0.05).alias("n"), F.sum(F.when(F.col("l_tax") == 0, 1)).alias("untaxed")), "SELECT l_returnflag, count(*) FILTER (l_discount > 0.05::DOUBLE) AS n, sum(1) FILTER (l_tax = 0)::BIGINT AS untaxed FROM lineitem GROUP BY 1")
op("op_having", lambda t: t.orders.groupBy("o_custkey").agg(F.count("*").alias("n")).where("n > 12"), "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) > 12")
op("op_approx_distinct", lambda t: t.lineitem.agg(F.approx_count_distinct("l_partkey", 0.02).alias("n")), None)
op("op_percentile_approx", lambda t: t.lineitem.agg(F.percentile_approx("l_extendedprice", F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75)), 10000).alias("q")).select(F.explode("q").alias("q")), None)
op("op_grouping_sets", lambda t: t.lineitem.groupingSets([["l_returnflag"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n")), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
op("op_rollup", lambda t: t.nation.join(t.region, F.col("n_regionkey") == F.col("r_regionkey")).rollup("r_name", "n_name").agg(F.count("*").alias("n"), F.grouping_id().alias("g")), "SELECT r_name, n_name, count(*) AS n, grouping(r_name, n_name) AS g FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
op("op_cube", lambda t: t.lineitem.cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
op("op_pivot_matrix", lambda t: t.orders.groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count().na.fill(0), "SELECT o_orderpriority, " + ", ".join(f"count(*) FILTER (o_orderstatus = '{s}') AS \"{s}\"" for s in "FOP") + " FROM orders GROUP BY 1")
op("op_min_by", lambda t: t.orders.groupBy("o_custkey").agg(F.min_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("k")), "SELECT o_custkey, arg_min(o_orderkey, (o_totalprice, o_orderkey)) AS k FROM orders GROUP BY 1")
op("op_collect_set", lambda t: t.customer.groupBy("c_nationkey").agg(F.array_join(F.sort_array(F.collect_set("c_mktsegment")), ",").alias("s")), "SELECT c_nationkey, string_agg(DISTINCT c_mktsegment, ',' ORDER BY c_mktsegment) AS s FROM customer GROUP BY 1")
op("op_count_if", lambda t: t.events.groupBy("event_type").agg(F.count_if(F.col("value") > 100).alias("n")), "SELECT event_type, count(*) FILTER (value > 100) AS n FROM events GROUP BY 1")
op("op_bitmap_count", lambda t: t.orders.groupBy(F.expr("bitmap_bucket_number(o_custkey)").alias("b")).agg(F.expr("bitmap_count(bitmap_construct_agg(bitmap_bit_position(o_custkey)))").alias("n")).agg(F.sum("n").alias("n")), "SELECT count(DISTINCT o_custkey) AS n FROM orders")

# windows
_cust = lambda: Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey")
_W = "OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey"
op("op_rank_family", lambda t: t.lineitem.select("l_orderkey", "l_extendedprice", "l_partkey", *(f().over(Window.partitionBy("l_orderkey").orderBy("l_quantity")).alias(n) for f, n in ((F.rank, "r"), (F.dense_rank, "d")))), "SELECT l_orderkey, l_extendedprice, l_partkey, rank() OVER w AS r, dense_rank() OVER w AS d FROM lineitem WINDOW w AS (PARTITION BY l_orderkey ORDER BY l_quantity)")
op("op_row_number", lambda t: t.orders.select("o_orderkey", F.row_number().over(_cust()).alias("n")), f"SELECT o_orderkey, row_number() {_W}) AS n FROM orders")
op("op_ntile", lambda t: t.orders.select("o_orderkey", F.ntile(4).over(_cust()).alias("n")), f"SELECT o_orderkey, ntile(4) {_W}) AS n FROM orders")
op("op_cume_dist", lambda t: t.orders.select("o_orderkey", F.cume_dist().over(_cust()).alias("c"), F.percent_rank().over(_cust()).alias("p")), f"SELECT o_orderkey, cume_dist() {_W}) AS c, percent_rank() {_W}) AS p FROM orders")
op("op_lag_lead", lambda t: t.orders.select("o_orderkey", F.lag("o_totalprice").over(_cust()).alias("a"), F.lead("o_totalprice").over(_cust()).alias("b")), f"SELECT o_orderkey, lag(o_totalprice) {_W}) AS a, lead(o_totalprice) {_W}) AS b FROM orders")
op("op_running_rows", lambda t: t.orders.select("o_orderkey", F.sum(cents("o_totalprice")).over(_cust().rowsBetween(Window.unboundedPreceding, 0)).alias("s")), f"SELECT o_orderkey, (sum({CENTS.format('o_totalprice')}) {_W} ROWS UNBOUNDED PRECEDING))::BIGINT AS s FROM orders")
op("op_bounded_rows", lambda t: t.orders.select("o_orderkey", F.sum(cents("o_totalprice")).over(_cust().rowsBetween(-2, 0)).alias("s")), f"SELECT o_orderkey, (sum({CENTS.format('o_totalprice')}) {_W} ROWS BETWEEN 2 PRECEDING AND CURRENT ROW))::BIGINT AS s FROM orders")
op("op_range_numeric", lambda t: t.orders.select("o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy(cents("o_totalprice")).rangeBetween(-5_000_000, 0)).alias("n")), f"SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY {CENTS.format('o_totalprice')} RANGE BETWEEN 5000000 PRECEDING AND CURRENT ROW) AS n FROM orders")
op("op_range_time", lambda t: t.events.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-86_400_000_000, 0)).alias("n")), "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS n FROM events")
op("op_first_last", lambda t: t.orders.select("o_orderkey", F.first("o_orderkey").over(_cust()).alias("a"), F.last("o_orderkey").over(_cust().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("b")), f"SELECT o_orderkey, first_value(o_orderkey) {_W}) AS a, last_value(o_orderkey) {_W} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS b FROM orders")

# order and limits
op("op_sort_total", lambda t: t.orders.orderBy(F.desc("o_totalprice"), "o_orderkey").select("o_orderkey", "o_totalprice"), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey")
op("op_sort_within", lambda t: t.orders.repartition("o_custkey").sortWithinPartitions("o_custkey", "o_orderkey").select("o_custkey", "o_orderkey"), "SELECT o_custkey, o_orderkey FROM orders")
op("op_topk", lambda t: t.orders.orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice"), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
op("op_topk_group", lambda t: t.orders.withColumn("n", F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("n <= 3").select("o_custkey", "o_orderkey", "n"), "SELECT o_custkey, o_orderkey, n FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS n FROM orders) WHERE n <= 3")
op("op_offset", lambda t: t.orders.orderBy("o_orderkey").offset(100).limit(20).select("o_orderkey"), "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 20 OFFSET 100")

# sets
_A, _B = (lambda t: t.customer.select(F.col("c_nationkey").alias("k"))), (lambda t: t.supplier.select(F.col("s_nationkey").alias("k")))
for _k, _sql, _f in (("op_union_all", "UNION ALL", "unionAll"), ("op_union", "UNION", ""), ("op_intersect", "INTERSECT", "intersect"), ("op_intersect_all", "INTERSECT ALL", "intersectAll"), ("op_except", "EXCEPT", "subtract"), ("op_except_all", "EXCEPT ALL", "exceptAll")):
    op(_k, (lambda f: lambda t: getattr(_A(t), f)(_B(t)) if f else _A(t).unionAll(_B(t)).distinct())(_f), f"SELECT c_nationkey AS k FROM customer {_sql} SELECT s_nationkey AS k FROM supplier")

# scalar functions
op("op_string", lambda t: t.part.select("p_partkey", F.upper("p_name").alias("u"), F.substring("p_name", 2, 3).alias("s"), F.split("p_name", " ")[0].alias("w"), F.concat_ws("-", "p_brand", "p_type").alias("c"), F.length(F.trim("p_name")).alias("n")), "SELECT p_partkey, upper(p_name) AS u, substr(p_name, 2, 3) AS s, string_split(p_name, ' ')[1] AS w, concat_ws('-', p_brand, p_type) AS c, length(trim(p_name)) AS n FROM part")
op("op_regex", lambda t: t.pages.select("page_id", F.regexp_extract("url", "^(https?)://([^/]+)", 2).alias("host"), F.length(F.regexp_replace("html", "<[^>]*>", "")).alias("n")), "SELECT page_id, regexp_extract(url, '^(https?)://([^/]+)', 2) AS host, length(regexp_replace(html, '<[^>]*>', '', 'g')) AS n FROM pages")
op("op_text_features", lambda t: t.documents.select("doc_id", (F.length("text") - F.length(F.replace("text", F.lit(" "), F.lit("")))).alias("blanks"), F.length(F.regexp_replace("text", "[^0-9]", "")).alias("digits"), F.length(F.regexp_replace("text", "[^.,;:!?]", "")).alias("marks")), "SELECT doc_id, length(text) - length(replace(text, ' ', '')) AS blanks, length(regexp_replace(text, '[^0-9]', '', 'g')) AS digits, length(regexp_replace(text, '[^.,;:!?]', '', 'g')) AS marks FROM documents")
op("op_date", lambda t: t.orders.select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), (F.dayofweek("o_orderdate") - 1).alias("d"), F.unix_date(F.trunc("o_orderdate", "month")).alias("t")), "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, dayofweek(o_orderdate) AS d, date_diff('day', DATE '1970-01-01', date_trunc('month', o_orderdate)::DATE) AS t FROM orders")
op("op_date_interval", lambda t: t.orders.select("o_orderkey", F.datediff(F.date_add("o_orderdate", 90), F.lit("1995-01-01").cast("date")).alias("d")), "SELECT o_orderkey, date_diff('day', DATE '1995-01-01', (o_orderdate + INTERVAL 90 DAY)::DATE) AS d FROM orders")
op("op_math", lambda t: t.orders.select("o_orderkey", F.floor(F.col("o_totalprice") / 1000).cast("long").alias("f"), F.sqrt("o_totalprice").alias("q"), F.pmod(F.col("o_orderkey") - 7, F.lit(5)).alias("m")), "SELECT o_orderkey, floor(o_totalprice / 1000)::BIGINT AS f, sqrt(o_totalprice) AS q, (((o_orderkey - 7) % 5) + 5) % 5 AS m FROM orders")
op("op_decimal", lambda t: t.lineitem.groupBy("l_returnflag").agg(F.sum(F.col("l_extendedprice").cast("decimal(12,2)")).cast("decimal(20,2)").cast("string").alias("s")), "SELECT l_returnflag, sum(l_extendedprice::DECIMAL(12,2))::DECIMAL(20,2)::VARCHAR AS s FROM lineitem GROUP BY 1")
op("op_explode_embedding", lambda t: t.embeddings.select("vec_id", F.posexplode("embedding").alias("i", "x")).groupBy("vec_id").agg(F.max("i").alias("last"), F.max("x").cast("double").alias("top")), "SELECT vec_id, len(embedding) - 1 AS last, list_max(embedding)::DOUBLE AS top FROM embeddings")
op("op_array_hof", lambda t: t.embeddings.select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).alias("n"), F.exists("embedding", lambda x: x > 0.4).alias("e"), F.element_at(F.sort_array(F.transform("embedding", lambda x: x.cast("double"))), 1).alias("lo")), "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS n, len(list_filter(embedding, lambda x: x::DOUBLE > 0.4::DOUBLE)) > 0 AS e, list_min(embedding)::DOUBLE AS lo FROM embeddings")
op("op_map", lambda t: t.orders.groupBy("o_orderpriority", "o_orderstatus").count().groupBy("o_orderpriority").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "count"))).alias("m")).select("o_orderpriority", F.col("m")["F"].alias("f"), F.size(F.map_filter("m", lambda k, v: v > 0)).alias("n")), "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS f, count(DISTINCT o_orderstatus) AS n FROM orders GROUP BY 1")
op("op_json", lambda t: t.events.select("event_id", F.get_json_object("props", "$.k").cast("long").alias("a"), F.from_json("props", "k long")["k"].alias("b")), "SELECT event_id, (props->>'$.k')::BIGINT AS a, (props->>'$.k')::BIGINT AS b FROM events")
op("op_sample", lambda t: t.orders.where("(o_orderkey * 7919 + 13) % 10 = 0").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE (o_orderkey * 7919 + 13) % 10 = 0")
op("op_stratified", lambda t: t.orders.sampleBy("o_orderstatus", {"F": 0.2, "O": 0.2, "P": 0.2}, 1).groupBy("o_orderstatus").agg(F.count("*").alias("n")), None)


@query("op_sql_text", "SELECT c_mktsegment, count(*) AS n FROM customer WHERE c_acctbal > 0 GROUP BY 1")
def _sql(spark, sf):
    load(spark, sf, "customer").createOrReplaceTempView("customer")
    return spark.sql("SELECT c_mktsegment, count(*) AS n FROM customer WHERE c_acctbal > 0 GROUP BY c_mktsegment")


@query("op_registered_tree", "SELECT CASE WHEN p_size < 10 THEN 'small' WHEN p_type IN ('PROMO') THEN 'promo' ELSE 'other' END AS verdict, count(*) AS n FROM part GROUP BY 1")
def _registered(spark, sf):
    """A tree as a SQL function: its CASE expression under a name."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION part_verdict(p_size INT, p_type STRING) RETURNS STRING RETURN CASE WHEN p_size < 10 THEN 'small' WHEN p_type IN ('PROMO') THEN 'promo' ELSE 'other' END")
    load(spark, sf, "part").createOrReplaceTempView("part")
    return spark.sql("SELECT part_verdict(p_size, p_type) AS verdict, count(*) AS n FROM part GROUP BY 1")


# Python functions
_GINI = "SELECT c_nationkey, 1 - sum(n * n)::DOUBLE / (sum(n)::DOUBLE * sum(n)::DOUBLE) AS g FROM (SELECT c_nationkey, c_mktsegment, count(*) AS n FROM customer GROUP BY ALL) GROUP BY 1"


@query("op_pandas_udf_gini", _GINI)
def _pandas_gini(spark, sf):
    @F.pandas_udf("double")
    def gini(s: pd.Series) -> pd.Series:
        return s.map(lambda c: 1 - int((np.asarray(c, np.int64) ** 2).sum()) / float(sum(c)) ** 2)

    counts = load(spark, sf, "customer").groupBy("c_nationkey", "c_mktsegment").count()
    return counts.groupBy("c_nationkey").agg(F.collect_list("count").alias("c")).select("c_nationkey", gini("c").alias("g"))


@query("op_pandas_agg_hist", "SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') || ',' || count(*) FILTER (l_linestatus = 'O') AS h FROM lineitem GROUP BY 1")
def _pandas_hist(spark, sf):
    """Class histograms by a Python aggregate over pre-aggregated counts."""

    @F.pandas_udf("string")
    def hist(status: pd.Series, n: pd.Series) -> str:
        return ",".join(str(int(n[status == s].sum())) for s in "FO")

    return load(spark, sf, "lineitem").groupBy("l_returnflag", "l_linestatus").count().groupBy("l_returnflag").agg(hist("l_linestatus", "count").alias("h"))


@query("op_udtf_subsets", "SELECT flag, unnest(range(1, (1 << (card - 1))::BIGINT)) AS mask FROM (SELECT l_returnflag AS flag, count(DISTINCT l_linenumber)::INTEGER AS card FROM lineitem GROUP BY 1)")
def _udtf(spark, sf):
    """Non-trivial subset masks of the line numbers of each return flag, mirrored ones left out."""

    @F.udtf(returnType="mask: long")
    class Masks:
        def eval(self, card: int):
            for m in range(1, 1 << (card - 1)):
                yield (m,)

    load(spark, sf, "lineitem").groupBy(F.col("l_returnflag").alias("flag")).agg(F.countDistinct("l_linenumber").cast("int").alias("card")).createOrReplaceTempView("domains")
    spark.udtf.register("subset_masks", Masks)
    return spark.sql("SELECT flag, mask FROM domains, LATERAL subset_masks(card)")


_LEAVES = "SELECT 'TL' AS path, o_orderstatus AS label FROM orders UNION ALL SELECT 'TRL', substr(o_orderpriority, 1, 1) FROM orders UNION ALL SELECT 'TRR', o_orderstatus FROM orders"


@query("op_udtf_paths", f"SELECT path, label, count(*) AS n FROM ({_LEAVES}) GROUP BY 1, 2")
def _paths(spark, sf):
    """The leaves of one small tree an order, each written as a text; equal texts are split once."""

    @F.udtf(returnType="path: string, label: string")
    class Leaves:
        def eval(self, tree: str):
            for part in tree.split(";"):
                yield tuple(part.split("="))

    text = F.concat(F.lit("TL="), "o_orderstatus", F.lit(";TRL="), F.substring("o_orderpriority", 1, 1), F.lit(";TRR="), "o_orderstatus")
    load(spark, sf, "orders").groupBy(text.alias("tree")).agg(F.count("*").alias("n")).createOrReplaceTempView("tree_texts")
    spark.udtf.register("tree_leaves", Leaves)
    return spark.sql("SELECT path, label, sum(n) AS n FROM tree_texts, LATERAL tree_leaves(tree) GROUP BY path, label")


@query("op_apply_in_pandas", "SELECT c_nationkey, count(*) AS n, max(c_acctbal) AS top FROM customer GROUP BY 1")
def _apply(spark, sf):
    def one(pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"c_nationkey": [pdf.c_nationkey.iloc[0]], "n": [len(pdf)], "top": [pdf.c_acctbal.max()]})

    return load(spark, sf, "customer").select("c_nationkey", "c_acctbal").groupBy("c_nationkey").applyInPandas(one, "c_nationkey int, n long, top double")


class TrainingRows(DataSource):
    """Rows of age and salary kept as files of Arrow batches below the option ``path``; reading adds the class of each row.

    Tasks write and read files of their own; the rows of a table are those that its last committed write lists.
    """

    @classmethod
    def name(cls) -> str:
        return "treegen"

    def schema(self) -> str:
        return "age double, salary double, cls int"

    def folder(self) -> str:
        at = urlparse(self.options["path"])
        if at.scheme not in ("", "file"):
            raise ValueError(f"treegen keeps its files in a folder that all tasks can open, not in {at.scheme}")
        return at.path

    def reader(self, schema) -> DataSourceReader:
        return _TrainingReader(self.folder())

    def writer(self, schema, overwrite: bool) -> DataSourceArrowWriter:
        return _TrainingWriter(self.folder())


@dataclass
class _File(WriterCommitMessage):
    name: str


class _TrainingWriter(DataSourceArrowWriter):
    def __init__(self, folder: str):
        self.folder = folder

    def write(self, iterator: Iterator[pa.RecordBatch]) -> _File:
        os.makedirs(self.folder, exist_ok=True)
        name, out = f"{uuid.uuid4().hex}.arrow", None
        with open(f"{self.folder}/{name}", "wb") as file:
            for batch in iterator:
                out = out or pa.ipc.new_stream(file, batch.schema, options=pa.ipc.IpcWriteOptions(compression="zstd"))
                out.write_batch(batch)
            if out:
                out.close()
        return _File(name if out else "")

    def commit(self, messages: list[_File | None]) -> None:
        os.makedirs(self.folder, exist_ok=True)
        with open(f"{self.folder}/files", "w") as file:
            file.write("\n".join(m.name for m in messages if m and m.name))


class _TrainingReader(DataSourceReader):
    def __init__(self, folder: str):
        self.folder = folder

    def partitions(self):
        with open(f"{self.folder}/files") as file:
            return [InputPartition(name) for name in file.read().split()] or [InputPartition(None)]

    def read(self, partition) -> Iterator[pa.RecordBatch]:
        if partition.value is None:
            return
        with pa.ipc.open_stream(f"{self.folder}/{partition.value}") as file:
            for batch in file:
                age, salary = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("age", "salary"))
                lo = np.where(age < 40, 50000, np.where(age < 60, 75000, 25000))
                cls = np.where((salary >= lo) & (salary <= lo + 50000), 0, 1).astype(np.int32)
                yield pa.RecordBatch.from_arrays([batch.column("age"), batch.column("salary"), pa.array(cls)], names=["age", "salary", "cls"])


_AGE_SALARY = "SELECT cast(20 as double) + (l_quantity - 1) * 60 / 49 AS age, cast(20000 as double) + (l_extendedprice - 900) * 130000 / 104100 AS salary FROM lineitem"


@query("op_datasource", f"SELECT cls, count(*) AS n FROM (SELECT age, salary, CASE WHEN salary >= lo AND salary <= lo + 50000 THEN 0 ELSE 1 END AS cls FROM (SELECT *, CASE WHEN age < 40 THEN 50000 WHEN age < 60 THEN 75000 ELSE 25000 END AS lo FROM ({_AGE_SALARY}))) GROUP BY cls")
def _source(spark, sf):
    """The rows of `lineitem` go through the source both ways."""
    spark.dataSource.register(TrainingRows)
    path = f"{shared_dir(spark)}/treegen-{uuid.uuid4().hex}"
    load(spark, sf, "lineitem").createOrReplaceTempView("lineitem")
    spark.sql(_AGE_SALARY).write.format("treegen").option("path", path).mode("append").save()
    return spark.read.format("treegen").option("path", path).load().groupBy("cls").agg(F.count("*").alias("n"))
