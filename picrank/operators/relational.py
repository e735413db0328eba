"""The relational operators around the methods, a registered query and its SQL for each."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..sources import pictures
from ..sources.io import load, scratch_path
from .relations import extract_relations

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def op(sql: str | None = None):
    def register(f: Query) -> Query:
        QUERIES[f"op_{f.__name__}"] = f
        if sql:
            ORACLES[f"op_{f.__name__}"] = sql
        return f

    return register


# ---------------------------------------------------------------- general operators


def join_on(a: DataFrame, b: DataFrame, keys: list[str], how: str = "inner") -> DataFrame:
    return a.join(b, keys, how)


def interval_join(a: DataFrame, b: DataFrame, key: str, lo: str, hi: str, tile: int) -> DataFrame:
    """Rows of a and b of one key whose [lo, hi] meet. Each interval is put on the tiles it touches and joined by
    (key, tile); a pair counts on the first tile both touch, so none comes twice."""
    on = lambda df, p: df.select(F.col(key), *[F.col(c).alias(f"{p}_{c}") for c in df.columns if c != key], F.explode(F.sequence(F.floor(F.col(lo) / tile), F.floor(F.col(hi) / tile))).alias("tile"))
    met = on(a, "l").join(on(b, "r"), [key, "tile"])
    first = F.floor(F.greatest(f"l_{lo}", f"r_{lo}") / tile)
    return met.where((F.col(f"l_{lo}") <= F.col(f"r_{hi}")) & (F.col(f"r_{lo}") <= F.col(f"l_{hi}")) & (F.col("tile") == first)).drop("tile")


def asof_join(a: DataFrame, b: DataFrame, key: str, ts: str, value: str, order: str) -> DataFrame:
    """a with the last `value` of b before or at each row's ts, per key: one sort over both, no range join."""
    left = a.select(key, ts, order, F.lit(None).cast(b.schema[value].dataType).alias("v"), F.lit(1).alias("side"))
    right = b.select(key, ts, F.lit(None).cast("bigint").alias(order), F.col(value).alias("v"), F.lit(0).alias("side"))
    past = Window.partitionBy(key).orderBy(ts, "side", order).rowsBetween(Window.unboundedPreceding, 0)
    return left.unionByName(right).withColumn("last_value", F.last("v", ignorenulls=True).over(past)).where("side = 1").select(key, ts, order, "last_value")


def top_per(df: DataFrame, keys: list[str], order: list[Column], n: int) -> DataFrame:
    return df.withColumn("k", F.row_number().over(Window.partitionBy(*keys).orderBy(*order))).where(F.col("k") <= n)


def kind_mask(rels: DataFrame, kinds: list[str]) -> DataFrame:
    """(owner_id, mask, n): the kinds that a picture has, a bit each."""
    bit = F.lit(0).cast("bigint")
    for i, k in enumerate(kinds):
        bit = F.when(F.col("kind") == k, F.lit(1 << i).cast("bigint")).otherwise(bit)
    return rels.groupBy("owner_id").agg(F.bit_or(bit).alias("mask")).withColumn("n", F.bit_count("mask").cast("int"))


# ---------------------------------------------------------------- scans, filters, projections


@op("SELECT l_orderkey, l_quantity, l_extendedprice FROM lineitem WHERE l_shipdate >= DATE '1996-01-01' AND l_quantity < 10")
def scan_prune(spark, d):
    return load(spark, d, "lineitem").where((F.col("l_shipdate") >= F.lit("1996-01-01").cast("timestamp_ntz")) & (F.col("l_quantity") < 10)).select("l_orderkey", "l_quantity", "l_extendedprice")


@op("SELECT p_partkey, p_name FROM part WHERE p_brand IN ('Brand#11', 'Brand#12', 'Brand#23') OR p_name LIKE '%a%'")
def filter_in_like(spark, d):
    return load(spark, d, "part").where(F.col("p_brand").isin("Brand#11", "Brand#12", "Brand#23") | F.col("p_name").rlike("a")).select("p_partkey", "p_name")


@op("SELECT p_partkey, CASE WHEN p_size < 15 THEN 'small' WHEN p_size < 35 THEN 'medium' ELSE 'large' END AS class FROM part")
def case_project(spark, d):
    return load(spark, d, "part").select("p_partkey", F.when(F.col("p_size") < 15, "small").when(F.col("p_size") < 35, "medium").otherwise("large").alias("class"))


# ---------------------------------------------------------------- joins


def _customers_orders(spark, d):
    return load(spark, d, "customer").select(F.col("c_custkey").alias("k"), "c_name"), load(spark, d, "orders").where("o_orderstatus = 'F'").select(F.col("o_custkey").alias("k"), "o_orderkey")


for _how, _sql in (("inner", "JOIN"), ("left", "LEFT JOIN"), ("right", "RIGHT JOIN"), ("full", "FULL JOIN")):

    def _join(spark, d, how=_how):
        return join_on(*_customers_orders(spark, d), ["k"], how)

    QUERIES[f"op_join_{_how}"] = _join
    ORACLES[f"op_join_{_how}"] = f"SELECT coalesce(c_custkey, o_custkey) AS k, c_name, o_orderkey FROM customer {_sql} (SELECT * FROM orders WHERE o_orderstatus = 'F') o ON c_custkey = o_custkey"


@op("SELECT s_suppkey, s_name, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey")
def join_broadcast(spark, d):
    n = load(spark, d, "nation").select(F.col("n_nationkey").alias("s_nationkey"), "n_name")  # 25 rows by its definition
    return load(spark, d, "supplier").join(F.broadcast(n), "s_nationkey").select("s_suppkey", "s_name", "n_name")


@op("SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)")
def join_semi(spark, d):
    return load(spark, d, "orders").join(load(spark, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey")), "o_orderkey", "left_semi").select("o_orderkey")


@op("SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
def join_anti(spark, d):
    return load(spark, d, "orders").join(load(spark, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey")), "o_orderkey", "left_anti").select("o_orderkey")


@op("SELECT a.p_partkey AS cheap, b.p_partkey AS dear FROM part a JOIN part b ON a.p_brand = b.p_brand AND a.p_size = b.p_size AND a.p_retailprice < b.p_retailprice")
def join_theta(spark, d):
    a = load(spark, d, "part").select("p_brand", "p_size", F.col("p_partkey").alias("cheap"), F.col("p_retailprice").alias("low"))
    b = a.withColumnsRenamed({"cheap": "dear", "low": "high"})
    return a.join(b, ["p_brand", "p_size"]).where("low < high").select("cheap", "dear")


@op("""WITH e AS (SELECT event_id, user_id, CAST(floor(epoch(ts) / 60) AS BIGINT) AS lo, CAST(floor(epoch(ts) / 60) + ceil(value) AS BIGINT) AS hi FROM events)
SELECT a.user_id, a.event_id AS l_event_id, b.event_id AS r_event_id FROM e a JOIN e b ON a.user_id = b.user_id AND a.lo <= b.hi AND b.lo <= a.hi WHERE a.event_id < b.event_id""")
def join_interval(spark, d):
    minute = F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / 60)
    e = load(spark, d, "events").select("event_id", "user_id", minute.alias("lo"), (minute + F.ceil("value")).alias("hi"))
    return interval_join(e, e, "user_id", "lo", "hi", 120).where("l_event_id < r_event_id").select("user_id", "l_event_id", "r_event_id")


@op("""SELECT e.user_id, e.event_id, (SELECT max_by(p.value, (p.ts, p.event_id)) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND p.ts <= e.ts) AS last_value FROM events e WHERE e.event_type <> 'purchase'""")
def join_asof(spark, d):
    e = load(spark, d, "events")
    return asof_join(e.where("event_type <> 'purchase'"), e.where("event_type = 'purchase'"), "user_id", "ts", "value", "event_id").select("user_id", "event_id", "last_value")


@op("SELECT d.doc_id, l.quality FROM (SELECT doc_id, nullif(lang, 'en') AS lang FROM documents) d JOIN (SELECT DISTINCT quality, CASE WHEN quality = 0 THEN NULL ELSE 'fr' END AS lang FROM labels) l ON d.lang IS NOT DISTINCT FROM l.lang")
def join_nullsafe(spark, d):
    docs = load(spark, d, "documents").select("doc_id", F.nullif("lang", F.lit("en")).alias("lang"))
    labels = load(spark, d, "labels").select("quality", F.when(F.col("quality") != 0, "fr").alias("other")).distinct()
    return docs.join(labels, F.col("lang").eqNullSafe(F.col("other"))).select("doc_id", "quality")


# ---------------------------------------------------------------- aggregation


@op("SELECT l_returnflag, l_linestatus, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue, count(*) AS n FROM lineitem GROUP BY 1, 2")
def group_sum(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"), F.count("*").alias("n"))


@op("SELECT l_suppkey, count(DISTINCT l_partkey) AS n_parts FROM lineitem GROUP BY 1")
def count_distinct(spark, d):
    return load(spark, d, "lineitem").groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("n_parts"))


@op("SELECT l_suppkey, count(DISTINCT l_partkey) AS n_parts, TRUE AS close FROM lineitem GROUP BY 1")
def approx_distinct(spark, d):
    """Exact counts beside the sketch's, and whether the sketch errs by no more than five of its standard deviations."""
    n, sketch = F.countDistinct("l_partkey"), F.approx_count_distinct("l_partkey", 0.02)
    both = load(spark, d, "lineitem").groupBy("l_suppkey").agg(n.alias("n_parts"), sketch.alias("n_sketch"))
    return both.select("l_suppkey", "n_parts", (F.abs(F.col("n_sketch") - F.col("n_parts")) <= 5 * 0.02 * F.col("n_parts") + 1).alias("close"))


@op("SELECT r_name, o_orderpriority, count(*) AS n FROM region CROSS JOIN (SELECT DISTINCT o_orderpriority FROM orders) GROUP BY 1, 2")
def join_cross(spark, d):
    """Every region with every order priority; both sides are a handful of values by their definition."""
    priorities = load(spark, d, "orders").select("o_orderpriority").distinct()
    return load(spark, d, "region").select("r_name").crossJoin(priorities).groupBy("r_name", "o_orderpriority").agg(F.count("*").alias("n"))


@op("SELECT o_custkey, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT) * (1 + o_orderkey % 3)) AS BIGINT) AS weighted FROM orders GROUP BY 1")
def udaf_pandas(spark, d):
    """A grouped aggregate in pandas: cents weighted by a number of the order's, summed in integers."""
    @F.pandas_udf("bigint")
    def weighted(cents: pd.Series, weight: pd.Series) -> int:
        return int((cents * weight).sum())

    rows = load(spark, d, "orders").select("o_custkey", F.round(F.col("o_totalprice") * 100).cast("bigint").alias("cents"), (1 + F.col("o_orderkey") % 3).alias("weight"))
    return rows.groupBy("o_custkey").agg(weighted("cents", "weight").alias("weighted"))


_TYPES = "SELECT event_type, day(ts) AS day, count(*) AS n FROM events GROUP BY "


@op(_TYPES + "ROLLUP (event_type, day(ts))")
def rollup(spark, d):
    return load(spark, d, "events").select("event_type", F.dayofmonth("ts").alias("day")).rollup("event_type", "day").agg(F.count("*").alias("n"))


@op(_TYPES + "CUBE (event_type, day(ts))")
def cube(spark, d):
    return load(spark, d, "events").select("event_type", F.dayofmonth("ts").alias("day")).cube("event_type", "day").agg(F.count("*").alias("n"))


@op(_TYPES + "GROUPING SETS ((event_type), (day(ts)))")
def grouping_sets(spark, d):
    e = load(spark, d, "events").select("event_type", F.dayofmonth("ts").alias("day"))
    return e.groupingSets([["event_type"], ["day"]], "event_type", "day").agg(F.count("*").alias("n"))


@op("SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'purchase') AS purchase, count(*) FILTER (WHERE event_type = 'view') AS view FROM events WHERE event_type IN ('click', 'purchase', 'view') GROUP BY 1")
def pivot(spark, d):
    e = load(spark, d, "events").where(F.col("event_type").isin("click", "purchase", "view"))
    wide = e.groupBy("user_id").pivot("event_type", ["click", "purchase", "view"]).count()
    return wide.fillna(0, ["click", "purchase", "view"])


@op("SELECT event_type, round(quantile_cont(value, 0.5), 6) AS p50, round(quantile_cont(value, 0.95), 6) AS p95, round(stddev_samp(value), 6) AS sd FROM events GROUP BY 1")
def percentile(spark, d):
    return load(spark, d, "events").groupBy("event_type").agg(F.round(F.percentile("value", 0.5), 6).alias("p50"), F.round(F.percentile("value", 0.95), 6).alias("p95"), F.round(F.stddev_samp("value"), 6).alias("sd"))


@op("SELECT l_orderkey, max(l_extendedprice) AS price, max_by(l_partkey, (l_extendedprice, l_partkey)) AS l_partkey FROM lineitem GROUP BY 1")
def max_by(spark, d):
    best = F.max(F.struct("l_extendedprice", "l_partkey"))
    return load(spark, d, "lineitem").groupBy("l_orderkey").agg(best.alias("b")).select("l_orderkey", F.col("b.l_extendedprice").alias("price"), "b.l_partkey")


@op("SELECT l_orderkey, string_agg(p_type, '|' ORDER BY p_type) AS types FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def collect_sorted(spark, d):
    rows = load(spark, d, "lineitem").join(load(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey"))
    return rows.groupBy("l_orderkey").agg(F.concat_ws("|", F.array_sort(F.collect_list("p_type"))).alias("types"))


@op()
def bitmask(spark, d):
    return kind_mask(extract_relations(pictures.baskets(spark, d)), ["left_of", "above", "behind", "inside", "overlaps", "outside"])


# ---------------------------------------------------------------- windows, sorts, sets


@op("SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS rk, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS dr, ntile(4) OVER w AS nt FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey)")
def window_rank(spark, d):
    w, p = Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return load(spark, d, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(p).alias("rk"), F.dense_rank().over(p).alias("dr"), F.ntile(4).over(w).alias("nt"))


@op("SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING), 4) AS total FROM events")
def window_rows(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return load(spark, d, "events").select("event_id", F.round(F.sum("value").over(w), 4).alias("total"))


@op("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n FROM events")
def window_range(spark, d):
    w = Window.partitionBy("user_id").orderBy("s").rangeBetween(-3600, 0)
    return load(spark, d, "events").withColumn("s", F.unix_timestamp(F.col("ts").cast("timestamp"))).select("event_id", F.count("*").over(w).alias("n"))


@op("SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def lag_lead(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return load(spark, d, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"))


@op("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def sort_limit(spark, d):
    return load(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


@op("SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 3")
def topk_group(spark, d):
    return top_per(load(spark, d, "orders"), ["o_custkey"], [F.desc("o_totalprice"), F.col("o_orderkey")], 3).select("o_custkey", "o_orderkey")


for _name, _method, _sql in (("union", "union", "UNION ALL"), ("intersect", "intersect", "INTERSECT"), ("except", "subtract", "EXCEPT"), ("except_all", "exceptAll", "EXCEPT ALL")):

    def _set(spark, d, method=_method):
        o = load(spark, d, "orders")
        own = lambda s: o.where(F.col("o_orderstatus") == s).select("o_custkey")
        return getattr(own("F"), method)(own("O"))

    QUERIES[f"op_{_name}"] = _set
    ORACLES[f"op_{_name}"] = f"SELECT o_custkey FROM orders WHERE o_orderstatus = 'F' {_sql} SELECT o_custkey FROM orders WHERE o_orderstatus = 'O'"


# ---------------------------------------------------------------- scalar functions


@op("SELECT p_partkey, upper(p_name) AS name, split_part(p_brand, '#', 2) AS number, length(p_type) AS n, concat_ws('-', p_brand, p_type) AS key, regexp_extract(p_brand, '[0-9]+') AS digits FROM part")
def string(spark, d):
    return load(spark, d, "part").select("p_partkey", F.upper("p_name").alias("name"), F.split_part("p_brand", F.lit("#"), F.lit(2)).alias("number"), F.length("p_type").cast("bigint").alias("n"), F.concat_ws("-", "p_brand", "p_type").alias("key"), F.regexp_extract("p_brand", "[0-9]+", 0).alias("digits"))


@op("SELECT o_orderkey, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(day(o_orderdate) AS INTEGER) AS d, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS age FROM orders")
def date(spark, d):
    return load(spark, d, "orders").select("o_orderkey", F.month("o_orderdate").alias("m"), F.dayofmonth("o_orderdate").alias("d"), F.datediff(F.to_date("o_orderdate"), F.lit("1992-01-01").cast("date")).alias("age"))


@op("SELECT p_partkey, (p_partkey * 1103515245 + 12345) % 2147483648 AS lcg, round(ln(p_size + 1), 6) AS ln, round(pow(p_size, 1.5), 4) AS pw, greatest(p_size, 10) AS g FROM part")
def math(spark, d):
    return load(spark, d, "part").select("p_partkey", F.pmod(F.col("p_partkey") * F.lit(1103515245).cast("bigint") + 12345, F.lit(2147483648)).alias("lcg"), F.round(F.log(F.col("p_size") + 1), 6).alias("ln"), F.round(F.pow("p_size", F.lit(1.5)), 4).alias("pw"), F.greatest(F.col("p_size"), F.lit(10)).alias("g"))


@op("SELECT l_orderkey, CAST(list_sum(list_filter(list(l_linenumber), lambda x: x > 2)) AS BIGINT) AS big, len(list_distinct(list(l_linenumber))) AS kinds, list_contains(list(l_linenumber), 1) AS has_one FROM lineitem GROUP BY 1")
def array_hof(spark, d):
    g = load(spark, d, "lineitem").groupBy("l_orderkey").agg(F.collect_list("l_linenumber").alias("a"))
    big = F.filter("a", lambda x: x > 2)
    return g.select("l_orderkey", F.when(F.size(big) > 0, F.aggregate(big, F.lit(0).cast("bigint"), lambda s, x: s + x)).alias("big"), F.size(F.array_distinct("a")).cast("bigint").alias("kinds"), F.exists("a", lambda x: x == 1).alias("has_one"))


@op("SELECT p_partkey, p_brand AS brand, 2 AS n, p_size > 20 AS large FROM part")
def map(spark, d):
    m = F.create_map(F.lit("brand"), F.col("p_brand"), F.lit("type"), F.col("p_type"))
    big = F.map_filter(F.create_map(F.lit("size"), F.col("p_size")), lambda _, v: v > 20)
    return load(spark, d, "part").select("p_partkey", F.element_at(m, "brand").alias("brand"), F.size(F.map_keys(m)).alias("n"), F.map_contains_key(big, "size").alias("large"))


@op("SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")
def json(spark, d):
    return load(spark, d, "events").select("event_id", F.from_json("props", "k int").getField("k").alias("k"))


@op("""SELECT vec_id, round(list_cosine_similarity(CAST(embedding AS DOUBLE[]), (SELECT CAST(embedding AS DOUBLE[]) FROM embeddings WHERE vec_id = 0)), 5) AS cosine FROM embeddings WHERE embedding IS NOT NULL""")
def vector_cosine(spark, d):
    e = load(spark, d, "embeddings").where("embedding is not null").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    return e.join(F.broadcast(e.where("vec_id = 0").select(F.col("v").alias("q")))).select("vec_id", F.round(dot("v", "q") / F.sqrt(dot("v", "v") * dot("q", "q")), 5).alias("cosine"))


@op("SELECT conv_id, turn, len(string_split(text, ' ')) AS n FROM conversations")
def explode(spark, d):
    words = load(spark, d, "conversations").select("conv_id", "turn", F.posexplode(F.split("text", " ")).alias("at", "word"))
    return words.groupBy("conv_id", "turn").agg(F.count("*").alias("n"))


@op("SELECT a.conv_id AS owner_id, a.turn AS a, b.turn AS b FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND a.turn < b.turn")
def conversation_line(spark, d):
    c = load(spark, d, "conversations").select(F.col("conv_id").alias("owner_id"), F.col("turn").alias("a"))
    return c.join(c.withColumnRenamed("a", "b"), "owner_id").where("a < b")


@op("SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY 1, 2")
def sink_roundtrip(spark, d):
    path = scratch_path(spark, "parts")
    load(spark, d, "part").select("p_brand", "p_type").write.partitionBy("p_type").parquet(path)
    return spark.read.schema("p_brand string, p_type string").parquet(path).groupBy("p_brand", "p_type").agg(F.count("*").alias("n"))


_COUNTED_UP = "WITH RECURSIVE c AS (SELECT l_linenumber AS n, count(*) AS lines FROM {lineitem} GROUP BY 1), r(n, lines, total) AS (SELECT n, lines, lines FROM c WHERE n = 1 UNION ALL SELECT c.n, c.lines, r.total + c.lines FROM r JOIN c ON c.n = r.n + 1) SELECT n, lines, total FROM r"


@op(_COUNTED_UP.format(lineitem="lineitem"))
def recursive_cte(spark, d):
    """Lines by their number, and how many have this number or a lower one: a step for each number."""
    load(spark, d, "lineitem").createOrReplaceTempView("picrank_lines")
    return spark.sql(_COUNTED_UP.format(lineitem="picrank_lines"))
