"""The relational operators around the methods, each on a task of lazy linking over the given tables."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from lazylink.functions.columns import unit_draw
from lazylink.sources import corpora
from lazylink.sources.tables import load, register
from lazylink.streaming.folders import folder

QUERIES: dict[str, tuple] = {}


def operator(name: str, sql: str | None = None):
    def add(function):
        QUERIES[name] = (function, sql)
        return function

    return add


def same_sql(name: str, sql: str, twin: str | None = None):
    """An operator as SQL text over views of the tables; the twin differs only where the dialects do."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        register(spark, sf_dir)
        return spark.sql(sql)

    QUERIES[name] = (run, twin or sql)


# --- scans and sinks ----------------------------------------------------------------------------------------------


@operator("op_scan_pushdown", "SELECT l_partkey, l_quantity FROM lineitem WHERE l_quantity >= 45")
def _(spark, sf):
    return load(spark, sf, "lineitem").filter("l_quantity >= 45").select("l_partkey", "l_quantity")


@operator("op_json_field", "SELECT event_id, (props->>'k')::INT AS k FROM events WHERE (props->>'k')::INT >= 50")
def _(spark, sf):
    rows = load(spark, sf, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))
    return rows.filter("k >= 50")


@operator("op_json_path", "SELECT (props->>'$.k')::INT % 10 AS bucket, count(*) AS n FROM events GROUP BY 1")
def _(spark, sf):
    k = F.get_json_object("props", "$.k").cast("int")
    return load(spark, sf, "events").groupBy((k % 10).alias("bucket")).agg(F.count(F.lit(1)).alias("n"))


@operator("op_html_text", "SELECT page_id, regexp_extract(html, '(?s)<title>(.*?)</title>', 1) AS title, length(regexp_replace(html, '(?s)<[^>]*>', '', 'g'))::INT AS n FROM pages")
def _(spark, sf):
    return load(spark, sf, "pages").select("page_id", F.regexp_extract("html", r"(?s)<title>(.*?)</title>", 1).alias("title"), F.length(F.regexp_replace("html", r"(?s)<[^>]*>", "")).alias("n"))


def round_trip(spark: SparkSession, df: DataFrame, kind: str) -> DataFrame:
    path = folder(spark)
    df.write.format(kind).save(path)
    return spark.read.schema(df.schema).format(kind).load(path)


for _kind in ("csv", "json", "orc", "parquet"):

    def _sink(spark, sf, kind=_kind):
        rows = load(spark, sf, "nation").select(F.col("n_nationkey").cast("long").alias("mention_id"), F.col("n_name").alias("linked_entity"), (F.col("n_regionkey") / 10).alias("score"))
        return round_trip(spark, rows, kind)

    QUERIES[f"op_sink_{_kind}"] = (_sink, "SELECT n_nationkey::BIGINT AS mention_id, n_name AS linked_entity, n_regionkey / 10 AS score FROM nation")


@operator("op_sink_text", "SELECT n_name AS value FROM nation")
def _(spark, sf):
    return round_trip(spark, load(spark, sf, "nation").select(F.col("n_name").alias("value")), "text")


@operator("op_sink_partitioned", "SELECT p_name AS surface, count(*) AS n FROM part WHERE split_part(p_name, ' ', 2) = 'gear' GROUP BY p_name")
def _(spark, sf):
    """Candidates written by category; a question about one category reads its folder only."""
    path = folder(spark)
    load(spark, sf, "part").select("p_partkey", F.col("p_name").alias("surface"), F.substring_index("p_name", " ", -1).alias("category")).write.partitionBy("category").parquet(path)
    return spark.read.parquet(path).filter("category = 'gear'").groupBy("surface").agg(F.count(F.lit(1)).alias("n"))


@operator("op_sink_bucketed", "SELECT p_name AS surface, count(*) AS n, count(DISTINCT l_orderkey) AS posts FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_name")
def _(spark, sf):
    """Candidates and mentions written in buckets of the surface: their join and sums move no rows."""
    names = [f"lazylink_{kind}_{uuid.uuid4().hex}" for kind in ("mentions", "names")]
    parts = load(spark, sf, "part").select("p_partkey", F.col("p_name").alias("surface"))
    lines = load(spark, sf, "lineitem").select("l_orderkey", "l_partkey")
    mentions = lines.join(parts, lines.l_partkey == parts.p_partkey).select("l_orderkey", "surface")
    for name, rows in zip(names, (mentions, parts.select("surface").distinct()), strict=True):
        rows.write.bucketBy(8, "surface").sortBy("surface").option("path", folder(spark)).saveAsTable(name)
    joined = spark.table(names[0]).join(spark.table(names[1]).hint("merge"), "surface")
    return joined.groupBy("surface").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("l_orderkey").alias("posts"))


@operator("op_ledger_append", "SELECT o_orderpriority AS status, count(*) AS n FROM orders GROUP BY 1")
def _(spark, sf):
    """A ledger appended in two rounds; the second adds only what the first lacks."""
    path = folder(spark)
    orders = load(spark, sf, "orders").select("o_orderkey", F.col("o_orderpriority").alias("status"))
    orders.filter("o_orderkey % 2 = 0").write.mode("append").parquet(path)
    orders.join(spark.read.schema(orders.schema).parquet(path), "o_orderkey", "left_anti").write.mode("append").parquet(path)
    return spark.read.schema(orders.schema).parquet(path).groupBy("status").agg(F.count(F.lit(1)).alias("n"))


@operator("op_data_source", "SELECT o_orderkey AS mention_id, o_orderpriority AS surface FROM orders")
def _(spark, sf):
    """All orders, written by Spark into the shared folder and read by a data source in Python."""
    from lazylink.sources.posts import MentionFiles

    spark.dataSource.register(MentionFiles)
    path = folder(spark)
    load(spark, sf, "orders").select(F.col("o_orderkey").alias("mention_id"), F.col("o_orderpriority").alias("surface")).write.parquet(path)
    return spark.read.format("mention_files").load(path)


# --- projections, predicates, strings, dates, maths ---------------------------------------------------------------

same_sql("op_predicates", "SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%gear' AND p_size BETWEEN 5 AND 25 AND p_brand IN ('Brand#1', 'Brand#2', 'Brand#3') AND p_type IS NOT NULL")
same_sql("op_null_safe", "SELECT count(*) AS n FROM orders a JOIN customer c ON a.o_custkey <=> c.c_custkey", "SELECT count(*) AS n FROM orders a JOIN customer c ON a.o_custkey IS NOT DISTINCT FROM c.c_custkey")
same_sql(
    "op_strings",
    "SELECT p_partkey, upper(p_name) AS up, substring_index(p_name, ' ', 1) AS first_word, translate(p_name, 'aeiou', '') AS bare, concat_ws('#', p_name, p_brand) AS entity, levenshtein(p_name, 'small gear') AS distance FROM part",
    "SELECT p_partkey, upper(p_name) AS up, split_part(p_name, ' ', 1) AS first_word, translate(p_name, 'aeiou', '') AS bare, concat_ws('#', p_name, p_brand) AS entity, levenshtein(p_name, 'small gear')::INT AS distance FROM part",
)
same_sql("op_fuzzy_surface", "SELECT a.p_name AS x, b.p_name AS y FROM (SELECT DISTINCT p_name FROM part) a JOIN (SELECT DISTINCT p_name FROM part) b ON a.p_name < b.p_name AND levenshtein(a.p_name, b.p_name) <= 2")
same_sql("op_dates", "SELECT o_orderkey, date_format(o_orderdate, 'yyyy-MM') AS month, datediff(o_orderdate, DATE '1995-01-01') AS days, year(o_orderdate) AS y, quarter(o_orderdate) AS q FROM orders", "SELECT o_orderkey, strftime(o_orderdate, '%Y-%m') AS month, date_diff('day', DATE '1995-01-01', o_orderdate::DATE)::INT AS days, year(o_orderdate)::INT AS y, quarter(o_orderdate)::INT AS q FROM orders")
same_sql("op_maths", "SELECT l_orderkey, l_linenumber, round(sqrt(l_quantity), 6) AS root, greatest(l_discount, l_tax) AS most, least(l_discount, l_tax) AS least, round(ln(l_extendedprice + 1), 6) AS log, round(pow(l_discount, 2), 6) AS square, pmod(l_partkey - 100, 7) AS residue FROM lineitem", "SELECT l_orderkey, l_linenumber, round(sqrt(l_quantity), 6) AS root, greatest(l_discount, l_tax) AS most, least(l_discount, l_tax) AS least, round(ln(l_extendedprice + 1), 6) AS log, round(pow(l_discount, 2), 6) AS square, ((l_partkey - 100) % 7 + 7) % 7 AS residue FROM lineitem")


@operator("op_hash_draw", "SELECT o_orderkey, ('0x' || substr(md5('1:' || o_orderkey), 1, 13))::BIGINT / pow(2, 52) AS u FROM orders")
def _(spark, sf):
    return load(spark, sf, "orders").select("o_orderkey", unit_draw(F.lit(1), F.col("o_orderkey")).alias("u"))


# --- joins --------------------------------------------------------------------------------------------------------


def joined(hint: str | None):
    def run(spark, sf):
        orders, customer = load(spark, sf, "orders"), load(spark, sf, "customer")
        other = F.broadcast(customer) if hint == "broadcast" else customer.hint(hint) if hint else customer
        rows = orders.join(other, orders.o_custkey == F.col("c_custkey"))
        return rows.groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))

    return run


JOIN_SQL = "SELECT c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1"
for _name, _hint in (("op_join_broadcast", "broadcast"), ("op_join_merge", "merge"), ("op_join_shuffle_hash", "shuffle_hash")):
    QUERIES[_name] = (joined(_hint), JOIN_SQL)

same_sql("op_join_semi", "SELECT p_partkey FROM part LEFT SEMI JOIN lineitem ON p_partkey = l_partkey", "SELECT p_partkey FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem)")
same_sql("op_join_anti", "SELECT c_custkey FROM customer LEFT ANTI JOIN orders ON c_custkey = o_custkey", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
same_sql("op_join_left", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
same_sql("op_join_full", "SELECT coalesce(a.k, b.k) AS k, a.n AS customers, b.n AS suppliers FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY 1) a FULL OUTER JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY 1) b ON a.k = b.k")
same_sql("op_join_cross", "SELECT r_name, w.world, count(*) AS n FROM region CROSS JOIN (SELECT n_nationkey AS world FROM nation) w GROUP BY 1, 2")
same_sql("op_join_lateral", "SELECT r_name, t.n_name FROM region, LATERAL (SELECT n_name FROM nation WHERE n_regionkey = r_regionkey ORDER BY n_name LIMIT 2) t")
same_sql("op_join_range", "SELECT b.low, count(*) AS n FROM lineitem l JOIN (SELECT n_nationkey * 2 AS low, n_nationkey * 2 + 2 AS high FROM nation) b ON l.l_quantity >= b.low AND l.l_quantity < b.high GROUP BY b.low")
same_sql(
    "op_join_interval",
    "SELECT a.event_id, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts - INTERVAL 1 HOUR AND a.ts + INTERVAL 1 HOUR GROUP BY a.event_id",
)


@operator("op_join_asof", "SELECT e.event_id, o.event_id AS before_id FROM events e ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'purchase') o ON e.user_id = o.user_id AND e.ts > o.ts")
def _(spark, sf):
    """For each event the user's last purchase before it: one window over the user's events, no join at all."""
    one = Window.partitionBy("user_id").orderBy("ts").rowsBetween(Window.unboundedPreceding, -1)
    before = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(one)
    return load(spark, sf, "events").select("event_id", before.alias("before_id"))


@operator("op_join_salted", JOIN_SQL.replace("c_mktsegment", "o_orderstatus").replace("JOIN customer ON o_custkey = c_custkey", ""))
def _(spark, sf):
    """Sums by a key with three values, dealt out over salts first, so no task gets a third of the rows."""
    salted = load(spark, sf, "orders").withColumn("salt", F.pmod(F.xxhash64("o_orderkey"), F.lit(16)))
    part = salted.groupBy("o_orderstatus", "salt").agg(F.count(F.lit(1)).alias("n"), F.sum("o_totalprice").alias("total"))
    return part.groupBy("o_orderstatus").agg(F.sum("n").alias("n"), F.round(F.sum("total"), 2).alias("total"))


# --- aggregation --------------------------------------------------------------------------------------------------

same_sql("op_agg_hash", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS s, round(sum(l_discount * (1 - l_discount)), 6) AS v FROM lineitem GROUP BY 1, 2")
same_sql("op_agg_conditional", "SELECT l_returnflag, count_if(l_quantity < 5) AS few, bool_and(l_quantity > 0) AS positive, max_by(l_orderkey, struct(l_extendedprice, -l_orderkey)) AS dearest FROM lineitem GROUP BY 1", "SELECT l_returnflag, count_if(l_quantity < 5)::BIGINT AS few, bool_and(l_quantity > 0) AS positive, arg_max(l_orderkey, l_extendedprice) AS dearest FROM lineitem GROUP BY 1")
same_sql("op_agg_distinct", "SELECT p_brand, count(DISTINCT o_custkey) AS authors FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey GROUP BY p_brand")
same_sql("op_agg_rollup", "SELECT substring_index(p_name, ' ', -1) AS noun, p_brand, count(*) AS n FROM part GROUP BY ROLLUP (substring_index(p_name, ' ', -1), p_brand)", "SELECT split_part(p_name, ' ', 2) AS noun, p_brand, count(*) AS n FROM part GROUP BY ROLLUP (split_part(p_name, ' ', 2), p_brand)")
same_sql("op_agg_cube", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
same_sql("op_agg_grouping_sets", "SELECT o_orderstatus, year(o_orderdate) AS y, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (year(o_orderdate)), ())", "SELECT o_orderstatus, year(o_orderdate)::INT AS y, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (year(o_orderdate)), ())")
same_sql("op_agg_product", "SELECT n_regionkey, round(exp(sum(ln(1 - 1.0 / (n_nationkey + 2)))), 6) AS p FROM nation GROUP BY 1")
same_sql("op_agg_percentiles", "SELECT l_returnflag, round(percentile(l_quantity, 0.5), 6) AS median, round(percentile(l_quantity, 0.9), 6) AS high FROM lineitem GROUP BY 1", "SELECT l_returnflag, round(quantile_cont(l_quantity, 0.5), 6) AS median, round(quantile_cont(l_quantity, 0.9), 6) AS high FROM lineitem GROUP BY 1")
same_sql("op_agg_pivot", "SELECT * FROM (SELECT o_orderstatus, year(o_orderdate) AS y FROM orders) PIVOT (count(1) FOR o_orderstatus IN ('F' AS f, 'O' AS o, 'P' AS p))", "SELECT year(o_orderdate)::INT AS y, nullif(count(*) FILTER (o_orderstatus = 'F'), 0) AS f, nullif(count(*) FILTER (o_orderstatus = 'O'), 0) AS o, nullif(count(*) FILTER (o_orderstatus = 'P'), 0) AS p FROM orders GROUP BY 1")
same_sql("op_agg_mode", "SELECT o_orderstatus, max_by(o_orderpriority, struct(n, o_orderpriority)) AS usual FROM (SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY 1, 2) GROUP BY 1", "SELECT o_orderstatus, arg_max(o_orderpriority, (n, o_orderpriority)) AS usual FROM (SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY 1, 2) GROUP BY 1")


@operator("op_agg_approx_distinct", "SELECT count(DISTINCT o_custkey) AS exact, true AS near FROM orders")
def _(spark, sf):
    """The exact count, and whether the sketch's lies within a tenth of it."""
    both = load(spark, sf, "orders").agg(F.approx_count_distinct("o_custkey", 0.02).alias("about"), F.countDistinct("o_custkey").alias("exact"))
    return both.select("exact", (F.abs(F.col("about") - F.col("exact")) <= 0.1 * F.col("exact")).alias("near"))


@operator("op_agg_approx_percentile", "SELECT round(quantile_cont(l_extendedprice, 0.5), 4) AS exact, true AS near FROM lineitem")
def _(spark, sf):
    """The exact median, and whether the sketch's lies within 2 per cent of it."""
    both = load(spark, sf, "lineitem").agg(F.percentile_approx("l_extendedprice", 0.5, 10_000).alias("about"), F.percentile("l_extendedprice", 0.5).alias("exact"))
    return both.select(F.round("exact", 4).alias("exact"), (F.abs(F.col("about") - F.col("exact")) <= 0.02 * F.col("exact")).alias("near"))


# --- windows, order, sets -----------------------------------------------------------------------------------------

same_sql(
    "op_window_ranks",
    "SELECT p_partkey, row_number() OVER w AS n, rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS r, dense_rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS d, ntile(4) OVER w AS t FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size, p_partkey)",
    "SELECT p_partkey, (row_number() OVER w)::INT AS n, (rank() OVER (PARTITION BY p_brand ORDER BY p_size))::INT AS r, (dense_rank() OVER (PARTITION BY p_brand ORDER BY p_size))::INT AS d, (ntile(4) OVER w)::INT AS t FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size, p_partkey)",
)
same_sql("op_window_frames", "SELECT event_id, sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS last3, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS day FROM events", "SELECT event_id, sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS last3, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS day FROM events")
same_sql("op_window_neighbours", "SELECT event_id, lag(event_id) OVER w AS before_id, lead(event_id) OVER w AS after_id, nth_value(event_id, 2) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
same_sql("op_topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
same_sql("op_topk_offset", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 5 OFFSET 10")
same_sql("op_topk_per_group", "SELECT c_nationkey, c_custkey, place FROM (SELECT c_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS place FROM customer) WHERE place <= 3", "SELECT c_nationkey, c_custkey, place::INT AS place FROM (SELECT c_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS place FROM customer) WHERE place <= 3")
same_sql("op_set_union", "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier")
same_sql("op_set_union_all", "SELECT k, count(*) AS n FROM (SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier) GROUP BY k")
same_sql("op_set_intersect", "SELECT o_custkey AS k FROM orders WHERE o_orderstatus = 'F' INTERSECT SELECT o_custkey FROM orders WHERE o_orderstatus = 'P'")
same_sql("op_set_except", "SELECT c_custkey AS k FROM customer EXCEPT SELECT o_custkey FROM orders")
same_sql("op_set_except_all", "SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier")

# --- arrays and maps ----------------------------------------------------------------------------------------------

PAIRS = "SELECT p_name AS surface, p_brand AS e, count(*) AS n FROM part GROUP BY 1, 2"


@operator("op_array_functions", f"SELECT surface, len(list(e))::INT AS candidates, list_sum(list(n))::BIGINT AS total, max(n) AS most, list_sort(list(e))[1] AS first FROM ({PAIRS}) GROUP BY surface")
def _(spark, sf):
    """Nested candidates: sums and extremes without leaving the row."""
    pairs = load(spark, sf, "part").groupBy(F.col("p_name").alias("surface"), F.col("p_brand").alias("e")).agg(F.count(F.lit(1)).alias("n"))
    rows = pairs.groupBy("surface").agg(F.array_sort(F.collect_list(F.struct("e", "n"))).alias("c"))
    return rows.select("surface", F.size("c").alias("candidates"), F.aggregate("c", F.lit(0).cast("long"), lambda s, x: s + x["n"]).alias("total"), F.array_max(F.transform("c", lambda x: x["n"])).alias("most"), F.element_at("c", 1)["e"].alias("first"))


@operator("op_map_functions", f"WITH p AS ({PAIRS}), t AS (SELECT *, n / sum(n) OVER (PARTITION BY surface) AS p FROM p) SELECT surface, count(*) FILTER (p >= 0.05)::INT AS likely, round(max(p), 6) AS top FROM t GROUP BY surface")
def _(spark, sf):
    """A surface's candidates as a map from entity to probability."""
    pairs = load(spark, sf, "part").groupBy(F.col("p_name").alias("surface"), F.col("p_brand").alias("e")).agg(F.count(F.lit(1)).alias("n"))
    total = F.sum("n").over(Window.partitionBy("surface"))
    maps = pairs.withColumn("p", F.col("n") / total).groupBy("surface").agg(F.map_from_entries(F.collect_list(F.struct("e", "p"))).alias("m"))
    return maps.select("surface", F.size(F.map_filter("m", lambda _, p: p >= 0.05)).alias("likely"), F.round(F.array_max(F.map_values("m")), 6).alias("top"))


@operator("op_array_range_pick", "SELECT p_partkey, CASE WHEN u < 0.2 THEN 'a' WHEN u < 0.7 THEN 'b' ELSE 'OTHER' END AS pick FROM (SELECT p_partkey, ('0x' || substr(md5('4:' || p_partkey), 1, 13))::BIGINT / pow(2, 52) AS u FROM part)")
def _(spark, sf):
    """The candidate within whose range a draw falls, by a filter over the nested ranges."""
    ranges = F.array(F.struct(F.lit("a").alias("e"), F.lit(0.2).alias("high")), F.struct(F.lit("b").alias("e"), F.lit(0.7).alias("high")))
    rows = load(spark, sf, "part").select("p_partkey", unit_draw(F.lit(4), F.col("p_partkey")).alias("u"))
    return rows.select("p_partkey", F.coalesce(F.get(F.filter(ranges, lambda r: F.col("u") < r["high"]), F.lit(0))["e"], F.lit("OTHER")).alias("pick"))


# --- Python functions ---------------------------------------------------------------------------------------------


@operator("op_udf_scalar", "SELECT p_partkey, length(p_name) * 2 AS score FROM part")
def _(spark, sf):
    @F.pandas_udf("long")
    def score(name: pd.Series) -> pd.Series:
        return name.str.len() * 2

    return load(spark, sf, "part").select("p_partkey", score("p_name").alias("score"))


@operator("op_udaf_grouped", "SELECT p_brand, round(avg(p_size), 6) AS mean FROM part GROUP BY 1")
def _(spark, sf):
    @F.pandas_udf("double")
    def mean(v: pd.Series) -> float:
        return float(v.mean())

    return load(spark, sf, "part").groupBy("p_brand").agg(F.round(mean("p_size"), 6).alias("mean"))


@operator("op_map_in_arrow", "SELECT n_nationkey, upper(n_name) AS up FROM nation")
def _(spark, sf):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import pyarrow.compute as pc

        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pc.utf8_upper(b.column(1))], names=["n_nationkey", "up"])

    return load(spark, sf, "nation").select("n_nationkey", "n_name").mapInArrow(run, "n_nationkey int, up string")


@operator("op_apply_in_pandas", "SELECT n_regionkey, count(*) AS n, min(n_name) AS first FROM nation GROUP BY 1")
def _(spark, sf):
    def run(group: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"n_regionkey": [group["n_regionkey"].iloc[0]], "n": [len(group)], "first": [group["n_name"].min()]})

    return load(spark, sf, "nation").groupBy("n_regionkey").applyInPandas(run, "n_regionkey int, n long, first string")


#: Surfaces that a table function may carry to every worker.
MOST_SURFACES = 1_000_000


def register_match_mentions(spark: SparkSession, surfaces: DataFrame, most: int = 3) -> None:
    """match_mentions(text): the mentions of a text as a table function, ord and surface, from left to right and always
    the longest run of words that is a surface. The surfaces are sent along, which their number is checked for; larger
    dictionaries are met by a join (`lookup.longest_match`)."""
    rows = surfaces.select("surface").distinct().limit(MOST_SURFACES + 1).collect()
    if len(rows) > MOST_SURFACES:
        raise ValueError(f"more than {MOST_SURFACES} surfaces; use lookup.longest_match")
    known = frozenset(r["surface"] for r in rows)

    @F.udtf(returnType="ord int, surface string")
    class MatchMentions:
        def eval(self, text: str):
            import regex

            words, at, found = regex.findall(r"\p{L}+", (text or "").lower()), 0, 0
            while at < len(words):
                for n in range(min(most, len(words) - at), 0, -1):
                    if (surface := " ".join(words[at : at + n])) in known:
                        yield found, surface
                        at, found = at + n, found + 1
                        break
                else:
                    at += 1

    spark.udtf.register("match_mentions", MatchMentions)


#: Turns with their words, the surfaces of the pages (words seen three times, pairs seen twice), and a walk over each
#: turn's words that takes the pair where it is a surface, else the word.
MATCH_SQL = """WITH RECURSIVE bodies AS (
  SELECT page_id, regexp_extract_all(lower(regexp_replace(regexp_replace(html, '(?s)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g')), '(\\p{L}+)', 1) AS w FROM pages),
grams AS (SELECT unnest(w) AS surface, 1 AS n FROM bodies UNION ALL SELECT unnest(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1])), 2 FROM bodies),
surfaces AS (SELECT surface FROM grams GROUP BY surface HAVING count(*) >= 4 - max(n)),
turns AS (SELECT row_number() OVER () AS t, conv_id * 1000 + turn AS post_id, regexp_extract_all(lower(coalesce(text, '')), '(\\p{L}+)', 1) AS w FROM conversations),
places AS (SELECT t, unnest(range(1, len(w) + 1)) AS pos, w FROM turns),
runs AS (SELECT t, pos, w[pos] AS one, CASE WHEN pos < len(w) THEN w[pos] || ' ' || w[pos + 1] END AS two FROM places),
choice AS (SELECT t, pos, CASE WHEN two IN (SELECT surface FROM surfaces) THEN two WHEN one IN (SELECT surface FROM surfaces) THEN one END AS surface, CASE WHEN two IN (SELECT surface FROM surfaces) THEN 2 ELSE 1 END AS step FROM runs),
walk AS (SELECT t, pos, surface, step FROM choice WHERE pos = 1 UNION ALL SELECT c.t, c.pos, c.surface, c.step FROM walk JOIN choice c ON c.t = walk.t AND c.pos = walk.pos + walk.step)
SELECT post_id, (row_number() OVER (PARTITION BY t ORDER BY pos) - 1)::INT AS ord, surface FROM walk JOIN turns USING (t) WHERE surface IS NOT NULL"""


@operator("op_udtf", MATCH_SQL)
def _(spark, sf):
    """match_mentions over the turns of conversations, with the words and pairs of words of the pages as surfaces."""
    register_match_mentions(spark, corpora.page_phrases(spark, sf), 2)
    load(spark, sf, "conversations").createOrReplaceTempView("conversations")
    return spark.sql("SELECT conv_id * 1000 + turn AS post_id, m.ord, m.surface FROM conversations, LATERAL match_mentions(text) m")


def register_topk_entities(spark: SparkSession) -> str:
    """topk_entities(TABLE(state) PARTITION BY category ORDER BY (mx DESC, mn DESC, entity_id), k): the first k entity lists
    of each category of a materialised state, and whether their counters prove the answer. One pass in the order of the
    lists; a partition's rows stream through and k of them are held."""

    @F.udtf(returnType="category string, entity_id string, mn long, mx long, proven boolean")
    class TopkEntities:
        def __init__(self):
            self.first, self.rival, self.k = [], None, 0

        def eval(self, row, k: int):
            self.k = k
            if len(self.first) < k:
                self.first.append((row["category"], row["entity_id"], row["mn"], row["mx"]))
            elif self.rival is None:
                self.rival = row["mx"]

        def terminate(self):
            proven = all(mn >= (self.rival or 0) for _, _, mn, _ in self.first)
            for r in self.first:
                yield (*r, proven)

    name = f"topk_entities_{uuid.uuid4().hex[:8]}"
    spark.udtf.register(name, TopkEntities)
    return name


TOPK_STATE_SQL = """WITH dictionary AS (SELECT p_name AS surface, p_name || '#' || p_brand AS entity_id, split_part(p_name, ' ', 2) AS category FROM part WHERE regexp_extract(p_brand, '([0-9]+)$', 1)::INT % 5 <> 0 GROUP BY ALL),
lines AS (SELECT p_name AS surface, CASE WHEN o_orderstatus = 'F' THEN CASE WHEN l_quantity >= 5 THEN p_name || '#' || p_brand ELSE 'OTHER' END END AS linked
  FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey),
state AS (SELECT category, entity_id, count(*) FILTER (linked = entity_id) AS mn, count(*) FILTER (linked IS NULL OR linked = entity_id) AS mx FROM dictionary JOIN lines USING (surface) GROUP BY ALL),
ranked AS (SELECT *, row_number() OVER (PARTITION BY category ORDER BY mx DESC, mn DESC, entity_id) AS place FROM state),
rival AS (SELECT category, max(mx) FILTER (place = 4) AS rival FROM ranked GROUP BY category)
SELECT category, entity_id, mn, mx, bool_and(mn >= coalesce(rival, 0)) OVER (PARTITION BY category) AS proven FROM ranked JOIN rival USING (category) WHERE place <= 3"""


@operator("op_sql_topk_entities", TOPK_STATE_SQL)
def _(spark, sf):
    """The catalogue's state after the mentions of finished orders were linked, all nouns as categories, as a table that
    the table function reads."""
    from lazylink.operators import state as lists
    from lazylink.operators.linking import truth_linker

    c = corpora.catalogue(spark, sf)
    folded = c.dictionary.join(c.members, "entity_id").select("category", "surface", "entity_id", "p")
    orders = load(spark, sf, "orders").filter("o_orderstatus = 'F'").select(F.col("o_orderkey").alias("post_id"))
    linked = truth_linker(c.mentions.join(orders, "post_id", "left_semi"))
    links = linked.select("surface", F.when(F.col("score") >= 0.5, F.col("raw_entity")).otherwise(F.lit("OTHER")).alias("linked_entity"))
    counts = c.mentions.groupBy("surface").agg(F.count(F.lit(1)).alias("n_open"))
    after = lists.apply(lists.initial(counts, folded), lists.deltas_by_surface(links, folded))
    view = f"entity_state_{uuid.uuid4().hex}"
    after.join(folded.select("entity_id", "category").distinct(), "entity_id").select("category", "entity_id", "mn", "mx").createOrReplaceTempView(view)
    name = register_topk_entities(spark)
    return spark.sql(f"SELECT * FROM {name}(TABLE({view}) PARTITION BY category ORDER BY (mx DESC, mn DESC, entity_id), 3)")


@operator("op_sql_parameters", "SELECT entity_id, n FROM (SELECT p_name || '#' || p_brand AS entity_id, count(*) AS n FROM part GROUP BY 1) ORDER BY n DESC, entity_id LIMIT 5")
def _(spark, sf):
    """Parametrised SQL over views."""
    register(spark, sf, "part")
    return spark.sql("SELECT concat(p_name, :sep, p_brand) AS entity_id, count(*) AS n FROM part GROUP BY 1 ORDER BY n DESC, entity_id LIMIT 5", args={"sep": "#"})


# --- sampling and counters ----------------------------------------------------------------------------------------


@operator("op_sample_by_hash", "SELECT count(*) AS n FROM events WHERE ('0x' || substr(md5('8:' || event_id), 1, 13))::BIGINT / pow(2, 52) < 0.1")
def _(spark, sf):
    """A sample that any engine draws alike."""
    return load(spark, sf, "events").filter(unit_draw(F.lit(8), F.col("event_id")) < 0.1).agg(F.count(F.lit(1)).alias("n"))


@operator("op_sample_stratified", "SELECT event_type, count(*) AS n, true AS near FROM events GROUP BY 1")
def _(spark, sf):
    """sampleBy: a tenth of each kind. The kinds, their sizes, and whether the sample's lies within five standard
    deviations of a tenth."""
    events = load(spark, sf, "events")
    kinds = [r[0] for r in events.select("event_type").distinct().collect()]
    sample = events.sampleBy("event_type", dict.fromkeys(kinds, 0.1), seed=1).groupBy("event_type").agg(F.count(F.lit(1)).alias("taken"))
    both = events.groupBy("event_type").agg(F.count(F.lit(1)).alias("n")).join(sample, "event_type", "left")
    return both.select("event_type", "n", (F.abs(F.coalesce("taken", F.lit(0)) - 0.1 * F.col("n")) <= 5 * F.sqrt(0.09 * F.col("n"))).alias("near"))


@operator("op_observe", "SELECT count(*) AS rows, count(*) FILTER (l_quantity < 5) AS few FROM lineitem")
def _(spark, sf):
    """Counters read off a running query."""
    from pyspark.sql import Observation

    seen = Observation(f"links_{uuid.uuid4().hex}")
    load(spark, sf, "lineitem").observe(seen, F.count(F.lit(1)).alias("rows"), F.count_if(F.col("l_quantity") < 5).alias("few")).write.format("noop").mode("overwrite").save()
    found = seen.get
    return spark.createDataFrame([(found["rows"], found["few"])], T.StructType([T.StructField("rows", T.LongType()), T.StructField("few", T.LongType())]))
