"""Mention corpora over the given tables. Each is a set of lazy DataFrames; nothing runs here.

catalogue  orders as posts, their lines as mentions of part names, which stand for product lines (name and brand)
wordsense  documents as posts, their words as mentions, which stand for the word in one of the languages of the pages
handles    events as posts, a handle that several users share as the mention, users as entities
places     lines of orders as posts, the supplier's region as the mention, nations as entities
dialogue   turns of conversations, with the senses of wordsense
vectors    embeddings, a group of labels as the mention, labels as entities
segments   groups of customers as mentions of market segments: a small question over a whole table
worked     twelve literal mentions with known results
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lazylink.functions.columns import row_id, word_list
from lazylink.model import OTHER, Corpus
from lazylink.sources.tables import load

# Groups of nouns, which are the lowest categories of the catalogue.
CATALOGUE_GROUPS = {
    "mid_gear_bolt": ["gear", "bolt"],
    "mid_rod_plate_ring": ["rod", "plate", "ring"],
    "mid_widget_gizmo": ["widget", "gizmo"],
    "top_anvil_bolt_gear_rod": ["anvil", "bolt", "gear", "rod"],
    "top_plate_ring_rod_widget": ["plate", "ring", "rod", "widget"],
    "top_anvil_bolt_gear_gizmo_plate": ["anvil", "bolt", "gear", "gizmo", "plate"],
}
CATALOGUE_LOW = ["gear", "bolt", "rod", "plate", "ring", "widget"]
LANGUAGE_GROUPS = {"romance": ["fr", "es"], "germanic": ["de", "en"], "all_words": ["romance", "germanic"]}


def edge_frame(spark: SparkSession, groups: dict[str, list[str]]) -> DataFrame:
    return spark.createDataFrame([(c, p) for p, cs in groups.items() for c in cs], "child string, parent string")


def line_id() -> Column:
    """Order and line number are no key of the lines; all numbers of a line together are."""
    cents = lambda c: F.round(F.col(c) * 100).cast("long")
    return row_id(*[F.col(c) for c in ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")], cents("l_quantity"), cents("l_extendedprice"), cents("l_discount"), cents("l_tax"))


def shares(pairs: DataFrame, weight: str = "n") -> DataFrame:
    """surface, entity_id and the share p of the surface's weight."""
    return pairs.select("surface", "entity_id", (F.col(weight) / F.sum(weight).over(Window.partitionBy("surface"))).alias("p"))


def catalogue(spark: SparkSession, sf_dir: str) -> Corpus:
    part, lines = load(spark, sf_dir, "part"), load(spark, sf_dir, "lineitem")
    entity = F.concat("p_name", F.lit("#"), "p_brand")
    pairs = part.groupBy(F.col("p_name").alias("surface"), entity.alias("entity_id")).agg(F.count(F.lit(1)).alias("n"))
    lines = lines.join(part.select("p_partkey", "p_name", "p_brand"), lines.l_partkey == F.col("p_partkey"))
    score = F.when(F.col("l_quantity") < 5, F.lit(0.3)).otherwise(F.lit(0.9))
    mentions = lines.select(line_id().alias("mention_id"), F.col("l_orderkey").alias("post_id"), F.col("p_name").alias("surface"), entity.alias("truth"), score.alias("score"))
    brand = F.regexp_extract("p_brand", "([0-9]+)$", 1).cast("int")
    members = part.filter(brand % 5 != 0).select(entity.alias("entity_id"), F.substring_index("p_name", " ", -1).alias("category")).distinct()
    return Corpus("catalogue", mentions, shares(pairs), members, edge_frame(spark, CATALOGUE_GROUPS))


def page_body() -> Column:
    """A page's text without mark-up, scripts and styles."""
    return F.regexp_replace(F.regexp_replace("html", r"(?s)<(script|style)[^>]*>.*?</(script|style)>", " "), r"(?s)<[^>]*>", " ")


def page_phrases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of the pages seen three times or more, and their pairs seen twice or more."""
    from lazylink.operators.lookup import spans

    # the words are a column of their own, or each run would split the page again
    pages = load(spark, sf_dir, "pages").select(word_list(page_body()).alias("words"))
    found = pages.select(F.explode(spans(F.col("words"), 2)).alias("s")).select("s.n", "s.surface")
    return found.groupBy("surface").agg(F.count(F.lit(1)).alias("seen"), F.max("n").alias("n")).filter("seen >= 4 - n").select("surface")


def page_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """surface and lang of every word of the pages, mark-up and scripts left out."""
    pages = load(spark, sf_dir, "pages").select(F.regexp_extract("url", "/(en|fr|de|es)/", 1).alias("lang"), word_list(page_body()).alias("words"))
    return pages.filter("lang <> ''").select("lang", F.explode("words").alias("surface"))


def word_dictionary(spark: SparkSession, sf_dir: str, least: int = 3) -> DataFrame:
    pairs = page_words(spark, sf_dir).groupBy("surface", "lang").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= least)
    return shares(pairs.select("surface", F.concat("surface", F.lit("|"), "lang").alias("entity_id"), "n"))


def word_members(dictionary: DataFrame) -> DataFrame:
    return dictionary.select("entity_id", F.substring_index("entity_id", "|", -1).alias("category")).distinct()


def wordsense(spark: SparkSession, sf_dir: str) -> Corpus:
    dictionary = word_dictionary(spark, sf_dir)
    docs = load(spark, sf_dir, "documents").select("doc_id", "lang", F.posexplode(word_list(F.col("text"))).alias("pos", "surface"))
    mentions = docs.select((F.col("doc_id") * 1_000_000 + F.col("pos")).alias("mention_id"), F.col("doc_id").alias("post_id"), "surface", F.concat("surface", F.lit("|"), "lang").alias("truth"), F.lit(0.9).alias("score"))
    return Corpus("wordsense", mentions, dictionary, word_members(dictionary), edge_frame(spark, LANGUAGE_GROUPS))


def handles(spark: SparkSession, sf_dir: str) -> Corpus:
    events = load(spark, sf_dir, "events").select("event_id", "user_id", "ts")
    bounds = events.agg(F.greatest(F.lit(1), F.round(F.countDistinct("user_id") / 13)).cast("long").alias("handles"), (F.min("ts") + F.expr("INTERVAL 10 DAYS")).alias("until"))
    events = events.join(F.broadcast(bounds), F.lit(True))
    handle = F.concat(F.lit("h"), F.pmod("user_id", "handles").cast("string"))
    entity = F.concat(F.lit("user"), F.col("user_id").cast("string"))
    pairs = events.groupBy(handle.alias("surface"), entity.alias("entity_id")).agg((F.sum((F.col("ts") < F.col("until")).cast("long")) + 1).alias("n"))
    mentions = events.select(F.col("event_id").alias("mention_id"), F.col("event_id").alias("post_id"), handle.alias("surface"), entity.alias("truth"), F.lit(0.9).alias("score"), "ts")
    customer, nation = load(spark, sf_dir, "customer"), load(spark, sf_dir, "nation")
    region = load(spark, sf_dir, "region")
    members = customer.join(nation, customer.c_nationkey == nation.n_nationkey).select(F.concat(F.lit("user"), F.col("c_custkey").cast("string")).alias("entity_id"), F.col("n_name").alias("category"))
    edges = nation.join(region, nation.n_regionkey == region.r_regionkey).select(F.col("n_name").alias("child"), F.col("r_name").alias("parent"))
    return Corpus("handles", mentions, shares(pairs), members, edges.unionByName(region.select(F.col("r_name").alias("child"), F.lit("world").alias("parent"))))


def places(spark: SparkSession, sf_dir: str) -> Corpus:
    supplier, nation, region = (load(spark, sf_dir, t) for t in ("supplier", "nation", "region"))
    where = supplier.join(F.broadcast(nation.join(region, nation.n_regionkey == region.r_regionkey)), F.col("s_nationkey") == F.col("n_nationkey"))
    where = where.select("s_suppkey", F.col("n_name").alias("entity_id"), F.col("r_name").alias("surface"))
    pairs = where.groupBy("surface", "entity_id").agg(F.count(F.lit(1)).alias("n"))
    lines = load(spark, sf_dir, "lineitem")
    mentions = lines.join(where, lines.l_suppkey == where.s_suppkey).select(line_id().alias("mention_id"), F.col("l_orderkey").alias("post_id"), "surface", F.col("entity_id").alias("truth"), F.lit(0.9).alias("score"))
    members = nation.join(region, nation.n_regionkey == region.r_regionkey).select(F.col("n_name").alias("entity_id"), F.col("r_name").alias("category"))
    edges = edge_frame(spark, {"two_regions": ["AFRICA", "AMERICA"], "world": ["AFRICA", "AMERICA", "ASIA", "EUROPE", "MIDDLE EAST"]})
    return Corpus("places", mentions, shares(pairs), members, edges)


def dialogue(spark: SparkSession, sf_dir: str) -> Corpus:
    """The truth is a word's sense in the language that most of the conversation's dictionary words belong to."""
    dictionary = word_dictionary(spark, sf_dir)
    turns = load(spark, sf_dir, "conversations").select("conv_id", "turn", F.posexplode(word_list(F.col("text"))).alias("pos", "surface"))
    votes = turns.join(dictionary, "surface").groupBy("conv_id", F.substring_index("entity_id", "|", -1).alias("lang")).agg(F.sum("p").alias("votes"))
    major = votes.groupBy("conv_id").agg(F.max_by("lang", F.struct(F.round("votes", 6), F.col("lang"))).alias("lang"))
    mentions = turns.join(major, "conv_id").select(
        ((F.col("conv_id") * 1000 + F.col("turn")) * 100_000 + F.col("pos")).alias("mention_id"), (F.col("conv_id") * 1000 + F.col("turn")).alias("post_id"), "surface", F.concat("surface", F.lit("|"), "lang").alias("truth"), F.lit(0.9).alias("score")
    )
    return Corpus("dialogue", mentions, dictionary, word_members(dictionary), edge_frame(spark, LANGUAGE_GROUPS))


def vectors(spark: SparkSession, sf_dir: str) -> Corpus:
    rows = load(spark, sf_dir, "embeddings")
    surface, entity = F.concat(F.lit("g"), (F.col("label") % 5).cast("string")), F.concat(F.lit("label"), F.col("label").cast("string"))
    pairs = rows.groupBy(surface.alias("surface"), entity.alias("entity_id")).agg(F.count(F.lit(1)).alias("n"))
    mentions = rows.select(F.col("vec_id").alias("mention_id"), F.col("vec_id").alias("post_id"), surface.alias("surface"), entity.alias("truth"), F.lit(0.9).alias("score"), "embedding")
    members = rows.select(entity.alias("entity_id"), F.when(F.col("label") % 2 == 0, "even").otherwise("odd").alias("category")).distinct()
    return Corpus("vectors", mentions, shares(pairs), members, edge_frame(spark, {"all_labels": ["even", "odd"]}))


# Mention, post, candidates with probabilities, and the true entity.
WORKED = [
    (1, 1, {"newer": 0.60, "older": 0.10}, "newer"),
    (2, 11, {"newer": 0.74, "older": 0.08}, "newer"),
    (3, 6, {"newer": 0.74, "older": 0.10}, "newer"),
    (4, 9, {"newer": 0.45, "older": 0.10}, OTHER),
    (5, 2, {"third": 0.60}, "third"),
    (6, 8, {"third": 0.70}, "third"),
    (7, 5, {"third": 0.50}, OTHER),
    (8, 10, {"fourth": 0.50}, "fourth"),
    (9, 4, {"fourth": 0.30}, "fourth"),
    (10, 7, {"sequel": 0.50}, "sequel"),
    (11, 8, {"star": 0.40}, "star"),
    (12, 6, {"prize": 0.20}, OTHER),
]


def worked(spark: SparkSession) -> Corpus:
    """Every mention has a surface of its own, since probabilities differ between mentions."""
    surface = lambda m: f"m{m:02d}"
    mentions = spark.createDataFrame([(m, post, surface(m), truth, 0.9) for m, post, _, truth in WORKED], "mention_id long, post_id long, surface string, truth string, score double")
    dictionary = spark.createDataFrame([(surface(m), e, p) for m, _, cands, _ in WORKED for e, p in cands.items()], "surface string, entity_id string, p double")
    members = dictionary.select("entity_id", F.lit("films").alias("category")).distinct()
    return Corpus("worked", mentions, dictionary, members, spark.createDataFrame([], "child string, parent string"))


def segments(spark: SparkSession, sf_dir: str, groups: int = 12) -> Corpus:
    """A small question over all customers: each of twelve groups of them is a mention of the market segment with most
    money in it, and its candidates are the segments by their numbers of customers. Like the worked mentions, few and each
    with a surface of its own, however large the table is."""
    group = F.pmod(F.col("c_custkey"), F.lit(groups)).alias("mention_id")
    cents = F.sum(F.round(F.col("c_acctbal") * 100).cast("long"))
    rows = load(spark, sf_dir, "customer").groupBy(group, F.col("c_mktsegment").alias("entity_id")).agg(F.count(F.lit(1)).alias("n"), cents.alias("cents")).collect()
    surface, found = lambda m: f"m{m:02d}", {}
    for r in sorted(r for r in rows if r["mention_id"] is not None and r["entity_id"] is not None):
        found.setdefault(r["mention_id"], []).append(r)
    mentions = [(m, m, surface(m), max(own, key=lambda r: (r["cents"] or 0, r["entity_id"]))["entity_id"], 0.9) for m, own in found.items()]
    pairs = [(surface(m), r["entity_id"], r["n"] / sum(x["n"] for x in own)) for m, own in found.items() for r in own]
    members = [(e, "segments") for e in sorted({p[1] for p in pairs})]
    return Corpus(
        "segments",
        spark.createDataFrame(mentions, "mention_id long, post_id long, surface string, truth string, score double"),
        spark.createDataFrame(pairs, "surface string, entity_id string, p double"),
        spark.createDataFrame(members, "entity_id string, category string"),
        spark.createDataFrame([], "child string, parent string"),
    )


BUILDERS = {"catalogue": catalogue, "wordsense": wordsense, "handles": handles, "places": places, "dialogue": dialogue, "vectors": vectors}


def build(spark: SparkSession, sf_dir: str, name: str) -> Corpus:
    return worked(spark) if name == "worked" else BUILDERS[name](spark, sf_dir)
