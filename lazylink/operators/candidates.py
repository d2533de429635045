"""Categories, candidates and their fold to one category."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lazylink.functions.columns import unit_draw
from lazylink.model import Corpus


#: Most steps from a category to its ancestors; a longer way can only go round a cycle.
DEEPEST = 64


def closure(edges: DataFrame) -> DataFrame:
    """ancestor and descendant of every pair that the edges (child, parent) connect; a recursive query.

    Categories that lie in a cycle are descendants of each other, and of themselves. The recursion counts its steps and
    ends after `DEEPEST`, so that a cycle ends too."""
    spark = edges.sparkSession
    view = f"lazylink_edges_{uuid.uuid4().hex}"
    edges.select("child", "parent").distinct().createOrReplaceTempView(view)
    return spark.sql(f"""
        WITH RECURSIVE reach(ancestor, descendant, way) AS (
          SELECT parent, child, array(parent) FROM {view}
          UNION ALL
          SELECT e.parent, r.descendant, array_append(r.way, e.parent) FROM reach r JOIN {view} e ON e.child = r.ancestor
          WHERE size(r.way) < {DEEPEST} AND NOT array_contains(r.way, e.parent))
        SELECT DISTINCT ancestor, descendant FROM reach""")


def members_of(corpus: Corpus, category: str) -> DataFrame:
    """entity_id of all entities of a category or of one below it."""
    below = closure(corpus.edges).filter(F.col("ancestor") == category).select(F.col("descendant").alias("category"))
    wanted = below.union(corpus.edges.sparkSession.createDataFrame([(category,)], "category string"))
    return corpus.members.join(F.broadcast(wanted.distinct()), "category", "left_semi").select("entity_id").distinct()


def fold_dictionary(corpus: Corpus, category: str) -> DataFrame:
    """The dictionary's candidates of the category. What is missing to 1 for a surface is its share of OTHER.

    Folding the dictionary, not the mentions, touches each surface once however often it is mentioned; surfaces
    without a candidate drop out, so the join with mentions filters them before anything is shuffled.
    """
    return corpus.dictionary.join(members_of(corpus, category), "entity_id", "left_semi").select("surface", "entity_id", "p")


def candidates(mentions: DataFrame, folded: DataFrame) -> DataFrame:
    """mention_id, entity_id, p. Spark broadcasts the folded dictionary where its size is under the session's limit."""
    return mentions.select("mention_id", "surface").join(folded, "surface").select("mention_id", "entity_id", "p")


def other_share(cands: DataFrame) -> DataFrame:
    """p_other of each mention."""
    return cands.groupBy("mention_id").agg((F.lit(1.0) - F.sum("p")).alias("p_other"))


def surface_counts(mentions: DataFrame, folded: DataFrame) -> DataFrame:
    """How many mentions each surface of the folded dictionary has: the signatures, as many as surfaces.

    Counting comes before the join, so what is shuffled is one partial count for each surface and task.
    """
    counts = mentions.groupBy("surface").agg(F.count(F.lit(1)).alias("n_open"))
    return counts.join(folded.select("surface").distinct(), "surface", "left_semi")


def add_noise(dictionary: DataFrame, level: float = 0.1, seed: int = 7) -> DataFrame:
    """Each candidate's probability times a number from (1 - level, 1 + level), OTHER unchanged, then scaled to sum to 1."""
    factor = F.lit(1 - level) + F.lit(2 * level) * unit_draw(F.lit(seed), F.col("surface"), F.col("entity_id"))
    noisy = dictionary.withColumn("q", F.col("p") * factor)
    surface = Window.partitionBy("surface")
    total = F.sum("q").over(surface) + F.greatest(F.lit(0.0), 1 - F.sum("p").over(surface))
    return noisy.select("surface", "entity_id", (F.col("q") / total).alias("p"))


def members_by_category(corpus: Corpus, categories: list[str]) -> DataFrame:
    """category and entity_id of all entities of each category, or of one below it."""
    wanted = corpus.edges.sparkSession.createDataFrame([(c,) for c in categories], "category string")
    below = closure(corpus.edges).select(F.col("ancestor").alias("category"), F.col("descendant").alias("lowest"))
    inside = F.broadcast(wanted.join(below, "category").union(wanted.select("category", F.col("category"))).distinct())
    return corpus.members.withColumnRenamed("category", "lowest").join(inside, "lowest").select("category", "entity_id").distinct()


def selectivity(corpus: Corpus, categories: list[str]) -> DataFrame:
    """For each category the share of all mentions that have a candidate in it. Mentions are counted by surface once."""
    wanted = corpus.edges.sparkSession.createDataFrame([(c,) for c in categories], "category string")
    surfaces = corpus.dictionary.join(members_by_category(corpus, categories), "entity_id").select("category", "surface").distinct()
    counts = corpus.mentions.groupBy("surface").agg(F.count(F.lit(1)).alias("n"))
    hit = surfaces.join(counts, "surface").groupBy("category").agg(F.sum("n").alias("hit"))
    total = corpus.mentions.agg(F.count(F.lit(1)).alias("total"))
    rows = wanted.join(hit, "category", "left").crossJoin(F.broadcast(total)).select("category", F.coalesce("hit", F.lit(0).cast("long")).alias("hit"), "total")
    return rows.withColumn("selectivity", F.round(F.col("hit") / F.col("total"), 6))


def ambiguity(corpus: Corpus) -> DataFrame:
    """Mean number of candidates of a mention that has any."""
    sizes = corpus.dictionary.groupBy("surface").agg(F.count(F.lit(1)).alias("n"))
    counts = corpus.mentions.groupBy("surface").agg(F.count(F.lit(1)).alias("m"))
    return counts.join(sizes, "surface").agg(F.sum("m").alias("mentions"), F.round(F.sum(F.col("m") * F.col("n")) / F.sum("m"), 6).alias("mean_candidates"))
