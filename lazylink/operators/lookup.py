"""Finding mentions in text: preparation, dictionary, longest match, index search."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lazylink.functions.columns import word_list
from lazylink.model import Lookup
from lazylink.sources.corpora import shares

# Words that carry no mention, and marks of the platform.
STOP_WORDS = ["a", "an", "and", "at", "by", "for", "in", "is", "of", "on", "or", "rt", "the", "to", "via", "with"]


def normalise(posts: DataFrame, text_col: str = "text", stop_words: list[str] = STOP_WORDS) -> DataFrame:
    """Adds `tokens`: words in lower case without links, handles, tags' marks and stop words."""
    bare = F.regexp_replace(F.coalesce(F.col(text_col), F.lit("")), r"https?://[^ \t\n]+|@[A-Za-z0-9_]+", " ")
    return posts.withColumn("tokens", F.filter(word_list(bare), lambda w: ~w.isin(stop_words)))


def build_dictionary(entities: DataFrame) -> DataFrame:
    """surface, entity_id, p from entities (surface, entity_id, popularity): each candidate's share of the popularity."""
    return shares(entities.groupBy("surface", "entity_id").agg(F.sum("popularity").alias("n")))


def spans(tokens: Column, most: int) -> Column:
    """All runs of 1 to `most` tokens, each with its first place and length."""
    at = F.sequence(F.lit(0), F.size(tokens) - 1)
    runs = lambda n: F.transform(F.filter(at, lambda i: i + n <= F.size(tokens)), lambda i: F.struct(i.alias("start"), F.lit(n).alias("n"), F.array_join(F.slice(tokens, i + 1, n), " ").alias("surface")))
    return F.when(F.size(tokens) > 0, F.concat(*[runs(n) for n in range(1, most + 1)])).otherwise(F.array().cast("array<struct<start:int,n:int,surface:string>>"))


def longest_match(posts: DataFrame, surfaces: DataFrame, most: int = 3, id_col: str = "post_id") -> DataFrame:
    """post_id, ord, surface of the mentions in `tokens`: from left to right, always the longest run of tokens that is a
    surface; runs never overlap.

    Candidate runs meet the surfaces in a join; the choice within a post is a fold over its few matches.
    """
    rows = posts.select(F.col(id_col).alias("post_id"), F.explode(spans(F.col("tokens"), most)).alias("span"))
    rows = rows.select("post_id", "span.start", "span.n", "span.surface").join(surfaces.select("surface").distinct(), "surface", "left_semi")
    found = rows.groupBy("post_id").agg(F.sort_array(F.collect_list(F.struct("start", (-F.col("n")).alias("back"), "surface"))).alias("found"))
    start = F.struct(F.lit(0).alias("free"), F.array().cast("array<string>").alias("taken"))
    picked = F.aggregate(
        "found", start, lambda s, x: F.when(x["start"] >= s["free"], F.struct((x["start"] - x["back"]).alias("free"), F.array_append(s["taken"], x["surface"]).alias("taken"))).otherwise(s)
    )
    return found.select("post_id", F.posexplode(picked["taken"]).alias("ord", "surface"))


def dictionary_lookup(surfaces: DataFrame, most: int = 3) -> Lookup:
    """Longest matches with a dictionary, as a lookup that can be handed in."""
    return lambda posts: longest_match(posts, surfaces, most)


def mentions(posts: DataFrame, find: Lookup) -> DataFrame:
    """mention_id, post_id, ord and surface of what any lookup finds in posts (post_id, tokens). Ids depend on the post
    and the mention's place only."""
    found = find(posts)
    if missing := {"post_id", "ord", "surface"} - set(found.columns):
        raise ValueError(f"a lookup has to give {sorted(missing)}")
    return found.select(F.xxhash64("post_id", "ord").alias("mention_id"), "post_id", "ord", "surface")


def index_top(mentions: DataFrame, articles: DataFrame, n: int = 5) -> DataFrame:
    """Candidates as a search would give them: for each surface the n articles (entity_id, words) with the best score.

    The score is BM25-like: inverse document frequency times a saturated term frequency, lengths left out. Scores are
    made probabilities by their share among the hits.
    """
    words = articles.select("entity_id", F.explode("words").alias("word"))
    tf = words.groupBy("word", "entity_id").agg(F.count(F.lit(1)).alias("tf"))
    df = tf.groupBy("word").agg(F.count(F.lit(1)).alias("df"))
    total = articles.agg(F.count(F.lit(1)).alias("total"))
    queries = mentions.select("surface").distinct().select("surface", F.explode(F.split("surface", " ")).alias("word"))
    idf = F.log(1 + (F.col("total") - F.col("df") + 0.5) / (F.col("df") + 0.5))
    hits = queries.join(tf, "word").join(df, "word").crossJoin(F.broadcast(total)).groupBy("surface", "entity_id").agg(F.sum(idf * F.col("tf") / (F.col("tf") + 1.2)).alias("n"))
    ranked = hits.withColumn("place", F.row_number().over(Window.partitionBy("surface").orderBy(F.round("n", 9).desc(), "entity_id"))).filter(F.col("place") <= n)
    return shares(ranked)
