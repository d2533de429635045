"""Exact deduplication by a 128-bit content hash, with the bytes compared inside each hash group. Native only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lazylink.llm.common import SPACE


def normalised(text: Column) -> Column:
    """Each run of ASCII white space becomes one space; null counts as empty."""
    return F.regexp_replace(F.coalesce(text, F.lit("")), SPACE + "+", " ")


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each row of `docs`: its id, keep_id (smallest id with an equal text), group_size, kept, text_sha256.

    The grouping key is the 128-bit hash together with the text itself, so equal hashes of different bytes never meet:
    the hash map of the aggregation compares the bytes of rows that share a hash. Partial aggregation collapses a hot
    group on the map side, so only one row of a group leaves each task, and the way back joins fixed-size digests.

    Null text is the empty text. Null ids come after all others: such a row is kept only in a group without any other
    id. A repeated row (same id and text) is returned as often as it came; `kept` is true for one id, so for each of
    its repeats. Ties cannot occur, since ids order rows. Columns other than the two named are not read. An empty
    table gives no rows.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), normalised(F.col(text_col)).alias("body"))
    rows = rows.select("doc_id", "body", F.unhex(F.md5("body")).alias("h128"), F.sha2("body", 256).alias("text_sha256"))
    groups = rows.groupBy("h128", "body", "text_sha256").agg(F.min("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size"))
    groups = groups.select("h128", F.col("text_sha256").alias("digest"), "keep_id", "group_size")
    members = rows.select("doc_id", F.col("h128").alias("h"), "text_sha256")
    joined = members.join(groups, (members.h == groups.h128) & (members.text_sha256 == groups.digest))
    return joined.select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), "text_sha256")


def drop_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of `docs` that stay, with all their columns; of repeats of one row only one.

    One aggregation: the group's key is hash and normalised bytes, the value the row with the smallest id.
    """
    names = docs.columns
    packed = docs.select(
        normalised(F.col(text_col)).alias("body"), F.struct(F.col(id_col).isNull().alias("no_id"), F.col(id_col).alias("id")).alias("rank"), F.struct(*[F.col(f"`{c}`") for c in names]).alias("row")
    )
    best = packed.groupBy(F.unhex(F.md5("body")).alias("h128"), "body").agg(F.min_by("row", "rank").alias("row"))
    return best.select(*[F.col("row").getField(c).alias(c) for c in names])
