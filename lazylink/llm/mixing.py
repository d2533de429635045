"""Mixing sources to target weights by repetition rates. Native only."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lazylink.llm.common import word_count


def unit_hash(seed: int, *keys: Column) -> Column:
    """A number in [0, 1) that depends on the seed and the keys only: 52 bits of an MD5 digest."""
    text = F.concat_ws(":", F.lit(str(seed)), *[F.coalesce(k.cast("string"), F.lit("null")) for k in keys])
    return F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("long") / F.lit(float(2**52))


def source_targets(sizes: DataFrame, weights: Sequence[int] = (1, 2, 3), most: int = 3) -> DataFrame:
    """Adds the column `target` to the columns source and source_size.

    Sources, ordered by code point with null last, get the weights in turn. The total of all sizes is shared by
    weight; no target exceeds `most` times the source's size, and what is cut off goes to the others by weight until
    none is above. The fixed point is found without a loop: once sources are ordered by the share level at which they
    reach their limit, those before the first source that stays under it are the ones cut.
    """
    turn = F.pmod(F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1, F.lit(len(weights)))
    w = F.element_at(F.array(*[F.lit(int(x)).cast("long") for x in weights]), (turn + 1).cast("int"))
    rows = sizes.withColumn("weight", w).withColumn("limit", F.col("source_size") * most)
    order = Window.orderBy(F.col("limit") / F.col("weight"), F.col("source").asc_nulls_last())
    before, everything = order.rowsBetween(Window.unboundedPreceding, -1), Window.partitionBy(F.lit(1))
    rows = rows.withColumns(
        {
            "left": F.sum("source_size").over(everything) - F.coalesce(F.sum("limit").over(before), F.lit(0)),
            "left_weight": F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0)),
        }
    )
    rows = rows.withColumn("cut", F.col("left") * F.col("weight") > F.col("limit") * F.col("left_weight"))
    # the first source that stays under its limit fixes the level of all after it; one row, so it may be broadcast
    free = rows.filter(~F.col("cut")).orderBy(F.col("limit") / F.col("weight"), F.col("source").asc_nulls_last()).limit(1)
    free = free.select(F.col("left").alias("free_size"), F.col("left_weight").alias("free_weight"))
    target = F.when(F.col("cut") | F.col("free_size").isNull(), F.col("limit").cast("double")).otherwise(F.col("free_size") * F.col("weight") / F.col("free_weight"))
    return rows.join(F.broadcast(free), F.lit(True), "left").select("source", "source_size", target.alias("target"))


def rated(docs: DataFrame, weights: Sequence[int] = (1, 2, 3), most: int = 3, seed: int = 17) -> DataFrame:
    """@row (all columns of `docs`), @size, @source_size, @target and @copies of each row.

    The repetition rate of a source is target / source_size. A row is taken floor(rate) times, and once more if a
    number drawn from the seed and its id is below the fraction. So no row is taken more than `most` times, and a
    rerun takes the same rows. Only sums for each source leave the map side, and the table of sources, one row each,
    joins back with a null-safe key (broadcast where Spark's own size check allows).
    """
    row = F.struct(F.lit(0).alias("@"), *[F.col(f"`{c}`") for c in docs.columns])
    sized = docs.select(row.alias("@row"), F.col("doc_id").alias("@id"), F.col("source").alias("@source"), word_count(F.col("text")).alias("@size"))
    sizes = sized.groupBy(F.col("@source").alias("source")).agg(F.sum("@size").alias("source_size"))
    targets = source_targets(sizes, weights, most).select(F.col("source").alias("@own"), F.col("source_size").alias("@source_size"), F.col("target").alias("@target"))
    rows = sized.join(targets, F.col("@source").eqNullSafe(F.col("@own")))
    rate = F.when(F.col("@source_size") > 0, F.col("@target") / F.col("@source_size")).otherwise(F.lit(0.0))
    copies = F.floor(rate) + (unit_hash(seed, F.col("@id")) < rate - F.floor(rate)).cast("long")
    return rows.select("@row", "@size", "@source_size", "@target", F.when(F.col("@source_size") > 0, copies).otherwise(F.lit(0)).cast("long").alias("@copies"))


def mix(docs: DataFrame, weights: Sequence[int] = (1, 2, 3), most: int = 3, seed: int = 17) -> DataFrame:
    """Adds size, source_size, target and copies to each row of `docs` (doc_id, text, source and any others).

    Null or blank text has size 0; a source of size 0 has target 0 and copies 0. Null sources form one source, last in
    order. Rows with the same id draw the same number. Extra columns pass through; the four added ones replace any of
    the same name. An empty table gives no rows.
    """
    added = ("size", "source_size", "target", "copies")
    kept = [F.col("@row").getField(c).alias(c) for c in docs.columns if c not in added]
    return rated(docs, weights, most, seed).select(*kept, *[F.col(f"@{c}").alias(c) for c in added])


def mixture(docs: DataFrame, weights: Sequence[int] = (1, 2, 3), most: int = 3, seed: int = 17) -> DataFrame:
    """The rows of `docs`, each as often as the mix takes it, with just their own columns, whatever these are called."""
    taken = rated(docs, weights, most, seed).filter(F.col("@copies") > 0)
    repeated = taken.select("@row", F.explode(F.sequence(F.lit(1), F.col("@copies").cast("int"))).alias("@turn"))
    return repeated.select(*[F.col("@row").getField(c).alias(c) for c in docs.columns])
