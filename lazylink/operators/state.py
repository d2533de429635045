"""Entity lists: interval counters and moments, from candidates and from links."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lazylink.model import OTHER

EMPTY = ["n_linked", "n_open", "mn", "mx", "mu", "var"]


def finish(state: DataFrame) -> DataFrame:
    return state.select("entity_id", *EMPTY)


def initial(surfaces: DataFrame, folded: DataFrame) -> DataFrame:
    """State before any link, from the counts of surfaces: each candidate counts as often as its surface is mentioned."""
    rows = surfaces.join(folded, "surface")
    n, p = F.col("n_open"), F.col("p")
    out = rows.groupBy("entity_id").agg(F.sum(n).alias("n_open"), F.sum(n * p).alias("mu"), F.sum(n * p * (1 - p)).alias("var"))
    return finish(out.withColumns({"n_linked": F.lit(0).cast("long"), "mn": F.lit(0).cast("long"), "mx": F.col("n_open")}))


def deltas(links: DataFrame, cands: DataFrame) -> DataFrame:
    """What links (mention_id, linked_entity) change in the lists of their mentions' candidates; sums, so in any order.

    The winner gains a sure mention, each rival loses a possible one; an outcome outside the candidates counts as OTHER.
    """
    rows = cands.join(links.select("mention_id", "linked_entity"), "mention_id")
    won = (F.col("entity_id") == F.col("linked_entity")).cast("long")
    p = F.col("p")
    return rows.groupBy("entity_id").agg(F.sum(won).alias("d_min"), F.sum(won - 1).alias("d_max"), F.count(F.lit(1)).alias("d_open"), F.sum(won - p).alias("d_mu"), F.sum(-p * (1 - p)).alias("d_var"))


def deltas_by_surface(links: DataFrame, folded: DataFrame) -> DataFrame:
    """The same from links with their surfaces (surface, linked_entity): they are counted by both before the dictionary
    is joined, so what is joined does not grow with the links and no mention is looked up."""
    counts = links.groupBy("surface", "linked_entity").agg(F.count(F.lit(1)).alias("n"))
    rows = counts.join(folded, "surface")
    won, n, p = (F.col("entity_id") == F.col("linked_entity")).cast("long"), F.col("n"), F.col("p")
    return rows.groupBy("entity_id").agg(F.sum(n * won).alias("d_min"), F.sum(n * (won - 1)).alias("d_max"), F.sum(n).alias("d_open"), F.sum(n * (won - p)).alias("d_mu"), F.sum(-n * p * (1 - p)).alias("d_var"))


def apply(state: DataFrame, delta: DataFrame) -> DataFrame:
    """The state after the links that the deltas stand for."""
    d = lambda c: F.coalesce(F.col(c), F.lit(0))
    rows = state.join(delta, "entity_id", "left")
    return rows.select(
        "entity_id",
        (F.col("n_linked") + d("d_min")).alias("n_linked"),
        (F.col("n_open") - d("d_open")).alias("n_open"),
        (F.col("mn") + d("d_min")).alias("mn"),
        (F.col("mx") + d("d_max")).alias("mx"),
        (F.col("mu") + d("d_mu")).alias("mu"),
        F.greatest(F.col("var") + d("d_var"), F.lit(0.0)).alias("var"),
    )


def rebuild(cands: DataFrame, links: DataFrame) -> DataFrame:
    """The same state from the candidates and all links so far, for checks."""
    rows = cands.join(links.select("mention_id", "linked_entity"), "mention_id", "left")
    is_open, p = F.col("linked_entity").isNull(), F.col("p")
    won = F.coalesce(F.col("entity_id") == F.col("linked_entity"), F.lit(False)).cast("long")
    opened = is_open.cast("long")
    out = rows.groupBy("entity_id").agg(
        F.sum(won).alias("n_linked"), F.sum(opened).alias("n_open"), F.sum(won).alias("mn"), F.sum(won + opened).alias("mx"), F.sum(won + opened * p).alias("mu"), F.sum(opened * p * (1 - p)).alias("var")
    )
    return finish(out)


def accepted(linked: DataFrame, threshold: float = 0.5) -> DataFrame:
    """mention_id and linked_entity: the linker's entity from the threshold on, else OTHER."""
    keep = F.col("raw_entity").isNotNull() & (F.col("score") >= threshold)
    return linked.select("mention_id", F.when(keep, F.col("raw_entity")).otherwise(F.lit(OTHER)).alias("linked_entity"))
