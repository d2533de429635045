"""Stop tests, filters and effort estimates on entity lists, each a top-(k+1) and an aggregate."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lazylink.functions.normal import critical


def first_lists(state: DataFrame, k: int, high: str, low: str) -> DataFrame:
    """The k + 1 lists of largest `high`, with their position; ties by larger `low`, then smaller id."""
    order = [F.col(high).desc(), F.col(low).desc(), F.col("entity_id").asc()]
    top = state.orderBy(*order).limit(k + 1)
    return top.withColumn("position", F.row_number().over(Window.orderBy(*order)))


def with_rival(first: DataFrame, k: int, high: str) -> DataFrame:
    """The first k lists, each beside the next list's `high` (0 if there is none)."""
    rival = first.agg(F.coalesce(F.max(F.when(F.col("position") == k + 1, F.col(high))), F.lit(0)).alias("rival"))
    return first.filter(F.col("position") <= k).crossJoin(rival)


def certain_stops(state: DataFrame, ks: list[int]) -> DataFrame:
    """For each k: stop, whether each of the first k lists has at least as many sure mentions as the next can have; and
    ENL, the links that are missing for it at best. The lists are ordered once, up to the largest k."""
    first = first_lists(state, max(ks), "mx", "mn").select("position", "mn", "mx")
    each = first.withColumn("k", F.explode(F.array(*[F.lit(k) for k in ks]))).filter(F.col("position") <= F.col("k") + 1)
    rival = F.coalesce(F.max(F.when(F.col("position") == F.col("k") + 1, F.col("mx"))).over(Window.partitionBy("k")), F.lit(0))
    rows = each.withColumn("rival", rival).filter(F.col("position") <= F.col("k"))
    gap = F.greatest(F.col("rival") - F.col("mn"), F.lit(0))
    found = rows.groupBy("k").agg(F.bool_and(F.col("mn") >= F.col("rival")).alias("stop"), F.sum(gap).cast("long").alias("enl"))
    every = state.sparkSession.range(1).select(F.explode(F.array(*[F.lit(k) for k in ks])).alias("k"))
    return every.join(found, "k", "left").select("k", F.coalesce("stop", F.lit(True)).alias("stop"), F.coalesce("enl", F.lit(0).cast("long")).alias("enl"))


def certain_stop(state: DataFrame, k: int) -> DataFrame:
    """stop and enl for one k."""
    return certain_stops(state, [k]).drop("k")


def bounds(state: DataFrame, x: float | Column, clamp: bool = False) -> DataFrame:
    """Adds apmin and apmax, the mean minus and plus x standard deviations, within the counters if `clamp`."""
    low, high = F.col("mu") - x * F.sqrt("var"), F.col("mu") + x * F.sqrt("var")
    if clamp:
        low, high = F.greatest(low, F.col("mn")), F.least(high, F.col("mx"))
    return state.withColumns({"apmin": low, "apmax": high})


def enc_term(apmin: Column, rival: Column, mu: Column, mx: Column, n_open: Column, other_open: Column) -> Column:
    """Links that one of the first lists is expected to need; a fully linked list leaves it to its rivals."""
    gap = F.greatest(rival - apmin, F.lit(0.0))
    return F.when(gap == 0, 0.0).when(n_open == 0, other_open).otherwise(gap / F.greatest(1 - mu / mx, F.lit(1e-12)))


def filter_tests(state: DataFrame, k: int, confidences: list[float], open_mentions: Column | float, sided: str = "two") -> DataFrame:
    """For each confidence alpha: passed, whether each of the first k lists by apmax has an apmin of at least the next
    list's apmax; and ENC, the expected number of links until then, at most the number of open mentions.

    The state is read once; each confidence keeps its first k + 1 lists in every task before anything is shuffled."""
    every = F.explode(F.array(*[F.struct(F.lit(a).alias("alpha"), F.lit(critical(a, sided)).alias("x")) for a in confidences])).alias("at")
    rows = bounds(state.select("entity_id", "n_open", "mx", "mu", "var", every).select("*", "at.alpha", "at.x"), F.col("x"))
    order = Window.partitionBy("alpha").orderBy(F.col("apmax").desc(), F.col("apmin").desc(), F.col("entity_id").asc())
    first = rows.withColumn("position", F.row_number().over(order)).filter(F.col("position") <= k + 1)
    rival = F.coalesce(F.max(F.when(F.col("position") == k + 1, F.col("apmax"))).over(Window.partitionBy("alpha")), F.lit(0.0))
    first = first.withColumn("rival", rival).filter(F.col("position") <= k)
    most = F.lit(float(open_mentions)) if isinstance(open_mentions, (int, float)) else open_mentions.cast("double")
    term = enc_term(F.col("apmin"), F.col("rival"), F.col("mu"), F.col("mx"), F.col("n_open"), most)
    return first.groupBy("alpha").agg(F.bool_and(F.col("apmin") >= F.col("rival")).alias("passed"), F.least(F.sum(term), F.max(most)).alias("enc"))


def filter_test(state: DataFrame, k: int, confidence: float, open_mentions: int, sided: str = "two") -> DataFrame:
    """alpha, passed and enc for one confidence."""
    return filter_tests(state, k, [confidence], open_mentions, sided)


def benefit_scores(surfaces: DataFrame, folded: DataFrame, state: DataFrame, k: int) -> DataFrame:
    """surface and benefit: how much one link of a mention of the surface is expected to lower ENL.

    Only surfaces with a candidate among the first 2k lists count. Each outcome (a candidate, or OTHER) lowers the
    upper counter of the candidates it passes over by one and raises the winner's lower one, so at most C lists move
    and the first k + 1 + C lists suffice. What is joined is the signatures of these lists times their outcomes.
    """
    now = certain_stop(state, k).select("enl")
    most = folded.groupBy("surface").agg(F.count(F.lit(1)).alias("c")).agg(F.max("c")).first()[0] or 0
    order = [F.col("mx").desc(), F.col("mn").desc(), F.col("entity_id").asc()]
    head = state.orderBy(*order).limit(k + 1 + most).select("entity_id", "mn", "mx")
    near = state.orderBy(*order).limit(2 * k).select("entity_id")
    wanted = folded.join(F.broadcast(near), "entity_id", "left_semi").select("surface").distinct().join(surfaces.filter("n_open > 0"), "surface", "left_semi")
    own = folded.join(wanted, "surface", "left_semi")
    outcomes = own.select("surface", F.col("entity_id").alias("outcome"), "p").union(own.groupBy("surface").agg(F.lit("OTHER").alias("outcome"), (1 - F.sum("p")).alias("p")))
    grid = outcomes.crossJoin(F.broadcast(head))
    touched = own.select("surface", "entity_id", F.lit(1).alias("touched"))
    grid = grid.join(touched, ["surface", "entity_id"], "left")
    won = F.col("entity_id") == F.col("outcome")
    moved = grid.withColumns({"mn": F.col("mn") + won.cast("long"), "mx": F.col("mx") - F.when(F.col("touched").isNotNull() & ~won, 1).otherwise(0)})
    ranked = moved.withColumn("position", F.row_number().over(Window.partitionBy("surface", "outcome", "p").orderBy(*order))).filter(F.col("position") <= k + 1)
    rival = F.coalesce(F.max(F.when(F.col("position") == k + 1, F.col("mx"))), F.lit(0))
    after = ranked.groupBy("surface", "outcome", "p").agg(rival.alias("rival"), F.collect_list(F.when(F.col("position") <= k, F.col("mn"))).alias("lows"))
    enl = F.aggregate("lows", F.lit(0).cast("long"), lambda s, x: s + F.greatest(F.col("rival") - x, F.lit(0)))
    expected = after.select("surface", (F.col("p") * enl).alias("part")).groupBy("surface").agg(F.sum("part").alias("expected"))
    return expected.crossJoin(F.broadcast(now)).select("surface", (F.col("enl") - F.col("expected")).alias("benefit"))
