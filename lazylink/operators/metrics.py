"""Measures of answers, runs and lists."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def exact_ranks(answer: DataFrame, counts: DataFrame) -> DataFrame:
    """entity_id and exact_rank of each answered entity: one more than the number of entities with more mentions; an
    entity never mentioned ranks behind all.

    The answer's few rows meet the counts in one partial aggregation; the counts are neither sorted nor ranked."""
    own = answer.select("entity_id").join(counts.select("entity_id", F.col("n").alias("own")), "entity_id", "left").select("entity_id", F.coalesce("own", F.lit(0)).alias("own"))
    more = counts.filter("n > 0").select("n").join(F.broadcast(own), F.col("n") > F.col("own"))
    ahead = more.groupBy("entity_id").agg(F.count(F.lit(1)).alias("ahead"))
    return own.join(ahead, "entity_id", "left").select("entity_id", (F.coalesce("ahead", F.lit(0)) + 1).alias("exact_rank"))


def quality(answer: DataFrame, counts: DataFrame, k: int) -> DataFrame:
    """precision (share of the answer within the exact first k, ties included) and rank_distance (mean of how far
    behind rank k an answered entity is)."""
    place = F.col("exact_rank")
    return exact_ranks(answer, counts).agg(F.round(F.avg((place <= k).cast("double")), 6).alias("precision"), F.round(F.sum(F.greatest(place - k, F.lit(0))) / k, 6).alias("rank_distance"))


def saving(calls: DataFrame) -> DataFrame:
    """How many times fewer links each method made than linking everything, and than the random one: rows (corpus,
    category, k, method, calls, mentions) give the columns of_all and of_random (null without a random run). A run
    without any link counts as one."""
    own = F.greatest(F.col("calls"), F.lit(1))
    group = Window.partitionBy("corpus", "category", "k")
    random = F.max(F.when(F.col("method") == "random", F.col("calls"))).over(group)
    return calls.withColumns({"of_all": F.round(F.col("mentions") / own, 6), "of_random": F.round(random / own, 6)})


def el_calls(ledger: DataFrame) -> DataFrame:
    return ledger.agg(F.countDistinct("mention_id").alias("el_calls"))


def coverage(ledger: DataFrame, cands: DataFrame) -> DataFrame:
    """Share of links whose entity was among the mention's candidates, OTHER left out."""
    rows = ledger.filter(F.col("linked_entity") != "OTHER")
    hit = rows.join(cands, (rows.mention_id == cands.mention_id) & (rows.linked_entity == cands.entity_id), "left_semi").agg(F.count(F.lit(1)).alias("inside"))
    return rows.agg(F.count(F.lit(1)).alias("links")).crossJoin(hit).select("links", "inside", F.round(F.col("inside") / F.greatest("links", F.lit(1)), 6).alias("coverage"))


def filter_quality(trace: DataFrame, necessary: int) -> DataFrame:
    """Confusion counts of the filter over a run. The run ends with the one true positive; a pass that validation
    refused is a false positive; links beyond those necessary are false negatives; earlier refusals are true negatives."""
    sums = trace.agg(
        F.max("el_calls").alias("calls"),
        F.count_if(F.col("filter_pass") & ~F.col("mc_pass")).alias("fp"),
        F.count_if(~F.col("filter_pass") & (F.col("el_calls") < necessary)).alias("tn"),
    )
    rows = sums.select(F.lit(1).cast("long").alias("tp"), "fp", "tn", F.greatest(F.col("calls") - necessary, F.lit(0)).cast("long").alias("fn"))
    ratio = lambda a, b: F.round(a / F.greatest(b, F.lit(1)), 6)
    tp, fp, tn, fn = (F.col(c) for c in ("tp", "fp", "tn", "fn"))
    return rows.withColumns({"accuracy": ratio(tp + tn, tp + tn + fp + fn), "precision": ratio(tp, tp + fp), "recall": ratio(tp, tp + fn), "specificity": ratio(tn, tn + fp), "miss_rate": ratio(fn, fn + tp)})


def list_profile(state: DataFrame, top: int = 20) -> DataFrame:
    """Mean size and mean standard deviation of the first lists by mean."""
    first = state.orderBy(F.col("mu").desc(), "entity_id").limit(top)
    return first.agg(F.count(F.lit(1)).alias("lists"), F.round(F.avg("mx"), 6).alias("mean_size"), F.round(F.avg(F.sqrt("var")), 6).alias("mean_sigma"))


def mean_gap(state: DataFrame, counts: DataFrame, worlds: int, top: int = 20) -> DataFrame:
    """Mean relative gap, over the first lists by mean, between the mean of the normal model and that over worlds
    (entity_id, world, n)."""
    first = state.orderBy(F.col("mu").desc(), "entity_id").limit(top).select("entity_id", "mu", "n_linked")
    drawn = counts.groupBy("entity_id").agg((F.sum("n") / worlds).alias("drawn"))
    gap = F.abs(F.coalesce("drawn", F.lit(0.0)) + F.col("n_linked") - F.col("mu")) / F.col("mu")
    return first.join(drawn, "entity_id", "left").agg(F.count(F.lit(1)).alias("lists"), F.round(F.avg(gap), 6).alias("mean_gap"))


def modelled_seconds(calls: DataFrame, measured: float, ms_per_call: float = 44.0) -> DataFrame:
    """What a run would take with a linker of the given latency: nothing ever sleeps."""
    return calls.withColumn("modelled_s", F.round(F.col("el_calls") * (ms_per_call / 1000) + measured, 6))
