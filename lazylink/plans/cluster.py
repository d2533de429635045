"""The planner for categories whose lists no driver should hold: state, signatures and ledger are tables.

A round is a few jobs. The stop test brings k + 1 lists to the driver; the mentions of the most probable signatures of
the first unsettled list are linked, a batch of them; their deltas are summed by surface and added to the state. Worlds
are drawn, counted and ranked on executors, for contenders only. The ledger is written round by round and is what a
restart would rebuild everything from. Every few rounds lineage is cut by checkpoint().
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lazylink.functions.normal import critical
from lazylink.model import LEDGER, Corpus, Linker, TopKQuery
from lazylink.operators import candidates as cand
from lazylink.operators import linking, state, stopping, worlds
from lazylink.plans.run import Clock, Limits, Run
from lazylink.streaming.folders import folder, shared


def first_lists(lists: DataFrame, k: int, x: float | None) -> list:
    """The k + 1 first lists by upper bound: by counters if x is None, else by x standard deviations around the mean."""
    if x is None:
        return stopping.first_lists(lists, k, "mx", "mn").orderBy("position").collect()
    return stopping.first_lists(stopping.bounds(lists, x), k, "apmax", "apmin").orderBy("position").collect()


def picks(open_surfaces: DataFrame, folded: DataFrame, entity: str, batch: int) -> list[tuple[str, int]]:
    """Surfaces of the entity with open mentions, most probable first, and how many of each make up a batch."""
    rows = folded.filter(F.col("entity_id") == entity).join(open_surfaces.filter("n_open > 0"), "surface").orderBy(F.col("p").desc(), "surface").limit(batch).collect()
    out, left = [], batch
    for r in rows:
        if left > 0:
            out.append((r["surface"], min(left, r["n_open"])))
            left -= r["n_open"]
    return out


def least_needed(lists: DataFrame, first: list, k: int) -> int:
    """Links that no run of the certain family can do without: the k-th largest lower counter has to reach the (k + 1)-th
    largest upper one, and one link brings either one nearer by one at most."""
    lows = [r["mn"] for r in lists.select("mn").orderBy(F.col("mn").desc()).limit(k).collect()]
    return max(0, first[k]["mx"] - lows[-1]) // 2 if len(first) > k else 0


def next_mentions(mentions: DataFrame, ledger: DataFrame, wanted: list[tuple[str, int]]) -> DataFrame:
    """The mentions of the wanted surfaces that come next by their hash and are not linked yet, so many of each."""
    each = mentions.sparkSession.createDataFrame(wanted, "surface string, wanted long")
    still = mentions.join(F.broadcast(each), "surface").join(ledger.select("mention_id"), "mention_id", "left_anti")
    order = Window.partitionBy("surface").orderBy(F.xxhash64("mention_id"), "mention_id")
    return still.withColumn("turn", F.row_number().over(order)).filter(F.col("turn") <= F.col("wanted")).drop("turn", "wanted")


def validated(lists: DataFrame, open_surfaces: DataFrame, folded: DataFrame, first: list, k: int, n: int, z: float, seed: int) -> dict[str, tuple[float, float]]:
    """Share of worlds that each of the first k lists wins, and its lower bound.

    Lists whose upper counter is no more than the k-th largest lower counter can at most tie and are left out."""
    cut = lists.orderBy(F.col("mn").desc(), "entity_id").limit(k).agg(F.min("mn").alias("cut"))
    named = [r["entity_id"] for r in first[:k]]
    kept = lists.crossJoin(F.broadcast(cut)).filter((F.col("mx") > F.col("cut")) | F.col("entity_id").isin(named)).select("entity_id", "mn")
    own = folded.join(kept.select("entity_id"), "entity_id", "left_semi")
    drawn = worlds.signature_counts(open_surfaces, own, n, seed)
    every = kept.crossJoin(F.broadcast(lists.sparkSession.range(n).select(F.col("id").cast("int").alias("world"))))
    counts = every.join(drawn, ["entity_id", "world"], "left").select("entity_id", "world", (F.col("mn") + F.coalesce("n", F.lit(0))).alias("n"))
    shares = worlds.winners(counts, k).filter(F.col("entity_id").isin(named)).groupBy("entity_id").agg((F.count(F.lit(1)) / n).alias("p_hat"))
    found = {r["entity_id"]: r["p_hat"] for r in shares.collect()}
    return {e: (p := found.get(e, 0.0), p - z * (p * (1 - p) / n) ** 0.5) for e in named}


def cluster_topk(corpus: Corpus, query: TopKQuery, linker: Linker, likely: bool = False, batch: int = 1024, cut_every: int = 4, most_refined: int = 8, limits: Limits | None = None, seed: int = 5) -> Run:
    """The greedy policy of either family, for state of any size; answers and guarantees are those of the driver's loop.

    `tie_policy` 'canonical' links until ties are settled by the smaller id, which the order of the lists does here:
    a rival that is equal and has the larger id does not stand in the way.
    """
    spark, k, limits, clock = corpus.mentions.sparkSession, query.k, limits or Limits(), Clock()
    shared(spark)
    name = "cluster_likely" if likely else "cluster_certain"
    folded = cand.fold_dictionary(corpus, query.category).checkpoint()
    open_surfaces = cand.surface_counts(corpus.mentions, folded).checkpoint()
    lists = state.initial(open_surfaces, folded).checkpoint()
    path = folder(spark)
    ledger = spark.createDataFrame([], LEDGER)
    ledger.write.parquet(path)
    alpha, refined, validations, calls, rounds, trace, partial, chances = query.tau, 0, 0, 0, 0, [], False, {}
    z = critical(query.tau)
    while True:
        now = time.perf_counter()
        x = critical(alpha) if likely and alpha < 1 else None
        first = first_lists(lists, k, x)
        top, rival = first[:k], first[k] if len(first) > k else None
        proven = settled(first_lists(lists, k, None) if x is not None else first, k, "mn", "mx", query.tie_policy)
        passed = proven or settled(first, k, "apmin", "apmax", "any") if x is not None else proven
        now, holds = clock("stop test", now), proven
        if passed and not proven:
            chances = validated(lists, open_surfaces, folded, first, k, query.worlds, z, seed)
            validations += 1
            holds = all(lcb > query.tau for _, lcb in chances.values())
            now = clock("validate", now)
        trace.append((rounds + 1, name, "validate" if passed else "filter", calls, 0, bool(passed), bool(holds), float(alpha) if likely else None, None))
        if holds:
            if proven and x is not None:
                top = first_lists(lists, k, None)[:k]
            break
        if limits.reached(calls):
            partial = True
            break
        if passed:
            refined += 1
            alpha = 1.0 if refined >= most_refined else (1 + alpha) / 2
            continue
        low, high = ("apmin", "apmax") if x is not None else ("mn", "mx")
        unsettled = [r for r in top if r["n_open"] > 0 and r[low] <= rival[high]] or [r for r in first if r["n_open"] > 0]
        entity = unsettled[0]["entity_id"] if unsettled else lists.filter("n_open > 0").orderBy(F.col("mx").desc(), "entity_id").first()["entity_id"]
        # what is needed whatever the links say is linked in one round, if it is more than a batch
        size = batch if likely else max(batch, int(min(least_needed(lists, first, k), limits.calls - calls)))
        todo = next_mentions(corpus.mentions, spark.read.schema(LEDGER).parquet(path), picks(open_surfaces, folded, entity, size))
        now = clock("pick", now)
        rounds += 1
        # the batch is linked once and kept: what follows reads the checkpoint
        linked = linker(todo).select("mention_id", "surface", "raw_entity", F.col("score").cast("double").alias("score")).checkpoint()
        links = state.accepted(linked).join(linked.select("mention_id", "surface", "raw_entity", "score"), "mention_id")
        rows = links.withColumns({"round": F.lit(rounds), "calls": F.lit(1)}).select(*[c.split()[0] for c in LEDGER.split(", ")])
        rows.write.mode("append").parquet(path)
        calls += linked.count()
        gone = linked.groupBy("surface").agg(F.count(F.lit(1)).alias("gone"))
        lists = state.apply(lists, state.deltas_by_surface(links, folded))
        open_surfaces = open_surfaces.join(F.broadcast(gone), "surface", "left").select("surface", (F.col("n_open") - F.coalesce("gone", F.lit(0))).alias("n_open"))
        if rounds % cut_every == 0:
            lists, open_surfaces = lists.checkpoint(), open_surfaces.checkpoint()
        clock("link", now)
    answer = [(r["entity_id"], r["mn"], r["mx"], r["mu"], *chances.get(r["entity_id"], (None, None)), name) for r in top]
    return Run(name, [r["entity_id"] for r in top], answer, calls, trace, clock.spent, validations=validations, partial=partial, alpha=alpha if likely else None)


def settled(first: list, k: int, low: str, high: str, tie_policy: str) -> bool:
    """Whether none of the first k lists can be passed by the next one."""
    if len(first) <= k:
        return True
    rival = first[k]
    tied = lambda r: tie_policy == "any" or r["entity_id"] < rival["entity_id"]
    return all(r[low] > rival[high] or (r[low] == rival[high] and tied(r)) for r in first[:k])
