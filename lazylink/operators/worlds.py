"""Possible worlds: exact enumeration of small instances, hashed draws, and the share of worlds that an entity wins."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import reduce
from operator import add

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lazylink.functions.columns import unit_draw
from lazylink.functions.normal import critical
from lazylink.model import OTHER
from lazylink.streaming.folders import sent

MOST_ENUMERATED = 1 << 20
#: Candidates of a surface whose bounds are compared one after another by compiled code.
FEW = 32


def draw(cands: DataFrame, worlds: int, seed: int, uniform: Column | None = None) -> DataFrame:
    """mention_id, world, entity_id of all draws but those of OTHER.

    A draw depends on seed, mention and world only, so it can be made again anywhere instead of being stored. Candidates
    stay nested, in id order: there is one row, and one draw, for each mention and world, whatever the candidates are.
    """
    packed = cands.groupBy("mention_id").agg(F.sort_array(F.collect_list(F.struct("entity_id", "p"))).alias("choices"))
    rows = packed.withColumn("world", F.explode(F.sequence(F.lit(0), F.lit(worlds - 1))))
    rows = rows.withColumn("u", unit_draw(F.lit(seed), F.col("mention_id"), F.col("world")) if uniform is None else uniform)
    start = F.struct(F.lit(0.0).alias("high"), F.lit(None).cast("string").alias("pick"))

    def step(s: Column, c: Column) -> Column:
        high = s["high"] + c["p"]
        return F.struct(high.alias("high"), F.when(s["pick"].isNull() & (F.col("u") < high), c["entity_id"]).otherwise(s["pick"]).alias("pick"))

    return rows.select("mention_id", "world", F.aggregate("choices", start, step)["pick"].alias("entity_id")).filter("entity_id is not null")


def world_counts(draws: DataFrame, linked: DataFrame | None = None) -> DataFrame:
    """entity_id, world, n: mentions of the entity in the world, those already linked (entity_id, n_linked) included."""
    counts = draws.groupBy("entity_id", "world").agg(F.count(F.lit(1)).alias("n"))
    if linked is None:
        return counts
    every = draws.select("world").distinct().crossJoin(linked.filter("n_linked > 0"))
    return counts.unionByName(every.select("entity_id", "world", F.col("n_linked").alias("n"))).groupBy("entity_id", "world").agg(F.sum("n").alias("n"))


def counts_by_surface(mentions: DataFrame, folded: DataFrame, worlds: int, seed: int) -> DataFrame:
    """`world_counts` of the draws of all mentions (mention_id, surface) whose candidates are those of their surface.

    The draws are those of `draw`. Candidates are packed once for each surface, not for each mention, and no draw leaves
    its task: a task sends its counts by surface, candidate and world. A draw is compared as hexadecimal digits with the
    bounds of the candidates, which says the same as the numbers do. Rows that repeat a mention repeat its candidates.
    """
    packed = folded.groupBy("surface").agg(F.sort_array(F.collect_list(F.struct("entity_id", "p"))).alias("choices"))
    packed = sent(packed.withColumn("bounds", upper_bounds(F.col("choices"))))
    longest = packed.agg(F.max(F.size("bounds"))).first()[0] or 0
    rows = mentions.groupBy("mention_id", "surface").agg(F.count(F.lit(1)).cast("int").alias("times")).join(packed, "surface")
    key = F.concat(F.lit(f"{seed}:"), F.col("mention_id").cast("string"), F.lit(":"))

    def tally(rows: DataFrame, bounds: Column, few: bool) -> DataFrame:
        drawn = rows.select("surface", "times", key.alias("key"), bounds.alias("bounds"))
        drawn = drawn.select("surface", "times", "key", "bounds", F.posexplode(F.array(*[F.lit(str(w)) for w in range(worlds)])).alias("world", "name"))
        drawn = drawn.select("surface", "times", "bounds", "world", F.md5(F.concat("key", "name")).alias("digest"))
        passed = lambda i: F.coalesce((F.get("bounds", F.lit(i)) <= F.col("digest")).cast("int"), F.lit(0))
        # few bounds are compared by compiled code; the digest is named twice in either case, so that it is taken once
        at = reduce(add, map(passed, range(max(2, longest)))) if few else F.when(F.col("digest") < F.get("bounds", F.lit(0)), 0).otherwise(F.size(F.filter("bounds", lambda b: b <= F.col("digest"))))
        return drawn.groupBy("surface", "times", at.alias("at"), "world").agg(F.count(F.lit(1)).alias("n"))

    each = F.flatten(F.transform("choices", lambda c: F.array_repeat(c, F.col("times"))))
    counts = tally(rows.filter("times = 1"), F.col("bounds"), longest <= FEW).union(tally(rows.filter("times > 1"), upper_bounds(each), False))
    chosen = F.get("choices", F.floor(F.col("at") / F.col("times")).cast("int"))["entity_id"]
    named = counts.join(packed, "surface").select(chosen.alias("entity_id"), "world", "n").filter("entity_id is not null")
    return named.groupBy("entity_id", "world").agg(F.sum("n").alias("n"))


def upper_bounds(choices: Column) -> Column:
    """For each of the choices (entity_id, p) the least 13 hexadecimal digits that are not below the sum of p up to it; a
    sum of 1 lies above all digits."""
    start = F.struct(F.array().cast("array<string>").alias("bounds"), F.lit(0.0).alias("high"))

    def step(s: Column, c: Column) -> Column:
        high = s["high"] + c["p"]
        digits = F.ceil(high * float(1 << 52))
        bound = F.when(digits >= 1 << 52, F.lit("~")).otherwise(F.lower(F.lpad(F.hex(digits), 13, "0")))
        return F.struct(F.array_append(s["bounds"], bound).alias("bounds"), high.alias("high"))

    return F.aggregate(choices, start, step)["bounds"]


def winners(counts: DataFrame, k: int) -> DataFrame:
    """The entities among the first k of each world, all that tie at rank k included."""
    ranked = counts.withColumn("place", F.rank().over(Window.partitionBy("world").orderBy(F.col("n").desc())))
    return ranked.filter(F.col("place") <= k)


def win_shares(counts: DataFrame, k: int, worlds: int, tau: float, sided: str = "two") -> DataFrame:
    """entity_id, p_hat (share of worlds won), lcb (its lower confidence bound) and whether that exceeds tau."""
    z = critical(tau, sided)
    shares = winners(counts, k).groupBy("entity_id").agg((F.count(F.lit(1)) / F.lit(worlds)).alias("p_hat"))
    lcb = F.col("p_hat") - z * F.sqrt(F.col("p_hat") * (1 - F.col("p_hat")) / worlds)
    return shares.withColumn("lcb", lcb).withColumn("passed", F.col("lcb") > tau)


def enumerate_worlds(cands: DataFrame) -> DataFrame:
    """world (an array of mention and entity), weight of every assignment of the mentions; for small instances only.

    Mentions are joined one after another, so a mention with c candidates multiplies the worlds by c + 1.
    """
    rest = cands.groupBy("mention_id").agg(F.lit(OTHER).alias("entity_id"), (1 - F.sum("p")).alias("p"))
    choices = cands.select("mention_id", "entity_id", "p").unionByName(rest).cache()
    sizes = choices.groupBy("mention_id").count().orderBy("mention_id").collect()
    if float(np.prod([float(r["count"]) for r in sizes])) > MOST_ENUMERATED:
        raise ValueError("too many worlds to enumerate; draw them instead")
    worlds = cands.sparkSession.createDataFrame([([], 1.0)], "world array<string>, weight double")
    for row in sizes:
        one = choices.filter(F.col("mention_id") == row["mention_id"]).select("entity_id", "p")
        worlds = worlds.crossJoin(F.broadcast(one)).select(F.array_append("world", F.col("entity_id")).alias("world"), (F.col("weight") * F.col("p")).alias("weight"))
    return worlds


def exact_win_chances(cands: DataFrame, k: int) -> DataFrame:
    """entity_id and tkp: the weight of all worlds in which the entity is among the first k, ties included.

    A world in which fewer than k entities occur is won by all entities of the candidates that occur nowhere, too,
    since none has more than they.
    """
    worlds = enumerate_worlds(cands).withColumn("id", F.monotonically_increasing_id()).cache()
    every = cands.select("entity_id").distinct()
    counts = worlds.crossJoin(F.broadcast(every)).select("id", "weight", "entity_id", F.size(F.filter("world", lambda e: e == F.col("entity_id"))).alias("n"))
    ranked = counts.withColumn("place", F.rank().over(Window.partitionBy("id").orderBy(F.col("n").desc())))
    return ranked.filter(F.col("place") <= k).groupBy("entity_id").agg(F.sum("weight").alias("tkp"))


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def hashed_draws(mention: np.ndarray, worlds: int, seed: int) -> np.ndarray:
    """One number in [0, 1) for each mention and world."""
    with np.errstate(over="ignore"):
        rows = mixed(mention.astype(np.int64).view(np.uint64) + np.uint64(seed) * np.uint64(0x9E3779B97F4A7C15))
        cells = mixed(rows[:, None] ^ mixed(np.arange(worlds, dtype=np.uint64) + np.uint64(1)))
    return (cells >> np.uint64(11)) / float(1 << 53)


def digest_draws(mention: np.ndarray, worlds: int, seed: int) -> np.ndarray:
    """The same numbers that `unit_draw` gives in SQL, for checks: 52 bits of an MD5 digest."""
    one = lambda m, w: int(hashlib.md5(f"{seed}:{m}:{w}".encode()).hexdigest()[:13], 16) / float(1 << 52)
    return np.array([[one(m, w) for w in range(worlds)] for m in mention.tolist()]).reshape(len(mention), worlds)


DRAWS = {"hash": hashed_draws, "md5": digest_draws}
VECTORS = "entity_id string, counts array<bigint>"


def vector_batch(sums: dict[str, np.ndarray]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(list(sums), pa.string()), pa.array(list(sums.values()), pa.list_(pa.int64()))], names=["entity_id", "counts"])


def sample_vectors(cands: DataFrame, worlds: int, seed: int, kind: str = "hash") -> DataFrame:
    """entity_id and counts (array of its mentions in each world), by hashed draws in Arrow batches.

    Each task adds up the vectors of the entities it meets before anything is shuffled, so what is shuffled grows with
    tasks and entities, not with mentions and worlds.
    """
    packed = cands.groupBy("mention_id").agg(F.sort_array(F.collect_list(F.struct("entity_id", "p"))).alias("choices"))
    draws = DRAWS[kind]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        for batch in batches:
            mentions = batch.column("mention_id").to_numpy(zero_copy_only=False)
            for first in range(0, len(mentions), 256):
                u = draws(mentions[first : first + 256], worlds, seed)
                for row, choices in zip(u, batch.column("choices").slice(first, 256).to_pylist(), strict=True):
                    high = 0.0
                    for c in choices:
                        low, high = high, high + c["p"]
                        hit = (row >= low) & (row < high)
                        if c["entity_id"] in sums:
                            sums[c["entity_id"]] += hit
                        else:
                            sums[c["entity_id"]] = hit.astype(np.int64)
        if sums:
            yield vector_batch(sums)

    return add_vectors(packed.mapInArrow(run, VECTORS))


def signature_counts(surfaces: DataFrame, folded: DataFrame, worlds: int, seed: int, block: int = 256) -> DataFrame:
    """entity_id, world and n from signatures (surface, n_open) and their candidates: one multinomial for each signature
    and world, on executors.

    Worlds are cut into blocks, and a signature meets each block in a row of its own, so that many tasks share a few
    large signatures. Its draws depend on seed, surface, open mentions and block only.
    """
    packed = folded.join(surfaces.filter("n_open > 0"), "surface").groupBy("surface", "n_open").agg(F.sort_array(F.collect_list(F.struct("entity_id", "p"))).alias("choices"))
    blocks = -(-worlds // block)
    rows = packed.withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))).withColumn("key", F.xxhash64(F.lit(seed), "surface", "n_open", "block"))
    rows = rows.repartition("key").select("n_open", "choices", "block", "key")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[tuple[str, int], np.ndarray] = {}
        for batch in batches:
            for r in batch.to_pylist():
                share = np.array([*[c["p"] for c in r["choices"]], 0.0])
                share[-1] = max(0.0, 1 - share.sum())
                size = min(block, worlds - r["block"] * block)
                drawn = np.random.default_rng(r["key"] & ((1 << 63) - 1)).multinomial(r["n_open"], share / share.sum(), size=size)
                for c, counts in zip(r["choices"], drawn.T, strict=False):
                    key = (c["entity_id"], r["block"])
                    sums[key] = sums[key] + counts if key in sums else counts
            if len(sums) >= 10_000:
                yield blocked(sums)
                sums = {}
        if sums:
            yield blocked(sums)

    def blocked(sums: dict[tuple[str, int], np.ndarray]) -> pa.RecordBatch:
        columns = [pa.array([e for e, _ in sums], pa.string()), pa.array([b for _, b in sums], pa.int32()), pa.array(list(sums.values()), pa.list_(pa.int64()))]
        return pa.RecordBatch.from_arrays(columns, names=["entity_id", "block", "counts"])

    parts = rows.mapInArrow(run, "entity_id string, block int, counts array<bigint>")
    cells = parts.select("entity_id", "block", F.posexplode("counts").alias("at", "n"))
    return cells.groupBy("entity_id", (F.col("block") * block + F.col("at")).alias("world")).agg(F.sum("n").alias("n"))


def add_vectors(parts: DataFrame) -> DataFrame:
    """The sum of all arrays `counts` of an entity, cell by cell."""
    cells = parts.select("entity_id", F.posexplode("counts").alias("world", "n")).groupBy("entity_id", "world").agg(F.sum("n").alias("n"))
    return cells.groupBy("entity_id").agg(F.sort_array(F.collect_list(F.struct("world", "n"))).alias("cells")).select("entity_id", F.col("cells.n").alias("counts"))


def maintain(vectors: DataFrame, cands: DataFrame, links: DataFrame, worlds: int, seed: int) -> DataFrame:
    """The vectors after links: the old draws of the linked mentions are made again and taken back, the truth is added
    in every world. Only the linked mentions are touched."""
    linked = cands.join(links.select("mention_id"), "mention_id", "left_semi")
    old = sample_vectors(linked, worlds, seed).select("entity_id", F.transform("counts", lambda x: -x).alias("counts"))
    won = links.join(cands, (links.mention_id == cands.mention_id) & (links.linked_entity == cands.entity_id), "left_semi").groupBy(F.col("linked_entity").alias("entity_id")).agg(F.count(F.lit(1)).alias("n"))
    new = won.select("entity_id", F.array_repeat("n", worlds).alias("counts"))
    return add_vectors(vectors.unionByName(old).unionByName(new))


def contenders(bounded: DataFrame, minima: DataFrame, k: int) -> DataFrame:
    """entity_id of the lists whose worlds have to be looked at: a list whose upper counter is no more than the k-th
    largest minimum over worlds (entity_id, low) can at most tie."""
    cut = minima.orderBy(F.col("low").desc()).limit(k).agg(F.when(F.count(F.lit(1)) == k, F.min("low")).otherwise(F.lit(-1)).alias("cut"))
    first = minima.orderBy(F.col("low").desc(), "entity_id").limit(k).select("entity_id")
    return bounded.crossJoin(F.broadcast(cut)).join(F.broadcast(first.withColumn("first", F.lit(True))), "entity_id", "left").filter((F.col("mx") > F.col("cut")) | F.col("first")).select("entity_id")
