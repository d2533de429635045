"""SimHash near-duplicates: fingerprints, links by pigeonring filtering, and connected components of the links.

Links join fingerprints that differ in at most two bits. The 64 bits are cut into five segments that stand in a ring,
so each may hold 2/5 of a difference. By the pigeonring principle two linked fingerprints have a start in the ring from
which every chain of l consecutive segments holds at most floor(2 l / 5) differences: none in the first two, one in the
first four. So candidates agree on two neighbouring segments (the key of an equi-join, about 26 bits), and the longer
chains prune them before the whole Hamming distance is taken.

Only distinct fingerprints are compared, so exact copies cost nothing. Where many fingerprints share a key, their
pairs are never formed. Two fingerprints are linked just when some value lies within one bit of both; every member
of such a group yields its 65 near values, and those that meet in a value (65 at most) are linked to the smallest of
them. The components are the same.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lazylink.llm.common import ensure_checkpoint_dir, slices, utf8

BITS, MOST_DIFFERENCES = 64, 2
#: First bit and number of bits of the five segments, lowest first.
SEGMENTS = [(0, 13), (13, 13), (26, 13), (39, 13), (52, 12)]
#: Pairs are formed within a key only up to so many fingerprints; larger groups go through near values.
PAIRED = 32


def shingle_hashes(text: bytes, shingle: int) -> np.ndarray:
    """XXH64 (seed 42) of the shingles of the words, A-Z lowered, repeats included; the whole sequence if it is shorter."""
    import xxhash

    words = text.lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    joined, digest = b" ".join(words), xxhash.xxh64_intdigest
    if len(words) <= shingle:
        return np.array([digest(joined, 42)], np.uint64)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    view, last = memoryview(joined), len(words) - shingle + 1
    return np.fromiter((digest(view[a:b], 42) for a, b in zip(starts[:last].tolist(), ends[shingle - 1 :].tolist(), strict=True)), np.uint64, last)


def fingerprint(hashes: np.ndarray) -> int:
    """Bit b is set when more than half of the hashes have it; none: 0."""
    counts, step = np.zeros(64, np.int64), 1 << 16
    for at in range(0, len(hashes), step):
        counts += np.unpackbits(hashes[at : at + step].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * counts > len(hashes)).tobytes(), "big")


def text_fingerprint(text: bytes, shingle: int) -> int:
    return fingerprint(shingle_hashes(text, shingle))


#: Odd multipliers of the minima in a sketch.
SKETCH = 128
FACTORS = ((np.arange(1, SKETCH + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) ^ np.uint64(0x5851F42D4C957F2D)) | np.uint64(1)


def sketch(hashes: np.ndarray) -> bytes:
    """For each multiplier 16 bits of the least product; the share of equal entries of two sketches estimates which part
    of all their shingles two texts have in common."""
    least = np.full(SKETCH, np.iinfo(np.uint64).max, np.uint64)
    mixed = hashes ^ (hashes >> np.uint64(29))
    for at in range(0, len(mixed), 2048):
        least = np.minimum(least, (mixed[at : at + 2048, None] * FACTORS).min(axis=0))
    return ((least ^ (least >> np.uint64(31))) & np.uint64(0xFFFF)).astype("<u2").tobytes()


def fingerprints(docs: DataFrame, shingle: int = 5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and fp (the fingerprint's 64 bits as a signed long) of every row; null text counts as empty."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 4 << 20):
            fps = np.array([text_fingerprint(x, shingle) for x in utf8(batch.column("text"))], np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(fps.view(np.int64))], names=["doc_id", "fp"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, fp long")


def mask(turns: list[int]) -> int:
    """The bits of the segments numbered, as a signed 64-bit number."""
    value = sum(((1 << SEGMENTS[t][1]) - 1) << SEGMENTS[t][0] for t in turns)
    return value - (1 << 64) if value >> 63 else value


def ring(start: int, length: int) -> list[int]:
    return [(start + i) % len(SEGMENTS) for i in range(length)]


def chain_holds(x: Column, y: Column, start: Column) -> Column:
    """Whether every chain of segments from `start` keeps its budget of floor(2 l / 5) differences, the whole ring too."""
    differ = x.bitwiseXOR(y)
    ok = F.bit_count(differ) <= MOST_DIFFERENCES
    for length in range(len(SEGMENTS) - 1, 0, -1):
        budget = MOST_DIFFERENCES * length // len(SEGMENTS)
        masks = F.element_at(F.array(*[F.lit(mask(ring(s, length))) for s in range(len(SEGMENTS))]), start + 1)
        ok = (F.bit_count(differ.bitwiseAND(masks)) <= budget) & ok
    return ok


def links(distinct: DataFrame) -> DataFrame:
    """Edges (a, b), a smaller, whose connected components are those of all links between the fingerprints `fp`."""
    keys = F.array(*[F.struct(F.lit(s).alias("start"), F.col("fp").bitwiseAND(F.lit(mask(ring(s, 2)))).alias("key")) for s in range(len(SEGMENTS))])
    keyed = distinct.select("fp", F.explode(keys).alias("at")).select("fp", "at.start", "at.key")
    sizes = keyed.groupBy("start", "key").agg(F.count(F.lit(1)).alias("members")).filter("members > 1")
    shared = keyed.join(sizes, ["start", "key"])
    groups = shared.filter(F.col("members") <= PAIRED).groupBy("start", "key").agg(F.sort_array(F.collect_list("fp")).alias("fps"))
    partners = F.flatten(F.transform("fps", lambda x, i: F.transform(F.filter(F.slice("fps", i + 2, PAIRED), lambda y: chain_holds(x, y, F.col("start"))), lambda y: F.struct(x.alias("a"), y.alias("b")))))
    paired = groups.select(F.explode(partners).alias("pair")).select("pair.a", "pair.b")
    near = F.array(F.col("fp"), *[F.col("fp").bitwiseXOR(F.lit(1 << b if b < 63 else -(1 << 63))) for b in range(BITS)])
    crowded = shared.filter(F.col("members") > PAIRED).select("fp").distinct()
    meeting = crowded.select("fp", F.explode(near).alias("value")).groupBy("value").agg(F.collect_list("fp").alias("fps")).filter(F.size("fps") > 1)
    met = meeting.select(F.array_min("fps").alias("a"), F.explode("fps").alias("b")).filter("a < b")
    return paired.union(met).distinct()


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """node and root (the smallest node reachable) for every node of the edges (a, b), by alternating stars.

    A large-star round joins each larger neighbour of a node to the smallest neighbour, a small-star round each smaller
    one; the edges end as stars around the roots, after about log(n) rounds. Nodes meet only in joins and in minima, so
    a hub is pre-aggregated and its rows can be split. Each round is cut by checkpoint() in the shared folder.
    """
    ensure_checkpoint_dir(edges.sparkSession)

    def state(e: DataFrame) -> tuple:
        return tuple(e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())

    def star(e: DataFrame, large: bool) -> DataFrame:
        both = e.union(e.select(F.col("b").alias("a"), F.col("a").alias("b"))) if large else e.select(F.col("b").alias("a"), F.col("a").alias("b"))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("least")).withColumnRenamed("a", "node")
        joined = both.join(least, both.a == least.node)
        if large:
            moved = joined.filter(F.col("b") > F.col("a")).select(F.col("least").alias("a"), F.col("b"))
        else:
            moved = joined.select(F.col("least").alias("a"), F.explode(F.array("a", "b")).alias("b"))
        return moved.filter("a < b").distinct()

    edges = edges.filter("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct().checkpoint()
    before = state(edges)
    for _ in range(most_rounds):
        if not before[0]:
            break
        edges = star(star(edges, True), False).checkpoint()
        now = state(edges)
        if now == before:
            break
        before = now
    else:
        raise RuntimeError(f"components did not settle within {most_rounds} rounds")
    return edges.select(F.col("b").alias("node"), F.col("a").alias("root")).union(edges.select(F.col("a").alias("node"), F.col("a").alias("root")).distinct())


def near_components(docs: DataFrame, shingle: int = 5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fp and component_id (the smallest doc_id reachable over links of at most two bits) of every row.

    Null and blank texts have fingerprint 0, which is linked like any other. Null ids come last: a component of
    rows without ids has component null. Repeated rows are returned as often as they came. Very long texts are taken whole.
    Other columns are not read. An empty table gives no rows.
    """
    ensure_checkpoint_dir(docs.sparkSession)
    # the texts are hashed once; what follows reads two longs a row from the shared folder
    found = fingerprints(docs, shingle, id_col, text_col).checkpoint()
    distinct = found.groupBy("fp").agg(F.min("doc_id").alias("least_id"))
    roots = components(links(distinct.select("fp")))
    rooted = distinct.join(roots, distinct.fp == roots.node, "left").select("fp", "least_id", F.coalesce("root", "fp").alias("root"))
    # component: the smallest id of any member, without a row for each pair
    lowest = rooted.groupBy("root").agg(F.min("least_id").alias("component_id")).withColumnRenamed("root", "own_root")
    classes = rooted.join(lowest, rooted.root == lowest.own_root).select(F.col("fp").alias("class_fp"), "component_id")
    return found.join(classes, found.fp == classes.class_fp).select("doc_id", "fp", "component_id")


#: Bands of entries of a sketch, and entries of each: two texts with similarity 0.8 share a band but for 8 in 100 million.
BANDS, BAND = 16, 2
#: In a band with more members than PAIRED each is first compared with the least id and with so many next ones by sketch
#: order. That links most of a large group; all pairs that are not linked by then are compared in blocks.
NEXT = 8
#: Members in a block of a crowded band.
BLOCK = 1024
#: Ids of texts to compare that are sent to every task.
MOST_SENT = 2_000_000


#: A sketch of a pair of similarity 0.8 estimates less than 0.6 for 1 in 10 million such pairs, and at least 0.97 for 2 in
#: a billion (binomial tails of 128 entries); between these limits the texts themselves are compared.
BELOW, ABOVE = 0.2, 0.17


def needed_texts(texts: DataFrame, needed: DataFrame) -> DataFrame:
    """The rows of `texts` (doc_id, text) whose id is among `needed` (doc_id, distinct). Up to `MOST_SENT` ids go to
    every task, so that no text is moved that is not needed; beyond, texts and ids meet by a shuffle."""
    needed = needed.checkpoint()
    few = needed.count() <= MOST_SENT
    return texts.join(F.broadcast(needed) if few else needed, "doc_id", "left_semi")


def shingle_sets(texts: DataFrame, shingle: int) -> DataFrame:
    """doc_id and shingles, the sorted distinct hashes of the text's shingles as bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 4 << 20):
            sets = pa.array([np.unique(shingle_hashes(x, shingle)).tobytes() for x in utf8(batch.column("text"))], pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), sets], names=["doc_id", "shingles"])

    return texts.select("doc_id", "text").mapInArrow(run, "doc_id long, shingles binary")


def similar_edges(classes: DataFrame, texts: DataFrame, similarity: float, shingle: int) -> tuple[DataFrame, DataFrame]:
    """Edges (a, b) between classes (cid, sketch) that share at least that part of their shingles, and the members
    (cid, band, key) of crowded bands, where only some pairs were tried. Sketches settle the clear cases; for the others
    the shingles of the two texts (doc_id, text) are compared."""
    bands = F.array(*[F.struct(F.lit(j).alias("band"), F.substring("sketch", 1 + 2 * BAND * j, 2 * BAND).alias("key")) for j in range(BANDS)])
    keyed = classes.select("cid", "sketch", F.explode(bands).alias("at")).select("cid", F.xxhash64("sketch").alias("order"), "at.band", "at.key")
    sizes = keyed.groupBy("band", "key").agg(F.count(F.lit(1)).alias("members"), F.min("cid").alias("first")).filter("members > 1")
    shared = keyed.join(sizes, ["band", "key"])
    groups = shared.filter(F.col("members") <= PAIRED).groupBy("band", "key").agg(F.sort_array(F.collect_list("cid")).alias("all"))
    inner = lambda x, i: F.transform(F.slice("all", i + 2, PAIRED), lambda y: F.struct(x.alias("a"), y.alias("b")))
    paired = groups.select(F.explode(F.flatten(F.transform("all", inner))).alias("pair")).select("pair.a", "pair.b")
    crowded = shared.filter(F.col("members") > PAIRED).checkpoint()
    with_first = crowded.select(F.col("first").alias("a"), F.col("cid").alias("b"))
    # neighbours in the order of a hash of the sketch, within one of many stretches, so that no window holds a whole group
    dealt = crowded.withColumn("stretch", F.pmod(F.shiftright("order", 40), F.lit(64)))
    line = Window.partitionBy("band", "key", "stretch").orderBy("order", "cid")
    nexts = dealt.select("cid", *[F.lead("cid", i).over(line).alias(f"n{i}") for i in range(1, NEXT + 1)])
    with_next = nexts.select(F.col("cid").alias("a"), F.explode(F.array(*[F.col(f"n{i}") for i in range(1, NEXT + 1)])).alias("b")).filter("b is not null")
    pairs = paired.union(with_first).union(with_next).filter("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    own = classes.select("cid", "sketch")
    both = pairs.join(own.select(F.col("cid").alias("a"), F.col("sketch").alias("x")), "a").join(own.select(F.col("cid").alias("b"), F.col("sketch").alias("y")), "b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, y = (np.frombuffer(b"".join(batch.column(c).to_pylist()), "<u2").reshape(batch.num_rows, SKETCH) for c in ("x", "y"))
            share = (x == y).mean(axis=1)
            keep = pa.array(share >= similarity - BELOW)
            yield pa.RecordBatch.from_arrays([c.filter(keep) for c in (batch.column("a"), batch.column("b"), pa.array(share >= similarity + ABOVE))], names=["a", "b", "sure"])

    def exact(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for x, y in zip(batch.column("x"), batch.column("y"), strict=True):
                x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                both = len(np.intersect1d(x, y, assume_unique=True))
                keep.append(both >= similarity * (len(x) + len(y) - both))
            keep = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(keep), batch.column("b").filter(keep)], names=["a", "b"])

    # two longs and a flag for each pair of estimated similarity; kept, since two ways go on from here
    likely = both.select("a", "b", "x", "y").mapInArrow(run, "a long, b long, sure boolean").checkpoint()
    unsure = likely.filter("not sure").select("a", "b")
    ids = unsure.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct()
    sets = shingle_sets(needed_texts(texts, ids), shingle).checkpoint()
    close = unsure.join(sets.select(F.col("doc_id").alias("a"), F.col("shingles").alias("x")), "a").join(sets.select(F.col("doc_id").alias("b"), F.col("shingles").alias("y")), "b")
    return likely.filter("sure").select("a", "b").union(close.select("a", "b", "x", "y").mapInArrow(exact, "a long, b long")), crowded.select("cid", "band", "key")


def untried(x: np.ndarray, y: np.ndarray, band: int, least: float) -> np.ndarray:
    """Which of the sketches y are estimated to share `least` with the sketch x, and share no band before this one, where
    they were compared already."""
    equal = x == y
    earlier = equal[:, : BAND * band].reshape(len(y), band, BAND).all(axis=2).any(axis=1)
    return ~earlier & (np.count_nonzero(equal, axis=1) >= least * SKETCH)


def crowded_edges(crowded: DataFrame, roots: DataFrame, classes: DataFrame, texts: DataFrame, similarity: float, shingle: int) -> DataFrame:
    """Edges (a, b) between roots that join what `similar_edges` left apart in crowded bands; every pair of members of
    one band with different roots is compared.

    Members with the most frequent root of a band and the others are dealt into blocks, and each pair of blocks, but for
    two of that root, is a group of its own. Sketches tell which members of a pair of blocks need their shingles; a
    second round compares those. A pair of blocks sends no more rows than it has members.
    """
    at = ["band", "key"]
    members = crowded.join(roots.withColumnRenamed("node", "cid"), "cid", "left").select("cid", *at, F.coalesce("root", "cid").alias("root"))
    by_root = members.groupBy(*at, "root").agg(F.count(F.lit(1)).alias("n"))
    mixed = by_root.groupBy(*at).agg(F.max(F.struct("n", "root")).alias("main"), F.sum("n").alias("n"), F.count(F.lit(1)).alias("roots")).filter("roots > 1")
    blocks = lambda n: F.ceil(n / BLOCK).cast("int")
    sides = mixed.select(*at, F.col("main.root").alias("main"), blocks(F.col("main.n")).alias("mains"), blocks(F.col("n") - F.col("main.n")).alias("others"))
    # the blocks of the main root are numbered below 0, the others from 0
    own = F.xxhash64("cid")
    block = F.when(F.col("root") == F.col("main"), -1 - F.pmod(own, F.col("mains"))).otherwise(F.pmod(own, F.col("others"))).cast("int")
    placed = members.join(sides, at).withColumn("block", block).join(classes.select("cid", "sketch"), "cid")
    met = F.when(F.col("block") < 0, F.sequence(F.lit(0), F.col("others") - 1)).otherwise(F.sequence(-F.col("mains"), F.col("others") - 1))
    dealt = placed.withColumn("other", F.explode(met)).select("cid", "root", "sketch", *at, "block", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"))
    group, schema = [*at, "i", "j"], "cid long, root long, sketch binary, band int, key binary, block int, i int, j int"

    def parts(t: pa.Table) -> tuple:
        """Sketches and roots; the row numbers of both blocks, or of the one block twice; and the band."""
        x = np.frombuffer(b"".join(t.column("sketch").to_pylist()), "<u2").reshape(t.num_rows, SKETCH)
        block, i, j = (t.column(c).to_numpy() for c in ("block", "i", "j"))
        return x, t.column("root").to_numpy(), np.flatnonzero(block == i), np.flatnonzero(block == j), t.column("band")[0].as_py()

    def estimate(t: pa.Table) -> pa.Table:
        sketches, root, left, right, band = parts(t)
        needed, those = np.zeros(t.num_rows, bool), sketches[right]
        for a in left:
            hits = right[untried(sketches[a], those, band, similarity - BELOW) & (root[right] != root[a])]
            needed[hits] = True
            needed[a] |= len(hits) > 0
        return t.filter(pa.array(needed))

    def compare(t: pa.Table) -> pa.Table:
        sketches, root, left, right, band = parts(t)
        values = [np.frombuffer(b, np.uint64) for b in t.column("shingles").to_pylist()]
        ends = np.cumsum([len(v) for v in values])
        places = np.split(np.unique(np.concatenate(values), return_inverse=True)[1], ends[:-1])
        has, those, joined, found = np.zeros(ends[-1], bool), sketches[right], {}, []

        def find(r: int) -> int:
            while (up := joined.get(r, r)) != r:
                joined[r] = r = joined.get(up, up)
            return r

        for a in left:
            has[places[a]] = True
            for b in right[untried(sketches[a], those, band, similarity - BELOW) & (root[right] != root[a])]:
                x, y = find(int(root[a])), find(int(root[b]))
                if x == y:
                    continue
                both = int(np.count_nonzero(has[places[b]]))
                if both >= similarity * (len(places[a]) + len(places[b]) - both):
                    joined[max(x, y)] = min(x, y)
                    found.append((min(x, y), max(x, y)))
            has[places[a]] = False
        return pa.table([pa.array([x[n] for x in found], pa.int64()) for n in (0, 1)], names=["a", "b"])

    close = dealt.groupBy(*group).applyInArrow(estimate, schema).checkpoint()
    sets = shingle_sets(needed_texts(texts, close.select(F.col("cid").alias("doc_id")).distinct()), shingle)
    return close.join(sets.withColumnRenamed("doc_id", "cid"), "cid").groupBy(*group).applyInArrow(compare, "a long, b long")


def fingerprint_edges(held: DataFrame) -> DataFrame:
    """Edges (a, b) between classes (cid, fp; a class may have several) whose fingerprints are equal or differ in at most
    two bits, by the links of the pigeonring filter; each fingerprint stands for the least class that has it."""
    least = held.groupBy("fp").agg(F.min("cid").alias("least"))
    equal = held.join(least, "fp").filter("cid <> least").select(F.col("least").alias("a"), F.col("cid").alias("b"))
    near = links(least.select("fp")).withColumnsRenamed({"a": "x", "b": "y"})
    for fp, cid in (("x", "a"), ("y", "b")):
        near = near.join(least.select(F.col("fp").alias(fp), F.col("least").alias(cid)), fp)
    return equal.union(near.select("a", "b"))


def similar_roots(classes: DataFrame, texts: DataFrame, similarity: float, shingle: int, more: DataFrame | None = None) -> DataFrame:
    """node and root of every class (cid, sketch) that is linked to another one, by similarity or by an edge of `more`."""
    edges, crowded = similar_edges(classes, texts, similarity, shingle)
    roots = components(edges.union(more) if more else edges)
    if crowded.isEmpty():
        return roots
    again = components(crowded_edges(crowded, roots, classes, texts, similarity, shingle)).select(F.col("node").alias("root"), F.col("root").alias("last"))
    # a class without a link of the first round is a root of its own
    alone = again.select(F.col("root").alias("node"), "root").join(roots, "node", "left_anti")
    return roots.select("node", "root").union(alone).join(again, "root", "left").select("node", F.coalesce("last", "root").alias("root"))


def similar_components(docs: DataFrame, similarity: float = 0.8, shingle: int = 5, id_col: str = "doc_id", text_col: str = "text", chains: bool = False) -> DataFrame:
    """doc_id and component_id (the smallest doc_id reachable) over links of texts that share at least `similarity` of
    their shingles; with `chains` also over the links of `near_components`, fingerprints that differ in two bits at most.

    At five words and 0.8, fingerprints of similar texts differ in up to 15 bits, more than any key of whole segments
    can carry. Candidates therefore share a band of a min-wise sketch of the shingle hashes; sketches
    decide the clear cases and the shingles themselves the others. Neither looks at how often a shingle is repeated.
    Texts with equal sketches are one class, however many there are. Null ids come last, and their rows get the component of their class. An empty table gives no rows.
    """
    ensure_checkpoint_dir(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 4 << 20):
            hashes = [shingle_hashes(x, shingle) for x in utf8(batch.column("text"))]
            columns = [batch.column("doc_id"), pa.array([sketch(h) for h in hashes], pa.binary())]
            if chains:
                columns.append(pa.array(np.array([fingerprint(h) for h in hashes], np.uint64).view(np.int64)))
            yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "sketch", "fp"][: len(columns)])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    found = rows.mapInArrow(run, "doc_id long, sketch binary" + ", fp long" * chains).checkpoint()
    classes = found.groupBy("sketch").agg(F.min("doc_id").alias("cid"))
    # a class of rows without ids stands alone: without an id it cannot be anyone's representative
    known = classes.filter("cid is not null")
    more = fingerprint_edges(found.select("sketch", "fp").distinct().join(known, "sketch").select("cid", "fp").distinct().checkpoint()) if chains else None
    roots = similar_roots(known, rows, similarity, shingle, more)
    rooted = classes.join(roots, classes.cid == roots.node, "left").select(F.col("sketch").alias("class_sketch"), F.coalesce("root", "cid").alias("component_id"))
    return found.join(rooted, found.sketch == rooted.class_sketch).select("doc_id", "component_id")


def drop_near_duplicates(docs: DataFrame, similarity: float = 0.8, shingle: int = 5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of `docs` whose id is the smallest of their component, with all their columns; rows without an id stay.
    Components go over both kinds of links: shared shingles, and fingerprints that differ in two bits at most."""
    kept = similar_components(docs, similarity, shingle, id_col, text_col, chains=True).filter(F.col("doc_id") == F.col("component_id")).select(F.col("doc_id").alias("@kept")).distinct()
    rows = docs.join(kept, F.col(f"`{id_col}`").cast("long") == F.col("`@kept`"), "left_semi")
    return rows.unionByName(docs.filter(F.col(f"`{id_col}`").isNull()))
