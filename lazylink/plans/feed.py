"""Mentions for the planner, linked when they are picked.

The planner asks for mentions of signatures. Which ones is settled by a hash of the mention id: what is fetched is a
range of hash values, so a fetch is a filtered scan without sorting or numbering mentions, and the same mentions come
whatever the partitioning. Fetching does not link. The linker sees a mention when it is picked, and never before: for
each request it gets exactly the mentions that are handed out, as one small table.

A linker that costs nothing (the experiments' truth) says so by an attribute `free`. Then whole ranges are linked on
the executors as they are fetched, scans after the first bring all that is left, and only mentions handed out count as
calls. What comes is kept in columns, and the ledger is the order in which signatures were handed out.
"""

from __future__ import annotations

import time
from array import array
from collections import deque

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lazylink.model import LEDGER, OTHER, Linker
from lazylink.plans.lists import Lists
from lazylink.plans.packed import Rows

#: Links on the driver before they are written to a ledger in storage, if there is one.
WRITTEN_AT = 10_000
#: Signatures of which a fetch takes the first mentions along.
TOGETHER = 64
#: How many times more mentions a fetch brings when linking costs nothing: then they are just names and scores.
FREE_BLOCK = 16
#: Mentions that a further fetch brings when linking costs nothing: the scan then takes longer than bringing them.
MOST_FETCHED = 4_000_000
#: Up to so many surfaces a scan filters by name, before it computes ids and places.
NAMED = 1000


class Feed:
    """calls: mentions handed out. seen: rows that the linker was given."""

    def __init__(self, mentions: DataFrame, lists: Lists, linker: Linker, block: int = 4096, threshold: float = 0.5, ledger_path: str | None = None):
        place = F.xxhash64("mention_id").bitwiseAND(F.lit((1 << 52) - 1)) / F.lit(float(1 << 52))
        self.columns, self.mentions = mentions.columns, mentions.withColumn("place", place)
        self.free = getattr(linker, "free", False)
        self.linker, self.block, self.threshold, self.ledger_path = linker, block * (FREE_BLOCK if self.free else 1), threshold, ledger_path
        self.surfaces, self.total = lists.surfaces, lists.n_open.copy()
        self.number = {s: i for i, s in enumerate(lists.surfaces)}
        self.entity = {e: i for i, e in enumerate(lists.entities)}
        self.waiting: dict[int, deque] = {}
        self.until: dict[int, float] = {}
        self.links = Rows(LEDGER)
        # of a free linker: rows of each signature and what they mean, how many were handed out, and in which order
        self.rows: dict[int, pa.Table] = {}
        self.means: dict[int, np.ndarray] = {}
        self.at = np.zeros(len(lists.surfaces), np.int64)
        self.order, self.written = array("i"), 0
        self.calls = self.seen = self.fetches = 0
        self.link_seconds = 0.0
        self.ahead = deque(np.argsort(-self.total, kind="stable").tolist())

    @property
    def spark(self) -> SparkSession:
        return self.mentions.sparkSession

    def fetch(self, sigs: list[int]) -> None:
        """The next hash range of each signature, about `block` mentions long, and the first few mentions of the most
        frequent signatures that were not asked for yet, since each fetch is a scan."""
        self.fetches += 1
        share = {s: self.block / max(1, int(self.total[s])) for s in sigs}
        each, rest = max(1, self.block // TOGETHER), self.block
        while self.ahead and rest > 0 and len(share) < len(sigs) + TOGETHER:
            s = self.ahead.popleft()
            if s not in share and s not in self.until:
                n = min(int(self.total[s]), rest if self.free else each)
                share[s], rest = n / max(1, int(self.total[s])), rest - n
        if self.free and self.fetches > 1:
            self.grow(share)
        ranges = []
        for s, part in share.items():
            low = self.until.get(s, 0.0)
            if low >= 1:
                raise LookupError(f"no open mention of {self.surfaces[s]} is left")
            self.until[s] = min(1.0, low + part)
            ranges.append((self.surfaces[s], int(s), low, self.until[s]))
        wanted = self.spark.createDataFrame(ranges, "surface string, sig int, low double, high double")
        mentions = self.mentions
        if len(ranges) <= NAMED:
            mentions = mentions.filter(F.col("surface").isin([r[0] for r in ranges]))
        rows = mentions.join(F.broadcast(wanted), "surface").filter((F.col("place") >= F.col("low")) & (F.col("place") < F.col("high"))).drop("low", "high")
        if self.free:
            rows = self.linker(rows).select("sig", "place", "mention_id", "raw_entity", F.col("score").cast("double").alias("score"))
            self.keep(rows.toArrow())
            return
        table = rows.drop("sig").toArrow()
        self.arrow = table.select(self.columns).schema
        for r in sorted(table.to_pylist(), key=lambda r: (r["place"], r["mention_id"])):
            self.waiting.setdefault(self.number[r["surface"]], deque()).append(r)

    def grow(self, share: dict[int, float]) -> None:
        """A further fetch brings all that is left, also of other signatures, the most frequent ones first."""
        rest = MOST_FETCHED
        for s in [*share, *(s for s in np.argsort(-self.total, kind="stable").tolist() if s not in share)]:
            if rest <= 0 and s not in share:
                break
            left, n = 1.0 - self.until.get(s, 0.0), max(1, int(self.total[s]))
            if left > 0:
                share[s] = 1.0 if left * n <= rest else max(share.get(s, 0.0), rest / n)
                rest -= left * n

    def keep(self, table: pa.Table) -> None:
        self.seen += table.num_rows
        table = table.sort_by([("sig", "ascending"), ("place", "ascending"), ("mention_id", "ascending")]).drop_columns(["place"])
        sure = pc.fill_null(pc.and_(pc.is_valid(table["raw_entity"]), pc.greater_equal(table["score"], self.threshold)), False)
        linked = pc.if_else(sure, table["raw_entity"], OTHER)
        means = pc.index_in(linked, value_set=pa.array(list(self.entity), pa.string())).fill_null(-1).to_numpy().astype(np.int32)
        table = table.append_column("linked_entity", linked)
        for name in ("raw_entity", "linked_entity"):
            at = table.column_names.index(name)
            table = table.set_column(at, name, table[name].dictionary_encode())
        sigs, begin = np.unique(table["sig"].to_numpy(), return_index=True)
        for s, low, high in zip(sigs.tolist(), begin.tolist(), [*begin[1:].tolist(), table.num_rows], strict=True):
            rows = table.slice(low, high - low).drop_columns(["sig"])
            self.rows[s] = pa.concat_tables([self.rows[s], rows]) if s in self.rows else rows
            self.means[s] = np.concatenate([self.means.get(s, np.zeros(0, np.int32)), means[low:high]])

    def coming(self, sig: int, n: int) -> np.ndarray:
        """What the next mentions of the signature mean, n at most and at least one if one is open. They are known since
        linking costs nothing, and none of them is handed out."""
        while len(self.means.get(sig, ())) == self.at[sig] and self.until.get(sig, 0.0) < 1:
            self.fetch([sig])
        return self.means.get(sig, np.zeros(0, np.int32))[self.at[sig] : self.at[sig] + n]

    def take_known(self, sigs: np.ndarray) -> None:
        """Hands out the next mention of each signature named, whose outcomes were read."""
        self.at += np.bincount(sigs, minlength=len(self.at))
        self.order.frombytes(np.asarray(sigs, np.int32).tobytes())
        self.calls += len(sigs)
        if self.ledger_path and self.calls - self.written >= WRITTEN_AT:
            self.write_ledger()

    @property
    def handed(self) -> Rows:
        """The links that are not in storage yet."""
        if not self.free:
            return self.links
        rows = Rows(LEDGER)
        for r in self.table().to_pylist():
            rows.append(tuple(r.values()))
        return rows

    def table(self) -> pa.Table:
        """The same as a table."""
        if not self.free:
            return self.links.table()
        order = np.frombuffer(self.order, np.int32) if self.order else np.zeros(0, np.int32)
        calls = np.argsort(order, kind="stable")
        sigs, n = np.unique(order, return_counts=True)
        parts = [self.rows[s].slice(int(self.at[s]) - m, m) for s, m in zip(sigs.tolist(), n.tolist(), strict=True)]
        if not parts:
            return Rows(LEDGER).table()
        found = pa.concat_tables(parts).take(pa.array(np.argsort(calls)))
        names = [c.split()[0] for c in LEDGER.split(", ")]
        columns = {name: found[name].cast(pa.string()) if name.endswith("entity") else found[name] for name in found.column_names}
        columns |= {"round": pa.array(np.arange(self.written + 1, self.calls + 1, dtype=np.int32)), "calls": pa.array(np.ones(len(order), np.int32))}
        return pa.table([columns[name] for name in names], names=names)

    def link(self, rows: list) -> dict:
        """Entity and score of each picked mention."""
        self.seen += len(rows)
        begin = time.perf_counter()
        # a small Arrow table becomes a local relation: no job, and no Python worker, hands the mentions over
        given = pa.Table.from_pylist([{c: r[c] for c in self.columns} for r in rows], schema=self.arrow)
        picked = self.spark.createDataFrame(given, self.mentions.select(*self.columns).schema)
        linked = self.linker(picked).select("mention_id", "raw_entity", F.col("score").cast("double").alias("score")).collect()
        self.link_seconds += time.perf_counter() - begin
        return {r["mention_id"]: (r["raw_entity"], r["score"]) for r in linked}

    def take(self, sigs: list[int]) -> list[int]:
        """The next mention of each signature named is linked; the numbers of the entities they mean, or -1."""
        wanted: dict[int, int] = {}
        for s in sigs:
            wanted[s] = wanted.get(s, 0) + 1
        if self.free:
            while short := [s for s, n in wanted.items() if len(self.means.get(s, ())) - self.at[s] < n]:
                self.fetch(short)
            found, at = [], {s: int(self.at[s]) for s in wanted}
            for s in sigs:
                found.append(int(self.means[s][at[s]]))
                at[s] += 1
            self.take_known(np.array(sigs, np.int32))
            return found
        while short := [s for s, n in wanted.items() if len(self.waiting.get(s, ())) < n]:
            self.fetch(short)
        rows = [self.waiting[s].popleft() for s in sigs]
        found, out = self.link(rows), []
        for r in rows:
            raw, score = found.get(r["mention_id"], (None, 0.0))
            linked = raw if raw is not None and score is not None and score >= self.threshold else OTHER
            self.calls += 1
            self.links.append((r["mention_id"], raw, score, linked, self.calls, 1))
            out.append(self.entity.get(linked, -1))
        if self.ledger_path and len(self.links) >= WRITTEN_AT:
            self.write_ledger()
        return out

    def write_ledger(self) -> None:
        """Appends the links so far to the ledger in storage and forgets them here."""
        self.spark.createDataFrame(self.table(), LEDGER).write.mode("append").parquet(self.ledger_path)
        self.links, self.order, self.written = Rows(LEDGER), array("i"), self.calls

    def ledger(self) -> DataFrame:
        """The links so far; `round` numbers the calls."""
        if not self.ledger_path:
            return self.spark.createDataFrame(self.table(), LEDGER)
        if self.calls > self.written or not self.calls:
            self.write_ledger()
        return self.spark.read.schema(LEDGER).parquet(self.ledger_path)


class Replay:
    """Known outcomes of each signature's mentions, in the order of their hashes: for runs that are repeated with the
    truth at hand. Plain arrays, so it can be sent to executors.

    A mention takes one byte: the place of what it means among its signature's candidates, or -1. The bytes are shared by
    all categories that are cut out of one load; `entity` has what the places stand for in one of them."""

    def __init__(self, codes: np.ndarray, start: np.ndarray, first: np.ndarray, sigs: np.ndarray, entity: np.ndarray):
        self.codes, self.start, self.first, self.sigs, self.entity = codes, start, first, sigs, entity
        self.at = None
        self.calls = 0

    @classmethod
    def load(cls, mentions: DataFrame, lists: Lists, linker: Linker, threshold: float = 0.5) -> Replay:
        """Links all mentions of the lists' surfaces. They are sorted on the executors and only their bytes come here."""
        spark = mentions.sparkSession
        sizes = np.diff(lists.start)
        sig = np.repeat(np.arange(len(lists.surfaces), dtype=np.int32), sizes)
        kind = np.int8 if sizes.max(initial=0) < 128 else np.int32
        code = (np.arange(len(sig)) - np.repeat(lists.start[:-1], sizes)).astype(kind)
        frame = lambda **columns: spark.createDataFrame(pa.table(columns))
        known = frame(surface=pa.array(lists.surfaces, pa.string()), sig=pa.array(np.arange(len(lists.surfaces), dtype=np.int32)))
        meant = frame(sig=pa.array(sig), linked=pa.array(lists.entities, pa.string()).take(pa.array(lists.ent)), code=pa.array(code))
        linked = linker(mentions.join(F.broadcast(known), "surface"))
        accepted = F.when(F.col("score") >= threshold, F.col("raw_entity"))
        rows = linked.select("sig", "mention_id", accepted.alias("linked"))
        rows = rows.join(F.broadcast(meant), ["sig", "linked"], "left").select("sig", "mention_id", F.coalesce("code", F.lit(-1)).cast("byte" if kind is np.int8 else "int").alias("code"))
        # the hash is taken anew where rows are sorted, so that it is not sent along
        place = F.xxhash64("mention_id").bitwiseAND(F.lit((1 << 52) - 1))
        codes = rows.orderBy("sig", place, "mention_id").select("code").toArrow().column("code").to_numpy()
        ends = np.concatenate([[0], np.cumsum(lists.n_open)])
        if len(codes) != ends[-1]:
            raise ValueError(f"{len(codes)} mentions where {ends[-1]} were counted")
        return cls(codes, ends, lists.start[:-1].astype(np.int32), np.arange(len(lists.surfaces), dtype=np.int32), lists.ent.astype(np.int32))

    def cut(self, sigs: np.ndarray, number: np.ndarray) -> Replay:
        """Some of the signatures, with other numbers of the entities (-1: none)."""
        return Replay(self.codes, self.start, self.first, self.sigs[sigs], number.astype(np.int32)[self.entity])

    def copy(self) -> Replay:
        return Replay(self.codes, self.start, self.first, self.sigs, self.entity)

    def counts(self, size: int) -> np.ndarray:
        """Mentions that mean each of the first `size` entities."""
        out = np.zeros(size, np.int64)
        for s in self.sigs:
            codes = self.codes[self.start[s] : self.start[s + 1]]
            seen = np.bincount(codes[codes >= 0])
            entity = self.entity[self.first[s] : self.first[s] + len(seen)]
            np.add.at(out, entity[entity >= 0], seen[entity >= 0])
        return out

    #: Outcomes can be read before they are handed out.
    free = True

    def coming(self, sig: int, n: int) -> np.ndarray:
        """What the next mentions of the signature mean, n at most; none of them is handed out."""
        if self.at is None:
            self.at = self.start[self.sigs]
        own, at = self.sigs[sig], self.at[sig]
        codes = self.codes[at : min(at + n, self.start[own + 1])].astype(np.int64)
        return np.where(codes >= 0, self.entity[self.first[own] + np.maximum(codes, 0)], -1)

    def take_known(self, sigs: np.ndarray) -> None:
        """Hands out the next mention of each signature named, whose outcomes were read."""
        self.at += np.bincount(sigs, minlength=len(self.at))
        self.calls += len(sigs)

    def take(self, sigs: list[int]) -> list[int]:
        out = []
        if self.at is None:
            self.at = self.start[self.sigs]
        for s in sigs:
            own, at = self.sigs[s], self.at[s]
            if at >= self.start[own + 1]:
                raise LookupError(f"no open mention of signature {s} is left")
            self.at[s] = at + 1
            code = self.codes[at]
            out.append(int(self.entity[self.first[own] + code]) if code >= 0 else -1)
        self.calls += len(sigs)
        return out
