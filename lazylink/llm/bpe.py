"""Byte-level BPE: encoding by merging in padded matrices bucketed by length, and decoding.

A text is cut by the pre-tokeniser's pattern. The distinct pieces of a batch are laid out as rows of integer matrices,
one matrix for each length class. In a round every row merges its leftmost pair of least rank: the ranks of all pairs
of a row are kept beside the row, looked up in a hash table of packed pairs, and only the two pairs next to a merge are
looked up again. Rows without a mergeable pair leave the matrix, so that it shrinks from round to round.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from collections.abc import Iterable, Iterator
from itertools import chain, pairwise, repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lazylink.llm.common import slices, utf8, worker_cache

NO_RANK = np.int32(2**31 - 1)
#: Above so many bytes a piece is merged with a heap, in time n log n; a row of a matrix takes n rounds of n.
LONGEST_ROW = 256
#: Cells of a matrix that are worked on at once.
CELLS = 1 << 20
#: Pieces whose ids a worker remembers: about 60 MB of them, since two workers share an executor with its JVM.
REMEMBERED = 250_000


class PairTable:
    """Rank of the token that two tokens make together, by open addressing on the packed pair."""

    def __init__(self, left: np.ndarray, right: np.ndarray, rank: np.ndarray):
        keys = (left.astype(np.uint64) << np.uint64(32)) | right.astype(np.uint64)
        self.bits = max(4, int(2 * len(keys)).bit_length())
        self.keys = np.full(1 << self.bits, np.iinfo(np.uint64).max, np.uint64)
        self.ranks = np.full(1 << self.bits, NO_RANK, np.int32)
        self.probes = 0
        todo = np.arange(len(keys))
        while len(todo):  # each round places, for every free slot, one of the keys that want it
            slot = self.slots(keys[todo], self.probes)
            free = self.keys[slot] == np.iinfo(np.uint64).max
            first = np.zeros(len(todo), bool)
            where = np.flatnonzero(free)
            first[where[np.unique(slot[where], return_index=True)[1]]] = True
            self.keys[slot[first]] = keys[todo[first]]
            self.ranks[slot[first]] = rank[todo[first]]
            todo = todo[~first]
            self.probes += 1

    def slots(self, keys: np.ndarray, probe: int) -> np.ndarray:
        mixed = (keys ^ (keys >> np.uint64(29))) * np.uint64(0x9E3779B97F4A7C15)
        return ((mixed >> np.uint64(64 - self.bits)) + np.uint64(probe)).astype(np.int64) & ((1 << self.bits) - 1)

    def look_up(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        keys = (left.astype(np.uint64) << np.uint64(32)) | right.astype(np.uint64)
        out = np.full(len(keys), NO_RANK, np.int32)
        slot = self.slots(keys, 0)
        todo = np.arange(len(keys))
        for _ in range(self.probes):
            found = self.keys[slot]
            hit = found == keys
            out[todo[hit]] = self.ranks[slot[hit]]
            go = ~hit & (found != np.iinfo(np.uint64).max)
            if not go.any():
                break
            todo, keys, slot = todo[go], keys[go], (slot[go] + 1) & ((1 << self.bits) - 1)
        return out


class ByteBpe:
    """A vocabulary of ranked byte strings; every single byte must be in it, and a token's id is its rank."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.tokens: list[bytes] = [b""] * (max(ranks.values()) + 1)
        for token, rank in ranks.items():
            self.tokens[rank] = token
        self.of_byte = np.array([ranks[bytes([b])] for b in range(256)], np.int32)
        splits = [(ranks[t[:i]], ranks[t[i:]], r) for t, r in ranks.items() for i in range(1, len(t)) if t[:i] in ranks and t[i:] in ranks]
        self.pairs = PairTable(*np.array(splits or [(0, 0, NO_RANK)], np.int64).T)

    @classmethod
    def from_file(cls, path: str) -> ByteBpe:
        """Reads lines of a base64 token and its rank."""
        with open(path, "rb") as lines:
            return cls({base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)})

    def encode_pieces(self, pieces: list[bytes]) -> list[list[int]]:
        """Ids of each piece. Empty pieces have none; any length is merged whole."""
        out: list[list[int]] = [[] for _ in pieces]
        lengths = np.fromiter(map(len, pieces), np.int64, len(pieces))
        for i in np.flatnonzero(lengths > LONGEST_ROW):
            out[i] = self.merge_long(pieces[i])
        low = 0
        for high in (2, 4, 6, 8, 12, 16, 24, 32, 64, 128, LONGEST_ROW):
            rows = np.flatnonzero((lengths > low) & (lengths <= high))
            step = max(1, CELLS // high)
            for at in range(0, len(rows), step):
                some = rows[at : at + step]
                for i, ids in zip(some, self.merge_rows([pieces[i] for i in some], lengths[some], high), strict=True):
                    out[i] = ids
            low = high
        return out

    def merge_rows(self, pieces: list[bytes], lengths: np.ndarray, width: int) -> list[list[int]]:
        flat = np.frombuffer(b"".join(pieces), np.uint8)
        inside = np.arange(width) < lengths[:, None]
        ids = np.zeros((len(pieces), width), np.int32)
        ids[inside] = self.of_byte[flat]
        ranks = np.full((len(pieces), width), NO_RANK, np.int32)  # ranks[:, j] is that of the pair (j, j + 1)
        pair = inside[:, 1:]
        ranks[:, :-1][pair] = self.pairs.look_up(ids[:, :-1][pair], ids[:, 1:][pair])
        size, out, own = lengths.copy(), ids.copy(), np.arange(len(pieces))
        columns = np.arange(width)
        while len(own):
            at = ranks.argmin(axis=1)
            rows = np.arange(len(own))
            best = ranks[rows, at]
            live = best < NO_RANK
            if not live.all():
                out[own[~live]] = ids[~live]
                own, ids, ranks, at, best = own[live], ids[live], ranks[live], at[live], best[live]
                rows = np.arange(len(own))
                if not len(own):
                    break
            ids[rows, at] = best
            size[own] -= 1
            # columns after the merged one move left by one
            take = columns + (columns > at[:, None])
            take[:, -1] = np.minimum(take[:, -1], width - 1)
            ids = np.take_along_axis(ids, take, 1)
            # the pair (at, at + 1) is gone; that at `at` and the one before are looked up anew
            ranks = np.take_along_axis(ranks, take, 1)
            ranks[:, -1] = NO_RANK
            after, before = at + 1 < size[own], at > 0
            ranks[rows, at] = NO_RANK
            r, a = rows[after], at[after]
            ranks[r, a] = self.pairs.look_up(ids[r, a], ids[r, a + 1])
            r, a = rows[before], at[before]
            ranks[r, a - 1] = self.pairs.look_up(ids[r, a - 1], ids[r, a])
        return [row[:n].tolist() for row, n in zip(out, size, strict=True)]

    def merge_long(self, piece: bytes) -> list[int]:
        """The same merges for one long piece, from a heap of (rank, place) over a linked list."""
        n = len(piece)
        parts: list[bytes | None] = [piece[i : i + 1] for i in range(n)]
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heap: list[tuple[int, int, int, int]] = []

        def offer(i: int) -> None:
            j = after[i]
            if j < n and (rank := self.ranks.get(parts[i] + parts[j])) is not None:
                heap.append((rank, i, len(parts[i]), len(parts[j]))) if not started else heapq.heappush(heap, (rank, i, len(parts[i]), len(parts[j])))

        started = False
        for i in range(n):
            offer(i)
        heapq.heapify(heap)
        started = True
        while heap:
            _, i, left, right = heapq.heappop(heap)
            if parts[i] is None or len(parts[i]) != left or (j := after[i]) >= n or len(parts[j]) != right:
                continue
            parts[i] += parts[j]
            parts[j] = None
            after[i] = after[j]
            if after[i] < n:
                before[after[i]] = i
            if before[i] >= 0:
                offer(before[i])
            offer(i)
        return [self.ranks[p] for p in parts if p is not None]

    def decode(self, ids: Iterable[int]) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids))


class TextEncoder:
    """A vocabulary with its pre-tokeniser; remembers the ids of pieces that it has met, up to a bound."""

    def __init__(self, bpe: ByteBpe, pattern: str):
        import regex

        self.bpe, self.pieces = bpe, regex.compile(pattern)
        self.clear()

    def clear(self) -> None:
        self.places: dict[str, int] = {}  # a piece's ids are flat[ends[place] : ends[place + 1]]
        self.shown: list[str] = []  # its ids in decimal
        self.flat, self.ends = np.zeros(0, np.int32), np.zeros(1, np.int64)

    @classmethod
    def cached(cls, path: str, pattern: str) -> TextEncoder:
        cache, key = worker_cache(), ("bpe", path, pattern)
        if key not in cache:
            cache[key] = cls(ByteBpe.from_file(path), pattern)
        return cache[key]

    def learn(self, pieces: list[str]) -> None:
        ids = self.bpe.encode_pieces([p.encode() for p in pieces])
        self.places.update(zip(pieces, range(len(self.places), len(self.places) + len(pieces)), strict=True))
        self.shown += [" ".join(map(str, x)) for x in ids]
        self.flat = np.concatenate([self.flat, np.fromiter(chain.from_iterable(ids), np.int32)])
        self.ends = np.concatenate([self.ends, self.ends[-1] + np.cumsum([len(x) for x in ids], dtype=np.int64)])

    def encode_batch(self, texts: list[str]) -> list[tuple[np.ndarray, str]]:
        """For each text its ids, and their decimal form joined by spaces."""
        if len(self.places) > REMEMBERED:
            self.clear()
        cut = [self.pieces.findall(x) for x in texts]
        pieces = list(chain.from_iterable(cut))
        at = np.fromiter(map(self.places.get, pieces, repeat(-1)), np.int64, len(pieces))
        if len(new := np.flatnonzero(at < 0)):
            self.learn(list({pieces[i] for i in new}))
            at[new] = [self.places[pieces[i]] for i in new]
        size = self.ends[at + 1] - self.ends[at]
        before = np.concatenate([[0], np.cumsum(size)])
        flat = self.flat[np.arange(before[-1]) + np.repeat(self.ends[at] - before[:-1], size)]
        shown = list(map(self.shown.__getitem__, at.tolist()))
        ends = np.cumsum([0, *map(len, cut)]).tolist()
        return [(flat[before[i] : before[j]], " ".join(shown[i:j])) for i, j in pairwise(ends)]


def encode_documents(docs: DataFrame, path: str, pattern: str | None = None, with_ids: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encodes and decodes every whole text: doc_id, n_tokens, ids_sha256 (of the decimal ids joined by one space),
    decoded_sha256 (of the decoded bytes), and with `with_ids` the ids as array<int>.

    Null text is empty: no tokens, and the digests of the empty string. Null and repeated ids and repeated rows are
    encoded row by row; other columns are not read. Very long texts and pieces are encoded whole. An empty table gives
    no rows. The file at `path` must be readable where the workers run. A worker holds slices of about 1 MB of text, the
    vocabulary, and at most the pieces of one slice beyond `REMEMBERED` cached ones; nothing is shuffled, and a lost
    task is simply run again.
    """
    if pattern is None:
        from lazylink import _tokenizer_assets

        pattern = _tokenizer_assets.PATTERN
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = TextEncoder.cached(path, pattern)
        sha = lambda x: hashlib.sha256(x).hexdigest()
        for batch in slices(batches, 1 << 20):
            texts = [x.decode() for x in utf8(batch.column("text"))]
            counts, digests, decoded, all_ids = [], [], [], []
            for ids, shown in encoder.encode_batch(texts):
                counts.append(len(ids))
                digests.append(sha(shown.encode()))
                decoded.append(sha(encoder.bpe.decode(ids.tolist())))
                if with_ids:
                    all_ids.append(ids)
            columns = [batch.column("doc_id"), pa.array(counts, pa.int64()), pa.array(digests, pa.string()), pa.array(decoded, pa.string())]
            if with_ids:
                offsets = np.concatenate([[0], np.cumsum(counts)]).astype(np.int32)
                columns.append(pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate([np.zeros(0, np.int32), *all_ids]))))
            yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "ids"][: len(columns)])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, schema)
