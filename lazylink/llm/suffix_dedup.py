"""Removal of byte strings that repeat across documents, by prefix-free parsing.

Rolling-hash triggers cut each text into overlapping phrases: of the rolling hashes of all grams (20 bytes) within a
window (50 bytes), the least is the window's trigger, and a phrase is a maximal run of windows with one trigger. So
every window lies in exactly one phrase, equal windows have equal triggers, and no phrase needs another one's text.
The phrases make up a dictionary (distinct phrases) and a parse (where each occurs).

1. Parse. Each task parses its texts and sends, for the first document of each phrase that it has, the trigger, a
   digest of the phrase and the place. A later document's phrase is at once known to repeat.
2. Phrases with the same trigger meet. Of equal phrases all but those of the smallest id repeat. Different phrases can
   share a window only if they agree on the 15 bytes before or after the trigger's gram, since a window reaches so far
   on one side at least. Phrases that agree so, by a hash of a byte, with one of another document are left open.
3. Open phrases send their bytes to where their trigger belongs. There the suffixes of this dictionary are sorted to
   the depth of a window, and the order together with the parse gives the runs of equal windows in corpus order; all
   windows of a run but those of its smallest id repeat.
4. Each text drops the bytes that repeating windows cover.

A trigger in very many phrases (a line that a third of the corpus holds) is split: its windows go out one by one, each
to the place of its own hash, and a task sends each distinct window once.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lazylink.llm.common import shuffle_partitions, slices, utf8

WINDOW, GRAM = 50, 20
#: Bytes beside the trigger's gram of which every window has those on one side at least.
BESIDE = (WINDOW - GRAM) // 2
#: Hashes of these bytes are 1 to 254; 0 says that the text ends before, 255 that the gram stands in the phrase twice.
ABSENT, ANY = 0, 255
#: Distinct phrases of one trigger that a task sends, and from which on the trigger counts as crowded.
CROWDED = 256
#: Longest run of windows in one phrase, and longest stretch of one text that is parsed at once.
LONGEST_RUN, STRETCH = 4096, 1 << 19
#: Phrases that a task gathers before it sends them.
GATHERED = 480_000
#: Bytes of texts that a task gathers before it sends them, compressed by bucket.
PACKED = 32 << 20
#: Bytes of text whose phrases, or whose documents, make up a bucket.
BUCKET_BYTES = 12 << 20
#: Windows that a task sorts at once.
SORTED = 1 << 18
REPEATS, OPEN, SPREAD = 1, 2, 3
LAST_ID = np.iinfo(np.int64).max
U64 = np.uint64


def scrambled(x: np.ndarray) -> np.ndarray:
    """A fixed bijection of 64-bit numbers that spreads every bit."""
    x = (x ^ (x >> U64(30))) * U64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U64(27))) * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


class Rolling:
    """Rolling hashes modulo 2**64 of all stretches of a byte string, from prefix sums."""

    def __init__(self, lane: int):
        self.table = scrambled(np.arange(256, dtype=U64) + U64(1 + 1000 * lane))
        self.base = 0x9E3779B97F4A7C15 + 2 * lane
        self.inverse = pow(self.base, -1, 1 << 64)
        self.powers = self.inverses = np.ones(1, U64)

    def prefix(self, data: np.ndarray) -> np.ndarray:
        if len(self.powers) < len(data) + 1:
            size = len(data) + 1
            steps = np.full(size, self.base, U64), np.full(size, self.inverse, U64)
            steps[0][0] = steps[1][0] = 1
            self.powers, self.inverses = np.cumprod(steps[0]), np.cumprod(steps[1])
        out = np.zeros(len(data) + 1, U64)
        np.cumsum(self.table[data] * self.inverses[: len(data)], out=out[1:])
        return out

    def of(self, prefix: np.ndarray, first: np.ndarray, last: np.ndarray) -> np.ndarray:
        """Hashes of the stretches from `first` to before `last`."""
        return (prefix[last] - prefix[first]) * self.powers[first]


def rollings() -> tuple[Rolling, Rolling]:
    return Rolling(0), Rolling(1)


def triggers(data: np.ndarray, rolling: Rolling) -> tuple[np.ndarray, np.ndarray]:
    """Scrambled hashes of all grams, and for each window its trigger: the least of the grams in it."""
    n = len(data)
    if n < WINDOW:
        return np.zeros(0, U64), np.zeros(0, U64)
    prefix = rolling.prefix(data)
    grams = scrambled((prefix[GRAM:] - prefix[:-GRAM]) * rolling.powers[: n - GRAM + 1])
    wide, span = grams, WINDOW - GRAM + 1
    reach = 1
    while 2 * reach <= span:
        wide = np.minimum(wide[:-reach], wide[reach:])
        reach *= 2
    return grams, np.minimum(wide[: n - WINDOW + 1], wide[span - reach :][: n - WINDOW + 1])


def beside(grams: np.ndarray, least: np.ndarray, starts: np.ndarray, after: np.ndarray, begin: np.ndarray, end: np.ndarray, rolling: Rolling, prefix: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the bytes before and after the gram of each phrase, whose text lies within begin and end."""
    span = np.arange(WINDOW - GRAM + 1)
    first = starts + (grams[starts[:, None] + span] == least[starts, None]).argmax(axis=1)
    last = after - 1 + span[-1] - (grams[(after - 1)[:, None] + span[::-1]] == least[starts, None]).argmax(axis=1)
    twice = first != last

    def one(low: np.ndarray, high: np.ndarray) -> np.ndarray:
        inside = (low >= begin) & (high <= end)
        value = scrambled(rolling.of(prefix, np.where(inside, low, begin), np.where(inside, high, begin))) % U64(254) + U64(1)
        return np.where(twice, ANY, np.where(inside, value, ABSENT)).astype(np.uint8)

    return one(first - BESIDE, first), one(first + GRAM, first + GRAM + BESIDE)


@dataclass
class Phrases:
    """Occurrences of phrases: trigger, digest of the phrase, row of the document, first window, number of windows, and
    hashes of the bytes beside the trigger's gram."""

    trigger: np.ndarray
    digest: np.ndarray
    row: np.ndarray
    place: np.ndarray
    windows: np.ndarray
    left: np.ndarray
    right: np.ndarray

    @classmethod
    def joined(cls, parts: list[Phrases]) -> Phrases:
        return cls(*[np.concatenate([getattr(p, k) for p in parts]) for k in cls.__dataclass_fields__])

    def take(self, which: np.ndarray) -> Phrases:
        return Phrases(*[getattr(self, k)[which] for k in self.__dataclass_fields__])


def parse(texts: list[bytes], both: tuple[Rolling, Rolling], first_row: int = 0) -> Phrases:
    """The parse of some texts; a text longer than STRETCH is parsed in overlapping stretches."""
    import xxhash

    pieces = [(r, at, x[at : at + STRETCH + WINDOW - 1]) for r, x in enumerate(texts) for at in range(0, max(1, len(x) - WINDOW + 1), STRETCH) if len(x) >= WINDOW]
    if not pieces:
        e = np.zeros(0, np.int64)
        return Phrases(e.astype(U64), e.astype(U64), e, e, e, e.astype(np.uint8), e.astype(np.uint8))
    lengths = np.array([len(x) for _, _, x in pieces])
    data = np.frombuffer(b"".join([x for _, _, x in pieces]), np.uint8)
    grams, least = triggers(data, both[0])
    ends = np.cumsum(lengths)
    valid = np.ones(len(data), bool)
    valid[(ends[:, None] - np.arange(1, WINDOW)).reshape(-1)] = False
    valid = valid[: len(least)]
    change = valid.copy()
    change[1:] &= ~valid[:-1] | (least[1:] != least[:-1])
    stop = np.zeros(len(least) + 1, bool)
    stop[:-1] = change
    stop[1:] |= valid & ~np.append(valid[1:], False)
    marks = np.flatnonzero(stop)
    starts = np.flatnonzero(change)
    after = marks[np.searchsorted(marks, starts, "right")]
    if len(long := np.flatnonzero(after - starts > LONGEST_RUN)):
        more = [np.arange(starts[i] + LONGEST_RUN, after[i], LONGEST_RUN) for i in long]
        starts = np.sort(np.concatenate([starts, *more]))
        marks = np.union1d(marks, starts)
        after = marks[np.searchsorted(marks, starts, "right")]
    prefix = both[1].prefix(data)
    last = after + WINDOW - 1
    whole, spans = memoryview(data), zip(starts.tolist(), last.tolist(), strict=True)
    digest = np.fromiter((xxhash.xxh3_64_intdigest(whole[a:b]) for a, b in spans), U64, len(starts))
    piece = np.searchsorted(ends, starts, "right")
    rows, offsets = np.array([p[0] for p in pieces]), np.array([p[1] for p in pieces])
    near = beside(grams, least, starts, after, (ends - lengths)[piece], ends[piece], both[1], prefix)
    return Phrases(scrambled(least[starts]) >> U64(16), digest, rows[piece] + first_row, starts - (ends - lengths)[piece] + offsets[piece], after - starts, *near)


def squeeze(values: np.ndarray) -> bytes:
    """Integers with their bytes transposed, compressed."""
    raw = np.ascontiguousarray(values.view(np.uint8).reshape(len(values), values.dtype.itemsize).T).tobytes()
    return pa.compress(raw, "zstd", asbytes=True) if raw else b""


def expand(data: bytes, count: int, dtype: np.dtype) -> np.ndarray:
    if not count:
        return np.zeros(0, dtype)
    raw = pa.decompress(data, count * np.dtype(dtype).itemsize, "zstd", asbytes=True)
    return np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(np.dtype(dtype).itemsize, count).T).reshape(-1).view(dtype)


def boxed(columns: list[np.ndarray]) -> bytes:
    """Integer columns as one byte string: for each its type, length and squeezed values."""
    out = []
    for c in columns:
        body = squeeze(c)
        out += [c.dtype.str.ljust(4).encode(), np.array([len(c), len(body)], "<u4").tobytes(), body]
    return b"".join(out)


def unboxed(data: bytes) -> list[np.ndarray]:
    out, at = [], 0
    while at < len(data):
        count, size = np.frombuffer(data, "<u4", 2, at + 4).tolist()
        out.append(expand(data[at + 12 : at + 12 + size], count, np.dtype(data[at : at + 4].decode().strip())))
        at += 12 + size
    return out


def with_ids(ids: np.ndarray, sums: np.ndarray, rows: np.ndarray) -> list[np.ndarray]:
    """A table of the documents that `rows` points to, in id order, and the rows as places in it."""
    used, at = np.unique(rows, return_inverse=True)
    order = np.argsort(ids[used], kind="stable")
    back = np.empty(len(order), np.int64)
    back[order] = np.arange(len(order))
    keys = ids[used][order]
    return [np.diff(keys, prepend=np.int64(0)), sums[used][order].astype(np.uint32), back[at].astype(np.uint32)]


def ids_of(columns: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Id and checksum for each entry of a boxed table of documents."""
    keys = np.cumsum(columns[0])
    return keys[columns[2]], columns[1][columns[2]]


def document_bucket(ids: np.ndarray, buckets: int) -> np.ndarray:
    return (ids ^ (ids >> 17)) % buckets


def grouped(order_by: np.ndarray) -> list[np.ndarray]:
    """Indices of the entries with each value."""
    order = np.argsort(order_by, kind="stable")
    return np.split(order, np.flatnonzero(np.diff(order_by[order])) + 1) if len(order) else []


def verdict_rows(ids: np.ndarray, sums: np.ndarray, place: np.ndarray, windows: np.ndarray, state: np.ndarray, buckets: int) -> list[tuple[int, bytes]]:
    """Verdicts on phrases, boxed by the bucket of their document."""
    dealt = document_bucket(ids, buckets)
    out = []
    for some in grouped(dealt):
        columns = [*with_ids(ids, sums, some), place[some].astype(np.uint32), windows[some].astype(np.uint16), state[some].astype(np.uint8)]
        out.append((int(dealt[some[0]]), boxed(columns)))
    return out


def firsts(*keys: np.ndarray) -> np.ndarray:
    """For sorted keys: whether an entry differs from the one before."""
    new = np.ones(len(keys[0]), bool)
    new[1:] = False
    for k in keys:
        new[1:] |= k[1:] != k[:-1]
    return new


def settle(p: Phrases, ids: np.ndarray, sums: np.ndarray) -> tuple[np.ndarray, Phrases, np.ndarray, np.ndarray]:
    """Sorts occurrences by trigger, phrase and id. Gives which are of a later document than the phrase's first (they
    repeat), the sorted occurrences, for each its id, and the rank of its phrase among those of its trigger."""
    own = ids[p.row]
    order = np.lexsort((p.place, sums[p.row], own, p.digest, p.trigger))
    p, own = p.take(order), own[order]
    phrase = firsts(p.trigger, p.digest)
    number = np.cumsum(phrase) - 1
    later = own > own[phrase][number]
    first_of_trigger = number[firsts(p.trigger)]
    rank = number - first_of_trigger[np.cumsum(firsts(p.trigger)) - 1]
    return later, p, own, rank


ROW = "key long, blob binary"


def rows_of(found: list[tuple[int, bytes]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([k for k, _ in found], pa.int64()), pa.array([b for _, b in found], pa.binary())], names=["key", "blob"])


def numbered(batch: pa.RecordBatch) -> tuple[np.ndarray, list[bytes], np.ndarray]:
    texts = utf8(batch.column("text"))
    ids = np.array([LAST_ID if x is None else x for x in batch.column("doc_id").to_pylist()], np.int64)
    return ids, texts, np.array([zlib.crc32(x) for x in texts], np.uint32)


def pack_task(buckets: int):
    """The texts for each document bucket as boxed columns, compressed many at a time: ids, sizes and bytes."""

    def send(ids: list[np.ndarray], texts: list[bytes]) -> pa.RecordBatch:
        every, out = np.concatenate(ids), []
        for some in grouped(document_bucket(every, buckets)):
            body = [texts[i] for i in some.tolist()]
            columns = [every[some], np.fromiter(map(len, body), np.uint32, len(body)), np.frombuffer(b"".join(body), np.uint8)]
            out.append((int(document_bucket(every[some[0]], buckets)), boxed(columns)))
        return rows_of(out)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, texts, held = [], [], 0
        for batch in slices(batches, STRETCH):
            own, some, _ = numbered(batch)
            ids.append(own)
            texts += some
            held += sum(map(len, some)) + 64 * len(some)
            if held >= PACKED:
                yield send(ids, texts)
                ids, texts, held = [], [], 0
        if texts:
            yield send(ids, texts)

    return run


def documents_of(table: pa.Table) -> Iterator[tuple[int, int, bytes]]:
    """Id, checksum and text of the packed documents."""
    for blob in table.column("blob"):
        ids, sizes, data = unboxed(blob.as_py())
        whole, ends = data.tobytes(), np.cumsum(sizes, dtype=np.int64).tolist()
        for i, size, end in zip(ids.tolist(), sizes.tolist(), ends, strict=True):
            text = whole[end - size : end]
            yield i, zlib.crc32(text), text


def parse_task(trigger_buckets: int, doc_buckets: int, crowded: int = CROWDED):
    """Step 1. Rows with key >= 0 go to a trigger bucket; -1 - b is the document bucket b, for what is already known."""

    def send(parts: list[Phrases], ids: np.ndarray, sums: np.ndarray) -> Iterator[pa.RecordBatch]:
        gathered = Phrases.joined(parts)
        parts.clear()
        later, p, own, rank = settle(gathered, ids, sums)
        del gathered
        apart = ~later & (rank >= crowded)
        known = later | apart
        state = np.where(later, REPEATS, SPREAD)[known]
        k = p.take(known)
        yield rows_of([(-1 - b, blob) for b, blob in verdict_rows(ids[k.row], sums[k.row], k.place, k.windows, state, doc_buckets)])
        p = p.take(~known)
        out = []
        for some in grouped((p.trigger % U64(trigger_buckets)).astype(np.int64)):
            q = p.take(some)
            columns = [np.diff(q.trigger, prepend=U64(0)), q.digest, *with_ids(ids, sums, q.row), q.place.astype(np.uint32), q.windows.astype(np.uint16), q.left, q.right]
            out.append((int(q.trigger[0] % U64(trigger_buckets)), boxed(columns)))
        yield rows_of(out)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        both = rollings()
        parts, ids, sums, rows, held = [], [], [], 0, 0
        for batch in slices(batches, STRETCH):
            own, texts, checks = numbered(batch)
            parts.append(parse(texts, both, rows))
            ids.append(own)
            sums.append(checks)
            rows += len(own)
            held += len(parts[-1].row)
            if held >= GATHERED:
                yield from send(parts, np.concatenate(ids), np.concatenate(sums))
                parts, ids, sums, rows, held = [], [], [], 0, 0
        if held:
            yield from send(parts, np.concatenate(ids), np.concatenate(sums))

    return run


def passed_on(table: pa.Table) -> pa.Table:
    """The verdicts for one document bucket, that earlier steps already knew, as one row."""
    return pa.Table.from_batches([rows_of([(-1 - table.column("key")[0].as_py(), b"".join(b.as_py() for b in table.column("blob")))])])


def meet_task(doc_buckets: int, crowded: int = CROWDED):
    """Step 2, for one key."""

    def run(table: pa.Table) -> pa.Table:
        key = table.column("key")[0].as_py()
        if key < 0:
            return passed_on(table)
        parts, ids, sums, rows = [], [], [], 0
        for blob in table.column("blob"):
            c = unboxed(blob.as_py())
            own, checks = ids_of(c[2:5])
            parts.append(Phrases(np.cumsum(c[0], dtype=U64), c[1], np.arange(rows, rows + len(own)), c[5].astype(np.int64), c[6].astype(np.int64), c[7], c[8]))
            ids.append(own)
            sums.append(checks)
            rows += len(own)
        ids, sums = np.concatenate(ids), np.concatenate(sums)
        later, p, own, rank = settle(Phrases.joined(parts), ids, sums)
        first = firsts(p.trigger)
        number = np.cumsum(first) - 1
        most = np.maximum.reduceat(rank, np.flatnonzero(first))
        full = (most + 1 >= crowded)[number]  # a task may have sent others of this trigger on by themselves
        low, high = np.where(later, LAST_ID, own), np.where(later, np.iinfo(np.int64).min, own)

        def shared(side: np.ndarray) -> np.ndarray:
            """Whether first documents of several ids agree on the trigger and a side."""
            key = (p.trigger << U64(8)) | side.astype(U64)
            order = np.argsort(key, kind="stable")
            new = firsts(key[order])
            heads = np.flatnonzero(new)
            several = np.minimum.reduceat(low[order], heads) < np.maximum.reduceat(high[order], heads)
            out = np.empty(len(key), bool)
            out[order] = several[np.cumsum(new) - 1]
            return out

        loose = np.logical_or.reduceat(p.left == ANY, np.flatnonzero(first))[number] & shared(np.zeros(len(own), np.uint8))
        agree = loose | ((p.left != ABSENT) & shared(p.left)) | ((p.right != ABSENT) & shared(p.right))
        is_open = ~later & (full | agree)
        state = np.where(later, REPEATS, np.where(full, SPREAD, OPEN))
        keep = later | is_open
        p, state = p.take(keep), state[keep]
        found = verdict_rows(ids[p.row], sums[p.row], p.place, p.windows, state, doc_buckets)
        return pa.Table.from_batches([rows_of(found)])

    return run


def verdicts_of(table: pa.Table) -> dict[tuple[int, int], tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """For each document (id, checksum): place, windows and state of the phrases with a verdict."""
    parts = [columns[i : i + 6] for columns in (unboxed(b.as_py()) for b in table.column("blob")) for i in range(0, len(columns), 6)]
    if not parts:
        return {}
    keys = [ids_of(c) for c in parts]
    ids, sums = np.concatenate([k[0] for k in keys]), np.concatenate([k[1] for k in keys])
    place, windows, state = (np.concatenate([c[i] for c in parts]) for i in (3, 4, 5))
    order = np.lexsort((place, sums, ids))
    ids, sums, place, windows, state = ids[order], sums[order], place[order].astype(np.int64), windows[order].astype(np.int64), state[order]
    starts = np.flatnonzero(firsts(ids, sums))
    return {(int(ids[a]), int(sums[a])): (place[a:b], windows[a:b], state[a:b]) for a, b in zip(starts, [*starts[1:], len(ids)], strict=True)} if len(ids) else {}


def window_words(data: np.ndarray, starts: np.ndarray) -> list[np.ndarray]:
    """The windows as big-endian numbers of 8 bytes each, the last one of 2; they order as the windows do."""
    return [window_word(data, starts, at) for at in range(0, WINDOW, 8)]


def window_word(data: np.ndarray, starts: np.ndarray, at: int) -> np.ndarray:
    word = np.zeros(len(starts), U64)
    for b in range(at, min(at + 8, WINDOW)):
        word = (word << U64(8)) | data[starts + b].astype(U64)
    return word


def corpus_order(data: np.ndarray, starts: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorts the suffixes at `starts` to the depth of a window, equal ones by id; also tells where a new window begins."""
    words = window_words(data, starts)
    order = np.lexsort((ids, *words[::-1]))
    return order, firsts(*[w[order] for w in words])


def of_later_ids(data: np.ndarray, starts: np.ndarray, ids: np.ndarray) -> np.ndarray:
    """Which windows also start in a document with a smaller id. `SORTED` of them are sorted at once: a hash of some of
    their bytes deals them out, so that equal ones stay together."""
    out = np.zeros(len(starts), bool)
    deals = -(-len(starts) // SORTED)
    if deals > 1:
        dealt = scrambled(window_word(data, starts, 0) ^ scrambled(window_word(data, starts, 24))) % U64(deals)
    for some in grouped(dealt.astype(np.int32)) if deals > 1 else [np.arange(len(starts))]:
        order, new = corpus_order(data, starts[some], ids[some])
        own = ids[some][order]
        out[some[order[own > own[new][np.cumsum(new) - 1]]]] = True
    return out


def open_task(dictionary_buckets: int, doc_buckets: int):
    """Step 3, sending: texts of one document bucket with their verdicts."""

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        verdicts = verdicts_of(right)
        rolling = Rolling(0)
        phrases: dict[int, list[tuple[int, int, int, bytes]]] = {}
        spread: list[tuple[int, int, np.ndarray, bytes, int]] = []
        out, held = [], 0
        for i, s, text in documents_of(left) if verdicts else []:
            place, windows, state = verdicts.get((i, s), (None,) * 3)
            if place is None or not (state > REPEATS).any():
                continue
            for at, n in zip(place[state == OPEN].tolist(), windows[state == OPEN].tolist(), strict=True):
                body = text[at : at + n + WINDOW - 1]
                least = triggers(np.frombuffer(body[:WINDOW], np.uint8), rolling)[1][0]
                phrases.setdefault(int(least) % dictionary_buckets, []).append((i, s, at, body))
            if (state == SPREAD).any():
                at, n = place[state == SPREAD], windows[state == SPREAD]
                each = np.concatenate([np.arange(a, a + m) for a, m in zip(at, n, strict=True)])
                # with the stretch of the text that the windows lie in, and where it begins
                for some in (each[a : a + SORTED] for a in range(0, len(each), SORTED)):
                    spread.append((i, s, some, text[some.min() : some.max() + WINDOW], int(some.min())))
                    held += len(some)
                    if held >= SORTED:
                        out += send_windows(spread)
                        spread, held = [], 0
        for key, some in phrases.items():
            table = [np.array([x[0] for x in some], np.int64), np.array([x[1] for x in some], np.uint32)]
            columns = [*with_ids(*table, np.arange(len(some))), np.array([x[2] for x in some], np.uint32), np.array([len(x[3]) for x in some], np.uint32), np.frombuffer(b"".join([x[3] for x in some]), np.uint8)]
            out.append((key, boxed(columns)))
        if spread:
            out += send_windows(spread)
        return pa.Table.from_batches([rows_of(out)])

    def send_windows(spread: list[tuple[int, int, np.ndarray, bytes, int]]) -> list[tuple[int, bytes]]:
        """Each distinct window once, by its own hash; later ones among those given repeat."""
        size = np.cumsum([0, *[len(x[3]) for x in spread]])
        data = np.frombuffer(b"".join([x[3] for x in spread]), np.uint8)
        begin = np.array([x[4] for x in spread])
        starts = np.concatenate([x[2] - x[4] + at for x, at in zip(spread, size, strict=False)])
        row = np.repeat(np.arange(len(spread)), [len(x[2]) for x in spread])
        ids, sums = np.array([x[0] for x in spread], np.int64), np.array([x[1] for x in spread], np.uint32)
        order, new = corpus_order(data, starts, ids[row])
        starts, row = starts[order], row[order]
        own = ids[row]
        number = np.cumsum(new) - 1
        later = own > own[new][number]
        place = starts - size[row] + begin[row]
        out = [(-1 - b, blob) for b, blob in verdict_rows(own[later], sums[row[later]], place[later], np.ones(int(later.sum()), np.int64), np.full(int(later.sum()), REPEATS), doc_buckets)]
        starts, row, place = starts[~later], row[~later], place[~later]
        rolling = Rolling(0)
        prefix = rolling.prefix(data)
        dealt = (scrambled(rolling.of(prefix, starts, starts + WINDOW)) % U64(dictionary_buckets)).astype(np.int64)
        for some in grouped(dealt):
            flat = data[(starts[some][:, None] + np.arange(WINDOW)).reshape(-1)]
            columns = [*with_ids(ids, sums, row[some]), place[some].astype(np.uint32), np.full(len(some), WINDOW, np.uint32), flat]
            out.append((int(dealt[some[0]]), boxed(columns)))
        return out

    return run


def order_task(doc_buckets: int):
    """Step 3, for one key: suffixes of the phrases gathered there."""

    def run(table: pa.Table) -> pa.Table:
        key = table.column("key")[0].as_py()
        if key < 0:
            return passed_on(table)
        parts = [unboxed(b.as_py()) for b in table.column("blob")]
        keys = [ids_of(c) for c in parts]
        ids, sums = np.concatenate([k[0] for k in keys]), np.concatenate([k[1] for k in keys])
        place, size, data = (np.concatenate([c[i] for c in parts]) for i in (3, 4, 5))
        place, size = place.astype(np.int64), size.astype(np.int64)
        windows = size - WINDOW + 1
        phrase = np.repeat(np.arange(len(size)), windows)
        within = np.arange(len(phrase)) - np.repeat(np.cumsum(windows) - windows, windows)
        starts = (np.cumsum(size) - size)[phrase] + within
        # in the order of phrases and places, so that neighbours join into runs
        which = np.flatnonzero(of_later_ids(data, starts, ids[phrase]))
        p, at = phrase[which], place[phrase[which]] + within[which]
        head = np.ones(len(which), bool)
        head[1:] = (p[1:] != p[:-1]) | (at[1:] != at[:-1] + 1)
        heads = np.flatnonzero(head)
        runs = np.diff([*heads, len(which)])
        p, at = p[heads], at[heads]
        return pa.Table.from_batches([rows_of(verdict_rows(ids[p], sums[p], at, runs, np.full(len(p), REPEATS), doc_buckets))])

    return run


RESULT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"


def cut_task(with_text: bool):
    """Step 4: texts of one document bucket with all their verdicts."""

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        verdicts = verdicts_of(right)
        out: list[list] = [[], [], [], [], [], []]
        for i, s, text in documents_of(left):
            place, windows, state = verdicts.get((i, s), (None,) * 3)
            kept, removed, spans = text, 0, 0
            if place is not None and (sure := state == REPEATS).any():
                step = np.zeros(len(text) + 1, np.int32)
                np.add.at(step, place[sure], 1)
                np.add.at(step, place[sure] + windows[sure] + WINDOW - 1, -1)
                gone = np.cumsum(step[:-1]) > 0
                kept = np.frombuffer(text, np.uint8)[~gone].tobytes()
                removed, spans = int(gone.sum()), int(gone[0]) + int((gone[1:] & ~gone[:-1]).sum())
            for column, value in zip(out, (None if i == LAST_ID else i, len(text), removed, spans, hashlib.sha256(kept).hexdigest(), kept), strict=True):
                column.append(value)
        kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary()]
        names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"]
        size = 5 + with_text
        return pa.table([pa.array(v, k) for v, k in zip(out[:size], kinds, strict=False)], names=names[:size])

    return run


def table_bytes(rows: DataFrame) -> int:
    """Bytes of the texts, by a scan: a plan knows the size of compressed files and guesses which part of it texts are."""
    return rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0


def remove_repeats(docs: DataFrame, with_text: bool = False, partitions: int | None = None, crowded: int = CROWDED, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans (maximal removed runs) and kept_sha256 of every row, with `with_text` also
    `kept`, the remaining bytes.

    A byte goes if some 50-byte string over it also starts in a document with a smaller id; strings never cross
    documents and are judged on the input. Null text is empty. Null ids come after all others, and rows with the same
    id never remove bytes from each other. Repeated rows are returned as often as they came. Other columns are not
    read. Texts under 50 bytes are untouched. An empty table gives no rows.

    Phrases count as equal if 48 bits of their trigger's rolling hash and the 64 bits of their digest are; among the
    phrases of 100 TB (6e12) two different ones agree in both with a chance below 1 in 100 million.

    What is shuffled: a compact entry for each phrase (about 18 bytes for 17 bytes of text), the bytes of open phrases,
    verdicts, and the texts once, packed. A bucket is a group in one Python worker; there are so many that each holds about
    `BUCKET_BYTES` of its texts, however large the corpus is, and at least one for each partition.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    size = table_bytes(rows)
    given = shuffle_partitions(docs.sparkSession)
    n = max(partitions or given, -(-size // BUCKET_BYTES))
    trigger_buckets, doc_buckets = n + 1, n + 1
    # a large table has more buckets than the session has partitions; several in one partition would be sorted on disk
    dealt = (lambda df: df.repartition(n, "key")) if n > given else (lambda df: df)
    parsed = dealt(rows.mapInArrow(parse_task(trigger_buckets, doc_buckets, crowded), ROW))
    first = parsed.groupBy("key").applyInArrow(meet_task(doc_buckets, crowded), ROW)
    texts = dealt(rows.mapInArrow(pack_task(doc_buckets), ROW))
    opened = dealt(texts.groupBy("key").cogroup(dealt(first).groupBy("key")).applyInArrow(open_task(trigger_buckets, doc_buckets), ROW))
    second = opened.groupBy("key").applyInArrow(order_task(doc_buckets), ROW)
    every = dealt(first.union(second))
    return texts.groupBy("key").cogroup(every.groupBy("key")).applyInArrow(cut_task(with_text), RESULT + ", kept binary" * with_text)
