"""Token ids in fixed-width bit packing: each id takes the fewest bits that the vocabulary needs.

A segment is a run of documents in ascending id order:

    magic "LZTK", then little-endian unsigned 32-bit: version, bits of an id, number of documents, ids of a block
    signed 64-bit ids of the documents; a byte for each, 1 where the id is null
    unsigned 64-bit offsets, in ids, of the documents' starts in the segment, and of the end
    unsigned 64-bit offsets, in bytes, of the blocks' starts in the packed part, and of the end
    the blocks: ids packed most significant bit first, each block filled up to a whole byte

A document is read by unpacking only the blocks that it touches. Segments are rows of a Parquet table (the column
`payload`), so that any file system Spark writes to can hold them and a lost task writes its part again.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Iterator
from itertools import chain, pairwise, repeat

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lazylink.llm.common import shuffle_partitions, slices, utf8, worker_cache

MAGIC, VERSION = b"LZTK", 1
BLOCK_IDS, SEGMENT_IDS = 4096, 1 << 16
#: Words that a worker remembers.
REMEMBERED = 800_000
SEGMENT_SCHEMA = "part int, start_in_part long, n_docs int, n_tokens long, payload binary"


def bits_for(vocabulary: int) -> int:
    return max(1, int(vocabulary - 1).bit_length())


def pack(ids: np.ndarray, bits: int) -> bytes:
    """Ids below 2**bits as a bit stream, most significant bit first, filled up to a whole byte."""
    if len(ids) and int(ids.max()) >> bits:
        raise ValueError(f"an id needs more than {bits} bits")
    if bits == 16:
        return ids.astype(">u2").tobytes()
    wide = ids.astype(">u4")[:, None].view(np.uint8).reshape(len(ids), 4)
    return np.packbits(np.unpackbits(wide, axis=1)[:, 32 - bits :].reshape(-1)).tobytes()


def unpack(data: bytes | memoryview, bits: int, count: int) -> np.ndarray:
    if bits == 16:
        return np.frombuffer(data, ">u2", count).astype(np.uint32)
    rows = np.unpackbits(np.frombuffer(data, np.uint8), count=count * bits).reshape(count, bits)
    full = np.zeros((count, 32), np.uint8)
    full[:, 32 - bits :] = rows
    return np.packbits(full, axis=1).reshape(-1).view(">u4").astype(np.uint32)


def write_segment(doc_ids: list[int | None], ids: list[np.ndarray], bits: int, block: int = BLOCK_IDS) -> bytes:
    flat = np.concatenate([np.zeros(0, np.uint32), *ids])
    blocks = [pack(flat[i : i + block], bits) for i in range(0, len(flat), block)]
    starts = np.concatenate([[0], np.cumsum([len(x) for x in ids])]).astype("<u8")
    places = np.concatenate([[0], np.cumsum([len(x) for x in blocks])]).astype("<u8")
    head = MAGIC + np.array([VERSION, bits, len(doc_ids), block], "<u4").tobytes()
    keys = np.array([x or 0 for x in doc_ids], "<i8").tobytes() + bytes(x is None for x in doc_ids)
    return b"".join([head, keys, starts.tobytes(), places.tobytes(), *blocks])


class Segment:
    """Random access to the documents of one segment."""

    def __init__(self, data: bytes):
        if data[:4] != MAGIC:
            raise ValueError("not a segment")
        version, self.bits, n, self.block = np.frombuffer(data, "<u4", 4, 4).tolist()
        if version != VERSION:
            raise ValueError(f"version {version} is not known")
        at = 20
        self.doc_ids = [None if gone else x for x, gone in zip(np.frombuffer(data, "<i8", n, at).tolist(), data[at + 8 * n : at + 9 * n], strict=True)]
        at += 9 * n
        self.starts = np.frombuffer(data, "<u8", n + 1, at).astype(np.int64)
        at += 8 * (n + 1)
        blocks = -(-int(self.starts[-1]) // self.block)
        self.places = np.frombuffer(data, "<u8", blocks + 1, at).astype(np.int64)
        self.data, self.at = memoryview(data), at + 8 * (blocks + 1)

    def ids(self, first: int, last: int) -> np.ndarray:
        """The ids from `first` to before `last`, counted in the segment."""
        if last <= first:
            return np.zeros(0, np.uint32)
        total, out = int(self.starts[-1]), []
        for b in range(first // self.block, -(-last // self.block)):
            count = min(self.block, total - b * self.block)
            out.append(unpack(self.data[self.at + self.places[b] : self.at + self.places[b + 1]], self.bits, count))
        base = first // self.block * self.block
        return np.concatenate(out)[first - base : last - base]

    def document(self, i: int) -> np.ndarray:
        return self.ids(int(self.starts[i]), int(self.starts[i + 1]))


MARKS = b".,!?;:|*$%&#"
IS_MARK, IS_PLAIN, IS_SPACE = (np.isin(np.arange(256), list(x)) for x in (MARKS, b"abcdefghijklmnopqrstuvwxyz0123456789", b" \t\n\x0b\x0c\r"))


def set_apart(texts: list[bytes]) -> list[bytes]:
    """The texts with a space before each run of marks that follows an ASCII letter or digit and ends a word."""
    data = b"\n".join([*texts, b""])
    own = np.frombuffer(data, np.uint8)
    mark = IS_MARK[own].view(np.int8)
    change = np.flatnonzero(np.diff(mark, prepend=np.int8(0)))  # starts and ends of runs in turn, since the data ends with a line feed
    first, end = change[::2], change[1::2]
    cut = first[(first > 0) & IS_PLAIN[own[first - 1]] & IS_SPACE[own[end]]]
    wide = np.insert(own, cut, 32).tobytes()
    ends = np.cumsum([len(x) + 1 for x in texts])
    ends += np.searchsorted(cut, ends)
    return [wide[i : j - 1] for i, j in pairwise([0, *ends.tolist()])]


# A normaliser and a pre-tokeniser that lower A-Z and never look across ASCII white space.
BY_WORDS = {
    "truncation": None,
    "padding": None,
    "normalizer": {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": r"\s+"}, "content": " "}, {"type": "Lowercase"}]},
    "pre_tokenizer": {
        "type": "Sequence",
        "pretokenizers": [
            {"type": "Split", "pattern": {"Regex": r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"}, "behavior": "Removed", "invert": True},
            {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False},
        ],
    },
}


def splits_by_words(config: dict) -> bool:
    """Whether a tokenizer with this configuration gives a text the ids of its words, one after another."""
    plain = all(t["special"] and not (t["normalized"] or t["single_word"] or t["lstrip"] or t["rstrip"]) for t in config["added_tokens"])
    return plain and config["model"]["type"] == "BPE" and all(config.get(k) == v for k, v in BY_WORDS.items())


class WordEncoder:
    """The library's ids of whole texts, put together from those of their words where that is the same.

    With the normaliser and pre-tokeniser of `BY_WORDS` words can be encoded one by one and remembered. A-Z may be
    lowered first, since the normaliser lowers them anyway, and a run of marks that ends a word is a piece of its own
    after an ASCII letter or digit. Texts that spell a special token, and all texts of a tokenizer with another
    configuration, go through the library whole, with its own defaults.
    """

    #: A word that no text has in it by itself, set between the words that one call of the library encodes.
    BETWEEN, CHUNK = b"\x00", 48

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.whole, self.tokenizer = Tokenizer.from_file(path), Tokenizer.from_file(path)
        # a lowered word may spell a special token that the text itself does not
        self.tokenizer.encode_special_tokens = True
        config = json.loads(self.whole.to_str())
        self.by_words, self.marks = splits_by_words(config), [t["content"].encode() for t in config["added_tokens"]]
        self.vocabulary = 1 + max(self.whole.get_vocab().values(), default=0)
        self.between = self.library([self.BETWEEN.decode()])[0]
        self.clear()

    def library(self, texts: list[str]) -> list[list[int]]:
        return [x.ids for x in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def apart(self, text: bytes) -> bool:
        """Whether the text has to be encoded whole."""
        return not self.by_words or any(m in text for m in self.marks)

    def clear(self) -> None:
        self.places: dict[bytes, int] = {}  # a word's ids are flat[ends[place] : ends[place + 1]]
        self.flat, self.ends = np.zeros(0, np.uint32), np.zeros(1, np.int64)

    def gather(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids at the places given, one after another, and how many there are of each."""
        size = self.ends[at + 1] - self.ends[at]
        before = np.concatenate([[0], np.cumsum(size)])
        return self.flat[np.arange(before[-1]) + np.repeat(self.ends[at] - before[:-1], size)], size

    def learn(self, words: list[bytes]) -> None:
        plain = [w for w in words if self.BETWEEN not in w] if len(self.between) == 1 else []
        odd = [w for w in words if self.BETWEEN in w] if plain else words
        glue = f" {self.BETWEEN.decode()} "
        found = self.library([b" ".join([*plain[i : i + self.CHUNK], b""]).decode().replace(" ", glue) for i in range(0, len(plain), self.CHUNK)])
        flat = np.fromiter(chain.from_iterable(found), np.uint32)
        if plain:
            apart = flat == self.between[0]
            sizes = np.diff(np.flatnonzero(apart), prepend=-1) - 1
            flat = flat[~apart]
        else:
            sizes = np.zeros(0, np.int64)
        more = self.library([w.decode() for w in odd])
        self.places.update(zip([*plain, *odd], range(len(self.places), len(self.places) + len(words)), strict=True))
        self.flat = np.concatenate([self.flat, flat, np.fromiter(chain.from_iterable(more), np.uint32)])
        self.ends = np.concatenate([self.ends, self.ends[-1] + np.cumsum([*sizes.tolist(), *map(len, more)], dtype=np.int64)])

    def encode_batch(self, texts: list[bytes], end_id: int | None) -> list[np.ndarray]:
        """The ids of each text, with `end_id` after them."""
        tail = [] if end_id is None else [end_id]
        whole = [i for i, x in enumerate(texts) if self.apart(x)]
        found = self.whole.encode_batch_fast([texts[i].decode() for i in whole], add_special_tokens=False)
        out = dict(zip(whole, (np.array([*x.ids, *tail], np.uint32) for x in found), strict=True))
        others = [i for i in range(len(texts)) if i not in out]
        out.update(zip(others, self.encode_by_words([texts[i] for i in others], end_id), strict=True))
        return [out[i] for i in range(len(texts))]

    def encode_by_words(self, texts: list[bytes], end_id: int | None) -> list[np.ndarray]:
        if not texts:
            return []
        if len(self.places) > REMEMBERED:
            self.clear()
        cut = [x.split() for x in set_apart([x.lower() for x in texts])]
        words = list(chain.from_iterable(cut))
        at = np.fromiter(map(self.places.get, words, repeat(-1)), np.int64, len(words))
        if len(new := np.flatnonzero(at < 0)):
            self.learn(list({words[i] for i in new}))
            at[new] = [self.places[words[i]] for i in new]
        flat, size = self.gather(at)
        before = np.concatenate([[0], np.cumsum(size)])[np.cumsum([0, *map(len, cut)])]
        tail = np.zeros(0, np.uint32) if end_id is None else np.array([end_id], np.uint32)
        return [np.concatenate([flat[i:j], tail]) for i, j in pairwise(before)]


def encoder(path: str) -> WordEncoder:
    cache, key = worker_cache(), ("word encoder", path)
    if key not in cache:
        cache[key] = WordEncoder(path)
    return cache[key]


def write_tokens(docs: DataFrame, path: str, tokenizer: str, end_id: int | None = 2, partitions: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> None:
    """Encodes every whole text and writes the ids at `path`, in ascending id order (null ids first, equal ids by text).

    Null text is empty: only the end id. Repeated rows are written as often as they come; other columns are not read;
    an empty table writes a table without rows. Documents are dealt by ranges of their ids, so the order holds across
    tasks without one task seeing more than its range; a very long document may exceed `SEGMENT_IDS` and then makes a
    segment of its own.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    rows = rows.repartitionByRange(partitions or shuffle_partitions(docs.sparkSession), "doc_id").sortWithinPartitions("doc_id", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, done = TaskContext.get().partitionId(), 0
        own = encoder(tokenizer)
        bits = bits_for(own.vocabulary)
        keys: list[int | None] = []
        ids: list[np.ndarray] = []
        size = 0

        def segment() -> pa.RecordBatch:
            nonlocal done, size, keys, ids
            values = [[part], [done], [len(keys)], [size], [write_segment(keys, ids, bits)]]
            kinds = [pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.binary()]
            done, size, keys, ids = done + size, 0, [], []
            return pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(values, kinds, strict=True)], names=["part", "start_in_part", "n_docs", "n_tokens", "payload"])

        for batch in slices(batches, 1 << 20):
            for key, found in zip(batch.column("doc_id").to_pylist(), own.encode_batch(utf8(batch.column("text")), end_id), strict=True):
                if keys and size + len(found) > SEGMENT_IDS:
                    yield segment()
                keys.append(key)
                ids.append(found)
                size += len(found)
        if keys:
            yield segment()

    rows.mapInArrow(run, SEGMENT_SCHEMA).write.parquet(path)


def read_tokens(spark: SparkSession, path: str, with_ids: bool = False) -> DataFrame:
    """doc_id, start (ids of all documents before it), n_tokens and ids_crc32 (of the ids as little-endian unsigned
    32-bit integers) from the files at `path`, with `with_ids` the ids too.

    Starts need the sizes of the parts before: one row for each written part, summed up and broadcast.
    """
    stored = spark.read.schema(SEGMENT_SCHEMA).parquet(path)
    order = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    sizes = stored.groupBy("part").agg(F.sum("n_tokens").alias("part_tokens"))
    sizes = sizes.select("part", F.coalesce(F.sum("part_tokens").over(order), F.lit(0)).alias("part_start"))
    rows = stored.join(F.broadcast(sizes), "part").select((F.col("part_start") + F.col("start_in_part")).alias("start"), "payload")
    schema = "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<int>" * with_ids

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for start, payload in zip(batch.column("start").to_pylist(), batch.column("payload"), strict=True):
                segment = Segment(payload.as_py())
                ids = [segment.document(i) for i in range(len(segment.doc_ids))]
                columns = [
                    pa.array(segment.doc_ids, pa.int64()),
                    pa.array(start + segment.starts[:-1]),
                    pa.array(np.diff(segment.starts)),
                    pa.array([zlib.crc32(x.astype("<u4").tobytes()) for x in ids], pa.int64()),
                ]
                if with_ids:
                    columns.append(pa.array([x.astype(np.int32) for x in ids], pa.list_(pa.int32())))
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "start", "n_tokens", "ids_crc32", "ids"][: len(columns)])

    return rows.mapInArrow(run, schema)
