"""Pieces that several operators of this subpackage share."""

from __future__ import annotations

import sys
import tempfile
import types
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space, as a character class of both Java's and DuckDB's regular expressions.
SPACE = r"[\x20\x09-\x0D]"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ensure_checkpoint_dir(spark: SparkSession) -> str:
    """The shared folder for checkpoints and written steps: the one in use, else the one that `spark.checkpoint.dir`
    names. Without either, a session on one machine gets its own; on a cluster it fails, since a folder of one machine
    is lost to the others."""
    context = spark.sparkContext
    if not context.getCheckpointDir():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not context.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="lazylink-checkpoint-"))
    return context.getCheckpointDir()


def scratch(spark: SparkSession, name: str) -> str:
    """A path of its own in the shared folder."""
    return f"{ensure_checkpoint_dir(spark)}/{name}-{uuid.uuid4().hex}"


def discard(spark: SparkSession, path: str) -> None:
    """Removes a path of the shared folder."""
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def words(text: Column) -> Column:
    """Maximal runs of characters other than ASCII white space; null text has none."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), SPACE + "+"), "")


def word_count(text: Column) -> Column:
    return F.size(words(text)).cast("long")


def let(value: Column, body) -> Column:
    """Evaluates `value` once for a row and hands it to `body`, even where `body` uses it within lambdas."""
    return F.transform(F.array(value), body)[0]


def worker_cache() -> dict:
    """A dictionary that lives as long as the Python process, however the calling function was shipped to it."""
    if (module := sys.modules.get("_lazylink_worker_cache")) is None:
        module = sys.modules["_lazylink_worker_cache"] = types.ModuleType("_lazylink_worker_cache")
        module.values = {}
    return module.values


def utf8(values: pa.Array) -> list[bytes]:
    """The texts of an Arrow column as bytes; null counts as empty."""
    return [b"" if x is None else x for x in values.cast(pa.large_binary()).to_pylist()]


def slices(batches: Iterator[pa.RecordBatch], most_bytes: int) -> Iterator[pa.RecordBatch]:
    """Cuts batches so that each piece holds about `most_bytes` of text (column `text`), one row at least."""
    for batch in batches:
        if not batch.num_rows:
            continue
        text = batch.column("text").cast(pa.large_string())
        ends = np.frombuffer(text.buffers()[1], np.int64, batch.num_rows + 1 + text.offset)[text.offset :]
        first = 0
        while first < batch.num_rows:
            last = int(np.searchsorted(ends, ends[first] + most_bytes, "right")) - 1
            last = min(max(last, first + 1), batch.num_rows)
            yield batch.slice(first, last - first)
            first = last


def held_out_remainder(doc_id: Column, mod: int) -> Column:
    """crc32 of the id written in decimal, modulo `mod`; a null id counts as the empty text."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % mod


def crc32_text(value: object) -> int:
    return zlib.crc32(b"" if value is None else str(value).encode())
