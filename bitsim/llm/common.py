"""Shared helpers of the training-data operators: Arrow text batches, word tables, shared storage."""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

CHUNK_BYTES = 2 << 20
HASH_WORDS = 400_000

#: Byte classes. All bytes of multi-byte characters are word bytes in both.
NON_SPACE = np.ones(256, bool)
NON_SPACE[[0x20, *range(0x09, 0x0E)]] = False
ALNUM = np.ones(256, bool)
ALNUM[[*range(0x00, 0x30), *range(0x3A, 0x61), *range(0x7B, 0x80)]] = False
ALNUM[0x41:0x5B] = True  # A-Z are lower-cased first
LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 0x20

_P = np.uint64(0x9E3779B97F4A7C15)


# ---------------------------------------------------------------- storage


def shared_dir(spark: SparkSession) -> str:
    """Folder all executors share: the session's ``spark.checkpoint.dir``.

    Where it is unset, a run on one machine (master ``local``) gets a new temporary one; a cluster gets an error,
    since its executors would write to disks of their own.
    """
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        found = f"file://{tempfile.mkdtemp(prefix='bitsim-shared-')}"
        spark.sparkContext.setCheckpointDir(found)
    return found


def materialise(df: DataFrame, label: str) -> DataFrame:
    """Writes ``df`` to the shared folder and reads it back: lineage ends in files that outlive executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/bitsim-{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.written_to = path
    return out


def discard(*tables: DataFrame) -> None:
    """Deletes the files of materialised tables that no later step reads."""
    for table in tables:
        jvm, path = table.sparkSession._jvm, table.written_to
        at = jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(table.sparkSession._jsc.hadoopConfiguration()).delete(at, True)


#: Most ids of one broadcast: 8 bytes each, some 40 MB as a hashed relation.
BROADCAST_IDS = 1_000_000


def broadcast_if_small(ids: DataFrame, limit: int = BROADCAST_IDS) -> DataFrame:
    """``ids`` (one BIGINT column of a written table) marked for broadcast if counted to be small; else as it is, for a shuffle join."""
    return F.broadcast(ids) if ids.count() <= limit else ids


# ---------------------------------------------------------------- text batches


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes and row offsets of a string column; nulls are empty."""
    if column.null_count:
        column = pc.fill_null(column, "")
    wide = pa.types.is_large_string(column.type)
    offsets = np.frombuffer(column.buffers()[1] or b"\0" * 8, np.int64 if wide else np.int32)
    offsets = offsets[column.offset : column.offset + len(column) + 1].astype(np.int64)
    if column.buffers()[2] is None or not len(column):
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    data = np.frombuffer(column.buffers()[2], np.uint8)[offsets[0] : offsets[-1]]
    return data, offsets - offsets[0]


def text_chunks(batches: Iterator[pa.RecordBatch], text: str, size: int = CHUNK_BYTES):
    """Yields (rows of a batch, bytes, offsets) with about ``size`` bytes of text each; a longer text comes alone."""
    for batch in batches:
        if not batch.num_rows:
            continue
        data, offsets = text_buffers(batch.column(batch.schema.get_field_index(text)))
        at = 0
        while at < batch.num_rows:
            to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + size, "right")) - 1)
            to = min(to, at + 20_000, batch.num_rows)
            yield batch.slice(at, to - at), data[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at]
            at = to


def word_spans(data: np.ndarray, offsets: np.ndarray, is_word: np.ndarray):
    """Byte spans of all words, and for each row the range of its words: (starts, ends, word_offsets)."""
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    inside = is_word[data]
    edge = np.empty(len(data) + 1, bool)
    edge[1:-1] = inside[1:] != inside[:-1]
    edge[0], edge[-1] = inside[0], inside[-1]
    # a row border inside a run ends one word and begins the next
    cut = offsets[1:-1]
    cut = np.unique(cut[(cut > 0) & (cut < len(data))])
    cut = cut[inside[cut] & inside[cut - 1]]
    marks = np.flatnonzero(edge)
    if len(cut):
        marks = np.sort(np.concatenate([marks, cut, cut]))
    starts, ends = marks[0::2], marks[1::2]
    return starts, ends, np.searchsorted(starts, offsets)


def mix(x: np.ndarray) -> np.ndarray:
    """64-bit finaliser (in a new array)."""
    x = x ^ (x >> np.uint64(30))
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


_powers = np.ones(1, np.uint64)


def powers(n: int) -> np.ndarray:
    global _powers
    if len(_powers) < n:
        step = np.full(max(n, 256), _P, np.uint64)
        step[0] = 1
        _powers = np.multiply.accumulate(step)
    return _powers


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, fold: bool = True) -> np.ndarray:
    """A 64-bit hash of each word's bytes, A-Z lower-cased if ``fold``."""
    if not len(starts):
        return np.zeros(0, np.uint64)
    if len(starts) > HASH_WORDS:  # bounds the work arrays
        parts = range(0, len(starts), HASH_WORDS)
        return np.concatenate([word_hashes(data[starts[a] : ends[min(a + HASH_WORDS, len(ends)) - 1]], starts[a : a + HASH_WORDS] - starts[a], ends[a : a + HASH_WORDS] - starts[a], fold) for a in parts])
    lens = ends - starts
    first = np.cumsum(lens) - lens
    where = np.arange(int(lens.sum())) - np.repeat(first, lens)
    of = (LOWER[data] if fold else data)[where + np.repeat(starts, lens)]
    value = (of.astype(np.uint64) + np.uint64(1)) * powers(int(lens.max()))[where]
    return mix(np.add.reduceat(value, first) + lens.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def gram_hashes(words: np.ndarray, k: int) -> np.ndarray:
    """Hash of the k words from each position (the last k - 1 positions are left out)."""
    n = len(words) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.zeros(n, np.uint64)
    for i in range(k):
        out *= _P
        out += words[i : i + n]
    return mix(out)
