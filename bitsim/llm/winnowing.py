"""Benchmark decontamination by winnowing.

Of every ``w`` neighbouring k-gram hashes the smallest is kept as a fingerprint. Two texts that share
``k + w - 1`` words share one of these windows whole and so a fingerprint: with k + w - 1 = 10 every
shared window of ten words is found. Test fingerprints are joined with each document's own, each hit
is aligned and extended to full windows, and words inside a matching window are marked. Items shorter
than a window are one window of their own; for each such length n every n-gram is kept (w = 1).

The test side is a table of hashes of a checked size: it is dealt to the executors in blocks of at most
``block_words`` words (one block and one pass in practice), so no block grows with the benchmark or
the documents. Documents are neither shuffled nor joined by id: each row is tokenised in Arrow batches.

Defined results: null, empty and wordless texts have no words and no hits; repeated rows are answered
one by one; repeated item ids count once; null item ids are named by the empty string; an empty
benchmark hits nothing; other columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import ALNUM, gram_hashes, mix, text_buffers, text_chunks, word_hashes, word_spans

WINDOW, GRAM = 10, 5


def winnow(grams: np.ndarray, w: int) -> np.ndarray:
    """Positions of the smallest hash of each run of ``w`` (the rightmost of equal ones)."""
    n = len(grams) - w + 1
    if n <= 0:
        return np.zeros(0, np.int64)
    best, at = grams[:n].copy(), np.zeros(n, np.int8)
    for i in range(1, w):
        lower = grams[i : i + n] <= best
        best[lower] = grams[i : i + n][lower]
        at[lower] = i
    keep = np.zeros(len(grams), bool)
    keep[np.arange(n) + at] = True
    return np.flatnonzero(keep)


class Fingerprints:
    """Hashes of a block of test items: words, window hashes and winnowed fingerprints by length."""

    def __init__(self, ids: list[str], words: list[np.ndarray], window: int, gram: int) -> None:
        self.ids, self.window, self.gram = ids, window, gram
        self.tables = {}
        by_length: dict[int, list[int]] = {}
        for i, w in enumerate(words):
            if len(w):
                by_length.setdefault(min(window, len(w)), []).append(i)
        for n, items in by_length.items():
            k = gram if n == window else n
            prints, offs, wins = [], [], []
            for i in items:
                window_hashes = gram_hashes(words[i], n)
                wins.append((window_hashes, np.full(len(window_hashes), i)))
                grams = gram_hashes(words[i], k)
                at = winnow(grams, n - k + 1)
                prints.append(grams[at])
            fps = np.unique(np.concatenate(prints))
            hashes, owner = (np.concatenate(x) for x in zip(*wins, strict=True))
            pairs = np.unique(np.stack([hashes.view(np.int64), owner]), axis=1)
            order = np.argsort(pairs[0].view(np.uint64), kind="stable")
            hashes, owner = pairs[0].view(np.uint64)[order], pairs[1][order]
            uniq, first = np.unique(hashes, return_index=True)
            self.tables[n] = (k, fps, uniq, np.append(first, len(hashes)), owner)

    def scan(self, words: np.ndarray, row_offsets: np.ndarray):
        """(hit mask over words, rows of matches, items of matches) of a chunk of documents."""
        hit = np.zeros(len(words), bool)
        rows, items = [], []
        for n, (k, fps, uniq, first, owner) in self.tables.items():
            grams = gram_hashes(words, k)
            if not len(grams):
                continue
            at = winnow(grams, n - k + 1)
            place = np.searchsorted(fps, grams[at])
            place[place == len(fps)] = 0
            seeds = at[fps[place] == grams[at]]
            if not len(seeds):
                continue
            # extend: every window of n words that holds a seed gram, within its document
            begin = np.unique((seeds[:, None] - np.arange(n - k + 1)[None, :]).ravel())
            begin = begin[(begin >= 0) & (begin + n <= len(words))]
            row = np.searchsorted(row_offsets, begin, "right") - 1
            inside = begin + n <= row_offsets[row + 1]
            begin, row = begin[inside], row[inside]
            if not len(begin):
                continue
            full = np.zeros(len(begin), np.uint64)
            for i in range(n):
                full *= np.uint64(0x9E3779B97F4A7C15)
                full += words[begin + i]
            full = mix(full)
            place = np.searchsorted(uniq, full)
            place[place == len(uniq)] = 0
            same = uniq[place] == full
            begin, row, place = begin[same], row[same], place[same]
            for i in range(n):
                hit[begin + i] = True
            many = first[place + 1] - first[place]
            spread = np.arange(int(many.sum())) - np.repeat(np.cumsum(many) - many, many) + np.repeat(first[place], many)
            found = np.unique(np.stack([np.repeat(row, many), owner[spread]]), axis=1)
            rows.append(found[0])
            items.append(found[1])
        if not rows:
            return hit, np.zeros(0, np.int64), np.zeros(0, np.int64)
        return hit, np.concatenate(rows), np.concatenate(items)


def _blocks(benchmark: DataFrame, item_id: str, text: str, block_words: int):
    """Test items tokenised in order, in blocks of at most ``block_words`` words (an item stays whole)."""
    ids, words, total = [], [], 0
    for row in benchmark.select(F.coalesce(F.col(item_id).cast("string"), F.lit("")).alias("i"), F.col(text).cast("string").alias("t")).orderBy("i", "t").toLocalIterator():
        data, offsets = text_buffers(pa.array([row.t], pa.string()))
        starts, ends, _ = word_spans(data, offsets, ALNUM)
        hashes = word_hashes(data, starts, ends)
        if total and total + len(hashes) > block_words:
            yield ids, words
            ids, words, total = [], [], 0
        ids.append(row.i)
        words.append(hashes)
        total += len(hashes)
    yield ids, words


def _scan(docs: DataFrame, prints, text: str, with_text_out: bool) -> DataFrame:
    """Adds n_words, the ids of items found, and hit word ranges (start, end) of each row."""
    kept = [c for c in docs.columns if c != text]
    schema = docs.select(*kept).schema

    def run(batches):
        table = prints.value
        for rows, data, offsets in text_chunks(batches, text):
            starts, ends, word_offsets = word_spans(data, offsets, ALNUM)
            hit, row, item = table.scan(word_hashes(data, starts, ends), word_offsets)
            edge = np.diff(np.concatenate([[0], hit.view(np.int8), [0]]))
            cut = word_offsets[1:-1]
            cut = np.unique(cut[(cut > 0) & (cut < len(hit))])
            cut = cut[hit[cut] & hit[cut - 1]] if len(cut) else cut
            begin, end = np.sort(np.append(np.flatnonzero(edge == 1), cut)), np.sort(np.append(np.flatnonzero(edge == -1), cut))
            of = np.searchsorted(word_offsets, begin, "right") - 1
            names: list = [[] for _ in range(rows.num_rows)]
            for r, i in zip(row.tolist(), item.tolist(), strict=True):
                names[r].append(table.ids[i])
            ranges: list = [[] for _ in range(rows.num_rows)]
            for r, b, e in zip(of.tolist(), begin.tolist(), end.tolist(), strict=True):
                ranges[r].append({"begin": b - int(word_offsets[r]), "end": e - int(word_offsets[r])})
            yield pa.RecordBatch.from_arrays(
                [rows.column(rows.schema.get_field_index(c)) for c in kept] + ([rows.column(rows.schema.get_field_index(text))] if with_text_out else [])
                + [pa.array(np.diff(word_offsets), pa.int64()), pa.array([sorted(set(x)) for x in names], pa.list_(pa.string())), pa.array(ranges, pa.list_(pa.struct([("begin", pa.int64()), ("end", pa.int64())])))],
                kept + [text] * with_text_out + ["bench_words", "bench_items", "bench_ranges"],
            )

    ranges = T.ArrayType(T.StructType().add("begin", "long").add("end", "long"))
    found = [T.StructField("bench_words", T.LongType()), T.StructField("bench_items", T.ArrayType(T.StringType())), T.StructField("bench_ranges", ranges)]
    return docs.mapInArrow(run, T.StructType([*schema.fields, *[T.StructField(text, T.StringType())] * with_text_out, *found]))


def _union_length(spans):
    """Words covered by sorted ranges."""
    start = F.struct(F.lit(0).cast("long").alias("upto"), F.lit(0).cast("long").alias("n"))
    return F.aggregate(F.array_sort(spans), start, lambda s, x: F.struct(F.greatest(s["upto"], x["end"]).alias("upto"), (s["n"] + F.greatest(F.lit(0).cast("long"), x["end"] - F.greatest(s["upto"], x["begin"]))).alias("n")), lambda s: s["n"])


def scan_benchmark(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", item_id: str = "item_id", item_text: str = "text", window: int = WINDOW, gram: int = GRAM, block_words: int = 2_000_000, with_text: bool = False) -> DataFrame:
    """``docs`` (without its text unless ``with_text``) with bench_words, bench_items and bench_ranges.

    A second block of a large benchmark is a further narrow pass over the rows, which then carry their text.
    """
    sc = docs.sparkSession.sparkContext
    out, pending = None, None
    for ids, words in _blocks(benchmark, item_id, item_text, block_words):
        if pending is not None:
            out = _merge(out, docs if out is None else out, pending, text_col, True)
        pending = sc.broadcast(Fingerprints(ids, words, window, gram))
    return _merge(out, docs if out is None else out, pending, text_col, with_text)


def _merge(before, rows, prints, text, with_text):
    if before is not None:
        rows = rows.withColumnsRenamed({c: f"{c}_before" for c in ("bench_words", "bench_items", "bench_ranges")})
    out = _scan(rows, prints, text, with_text)
    if before is not None:
        out = out.withColumn("bench_items", F.array_union("bench_items", "bench_items_before")).withColumn("bench_ranges", F.concat("bench_ranges", "bench_ranges_before")).drop("bench_words_before", "bench_items_before", "bench_ranges_before")
    return out


def contamination(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", **options) -> DataFrame:
    """(id, n_words, n_hit, n_items, items_sha256, contaminated) for each row of ``docs``."""
    text = options.get("text_col", "text")
    found = scan_benchmark(docs.select(id_col, text), benchmark, **options)
    n_hit = _union_length(F.col("bench_ranges"))
    return found.select(
        F.col(id_col), F.col("bench_words").alias("n_words"), n_hit.alias("n_hit"), F.size("bench_items").cast("long").alias("n_items"),
        F.sha2(F.array_join(F.array_sort("bench_items"), ","), 256).alias("items_sha256"), (n_hit > 0).alias("contaminated"),
    )


def reference_contamination(texts: list[str | None], items: list[tuple[str, str | None]], window: int = WINDOW):
    """Brute force on Python strings, for tests: (n_words, n_hit, n_items, sha256) of each text."""
    import re

    upper = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    words = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate(upper))
    out = []
    for text in texts:
        own, hit, found = words(text), set(), set()
        for name, item in items:
            w = words(item)
            n = min(window, len(w))
            wins = {tuple(w[i : i + n]) for i in range(len(w) - n + 1)} if n else set()
            for i in range(len(own) - n + 1):
                if tuple(own[i : i + n]) in wins:
                    hit.update(range(i, i + n))
                    found.add(name)
        out.append((len(own), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest()))
    return out
