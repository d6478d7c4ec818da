"""The searches' inner loop over blocks: tiles of stored words meet the matrix of queries, a slice at a time.

Stored rows arrive in Arrow batches and are put in order of their ones; queries are in that order too, so
the bounds of a run of rows are one stretch of the query matrix. A tile (some rows x that stretch) reads
slice 1 of all its pairs at once; running sums are carried, and slice i + 1 is read for the pairs that slice
i kept. While more than ``DENSE`` of a tile's pairs are alive, reading a slice for the whole tile is cheaper
than gathering the pairs (``touched`` counts what is read, ``read`` what the method asks for).

Full scan, range search and chain are the same loop: without bounds, with one slice, with k slices.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import SlicePlan, Threshold

#: Queries dealt to the executors at a time: some 150 bytes each, 8 MB at 729 bits. More are further passes.
QUERY_BLOCK = 50_000
#: Pairs of a tile (its work arrays stay in a core's cache), rows put in order at a time, rows of an answer batch.
PAIRS, ROWS, OUT = 1 << 15, 1 << 16, 1 << 16
#: Share of a tile's pairs above which the next slice is read for the whole tile.
DENSE = 0.4
#: Bytes of the words of rows put in order at a time (65,536 rows are 6 MB at 729 bits).
BLOCK_BYTES = 32 << 20


class Matrix:
    """Fingerprints by ones: ids (n,), ones (n,), counts (k, n), words (W, n)."""

    def __init__(self, ids: np.ndarray, ones: np.ndarray, counts: np.ndarray, words: np.ndarray) -> None:
        order = np.argsort(ones, kind="stable")
        self.ids, self.ones, self.counts, self.words = ids[order], ones[order], counts[:, order], words[:, order]

    @classmethod
    def of(cls, tables: list, plan: SlicePlan, id_col: str, prefix: str = "") -> Matrix:
        """From Arrow batches or tables with the columns of fragments (``prefix`` before all but the id)."""

        def column(name: str) -> np.ndarray:
            parts = [b.column(b.schema.get_field_index(name)) for b in tables]
            return np.concatenate([np.zeros(0, np.int64), *(p.to_numpy(zero_copy_only=False) if isinstance(p, pa.Array) else p.to_numpy() for p in parts)])

        counts = [column(prefix + c).astype(np.int16) for c in plan.counts]
        words = [column(prefix + c).astype(np.int64).view(np.uint64) for c in plan.all_words]
        return cls(column(id_col).astype(np.int64), column(prefix + "ones").astype(np.int64), np.stack(counts), np.stack(words))

    def __len__(self) -> int:
        return len(self.ids)

    def pick(self, at: np.ndarray) -> Matrix:
        out = object.__new__(Matrix)
        out.ids, out.ones, out.counts, out.words = self.ids[at], self.ones[at], self.counts[:, at], self.words[:, at]
        return out


class Kernel:
    """Tiles of one database against one query matrix; ``num`` / ``den`` are the threshold of each query."""

    def __init__(self, plan: SlicePlan, queries: Matrix, num, den, bounded: bool = True, prefilter: bool = False, dense: float = DENSE, counting: bool = False, whole: bool = False) -> None:
        """``whole``: all slices are read as one, so there is nothing to prune between them."""
        self.plan, self.queries, self.bounded, self.prefilter, self.dense = plan, queries, bounded, prefilter, dense
        self.spans = np.array([0, len(plan.all_words)]) if whole else np.cumsum([0, *(plan.words(j) for j in range(plan.k))])
        self.k = len(self.spans) - 1
        self.read, self.touched = np.zeros(self.k, np.int64), np.zeros(self.k, np.int64)
        self.per_query = np.zeros((self.k, len(queries)), np.int64) if counting else None
        self.thresholds(np.broadcast_to(num, len(queries)), np.broadcast_to(den, len(queries)))
        self.and_, self.count, self.sum, self.least = (np.empty(0, t) for t in (np.uint64, np.uint8, np.uint8, np.int16))

    def thresholds(self, num: np.ndarray, den: np.ndarray) -> None:
        self.num, self.den = np.asarray(num, np.int64), np.asarray(den, np.int64)
        if self.bounded:
            ones = self.queries.ones
            self.low = -(-ones * self.num // self.den)
            self.high = np.where(self.num > 0, ones * self.den // np.maximum(self.num, 1), 1 << 30)

    def _room(self, rows: int, columns: int):
        n = rows * columns
        if len(self.and_) < n:
            self.and_, self.count, self.sum, self.least = (np.empty(n, x.dtype) for x in (self.and_, self.count, self.sum, self.least))
        return (x[:n].reshape(rows, columns) for x in (self.and_, self.count, self.sum, self.least))

    def _common(self, rows: Matrix, a: int, b: int, queries: Matrix, j: int) -> np.ndarray:
        """Common ones of slice j of a tile: three words fit a byte, so they are added up there first."""
        met, count, part, _ = self._room(b - a, len(queries))
        out = None
        words = range(self.spans[j], self.spans[j + 1])
        for at in range(0, len(words), 3):
            for i, w in enumerate(words[at : at + 3]):
                np.bitwise_and(rows.words[w, a:b, None], queries.words[w][None, :], out=met)
                np.bitwise_count(met, out=count if i else part)
                if i:
                    np.add(part, count, out=part)
            out = part.astype(np.int16) if out is None else np.add(out, part, out=out)
        return out

    def _rest(self, rows: Matrix, a: int, b: int, queries: Matrix, j: int, onto: np.ndarray) -> np.ndarray:
        """``onto`` and the smaller counts of the slices from j on."""
        *_, least = self._room(b - a, len(queries))
        out = onto
        for i in range(j, self.k):
            np.minimum(rows.counts[i, a:b, None], queries.counts[i][None, :], out=least)
            out = out + least if out is onto else np.add(out, least, out=out)
        return out

    @staticmethod
    def _places(at: np.ndarray, columns: int) -> tuple[np.ndarray, np.ndarray]:
        """(row, column) of flat places of a tile."""
        at = at.astype(np.int32)
        row = at // np.int32(columns)
        return row, at - row * np.int32(columns)

    def _tile(self, rows: Matrix, a: int, b: int, queries: Matrix, number: np.ndarray | slice, need: np.ndarray):
        """(row, query, common ones) of the tile's pairs that reach ``need``, or None."""
        k, inter, alive, pairs = self.k, None, None, None
        size = n = (b - a) * len(queries)
        if self.prefilter:
            alive = self._rest(rows, a, b, queries, 0, np.zeros((1, 1), np.int16)) >= need
            n = int(np.count_nonzero(alive))
            if n < self.dense * size:
                pairs = self._places(np.flatnonzero(alive), len(queries))
                got = np.zeros(n, np.int16)
        for j in range(k):
            if not n:
                return None
            self.read[j] += n
            self.touched[j] += n if pairs else size
            if self.per_query is not None:
                self.per_query[j, number] += np.bincount(pairs[1], minlength=len(queries)) if pairs else b - a if alive is None else alive.sum(0)
            if pairs is None:
                common = self._common(rows, a, b, queries, j)
                inter = common if inter is None else np.add(inter, common, out=inter)
                alive = self._rest(rows, a, b, queries, j + 1, inter) >= need
                n = int(np.count_nonzero(alive))
                if j + 1 == k or n < self.dense * size:
                    at = np.flatnonzero(alive)
                    pairs = self._places(at, len(queries))
                    got = inter.ravel()[at]
                continue
            r, q = pairs[0] + a, pairs[1]
            for w in range(self.spans[j], self.spans[j + 1]):
                got += np.bitwise_count(rows.words[w][r] & queries.words[w][q])
            bound = got
            for i in range(j + 1, k):
                bound = bound + np.minimum(rows.counts[i][r], queries.counts[i][q])
            on = np.flatnonzero(bound >= need[q])
            if len(on) < n:
                pairs, got, n = (pairs[0][on], pairs[1][on]), got[on], len(on)
        return (pairs[0] + a, pairs[1], got) if n else None

    def search(self, rows: Matrix) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(row numbers, query numbers, common ones) of each tile that has answers."""
        if not len(rows) or not len(self.queries):
            return
        first = np.flatnonzero(np.append(True, rows.ones[1:] != rows.ones[:-1]))
        for a, b in zip(first.tolist(), [*first[1:].tolist(), len(rows)], strict=True):
            ones = int(rows.ones[a])
            if self.bounded:
                on = np.flatnonzero((self.low <= ones) & (ones <= self.high))
                if not len(on):
                    continue
                number = slice(int(on[0]), int(on[-1]) + 1) if on[-1] - on[0] + 1 == len(on) else on
            else:
                number = slice(0, len(self.queries))
            own = self.queries.pick(number)
            sides, both = own.ones + ones, self.num[number] + self.den[number]
            # common / (sides - common) >= num / den, so common >= ceil(sides * num / (num + den))
            need = (-(-sides * self.num[number] // both)).astype(np.int16)
            step = max(1, PAIRS // len(own))
            for r in range(a, b, step):
                found = self._tile(rows, r, min(r + step, b), own, number, need)
                if found is not None:
                    yield found[0], found[1] + number.start if isinstance(number, slice) else number[found[1]], found[2]

    def excess(self, rows: Matrix) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(row numbers, query numbers) of pairs with more common ones in a slice than the smaller of its counts."""
        own = self.queries
        step = max(1, PAIRS // max(len(own), 1))
        for a in range(0, len(rows) if len(own) else 0, step):
            b, over = min(a + step, len(rows)), False
            for j in range(self.k):
                common = self._common(rows, a, b, own, j)
                *_, least = self._room(b - a, len(own))
                np.minimum(rows.counts[j, a:b, None], own.counts[j][None, :], out=least)
                over = over | (common > least)
            if over.any():
                over &= (rows.counts[:, a:b].sum(0)[:, None] + own.counts.sum(0)[None, :]) > 0
                r, q = np.nonzero(over)
                yield r + a, q


#: Rows of a packed block: some 2 MB at 729 bits.
BLOCK_ROWS = 16_384
PACKED = "low int, high int, n int, ids binary, ones binary, counts binary, words binary"


def pack(db: DataFrame, plan: SlicePlan, rows: int = BLOCK_ROWS) -> DataFrame:
    """Fragments as blocks of at most ``rows`` fingerprints, one row each: the form that is kept in memory.

    A block's words stand slice by slice, so a slice is one stretch of bytes; (low, high) are its ones.
    """

    def run(batches):
        for block in gathered(batches, plan, rows):
            for a in range(0, len(block), rows):
                own = block.pick(slice(a, a + rows))
                values = [[int(own.ones[0])], [int(own.ones[-1])], [len(own)], *([np.ascontiguousarray(x).tobytes()] for x in (own.ids, own.ones.astype(np.int32), own.counts, own.words))]
                yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(values, [pa.int32()] * 3 + [pa.binary()] * 4, strict=True)], ["low", "high", "n", "ids", "ones", "counts", "words"])

    return stored_columns(db, plan).mapInArrow(run, PACKED)


def is_packed(db: DataFrame) -> bool:
    return "words" in db.columns and "ids" in db.columns


def unpacked(batch: pa.RecordBatch, row: int, plan: SlicePlan, prefix: str = "") -> Matrix:
    """One packed block, without copying."""
    ids, ones, counts, words = (batch.column(batch.schema.get_field_index(prefix + c))[row].as_buffer() for c in ("ids", "ones", "counts", "words"))
    out = object.__new__(Matrix)
    out.ids, out.ones = np.frombuffer(ids, np.int64), np.frombuffer(ones, np.int32).astype(np.int64)
    out.counts, out.words = np.frombuffer(counts, np.int16).reshape(plan.k, -1), np.frombuffer(words, np.uint64).reshape(len(plan.all_words), -1)
    return out


def gathered(batches: Iterator[pa.RecordBatch], plan: SlicePlan, rows: int = ROWS) -> Iterator[Matrix]:
    """Stored rows in blocks of about ``rows`` (fewer of wide ones), in order of their ones."""
    rows = min(rows, max(1, BLOCK_BYTES // (8 * len(plan.all_words))))
    held, n = [], 0
    for b in batches:
        if "words" in b.schema.names:
            for i in range(b.num_rows):
                yield unpacked(b, i, plan)
            continue
        held.append(b)
        n += b.num_rows
        if n >= rows:
            yield Matrix.of(held, plan, "fp_id")
            held, n = [], 0
    if n:
        yield Matrix.of(held, plan, "fp_id")


def query_blocks(queries: DataFrame | list[Matrix], plan: SlicePlan, block: int = QUERY_BLOCK) -> Iterator[Matrix]:
    """The queries as matrices of about ``block`` at most; the first collection is limited, so its size is checked.

    A list of matrices (made here before, for queries that are asked again) is passed on.
    """
    if isinstance(queries, list):
        yield from queries
        return
    columns = ["qid", "q_ones", *(f"q_{c}" for c in [*plan.counts, *plan.all_words])]
    narrow = queries.select(*columns)
    first = narrow.limit(block + 1).toArrow()
    if first.num_rows <= block:
        yield Matrix.of([first], plan, "qid", "q_")
        return
    del first
    parts = -(-narrow.count() // block) + 1
    for p in range(parts):
        yield Matrix.of([narrow.where(F.pmod(F.xxhash64("qid"), F.lit(parts)) == p).toArrow()], plan, "qid", "q_")


def compatible(queries: Matrix, t: Threshold, m: int) -> list[int]:
    """All numbers of ones that the queries can match: at most m + 1 integers for a literal filter."""
    low, high = -(-np.unique(queries.ones) * t.num // t.den), np.minimum(np.unique(queries.ones) * t.den // t.num, m)
    return sorted({o for a, b in zip(low.tolist(), high.tolist(), strict=True) for o in range(a, b + 1)})


def inside(db: DataFrame, ones: list[int], pruned) -> DataFrame:
    """The rows, or packed blocks, that hold one of these numbers of ones."""
    if not is_packed(db):
        return pruned(db, ones)
    edges = [i for i, o in enumerate(ones) if not i or ones[i - 1] != o - 1]
    spans = [(ones[a], ones[b - 1]) for a, b in zip(edges, [*edges[1:], len(ones)], strict=True)]
    keep = F.lit(False)
    for a, b in spans:
        keep = keep | ((F.col("low") <= b) & (F.col("high") >= a))
    return db.where(keep)


def stored_columns(db: DataFrame, plan: SlicePlan) -> DataFrame:
    if is_packed(db):
        return db.select("ids", "ones", "counts", "words")
    return db.select("fp_id", "ones", *plan.counts, *plan.all_words)


def search(db: DataFrame, queries: DataFrame, t: Threshold, plan: SlicePlan, pruned: Callable[[DataFrame, list[int]], DataFrame] | None = None, prefilter: bool = False, whole: bool = False) -> DataFrame:
    """(qid, fp_id, inter, uni) of all pairs at t or over; with ``pruned`` only rows inside the bounds are read, ``whole``: all slices at once."""
    sc, out = db.sparkSession.sparkContext, None
    for asked in query_blocks(queries, plan):
        shared = sc.broadcast(asked)

        def run(batches, shared=shared):
            own = shared.value
            kernel = Kernel(plan, own, t.num, t.den, bounded=pruned is not None, prefilter=prefilter, whole=whole)
            for rows in gathered(batches, plan):
                yield from answer_batches(rows, own, kernel.search(rows))

        source = stored_columns(db if pruned is None else inside(db, compatible(asked, t, plan.m), pruned), plan)
        found = source.mapInArrow(run, "qid long, fp_id long, inter int, uni int")
        out = found if out is None else out.unionByName(found)
    return out


def one_query(rows: Matrix, queries: Matrix, i: int, t: Threshold, plan: SlicePlan, bounded: bool, whole: bool) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(row numbers, common ones) of query i alone: its stretch of the rows, slice after slice for what is alive."""
    size, n = int(queries.ones[i]), len(rows)
    a = int(np.searchsorted(rows.ones, -(-size * t.num // t.den))) if bounded else 0
    b = int(np.searchsorted(rows.ones, size * t.den // t.num, "right")) if bounded else n
    spans = [(0, len(plan.all_words))] if whole else np.cumsum([0, *(plan.words(j) for j in range(plan.k))])
    spans = spans if whole else list(zip(spans[:-1].tolist(), spans[1:].tolist(), strict=True))
    for r in range(a, b, PAIRS):
        own = slice(r, min(r + PAIRS, b))
        need = -(-(rows.ones[own] + size) * t.num // (t.num + t.den))
        alive, got = None, np.zeros(own.stop - r, np.int16)
        for j, (first, last) in enumerate(spans):
            at = own if alive is None else alive
            for w in range(first, last):
                got += np.bitwise_count(rows.words[w, at] & queries.words[w, i])
            bound = got
            for c in range(j + 1, len(spans)):
                bound = bound + np.minimum(rows.counts[c, at], queries.counts[c, i])
            on = np.flatnonzero(bound >= need)
            if len(on) < len(need):
                alive, got, need = (on + r if alive is None else alive[on]), got[on], need[on]
            if not len(need):
                break
        if len(need):
            yield (np.arange(own.start, own.stop) if alive is None else alive), got


def search_each(db: DataFrame, queries: DataFrame, t: Threshold, plan: SlicePlan, pruned: Callable[[DataFrame, list[int]], DataFrame] | None = None, whole: bool = False) -> DataFrame:
    """As :func:`search`, one query after the other: nothing is shared between two queries but the rows a task holds."""
    sc, out = db.sparkSession.sparkContext, None
    for asked in query_blocks(queries, plan):
        shared = sc.broadcast(asked)

        def run(batches, shared=shared):
            own = shared.value
            for rows in gathered(batches, plan):
                found = ((r, np.full(len(r), i), inter) for i in range(len(own)) for r, inter in one_query(rows, own, i, t, plan, pruned is not None, whole))
                yield from answer_batches(rows, own, found)

        source = stored_columns(db if pruned is None else inside(db, compatible(asked, t, plan.m), pruned), plan)
        found = source.mapInArrow(run, "qid long, fp_id long, inter int, uni int")
        out = found if out is None else out.unionByName(found)
    return out


def answer_batches(rows: Matrix, queries: Matrix, found) -> Iterator[pa.RecordBatch]:
    held, n = [], 0

    def emit():
        r, q, inter = (np.concatenate(x) for x in zip(*held, strict=True))
        inter = inter.astype(np.int32)
        uni = (rows.ones[r] + queries.ones[q]).astype(np.int32) - inter
        return pa.RecordBatch.from_arrays([pa.array(queries.ids[q]), pa.array(rows.ids[r]), pa.array(inter), pa.array(uni)], ["qid", "fp_id", "inter", "uni"])

    for x in found:
        held.append(x)
        n += len(x[0])
        if n >= OUT:
            yield emit()
            held, n = [], 0
    if n:
        yield emit()


def fragments(db: DataFrame, queries: DataFrame, t: Threshold, plan: SlicePlan, pruned) -> DataFrame:
    """(qid, slice, n): fragments that each query's search reads of each slice (absent: none)."""
    sc, out = db.sparkSession.sparkContext, None
    for asked in query_blocks(queries, plan):
        shared = sc.broadcast(asked)

        def run(batches, shared=shared):
            own = shared.value
            kernel = Kernel(plan, own, t.num, t.den, counting=True)
            for rows in gathered(batches, plan):
                for _ in kernel.search(rows):
                    pass
            j, q = np.nonzero(kernel.per_query)
            yield pa.RecordBatch.from_arrays([pa.array(own.ids[q]), pa.array((j + 1).astype(np.int32)), pa.array(kernel.per_query[j, q])], ["qid", "slice", "n"])

        found = stored_columns(inside(db, compatible(asked, t, plan.m), pruned), plan).mapInArrow(run, "qid long, slice int, n long")
        out = found if out is None else out.unionByName(found)
    return out.groupBy("qid", "slice").agg(F.sum("n").alias("n"))


def violations(db: DataFrame, queries: DataFrame, plan: SlicePlan) -> DataFrame:
    """(qid, fp_id) of all pairs of the database and the queries that :meth:`Kernel.excess` finds."""
    sc, out = db.sparkSession.sparkContext, None
    for asked in query_blocks(queries, plan):
        shared = sc.broadcast(asked)

        def run(batches, shared=shared):
            own = shared.value
            kernel = Kernel(plan, own, 0, 1, bounded=False)
            for rows in gathered(batches, plan):
                for r, q in kernel.excess(rows):
                    yield pa.RecordBatch.from_arrays([pa.array(own.ids[q]), pa.array(rows.ids[r])], ["qid", "fp_id"])

        found = stored_columns(db, plan).mapInArrow(run, "qid long, fp_id long")
        out = found if out is None else out.unionByName(found)
    return out


# ---------------------------------------------------------------- best n


class Best:
    """The best n rows of each query so far: highest score first, the smaller id of equal ones."""

    def __init__(self, queries: Matrix, n: int) -> None:
        self.queries, self.n = queries, n
        self.q, self.ids, self.inter, self.uni = (np.zeros(0, np.int64) for _ in range(4))

    def add(self, rows: Matrix, found) -> None:
        r, q, inter = found
        inter = inter.astype(np.int64)
        uni = rows.ones[r] + self.queries.ones[q] - inter
        q, ids, inter, uni = (np.concatenate(x) for x in ((self.q, q), (self.ids, rows.ids[r]), (self.inter, inter), (self.uni, uni)))
        score = np.where(uni == 0, 1.0, inter / np.maximum(uni, 1))
        order = np.lexsort((ids, -score, q))
        q = q[order]
        first = np.flatnonzero(np.append(True, q[1:] != q[:-1])) if len(q) else np.zeros(0, np.int64)
        place = np.arange(len(q)) - np.repeat(first, np.diff(np.append(first, len(q))))
        keep = order[place < self.n]
        self.q, self.ids, self.inter, self.uni = q[place < self.n], ids[keep], inter[keep], uni[keep]

    def bars(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(queries, num, den): the n-th best score of the queries that have n rows."""
        if not len(self.q):
            return (np.zeros(0, np.int64),) * 3
        last = np.flatnonzero(np.append(self.q[1:] != self.q[:-1], True))
        counts = np.diff(np.append(-1, last))
        full = last[(counts == self.n) & (self.inter[last] > 0)]
        return self.q[full], self.inter[full], self.uni[full]


def best_of(kernel: Kernel, best: Best, blocks: Iterator[Matrix]) -> Best:
    """Runs ``blocks`` through the kernel, whose thresholds rise with what has been found."""
    for rows in blocks:
        held, n = [], 0

        def merge(rows=rows):
            best.add(rows, tuple(np.concatenate(x) for x in zip(*held, strict=True)))
            q, num, den = best.bars()
            up = num * kernel.den[q] > kernel.num[q] * den
            a, b = kernel.num.copy(), kernel.den.copy()
            a[q[up]], b[q[up]] = num[up], den[up]
            kernel.thresholds(a, b)

        for found in kernel.search(rows):
            held.append(found)
            n += len(found[0])
            if n >= OUT:
                merge()
                held, n = [], 0
        if n:
            merge()
    return best


def top(db: DataFrame, queries: DataFrame, n: int, plan: SlicePlan) -> DataFrame:
    """(qid, fp_id, inter, uni): at least the n best rows of each query, n from each task, in one pass."""
    sc, out = db.sparkSession.sparkContext, None
    for asked in query_blocks(queries, plan):
        shared = sc.broadcast(asked)

        def run(batches, shared=shared):
            own = shared.value
            kernel = Kernel(plan, own, 0, 1)
            best = best_of(kernel, Best(own, n), gathered(batches, plan))
            yield pa.RecordBatch.from_arrays([pa.array(own.ids[best.q]), pa.array(best.ids), pa.array(best.inter.astype(np.int32)), pa.array(best.uni.astype(np.int32))], ["qid", "fp_id", "inter", "uni"])

        found = stored_columns(db, plan).mapInArrow(run, "qid long, fp_id long, inter int, uni int")
        out = found if out is None else out.unionByName(found)
    return out
