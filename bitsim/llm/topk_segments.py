"""Exact top-k inner-product search by multi-resolution segment statistics.

Vectors become integers, floor(scale * x). A vector is cut into 1, 4 and 16 segments; with a segment's
mean m and deviation s the product of two segments of length L is at most L * (m m' + s s') (Cauchy),
which is the lower bound of their distance in another form. Bounds are taken coarse to fine on what is
still alive; survivors get their exact product. A query's bar is its k-th best score over a bounded
sample of rows (``SAMPLE``: only the bar comes from it, every row is compared with the bar), so nothing
that belongs to the answer is dropped.

Queries and candidates travel as blocks (``QUERY_BLOCK``, ``ROW_BLOCK`` vectors, in the narrowest integers that
hold them). Every partition of candidate blocks meets every partition of query blocks, which are read again from
the shared folder: no copy of the queries is shuffled, broadcast or held by the driver. A task keeps the best k
rows of its queries, whose bars rise with what it has found, and sends those; the best k of all tasks are ranked.

Defined results: vectors that are null, empty or hold a null or non-finite component, and rows with a
null id, take no part; nor does a vector with an integer component beyond sqrt(2^62 / length), since its
scores need not fit a BIGINT and the bars under it (268 million at 64 components); vectors are compared only with vectors of their length; rows with the query's
id are the query's own; equal rows under another id are candidates, ties go to the smaller id; a query
repeated with the same vector is answered once; fewer than k candidates give fewer rows.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise

SEGMENTS = (1, 4, 16)
SAMPLE, QUERY_BLOCK, ROW_BLOCK = 4096, 1024, 8192
#: Queries whose best rows a task holds at a time (some 100 bytes each); beyond that it sends them and begins anew.
HELD = 1_000_000
_BLOCK = "dim int, width int, ids binary, vals binary"
_NONE = np.iinfo(np.int64).min // 2


def largest(dim: int) -> float:
    """The largest integer component with which every inner product of that length fits 63 bits."""
    return math.floor(math.sqrt((2**62 - 1) / dim))


def to_integers(values: pa.Array, scale: float) -> tuple[np.ndarray, list[np.ndarray]]:
    """(row numbers, integer vectors) of the usable rows."""
    keep, out = [], []
    for i, v in enumerate(values):
        if not v.is_valid or not len(v.values) or v.values.null_count:
            continue
        x = np.asarray(v.values.to_numpy(zero_copy_only=False), np.float64)
        with np.errstate(over="ignore"):
            x = np.floor(scale * x)
        if np.abs(x).max() <= largest(len(x)):  # false for non-finite components
            keep.append(i)
            out.append(x.astype(np.int64))
    return np.array(keep, np.int64), out


def narrow(x: np.ndarray) -> np.ndarray:
    """The integers in the narrowest type that holds all of them."""
    low, high = int(x.min(initial=0)), int(x.max(initial=0))
    return x.astype(next(t for t in (np.int8, np.int16, np.int32, np.int64) if np.iinfo(t).min <= low and high <= np.iinfo(t).max))


def _unpacked(dim: int, width: int, ids: bytes, vals: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(ids, integer vectors) of a block."""
    return np.frombuffer(ids, np.int64), np.frombuffer(vals, f"i{width}").reshape(-1, dim).astype(np.int64)


def _blocks(rows: DataFrame, id_col: str, vector_col: str, scale: float, size: int) -> DataFrame:
    """Rows packed into blocks of at most ``size`` vectors of one length."""

    def run(batches):
        waiting: dict[int, tuple[list, list]] = {}

        def emit(dim):
            ids, vals = waiting.pop(dim)
            vals = narrow(np.stack(vals))
            values = [dim, vals.itemsize, np.array(ids, np.int64).tobytes(), vals.tobytes()]
            return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(values, [pa.int32()] * 2 + [pa.binary()] * 2, strict=True)], ["dim", "width", "ids", "vals"])

        for batch in batches:
            ids = batch.column(batch.schema.get_field_index(id_col)).to_pylist()
            keep, vectors = to_integers(batch.column(batch.schema.get_field_index(vector_col)), scale)
            for i, v in zip(keep.tolist(), vectors, strict=True):
                own = waiting.setdefault(len(v), ([], []))
                own[0].append(ids[i])
                own[1].append(v)
                if len(own[0]) == size:
                    yield emit(len(v))
        for dim in list(waiting):
            yield emit(dim)

    return rows.select(id_col, vector_col).mapInArrow(run, _BLOCK)


def segment_features(x: np.ndarray, segments: int) -> np.ndarray:
    """Row vectors whose dot products are the segment bounds: sqrt(L) * (mean, deviation) per segment."""
    edges = np.linspace(0, x.shape[1], min(segments, x.shape[1]) + 1).round().astype(int)
    lengths = np.diff(edges)
    mean = np.add.reduceat(x, edges[:-1], axis=1) / lengths
    square = np.add.reduceat(x * x, edges[:-1], axis=1) / lengths
    deviation = np.sqrt(np.maximum(square - mean * mean, 0))
    return np.concatenate([mean, deviation], axis=1) * np.sqrt(np.concatenate([lengths, lengths]))


def _exact(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Integer products; by floating point where they are exact there."""
    biggest = float(np.abs(q).max(initial=0)) * float(np.abs(x).max(initial=0)) * q.shape[1]
    if biggest < 2**53:
        return (q.astype(np.float64) @ x.T.astype(np.float64)).astype(np.int64)
    return q @ x.T


def search_block(q_ids, q, bars, ids, x, k: int):
    """(query index, candidate index, score) of the best k rows per query that reach the query's bar."""
    qf, xf = q.astype(np.float64), x.astype(np.float64)
    found: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    for a in range(0, len(ids), 2048):
        own = slice(a, a + 2048)
        alive = None
        for s in SEGMENTS:
            bound = segment_features(qf, s), segment_features(xf[own], s)
            slack = 1e-9 * np.abs(bound[0]).sum(1) * (np.abs(bound[1]).max(initial=0) + 1) + 1e-6
            if alive is None:
                qi, xi = np.nonzero(bound[0] @ bound[1].T + slack[:, None] >= bars[:, None])
                alive = True
            elif len(qi) * 4 > len(q) * len(ids[own]):
                reach = bound[0] @ bound[1].T + slack[:, None] >= bars[:, None]
                on = reach[qi, xi]
                qi, xi = qi[on], xi[on]
            else:
                on = np.einsum("ij,ij->i", bound[0][qi], bound[1][xi]) + slack[qi] >= bars[qi]
                qi, xi = qi[on], xi[on]
        if not len(qi):
            continue
        if len(qi) * 8 > len(q) * len(ids[own]):
            score = _exact(q, x[own])[qi, xi]
        else:
            score = np.einsum("ij,ij->i", q[qi], x[own][xi])
        on = (score >= bars[qi]) & (q_ids[qi] != ids[own][xi])
        found.append((qi[on], xi[on] + a, score[on]))
    if not found:
        return (np.zeros(0, np.int64),) * 3
    qi, xi, score = (np.concatenate(c) for c in zip(*found, strict=True))
    order = np.lexsort((ids[xi], -score, qi))
    qi, xi, score = qi[order], xi[order], score[order]
    first = np.flatnonzero(np.append(True, qi[1:] != qi[:-1])) if len(qi) else np.zeros(0, np.int64)
    place = np.arange(len(qi)) - np.repeat(first, np.diff(np.append(first, len(qi))))
    on = place < k
    return qi[on], xi[on], score[on]


class Best:
    """The best k rows of each query of a block so far: highest score first, the smaller id of equal ones."""

    def __init__(self, q_ids: np.ndarray, marks: np.ndarray, bars: np.ndarray, k: int) -> None:
        self.q_ids, self.marks, self.bars = q_ids, marks, bars.copy()
        self.ids, self.score = np.zeros((len(q_ids), k), np.int64), np.full((len(q_ids), k), _NONE)

    def add(self, qi: np.ndarray, ids: np.ndarray, score: np.ndarray) -> None:
        """At most k rows of each query, in order of the queries."""
        if not len(qi):
            return
        first = np.flatnonzero(np.append(True, qi[1:] != qi[:-1]))
        own, n = qi[first], np.diff(np.append(first, len(qi)))
        at = np.repeat(np.arange(len(own)), n), np.arange(len(qi)) - np.repeat(first, n)
        k = self.ids.shape[1]
        both_ids, both = np.zeros((len(own), 2 * k), np.int64), np.full((len(own), 2 * k), _NONE)
        both_ids[:, :k], both[:, :k] = self.ids[own], self.score[own]
        both_ids[at[0], at[1] + k], both[at[0], at[1] + k] = ids, score
        order = np.lexsort((both_ids, -both), axis=-1)[:, :k]
        self.ids[own], self.score[own] = np.take_along_axis(both_ids, order, 1), np.take_along_axis(both, order, 1)
        self.bars[own] = np.maximum(self.bars[own], self.score[own, -1])

    def batch(self) -> pa.RecordBatch:
        q, place = np.nonzero(self.score != _NONE)
        return pa.RecordBatch.from_arrays([pa.array(x) for x in (self.q_ids[q], self.marks[q], self.ids[q, place], self.score[q, place])], ["query_id", "mark", "vec_id", "score"])


def meetings(rows: DataFrame, asked: DataFrame) -> DataFrame:
    """Every block of rows beside every block of queries of its length, partition against partition.

    The hint asks for a product that reads the partitions of both sides; without it the planner may broadcast the queries.
    """
    return rows.join(asked.hint("shuffle_replicate_nl"), F.col("dim") == F.col("q_dim"))


def top_k(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", every: int = 50, k: int = 5, scale: float = 256.0, queries: DataFrame | None = None) -> DataFrame:
    """(query_id, rank, vec_id, score); ``queries`` default to the rows whose id is divisible by ``every``."""
    vectors = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).alias("v")).where("id is not null and v is not null")
    asked = vectors.where(F.pmod("id", F.lit(every)) == 0) if queries is None else queries.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).alias("v")).where("id is not null and v is not null")
    asked = asked.dropDuplicates(["id", "v"])
    rows = materialise(_blocks(vectors, "id", "v", scale, ROW_BLOCK), "topk-rows")
    sample = _blocks(vectors.orderBy(F.xxhash64("id", F.lit(5)), "id").limit(SAMPLE), "id", "v", scale, SAMPLE).collect()
    bars_from = [(r.dim, r.width, bytes(r.ids), bytes(r.vals)) for r in sample]

    def bar(batches):
        for batch in batches:
            out = []
            for dim, width, ids, vals in zip(*(batch.column(batch.schema.get_field_index(c)).to_pylist() for c in ("dim", "width", "ids", "vals")), strict=True):
                q_ids, q = _unpacked(dim, width, ids, vals)
                own = np.full(len(q_ids), _NONE)
                for d, *packed in bars_from:
                    s_ids, s = _unpacked(d, *packed)
                    if d == dim and len(s_ids) > k:
                        score = _exact(q, s)
                        score[q_ids[:, None] == s_ids[None, :]] = _NONE
                        own = np.maximum(own, np.partition(score, -k, axis=1)[:, -k])
                out.append(own.astype(np.int64).tobytes())
            yield pa.RecordBatch.from_arrays([*(batch.column(batch.schema.get_field_index(c)) for c in ("dim", "width", "ids", "vals")), pa.array(out, pa.binary())], ["q_dim", "q_width", "q_ids", "q_vals", "bars"])

    # the bars are written, since every partition of rows reads the queries again
    packed = _blocks(asked, "id", "v", scale, QUERY_BLOCK).mapInArrow(bar, "q_dim int, q_width int, q_ids binary, q_vals binary, bars binary")
    grid = materialise(packed.withColumn("q_block", F.monotonically_increasing_id()), "topk-queries")

    def meet(batches):
        held, n = {}, 0
        for batch in batches:
            for row in range(batch.num_rows):
                dim, width, ids, vals, q_width, q_ids, q_vals, bars, key = (batch.column(i)[row].as_py() for i in range(9))
                ids, x = _unpacked(dim, width, ids, vals)
                q_ids, q = _unpacked(dim, q_width, q_ids, q_vals)
                best = held.get(key)
                if best is None:
                    if n >= HELD:
                        yield from (b.batch() for b in held.values())
                        held, n = {}, 0
                    marks = (q.astype(np.uint64) * np.power(np.uint64(0x9E3779B97F4A7C15), np.arange(1, dim + 1, dtype=np.uint64))).sum(1).view(np.int64)  # tells vectors under one id apart
                    best = held[key] = Best(q_ids, marks, np.frombuffer(bars, np.int64), k)
                    n += len(q_ids)
                qi, xi, score = search_block(q_ids, q, best.bars, ids, x, k)
                best.add(qi, ids[xi], score)
        yield from (b.batch() for b in held.values())

    met = meetings(rows, grid).select("dim", "width", "ids", "vals", "q_width", "q_ids", "q_vals", "bars", "q_block")
    best = met.mapInArrow(meet, "query_id long, mark long, vec_id long, score long")
    order = Window.partitionBy("query_id", "mark").orderBy(F.col("score").desc(), "vec_id")
    return best.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


ORACLE_SQL = """
WITH v AS (SELECT vec_id, [floor(256 * x::DOUBLE)::BIGINT for x in embedding] AS e FROM embeddings
           WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_sum([a[1] * a[2] for a in list_zip(q.e, c.e)])::BIGINT AS score
      FROM v q JOIN v c ON q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id)
SELECT query_id, rank, vec_id, score FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank FROM s) WHERE rank <= 5
"""
