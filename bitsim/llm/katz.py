"""Language-model scores by Katz backoff over word bigrams.

P(w|h) = d * c(h,w) / c(h) for seen pairs, else alpha(h) * P(w); P(w) = d * c(w) / N for known words,
else the unknown word's mass. d is the Good-Turing discount for counts up to ``K`` = 5; larger counts
lose a fixed ``TAIL`` = 0.5, so every history keeps mass to back off with and alpha(h) = (1 - seen mass)
/ (1 - their unigram mass) normalises exactly. Words are known by 64-bit hashes.

Count tables are partitioned and nothing of the vocabulary's size is ever broadcast or collected:
1. blocks of documents send, to the part of each word, its distinct histories and the documents of
   each pair (pre-aggregated per block and document, so a hot word sends one entry per document);
2. a part sums its words' and pairs' counts, keeps their counts of counts, adds up what its tokens give
   each document (the counted terms of the recursion, by count class), and sends, to the part of each
   history, what alpha needs and the held-out tokens whose pair is unseen;
3. the counts of counts, a few numbers, fix the discounts; a history's part computes alpha and answers
   its requests; 4. a block adds up its documents.
Steps are joined by shuffles of compressed columns; step 2's result is a table in the shared folder.
Parts and blocks are dealt to partitions by their numbers: dealt by hash, several would meet in one task,
which held them all in the executor's memory at once. Frequent words (found in a sample, which decides
nothing else) lie in no single part: their pairs are spread over all parts, and each block tells every part
how often it trains them.

Defined results: null and empty texts are the end token alone; repeated rows are scored one by one and
count one by one in training; rows with a null id are held out; other columns are ignored; without
training rows every probability is 1 and both scores are 0; an empty table gives an empty result.
"""

from __future__ import annotations

import ctypes
import pickle
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import NON_SPACE, materialise, mix, text_chunks, word_hashes, word_spans
from .toxicity_gru import bucket

K, TAIL = 5, 0.5
END, BEGIN = np.uint64(0xE4D0E4D0E4D0E4D1), np.uint64(0xBE61BE61BE61BE63)
BLOCK_TOKENS, BLOCK_DOCS = 3_000_000, 32_000
HOT_RATE = 64  # one document of so many is read to find the frequent words
HOT_SHARE = 16  # a word is frequent from one in so many of a part's share of the tokens
TASK_BITS = 24  # a block's number holds its task above these bits and its place in the task below
_ROW = "kind int, part long, block long, blob binary"
_RESULT = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def squeeze(*arrays) -> bytes:
    """Arrays in their narrowest integer types, compressed."""
    out = []
    for a in arrays:
        a = np.asarray(a)
        if a.dtype.kind in "iu" and a.dtype != np.uint64 and len(a) and a.min() >= 0:
            a = a.astype(np.min_scalar_type(int(a.max())))
        out.append(a)
    return zstandard.ZstdCompressor(level=1).compress(pickle.dumps(out, protocol=5))


def spread(blob: bytes) -> list[np.ndarray]:
    return pickle.loads(zstandard.ZstdDecompressor().decompress(blob))


def give_back() -> None:
    """Returns freed memory to the system, since a Python worker outlives its task (where the C library can)."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def part_of(hashes: np.ndarray, parts: int) -> np.ndarray:
    """Part by hash range, so sorted hashes fall into consecutive parts."""
    return ((hashes >> np.uint64(32)) * np.uint64(parts) >> np.uint64(32)).astype(np.int64)


def _table(rows: list[tuple]) -> pa.Table:
    kind, part, block, blob = zip(*rows, strict=True) if rows else ([], [], [], [])
    return pa.table([pa.array(kind, pa.int32()), pa.array(part, pa.int64()), pa.array(block, pa.int64()), pa.array(blob, pa.binary())], names=["kind", "part", "block", "blob"])


def each_group(rows: DataFrame, key: str, to: Column, parts: int, step: Callable[[list[tuple]], pa.Table], schema: str = _ROW) -> DataFrame:
    """``step`` of the rows (kind, part, block, arrays) of each ``key``, which meet in partition ``to``.

    Blobs are unpacked as they arrive, so no packed copy of them stays.
    """
    names = ["kind", "part", "block", "blob"]
    at = names.index(key)

    def run(batches: Iterator[pa.RecordBatch]):
        groups: dict[int, list[tuple]] = {}
        for batch in batches:
            kinds, part, block = (c.to_pylist() for c in batch.columns[:3])
            for *row, blob in zip(kinds, part, block, batch.column(3), strict=True):
                groups.setdefault(row[at], []).append((*row, spread(blob.as_py())))
        for own in sorted(groups):
            yield from step(groups.pop(own)).to_batches()
        give_back()

    return rows.select(*names).repartitionById(parts, to.cast("int")).mapInArrow(run, schema)


# ---------------------------------------------------------------- step 1


def hot_words(docs: DataFrame, text_col: str, parts: int) -> np.ndarray:
    """Sorted hashes of the words with more than 1 / HOT_SHARE of a part's share of the tokens (HOT_SHARE * parts at most), by a sample.

    They only steer how the pairs are dealt: a word missed or found in excess changes no count.
    """

    most = HOT_SHARE * parts

    def run(batches):
        found = [np.zeros(0, np.uint64)]
        for r, data, offsets in text_chunks(batches, "own_text"):
            starts, ends, _ = word_spans(data, offsets, NON_SPACE)
            found += [word_hashes(data, starts, ends), np.full(r.num_rows, END)]
        words = np.concatenate(found)
        uniq, n = np.unique(words, return_counts=True)
        keep = n * (2 * most) > len(words)
        word = pa.array([None, *uniq[keep].view(np.int64).tolist()], pa.int64())  # null: all tokens
        yield pa.record_batch([word, pa.array([len(words), *n[keep].tolist()], pa.int64())], names=["word", "n"])

    rows = docs.select(F.col(text_col).alias("own_text")).sample(fraction=1 / HOT_RATE, seed=9)
    top = rows.mapInArrow(run, "word long, n long").groupBy("word").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), F.asc_nulls_first("word")).limit(most + 1).collect()
    total = next((r.n for r in top if r.word is None), 0)
    return np.sort(np.array([r.word for r in top if r.word is not None and r.n * most > total], np.int64).view(np.uint64))


def find(names: np.ndarray, hot: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Place of each name among ``hot`` (sorted), and whether it is there."""
    if not len(hot):
        return np.zeros(len(names), np.int64), np.zeros(len(names), bool)
    place = np.minimum(np.searchsorted(hot, names), len(hot) - 1)
    return place, hot[place] == names


def block_rows(words: np.ndarray, lengths: np.ndarray, ids: np.ndarray, null_id: np.ndarray, held: np.ndarray, block: int, parts: int, hot: np.ndarray):
    """Rows of a block: for each part its words, their histories, the documents of each pair, and training counts of ``hot``."""
    lengths = lengths.astype(np.int64)
    ends = np.cumsum(lengths + 1) - 1
    tokens = np.empty(int(lengths.sum() + len(lengths)) + 1, np.uint64)
    is_word = np.ones(len(tokens), bool)
    is_word[ends] = is_word[-1] = False
    tokens[is_word] = words
    tokens[ends] = END
    tokens[-1] = BEGIN
    del words, is_word
    uniq, number = np.unique(tokens, return_inverse=True)
    del tokens
    place, there = find(hot, uniq)
    trained = np.bincount(number[:-1][np.repeat(~held, lengths + 1)], minlength=len(uniq))
    hot_count = np.where(there, trained[place], 0)
    del trained
    v_bits, d_bits = max(1, int(len(uniq)).bit_length()), max(1, int(len(lengths)).bit_length())
    if 2 * v_bits + d_bits > 64:
        raise ValueError("a block's pairs do not fit 64 bits")
    # word, history and document of each token in one sortable number
    begin, wid = int(number[-1]), number[:-1].view(np.uint64)
    code = np.empty(len(wid), np.uint64)
    code[1:] = wid[:-1]
    code[ends - lengths] = begin
    code |= wid << np.uint64(v_bits)
    del wid, number
    code <<= np.uint64(d_bits)
    code |= np.repeat(np.arange(len(lengths), dtype=np.uint64), lengths + 1)
    code.sort()
    first = np.flatnonzero(np.append(True, code[1:] != code[:-1]))
    times = np.diff(np.append(first, len(code))).astype(np.int32)
    code = code[first]
    del first
    doc = (code & np.uint64((1 << d_bits) - 1)).astype(np.int32)
    code >>= np.uint64(d_bits)
    pair_first = np.flatnonzero(np.append(True, code[1:] != code[:-1]))
    entries = np.diff(np.append(pair_first, len(code))).astype(np.int32)
    pair = code[pair_first]
    del code
    w = uniq[(pair >> np.uint64(v_bits)).astype(np.int64)]
    h = uniq[(pair & np.uint64((1 << v_bits) - 1)).astype(np.int64)]
    owner = part_of(w, parts)
    spread_out = find(w, hot)[1]
    if spread_out.any():
        owner[spread_out] = part_of(mix(h[spread_out] + w[spread_out]), parts)
        move = np.argsort(np.repeat(owner, entries), kind="stable")
        doc, times = doc[move], times[move]
        move = np.argsort(owner, kind="stable")
        owner, w, h, entries = owner[move], w[move], h[move], entries[move]
        del move
    cut, entry_at = np.searchsorted(owner, np.arange(parts + 1)), np.append(0, np.cumsum(entries, dtype=np.int64))
    for p in range(parts):
        x, y = cut[p], cut[p + 1]
        s, e = entry_at[x], entry_at[y]
        if x == y and p and not hot_count.any():
            continue
        word_first = np.flatnonzero(np.append(True, w[x + 1 : y] != w[x : y - 1])) if x < y else np.zeros(0, np.int64)
        followers = np.diff(np.append(word_first, y - x))
        meta = (ids, null_id, lengths + 1) if p == 0 else ()
        yield 0, p, block, squeeze(np.packbits(held), np.array([len(held)]), w[x:y][word_first], followers, h[x:y], entries[x:y], doc[s:e], times[s:e], hot_count, *meta)


def blocks(docs: DataFrame, id_col: str, text_col: str, parts: int, hot: np.ndarray) -> DataFrame:
    rows = docs.select(F.col(id_col).cast("long").alias("own_id"), F.col(text_col).alias("own_text"), (bucket(F.col(id_col), 10) == 0).alias("held"))

    def run(batches):
        held_back: list = []
        tokens, docs_n, n = 0, 0, 0
        ctx = TaskContext.get()
        base = (ctx.partitionId() if ctx else 0) << TASK_BITS

        def flush():
            nonlocal held_back, tokens, docs_n, n
            words, lengths, ids, null_id, held = (np.concatenate(c) for c in zip(*held_back, strict=True))
            held_back, tokens, docs_n = [], 0, 0
            n += 1
            for row in block_rows(words, lengths, ids, null_id, held, base + n, parts, hot):
                yield from _table([row]).to_batches()

        for r, data, offsets in text_chunks(batches, "own_text"):
            starts, ends, at = word_spans(data, offsets, NON_SPACE)
            own = r.column(0)
            null = np.asarray(own.is_null().to_numpy(zero_copy_only=False))
            held_back.append((word_hashes(data, starts, ends), np.diff(at), own.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64), null, r.column(2).to_numpy(zero_copy_only=False).astype(bool) | null))
            tokens, docs_n = tokens + len(starts), docs_n + r.num_rows
            if tokens >= BLOCK_TOKENS or docs_n >= BLOCK_DOCS - 20_000 and docs_n + 20_000 > BLOCK_DOCS:
                yield from flush()
        if held_back:
            yield from flush()
        give_back()

    return rows.mapInArrow(run, _ROW)


# ---------------------------------------------------------------- step 2


def _classes(c: np.ndarray) -> np.ndarray:
    return np.minimum(c, K + 1)


def counts_of_counts(c: np.ndarray) -> np.ndarray:
    """How many have count 0, 1, .., K + 1 and more."""
    return np.bincount(np.minimum(c, K + 2), minlength=K + 3)


def count_part(rows: list[tuple], parts: int, hot: np.ndarray) -> pa.Table:
    """A part's counts; its statistics (kind 0), documents' terms (1), histories (2) and requests (3)."""
    rows.sort(key=lambda row: row[2])
    own, block_ids, got = rows[0][1], [row[2] for row in rows], [row[3] for row in rows]
    out: list[tuple] = []
    helds = [np.unpackbits(g[0])[: int(g[1][0])].astype(bool) for g in got]
    w_pair = np.concatenate([np.repeat(g[2], g[3]) for g in got])
    h_pair = np.concatenate([g[4] for g in got])
    trained = []
    for g, held in zip(got, helds, strict=True):
        first = np.cumsum(g[5], dtype=np.int64) - g[5]
        trained.append(np.add.reduceat(np.where(held[g[6]], 0, g[7]).astype(np.int64), first) if len(first) else np.zeros(0, np.int64))
    count = np.concatenate(trained)
    for g in got:
        g[2], g[4] = g[2][:0], len(g[4])  # merged: only the number of pairs is needed from here
    sort = np.lexsort((h_pair, w_pair))
    ws, hs = w_pair[sort], h_pair[sort]
    del w_pair, h_pair
    new = np.ones(len(ws), bool)
    new[1:] = (ws[1:] != ws[:-1]) | (hs[1:] != hs[:-1])
    group = np.cumsum(new) - 1
    first = np.flatnonzero(new)
    c2 = np.add.reduceat(count[sort], first) if len(first) else np.zeros(0, np.int64)
    wu, hu = ws[first], hs[first]
    del ws, hs
    w_new = np.append(True, wu[1:] != wu[:-1]) if len(wu) else np.zeros(0, bool)
    w_group, w_first = np.cumsum(w_new) - 1, np.flatnonzero(w_new)
    cw_word = np.add.reduceat(c2, w_first) if len(w_first) else np.zeros(0, np.int64)
    hot_total = sum((g[8].astype(np.int64) for g in got), np.zeros(len(hot), np.int64))
    place, is_hot = find(wu[w_first], hot)
    cw_word[is_hot] = hot_total[place[is_hot]]  # of all parts
    cw = cw_word[w_group]
    pair_group = np.empty(len(sort), np.int32)
    pair_group[sort] = group
    del sort, group, new, count, trained
    # statistics: words and pairs of each count class, their sums; a frequent word counts in its own part only
    cw_word = np.append(cw_word[~is_hot], hot_total[part_of(hot, parts) == own])
    train_docs = sum(int((~h).sum()) for g, h in zip(got, helds, strict=True) if len(g) > 9)
    out.append((0, own, 0, squeeze(counts_of_counts(cw_word), counts_of_counts(c2), np.array([cw_word.sum(), train_docs]))))
    # documents' terms
    at, asked = 0, []
    log = np.log10
    for b, g, held in zip(block_ids, got, helds, strict=True):
        n_pairs = g[4]
        mine = pair_group[at : at + n_pairs]
        at += n_pairs
        entry = np.repeat(mine, g[5])
        doc, m = g[6].astype(np.int64), g[7].astype(np.float64)
        e2, ew = c2[entry], cw[entry]
        seen = e2 > 0
        n = len(held)
        total = lambda weight: np.bincount(doc, weight, n)
        ends = wu[entry] == END
        terms = np.where(seen & (e2 > K), log(np.maximum(e2 - TAIL, TAIL)), 0) + np.where(~seen & (ew > K), log(np.maximum(ew - TAIL, TAIL)), 0) - np.where(~ends & (ew > 0), log(np.maximum(ew, 1)), 0)
        present = np.unique(doc)
        sums = [total(m * log(ew + 0.1))[present], total(m * terms)[present], total(m * (ew > 0))[present].astype(np.int64)]
        sums += [total(m * (e2 == c))[present].astype(np.int64) for c in range(1, K + 1)]
        miss = ~seen
        unseen = _classes(ew)
        for c in range(K + 2):
            on = miss & (unseen == c)
            sums.append(np.bincount(doc[on], m[on], n)[present].astype(np.int64))
        meta = (*g[9:12], held) if len(g) > 9 else ()
        out.append((1, b, b, squeeze(present, *sums, *meta)))
        if miss.any():
            asked.append((hu[entry[miss]], np.full(int(miss.sum()), b), doc[miss], g[7][miss].astype(np.int64)))
    # histories: what their alpha needs
    on = c2 > 0
    hh, c, w = hu[on], c2[on], cw[on]
    sort = np.argsort(hh, kind="stable")
    hh, c, w = hh[sort], c[sort], w[sort]
    first = np.flatnonzero(np.append(True, hh[1:] != hh[:-1])) if len(hh) else np.zeros(0, np.int64)
    names, columns = hh[first], history_columns(c, w, first)
    cut = np.searchsorted(part_of(names, parts), np.arange(parts + 1))
    for p in range(parts):
        a, b = cut[p], cut[p + 1]
        if a < b:
            out.append((2, p, own, squeeze(names[a:b], *(x[a:b] for x in columns))))
    if asked:
        h, b, d, m = (np.concatenate(x) for x in zip(*asked, strict=True))
        owner = part_of(h, parts)
        sort = np.argsort(owner, kind="stable")
        h, b, d, m = h[sort], b[sort], d[sort], m[sort]
        cut = np.searchsorted(owner[sort], np.arange(parts + 1))
        for p in range(parts):
            x, y = cut[p], cut[p + 1]
            if x < y:
                out.append((3, p, own, squeeze(h[x:y], b[x:y], d[x:y], m[x:y])))
    return _table(out)


def history_columns(c: np.ndarray, w: np.ndarray, first: np.ndarray) -> list[np.ndarray]:
    """Per history: sum of pair counts; pairs by count class; followers by their own class; large followers' sum."""
    add = lambda x: np.add.reduceat(x.astype(np.int64), first) if len(first) else np.zeros(0, np.int64)
    out = [add(c)]
    out += [add(_classes(c) == k) for k in range(1, K + 2)]
    out += [add(_classes(w) == k) for k in range(1, K + 2)]
    out.append(add(np.where(w > K, w, 0)))
    return out


# ---------------------------------------------------------------- the model


def discounts(n: np.ndarray) -> np.ndarray:
    """Good-Turing discounts of counts 1..K from counts of counts (n[c] words seen c times).

    Where the counts of counts give no usable discount (0 < d <= 1) for all of 1..K, absolute discounting
    by n1 / (n1 + 2 n2) stands in.
    """
    n = n.astype(float)
    d = np.ones(K + 1)
    good = n[1 : K + 2].min() > 0
    if good:
        common = (K + 1) * n[K + 1] / n[1]
        good = common < 1
        for c in range(1, K + 1):
            d[c] = ((c + 1) * n[c + 1] / (c * n[c]) - common) / (1 - common) if good else 1
        good = good and ((d[1:] > 0) & (d[1:] <= 1)).all() and (d[1:] < 1).any()
    if not good:
        lose = n[1] / (n[1] + 2 * n[2]) if n[1] else TAIL
        lose = min(max(lose, 0.05), 0.95)
        d[1:] = [(c - lose) / c for c in range(1, K + 1)]
    return d


class Model:
    """The constants: N, V, training documents, discounts and the unknown word's mass."""

    def __init__(self, words: np.ndarray, pairs: np.ndarray, total: int, train_docs: int) -> None:
        self.n, self.v, self.docs = total, int(words[1:].sum()), train_docs
        self.d1, self.d2 = discounts(words), discounts(pairs)
        c = np.arange(K + 1)
        self.lost = float((words[1 : K + 1] * c[1:] * (1 - self.d1[1:])).sum() + TAIL * words[K + 1 :].sum())
        self.unknown = self.lost / total if total else 1.0

    def log_unigram(self) -> np.ndarray:
        """log10 P of the classes 0..K+1 (the last without its own count)."""
        n = max(self.n, 1)
        return np.log10(np.concatenate([[self.unknown], self.d1[1:] * np.arange(1, K + 1) / n, [1 / n]]))

    def alpha(self, columns: list[np.ndarray]) -> np.ndarray:
        c = np.arange(1, K + 1)
        total, pairs, follow, large = columns[0], columns[1 : K + 2], columns[K + 2 : 2 * K + 3], columns[2 * K + 3]
        left = sum(p * k * (1 - self.d2[k]) for k, p in zip(c, pairs[:K], strict=True)) + TAIL * pairs[K]
        seen = (sum(f * k * self.d1[k] for k, f in zip(c, follow[:K], strict=True)) + large - TAIL * follow[K]) / max(self.n, 1)
        return (left / np.maximum(total, 1)) / (1 - seen)


def answer_part(rows: list[tuple], model: Model) -> pa.Table:
    """A history part: alpha of its histories, and what the requests' documents get from it."""
    rows.sort(key=lambda row: (row[0], row[2]))
    sums, asked = [row[3] for row in rows if row[0] == 2], [row[3] for row in rows if row[0] == 3]
    if not asked:
        return _table([])
    h, b, d, m = (np.concatenate([a[i] for a in asked]) for i in range(4))
    wanted = np.unique(h)
    merged = [np.zeros(len(wanted), np.int64) for _ in range(2 * K + 4)]
    for g in sums:
        place = np.searchsorted(wanted, g[0])
        place[place == len(wanted)] = 0
        on = wanted[place] == g[0]
        for total, x in zip(merged, g[1:], strict=True):
            total[place[on]] += x[on].astype(np.int64)
    known = merged[0] > 0
    gain = np.where(known, np.log10(np.where(known, model.alpha(merged), 1)) + np.log10(np.maximum(merged[0], 1)), 0.0)
    value = m * gain[np.searchsorted(wanted, h)]
    out = []
    sort = np.argsort(b, kind="stable")
    b, d, value = b[sort], d[sort].astype(np.int64), value[sort]
    for own in np.split(np.arange(len(b)), np.flatnonzero(b[1:] != b[:-1]) + 1):
        docs, place = np.unique(d[own], return_inverse=True)
        out.append((4, int(b[own[0]]), int(b[own[0]]), squeeze(docs, np.bincount(place, value[own]))))
    return _table(out)


def finish_block(rows: list[tuple], model: Model) -> pa.Table:
    """A block's documents from the terms of all parts."""
    got = [(row[0], row[3]) for row in rows]
    width = 4 + K + K + 2  # present, three sums, seen and unseen classes; the meta columns follow in one part's
    ids, null_id, n_tokens, held = next(g[width:] for k, g in got if k == 1 and len(g) > width)
    n = len(ids)
    base, score, known = np.zeros(n), np.zeros(n), np.zeros(n, np.int64)
    seen = np.log10(model.d2[1:] * np.arange(1, K + 1))
    unseen = model.log_unigram()
    terms = [g for k, g in got if k == 1]
    answers = [g for k, g in got if k == 4]
    for g in sorted(terms, key=lambda g: (len(g[0]), float(g[1].sum()))):
        at = g[0]
        base[at] += g[1]
        score[at] += g[2]
        known[at] += g[3].astype(np.int64)
        for c in range(K):
            score[at] += g[4 + c] * seen[c]
        for c in range(K + 2):
            score[at] += g[4 + K + c] * unseen[c]
    for g in sorted(answers, key=lambda g: (len(g[0]), float(g[1].sum()))):
        score[g[0]] += g[1]
    if model.docs:
        score -= np.log10(model.docs)
    n_tokens = n_tokens.astype(np.int64)
    base -= n_tokens * np.log10(model.n + 0.1 * (model.v + 1))
    columns = [pa.array(ids.astype(np.int64), mask=null_id.astype(bool)), pa.array(held.astype(bool)), pa.array(n_tokens), pa.array(known), pa.array(np.full(n, model.n, np.int64)), pa.array(base), pa.array(score)]
    return pa.table(columns, names=["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"])


def score_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", parts: int | None = None) -> DataFrame:
    """(id, held_out, n_tokens, n_known, train_tokens, base_score, score) for each row."""
    spark = docs.sparkSession
    parts = parts or max(8, int(spark.conf.get("spark.sql.shuffle.partitions")))
    hot = hot_words(docs, text_col, parts)
    sent = blocks(docs, id_col, text_col, parts, hot)
    counted = each_group(sent, "part", F.col("part"), parts, lambda rows: count_part(rows, parts, hot))
    stored = materialise(counted, "katz")
    words, pairs, total = np.zeros(K + 3, np.int64), np.zeros(K + 3, np.int64), np.zeros(2, np.int64)
    for row in stored.where("kind = 0").select("blob").collect():  # a few numbers of each part
        w, p, t = spread(bytes(row.blob))
        words += w.astype(np.int64)
        pairs += p.astype(np.int64)
        total += t.astype(np.int64)
    model = Model(words, pairs, int(total[0]), int(total[1]))
    answered = each_group(stored.where("kind in (2, 3)"), "part", F.col("part"), parts, lambda rows: answer_part(rows, model))
    terms = stored.where("kind = 1").unionByName(answered)
    task, number = F.shiftright("block", TASK_BITS), F.col("block") % (1 << TASK_BITS)
    out = each_group(terms, "block", (task + number * (parts // 2 + 1)) % parts, parts, lambda rows: finish_block(rows, model), _RESULT)
    return out.withColumnRenamed("doc_id", id_col) if id_col != "doc_id" else out
