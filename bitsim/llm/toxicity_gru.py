"""Toxicity by a bidirectional gated recurrent network with attention pooling, trained in numpy.

A word enters as three learnt vectors side by side: its own (word input), the mean of those of its first 3 to 6
bytes and the mean of those of its byte trigrams (character inputs). Vectors are rows of one hashed table, learnt by
back-propagation; places that fewer than ``MIN_DOCS`` training documents hold stay 0, so unseen and rare words look
alike. Words pass in windows of ``WINDOW`` that overlap by half and cover the whole text, both ways through
the network; attention pools a window's states to one logit, and a document's score comes from its largest logit.

Training: a bounded sample of labelled rows (``max_rows`` of at most ``max_chars`` characters, at most two rows an id
on the whole; both parameters). Labels are of documents, so the vectors are first learnt under a linear head that
pools a document's words by their own softmax; its strongest windows of toxic and of clean documents
then train the network and the vectors together (Adam), and are chosen again by the network once. The score is scaled
so that 0.7 is the cut with the best F1 on a fifth of the sample that the weights don't see. Ids, labels, language and
source never enter a score.

Defined results: null, empty and wordless texts have no windows and get the score of a logit of -30;
texts of any length are read whole; repeated rows are answered one by one; other columns are ignored;
without a toxic or a clean training row all scores are 0; an empty table gives an empty result.
"""

from __future__ import annotations

import os
import pickle
import subprocess
import sys

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import ALNUM, LOWER, mix, text_buffers, text_chunks, word_hashes, word_spans

WINDOW, STRIDE, HIDDEN = 32, 16, 8
PREFIXES = (3, 4, 5, 6)
WIDTH = 4
FEATURES = 3 * WIDTH
BITS = 18
MIN_DOCS = 4
CUT = 0.7


# ---------------------------------------------------------------- inputs


def _keys(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, hashes: np.ndarray):
    """Table places of words' inputs: (n, 1 + prefixes) and byte trigrams as (places, word of each)."""
    lens = ends - starts
    size = np.uint64((1 << BITS) - 1)
    if len(starts):  # only the bytes from the first to the last of these words, if they lie close
        begin, end = int(starts.min()), int(ends.max())
        data, starts = data[begin:end], starts - begin
    low = LOWER[np.concatenate([data, np.zeros(8, np.uint8)])]
    columns = [hashes & size]
    value = np.zeros(len(starts), np.uint64)
    for i in range(max(PREFIXES)):
        at = np.where(i < lens, low[starts + i], 0).astype(np.uint64)
        value = value * np.uint64(257) + at + np.uint64(1)
        if i + 1 in PREFIXES:
            columns.append(mix(value + np.uint64((i + 1) << 56)) & size)
    count = np.maximum(lens - 2, 0)
    word = np.repeat(np.arange(len(starts)), count)
    at = np.arange(int(count.sum())) - np.repeat(np.cumsum(count) - count, count) + np.repeat(starts, count)
    tri = low[at].astype(np.uint64) << np.uint64(16) | low[at + 1].astype(np.uint64) << np.uint64(8) | low[at + 2].astype(np.uint64)
    return np.stack(columns, 1).astype(np.int64), (mix(tri + np.uint64(9 << 56)) & size).astype(np.int64), word, count


def word_keys(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, hashes: np.ndarray, step: int = 50_000):
    """(places, trigram places, trigrams of each word) in narrow types, made in pieces of ``step`` words."""
    parts = [_keys(data, starts[a : a + step], ends[a : a + step], hashes[a : a + step]) for a in range(0, max(len(starts), 1), step)]
    places, tri, _, count = zip(*parts, strict=True)
    return np.concatenate([x.astype(np.int32) for x in places]), np.concatenate([x.astype(np.int32) for x in tri]), np.concatenate(count)


def word_inputs(table: np.ndarray, keys) -> np.ndarray:
    """(n, FEATURES): each word's vector, and the means over its prefixes and its trigrams."""
    places, tri, count = keys
    out = np.zeros((len(places), FEATURES), np.float32)
    out[:, :WIDTH] = table[places[:, 0]]
    for i in range(1, places.shape[1]):
        out[:, WIDTH : 2 * WIDTH] += table[places[:, i]]
    out[:, WIDTH : 2 * WIDTH] /= len(PREFIXES)
    if len(tri):
        has = np.flatnonzero(count)
        first = (np.cumsum(count) - count)[has]
        out[has, 2 * WIDTH :] = np.add.reduceat(table[tri], first) / count[has, None]
    return out


def add_rows(index: np.ndarray, values: np.ndarray, n: int) -> np.ndarray:
    """(n, width) sums of the rows of ``values`` by ``index``."""
    width = values.shape[1]
    at = (index.astype(np.int64)[:, None] * width + np.arange(width)).ravel()
    return np.bincount(at, values.ravel(), n * width).reshape(n, width).astype(np.float32)


def input_gradient(d_x: np.ndarray, keys, size: int) -> np.ndarray:
    """Gradient of the table from that of the words' inputs."""
    places, tri, count = keys
    out = add_rows(places[:, 0], d_x[:, :WIDTH], size)
    prefix = d_x[:, WIDTH : 2 * WIDTH] / len(PREFIXES)
    out += add_rows(places[:, 1:].ravel(), np.repeat(prefix, len(PREFIXES), 0), size)
    if len(tri):
        out += add_rows(tri, np.repeat(d_x[:, 2 * WIDTH :] / np.maximum(count, 1)[:, None], count, 0), size)
    return out


def some_keys(keys, own: np.ndarray):
    """The keys of the words ``own``."""
    places, tri, count = keys
    n = count[own]
    at = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n) + np.repeat((np.cumsum(count) - count)[own], n)
    return places[own], tri[at], n


class Words:
    """Distinct words of some texts, the table places of each, and each token's number among them.

    Long inputs are read in pieces of about ``piece`` bytes, so only hashes and table places stay.
    """

    def __init__(self, data: np.ndarray, offsets: np.ndarray, piece: int = 2 << 20) -> None:
        cuts = [0]
        while cuts[-1] < len(offsets) - 1:
            at = cuts[-1]
            cuts.append(min(max(at + 1, int(np.searchsorted(offsets, offsets[at] + piece, "right")) - 1), len(offsets) - 1))
        hashes, counts = [], []
        for text, starts, ends, at in self._pieces(data, offsets, cuts):
            hashes.append(word_hashes(text, starts, ends))
            counts.append(np.diff(at))
        self.offsets = np.concatenate([[0], *counts]).cumsum()
        joined = np.concatenate([np.zeros(0, np.uint64), *hashes])
        distinct, index = np.unique(joined, return_inverse=True)
        self.index = index.astype(np.int32)
        del joined, index
        known, keys, done = np.zeros(len(distinct), bool), [], 0
        for (text, starts, ends, _), own in zip(self._pieces(data, offsets, cuts), hashes, strict=True):
            number = self.index[done : done + len(own)]
            done += len(own)
            new, first = np.unique(number, return_index=True)
            fresh = ~known[new]
            new, first = new[fresh], first[fresh]
            known[new] = True
            keys.append((new, *word_keys(text, starts[first], ends[first], own[first])))
        self.keys = self._in_order(keys, len(distinct))

    @staticmethod
    def _pieces(data, offsets, cuts):
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            text = data[offsets[a] : offsets[b]]
            yield text, *word_spans(text, offsets[a : b + 1] - offsets[a], ALNUM)

    @staticmethod
    def _in_order(keys, n: int):
        """Keys of the pieces' words in the order of the distinct words."""
        if len(keys) == 1:
            return keys[0][1:]
        number = np.concatenate([np.zeros(0, np.int64), *(k[0] for k in keys)])
        order = np.argsort(number, kind="stable")
        places = np.concatenate([np.zeros((0, 1 + len(PREFIXES)), np.int32), *(k[1] for k in keys)])[order]
        count = np.concatenate([np.zeros(0, np.int64), *(k[3] for k in keys)])
        tri = np.concatenate([np.zeros(0, np.int32), *(k[2] for k in keys)])
        first, count = (np.cumsum(count) - count)[order], count[order]
        at = np.arange(int(count.sum())) - np.repeat(np.cumsum(count) - count, count) + np.repeat(first, count)
        return places, tri[at], count

    def inputs(self, table: np.ndarray) -> np.ndarray:
        return word_inputs(table, self.keys)


def windows(word_offsets: np.ndarray):
    """(first word, length, row) of the overlapping windows that cover each row."""
    n = np.diff(word_offsets)
    count = np.where(n > 0, np.maximum(-(-(n - (WINDOW - STRIDE)) // STRIDE), 1), 0)
    row = np.repeat(np.arange(len(n)), count)
    k = np.arange(int(count.sum())) - np.repeat(np.cumsum(count) - count, count)
    first = word_offsets[:-1][row] + k * STRIDE
    return first, np.minimum(WINDOW, word_offsets[1:][row] - first), row


def window_words(words: Words, first: np.ndarray, length: np.ndarray):
    """(n, WINDOW) distinct words of some windows, and which of them are within the window."""
    valid = np.arange(WINDOW)[None, :] < length[:, None]
    return words.index[np.where(valid, first[:, None] + np.arange(WINDOW)[None, :], 0)], valid


# ---------------------------------------------------------------- network


def _sigmoid(x):
    return 1 / (1 + np.exp(-x))


def new_weights(seed: int) -> dict[str, np.ndarray]:
    rng = np.random.default_rng(seed)
    w = lambda *s: rng.normal(0, 0.3, s).astype(np.float32)
    out = {f"{d}{n}": v for d in "fb" for n, v in (("x", w(FEATURES, 3 * HIDDEN)), ("h", w(HIDDEN, 3 * HIDDEN)), ("c", np.zeros(3 * HIDDEN, np.float32)))}
    return out | {"a": w(2 * HIDDEN, HIDDEN), "v": w(HIDDEN), "o": w(2 * HIDDEN), "bias": np.zeros(1, np.float32)}


def _pass(projected, valid, wh, steps, keep):
    """Hidden states of one direction over ``steps``; ``projected(t)`` gives inputs at t."""
    n = valid.shape[0]
    h = np.zeros((n, HIDDEN), np.float32)
    states, saved = [None] * valid.shape[1], {}
    for t in steps:
        x, hu = projected(t), h @ wh
        zr = _sigmoid(x[:, : 2 * HIDDEN] + hu[:, : 2 * HIDDEN])
        z, r = zr[:, :HIDDEN], zr[:, HIDDEN:]
        c = np.tanh(x[:, 2 * HIDDEN :] + r * hu[:, 2 * HIDDEN :])
        new = c + z * (h - c)
        on = valid[:, t, None]
        if keep:
            saved[t] = (h, z, r, c, hu[:, 2 * HIDDEN :])
        h = np.where(on, new, h)
        states[t] = h
    return states, saved


def forward(w: dict, table_f: np.ndarray, table_b: np.ndarray, index: np.ndarray, valid: np.ndarray, keep: bool = False):
    """Window logits. ``table_*``: projected inputs of distinct words; ``index``: (n, WINDOW) words."""
    width = index.shape[1]
    hf, sf = _pass(lambda t: table_f[index[:, t]], valid, w["fh"], range(width), keep)
    hb, sb = _pass(lambda t: table_b[index[:, t]], valid, w["bh"], range(width - 1, -1, -1), keep)
    states = np.concatenate([np.stack(hf, 1), np.stack(hb, 1)], 2)
    hidden = np.tanh(states @ w["a"])
    energy = np.where(valid, hidden @ w["v"], -1e9)
    weight = np.exp(energy - energy.max(1, keepdims=True))
    weight /= weight.sum(1, keepdims=True)
    pooled = (weight[:, :, None] * states).sum(1)
    logit = pooled @ w["o"] + w["bias"][0]
    return logit, (states, hidden, weight, pooled, sf, sb) if keep else None


def _back_pass(d_states, saved, wh, valid, steps):
    d_wh, d_proj, dh = np.zeros_like(wh), [None] * len(saved), 0.0
    for t in steps:
        h, z, r, c, hu = saved[t]
        on = valid[:, t, None]
        dh = dh + d_states[:, t]
        dn = np.where(on, dh, 0)
        dz, dc = dn * (h - c) * z * (1 - z), dn * (1 - z) * (1 - c * c)
        dr = dc * hu * r * (1 - r)
        d_hu = np.concatenate([dz, dr, dc * r], 1)
        d_wh += h.T @ d_hu
        d_proj[t] = np.concatenate([dz, dr, dc], 1)
        dh = np.where(on, dn * z, dh) + d_hu @ wh.T
    return d_wh, d_proj


def gradients(w: dict, x: np.ndarray, index: np.ndarray, valid: np.ndarray, target: np.ndarray, share: np.ndarray):
    """(loss, gradients of the weights, gradient of ``x``): ``x`` inputs of words, ``index`` (n, width) words of windows."""
    logit, (states, hidden, weight, pooled, sf, sb) = forward(w, x @ w["fx"] + w["fc"], x @ w["bx"] + w["bc"], index, valid, True)
    n, width = index.shape
    loss = (share * (np.logaddexp(0, logit) - target * logit)).mean()
    d_logit = ((_sigmoid(logit) - target) * share / n).astype(x.dtype)
    g = {"o": pooled.T @ d_logit, "bias": d_logit.sum(keepdims=True)}
    d_pooled = d_logit[:, None] * w["o"]
    d_states = weight[:, :, None] * d_pooled[:, None, :]
    d_weight = (states * d_pooled[:, None, :]).sum(2)
    d_energy = weight * (d_weight - (weight * d_weight).sum(1, keepdims=True))
    g["v"] = np.einsum("nt,nth->h", d_energy, hidden)
    d_hidden = d_energy[:, :, None] * w["v"] * (1 - hidden * hidden)
    g["a"] = states.reshape(-1, 2 * HIDDEN).T @ d_hidden.reshape(-1, HIDDEN)
    d_states += d_hidden @ w["a"].T
    flat = x[index.ravel()]
    d_flat = np.zeros_like(flat)
    for d, saved, part, steps in (("f", sf, slice(0, HIDDEN), range(width - 1, -1, -1)), ("b", sb, slice(HIDDEN, None), range(width))):
        g[f"{d}h"], d_proj = _back_pass(d_states[:, :, part], saved, w[f"{d}h"], valid, steps)
        d_proj = np.stack(d_proj, 1).reshape(-1, 3 * HIDDEN)
        g[f"{d}x"], g[f"{d}c"] = flat.T @ d_proj, d_proj.sum(0)
        d_flat += d_proj @ w[f"{d}x"].T
    return loss, g, add_rows(index.ravel(), d_flat, len(x))


class Adam:
    """Adam with decay on a dictionary of arrays, changed in place."""

    def __init__(self, w: dict, rate: float, decay: float) -> None:
        self.w, self.rate, self.decay, self.step = w, rate, decay, 0
        self.m, self.s = ({k: np.zeros_like(v) for k, v in w.items()} for _ in range(2))

    def update(self, g: dict) -> None:
        self.step += 1
        for k, own in g.items():
            self.m[k] += 0.1 * (own - self.m[k])
            self.s[k] += 0.01 * (own * own - self.s[k])
            move = self.m[k] / (1 - 0.9**self.step) / (np.sqrt(self.s[k] / (1 - 0.99**self.step)) + 1e-7)
            self.w[k] -= (self.rate * (move + self.decay * self.w[k])).astype(np.float32)


def balance(target: np.ndarray) -> np.ndarray:
    """Weights that give both labels half of the loss."""
    mean = target.mean()
    return np.where(target > 0, 0.5 / max(mean, 1e-6), 0.5 / max(1 - mean, 1e-6)).astype(np.float32)


# ---------------------------------------------------------------- training


def fit_vectors(keys, rows: list[np.ndarray], target: np.ndarray, size: int, rng, epochs: int = 10, batch: int = 128, rate: float = 0.03):
    """(table, strength of each word): the vectors under a linear head that pools a row's words by their softmax."""
    w = {"table": rng.normal(0, 0.05, (size, WIDTH)).astype(np.float32), "u": rng.normal(0, 0.5, FEATURES).astype(np.float32), "bias": np.zeros(1, np.float32)}
    w["table"][0] = 0
    adam, share = Adam(w, rate, 1e-3), balance(target)
    for _ in range(epochs):
        order = rng.permutation(len(rows))
        for a in range(0, len(order), batch):
            own = [i for i in order[a : a + batch] if len(rows[i])]
            if not own:
                continue
            words, place = np.unique(np.concatenate([rows[i] for i in own]), return_inverse=True)
            some = some_keys(keys, words)
            x = word_inputs(w["table"], some)
            s = (x @ w["u"])[place].astype(np.float64)
            n = np.array([len(rows[i]) for i in own])
            first = np.cumsum(n) - n
            p = np.exp(s - np.repeat(np.maximum.reduceat(s, first), n))
            p /= np.repeat(np.add.reduceat(p, first), n)
            pooled = np.add.reduceat(p * s, first)
            d = (_sigmoid(pooled + w["bias"][0]) - target[own]) * share[own] / len(own)
            d_s = np.bincount(place, np.repeat(d, n) * p * (1 + s - np.repeat(pooled, n)), len(words)).astype(np.float32)
            table = input_gradient(d_s[:, None] * w["u"], some, size)
            table[0] = 0
            adam.update({"table": table, "u": x.T @ d_s, "bias": np.array([d.sum()], np.float32)})
    return w["table"], word_inputs(w["table"], keys) @ w["u"]


def fit_network(w: dict, keys, index: np.ndarray, valid: np.ndarray, target: np.ndarray, rng, epochs: int = 5, batch: int = 256, rate: float = 0.015) -> dict:
    """``w`` (weights and ``table``) trained on the windows ``index`` (n, WINDOW) of words with 0/1 targets."""
    adam, share = Adam(w, rate, 1e-4), balance(target)
    for _ in range(epochs):
        order = rng.permutation(len(index))
        for a in range(0, len(order), batch):
            own = order[a : a + batch]
            words, place = np.unique(index[own], return_inverse=True)
            some = some_keys(keys, words)
            _, g, d_x = gradients(w, word_inputs(w["table"], some), place.reshape(len(own), -1), valid[own], target[own], share[own])
            table = input_gradient(d_x, some, len(w["table"]))
            table[0] = 0
            adam.update(g | {"table": table})
    return w


class Model:
    def __init__(self, table: np.ndarray | None, weights: dict | None, scale: tuple[float, float]) -> None:
        self.table, self.weights, self.scale = table, weights, scale

    def logits(self, words: Words) -> np.ndarray:
        """Largest window logit of each row; -inf without words."""
        row, logit = self.window_logits(words, words.inputs(self.table))
        out = np.full(len(words.offsets) - 1, -np.inf)
        np.maximum.at(out, row, logit)
        return out

    def window_logits(self, words: Words, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(row, logit) of each window, from the inputs ``x`` of the distinct words."""
        w = self.weights
        zero = np.zeros((1, 3 * HIDDEN), np.float32)
        project = lambda x: (np.concatenate([x @ w["fx"] + w["fc"], zero]), np.concatenate([x @ w["bx"] + w["bc"], zero]))
        many = len(x) > 200_000  # then only the words of some windows at a time
        tables = None if many else project(x)
        first, length, row = windows(words.offsets)
        out = np.zeros(len(first), np.float32)
        index = np.append(words.index, len(x))
        for a in range(0, len(first), 4096):
            f, n = first[a : a + 4096], length[a : a + 4096]
            at = f[:, None] + np.arange(WINDOW)[None, :]
            valid = np.arange(WINDOW)[None, :] < n[:, None]
            own = index[np.where(valid, at, len(index) - 1)]
            if many:
                used, place = np.unique(own, return_inverse=True)
                own, tables = place.reshape(own.shape), project(x[used[used < len(x)]])
            out[a : a + 4096], _ = forward(w, *tables, own, valid)
        return row, out

    def scores(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        if self.weights is None:
            return np.zeros(len(offsets) - 1)
        slope, shift = self.scale
        logit = np.maximum(self.logits(Words(data, offsets)), -30.0)
        return _sigmoid(slope * (logit - shift) + np.log(CUT / (1 - CUT)))


def active_places(words: Words, rows: np.ndarray) -> np.ndarray:
    """Table places that at least ``MIN_DOCS`` of the rows hold."""
    places, tri, count = words.keys
    held = np.zeros(1 << BITS, np.int32)
    for r in rows.tolist():
        own = np.unique(words.index[words.offsets[r] : words.offsets[r + 1]])
        p, t, _ = some_keys((places, tri, count), own)
        held[np.unique(np.concatenate([p.ravel(), t]))] += 1
    return np.flatnonzero(held >= MIN_DOCS)


def strongest(row: np.ndarray, power: np.ndarray, toxic: np.ndarray, rng) -> np.ndarray:
    """Windows to train on: the strongest of each toxic row, the three strongest of each clean one and some others."""
    order = np.lexsort((-power, row))
    begin = np.flatnonzero(np.append(True, row[order][1:] != row[order][:-1]))
    place = np.arange(len(order)) - np.repeat(begin, np.diff(np.append(begin, len(order))))
    clean = toxic[row[order]] == 0
    return order[(place < 1) | clean & ((place < 3) | (rng.random(len(order)) < 0.02))]


def train_model(texts: list[str], toxic: list[int], seed: int = 5) -> Model:
    toxic = np.array(toxic)
    if not len(texts) or toxic.min() == toxic.max():
        return Model(None, None, (1.0, 0.0))
    data, offsets = text_buffers(pa.array(texts, pa.string()))
    words = Words(data, offsets)
    del data
    rng = np.random.default_rng(seed)
    held = np.zeros(len(toxic), bool)  # a fifth of each label fixes the cut
    for c in (0, 1):
        own = rng.permutation(np.flatnonzero(toxic == c))
        held[own[: len(own) // 5]] = True
    seen = np.flatnonzero(~held)
    active = active_places(words, seen)
    number = np.zeros(1 << BITS, np.int32)  # 0: all other places
    number[active] = np.arange(1, len(active) + 1)
    keys = number[words.keys[0]], number[words.keys[1]], words.keys[2]
    bags = [np.unique(words.index[words.offsets[r] : words.offsets[r + 1]]) for r in seen.tolist()]
    table, strength = fit_vectors(keys, bags, toxic[seen].astype(np.float32), len(active) + 1, rng)
    first, length, row = windows(words.offsets)
    own = np.flatnonzero(~held[row])
    power = np.empty(len(own), np.float32)
    for a in range(0, len(own), 4096):
        index, valid = window_words(words, first[own[a : a + 4096]], length[own[a : a + 4096]])
        power[a : a + 4096] = np.where(valid, strength[index], -np.inf).max(1)
    weights = new_weights(seed) | {"table": table}
    model = Model(None, weights, (1.0, 0.0))
    for again in (False, True):
        if again:
            power = model.window_logits(words, word_inputs(weights["table"], keys))[1][own]
        pick = own[strongest(row[own], power, toxic, rng)]
        fit_network(weights, keys, *window_words(words, first[pick], length[pick]), toxic[row[pick]].astype(np.float32), rng)
    model.table = np.zeros((1 << BITS, WIDTH), np.float32)
    model.table[active] = weights.pop("table")[1:]
    own = np.flatnonzero(held)
    logit, toxic = np.maximum(model.logits(words), -30.0), toxic.copy()
    model.scale = (1.0, best_cut(logit[own], toxic[own]) if toxic[own].any() else best_cut(logit, toxic))
    return model


_APART = f"""
import pickle, sys
out, sys.stdout = sys.stdout.buffer, sys.stderr
from {__package__} import {__name__.rpartition('.')[2]} as own
pickle.dump(own.train_model(*pickle.load(sys.stdin.buffer)), out)
"""


def train_apart(texts: list[str], toxic: list[int]) -> Model:
    """:func:`train_model` in a process of its own, whose memory is given back; the driver's Python would keep most of it."""
    path = os.pathsep.join(p or os.getcwd() for p in sys.path)
    done = subprocess.run([sys.executable, "-c", _APART], input=pickle.dumps((texts, toxic)), stdout=subprocess.PIPE, check=True, env=os.environ | {"PYTHONPATH": path})
    return pickle.loads(done.stdout)


def best_cut(logit: np.ndarray, toxic: np.ndarray) -> float:
    """The middle of the gap below the logit with the best F1."""
    order = np.argsort(-logit, kind="stable")
    f1 = 2 * np.cumsum(toxic[order]) / (np.arange(1, len(order) + 1) + toxic.sum())
    best = int(np.argmax(f1))
    below = logit[order[best + 1]] if best + 1 < len(order) else logit[order[best]] - 1
    return float((logit[order[best]] + below) / 2)


def bucket(id_col: Column, n: int) -> Column:
    """crc32 of the id as text, modulo n (null: as the empty text)."""
    return F.pmod(F.crc32(F.coalesce(id_col.cast("string"), F.lit("")).cast("binary")), F.lit(n))


def training_rows(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, max_rows: int, max_chars: int, eligible=None) -> list:
    """The bounded labelled sample: ids are chosen by hash order from the labels alone."""
    chosen = labels.where(F.col("toxic").isin(0, 1) & F.col(id_col).isNotNull())
    if eligible is not None:
        chosen = chosen.where(eligible(F.col(id_col)))
    chosen = chosen.groupBy(F.col(id_col).alias("label_id")).agg(F.max("toxic").alias("toxic")).orderBy(F.xxhash64("label_id", F.lit(3)), "label_id").limit(max_rows)
    rows = docs.select(F.col(id_col).alias("own_id"), F.col(text_col).alias("own_text")).where(F.length("own_text") <= max_chars)
    rows = rows.join(F.broadcast(chosen), F.col("own_id") == F.col("label_id")).select("own_id", "own_text", "toxic")
    rows = rows.orderBy(F.xxhash64("own_id", F.lit(3)), "own_id", "own_text").limit(2 * max_rows)  # ids may repeat
    return sorted(rows.collect(), key=lambda r: (r.own_id, r.own_text))


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_rows: int = 6000, max_chars: int = 20_000, eligible=None) -> Model:
    rows = training_rows(docs, labels, id_col, text_col, max_rows, max_chars, eligible)
    return train_apart([r.own_text for r in rows], [r.toxic for r in rows])


def score(docs: DataFrame, model: Model, text_col: str = "text", out: str = "score") -> DataFrame:
    """``docs`` with the score column added."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    names = docs.columns

    def run(batches):
        own = shared.value
        for rows, data, offsets in text_chunks(batches, text_col):
            yield pa.RecordBatch.from_arrays([*(rows.column(i) for i in range(len(names))), pa.array(own.scores(data, offsets), pa.float64())], [*names, out])

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField(out, T.DoubleType())]))


def toxicity(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """(id, held_out, score, predicted) for each row; labels are learnt from rows outside the held-out third."""
    model = fit(docs, labels, id_col, text_col, eligible=lambda c: bucket(c, 3) != 1, **options)
    narrow = docs.select(F.col(id_col).alias("own_id"), F.col(text_col).alias("own_text"))
    scored = score(narrow, model, "own_text").drop("own_text")
    return scored.select(F.col("own_id").alias(id_col), (bucket(F.col("own_id"), 3) == 1).alias("held_out"), "score", (F.col("score") >= CUT).cast("int").alias("predicted"))
