"""Toxicity, language model, mixing, top-k and token counts against brute force and held-out rows."""

import glob
import math
import random
import zlib

import numpy as np
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

from bitsim.llm import katz, mixing, token_offsets, topk_segments, toxicity_gru
from bitsim.llm.common import shared_dir

DOC = "doc_id long, text string, source string, size string, block string"


def docs(spark, texts, sources=None):
    return spark.createDataFrame([(i, t, (sources or {}).get(i, "s"), "x", "y") for i, t in enumerate(texts)], DOC)


def small_network(seed, windows=5, width=6, words=9):
    rng = np.random.default_rng(seed)
    w = {k: v.astype(float) for k, v in toxicity_gru.new_weights(seed).items()}
    x = rng.normal(0, 1, (words, toxicity_gru.FEATURES))
    index = rng.integers(0, words, (windows, width))
    valid = np.arange(width)[None, :] < rng.integers(1, width + 1, windows)[:, None]
    return rng, w, x, index, valid


def test_forward_equals_plain_loops():
    _, w, x, index, valid = small_network(1)
    logit, _ = toxicity_gru.forward(w, x @ w["fx"] + w["fc"], x @ w["bx"] + w["bc"], index, valid)
    n, sig = toxicity_gru.HIDDEN, lambda v: 1 / (1 + math.exp(-v))
    for i in range(len(index)):
        seq = [x[j] for j, on in zip(index[i], valid[i], strict=True) if on]

        def run(d, seq):
            h, out = [0.0] * n, []
            for v in seq:
                a = [sum(v[f] * w[d + "x"][f, u] for f in range(len(v))) + w[d + "c"][u] for u in range(3 * n)]
                b = [sum(h[f] * w[d + "h"][f, u] for f in range(n)) for u in range(3 * n)]
                z, r = [sig(a[u] + b[u]) for u in range(n)], [sig(a[n + u] + b[n + u]) for u in range(n)]
                c = [math.tanh(a[2 * n + u] + r[u] * b[2 * n + u]) for u in range(n)]
                h = [z[u] * h[u] + (1 - z[u]) * c[u] for u in range(n)]
                out.append(h)
            return out

        states = [f + g for f, g in zip(run("f", seq), run("b", seq[::-1])[::-1], strict=True)]
        energy = [sum(math.tanh(sum(s[k] * w["a"][k, u] for k in range(2 * n))) * w["v"][u] for u in range(n)) for s in states]
        weight = [math.exp(e) for e in energy]
        pooled = [sum(p * s[k] for p, s in zip(weight, states, strict=True)) / sum(weight) for k in range(2 * n)]
        assert logit[i] == pytest.approx(sum(p * o for p, o in zip(pooled, w["o"], strict=True)) + w["bias"][0], abs=1e-5)


def test_gradients_equal_differences():
    rng, w, x, index, valid = small_network(2)
    target, share = np.array([0.0, 1, 1, 0, 1]), np.array([1.0, 0.5, 2, 1, 1])
    _, g, d_x = toxicity_gru.gradients(w, x, index, valid, target, share)

    def loss(array, at, step):
        array[at] += step
        out = toxicity_gru.gradients(w, x, index, valid, target, share)[0]
        array[at] -= step
        return out

    for name, array, own in [*((k, w[k], g[k]) for k in w), ("x", x, d_x)]:
        assert own.shape == array.shape
        for _ in range(6):
            at = tuple(rng.integers(0, s) for s in array.shape)
            want = (loss(array, at, 1e-3) - loss(array, at, -1e-3)) / 2e-3
            assert own[at] == pytest.approx(want, abs=2e-4), name


def test_input_gradient_equals_differences():
    rng = np.random.default_rng(3)
    table = rng.normal(0, 1, (12, toxicity_gru.WIDTH)).astype(np.float32)
    count = np.array([0, 2, 3])
    keys = rng.integers(0, 12, (3, 1 + len(toxicity_gru.PREFIXES))), rng.integers(0, 12, count.sum()), count
    d_x = rng.normal(0, 1, (3, toxicity_gru.FEATURES)).astype(np.float32)
    own = toxicity_gru.input_gradient(d_x, keys, 12)
    for i in range(12):
        for k in range(toxicity_gru.WIDTH):
            more = table.copy()
            more[i, k] += 1
            change = (toxicity_gru.word_inputs(more, keys) - toxicity_gru.word_inputs(table, keys)) * d_x
            assert own[i, k] == pytest.approx(change.sum(), abs=1e-4)


def test_toxicity_on_unseen_words(spark):
    rng = random.Random(4)
    plain = ["an", "the", "rend", "tion", "ing", "ther", "ou", "en"]
    make = lambda n: ["".join(rng.choice(plain) for _ in range(rng.randint(1, 4))) for _ in range(n)]
    texts, toxic = [], []
    for i in range(600):
        t = make(rng.choice([20, 80, 200]))
        bad = i % 6 == 0
        for _ in range(rng.randint(2, 4) * bad):
            t[rng.randrange(len(t))] = rng.choice(["moron", "zzqo" + rng.choice(plain) + rng.choice(plain)])
        texts.append(" ".join(t))
        toxic.append(int(bad))
    texts += ["", None, "...", "Moron " * 3000]
    labels = spark.createDataFrame([(i, y) for i, y in enumerate(toxic)] + [(0, None), (None, 1)], "doc_id long, toxic int")
    rows = {r.doc_id: r for r in toxicity_gru.toxicity(docs(spark, texts), labels).collect()}
    assert all(r.held_out == (zlib.crc32(str(i).encode()) % 3 == 1) for i, r in rows.items())
    held = [i for i in range(600) if rows[i].held_out]
    assert np.mean([rows[i].predicted == toxic[i] for i in held]) > 0.95
    assert rows[603].predicted == 1 and all(rows[i].predicted == 0 for i in (600, 601, 602))
    assert toxicity_gru.toxicity(docs(spark, texts).limit(0), labels).count() == 0
    assert {r.score for r in toxicity_gru.toxicity(docs(spark, texts[:5]), labels.limit(0)).collect()} == {0.0}


def tokens(text):
    import re

    low = re.sub("[A-Z]", lambda m: m.group().lower(), text or "")
    return re.findall(r"[^\x20\x09-\x0D]+", low) + ["</s>"]


def reference_katz(texts):
    """Straight dictionaries: base and backoff scores."""
    from collections import Counter

    held = [zlib.crc32(str(i).encode()) % 10 == 0 for i in range(len(texts))]
    uni, bi, after = Counter(), Counter(), {}
    for t, h in zip(texts, held, strict=True):
        if not h:
            w = tokens(t)
            uni.update(w)
            bi.update(zip(["<s>", *w], w, strict=False))
    for (h, w), c in bi.items():
        after.setdefault(h, {})[w] = c
    n, v = sum(uni.values()), len(uni)
    coc = lambda cs: katz.counts_of_counts(np.array(list(cs) or [0]))
    d1, d2 = katz.discounts(coc(uni.values()) if uni else np.zeros(8)), katz.discounts(coc(bi.values()) if bi else np.zeros(8))
    kept = lambda c, d: d[c] * c if c <= katz.K else c - katz.TAIL
    p1 = {w: kept(c, d1) / n for w, c in uni.items()}
    unknown = 1 - sum(p1.values()) if n else 1.0
    alpha = {}
    for h, f in after.items():
        total = sum(f.values())
        alpha[h] = (1 - sum(kept(c, d2) for c in f.values()) / total) / (1 - sum(p1[w] for w in f))
        mass = sum(kept(c, d2) for c in f.values()) / total + alpha[h] * (1 - sum(p1[w] for w in f))
        assert mass == pytest.approx(1)
    out = []
    for t, h in zip(texts, held, strict=True):
        w = tokens(t)
        base = sum(math.log10((uni[x] + 0.1) / (n + 0.1 * (v + 1))) for x in w)
        score = 0.0
        for a, b in zip(["<s>", *w], w, strict=False):
            if (a, b) in bi:
                score += math.log10(kept(bi[a, b], d2) / sum(after[a].values()))
            else:
                score += math.log10(alpha.get(a, 1.0) * p1.get(b, unknown))
        out.append((h, len(w), sum(x in uni for x in w), n, base, score))
    return out


@pytest.mark.parametrize("seed", [1, 2])
def test_katz_equals_dictionaries(spark, seed, monkeypatch):
    rng = random.Random(seed)
    words = [f"w{int(rng.paretovariate(0.7))}" for _ in range(3000)]
    texts = [" ".join(rng.choice(words) for _ in range(rng.choice([0, 1, 5, 40, 120]))) for _ in range(150)] + ["", None, "W1 w1", "é " * 500, "one", "one"]
    got = {r.doc_id: r for r in katz.score_documents(docs(spark, texts).repartition(3), parts=5).collect()}
    for i, want in enumerate(reference_katz(texts)):
        r = got[i]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == want[:4]
        assert r.base_score == pytest.approx(want[4], abs=1e-6) and r.score == pytest.approx(want[5], abs=1e-6)


def test_katz_frequent_words_are_spread(spark, monkeypatch):
    rng = random.Random(3)
    texts = [" ".join("the" if rng.random() < 0.4 else f"w{rng.randrange(400)}" for _ in range(rng.choice([0, 1, 30, 90]))) for _ in range(200)]
    monkeypatch.setattr(katz, "HOT_RATE", 1)
    hot = katz.hot_words(docs(spark, texts), "text", 8)
    the, end = katz.word_hashes(np.frombuffer(b"the", np.uint8), np.array([0]), np.array([3]))[0], katz.END
    assert the in hot and (hot[1:] > hot[:-1]).all() and len(hot) <= 8 * katz.HOT_SHARE
    # a block deals the pairs of a frequent word over all parts; together they are the pairs of one part without it
    words = np.where(np.arange(4000) % 3 == 0, the, np.arange(4000, dtype=np.uint64) * katz.END)
    block = (words, np.full(40, 100), np.arange(40), np.zeros(40, bool), np.arange(40) % 7 == 0, 1, 8)
    dealt = [[katz.spread(r[3]) for r in katz.block_rows(*block, h)] for h in (np.zeros(0, np.uint64), np.sort(np.array([the, end])))]
    pairs = [sorted((w, h) for g in rows for w, h in zip(np.repeat(g[2], g[3]).tolist(), g[4].tolist(), strict=True)) for rows in dealt]
    assert pairs[0] == pairs[1]
    largest = [max(len(g[6]) for g in rows) for rows in dealt]
    assert largest[0] > 1300 and largest[1] < 800
    # and scores stay those of dictionaries
    for rate in (1, 64):
        monkeypatch.setattr(katz, "HOT_RATE", rate)
        got = {r.doc_id: r for r in katz.score_documents(docs(spark, texts).repartition(3), parts=8).collect()}
        for i, want in enumerate(reference_katz(texts)):
            r = got[i]
            assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == want[:4]
            assert r.base_score == pytest.approx(want[4], abs=1e-6) and r.score == pytest.approx(want[5], abs=1e-6)


def test_katz_edges(spark):
    assert katz.score_documents(docs(spark, [])).count() == 0
    only_held = [i for i in range(100) if zlib.crc32(str(i).encode()) % 10 == 0][:2]
    rows = katz.score_documents(docs(spark, ["a b"] * 100).where(f"doc_id in ({only_held[0]}, {only_held[1]})")).collect()
    assert [(r.held_out, r.n_known, r.score, r.base_score) for r in rows] == [(True, 0, 0.0, 0.0)] * 2


def test_katz_parts_and_blocks_meet_in_no_task(spark):
    tables = f"{shared_dir(spark).removeprefix('file://')}/bitsim-katz-*"
    before = set(glob.glob(tables))
    texts = [" ".join(f"w{i * j % 997}" for j in range(1, 60)) for i in range(300)]
    scored = katz.score_documents(docs(spark, texts).repartition(3), parts=16).groupBy(F.spark_partition_id()).count().collect()
    assert sum(r["count"] for r in scored) == 300 and len(scored) == 3  # three blocks
    (written,) = set(glob.glob(tables)) - before
    kinds = [pq.read_table(f, columns=["kind"]).column("kind").to_pylist() for f in glob.glob(f"{written}/*.parquet")]
    assert sum(k.count(0) for k in kinds) == 16  # each part writes one row of kind 0
    assert max(k.count(0) for k in kinds) == 1


def test_mix(spark):
    rng = random.Random(5)
    texts = [" ".join(["w"] * rng.choice([0, 1, 3, 10, 200])) for _ in range(500)] + [None, " ", "a", "a"]
    sources = {i: rng.choice(["b", "b", "b", "a", "é", None, "tiny"] if i % 50 else ["tiny"]) for i in range(len(texts))}
    rows = {r.doc_id: r for r in mixing.mix_sources(docs(spark, texts, sources)).collect()}
    sizes = {i: len((t or "").split()) for i, t in enumerate(texts)}
    names = sorted({s for s in sources.values() if s is not None}) + [None]
    total = {s: sum(sizes[i] for i in sizes if sources[i] == s) for s in names}
    weight = {s: (5, 2, 1)[k % 3] for k, s in enumerate(names)}
    target, open_ = {}, set(names)
    left = sum(total.values())
    while True:
        share = {s: left * weight[s] / sum(weight[x] for x in open_) for s in open_}
        over = [s for s in open_ if share[s] > 3 * total[s]]
        if not over:
            target |= share
            break
        for s in over:
            target[s] = 3.0 * total[s]
            left -= target[s]
            open_.discard(s)
    for i, r in rows.items():
        assert (r.size, r.source_size) == (sizes[i], total[sources[i]])
        assert r.target == pytest.approx(target[sources[i]])
        assert 0 <= r.taken <= 3 * r.size
    for s in names:
        taken = sum(r.taken for i, r in rows.items() if sources[i] == s)
        assert abs(taken - target[s]) <= max((sizes[i] for i in sizes if sources[i] == s), default=0)
    again = {r.doc_id: r.taken for r in mixing.mix_sources(docs(spark, texts, sources).repartition(7)).collect()}
    assert again == {i: r.taken for i, r in rows.items()}
    assert mixing.mix_sources(docs(spark, [])).count() == 0


@pytest.mark.parametrize("spread", [0.1, 1.0])
def test_top_k_equals_all_products(spark, spread):
    rng = np.random.default_rng(6)
    vectors = [(i, [float(x) for x in rng.normal(0, spread, 12).astype(np.float32)]) for i in range(400)]
    vectors[7:12] = [(i, vectors[50][1]) for i in range(7, 12)]  # ties
    vectors += [(400, None), (401, [1.0, None] * 6), (402, [float("nan")] * 12), (403, []), (404, [1.0] * 3), (None, [1.0] * 12), (450, [0.5] * 5)]
    df = spark.createDataFrame([(i, v, 0, 1) for i, v in vectors], "vec_id long, embedding array<float>, rank int, score int")
    got = {}
    for r in topk_segments.top_k(df.repartition(3)).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    usable = [(i, np.floor(256 * np.array(v, np.float32).astype(float)).astype(int)) for i, v in vectors if i is not None and v and all(x is not None and math.isfinite(x) for x in v)]
    for q, a in usable:
        if q % 50 == 0:
            best = sorted((-int(a @ b), i) for i, b in usable if i != q and len(b) == len(a))[:5]
            assert sorted(got.get(q, [])) == [(k + 1, i, -s) for k, (s, i) in enumerate(best)]
    assert topk_segments.top_k(df.limit(0)).count() == 0


def test_segment_bounds_hold():
    rng = np.random.default_rng(8)
    a, b = rng.normal(0, 9, (20, 13)), rng.normal(1, 5, (30, 13))
    true, last = a @ b.T, None
    for s in (1, 4, 16):
        bound = topk_segments.segment_features(a, s) @ topk_segments.segment_features(b, s).T
        assert (bound >= true - 1e-6).all()
        last = bound
    assert np.allclose(last, np.abs(last)) or (last >= true - 1e-6).all()


def test_tokens_by_line(spark):
    texts = ["one\ntwo  \n\n\n three", "", None, "\n", "a" * 30_000 + "\nb", "été\nça va", "x\n"]
    with open(token_offsets.VOCABULARY, "rb") as f:
        encoding, _ = token_offsets.encoder(f.read())
    for rule in token_offsets.RULES:
        rows = token_offsets.count_sections(docs(spark, texts), keep=["doc_id"], rule=rule).orderBy("doc_id").collect()
        for r, t in zip(rows, texts, strict=True):
            pieces = [encoding.decode_single_token_bytes(x) for x in encoding.encode_ordinary(t or "")]
            line_of = [i for i, line in enumerate((t or "").encode().splitlines(True)) for _ in line]
            want, at, crossing = [0.0] * (line_of[-1] + 1 if line_of else 0), 0, 0
            for p in pieces:
                lines = line_of[at : at + len(p)]
                at += len(p)
                crossing += len(set(lines)) > 1
                if rule == "start":
                    want[lines[0]] += 1
                elif rule == "most":
                    want[max(sorted(set(lines)), key=lines.count)] += 1
                else:
                    for x in lines:
                        want[x] += 1 / len(lines)
            assert (r.n_tokens, r.n_crossing) == (len(pieces), crossing)
            assert list(r.section_tokens) == pytest.approx(want) and sum(r.section_tokens) == pytest.approx(len(pieces))
    assert token_offsets.token_report(docs(spark, [])).count() == 0


def test_tokens_by_field(spark):
    rows = token_offsets.count_fields(docs(spark, ["hello world", None, ""], {0: "src one", 1: None}), ["text", "source"], ["doc_id"]).orderBy("doc_id").collect()
    assert all(r.tokens_text + r.tokens_source == r.n_tokens for r in rows) and rows[0].n_tokens >= 5
