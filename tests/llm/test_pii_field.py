"""The field's beliefs against exact marginals, secrets, borders of spans, and odd tables."""

import itertools
import random
import re

import numpy as np
import pytest

from bitsim.llm import pii_skipchain as pii

L = pii.L


def exact_marginals(text, base, unary_w, pair_w):
    """Node marginals by listing all labellings of all tokens, words included."""
    graph = pii.Graph()
    graph.add(text, base)
    tokens = [(m.start(), m.end()) for m in re.finditer(r"\S+", text)]
    node = {span: i for i, span in enumerate(graph.spans)}
    choices = [[0] if t not in node else [graph.clamp[node[t]]] if graph.clamp[node[t]] >= 0 else range(L) for t in tokens]
    total = np.zeros((len(graph.spans), L))
    for labels in itertools.product(*choices):
        energy = sum(pair_w[0][a, b] for a, b in zip(labels[:-1], labels[1:], strict=True))
        of = {node[t]: y for t, y in zip(tokens, labels, strict=True) if t in node}
        energy += sum(unary_w[f, of[i]] for i in of for f in graph.feats[i] if graph.clamp[i] < 0)
        energy += sum(pair_w[1][of[i], of[j]] for i, j, kind in graph.edges if kind == 1)
        for i, y in of.items():
            total[i, y] += np.exp(energy)
    return graph, total / total.sum(1, keepdims=True)


@pytest.mark.parametrize("text", ["call 555-6532", "a 1 b 2 3 c", "10 20 30 40", "no 555-6532 or +1 (314) 555-6532 ok", "key = a1b2c3d4e5 x a1b2c3d4e5", "1 a"])
def test_beliefs_are_exact_on_trees(text):
    rng = np.random.default_rng(len(text))
    unary_w, pair_w = rng.normal(0, 1, (pii.N_FEATURES, L)), rng.normal(0, 1, (2, L, L))
    graph, want = exact_marginals(text, pii.base_spans(text), unary_w, pair_w)
    x, clamp, edges, words = graph.arrays()
    node, pair = pii.beliefs(x, clamp, edges, words, unary_w, pair_w, rounds=80)
    assert np.allclose(node, want, atol=1e-6)
    for (i, j, _), p in zip(edges, pair, strict=True):
        assert np.allclose(p.sum(1), node[i], atol=1e-6) and np.allclose(p.sum(0), node[j], atol=1e-6)


def test_beliefs_are_close_with_loops():
    rng = np.random.default_rng(2)
    unary_w, pair_w = rng.normal(0, 0.5, (pii.N_FEATURES, L)), rng.normal(0, 0.3, (2, L, L))
    text = "555-6532 12 555-6532 555-6532"
    graph, want = exact_marginals(text, [], unary_w, pair_w)
    x, clamp, edges, words = graph.arrays()
    assert len(edges) >= len(graph.spans)  # a loop
    assert np.abs(pii.beliefs(x, clamp, edges, words, unary_w, pair_w)[0] - want).max() < 0.05


def found(text):
    return [(k, text[a:b]) for k, a, b, _ in pii.find_spans([text], pii.train())[0]]


def test_secrets_need_their_context():
    assert found('set api_key="q8Zt71LmPw0xAbCd" here') == [("secret", "q8Zt71LmPw0xAbCd")]
    assert found("TOKEN: 9f86d081884c7d659a2feaa0c55ad015!!") == [("secret", "9f86d081884c7d659a2feaa0c55ad015")]
    assert found("commit 9f86d081884c7d659a2feaa0c55ad015a3bf4f1b on page 12 of 300") == []
    again = "password = 'Xk29fjw0Qm55t' " + "and some words " * 50 + "Xk29fjw0Qm55t"
    assert found(again) == [("secret", "Xk29fjw0Qm55t")] * 2  # the far mention has no cue of its own
    assert "Xk29" not in pii.redacted(again, pii.find_spans([again], pii.train())[0])


def test_quality_on_other_generated_documents():
    rng, graph, gold, kept = random.Random(77), pii.Graph(), 0, 0
    hit = wrong = 0
    for _ in range(60):
        text, spans = pii._made_up(rng)
        own = pii.find_spans([text], pii.train())[0]
        gold += len(spans)
        hit += sum(any(k == kind and s < b and a < e for kind, s, e, _ in own) for a, b, k in spans)
        kept += len(own)
        wrong += sum(not any(s < b and a < e for a, b, _ in spans) for _, s, e, _ in own)
    assert hit >= 0.85 * gold and wrong <= 0.08 * kept


def test_odd_tables(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert pii.pii_report(empty).collect() == []
    text = "mail x.y@mail.example.org twice"
    rows = pii.pii_report(spark.createDataFrame([(1, text), (1, text), (None, text), (2, None), (3, ""), (4, "x" * 300_000 + " 10.1.2.3")], "doc_id long, text string")).collect()
    assert [(r.doc_id, r.n_email, r.n_ip) for r in rows] == [(1, 1, 0), (1, 1, 0), (None, 1, 0), (2, 0, 0), (3, 0, 0), (4, 0, 1)]
    assert rows[0] == rows[1] and rows[3].spans == ""
    clash = spark.createDataFrame([(1, text, "mine")], "doc_id long, text string, pii_spans string")
    with pytest.raises(ValueError):
        pii.detect(clash)
    assert pii.detect(clash, out="found").first().pii_spans == "mine"
    assert pii.pii_report(clash).count() == 1
