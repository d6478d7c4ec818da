"""Tokens that cross borders: the three rules byte by byte, and on the given documents."""

import random
from fractions import Fraction

import numpy as np
import pytest

from bitsim.llm import token_offsets as tok


def by_bytes(ends, borders, rule):
    """Brute force: each byte's section decides."""
    out, begin = [Fraction(0)] * len(borders), 0
    for end in ends:
        own = [next(i for i, b in enumerate(borders) if at < b) for at in range(begin, end)]
        if rule == "start":
            out[own[0]] += 1
        elif rule == "most":
            out[max(sorted(set(own)), key=own.count)] += 1
        else:
            for s in own:
                out[s] += Fraction(1, len(own))
        begin = end
    return [float(x) for x in out]


def test_three_rules_differ_and_are_right():
    rng, differ = random.Random(5), 0
    for _ in range(200):
        size = rng.randint(1, 60)
        ends = np.array(sorted(rng.sample(range(1, size), rng.randint(0, size // 3))) + [size])
        borders = np.array(sorted(rng.sample(range(1, size), rng.randint(0, size // 4))) + [size])
        starts = np.append(0, ends[:-1])
        crossing = sum(any(a < b < e for b in borders.tolist()) for a, e in zip(starts.tolist(), ends.tolist(), strict=True))
        got = {}
        for rule in tok.RULES:
            counted, n = tok.allocate(ends, borders, rule)
            assert n == crossing and list(counted) == pytest.approx(by_bytes(ends.tolist(), borders.tolist(), rule))
            got[rule] = tuple(np.round(counted, 9))
        differ += len(set(got.values())) == 3
    assert differ > 20
    one = np.array([3]), np.array([1, 3])  # a token of three bytes, one before the border
    assert [list(tok.allocate(*one, r)[0]) for r in tok.RULES] == [[0, 1], [1, 0], pytest.approx([1 / 3, 2 / 3])]
    assert list(tok.allocate(np.array([2]), np.array([1, 2]), "most")[0]) == [1, 0]  # equal shares: the earlier


def test_borders():
    assert list(tok.span_borders("aé日b".encode(), 2)) == [3, 7]
    assert list(tok.span_borders("ab".encode(), 2)) == [2] and list(tok.span_borders("abc".encode(), 2)) == [2, 3]
    assert list(tok.sentence_borders(b"One. Two?! x\ny")) == [4, 10, 13, 14]


def test_documents_have_crossing_tokens(spark):
    rows = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    found = {rule: {r.doc_id: r for r in tok.token_report(rows, rule=rule).collect()} for rule in tok.RULES}
    most, start, split = (found[r] for r in ("most", "start", "split"))
    assert sum(r.n_crossing for r in most.values()) > 100
    assert any(most[i].section_tokens != start[i].section_tokens for i in most)
    for i, r in most.items():
        for other in (r, start[i], split[i]):
            assert other.n_tokens == r.n_tokens
            parts = [float(x) for x in other.section_tokens.split(",") if x]
            assert sum(parts) == pytest.approx(r.n_tokens, abs=1e-5 * max(1, len(parts))) and len(parts) == r.n_sections


def test_odd_tables(spark):
    rows = spark.createDataFrame([(1, "some wordsandmore"), (1, "some wordsandmore"), (None, "x"), (2, None), (3, ""), (4, "lorem ipsum " * 20_000)], "doc_id long, text string")
    got = tok.token_report(rows, span=7).collect()
    assert got[0] == got[1] and [r.n_sections for r in got] == [3, 3, 1, 0, 0, -(-240_000 // 7)]
    assert got[5].n_tokens == sum(map(int, got[5].section_tokens.split(",")))
    clash = spark.createDataFrame([(1, "ab", "c")], "doc_id long, text string, n_tokens string")
    assert tok.token_report(clash).count() == 1
    with pytest.raises(ValueError):
        tok.count_sections(clash, keep=["n_tokens"])
