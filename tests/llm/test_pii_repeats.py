"""Entity labels are the same over the whole document, wherever the full mention stands."""

import pytest

from bitsim.llm import pii_skipchain

FULL, SHORT = "+1 (314) 555-6532", "555-6532"


@pytest.mark.parametrize("at", [0, 10, 20])
@pytest.mark.parametrize("short", [SHORT, "tel:" + SHORT])
def test_twenty_repeats_of_one_number(at, short):
    said = [short] * 20
    said.insert(at, FULL)
    text = " la quetion ".join(said)
    spans = pii_skipchain.find_spans([text], pii_skipchain.train())[0]
    assert [k for k, *_ in spans] == ["phone"] * 21
    assert SHORT not in pii_skipchain.redacted(text, spans)


def test_repeats_are_at_most_two_edges_apart():
    graph, text = pii_skipchain.Graph(), " ".join([SHORT] * 12 + [FULL] + ["no"] + [SHORT] * 12)
    graph.add(text, pii_skipchain.base_spans(text))
    skips = [e for e in graph.edges if e[2] == 1]
    hub, = {i for i, _, _ in skips}
    assert len(skips) == 24 and graph.clamp[hub] > 0


def test_keys_of_prefixed_tokens():
    assert pii_skipchain._keys("tel:555-6532") == pii_skipchain._keys("555-6532")
    assert pii_skipchain._keys('"123456ab123456789cd12345"') == []


def test_look_alikes_alone_are_no_phone():
    assert pii_skipchain.find_spans(["la 555-6532 quetion 12 os no:444-1234 en tel:333-1234 x"], pii_skipchain.train()) == [[]]
