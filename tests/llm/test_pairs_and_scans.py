"""Near duplicates, decontamination, personal data, licences and url rules against brute force, with edge rows."""

import hashlib
import random
import re

import pytest

from bitsim.llm import license_scan, near_dedup, pii_skipchain, url_rules, winnowing

DOC = "doc_id long, text string, lang string, score string, `row` int"


def docs(spark, texts, ids=None):
    ids = range(len(texts)) if ids is None else ids
    return spark.createDataFrame([(i, t, "en", "x", 1) for i, t in zip(ids, texts, strict=True)], DOC)


def made_texts(seed, n=60):
    rng = random.Random(seed)
    words = [f"w{i}" for i in range(40)] + ["É", "ß", "Word", "x.y"]
    out = []
    for _ in range(n):
        if out and rng.random() < 0.5:
            t = rng.choice(out).split(" ")
            for _ in range(rng.randint(0, 3)):
                t[rng.randrange(len(t))] = rng.choice(words)
            out.append(" ".join(t))
        else:
            out.append(" ".join(rng.choice(words) for _ in range(rng.choice([1, 2, 3, 4, 30, 60]))))
    return out + ["", None, "  \t\n ", "one", "one", "ONE", "a" * 5000, " ".join(["same"] * 3000)]


def shingles(text, k):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m.group().lower(), text or ""))
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else {tuple(w)} if w else set()


@pytest.mark.parametrize("k", [4, 5])
def test_near_duplicates_equal_all_pairs(spark, k):
    texts = made_texts(k)
    got = {r.doc_id: r for r in near_dedup.near_duplicates(docs(spark, texts), k=k).collect()}
    sets = [shingles(t, k) for t in texts]
    parent = list(range(len(texts)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(texts)):
        for j in range(i):
            u = len(sets[i] | sets[j])
            if sets[i] and sets[j] and 5 * len(sets[i] & sets[j]) >= 4 * u:
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    for i in range(len(texts)):
        assert (got[i].n_shingles, got[i].component_id, got[i].kept) == (len(sets[i]), find(i), find(i) == i)


def test_near_duplicates_edges(spark):
    assert near_dedup.near_duplicates(docs(spark, [])).count() == 0
    rows = near_dedup.near_duplicates(docs(spark, ["a b c d e f", "a b c d e f", "x", None], [7, 7, None, 3])).collect()
    assert sorted((r.doc_id is None, r.doc_id or 0, r.component_id or 0, r.kept) for r in rows) == [(False, 3, 3, True), (False, 7, 7, True), (False, 7, 7, True), (True, 0, 0, True)]


def test_keys_find_all_pairs_within_the_distance():
    import numpy as np

    rng = np.random.default_rng(1)
    for _ in range(300):
        a = rng.integers(0, 1 << 16, 32)
        b = a.copy()
        at = rng.choice(32, 15, replace=False)
        b[at] ^= rng.integers(1, 1 << 16, 15)
        assert any((a[c : c + 4] != b[c : c + 4]).sum() <= 1 for c in range(0, 32, 4))


@pytest.mark.parametrize("block_words", [30, 10_000])
def test_winnowing_equals_brute_force(spark, block_words):
    rng = random.Random(3)
    words = [f"t{i}" for i in range(12)]
    items = [" ".join(rng.choice(words) for _ in range(n)) for n in (1, 2, 5, 9, 10, 11, 14, 30)] + ["", None, "...", "Été à"]
    texts = [" ".join(rng.choice(words) for _ in range(60)) for _ in range(20)]
    texts += [f"head-{items[7]}, tail", items[6].upper(), items[5] + " " + items[7], items[3], "t1", "", None, "été à t1"]
    bench = spark.createDataFrame([(i if i != 2 else None, t) for i, t in enumerate(items)], "item_id long, text string")
    got = winnowing.contamination(docs(spark, texts), bench, block_words=block_words).orderBy("doc_id").collect()
    want = winnowing.reference_contamination(texts, [(str(i) if i != 2 else "", t) for i, t in enumerate(items)])
    assert [(r.n_words, r.n_hit, r.n_items, r.items_sha256) for r in got] == want
    assert all(r.contaminated == (r.n_hit > 0) for r in got)


def test_winnowing_empty_tables(spark):
    bench = spark.createDataFrame([], "item_id long, text string")
    assert [r.n_hit for r in winnowing.contamination(docs(spark, ["a b"]), bench).collect()] == [0]
    assert winnowing.contamination(docs(spark, []), bench).count() == 0


def reference_base(text):
    out = [("email", m.start(), m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    out += [("ip", m.start(), m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(x) <= 255 for x in m.group().split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        d = re.sub("[^0-9]", "", m.group())
        if 16 <= len(d) <= 19 and pii_skipchain.luhn(d):
            out.append(("card", m.start(), m.end()))
    for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text):
        if 8 <= len(re.sub("[^0-9]", "", m.group())) <= 15:
            out.append(("phone", m.start(), m.end()))
    return out


def test_base_spans_equal_the_patterns():
    rng = random.Random(1)
    for _ in range(5000):
        text = "".join(rng.choice("a.@+-0123 (4)%_é5") for _ in range(rng.randint(0, 40)))
        assert pii_skipchain.base_spans(text) == reference_base(text)


def test_pii_report(spark):
    texts = ["mail a.b@c.example.com x", "é +1 (555) 555-0100 4111 1111 1111 1111", "10.0.0.1 300.1.1.1", "", None, "no data here", "call +1 (269) 555-3296 4524132264652876 now", "+1 (314) 555-6532 later 555-6532", "x" * 50_000 + " 1.2.3.4"]
    rows = pii_skipchain.pii_report(docs(spark, texts)).orderBy("doc_id").collect()
    for r, t in zip(rows, texts, strict=True):
        base = ",".join(f"{k}:{a}:{b}" for k, a, b in reference_base(t or ""))
        assert r.base_sha256 == hashlib.sha256(base.encode()).hexdigest()
        assert set(filter(None, base.split(","))) <= set(r.spans.split(","))
    assert "card:23:39" in rows[6].spans and "phone:5:22" in rows[6].spans  # the base pattern misses both
    assert "phone:24:32" in rows[7].spans  # a skip edge to the full mention
    assert rows[5].spans == ""
    assert pii_skipchain.redacted("a b@c.de f", [("email", 2, 8, True)]) == "a <email> f"


def test_marginals_do_not_depend_on_the_chunk():
    w = pii_skipchain.train()
    texts = ["call 555-6532 and +1 (314) 555-6532", "12.5.2020 a@b", "7 8 9 10.1.1.1"]
    together = pii_skipchain.find_spans(texts, w)
    assert together == [pii_skipchain.find_spans([t], w)[0] for t in texts]


def test_licenses_equal_all_comparisons(spark):
    texts = [
        "Released under the MIT License.\nmore", "the mit license mit LICENSE, Apache-License", "Licensed under CC BY-NC 4.0", "general public\nlicense", "", None, "...",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documents", "mit licenses", "License MIT the under released", "x " * 20_000 + "mit license",
    ]
    got = license_scan.scan_licenses(docs(spark, texts)).orderBy("doc_id").collect()
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    for r, t in zip(got, texts, strict=True):
        w = word.findall((t or "").lower())
        at = {}
        for p, label in license_scan.PHRASES.items():
            q = p.split(" ")
            for i in range(len(w)):
                if w[i : i + len(q)] == q:
                    at[i] = label
        labels, best = set(at.values()), 0.0
        for line in (t or "").lower().split("\n"):
            own = set(word.findall(line))
            for label, text in license_scan.TEMPLATES:
                tw = license_scan.template_words(text)
                share = len(own & set(tw)) / len(tw)
                if len(own & set(tw)) * 10 >= len(tw) * 9:
                    labels.add(label)
                    best = max(best, share)
        assert (r.n_words, r.n_base, r.first_word, r.last_word) == (len(w), len(at), min(at, default=None), max(at, default=None))
        assert r.base_labels == ",".join(sorted(set(at.values()))) and r.labels == ",".join(sorted(labels))
        assert r.score == pytest.approx(1.0 if at else best)
    assert license_scan.scan_licenses(docs(spark, [])).count() == 0
    with pytest.raises(ValueError):
        license_scan.scan_licenses(docs(spark, ["a"]), phrases={"a b a": "x"})


def test_url_rules_equal_brute_force(spark):
    rng = random.Random(2)
    hosts = ["org", "example.org", "www.example.org", "a.b.example.org", "com", "x.com", "notorg", "example.orgs", "ORG", ".org", "", "example.org.", "deep.x.com"]
    paths = ["", "/", "/es/", "/es", "/en/1", "/en/12/x", "/fr/a", "/de/", "/De/", "/es/é?x=/de/", "?q=/fr/"]
    urls = [rng.choice(["http://", "https://", "", "a://b://"]) + rng.choice(hosts) + rng.choice(paths) + rng.choice(["", "#f", "?a=b"]) for _ in range(400)] + [None, "", "://", "x"]
    rules = [("allow", "org", "/"), ("block", "example.org", "/es/"), ("block", "example.org", "/en/1"), ("allow", "com", "/fr/"), ("block", "com", "/de/"), ("block", "b.example.org", "/e"), ("allow", "example.org", "/en/12")]
    pages = spark.createDataFrame([(i, u, "h") for i, u in enumerate(urls)] + [(0, urls[0], "again")], "page_id long, url string, host string")
    got = url_rules.apply_url_rules(pages, rules).collect()
    assert len(got) == len(urls) + 1
    for r in got:
        u = urls[r.page_id] or ""
        rest = u.split("://", 1)[1] if "://" in u else ""
        host = re.match(r"[^/?#]*", rest).group()
        path = re.match(r"[^?#]*", rest[len(host) :]).group()
        host = re.sub("[A-Z]", lambda m: m.group().lower(), host)
        fits = [(len(h + p), len(h), h + p, v) for v, h, p in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
        best = max(fits, default=(0, 0, None, "allow"))
        assert (r.host, r.path, r.rule, r.verdict) == (host, path, best[2], best[3]), u
    assert url_rules.apply_url_rules(pages.limit(0), rules).count() == 0
    assert {r.verdict for r in url_rules.apply_url_rules(pages, []).collect()} == {"allow"}


def test_rows_of_one_id_unite_their_classes(spark):
    from bitsim.llm import near_dedup

    one, two = " ".join(f"a{i}" for i in range(30)), " ".join(f"b{i}" for i in range(30))
    rows = [(3, one), (5, one), (5, two), (7, two), (8, "else where " * 9), (9, ""), (9, one), (None, one)]
    found = near_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), k=4)
    assert sorted({(r.doc_id, r.component_id, r.kept) for r in found.where("doc_id is not null").collect()}) == [(3, 3, True), (5, 3, False), (7, 3, False), (8, 8, True), (9, 3, False)]
    rows = [(3, one), (7, one), (7, two), (9, two), (3, "third " + two), (4, two)]
    found = near_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), k=4)
    assert {(r.doc_id, r.component_id) for r in found.collect()} == {(3, 3), (7, 3), (9, 3), (4, 3)}


def test_hot_key_in_tiles(spark, monkeypatch):
    """A group of texts that share most words but are not linked, over many tiles, against all pairs."""
    import random

    from bitsim.llm import near_dedup

    monkeypatch.setattr(near_dedup, "TILE", 4)
    rng = random.Random(4)
    base = [f"w{i}" for i in range(120)]
    rows = []
    for i in range(60):
        words = list(base)
        for at in rng.sample(range(120), rng.choice((2, 4, 6, 8))):
            words[at] = f"x{rng.randrange(10**6)}"
        rows.append((i, " ".join(words)))
    sets = {i: {tuple(t.split()[j : j + 4]) for j in range(117)} for i, t in rows}
    parent = {i: i for i in sets}

    def find(a):
        while parent[a] != a:
            a = parent[a]
        return a

    for a in sets:
        for b in sets:
            if a < b and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                parent[y] = x
    found = near_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string").repartition(3), k=4)
    assert {r.doc_id: r.component_id for r in found.collect()} == {i: find(i) for i in sets}


def test_no_machine_local_folder_on_a_cluster(spark, monkeypatch):
    from types import SimpleNamespace

    from bitsim.llm import common

    conf = SimpleNamespace(get=lambda *a: None)
    for master in ("spark://host:7077", "yarn", "local-cluster[2,1,512]"):
        session = SimpleNamespace(conf=conf, sparkContext=SimpleNamespace(getCheckpointDir=lambda: None, master=master))
        with pytest.raises(ValueError):
            common.shared_dir(session)
