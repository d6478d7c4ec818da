"""Licence notices in blocks of consecutive words: wrapped, inside long lines, and scattered words."""

import random
import re

import pytest

from bitsim.llm import license_scan

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
MPL = "This Source Code Form is subject to the terms of the Mozilla Public\nLicense, v. 2.0."
MIT = "Permission is hereby granted, free of charge, to any person obtaining a copy\nof this software and associated documentation files"
BSD = "Redistribution and use in source and binary forms, with or without\nmodification, are permitted provided that the following conditions\nare met:"


def brute_force(text):
    w, found, best = WORD.findall(text.lower()), set(), 0.0
    for label, t in license_scan.TEMPLATES:
        own, n = set(license_scan.template_words(t)), 2 * len(WORD.findall(t.lower()))
        most = max((len(own & set(w[i : i + n])) for i in range(len(w))), default=0)
        if most * 10 >= len(own) * 9:
            found.add(label)
            best = max(best, most / len(own))
    return ",".join(sorted(found)), best


def scanned(spark, texts):
    rows = license_scan.scan_licenses(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).orderBy("doc_id").collect()
    return [(r.labels, r.score) for r in rows]


def test_wrapped_notices_have_their_label(spark):
    commented = [t.replace("\n", "\n * ") for t in (MPL, MIT, BSD)]
    pad = "filler " * 7001
    assert scanned(spark, [MPL, MIT, BSD, *commented, pad + MPL + " " + pad]) == [("mpl", 1.0), ("mit", 1.0), ("bsd", 1.0)] * 2 + [("mpl", 1.0)]


def test_scattered_words_are_no_notice(spark):
    filler = ["filler"] * 20_000
    for i, w in enumerate("Licensed under CC BY NC 4 0 Redistribution and use in source binary forms with or without modification are permitted provided that".split()):
        filler[i * 700] = w
    assert scanned(spark, [" ".join(filler)]) == [("", 0.0)]


def test_blocks_equal_brute_force(spark):
    rng, texts = random.Random(5), []
    for _ in range(150):
        words = ["filler"] * rng.randint(0, 40)
        for _ in range(rng.randint(1, 2)):
            for w in WORD.findall(rng.choice(license_scan.TEMPLATES)[1].lower()):
                words += ["x"] * rng.choice((0, 0, 0, 1, 1, 2, 4)) + [w] * (rng.random() > 0.04)
        texts.append("".join(w + rng.choice(" \n") for w in words))
    # base phrases of two or three words are found beside the blocks
    texts = [t for t in texts if not any(p in " ".join(t.split()) for p in license_scan.PHRASES)]
    want = [brute_force(t) for t in texts]
    assert len({w for w, _ in want}) > 4 and any(not w for w, _ in want)
    for got, (labels, score) in zip(scanned(spark, texts), want, strict=True):
        assert got == (labels, pytest.approx(score))
