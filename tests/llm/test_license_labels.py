"""Licence labels: every family and version, every body signature, identifier lists, suppression by brute force."""

import random
import re
import time

import pytest

from novelscan.llm import license_texts, licenses

from . import brute


@pytest.fixture(scope="module")
def scanner():
    return licenses.Scanner()


def labels(scanner, text):
    w = brute.WORD.findall(brute.lower(text))
    near = {x for x in w if x in scanner.by_word}
    return [x[4] for x in licenses.resolve(scanner.detect(w, 0, near))]


def simplest(pattern):
    """The shortest text of a regular expression's first branches."""
    parser = re._parser

    def text(parsed):
        out = ""
        for op, arg in parsed:
            name = str(op)
            if name == "LITERAL":
                out += chr(arg)
            elif name == "IN":
                kind, value = arg[0]
                out += chr(value) if str(kind) == "LITERAL" else "w" if str(kind) == "CATEGORY" else chr(value[0])
            elif name == "SUBPATTERN":
                out += text(arg[3])
            elif name in ("MAX_REPEAT", "MIN_REPEAT"):
                out += text(arg[2]) * arg[0]
            elif name == "BRANCH":
                out += text(arg[1][0])
            elif name == "ASSERT":
                out += text(arg[1])
            elif name == "ANY":
                out += " "
        return out

    return " ".join(text(parser.parse(pattern)).split())


NAMES = {stem: simplest(name) for stem, name, _, _ in licenses.FAMILIES}


@pytest.mark.parametrize("stem,versions", [(f[0], f[3]) for f in licenses.FAMILIES if f[3] != ("",)])
def test_every_version_is_told_apart(scanner, stem, versions):
    name = NAMES[stem]
    for v in versions:
        for said in (f"SPDX-License-Identifier: {name.replace(' ', '-')}-{v}", f"licensed under the {name} license, version {v}.", f"{name} license v{v}", f"see {name} {v}; then"):
            assert labels(scanner, said) == [f"{stem}-{v}"], said
        if v.endswith(".0"):
            assert labels(scanner, f"released under the {name} license version {v[:-2]}") == [f"{stem}-{v}"]


@pytest.mark.parametrize("stem", [f[0] for f in licenses.FAMILIES if f[3] == ("",)])
def test_every_plain_family(scanner, stem):
    assert labels(scanner, f"released under the {NAMES[stem]} license here") == [stem]


def test_signatures(scanner):
    assert len(license_texts.SIGNATURES) >= 60 and len(scanner.rules) > 500
    for label, keyword, pattern in license_texts.SIGNATURES:
        said = simplest(pattern)
        assert keyword in said.split(), (label, keyword, said)
        assert label in labels(scanner, f"so then {said} and on"), (label, said)


def test_signatures_in_a_long_text(spark):
    """The keyword's stretch holds the whole sentence."""
    rows = [(k, "word " * 300 + simplest(p) + " tail" * 300) for k, (_, _, p) in enumerate(license_texts.SIGNATURES)]
    found = licenses.scan(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    lost = [license_texts.SIGNATURES[r.doc_id][:2] for r in found if license_texts.SIGNATURES[r.doc_id][0] not in {d.label for d in r.detections}]
    assert not lost


def test_identifier_lists(scanner):
    assert set(labels(scanner, "SPDX-License-Identifier: Apache-2.0 OR MIT")) == {"apache-2.0", "mit"}
    assert set(labels(scanner, "SPDX-License-Identifier: MIT OR GPL-2.0-only OR BSD-3-Clause")) == {"mit", "gpl-2.0", "bsd-3-clause"}
    assert set(labels(scanner, "// SPDX-License-Identifier: LGPL-2.1-or-later AND MPL-1.1")) == {"lgpl-2.1", "mpl-1.1"}


def test_bodies(scanner):
    mit = ("Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), "
           "to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell "
           "copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:")
    assert set(labels(scanner, mit)) == {"mit"}
    bsd = ("Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: "
           "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software")
    assert set(labels(scanner, bsd)) == {"bsd", "bsd-3-clause"}
    isc = "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted"
    assert labels(scanner, isc + ", provided that the above copyright notice and this permission notice appear in all copies.") == ["isc"]
    assert labels(scanner, isc + ". THE SOFTWARE IS PROVIDED") == ["0bsd"]


def test_suppression_equals_brute_force():
    rng = random.Random(5)
    for _ in range(300):
        found = [(a := rng.randint(0, 12), a + rng.randint(0, 5), k, rng.choice([1.0, 2.0, 2.5]), "x", 0.5) for k in range(rng.randint(0, 14))]
        inside = lambda x, y: y[0] <= x[0] and x[1] <= y[1]
        over = lambda y, x: y[3] > x[3] or (y[3] == x[3] and ((y[1] - y[0], -y[2]) > (x[1] - x[0], -x[2])))
        want = {x for x in found if not any(y != x and inside(x, y) and over(y, x) for y in found)}
        assert set(licenses.resolve(found)) == want


def test_many_places_in_one_text(scanner):
    at = time.perf_counter()
    found = scanner.detect("under the mit license and gpl 3 here".split() * 80_000, 0, {"mit", "gpl"})
    assert len(found) >= 160_000
    assert len(licenses.resolve(found)) >= 160_000
    assert time.perf_counter() - at < 30
    at = time.perf_counter()
    licenses.resolve(found[:160_000])
    assert time.perf_counter() - at < 5


def test_awkward_rows(spark):
    rows = [(1, None), (None, "MIT License"), (2, ""), (2, "GPL-2.0 " * 50_000), (3, "Apache-2.0\n" * 3)]
    df = spark.createDataFrame([(*r, "clash", 1) for r in rows], "doc_id long, text string, detections string, n_words int")
    got = {(r.doc_id, r.n_words): r.labels for r in licenses.license_digest(licenses.scan(df)).collect()}
    assert got[1, 0] == "" and got[None, 2] == "mit" and got[2, 150_000] == "gpl-2.0" and got[3, 9] == "apache-2.0"
