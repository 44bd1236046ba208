"""Operators with fixed answers against their plain versions, on the given tables and on awkward rows."""

import hashlib
import random
import zlib

import pytest
from pyspark.sql import functions as F

from novelscan.llm import decontamination, licenses, packing, pii, queries, rules, simhash, token_orc, tokens

from . import brute

SF = "/root/testdata/sf0.001"
ODD = [
    (None, None), (1, None), (2, ""), (3, " \n\t "), (4, "one"), (5, "ein ß Wort\nein ß Wort\n"), (5, "ein ß Wort\nein ß Wort\n"),
    (6, "a b c d e f g h " * 30), (7, "x" * 5000), (8, "Ä" * 40 + " " + "é" * 60 + " 中文 \x1c\x85 y"), (9, "the " * 3000),
    (10, "mail a@b.com_c@d.e.f, 1.2.3.4 300.1.1.1 +1 (974) 555-3436 4111 1111 1111 1111 +12345 a@@b.c 10.0.0.256.7"),
    (11, "MIT License mit license, apache-license GNU General Public License v3"), (12, "#|$% <b> & *"), (13, "\n".join(["same line here now"] * 40)),
]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame([(i, t, "h", "x", "y") for i, t in ODD], "doc_id long, text string, source string, score string, spans string")


@pytest.fixture(scope="module")
def docs(spark):
    return [(r.doc_id, r.text) for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]


def rows(df):
    return sorted((tuple(r) for r in df.collect()), key=repr)


def test_winnowing(spark, docs):
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    want = []
    for i, t in docs:
        n, hit, found = brute.contamination(t, items)
        want.append((i, n, hit, len(found), hashlib.sha256(",".join(found).encode()).hexdigest(), hit > 0))
    got = rows(queries.op1_winnowing(spark, SF))
    assert got == sorted(want, key=repr)
    assert any(r[5] for r in got)


@pytest.mark.parametrize("block", [1 << 20, 60])
def test_winnowing_awkward(spark, odd, block):
    items = [(1, "the the the the the the the the the the the"), (2, "mit license"), (2, "one"), (3, ""), (4, None), (None, "one"), (7, "b c d e f g h a b c d")]
    bench = spark.createDataFrame(items, "item_id int, text string")
    got = decontamination.contamination_digest(decontamination.find_contamination(odd, bench, block_bytes=block))
    want = []
    for i, t in ODD:
        n, hit, found = brute.contamination(t, [x for x in items if x[0] is not None])
        want.append((i, n, hit, len(found), hashlib.sha256(",".join(found).encode()).hexdigest(), hit > 0))
    assert rows(got) == sorted(want, key=repr)
    clean = decontamination.drop_contaminated(odd, bench, block_bytes=block)
    assert clean.columns == odd.columns and clean.count() == sum(not w[5] for w in want)


def test_random_windows(spark):
    rng = random.Random(3)
    make = lambda n: " ".join(rng.choice("ab") for _ in range(n))
    items = [(k, make(rng.choice([3, 10, 12, 25]))) for k in range(12)]
    texts = [(k, make(rng.randint(0, 400))) for k in range(30)]
    got = decontamination.contamination_digest(decontamination.find_contamination(
        spark.createDataFrame(texts, "doc_id long, text string"), spark.createDataFrame(items, "item_id int, text string")))
    assert sorted((r.doc_id, r.n_hit, r.n_items) for r in got.collect()) == [(i, (b := brute.contamination(t, items))[1], len(b[2])) for i, t in texts]


def test_base_pii(spark, docs):
    fuzz = random.Random(1)
    texts = [t for _, t in ODD + docs] + ["".join(fuzz.choice(["1", "25", ".", " ", "-", "+", "(", ")", "@", "a", "b-", "_", "x.y"]) for _ in range(60)) for _ in range(300)]
    for t in texts:
        assert pii.base_spans(t or "") == brute.base_pii(t)


def test_pii_query(spark, odd):
    found = {r.doc_id: r for r in pii.span_digest(pii.find_spans(odd)).where("doc_id is not null").collect()}
    for i, t in ODD:
        if i is not None:
            base = sorted(brute.base_pii(t), key=lambda x: (pii.KINDS.index(x[0]), x[1]))
            told = ",".join(f"{k}:{a}:{b}" for k, a, b in base)
            assert found[i].base_sha256 == hashlib.sha256(told.encode()).hexdigest()
            assert set(filter(None, told.split(","))) <= set(found[i].spans.split(","))
            assert found[i].n_email == sum(x[0] == "email" for x in base)


def test_field_learns():
    field, rng = pii.trained_field(), random.Random(77)
    right = told = true = 0
    for _ in range(120):
        text, spans = pii.example(rng)
        want, got = {(k, a, b) for a, b, k in spans}, set(pii.field_spans(text, field))
        right, told, true = right + len(want & got), told + len(got), true + len(want)
    assert right / told > 0.95 and right / true > 0.95
    assert [x[0] for x in pii.field_spans('so token = "1beb58b8af68854f0e01b4ad40cdbb6ae7f578ae" it', field)] == ["secret"]
    assert pii.field_spans("version 3.0 of 2019-01-02 and 42", field) == []


def test_field_gradient_is_the_slope():
    field, rng = pii.SpanField(), random.Random(4)
    field.weights = __import__("numpy").random.default_rng(0).normal(0, 0.3, field.weights.shape)
    text = 'call +1 (974) 555-3436 now'
    w = pii.Window(text, [m.span() for m in pii._TOKEN.finditer(text)])
    gold = [(*max(w.cands, key=lambda c: c[1] - c[0]), 3)]
    gw, gm, at = field.gradient(w, gold)
    for _ in range(5):
        i, j = rng.randrange(gw.shape[0]), rng.randrange(gw.shape[1])
        field.weights[i, j] += 1e-5
        assert abs((field.gradient(w, gold)[2] - at) / 1e-5 - gw[i, j]) < 1e-3
        field.weights[i, j] -= 1e-5
    field.moves[0, 4] += 1e-5
    assert abs((field.gradient(w, gold)[2] - at) / 1e-5 - gm[0, 4]) < 1e-3


def test_redaction(spark, odd):
    got = {r.doc_id: r.text for r in pii.redact(odd).where("doc_id is not null").collect()}
    assert "<EMAIL>" in got[10] and "<CARD>" in got[10] and got[6] == dict(ODD)[6] and got[1] is None


def test_token_orc(spark, odd, docs, tmp_path):
    enc = tokens.encoder(tokens.vocabulary())
    for df, source in ((spark.read.parquet(f"{SF}/documents.parquet"), docs), (odd.where("doc_id is not null"), [x for x in ODD if x[0] is not None])):
        got = sorted(tuple(r) for r in token_orc.token_ids_round_trip(df).collect())
        at, want = 0, []
        for i, t in sorted(source, key=lambda x: (x[0], len(x[1] or ""))):
            ids = enc.encode_whole(t or "").tolist() + [0]
            want.append((i, at, len(ids), zlib.crc32(b"".join(x.to_bytes(4, "little") for x in ids))))
            at += len(ids)
        assert got == sorted(want)
    path = token_orc.write_token_orc(odd, f"file://{tmp_path}/orc")
    one = token_orc.read_token_orc(spark, path).where("doc_id = 4")
    assert one.count() == 1 and "PushedFilters: [IsNotNull(doc_id), EqualTo(doc_id,4)]" in one._jdf.queryExecution().toString()
    assert token_orc.token_ids_round_trip(odd.limit(0)).count() == 0


def test_pieces_join_up():
    import pyarrow as pa

    from novelscan.llm import textbytes as tb
    rng, enc = random.Random(1), tokens.encoder(tokens.vocabulary())
    marks = ["a", "b", " ", "  ", "\n", "\t", "é", "'s", "'", "1", "22", ",", "!", "\x1c", "\x85", "　", "中", "😀", "<|endoftext|>", "ß"]
    texts = ["".join(rng.choice(marks) for _ in range(rng.randint(0, 40))) for _ in range(1500)] + [None]
    for lo, _, part in tb.slices(pa.array(texts)):
        ids, first = enc.encode(part)
        for i in range(part.n):
            assert ids[first[i] : first[i + 1]].tolist() == enc.encode_whole(texts[lo + i] or "").tolist() + [0]


def test_licenses(spark, odd, docs):
    for df, source in ((odd, ODD), (spark.read.parquet(f"{SF}/documents.parquet"), docs)):
        got = sorted(((r.doc_id, r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) for r in licenses.license_digest(licenses.scan(df)).collect()), key=repr)
        want = []
        for i, t in source:
            n, f = brute.base_licenses(t)
            at = [w for w, _ in f]
            want.append((i, n, len(f), min(at, default=None), max(at, default=None), ",".join(sorted({x for _, x in f}))))
        assert got == sorted(want, key=repr)


def test_license_rules():
    s = licenses.Scanner()
    assert len(s.rules) > 200

    def label(text):
        w = brute.WORD.findall(brute.lower(text))
        return [x[4] for x in licenses.resolve(s.detect(w, 0, {x for x in w if x in s.by_word}))]

    assert label("Licensed under CC BY-NC 4.0.") == ["cc-by-nc-4.0"]
    assert label("This work is licensed under the GNU General Public License, version 3.") == ["gpl-3.0"]
    assert label("SPDX-License-Identifier: BSD-3-Clause") == ["bsd-3-clause"]
    assert label("Mozilla Public License 2.0 and the MIT License") == ["mpl-2.0", "mit"]
    assert label("nothing here") == []


def test_fingerprints_and_groups(spark, odd, docs):
    for df, source in ((odd.where("doc_id is not null"), [x for x in ODD if x[0] is not None]), (spark.read.parquet(f"{SF}/documents.parquet"), docs)):
        fps = {i: brute.fingerprint(t) for i, t in source}
        want = brute.groups(fps)
        got = simhash.near_duplicate_groups(df).collect()
        assert len(got) == len(source)
        for r in got:
            assert r.fp & (1 << 64) - 1 == fps[r.doc_id] and r.component_id == want[r.doc_id]


def test_covering_finds_all_links(spark):
    rng = random.Random(8)
    base = [rng.getrandbits(64) for _ in range(12)] + [0, (1 << 64) - 1]
    values = set(base)
    for b in base:
        for _ in range(25):
            x = b
            for _ in range(rng.randint(1, 6)):
                x ^= 1 << rng.randrange(64)
            values.add(x)
    signed = [v - (1 << 64) if v >> 63 else v for v in values]
    got = {(r.a, r.b) for r in simhash.links(spark.createDataFrame([(v,) for v in signed], "fp long")).collect()}
    want = {(a, b) for a in signed for b in signed if a < b and ((a ^ b) & (1 << 64) - 1).bit_count() <= 3}
    assert got == want and len(want) > 50


def test_components_of_a_long_chain(spark):
    nodes = spark.range(300).select(F.col("id").alias("fp"))
    edges = spark.range(299).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b")).where("a <> 150")
    got = {r.node: r.root for r in simhash.components(nodes, edges).collect()}
    assert got == {k: 0 if k <= 150 else 151 for k in range(300)}


def test_packing(spark, odd, docs):
    enc = tokens.encoder(tokens.vocabulary())
    for df, source in ((odd, ODD), (spark.read.parquet(f"{SF}/documents.parquet"), docs)):
        got = packing.pack(df).collect()
        lens = sorted(len(enc.encode_whole(t or "")) + 1 for _, t in source)
        assert sum(r.length for r in got) == sum(lens) and max(r.length for r in got) <= 2048
        bins = {}
        for r in got:
            bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
        for parts in bins.values():
            at = 0
            for o, n in sorted(parts):
                assert o == at
                at += n
            assert at <= 2048
        assert len(bins) <= -(-sum(lens) // 2048) * 1.1 + 2
    by_doc = {}
    for r in got:
        by_doc.setdefault(r.doc_id, []).append(r)
    for i, t in docs:
        ids = enc.encode_whole(t).tolist() + [0]
        parts = sorted(by_doc[i], key=lambda r: r.piece)
        assert [p.piece for p in parts] == list(range(len(parts))) and sum(p.length for p in parts) == len(ids)
        for p in parts:
            assert p.ids_crc32 == zlib.crc32(b"".join(x.to_bytes(4, "little") for x in ids[p.start : p.start + p.length]))


def test_plan_is_best_fit():
    rng = random.Random(2)
    for _ in range(30):
        hist = {rng.randint(1, 100): rng.randint(1, 9) for _ in range(12)}
        slots, free = packing.plan_slots(hist, 100), []
        for length in sorted(hist, reverse=True):
            for _ in range(hist[length]):
                fit = [f for f in free if f >= length]
                if fit:
                    free[free.index(min(fit))] -= length
                else:
                    free.append(100 - length)
        used = {s for _, a, b, each, first, _ in slots for s in range(first, first + (b - a + 1) // each)}
        assert len(used) == len(free)
        for length, n in hist.items():
            assert sorted(x for s in slots if s[0] == length for x in range(s[1], s[2] + 1)) == list(range(n))


def test_line_frequency_base(spark, odd, docs):
    for df, source in ((odd, ODD), (spark.read.parquet(f"{SF}/documents.parquet"), docs)):
        got = sorted(((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in rules.judge(df).collect()), key=repr)
        assert got == sorted(((i, *brute.measures(t)) for i, t in source), key=repr)
        assert not any(r.base_failed and r.kept for r in rules.judge(df).collect())


def test_line_frequency_method(spark):
    own = lambda k: " ".join(chr(97 + j) + str(k).translate(str.maketrans("0123456789", "abcdefghij")) for j in range(25))
    nav = "home about contact and all the other pages of this site"
    data = [(k, f"{nav}\n{own(k)}", "a") for k in range(30)] + [(100 + k, "\n".join([nav + " " * k, "tiny rest", f"r{k}"] + [nav] * 2), "a") for k in range(3)]
    data += [(200 + k, own("copy"), "a") for k in range(40)] + [(300, f"{nav}\n{own('b')}", "b")] + [(400, f"{nav}\n{own('n')}", None)] + [(0, f"{nav}\n{own(0)}", "a")]
    got = {r.doc_id: r for r in rules.judge(spark.createDataFrame(data, "doc_id long, text string, source string")).collect()}
    assert all(got[k].kept and got[k].n_removed_words == 11 for k in range(30))
    assert not any(got[100 + k].kept for k in range(3))
    assert all(got[200 + k].kept and got[200 + k].n_removed_words == 0 for k in range(40))
    assert got[300].n_removed_words == 0 and got[400].kept


@pytest.mark.parametrize("size,often,once_in_common", [(8, 6, True), (8, 4, False), (600, 25, True), (600, 19, False)])
def test_common_lines_at_every_host_size(spark, size, often, once_in_common):
    own = lambda k: " ".join(f"{chr(97 + j)}{chr(97 + k // 26)}{chr(97 + k % 26)}" for j in range(25))
    data = [(k, own(k) + ("\nshare this page" if k < often else ""), "a") for k in range(size)]
    got = rules.judge(spark.createDataFrame(data, "doc_id long, text string, source string"))
    assert {r.doc_id for r in got.collect() if r.n_removed_words} == (set(range(often)) if once_in_common else set())


def test_common_lines_are_taken_out(spark):
    nav = "Home  page 12"
    data = [(k, f"{nav}\nown line {chr(97 + k)}\n\nhome page 7 \nend", "a") for k in range(6)] + [(1, f"{nav}\nown line b\n\nhome page 7 \nend", "a"), (None, nav, "a"), (9, f"{nav}\nx", "b"), (10, None, "a")]
    df = spark.createDataFrame([(i, t, h, 5) for i, t, h in data], "doc_id long, text string, source string, extra int")
    got = rules.without_common_lines(df, least_docs=6, least_shared=6)
    assert got.columns == df.columns + ["n_removed_words"]
    # "end" is in six texts of the host, too
    want = [(k, f"own line {chr(97 + k)}\n", "a", 5, 7) for k in [*range(6), 1]] + [(None, "", "a", 5, 3), (9, f"{nav}\nx", "b", 5, 0), (10, None, "a", 5, 0)]
    assert rows(got) == sorted(want, key=repr)


def test_empty_tables(spark):
    empty = spark.createDataFrame([], "doc_id long, text string, source string, lang string, n_chars long")
    bench = spark.createDataFrame([], "item_id int, text string")
    for df in (
        decontamination.find_contamination(empty, bench), pii.find_spans(empty), licenses.scan(empty), simhash.near_duplicate_groups(empty),
        packing.pack(empty), rules.judge(empty), pii.redact(empty), simhash.keep_one_of_each(empty)):
        assert df.count() == 0
