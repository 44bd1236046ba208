"""Groups at similarity 0.8 of five-word shingles against all pairs."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from novelscan.llm import simhash

from . import brute

RNG = random.Random(12)
VOCABULARY = [f"w{k}" for k in range(4000)]


def prose(n):
    return [RNG.choice(VOCABULARY) for _ in range(n)]


def edited(words, share):
    return [RNG.choice(VOCABULARY) if RNG.random() < share else w for w in words]


def groups(spark, data):
    df = spark.createDataFrame(data, "doc_id long, text string")
    return {r.doc_id: r.component_id for r in simhash.similar_groups(df).collect()}


def test_edited_copies(spark):
    """Copies from nearly equal to well under the limit: of the pairs at 0.8 or more at least 98 in 100 are linked, and no others join."""
    data = []
    for k in range(120):
        base = prose(RNG.randint(30, 300))
        for share in (0.0, 0.005, 0.01, 0.02, 0.03, 0.05):
            data.append((len(data), " ".join(edited(base, share))))
    sets = {i: brute.shingle_set(t) for i, t in data}
    got, want = groups(spark, data), brute.similar_groups(dict(data))
    pairs = [(a, b) for a in sets for b in range(a // 6 * 6, a) if brute.alike(sets[a], sets[b])]
    linked = sum(got[a] == got[b] for a, b in pairs)
    assert len(pairs) > 300 and linked >= 0.98 * len(pairs)
    assert all(want[i] == want[g] for i, g in got.items())


def test_many_copies_of_one_text(spark):
    base = prose(200)
    data = [(k, " ".join(base)) for k in range(50)] + [(100 + k, " ".join(edited(base, 0.012))) for k in range(150)] + [(1000 + k, " ".join(prose(200))) for k in range(60)]
    got, want = groups(spark, data), brute.similar_groups(dict(data))
    alike = sum(got[i] == want[i] for i in got)
    assert alike >= 0.98 * len(data) and all(got[1000 + k] == 1000 + k for k in range(60))


def test_a_passage_that_many_texts_share_joins_none(spark):
    passage = prose(60)
    data = [(k, " ".join(prose(120) + passage + prose(120))) for k in range(150)]
    assert groups(spark, data) == {k: k for k in range(150)}


def test_awkward_texts(spark):
    data = [(5, None), (3, ""), (4, " \n"), (7, "one"), (6, "ONE"), (8, "one two"), (9, "a b c d e"), (10, "A b\tc d e"), (11, "a b c d e f"), (None, "one"), (12, "x " * 5000), (13, "x " * 6000)]
    df = spark.createDataFrame([(*r, 1, 2) for r in data], "doc_id long, text string, node int, _c int")
    got = {(r.doc_id, k): r.component_id for k, r in enumerate(simhash.similar_groups(df).collect())}
    by_id = {i: c for (i, _), c in got.items()}
    assert by_id == {5: 3, 3: 3, 4: 3, 7: 6, 6: 6, None: 6, 8: 8, 9: 9, 10: 9, 11: 11, 12: 12, 13: 12}
    kept = simhash.keep_one_of_each(df)
    assert kept.columns == df.columns and sorted(r.doc_id for r in kept.collect()) == [3, 6, 8, 9, 11, 12]


def test_empty(spark):
    df = spark.createDataFrame([], "doc_id long, text string")
    assert simhash.similar_groups(df).count() == 0 and simhash.keep_one_of_each(df).count() == 0


@pytest.mark.parametrize("least", [0.6, 0.9])
def test_other_similarities(spark, least):
    base = prose(150)
    data = [(k, " ".join(edited(base, 0.01 * k))) for k in range(8)]
    df = spark.createDataFrame(data, "doc_id long, text string")
    got = {r.doc_id: r.component_id for r in simhash.similar_groups(df, similarity=least).collect()}
    want = brute.similar_groups(dict(data), least)
    assert all(want[i] == want[g] for i, g in got.items())


def test_pairs_left_after_the_rounds_are_compared(spark, monkeypatch):
    """One bucket of all texts, most of them unlinked: the few pairs of near copies in it are found after rounds that link little."""
    monkeypatch.setattr(simhash, "band_keys", lambda h, first, bands=simhash.BANDS: np.ones((len(first) - 1, bands), np.uint64))
    monkeypatch.setattr(simhash, "_anchor_candidates", lambda classes, threshold: classes.select(F.col("node").alias("a"), F.col("node").alias("b")).limit(0))
    data = [(k, " ".join(prose(80))) for k in range(80)]
    for k in range(100, 120):
        base = prose(150)
        data += [(2 * k, " ".join(base)), (2 * k + 1, " ".join(base[:-1] + ["other"]))]
    assert groups(spark, data) == {i: i - i % 2 if i >= 200 else i for i, _ in data}


def test_a_set_moves_once_to_a_place(spark):
    """Pairs that hang together are compared in one place: sets are joined with places that ask for them, not with every pair."""
    sets = spark.createDataFrame([(bytes([k]), list(range(k, k + 40))) for k in range(30)], "node binary, shingles array<long>")
    pairs = spark.createDataFrame([(bytes([i]), bytes([j])) for i in range(30) for j in range(i + 1, 30)], "a binary, b binary")
    met = simhash._similar(pairs, sets, 0.8)
    assert "MapInArrow" in met._jdf.queryExecution().toString()
    want = {(bytes([i]), bytes([j])) for i in range(30) for j in range(i + 1, 30) if (40 - (j - i)) / (40 + (j - i)) >= 0.8}
    assert {(bytes(r.a), bytes(r.b)) for r in met.collect()} == want and len(want) > 50


def test_buckets_in_parts(spark, monkeypatch):
    """Buckets with more than a place holds are split; any two parts meet, and no link is lost."""
    base = prose(60)
    data = [(k, " ".join(edited(base, 0.01))) for k in range(60)] + [(100 + k, " ".join(prose(60))) for k in range(20)]
    want = groups(spark, data)
    monkeypatch.setattr(simhash, "PLACE_SHINGLES", 3000)
    members = spark.createDataFrame([(7, bytes([k]), 50) for k in range(40)], "bucket long, node binary, n long")
    places = {}
    for r in simhash._places(members).collect():
        places.setdefault((r.place, r.bucket), set()).add(bytes(r.node))
    assert len(places) > 3 and all(any({bytes([i]), bytes([j])} <= x for x in places.values()) for i in range(40) for j in range(i))
    assert groups(spark, data) == want


def test_filter_lets_all_named_rows_through_and_few_others(spark):
    rows = spark.range(40000).withColumn("x", F.xxhash64("id"))
    kept = simhash._filter(rows.where("id < 2000").select("x"))
    met = [r.id for r in simhash._may_be(rows, F.col("x"), kept).collect()]
    left = [r.id for r in simhash._may_be(rows, F.col("x"), kept, "left_anti").collect()]
    assert {i for i in met if i < 2000} == set(range(2000)) and len(met) < 2000 + 0.02 * 38000
    assert sorted(met + left) == list(range(40000))


def test_texts_of_rows_that_stay_are_not_moved(spark):
    """Without any broadcast of names, too, only rows that the filter lets through are dealt out by a key."""
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        df = spark.createDataFrame([(k, " ".join(prose(40)) if k < 50 else "a copy of one text that goes") for k in range(60)], "doc_id long, text string")
        kept = simhash.keep_one_of_each(df)
        plan = kept._jdf.queryExecution().executedPlan().toString()
        assert sorted(r.doc_id for r in kept.collect()) == list(range(51))
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    stay = plan[plan.index("Union") :]
    stay = stay[: stay.index("SortMergeJoin")]
    assert "BroadcastNestedLoopJoin" in stay and "LeftAnti" in stay and "hashpartitioning" not in stay


def test_a_worker_forgets_its_encoder():
    from novelscan.llm import tokens

    tokens._kept["none"] = object()
    tokens.forget()
    assert not tokens._kept
