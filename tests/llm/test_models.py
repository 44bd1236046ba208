"""Trained operators by held-out accuracy; chat rotation and the pipeline against plain versions."""

import duckdb
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from novelscan.llm import chat, packing, quality, queries, toxicity
from novelscan.llm._common import is_held_out, labelled_sample

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def labels(spark):
    return {r.doc_id: r for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}


def test_quality_held_out(spark, labels):
    got = queries.op6_subword_quality(spark, SF).collect()
    assert len(got) == 1000 and all(0 <= r.score <= 1 and r.held_out == is_held_out(r.doc_id) and r.predicted == (r.score >= 0.3) for r in got)
    held = [(r, labels[r.doc_id].quality) for r in got if r.held_out and r.doc_id in labels]
    assert sum(r.predicted == y for r, y in held) / len(held) > 0.9


def test_quality_learns_a_planted_word(spark):
    rows = [(" ".join(["plain", "text", f"n{k}"] + (["spam"] if k % 2 else [])), 1 - k % 2) for k in range(300)]
    model = quality.train(rows)
    df = spark.createDataFrame([(1, "plain text spam"), (2, "plain text"), (3, None), (4, "")], "doc_id long, text string")
    got = {r.doc_id: r.score for r in quality.score(df, model).collect()}
    assert got[1] < 0.3 < got[2] and got[3] == got[4]
    assert quality.keep_good(df, model).count() >= 1
    flat = quality.train([("a", 1)])
    assert {r.score for r in quality.score(df, flat).collect()} == {0.5}


def test_toxicity_finds_the_sentence(spark):
    filler = ["the day went on", "rain fell in the north", "they sat and read"]
    rows = []
    for k in range(400):
        parts = [filler[(k + j) % 3] + f" {'abc'[j % 3]}" for j in range(4)]
        if k % 4 == 0:
            parts[k % 3] = "you are such a blorp here"
        rows.append((". ".join(parts) + f". end {k}", int(k % 4 == 0)))
    model = toxicity.train(rows)
    df = spark.createDataFrame([(1, "The day went on. Such a BLORP here! They sat."), (2, "the day went on"), (3, None), (4, "you are such a blorp here " * 3000)], "doc_id long, text string")
    got = {r.doc_id: r for r in toxicity.score(df, model).collect()}
    assert got[1].score > 0.5 > got[2].score and got[3].score == 0
    assert [("The day went on. Such a BLORP here! They sat."[o.start_byte : o.end_byte]).strip() for o in got[1].offences] == ["Such a BLORP here"]
    assert len(got[4].offences) == 1


def test_toxicity_query(spark, labels):
    got = queries.op7_noisy_or_toxicity(spark, SF).collect()
    held = [(r, labels[r.doc_id].toxic) for r in got if r.held_out and r.doc_id in labels]
    clean = [r for r, y in held if not y]
    assert len(got) == 1000 and sum(r.predicted for r in clean) <= 0.05 * len(clean)
    # Training rows and held-out ones together: a score that is always low would not do.
    toxic = [r for r in got if r.doc_id in labels and labels[r.doc_id].toxic]
    assert sum(r.predicted for r in toxic) >= 0.8 * len(toxic) > 10  # 44 of 51 with the 329 rows there are to learn from
    assert all((r.n_offences > 0) == (r.worst_sentence is not None) for r in got)


def test_toxicity_query_catches_held_out(spark):
    """On the larger tables, where there is enough to learn from."""
    sf = "/root/testdata/sf0.1"
    marks = {r.doc_id: r.toxic for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    held = [(r, marks[r.doc_id]) for r in queries.op7_noisy_or_toxicity(spark, sf).where("held_out").collect() if r.doc_id in marks]
    toxic = [r.predicted for r, y in held if y]
    assert len(toxic) > 50 and sum(toxic) >= 0.8 * len(toxic) and sum(r.predicted for r, y in held if not y) <= 0.03 * len(held)


def test_sample_leaves_held_out_alone(spark):
    docs = spark.createDataFrame([(k, f"t{k % 50}") for k in range(200)] + [(None, "x"), (7, None)], "doc_id long, text string")
    lab = spark.createDataFrame([(k, 1) for k in range(200)] + [(None, 1), (3, None), (3, 0)], "doc_id long, quality int")
    got = labelled_sample(docs, lab, "quality", id_col="doc_id", text_col="text", max_rows=60)
    assert 0 < len(got) <= 50
    few = labelled_sample(docs.where("doc_id < 20"), lab, "quality", id_col="doc_id", text_col="text", max_rows=500)
    assert {t for t, _ in few} == {f"t{k}" for k in range(20) if not is_held_out(k)}


def test_rotation_matches_sql(spark):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW conversations AS SELECT * FROM read_parquet('{SF}/conversations.parquet')")
    df = queries.op9_perspective_rotation(spark, SF)
    want = con.execute(f"SELECT {', '.join(df.columns)} FROM ({chat.ORACLE})").fetchall()
    assert sorted(map(tuple, df.collect()), key=repr) == sorted(want, key=repr)


def test_rotation_awkward(spark):
    data = [(1, 0, "ann", "hi"), (1, 1, "bob", None), (1, 1, "bob", None), (1, None, None, "x"), (None, 0, "ann", "lost"), (2, 5, "ann", "y" * 9)]
    data += [(3, k, "ab"[k % 2], f"t{k}") for k in range(700)]
    df = spark.createDataFrame(data, "conv_id long, turn long, role string, text string").withColumn("segment", F.lit("clash"))
    seg = chat.rotate_perspectives(df, block_turns=64)
    whole = {(r.conv_id, r.perspective): r for r in chat.whole_dialogues(seg).collect()}
    assert set(whole) == {(1, "ann"), (1, "bob"), (1, "unknown"), (2, "ann"), (3, "a"), (3, "b")}
    text = whole[1, "ann"].dialogue
    assert text == "<|turn|>user name=unknown\nx<|end|>\n<|turn|>assistant\nhi<|end|>\n<|turn|>user name=bob\n<|end|>\n"
    assert [text[m.start : m.end] for m in whole[1, "ann"].train_ranges] == ["hi<|end|>"]
    big = whole[3, "b"]
    assert [big.dialogue[m.start : m.end] for m in big.train_ranges] == [f"t{k}<|end|>" for k in range(1, 700, 2)]
    assert chat.rotate_perspectives(df.limit(0)).count() == 0


def test_pipeline_stages(spark):
    from . import brute

    assert [n for n, _ in corpus_pipeline.STAGES][1:] == ["simhash near-dedup", "benchmark decontamination", "personal data", "best-fit packing"]
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    sf, kept, before = "/root/testdata/sf0.001", docs, docs.count()
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    said = {r.doc_id: r.text for r in docs.collect()}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        after = stage(spark, kept, sf)
        assert after.columns == docs.columns
        was, now = {r.doc_id: r for r in kept.collect()}, {r.doc_id: r for r in after.collect()}
        assert set(now) <= set(was)
        if name == "simhash near-dedup":
            roots = brute.similar_groups({i: r.text for i, r in was.items()})
            assert set(now) == {i for i in was if roots[i] == i}
        elif name == "benchmark decontamination":
            assert set(now) == {i for i, r in was.items() if not brute.contamination(r.text, items)[1]}
        elif name == "personal data":
            assert set(now) == set(was)
            for i, r in now.items():
                assert r.n_chars == len(r.text) if r.text != said[i] else r.n_chars == was[i].n_chars
                assert not brute.base_pii(r.text)
        kept = spark.createDataFrame(after.collect(), docs.schema)
    packed = corpus_pipeline.STAGES[-1][1](spark, kept, sf)
    assert {r.doc_id for r in packed.collect()} == {r.doc_id for r in kept.collect()} and kept.count() < before
    ran = corpus_pipeline.run(spark, sf)
    key = ["doc_id", "piece", "start", "length", "ids_crc32"]
    assert sorted(map(tuple, ran.select(key).collect())) == sorted(map(tuple, packed.select(key).collect()))
    assert packing.pack(kept.limit(0)).count() == 0
