"""Repeated ids, clashing columns, odd labels and bounded samples."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from novelscan.llm import chat, decontamination, licenses, packing, pii, quality, simhash, token_orc, tokens, toxicity
from novelscan.llm._common import labelled_sample

A, B, C = "one small text about rain", "another thing entirely, of stone", "the third, on boats and tide"


def kept(spark, data, **columns):
    df = spark.createDataFrame(data, "doc_id long, text string")
    for name, value in columns.items():
        df = df.withColumn(name, F.lit(value))
    out = simhash.keep_one_of_each(df)
    assert out.columns == df.columns
    return sorted(((r.doc_id, r.text) for r in out.collect()), key=repr)


def test_texts_that_share_an_id_all_stay(spark):
    assert kept(spark, [(1, A), (5, A), (5, C), (6, C)]) == [(1, A), (5, C)]


def test_one_of_equal_rows_stays(spark):
    assert kept(spark, [(1, A), (1, A), (1, A), (2, B), (2, B), (3, C)]) == [(1, A), (2, B), (3, C)]


def test_rows_without_an_id(spark):
    got = kept(spark, [(None, A), (None, A), (None, B), (4, B), (None, None), (None, "")])
    assert len(got) == 3 and (None, A) in got and (4, B) in got  # no text and empty text: one group


def test_clashing_columns(spark):
    assert kept(spark, [(1, A), (2, A), (2, A), (3, B)], _gone=1, _h=2, _i=3, _t=4, fp=5, n=6, root=7, stays=8, component_id=9) == [(1, A), (3, B)]


def test_one_row_of_each_group(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "source")
    docs = docs.unionAll(docs.where("doc_id % 3 = 0")).unionAll(docs.where("doc_id % 7 = 0"))
    for groups, out in (
        (simhash.near_duplicate_groups(docs), simhash.keep_one_of_each(docs, similarity=None)), (simhash.similar_groups(docs), simhash.keep_one_of_each(docs))):
        check_groups(groups.select("component_id").distinct().count(), out)


def check_groups(groups, out):
    assert out.count() == groups and out.select("doc_id").distinct().count() == groups


@pytest.mark.parametrize("train", [quality.train, toxicity.train])
def test_other_labels_are_an_error(train):
    with pytest.raises(ValueError, match="0 or 1"):
        train([("a b", 0), ("c d", 1), ("e f", 2)] * 10)


def test_sample_bounds(spark):
    docs = spark.createDataFrame([(1, f"text {k}") for k in range(500)] + [(k, f"t{k} " * k) for k in range(2, 60)], "doc_id long, text string")
    lab = spark.createDataFrame([(k, k % 2) for k in range(1, 60)], "doc_id long, quality int")
    options = dict(id_col="doc_id", text_col="text")
    assert len(labelled_sample(docs, lab, "quality", max_rows=10, **options)) == 10
    few = labelled_sample(docs, lab, "quality", max_rows=1000, max_bytes=400, **options)
    assert few and sum(len(t) for t, _ in few) <= 400
    assert labelled_sample(docs, lab, "quality", max_rows=30, **options) == labelled_sample(docs.repartition(7), lab, "quality", max_rows=30, **options)
    with pytest.raises(ValueError, match="0 or 1"):
        labelled_sample(docs, lab.withColumn("quality", F.lit(2)), "quality", max_rows=30, **options)
    assert labelled_sample(docs, lab.limit(0), "quality", max_rows=30, **options) == []
    assert labelled_sample(docs.limit(0), lab, "quality", max_rows=30, **options) == []


def test_empty_tables_of_the_filters(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    for model in (quality, toxicity):
        trained = model.train([("good words here", 1), ("bad words there", 0)] * 20)
        assert model.score(empty, trained).count() == 0
    assert quality.keep_good(empty, quality.train([("a", 1)])).count() == 0


@pytest.mark.parametrize("turn", [None, 4])
def test_a_dialogue_of_any_length_with_one_turn_number(spark, turn):
    data = [(1, turn, "ab"[k % 2], f"text {k:05d}") for k in range(3000)] + [(2, 1, "a", "z")]
    df = spark.createDataFrame(data, "conv_id long, turn long, role string, text string")
    seg = chat.rotate_perspectives(df)
    assert seg.count() == 6001
    parts = chat.whole_dialogues(seg, part_chars=5000).where("conv_id = 1 AND perspective = 'b'").orderBy("part").collect()
    text = "".join(p.dialogue for p in parts)
    assert len(parts) > 5 and all(p.part_start == sum(len(q.dialogue) for q in parts[:k]) for k, p in enumerate(parts))
    said = [p.dialogue[r.start : r.end] for p in parts for r in p.train_ranges]
    assert said == [f"text {k:05d}<|end|>" for k in range(1, 3000, 2)]
    assert text.count("<|turn|>user name=a\n") == 1500


def test_packing_with_many_salts(spark):
    data = [(k, "one two " * (k % 3)) for k in range(400)] + [(1000, "word and then " * 9000)]
    df = spark.createDataFrame(data, "doc_id long, text string")
    few, many = packing.pack(df).collect(), packing.pack(df, per_task=7).collect()
    for got in (few, many):
        bins = {}
        for r in got:
            bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
        for parts in bins.values():
            parts.sort()
            assert [o for o, _ in parts] == [sum(n for _, n in parts[:k]) for k in range(len(parts))] and sum(n for _, n in parts) <= 2048
        assert sum(r.length == 2048 for r in got) > 5
    assert len({r.sequence_id for r in few}) == len({r.sequence_id for r in many})


def test_very_long_texts(spark):
    long = "plain words go on and on, 12 of them. " * 40_000  # 1.5 MB
    df = spark.createDataFrame([(1, long), (2, long + " mail x.y@example.com mit license"), (3, "short")], "doc_id long, text string")
    spans = {r.doc_id: [(s.kind, s.start) for s in r.spans] for r in pii.find_spans(df).collect()}
    assert spans[1] == [] and spans[2] == [("email", len(long) + 6)]
    found = {r.doc_id: r for r in licenses.license_digest(licenses.scan(df)).collect()}
    assert found[2].labels == "mit" and found[2].first_word == found[1].n_words + 5 and found[3].labels == ""
    model = quality.train([("plain words go on", 1), ("junk junk junk", 0)] * 30)
    scored = {r.doc_id: r.score for r in quality.score(df, model).collect()}
    assert 0 <= scored[3] <= 1 and abs(scored[1] - scored[2]) < 0.01
    said = {r.doc_id: r.score for r in toxicity.score(df, toxicity.train([("a fine day", 0), ("you blorp", 1)] * 30)).collect()}
    assert all(0 <= v <= 1 for v in said.values())
    # Nine distinct shingles repeated, against seventeen: not alike as sets.
    assert {r.doc_id for r in simhash.keep_one_of_each(df).collect()} == {1, 2, 3}


def test_stages_on_empty_tables(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").limit(0)
    bench = spark.read.parquet("/root/testdata/sf0.001/benchmark.parquet")
    assert decontamination.drop_contaminated(docs, bench).count() == 0 and decontamination.drop_contaminated(docs, bench.limit(0)).count() == 0
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, "/root/testdata/sf0.001").count() == 0, name


def test_files_follow_the_bytes(spark, tmp_path):
    df = spark.createDataFrame([(k, "word " * 2000) for k in range(60)], "doc_id long, text string")
    path = token_orc.write_token_orc(df, f"file://{tmp_path}/orc", file_bytes=20_000)
    assert len(list((tmp_path / "orc").glob("*.orc"))) >= 25 and token_orc.read_token_orc(spark, path).count() == 60


def test_vocabularies_that_cannot_be_cut():
    """A tokenizer that merges over white space fails the trial and encodes whole texts."""
    import pyarrow as pa

    from novelscan.llm import textbytes as tb
    from novelscan._tokenizer_assets import path

    ours, other = tokens.PieceEncoder(tokens.vocabulary()), tokens.PieceEncoder(path("word_bpe_49k.json"))
    assert ours.by_piece
    texts = ["Some words, here's one!", "", None, "two  spaces", "x" * 300]
    for enc in (ours, other):
        ids, first = enc.encode(tb.Texts(pa.array(texts)), 0)
        for k, t in enumerate(texts):
            assert ids[first[k] : first[k + 1]].tolist() == enc.encode_whole(t or "").tolist() + [0]
