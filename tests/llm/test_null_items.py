"""Benchmark items without an id."""

import pytest

from novelscan.llm import decontamination


@pytest.mark.parametrize("block", [1 << 20, 40])
def test_items_without_an_id_hit_unnamed(spark, block):
    said = "a b c d e f g h i j k"
    bench = spark.createDataFrame([(None, said), (None, "lone words"), (3, "x y z")], "item_id int, text string")
    docs = spark.createDataFrame([(1, f"so {said} then"), (2, "lone words x y z"), (3, "nothing")], "doc_id long, text string")
    found = decontamination.contamination_digest(decontamination.find_contamination(docs, bench, block_bytes=block))
    assert {r.doc_id: (r.n_hit, r.n_items, r.contaminated) for r in found.collect()} == {1: (11, 0, True), 2: (5, 1, True), 3: (0, 0, False)}
    assert [r.doc_id for r in decontamination.drop_contaminated(docs, bench, block_bytes=block).collect()] == [3]
