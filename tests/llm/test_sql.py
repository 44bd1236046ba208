"""Corpus queries against their SQL, and line removal beside clashing columns."""

import duckdb
import pytest
from pyspark.sql import functions as F

from novelscan.llm import queries, rules

TABLES = ("documents", "benchmark", "conversations")


def plain(rows):
    return sorted((tuple(r) for r in rows), key=repr)


@pytest.mark.parametrize("name", sorted(queries.ORACLE_SQL))
def test_query_equals_sql(spark, name):
    sf = "/root/testdata/sf0.01" if name.startswith("op10") else "/root/testdata/sf0.001"
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    df = queries.QUERIES[name](spark, sf)
    want = con.execute(f"SELECT {', '.join(df.columns)} FROM ({queries.ORACLE_SQL[name]})").fetchall()
    assert plain(df.collect()) == plain(want)


def test_line_removal_beside_clashing_columns(spark):
    data = [(k, f"nav bar\nown {chr(97 + k)}", None if k % 2 else "a") for k in range(30)] + [(3, "nav bar\nnav  BAR\nx", None)] * 3
    df = spark.createDataFrame(data, "doc_id long, text string, source string")
    for c in ("_h", "_t", "_lost", "_gone", "_salt", "_text_hash", "_host", "_text", "_line", "n_words"):
        df = df.withColumn(c, F.lit(7))
    out = rules.without_common_lines(df, least_docs=10)
    assert out.columns == df.columns + ["n_removed_words"]
    got = plain((r.doc_id, r.text, r.source, r.n_removed_words, r._lost) for r in out.collect())
    assert got == plain([(i, t.split("\n")[-1], h, 2 * t.lower().count("nav"), 7) for i, t, h in data])
    assert rules.judge(df).count() == len(data)
