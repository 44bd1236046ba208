"""Registered queries against their SQL; plans; the chunked, streaming and SQL forms."""

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from novelscan.functions import sql as sqlfun
from novelscan.operators import baselines, chunked, discords, measures, reference
from novelscan.plans import catalogue
from novelscan.sources import series

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Planted series need the 10,000 events of the larger scale; their queries run in the correctness gate.
SMALL = [n for n in catalogue.ORACLE if n.startswith(("series_events", "series_hourly", "series_daily", "series_panel", "rolling", "distance_", "kernel_profile", "znorm", "left_profile_hourly", "full_", "scan_top1_hourly", "scan_panel", "multi_top1_hourly", "udtf"))
         and "twin" not in n] + [n for n in catalogue.ORACLE if n in set("star_join_panel semi_join_flagged anti_join_clean interval_join_labels asof_threshold range_join_pairs cross_factor_grid cube_status rollup_calendar grouping_sets_kind pivot_dimensions distinct_users union_panels intersect_flags except_flags topk_global topk_per_series rank_profile lag_lead_gaps session_islands tumbling_sums sliding_sums calendar_fill json_field_series string_length_series array_functions map_parameters date_functions math_functions percentiles_scores aggregates_by sampled_series predicates_pushed".split())]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{SF}/{t}.parquet')")
    return con


def plain(v):
    return round(float(v), 5) + 0.0 if isinstance(v, float) else v


@pytest.mark.parametrize("name", SMALL)
def test_query_equals_sql(spark, duck, name):
    df = __spark_entry__.queries()[name](spark, SF)
    want = duck.execute(f"SELECT {', '.join(chr(34) + c + chr(34) for c in df.columns)} FROM ({__spark_entry__.oracle_sql()[name]})").fetchall()
    key = lambda r: [str(x) for x in r]
    assert sorted((tuple(map(plain, r)) for r in df.collect()), key=key) == sorted((tuple(map(plain, r)) for r in want), key=key)


def test_entry(spark):
    assert [tuple(r) for r in __spark_entry__.entry(spark).collect()] == [("S1", 352, 3.804)]


def test_smoke_values(spark):
    for df, m, split, want in ((series.hourly, 24, 169, (181, 5.211266)), (series.daily_orders, 28, 366, (421, 5.469592)), (series.daily_quantity, 28, 366, (439, 5.681929))):
        r = discords.top_discord(discords.left_discords(df(spark, SF), m, split)).first()
        assert (r.pos, round(r.score, 6)) == want


def test_chunked_equals_grouped(spark):
    x = series.event_series(spark, SF, "S1")
    want = {(r.pos, round(r.approx_score, 6)) for r in discords.discord_records(discords.left_discords(x, 16, 251)).collect()}
    for options in ({}, {"lags": 8}, {"chunk_len": 100, "max_queries": 60}):
        got = {(r.pos, round(r.score, 6)) for r in chunked.chunked_records(x, 16, 251, **({"chunk_len": 128} | options)).collect()}
        assert got == want


def test_input_checks(spark):
    bad = spark.createDataFrame([(1, 1.0), (1, 2.0), (3, 1.0)], "pos long, value double")
    with pytest.raises(Exception, match="without gaps"):
        discords.left_discords(bad, 3).collect()
    with pytest.raises(ValueError):
        discords.left_discords(bad, 2)
    none = spark.createDataFrame([(k, None if k == 5 else float(k % 7)) for k in range(1, 60)], "pos long, value int".replace("int", "double"))
    assert discords.left_discords(none, 4).where("pos BETWEEN 2 AND 5").where("status <> 'none'").count() == 0
    per = spark.createDataFrame([("all", 30)], "series_id string, split_pos long")
    assert discords.left_discords(none, 4, per).agg(F.min("pos")).first()[0] == 30


def test_plans(spark):
    text = lambda df: df._jdf.queryExecution().toString()
    panel = text(series.nation_panel(spark, SF))
    assert "BroadcastHashJoin" in panel and "ReadSchema: struct<l_suppkey:bigint,l_quantity:double,l_shipdate" in panel
    brute = text(discords.profile_sql(series.nation_panel(spark, SF), 24))
    assert "CartesianProduct" not in brute and "BroadcastNestedLoopJoin" not in brute
    assert "GreaterThanOrEqual(o_totalprice,1000.0)" in text(catalogue.QUERIES["predicates_pushed"](spark, SF)).split("PushedFilters: [")[1]


def test_measures(spark):
    scores = spark.createDataFrame([(1.0, False), (2.0, False), (3.0, True), (4.0, True), (2.5, True)], "score double, positive boolean")
    r = measures.learn_threshold(scores).first()
    assert (r.threshold, r.accuracy) == (2.25, 1.0)
    found = scores.withColumn("placed", F.col("score") > 3.5)
    assert tuple(measures.confusion_matrix(found, 2.25).first()) == (1, 2, 0, 2)
    labels = spark.createDataFrame([("a", 500, 520), ("b", 500, 900), ("c", 1, 2)], "series_id string, anomaly_begin long, anomaly_end long")
    hits = {r.series_id: r.hit for r in measures.location_hits(spark.createDataFrame([("a", 401), ("b", 98)], "series_id string, pos long"), labels).collect()}
    assert hits == {"a": True, "b": False, "c": False}
    assert measures.window_from_period(100) == 90


def test_reference_tools(spark):
    g = spark.createDataFrame([(k, p, float(k * 10 + p)) for k in range(2) for p in range(1, 11)], "pattern_id long, pos long, value double")
    r = reference.rescale_patterns(g, [2.0, 0.5])
    assert r.groupBy("pattern_id").count().count() == 6 and r.where("pattern_id = 2").count() == 20
    ends = [x.value for x in r.where("pattern_id = 2").orderBy("pos").collect()]
    assert ends[0] == 1.0 and ends[-1] == 10.0 and np.allclose(np.diff(ends), 9 / 19)
    assert reference.check_cycles(g, 6).count() == 2


@pytest.mark.parametrize("method", list(baselines.METHODS))
def test_baselines_flag_a_planted_shape(spark, method):
    rng, p = np.random.default_rng(1), np.arange(1500)
    x = np.sin(2 * np.pi * p / 32) + 0.02 * rng.normal(size=1500)
    x[1000:1020] = np.where((p[1000:1020] // 5) % 2, 0.9, -0.9)
    df = spark.createDataFrame([(int(k + 1), float(v)) for k, v in enumerate(x)], "pos long, value double")
    rows = baselines.baseline_scores(df, method, 32, 501).collect()
    best = max(rows, key=lambda r: r.score)
    assert 960 <= best.pos <= 1025 and {r.stand_in for r in rows} == {baselines.METHODS[method][1]}


def test_sql_functions(spark):
    sqlfun.register(spark)
    df = spark.createDataFrame([([1.0, 2.0, 4.0], [2.0, 4.0, 8.0]), ([1.0, 2.0, 4.0], [4.0, 2.0, 1.0]), ([1.0, 1.0, 1.0], [1.0, 2.0, 3.0])], "a array<double>, b array<double>")
    got = df.select(F.expr("znorm_distance(a, b)").alias("u"), sqlfun.znorm_distance_sql(F.col("a"), F.col("b")).alias("s")).collect()
    assert all((r.u != r.u or r.u is None) if r.s is None or r.s != r.s else abs(r.u - r.s) < 1e-7 for r in got) and abs(got[0].u) < 1e-7


def test_regularize(spark):
    rows = [("2026-01-01 00:10:00", 1.0), ("2026-01-01 00:20:00", 2.0), ("2026-01-01 03:00:00", 7.0)]
    df = spark.createDataFrame(rows, "t string, v double").withColumn("t", F.col("t").cast("timestamp"))
    want = {"zero": [3.0, 0.0, 0.0, 7.0], "previous": [3.0, 3.0, 3.0, 7.0], "linear": [3.0, 3 + 4 / 3, 3 + 8 / 3, 7.0]}
    for fill, values in want.items():
        assert np.allclose([r.value for r in series.regularize(df, "t", "v", "1 hour", fill).orderBy("pos").collect()], values)
    assert series.regularize(df, "t", "v", "1 hour", "break").groupBy("series_id").count().count() == 2


def test_without_the_corpus_folder(tmp_path):
    """The library and its queries do without the corpus operators."""
    import os
    import shutil
    import subprocess
    import sys

    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    shutil.copytree(f"{root}/novelscan", tmp_path / "novelscan", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(f"{root}/__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert 'scan_top1_planted' in q and 'pipeline' not in q and not any(k.startswith('op1_') for k in q); assert set(e.oracle_sql()) <= set(q)"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env={**os.environ, "PYTHONPATH": str(tmp_path)})
