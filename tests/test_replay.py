"""The replaying source: its micro-batches, and the scan over it."""

from pyspark.sql import functions as F

from novelscan.operators import baselines, discords
from novelscan.sources import series
from novelscan.sources.replay import SeriesReplay, _Reader
from novelscan.storage import fresh_path
from novelscan.streaming import online

SF = "/root/testdata/sf0.001"


def test_offsets_go_on_after_a_restart(tmp_path):
    import pyarrow as pa
    import pyarrow.parquet as pq

    pq.write_table(pa.table({"series_id": ["a"] * 10, "pos": list(range(1, 11)), "value": [float(k) for k in range(10)]}), tmp_path / "x.parquet")
    reader = _Reader({"path": str(tmp_path / "x.parquet"), "rate": "4", "parts": "2"})
    assert [reader.latestOffset()["pos"] for _ in range(4)] == [4, 8, 10, 10]
    later = _Reader({"path": str(tmp_path / "x.parquet"), "rate": "4", "parts": "2"})
    ranges = later.partitions({"pos": 4}, {"pos": 8})
    assert [(r.first, r.last) for r in ranges] == [(5, 6), (7, 8)] and later.latestOffset() == {"pos": 10}
    assert [r["pos"] for b in later.read(ranges[0]) for r in b.to_pylist()] == [5, 6]


def test_scan_over_the_replay(spark):
    spark.dataSource.register(SeriesReplay)
    x = series.event_series(spark, SF, "S1")
    path = fresh_path(spark, "stored")
    x.select("series_id", "pos", "value").write.parquet(path)
    points = spark.readStream.format("series_replay").option("path", path).option("rate", 300).load()
    log: list = []
    got = online.run_to_end(online.stream_left_discords(points, 16, 251, lookahead=64), "scanned", log, at_once=True)
    want = discords.left_discords(x, 16, 251, lookahead=64).where(F.col("pos") <= x.count() - 15 - 64)
    told = lambda df: sorted((r.pos, r.status, r.nn_pos) for r in df.collect())
    assert told(got) == told(want) and len(log) >= 3


def test_amnesic_stream_equals_batch(spark):
    x = series.event_series(spark, SF, "S1")
    scored = online.stream_amnesic_clusters(online.replay(x, 3, shuffled=True, repeats=True), baselines.train_clusters(x, 16, 251), 16, 251)
    got = {r.pos: r.score for r in online.run_to_end(scored, "amnesic").collect()}
    want = {r.pos: r.score for r in baselines.baseline_scores(x, "amnesic_clusters", 16, 251).collect()}
    assert set(got) == set(want) and all(abs(got[p] - want[p]) < 1e-6 for p in want)


def test_state_is_bounded_with_a_look_back(spark):
    x = series.event_series(spark, SF, "S1")
    kept = {}
    for lag in (None, 100):
        log: list = []
        online.run_to_end(online.stream_left_discords(online.replay(x, 8), 8, 101, lookahead=0, lag=lag), "kept", log).count()
        kept[lag] = [r[3] for r in sorted(log)]
    assert kept[100][-1] <= kept[100][3] + 1 and kept[None][-1] > kept[100][-1]
