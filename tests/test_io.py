from pyspark.sql import functions as F

from novelscan.operators import discords
from novelscan.plans import routing
from novelscan.sources import io, series

SF = "/root/testdata/sf0.001"


def test_formats_and_profiles(spark, tmp_path):
    x = series.event_series(spark, SF, "S1").where("pos <= 300")
    for fmt in ("parquet", "orc", "csv", "json"):
        x.write.format(fmt).save(f"{tmp_path}/{fmt}")
        assert io.read_series(spark, f"{tmp_path}/{fmt}", fmt).exceptAll(x).count() == 0
    x.groupBy("series_id").agg(F.array_sort(F.collect_list(F.struct("pos", "value"))).alias("p")).select("series_id", F.lit(1).alias("k"), F.col("p.value").alias("values")).write.parquet(f"{tmp_path}/arrays")
    assert io.read_array_series(spark, f"{tmp_path}/arrays").exceptAll(x).count() == 0
    p = discords.left_discords(x, 16, 101)
    io.write_profile(p, f"{tmp_path}/profile", chunk_len=64)
    back = spark.read.parquet(f"{tmp_path}/profile")
    assert back.count() == p.where("status = 'exact'").count() and "PartitionFilters: [isnotnull(chunk" in back.where("chunk = 2")._jdf.queryExecution().toString()
    assert io.chunk_statistics(p, 64).agg(F.sum("n")).first()[0] == p.count()


def test_routing(spark):
    x = series.event_series(spark, SF, "S1")
    both = x.unionByName(x.where("pos <= 400").withColumn("series_id", F.lit("short")))
    got = {(r.series_id, r.pos, round(r.score, 6)) for r in routing.records(both, 16, 251, most_points=500, chunk_len=300).collect()}
    want = {(r.series_id, r.pos, round(r.approx_score, 6)) for r in discords.discord_records(discords.left_discords(both, 16, 251)).collect()}
    assert got == want
