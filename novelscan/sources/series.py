"""Series on the given tables: long-form (series_id, pos, value), built by expressions that SQL shares."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..storage import cut

# --- fixed values: the constructions, as SQL over e (value) and p (position) ---
TWO_PI = "6.283185307179586"
SQUARE = "CASE WHEN ({t}) % 20 < 10 THEN 60.0 ELSE -60.0 END"
NOISE4 = "(CASE WHEN p BETWEEN {a} AND {b} THEN 4.0 ELSE 1.0 END)"


def _plant(base: str, starts: list[int], size: int = 40) -> str:
    cases = " ".join(f"WHEN p BETWEEN {s} AND {s + size - 1} THEN {SQUARE.format(t=f'p - {s}')}" for s in starts)
    return f"CASE {cases} ELSE {base} END"


_SIN64 = f"100.0 * sin({TWO_PI} * p / 64.0)"
FORMULAS = {
    "S1": "e",
    "S5": f"{_plant(_SIN64, [6001])} + 0.1 * e",
    "S6": f"{_plant(_SIN64, [6001, 8501])} + 0.1 * e",
    "S8": f"(CASE WHEN p BETWEEN 9001 AND 9020 THEN 0.0 ELSE 100.0 * sin({TWO_PI} * (p / 64.0 + (1.0 / 40.0 - 1.0 / 64.0) * p * p / 20000.0)) END) + 0.1 * e",
    "S9": f"100.0 * sin({TWO_PI} * p / 40.0) + (CASE WHEN p BETWEEN 6001 AND 6040 THEN -70.0 ELSE 70.0 END) * sin({TWO_PI} * p / 24.7) + 0.05 * e",
    "S10a": f"{_plant(_SIN64, [589, 1805, 7501])} + 0.3 * e * {NOISE4.format(a=5001, b=5064)}",
    "S10b": f"{_plant(_SIN64, [1229, 2125, 7501])} + 0.3 * (100.0 - e) * {NOISE4.format(a=4001, b=4064)}",
    "S9b": f"100.0 * sin({TWO_PI} * p / 40.0) + (CASE WHEN p BETWEEN 6001 AND 6040 THEN -70.0 ELSE 70.0 END) * sin({TWO_PI} * p / 24.7) + 0.08 * e",
    "S9c": f"100.0 * sin({TWO_PI} * p / 40.0) + (CASE WHEN p BETWEEN 6001 AND 6040 THEN -70.0 ELSE 70.0 END) * sin({TWO_PI} * p / 24.7) + 0.05 * (100.0 - e)",
    "S17": f"(CASE WHEN p <= 5000 THEN 100.0 * sin({TWO_PI} * p / 64.0) ELSE 60.0 * sin({TWO_PI} * p / 48.0) END) + 0.1 * e",
    "S18": f"{_plant(_SIN64, [6001])} + 0.02 * p + 30.0 * sin({TWO_PI} * p / 5000.0) + 0.1 * e",
    "S16": f"CASE WHEN p BETWEEN 4001 AND 4128 THEN 25.0 ELSE {_plant(_SIN64, [6001])} + 0.1 * e END",
}
#: By group g of users, with grp the value and p the place in the group.
GROUP_FORMULAS = {
    "S11": f"(CASE WHEN p BETWEEN 700 + 10 * g AND 723 + 10 * g THEN 40.0 WHEN g % 2 = 1 AND p BETWEEN 850 + 10 * g - (150 % (16 + 8 * (g % 5))) AND 873 + 10 * g - (150 % (16 + 8 * (g % 5))) THEN 40.0 "
    f"ELSE 100.0 * sin({TWO_PI} * p / (16.0 + 8.0 * (g % 5))) END) + 0.3 * e",
    "S12": "sum(e - 50.0) OVER (PARTITION BY g ORDER BY p) + (CASE WHEN g % 2 = 0 AND p BETWEEN 700 AND 747 THEN 300.0 * sin(cast(p * p AS DOUBLE)) ELSE 0.0 END)",
}
# --- end of fixed values ---


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def dense_positions(df: DataFrame, order: list[str], *, partitions: int | None = None, written: bool = True) -> DataFrame:
    """Adds pos = 1, 2, ... in a total order, without one task for all rows.

    Rows are ranged and sorted by the order; each range's count gives the offset of the next. The
    tagged rows are written once so that the counts and the positions see the same ranges.
    """
    spark = df.sparkSession
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    tagged = df.repartitionByRange(n, *order).sortWithinPartitions(*order).withColumn("_tag", F.monotonically_increasing_id())
    tagged = cut(tagged, "ranged") if written else tagged
    part = F.shiftright("_tag", 33)
    counts = tagged.groupBy(part.alias("_part")).agg(F.count(F.lit(1)).alias("_n")).collect()  # one row a range
    total, offsets = 0, []
    for r in sorted(counts, key=lambda r: r["_part"]):
        offsets.append((r["_part"], total))
        total += r["_n"]
    offset = spark.createDataFrame(offsets, "_part long, _offset long")
    placed = tagged.withColumn("_part", part).join(F.broadcast(offset), "_part")
    return placed.withColumn("pos", F.col("_offset") + F.col("_tag").bitwiseAND(F.lit((1 << 33) - 1)) + 1).drop("_tag", "_part", "_offset")


def event_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(p, e): all events in time order."""
    events = read(spark, sf_dir, "events").select("ts", "event_id", F.col("value").alias("e"))
    return dense_positions(events, ["ts", "event_id"]).select(F.col("pos").alias("p"), "e")


def event_series(spark: SparkSession, sf_dir: str, name: str = "S1", repeat: int = 1) -> DataFrame:
    """S1 and the planted series over it; repeat appends the events to themselves for longer ones."""
    points = event_points(spark, sf_dir)
    if repeat > 1:
        n = points.count()
        points = points.crossJoin(spark.range(repeat).select(F.col("id").alias("_r"))).select((F.col("p") + F.col("_r") * n).alias("p"), "e")
    if name == "S7":
        return running_sum(points.select(F.col("p").alias("pos"), (F.col("e") - 50.0).alias("value"))).select(F.lit("S7").alias("series_id"), "pos", "value")
    return points.select(F.lit(name).alias("series_id"), F.col("p").cast("long").alias("pos"), F.expr(FORMULAS[name]).cast("double").alias("value"))


def running_sum(df: DataFrame, block: int = 1 << 16, wide: int = 1 << 12) -> DataFrame:
    """Sum up to each position, by blocks, groups of blocks, and then inside a block: no window over the whole series, no join by range."""
    keyed = df.withColumn("_b", F.floor((F.col("pos") - 1) / block))
    sums = keyed.groupBy("_b").agg(F.sum("value").alias("_s")).withColumn("_g", F.floor(F.col("_b") / wide))
    groups = sums.groupBy("_g").agg(F.sum("_s").alias("_s"))
    earlier = Window.orderBy("_g").rowsBetween(Window.unboundedPreceding, -1)  # one row for block * wide points
    groups = groups.select(F.col("_g").alias("_h"), F.coalesce(F.sum("_s").over(earlier), F.lit(0.0)).alias("_far"))
    near = F.coalesce(F.sum("_s").over(Window.partitionBy("_g").orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    before = sums.withColumn("_near", near).join(groups, F.col("_g") == F.col("_h")).select(F.col("_b").alias("_c"), (F.col("_far") + F.col("_near")).alias("_before"))
    inside = Window.partitionBy("_b").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    return keyed.withColumn("_in", F.sum("value").over(inside)).join(before, F.col("_b") == F.col("_c")).select("pos", (F.col("_before") + F.col("_in")).alias("value"))


def carried(df: DataFrame, column: str, block: int = 1 << 16) -> DataFrame:
    """Adds the nearest value of the column at or before, and at or after, each position, with its position: (last, last_pos, next, next_pos).

    Blocks of positions give their first and last value; a window over blocks carries them on, and a
    window inside each block does the rest. pos is one series' position, not necessarily dense.
    """
    known = F.when(F.col(column).isNotNull(), F.struct(F.col("pos").alias("p"), F.col(column).alias("v")))
    rows = df.withColumn("_k", known).withColumn("_b", F.floor(F.col("pos") / block))
    ends = rows.groupBy("_b").agg(F.min("_k").alias("_first"), F.max("_k").alias("_last"))
    up, down = Window.orderBy("_b").rowsBetween(Window.unboundedPreceding, -1), Window.orderBy("_b").rowsBetween(1, Window.unboundedFollowing)  # one row a block
    ends = ends.select(F.col("_b").alias("_c"), F.max("_last").over(up).alias("_before"), F.min("_first").over(down).alias("_after"))
    inside = Window.partitionBy("_b").orderBy("pos")
    last = F.coalesce(F.max("_k").over(inside.rangeBetween(Window.unboundedPreceding, 0)), F.col("_before"))
    following = F.coalesce(F.min("_k").over(inside.rangeBetween(0, Window.unboundedFollowing)), F.col("_after"))
    joined = rows.join(ends, F.col("_b") == F.col("_c"))
    return joined.select(*df.columns, last.alias("_l"), following.alias("_n")).select(
        *df.columns, F.col("_l.v").alias("last"), F.col("_l.p").alias("last_pos"), F.col("_n.v").alias("next"), F.col("_n.p").alias("next_pos"))


def as_of(points: DataFrame, steps: DataFrame, column: str, block: int = 1 << 16) -> DataFrame:
    """points (pos, ...) with the column's value of the last step (pos, column) at or before each; null where there is none."""
    both = points.withColumn(column, F.lit(None).cast(steps.schema[column].dataType)).withColumn("_own", F.lit(True)).unionByName(
        steps.select("pos", column, F.lit(False).alias("_own")), allowMissingColumns=True)
    return carried(both, column, block).where("_own").select(*points.columns, F.col("last").alias(column))


def pair_series(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S10: two aligned dimensions."""
    return event_points(spark, sf_dir).select(
        F.lit("S10").alias("series_id"), F.col("p").cast("long").alias("pos"), F.expr(FORMULAS["S10a"]).alias("a"), F.expr(FORMULAS["S10b"]).alias("b"))


def hourly(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S2, with the hourly count as a second dimension."""
    h = read(spark, sf_dir, "events").groupBy(F.date_trunc("hour", "ts").alias("h")).agg(F.sum("value").alias("value"), F.count(F.lit(1)).cast("double").alias("n"))
    return dense_positions(h, ["h"]).select(F.lit("S2").alias("series_id"), "pos", "value", "n")


def daily_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = read(spark, sf_dir, "orders").groupBy("o_orderdate").agg(F.count(F.lit(1)).cast("double").alias("value"))
    return dense_positions(d, ["o_orderdate"]).select(F.lit("S3").alias("series_id"), "pos", "value")


def daily_quantity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S4, with the daily price sum as a second dimension."""
    d = read(spark, sf_dir, "lineitem").groupBy("l_shipdate").agg(F.sum("l_quantity").alias("value"), F.sum("l_extendedprice").alias("price"))
    return dense_positions(d, ["l_shipdate"]).select(F.lit("S4").alias("series_id"), "pos", "value", "price")


def grouped_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = read(spark, sf_dir, "events").select((F.col("user_id") % 10).alias("g"), "event_id", F.col("value").alias("e"))
    return events.select("g", F.row_number().over(Window.partitionBy("g").orderBy("event_id")).cast("long").alias("p"), "e")


def grouped_series(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """S11 and S12: one series per group of users."""
    return grouped_points(spark, sf_dir).selectExpr("cast(g AS string) AS series_id", "p AS pos", f"cast({GROUP_FORMULAS[name]} AS double) AS value")


def archive_labels(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(str(g), 700 + 10 * g, 723 + 10 * g) for g in range(10)], "series_id string, anomaly_begin long, anomaly_end long")


def nation_panel(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S13: daily quantity per nation, by two broadcast joins of small dimensions."""
    items = read(spark, sf_dir, "lineitem").select("l_suppkey", "l_shipdate", "l_quantity")
    suppliers = read(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    nations = read(spark, sf_dir, "nation").select("n_nationkey")
    daily = (
        items.join(suppliers, items["l_suppkey"] == suppliers["s_suppkey"]).join(nations, F.col("s_nationkey") == F.col("n_nationkey"))
        .groupBy("n_nationkey", "l_shipdate").agg(F.sum("l_quantity").alias("value")))
    pos = F.row_number().over(Window.partitionBy("n_nationkey").orderBy("l_shipdate")).cast("long")
    return daily.select(F.col("n_nationkey").cast("string").alias("series_id"), pos.alias("pos"), "value")


def supplier_panel(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S19: daily quantity per supplier, many series of a few hundred points."""
    daily = read(spark, sf_dir, "lineitem").groupBy("l_suppkey", "l_shipdate").agg(F.sum("l_quantity").alias("value"))
    pos = F.row_number().over(Window.partitionBy("l_suppkey").orderBy("l_shipdate")).cast("long")
    return daily.select(F.col("l_suppkey").cast("string").alias("series_id"), pos.alias("pos"), "value")


def price_series(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S20: item prices in key order, long and without any repeating shape."""
    items = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", F.col("l_extendedprice").alias("value"))
    return dense_positions(items, ["l_orderkey", "l_linenumber"]).select(F.lit("S20").alias("series_id"), "pos", "value")


def vector_series(spark: SparkSession, sf_dir: str, label: int = 0, other: int = 1, at: int = 20) -> DataFrame:
    """S14: vectors of one label end to end, with one of another label inserted as number ``at``."""
    v = read(spark, sf_dir, "embeddings")
    own = dense_positions(v.where(F.col("label") == label).select("vec_id", "embedding"), ["vec_id"]).select(F.col("pos").alias("k"), "embedding")
    odd = v.where(F.col("label") == other).orderBy("vec_id").limit(1).select(F.lit(at).alias("k"), "embedding")
    both = own.select(F.when(F.col("k") >= at, F.col("k") + 1).otherwise(F.col("k")).alias("k"), "embedding").unionByName(odd)
    return from_arrays(both.select(F.lit("S14").alias("series_id"), "k", F.col("embedding").alias("values")))


def from_arrays(df: DataFrame, order: str = "k") -> DataFrame:
    """(series_id, order, values) with arrays of one length: one point a row."""
    return df.select("series_id", F.col(order).alias("_k"), F.posexplode("values").alias("_o", "_v"), F.size("values").alias("_n")).select(
        "series_id", ((F.col("_k") - 1) * F.col("_n") + F.col("_o") + 1).cast("long").alias("pos"), F.col("_v").cast("double").alias("value"))


def length_series(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S15: document lengths by id, with the toxic label as truth (null where unlabelled)."""
    docs, labels = read(spark, sf_dir, "documents").select("doc_id", "n_chars"), read(spark, sf_dir, "labels").select("doc_id", "toxic")
    return dense_positions(docs, ["doc_id"]).join(labels, "doc_id", "left").select(
        F.lit("S15").alias("series_id"), "pos", F.col("n_chars").cast("double").alias("value"), F.col("toxic").cast("boolean").alias("truth"))


def patterns(series: DataFrame, count: int = 19, length: int = 128) -> DataFrame:
    """G1: the first points cut into patterns of two cycles."""
    return series.where(F.col("pos") <= count * length).select(
        F.floor((F.col("pos") - 1) / length).cast("long").alias("pattern_id"), ((F.col("pos") - 1) % length + 1).cast("long").alias("pos"), "value")


def sharpen(series: DataFrame, kind: str = "diff") -> DataFrame:
    """Difference filter before the scan (our reading of a sharpened input); positions are renumbered from 1."""
    w = Window.partitionBy("series_id").orderBy("pos")
    out = series.select("series_id", "pos", (F.col("value") - F.lag("value").over(w)).alias("value")).where("value IS NOT NULL").withColumn("pos", F.col("pos") - 1)
    return sharpen(out) if kind == "diff2" else out


def regularize(df: DataFrame, ts_col: str, value_col: str, step: str, fill: str = "zero") -> DataFrame:
    """Sums per step of time on a gapless grid. fill: zero, previous, linear, or break (a new series after each gap)."""
    buckets = df.groupBy(F.window(F.col(ts_col).cast("timestamp"), step)["start"].alias("t")).agg(F.sum(value_col).alias("value"))
    grid = buckets.agg(F.min("t").alias("a"), F.max("t").alias("b")).select(F.explode(F.sequence("a", "b", F.expr(f"interval {step}"))).alias("t"))
    full = dense_positions(grid.join(buckets, "t", "left"), ["t"])
    if fill == "zero":
        return full.select(F.lit("all").alias("series_id"), "pos", F.coalesce("value", F.lit(0.0)).alias("value"))
    if fill in ("previous", "linear"):
        near = carried(full.select("pos", "value"), "value")
        line = F.col("last") + (F.col("next") - F.col("last")) * (F.col("pos") - F.col("last_pos")) / (F.col("next_pos") - F.col("last_pos"))
        filled = F.col("last") if fill == "previous" else F.coalesce("value", line)
        return near.select(F.lit("all").alias("series_id"), "pos", filled.alias("value"))
    if fill != "break":
        raise ValueError("fill is zero, previous, linear or break")
    gaps = running_sum(full.select("pos", F.col("value").isNull().cast("double").alias("value"))).select(F.col("pos").alias("_p"), F.col("value").cast("long").alias("_r"))
    run = full.where("value IS NOT NULL").join(gaps, F.col("pos") == F.col("_p"))
    own = Window.partitionBy("_r").orderBy("pos")
    return run.select(F.col("_r").cast("string").alias("series_id"), F.row_number().over(own).cast("long").alias("pos"), "value")
