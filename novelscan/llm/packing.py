"""Best-fit packing planned on the histogram of lengths.

Documents are encoded and cut only where longer than a sequence. The plan never sees documents: it
is best-fit decreasing over (length, count), at most ``capacity`` rows, in which sequences of equal
contents stay one group with a count. Every planned slot is a range of ranks within its length;
pieces get their rank within length from a two-level count and take the slot by a join on length
and rank range. Pieces that fill a sequence need no plan: each is a sequence by itself.

A piece's rank comes from counts per (length, salt) and positions inside the salt. Every length has
as many salts as its count asks for, so that no salt holds more than about ``per_task`` pieces. Null texts are one end id. Equal
rows are packed each for itself. Empty input gives an empty table.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import textbytes as tb
from . import tokens
from ._common import cut, id_field

CAPACITY = 2048


def token_pieces(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", vocabulary: str | None = None,
                 capacity: int = CAPACITY, end_id: int = 0) -> DataFrame:
    """Pieces of every encoded text: piece number, start among the text's ids, length and checksum.

    Only texts over the capacity are cut. Their first piece takes the remainder, so that all others
    are full.
    """
    vocabulary = vocabulary or tokens.vocabulary()

    def run(batches):
        for batch in batches:
            for lo, hi, texts in tb.slices(batch.column(1)):
                ids, first = tokens.encoder(vocabulary).encode(texts, end_id)
                n = np.diff(first)
                parts = -(-n // capacity)
                row = np.repeat(np.arange(hi - lo), parts)
                piece = np.arange(len(row)) - np.repeat(np.cumsum(parts) - parts, parts)
                head = (n - (parts - 1) * capacity)[row]
                start = np.where(piece == 0, 0, head + (piece - 1) * capacity)
                length = np.where(piece == 0, head, capacity)
                data = ids.astype("<u4").tobytes()
                at = (first[:-1][row] + start) * 4
                crc = [zlib.crc32(data[a:b]) for a, b in zip(at.tolist(), (at + 4 * length).tolist())]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo).take(pa.array(row)), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())],
                    names=[id_col, "piece", "start", "length", "ids_crc32"])

    schema = T.StructType([
        id_field(docs, id_col), T.StructField("piece", T.IntegerType()), T.StructField("start", T.LongType()),
        T.StructField("length", T.LongType()), T.StructField("ids_crc32", T.LongType())])
    return docs.select(id_col, F.col(text_col).cast("string").alias(text_col)).mapInArrow(run, schema)


def plan_slots(histogram: dict[int, int], capacity: int = CAPACITY) -> list[tuple[int, int, int, int, int, int]]:
    """Best-fit decreasing over counts: rows (length, first rank, last rank, per sequence, first sequence, offset).

    Groups of sequences with equal contents share one free size. For a length, the fullest group
    that still has room is filled first, with as many of the length as fit in each sequence; then
    the next group; new sequences are opened for what is left.
    """
    groups: dict[int, list[tuple[int, int]]] = defaultdict(list)  # free size -> (first sequence, count)
    sizes: list[int] = []
    slots, opened = [], 0

    def put(free: int, first: int, count: int) -> None:
        if free and count:
            if not groups[free]:
                insort(sizes, free)
            groups[free].append((first, count))

    for length in sorted(histogram, reverse=True):
        left, rank = histogram[length], 0
        while left:
            k = bisect_left(sizes, length)
            if k < len(sizes):
                free = sizes[k]
                first, count = groups[free].pop()
                if not groups[free]:
                    sizes.pop(k)
            else:
                free, first = capacity, opened
                count = -(-left // (capacity // length))
                opened += count
            each = min(free // length, left)
            used = min(count, left // each)
            slots.append((length, rank, rank + used * each - 1, each, first, capacity - free))
            put(free - each * length, first, used)
            put(free, first + used, count - used)
            rank += used * each
            left -= used * each
    return slots


def ranked(pieces: DataFrame, id_col: str, salts: DataFrame) -> DataFrame:
    """Adds rank: 0, 1, ... within each length. No group of one task holds more than a salt's share of a length.

    salts is (of_length, salts), a row a length: fewer than the capacity, so it is broadcast.
    """
    salted = pieces.join(F.broadcast(salts), F.col("length") == F.col("of_length")).withColumn(
        "_salt", F.pmod(F.xxhash64(id_col, "piece", "start", "ids_crc32"), F.col("salts")).cast("int")).drop("of_length", "salts")
    before = Window.partitionBy("length").orderBy("_salt").rowsBetween(Window.unboundedPreceding, -1)
    starts = salted.groupBy("length", "_salt").agg(F.count(F.lit(1)).alias("_n")).select(
        "length", "_salt", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    inside = Window.partitionBy("length", "_salt").orderBy(id_col, "piece", "ids_crc32")
    return (
        salted.withColumn("_in", F.row_number().over(inside) - 1)
        .join(starts, ["length", "_salt"])
        .withColumn("rank", F.col("_before") + F.col("_in")).drop("_salt", "_in", "_before"))


def pack(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", vocabulary: str | None = None,
         capacity: int = CAPACITY, per_task: int = 1 << 10) -> DataFrame:
    """One row per piece: its sequence and its place there. Planned sequences count from 0; those of one full piece are negative."""
    spark: SparkSession = docs.sparkSession
    pieces = cut(token_pieces(docs, id_col=id_col, text_col=text_col, vocabulary=vocabulary, capacity=capacity), "pieces")
    part = pieces.where(F.col("length") < capacity)
    histogram = {r["length"]: r["n"] for r in part.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}  # capacity rows at most
    salts = spark.createDataFrame([(k, -(-v // per_task)) for k, v in histogram.items()], "of_length long, salts int")
    plan = spark.createDataFrame(plan_slots(histogram, capacity), "length long, r0 long, r1 long, each long, first long, base long")
    slots = plan.groupBy("length").agg(F.array_sort(F.collect_list(F.struct("r0", "r1", "each", "first", "base"))).alias("slots"))
    # The plan has a few rows for each of at most `capacity` lengths, whatever the number of documents.
    placed = ranked(part, id_col, salts).join(F.broadcast(slots), "length")
    slot = F.element_at(F.filter("slots", lambda s: (F.col("rank") >= s["r0"]) & (F.col("rank") <= s["r1"])), 1)
    step = F.col("rank") - F.col("_s.r0")
    full = pieces.where(F.col("length") == capacity).select(
        id_col, "piece", "start", "length", "ids_crc32", (F.lit(-1).cast("long") - F.monotonically_increasing_id()).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    return full.unionByName(placed.withColumn("_s", slot).select(
        id_col, "piece", "start", "length", "ids_crc32",
        (F.col("_s.first") + F.floor(step / F.col("_s.each"))).cast("long").alias("sequence_id"),
        (F.col("_s.base") + (step % F.col("_s.each")) * F.col("length")).cast("long").alias("offset")))
