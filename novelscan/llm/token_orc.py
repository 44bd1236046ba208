"""Token ids in ORC files: stripes with run-length encoded integers, row indexes and Bloom filters.

One row per document holds its id, its length, its place within the file and its ids as 32-bit
integers, which ORC stores by integer run-length encoding. Files are ranges of ascending document
ids and rows ascend within a file, so that stripe statistics and row indexes prune by range, and
Bloom filters on the document id prune look-ups. A file's own first position in the whole token
stream is the sum of the files before it; it is computed from the lengths, a narrow column.

Null texts are empty: only the end id. Null document ids come first. Rows with the same id keep a
stable order (length of the text, then its bytes). Empty input gives an empty table.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import textbytes as tb
from . import tokens
from ._common import fresh_path, id_field


def write_token_orc(docs: DataFrame, path: str, *, id_col: str = "doc_id", text_col: str = "text",
                    vocabulary: str | None = None, end_id: int = 0, file_rows: int | None = None,
                    stripe_bytes: int = 16 << 20, file_bytes: int = 256 << 20) -> str:
    """Encode whole texts and write them by ascending id; returns the path.

    The ids are ranged into as many files as the texts' bytes ask for, about file_bytes of text
    each, and at least as many as the session has shuffle partitions.

    Texts, not ids, cross the one range exchange: they are smaller compressed. Encoding then runs
    in the writing task, row batch by row batch, so a task holds one batch and a stripe.
    """
    vocabulary = vocabulary or tokens.vocabulary()
    spark = docs.sparkSession
    size = docs.agg(F.sum(F.octet_length(F.col(text_col).cast("string")).cast("long"))).first()[0] or 0
    ordered = (
        docs.select(F.col(id_col), F.col(text_col).cast("string").alias(text_col))
        .repartitionByRange(max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-size // file_bytes)), F.col(id_col))
        .sortWithinPartitions(F.col(id_col), F.length(text_col), text_col))

    def run(batches):
        place, part = 0, _partition_id()
        for batch in batches:
            ids_col, text = batch.column(0), batch.column(1)
            for lo, hi, texts in tb.slices(text):
                ids, first = tokens.encoder(vocabulary).encode(texts, end_id)
                yield pa.RecordBatch.from_arrays(
                    [ids_col.slice(lo, hi - lo), pa.array(np.full(hi - lo, part), pa.int32()), pa.array(place + first[:-1], pa.int64()), pa.array(np.diff(first), pa.int64()), tokens.list_array(ids, first)],
                    names=[id_col, "file_no", "place", "n_tokens", "ids"])
                place += int(first[-1])

    schema = T.StructType([
        id_field(docs, id_col), T.StructField("file_no", T.IntegerType()), T.StructField("place", T.LongType()),
        T.StructField("n_tokens", T.LongType()), T.StructField("ids", T.ArrayType(T.IntegerType()))])
    writer = (
        ordered.mapInArrow(run, schema).write.mode("errorifexists")
        .option("orc.create.index", "true").option("orc.row.index.stride", "1000").option("orc.stripe.size", str(stripe_bytes))
        .option("orc.bloom.filter.columns", id_col).option("orc.bloom.filter.fpp", "0.01").option("compression", "zstd"))
    if file_rows:
        writer = writer.option("maxRecordsPerFile", file_rows)
    writer.orc(path)
    return path


def _partition_id() -> int:
    from pyspark import TaskContext

    return TaskContext.get().partitionId()


def read_token_orc(spark: SparkSession, path: str, columns: list[str] | None = None) -> DataFrame:
    """The written rows; filters on the document id reach the stripes, unread columns stay unread."""
    df = spark.read.orc(path)
    return df.select(*columns) if columns else df


def file_starts(spark: SparkSession, path: str) -> DataFrame:
    """First position of every file in the token stream: one row per writing task, from two narrow columns."""
    sums = spark.read.orc(path).groupBy("file_no").agg(F.sum("n_tokens").alias("n")).collect()  # as many rows as files
    rows, total = [], 0
    for r in sorted(sums, key=lambda r: r["file_no"]):
        rows.append((r["file_no"], total))
        total += r["n"]
    return spark.createDataFrame(rows, "file_no int, file_start long")


def token_table(spark: SparkSession, path: str, *, id_col: str = "doc_id") -> DataFrame:
    """Per document, from the files: start in the whole stream, length, and the checksum of its ids."""
    stored = spark.read.orc(path)

    def run(batches):
        for batch in batches:
            ids = batch.column(3)
            flat, first = ids.flatten().to_numpy(zero_copy_only=False).astype("<u4"), np.concatenate([[0], np.cumsum(np.diff(ids.offsets.to_numpy()))])
            data = flat.tobytes()
            crc = [zlib.crc32(data[4 * a : 4 * b]) for a, b in zip(first[:-1].tolist(), first[1:].tolist())]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), batch.column(2), pa.array(np.diff(first), pa.int64()), pa.array(crc, pa.int64())],
                names=[id_col, "file_no", "place", "n_tokens", "ids_crc32"])

    schema = T.StructType([
        id_field(stored, id_col), T.StructField("file_no", T.IntegerType()), T.StructField("place", T.LongType()),
        T.StructField("n_tokens", T.LongType()), T.StructField("ids_crc32", T.LongType())])
    read = stored.select(id_col, "file_no", "place", "ids").mapInArrow(run, schema)
    return read.join(F.broadcast(file_starts(spark, path)), "file_no").select(
        id_col, (F.col("place") + F.col("file_start")).alias("start"), "n_tokens", "ids_crc32")


def token_ids_round_trip(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", vocabulary: str | None = None) -> DataFrame:
    """Write to a fresh shared folder and report from what was written."""
    spark = docs.sparkSession
    path = write_token_orc(docs, fresh_path(spark, "token-orc"), id_col=id_col, text_col=text_col, vocabulary=vocabulary)
    return token_table(spark, path, id_col=id_col)
