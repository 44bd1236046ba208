"""Small helpers that the corpus operators share."""

from __future__ import annotations

import zlib

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..storage import cut, fresh_path  # noqa: F401  (used by the operators)


#: Texts of a training sample, together.
MAX_SAMPLE_BYTES = 256 << 20


def held_out(id_col: str) -> Column:
    """True for the fifth of the rows whose labels no model may learn from."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 5 == 0, F.lit(False))


def is_held_out(doc_id) -> bool:
    return zlib.crc32(str(doc_id).encode()) % 5 == 0


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def id_field(df: DataFrame, id_col: str, name: str | None = None) -> T.StructField:
    return T.StructField(name or id_col, df.schema[id_col].dataType, True)


def free_name(df: DataFrame, stem: str) -> str:
    """A column name that df does not have."""
    taken, name = {c.lower() for c in df.columns}, f"_{stem}"
    while name in taken:
        name += "_"
    return name


def labelled_sample(docs: DataFrame, labels: DataFrame, target: str, *, id_col: str, text_col: str,
                    max_rows: int, max_bytes: int = MAX_SAMPLE_BYTES) -> list[tuple[str, int]]:
    """At most max_rows distinct (text, label) rows of at most max_bytes of text, for fitting; never from held-out documents.

    Labels are 0 or 1; any other value among the picked rows raises an error. The rows come in the order of a hash of
    their id, so that the choice does not depend on the layout. The ids are picked from the narrow
    label table first. Of the documents with such an id the narrow (id, text hash, size) rows are
    listed, distinct and in the same order; a row that would pass the byte bound is passed over; only
    then are texts fetched, whole, one for each. So a repeated id or a huge text is no more of a load for
    the driver than any other. A document with several label rows counts with the largest label;
    rows without an id, text or label take no part.
    """
    told = labels.select(F.col(id_col).alias("_id"), F.col(target).cast("int").alias("_y")).where(F.col("_id").isNotNull() & F.col("_y").isNotNull())
    picked = cut(
        told.where(~held_out("_id")).groupBy("_id").agg(F.max("_y").alias("_y"), F.min("_y").alias("_least"))
        .orderBy(F.xxhash64("_id"), "_id").limit(max_rows), "picked")
    odd = picked.where("_y > 1 OR _least < 0").limit(1).collect()
    if odd:
        raise ValueError(f"a label is 0 or 1; {target} has others, as for id {odd[0]['_id']}")
    said = docs.select(F.col(id_col).alias("_id"), F.col(text_col).cast("string").alias("_text")).where(F.col("_text").isNotNull())
    texts = said.join(F.broadcast(picked.select("_id", "_y")), "_id").withColumn("_hash", F.xxhash64("_text"))
    listed = (
        texts.groupBy("_id", "_hash").agg(F.max("_y").alias("_y"), F.max(F.octet_length("_text")).alias("_size"))
        .groupBy("_hash").agg(F.min(F.struct(F.xxhash64("_id").alias("k"), F.col("_id"), "_size")).alias("b"))
        .select("b._id", "_hash", "b._size", "b.k").orderBy("k", "_id", "_hash").limit(max_rows).collect())
    wanted, size = [], 0
    for r in listed:
        if size + r["_size"] <= max_bytes:
            wanted.append((r["_id"], r["_hash"]))
            size += r["_size"]
    if not wanted:
        return []
    keys = docs.sparkSession.createDataFrame(wanted, T.StructType([T.StructField("_wid", docs.schema[id_col].dataType), T.StructField("_whash", T.LongType())]))
    rows = (
        texts.join(F.broadcast(keys), (F.col("_id") == F.col("_wid")) & (F.col("_hash") == F.col("_whash")))
        .groupBy("_id", "_hash").agg(F.first("_text").alias("_text"), F.first("_y").alias("_y")).select("_id", "_text", "_y").toArrow().to_pylist())
    rows.sort(key=lambda r: (zlib.crc32(str(r["_id"]).encode()), str(r["_id"]), r["_text"]))
    return [(r["_text"], r["_y"]) for r in rows]
