"""Benchmark decontamination by winnowing.

A benchmark item is covered by windows of ``window`` consecutive words; an item of fewer words is
one window by itself. Every window is represented by the smallest hash among its ``kgram``-word
grams. The choice depends on the window's words alone, so a document that repeats a window selects
the same gram inside it: no shared span of ``window`` or more words can be missed. Document
windows whose selected gram is a benchmark gram are the candidates; they are then extended: the
full window is compared, and overlapping windows join into spans.

Nulls and texts without words: no words, no hits. Repeated documents are reported once each,
repeated items count once by item id, and an item without an id hits but is not named. An empty benchmark hits nothing. Columns other than the named
ones are ignored, whatever their names.
"""

from __future__ import annotations

import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import textbytes as tb
from ._common import cut, id_field

#: A benchmark of at most so many bytes of text goes to the tasks as one index; a larger one is joined.
BLOCK_BYTES = 8 << 20


class WindowIndex:
    """Windows of benchmark items by hash, in sorted arrays, with the selected grams as a filter.

    About 30 bytes a word besides the text itself, whatever the number of items.
    """

    def __init__(self, items: pa.Array, window: int, kgram: int):
        self.window, self.kgram = window, min(kgram, window)
        self.sizes: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]] = {}
        self.selected = np.zeros(0, np.uint64)
        if not len(items):
            return
        self.texts = texts = tb.Texts(items, lower=True)
        self.starts, self.ends, first = texts.words(tb.WORD)
        counts = np.diff(first)
        item = np.repeat(np.arange(texts.n), counts)
        wh = texts.hashes(self.starts, self.ends)
        left, wide = first[1:][item] - np.arange(len(wh)), np.minimum(counts, window)[item]
        for size in np.unique(wide).tolist():
            at = np.flatnonzero((wide == size) & (left >= size))
            keys, where, back = np.unique(tb.gram_hashes_at(wh, at, size), return_index=True, return_inverse=True)
            pairs = np.unique(back.astype(np.int64) * texts.n + item[at])
            self.sizes[size] = keys, at[where], np.searchsorted(pairs // texts.n, np.arange(len(keys) + 1)), pairs % texts.n
            if size == window:
                self.selected = np.unique(self._least(tb.gram_hashes(wh, self.kgram))[at])

    def _least(self, grams: np.ndarray) -> np.ndarray:
        """Smallest gram of every full window."""
        reach = self.window - self.kgram + 1
        n = len(grams) - reach + 1
        if n <= 0:
            return grams[:0]
        out = grams[:n].copy()
        for j in range(1, reach):
            np.minimum(out, grams[j : j + n], out=out)
        return out

    def _starts(self, wh: np.ndarray, left: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
        """Word positions where a window of this size occurs, by hash, and its number."""
        keys = self.sizes[size][0]
        if size == self.window:
            least = self._least(tb.gram_hashes(wh, self.kgram))
            if not len(least):
                return np.zeros(0, np.int64), np.zeros(0, np.int64)
            change = np.concatenate([[True], least[1:] != least[:-1]])
            known = tb.member(least[change], self.selected) >= 0
            at = np.flatnonzero(known[np.cumsum(change) - 1] & (left[: len(least)] >= size))
            which = tb.member(tb.gram_hashes_at(wh, at, size), keys) if len(at) else at
        else:
            grams = tb.gram_hashes(wh, size)
            which = tb.member(grams, keys)
            at = np.flatnonzero((which >= 0) & (left[: len(grams)] >= size))
            which = which[at]
        return at[which >= 0], which[which >= 0]

    def said(self, texts: tb.Texts, starts: np.ndarray, ends: np.ndarray, at: int, size: int) -> bytes:
        return b" ".join(texts.word(int(starts[x]), int(ends[x])) for x in range(at, at + size))

    def scan(self, texts: tb.Texts) -> tuple[np.ndarray, list[list], np.ndarray, np.ndarray]:
        """Word counts, spans, and (text, item) pairs of what occurs."""
        starts, ends, first = texts.words(tb.WORD)
        counts = np.diff(first)
        spans: list[list] = [[] for _ in range(texts.n)]
        none = np.zeros(0, np.int64)
        if not self.sizes or not len(starts):
            return counts, spans, none, none
        wh = texts.hashes(starts, ends)
        left = np.repeat(first[1:], counts) - np.arange(len(wh))
        cover, met = np.zeros(len(wh) + 1, dtype=np.int64), [none]
        for size, (_, place, run, names) in self.sizes.items():
            at, which = self._starts(wh, left, size)
            if not len(at):
                continue
            _, rep, back = np.unique(which, return_index=True, return_inverse=True)
            same = np.array([self.said(texts, starts, ends, int(at[r]), size) == self.said(self.texts, self.starts, self.ends, int(place[which[r]]), size) for r in rep])
            at, which = at[same[back]], which[same[back]]
            np.add.at(cover, at, 1)
            np.add.at(cover, at + size, -1)
            hit = np.unique((np.searchsorted(first, at, side="right") - 1) * len(place) + which)
            doc, which = hit // len(place), hit % len(place)
            many = run[which + 1] - run[which]
            inside = np.arange(int(many.sum())) - np.repeat(np.cumsum(many) - many, many)
            met.append(np.repeat(doc, many) * self.texts.n + names[np.repeat(run[which], many) + inside])
        hit = np.cumsum(cover[:-1]) > 0
        if hit.any():
            doc_of = np.repeat(np.arange(texts.n), counts)
            begin = hit & np.concatenate([[True], ~hit[:-1] | (doc_of[1:] != doc_of[:-1])])
            stop = hit & np.concatenate([~hit[1:] | (doc_of[1:] != doc_of[:-1]), [True]])
            for b, e in zip(np.flatnonzero(begin).tolist(), np.flatnonzero(stop).tolist()):
                d = int(doc_of[b])
                spans[d].append({"first": b - int(first[d]), "last": e - int(first[d])})
        pairs = np.unique(np.concatenate(met))
        return counts, spans, pairs // self.texts.n, pairs % self.texts.n

    def windows_at_grams(self, texts: tb.Texts, grams: list[np.ndarray], sizes: list[int]) -> tuple[list[int], list[int], list[int], list[bytes]]:
        """(text, first word, size, words) of every window whose fingerprint is among the text's given grams."""
        starts, ends, first = texts.words(tb.WORD)
        wh, out = texts.hashes(starts, ends) if len(starts) else np.zeros(0, np.uint64), ([], [], [], [])
        for d in range(texts.n):
            own = wh[first[d] : first[d + 1]]
            for size in sizes:
                for k in np.flatnonzero(np.isin(self.fingerprints(own, size), grams[d])).tolist():
                    for column, v in zip(out, (d, k, size, self.said(texts, starts, ends, int(first[d]) + k, size))):
                        column.append(v)
        return out

    def fingerprints(self, wh: np.ndarray, size: int) -> np.ndarray:
        """Of every window of so many words: the least gram of a full one, a shorter one's own hash; by size, so that sizes never meet."""
        got = self._least(tb.gram_hashes(wh, self.kgram)) if size == self.window else tb.gram_hashes(wh, size)
        return tb.mix(got + np.uint64(size))


_indexes: dict[str, WindowIndex] = {}


def _index(key: str, items: pa.Array, window: int, kgram: int) -> WindowIndex:
    """One index a worker process: tasks that follow each other use the same."""
    if key not in _indexes:
        _indexes.clear()
        _indexes[key] = WindowIndex(items, window, kgram)
    return _indexes[key]


_SPAN = pa.list_(pa.struct([("first", pa.int64()), ("last", pa.int64())]))


def _found_schema(id_field: T.StructField) -> T.StructType:
    return T.StructType([
        id_field, T.StructField("n_words", T.LongType()),
        T.StructField("spans", T.ArrayType(T.StructType([T.StructField("first", T.LongType()), T.StructField("last", T.LongType())]))),
        T.StructField("items", T.ArrayType(T.StringType()))])


def _small(benchmark: DataFrame, item_col: str, text_col: str, block_bytes: int) -> pa.Table | None:
    """The benchmark's (i, t) rows if their texts have at most block_bytes together; else None. The size is counted first."""
    items = benchmark.select(F.col(item_col).cast("string").alias("i"), F.col(text_col).cast("string").alias("t")).where("t IS NOT NULL")
    if int(items.agg(F.sum(F.octet_length("t"))).first()[0] or 0) > block_bytes:
        return None
    return items.toArrow()


def find_contamination(docs: DataFrame, benchmark: DataFrame, *, id_col: str = "doc_id", text_col: str = "text",
                       item_col: str = "item_id", item_text_col: str = "text", window: int = 10, kgram: int = 5,
                       block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """One row per document row: n_words, spans (word positions, both ends included) and items.

    The benchmark's size is counted first. Up to block_bytes its windows go to the tasks as one
    index, built once in each worker process, and documents are read once, without a shuffle. A
    larger benchmark never reaches the driver: its fingerprints are joined with those of the
    documents, and the windows of documents that share one are joined with the benchmark's windows.
    """
    small = _small(benchmark, item_col, item_text_col, block_bytes)
    if small is None:
        return _joined(docs, benchmark, id_col, text_col, item_col, item_text_col, window, kgram)
    names, said, key = small.column("i").to_pylist(), small.column("t").combine_chunks(), uuid.uuid4().hex

    def run(batches):
        index = _index(key, said, window, kgram)
        for batch in batches:
            for lo, hi, texts in tb.slices(batch.column(1), lower=True):
                counts, spans, doc, item = index.scan(texts)
                items: list[set] = [set() for _ in range(texts.n)]
                for d, i in zip(doc.tolist(), item.tolist()):
                    if names[i] is not None:
                        items[d].add(names[i])
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo), pa.array(counts, pa.int64()), pa.array(spans, _SPAN), pa.array([sorted(x) for x in items], pa.list_(pa.string()))],
                    names=[id_col, "n_words", "spans", "items"])

    return docs.select(id_col, F.col(text_col).cast("string").alias(text_col)).mapInArrow(run, _found_schema(id_field(docs, id_col)))


def _text_key(text: Column) -> Column:
    return F.struct(F.xxhash64(text).alias("a"), F.hash(text).alias("b"), F.octet_length(text).alias("c"))


def _shared_windows(docs: DataFrame, benchmark: DataFrame, text_col: str, item_col: str, item_text_col: str, window: int, kgram: int) -> DataFrame:
    """(key, at, size, name): every occurrence of a benchmark window in a distinct text, by joins alone."""
    tool = WindowIndex(pa.array([], pa.string()), window, kgram)
    items = benchmark.select(F.col(item_col).cast("string").alias("name"), F.col(item_text_col).cast("string").alias("text")).where("text IS NOT NULL")

    def windows_of_items(batches):
        for batch in batches:
            for lo, hi, texts in tb.slices(batch.column(1), lower=True):
                starts, ends, first = texts.words(tb.WORD)
                wh = texts.hashes(starts, ends) if len(starts) else np.zeros(0, np.uint64)
                rows = []
                for d, name in enumerate(batch.column(0).slice(lo, hi - lo).to_pylist()):
                    own = wh[first[d] : first[d + 1]]
                    size = min(window, len(own))
                    if size:
                        prints = tool.fingerprints(own, size).view(np.int64).tolist()
                        rows += [(name, size, p, tool.said(texts, starts, ends, int(first[d]) + k, size)) for k, p in enumerate(prints)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array([r[k] for r in rows], t) for k, t in enumerate((pa.string(), pa.int32(), pa.int64(), pa.binary()))], names=["name", "size", "print", "said"])

    known = cut(items.select("name", "text").mapInArrow(windows_of_items, "name string, size int, print long, said binary").distinct(), "windows")
    sizes = sorted(r["size"] for r in known.select("size").distinct().collect())  # window sizes: at most `window`
    texts = docs.select(F.col(text_col).cast("string").alias("text")).where("text IS NOT NULL")

    def prints_of_texts(batches):
        for batch in batches:
            for lo, hi, part in tb.slices(batch.column(1), lower=True):
                starts, ends, first = part.words(tb.WORD)
                wh = part.hashes(starts, ends) if len(starts) else np.zeros(0, np.uint64)
                prints = [np.unique(np.concatenate([np.zeros(0, np.uint64), *(tool.fingerprints(wh[first[d] : first[d + 1]], s) for s in sizes)])).view(np.int64) for d in range(part.n)]
                row = np.repeat(np.arange(lo, hi), [len(x) for x in prints])
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(row)), pa.array(np.concatenate([np.zeros(0, np.int64), *prints]))], names=["key", "print"])

    keyed = texts.select(_text_key(F.col("text")).alias("key"), "text")
    key_type = "struct<a: long, b: int, c: int>"
    prints = keyed.mapInArrow(prints_of_texts, f"key {key_type}, print long").distinct()
    met = cut(prints.join(known.select("print").distinct(), "print", "left_semi").groupBy("key").agg(F.collect_set("print").alias("prints")), "met")
    # One text for each key: copies say the same.
    candidates = keyed.withColumnRenamed("key", "k").join(met, F.col("k") == F.col("key")).groupBy("key").agg(F.first("text").alias("text"), F.first("prints").alias("prints"))

    def windows_of_texts(batches):
        for batch in batches:
            for lo, hi, part in tb.slices(batch.column(1), lower=True):
                given = [np.array(x, np.int64).view(np.uint64) for x in batch.column(2).slice(lo, hi - lo).to_pylist()]
                doc, at, size, said = tool.windows_at_grams(part, given, sizes)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).take(pa.array([lo + d for d in doc], pa.int64())), pa.array(at, pa.int64()), pa.array(size, pa.int32()), pa.array(said, pa.binary())],
                    names=["key", "at", "size", "said"])

    own = candidates.mapInArrow(windows_of_texts, f"key {key_type}, at long, size int, said binary")
    return cut(own.join(known.select("name", F.col("size").alias("_s"), F.col("said").alias("_w")), (F.col("size") == F.col("_s")) & (F.col("said") == F.col("_w"))).select("key", "at", "size", "name"), "shared")


def _joined(docs: DataFrame, benchmark: DataFrame, id_col: str, text_col: str, item_col: str, item_text_col: str, window: int, kgram: int) -> DataFrame:
    shared = _shared_windows(docs, benchmark, text_col, item_col, item_text_col, window, kgram)
    merged = shared.groupBy("key").agg(
        F.array_sort(F.collect_set(F.struct(F.col("at").alias("first"), (F.col("at") + F.col("size") - 1).alias("last")))).alias("s"),
        F.array_sort(F.collect_set("name")).alias("items"))
    joined = F.aggregate(
        "s", F.expr("cast(array() as array<struct<first:bigint,last:bigint>>)"),
        lambda acc, x: F.when(
            (F.size(acc) > 0) & (F.element_at(acc, -1)["last"] >= x["first"] - 1),
            F.concat(F.slice(acc, 1, F.size(acc) - 1), F.array(F.struct(F.element_at(acc, -1)["first"].alias("first"), F.greatest(F.element_at(acc, -1)["last"], x["last"]).alias("last")))),
        ).otherwise(F.concat(acc, F.array(x))))
    spans = merged.select(F.col("key").alias("_k"), joined.alias("_spans"), F.col("items").alias("_items"))
    text = F.col(text_col).cast("string")

    def counted(batches):
        for batch in batches:
            for lo, hi, texts in tb.slices(batch.column(2), lower=True):
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo), batch.column(1).slice(lo, hi - lo), pa.array(np.diff(texts.words(tb.WORD)[2]), pa.int64())], names=["_id", "_key", "n_words"])

    schema = T.StructType([id_field(docs, id_col, "_id"), T.StructField("_key", T._parse_datatype_string("struct<a: long, b: int, c: int>")), T.StructField("n_words", T.LongType())])
    counts = docs.select(F.col(id_col).alias("_id"), _text_key(text).alias("_key"), text.alias("_text")).mapInArrow(counted, schema)
    return counts.join(spans, F.col("_key") == F.col("_k"), "left").select(
        F.col("_id").alias(id_col), "n_words", F.coalesce("_spans", F.expr("cast(array() as array<struct<first:bigint,last:bigint>>)")).alias("spans"),
        F.coalesce("_items", F.expr("cast(array() as array<string>)")).alias("items"))


def contamination_digest(found: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """Counts and a digest of the items found in each document."""
    n_hit = F.aggregate("spans", F.lit(0).cast("long"), lambda a, x: a + x["last"] - x["first"] + 1)
    return found.select(
        id_col, "n_words", n_hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"),
        F.sha2(F.concat_ws(",", F.array_sort("items")), 256).alias("items_sha256"), (n_hit > 0).alias("contaminated"))


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, *, text_col: str = "text", item_col: str = "item_id",
                      item_text_col: str = "text", window: int = 10, kgram: int = 5, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Documents that repeat no benchmark window, with all their columns; in one pass and without a shuffle up to block_bytes of benchmark."""
    small = _small(benchmark, item_col, item_text_col, block_bytes)
    if small is None:
        hit = _shared_windows(docs, benchmark, text_col, item_col, item_text_col, window, kgram).select("key").distinct()
        return docs.join(hit, _text_key(docs[text_col].cast("string")) == hit["key"], "left_anti")
    at, said, key = docs.columns.index(text_col), small.column("t").combine_chunks(), uuid.uuid4().hex

    def run(batches):
        index = _index(key, said, window, kgram)
        for batch in batches:
            for lo, hi, texts in tb.slices(batch.column(at), lower=True):
                clean = [not x for x in index.scan(texts)[1]]
                yield batch.slice(lo, hi - lo).filter(pa.array(clean, pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
