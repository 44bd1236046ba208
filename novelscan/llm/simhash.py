"""SimHash fingerprints and near-duplicate groups by anchor-point covering.

Fingerprint: words are runs without white space, lower-cased in A-Z; every run of three words (or
the whole of a shorter text) is hashed by XXH64 with seed 42, repeats included; a bit is set where
over half the hashes have it. A text without words, null included, has fingerprint zero.

Links: fingerprints at three or fewer differing bits. Of two such fingerprints, one 32-bit half
differs in at most one bit. On each half the anchors are a covering code: the perfect [31,26]
Hamming code with one free bit, so every half lies within radius 1 of exactly one anchor, its home.
A half within one bit of another one then lies within radius 1 + 1 of that one's home. Every
fingerprint is replicated to all anchors within radius 2 of each half (17, or 2 where it is a code
word itself), meets there the fingerprints at home, and pairs are compared in full.

Equal fingerprints are one row from the start. Fingerprints at home with an anchor are joined with
the replicas of other fingerprints by hash join, so no anchor's rows are gathered in one task, and
only pairs within the threshold leave the join. Component ids come from alternating minimum
propagation and pointer jumping; each round is written to the shared folder.

Groups at a similarity (``similar_groups``): fingerprints alone cannot give them. At a Jaccard
similarity of 0.8 two fingerprints of 64 bits differ in about ten bits, and no covering of 64 bits
reaches that far with few anchors. There the anchors' links are candidates, and so are texts whose
three smallest shingles agree under one of eight orders (missed at 0.8 by 0.488 to the eighth power, 0.3
in 100) and whose wide fingerprints of 512 bits differ in at most 102 (78 expected at 0.8, deviation 8);
every candidate is checked on the whole sets of shingles, unless links join the two texts already.

Texts move as little as can be: rows that are named by id and text hash are found by a filter of bits
first, and only what it lets through is joined with the names.

Null document ids get fingerprints, take part in links and never name a component, unless no other
row reaches them. Repeated rows are reported once each. Empty input gives an empty table. Other
columns are left alone, whatever their names.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import textbytes as tb
from . import tokens
from ..storage import release
from ._common import cut, free_name, id_field

THRESHOLD = 3
SHINGLE = 3
#: Groups at a similarity: shingles of five words, and bands of the three smallest of them.
SIMILAR_SHINGLE, SIMILARITY, BANDS, LEAST = 5, 0.8, 8, 3
#: A wide fingerprint of the set: so many words of 64 bits, and the bits in which texts at the similarity may differ.
WIDE, WIDE_BITS = 8, 102
#: Shingles that are together in a worker, about: of the buckets of a place, and of a part of a bucket that has more.
PLACE_SHINGLES = 2_000_000
#: A set counts as so many shingles more, so that a place of short texts has not too many.
SET_WEIGHT = 256
#: Words of 64 bits of a filter, at most; with more keys than fit it lets more rows through.
FILTER_WORDS = 1 << 20
SEED = 42
U = np.uint64

# --- fixed values: XXH64 primes ---
P1, P2, P3, P4, P5 = U(11400714785074694791), U(14029467366897019727), U(1609587929392839161), U(9650029242287828579), U(2870177450012600261)
# --- end of fixed values ---


def _rot(x: np.ndarray, r: int) -> np.ndarray:
    return (x << U(r)) | (x >> U(64 - r))


def _lane(words: np.ndarray) -> np.ndarray:
    return _rot(words * P2, 31) * P1


def xxh64_slices(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray, seed: int = SEED) -> np.ndarray:
    """XXH64 of many byte ranges at once, those of one length together; long ranges go to the library."""
    out = np.empty(len(starts), dtype=np.uint64)
    lens = ends - starts
    padded = np.concatenate([buf, np.zeros(8, np.uint8)])
    view8 = np.lib.stride_tricks.as_strided(padded.view(np.uint8), (len(buf) + 1, 8), (1, 1))
    order = np.argsort(lens, kind="stable")
    cuts = np.flatnonzero(np.diff(lens[order])) + 1
    for group in np.split(order, cuts) if len(order) else ():
        n, at = int(lens[group[0]]), starts[group]
        if n > 96 or len(group) < 8:
            for g in group.tolist():
                out[g] = xxhash.xxh64_intdigest(buf[starts[g] : ends[g]].tobytes(), seed)
            continue
        read8 = lambda off: view8[at + off].view("<u8").ravel()  # noqa: B023,E731
        off = 0
        if n >= 32:
            acc = [np.full(len(at), U((seed + x) % (1 << 64))) for x in (int(P1) + int(P2), int(P2), 0, -int(P1))]
            while off + 32 <= n:
                for k in range(4):
                    acc[k] = _rot(acc[k] + read8(off + 8 * k) * P2, 31) * P1
                off += 32
            h = _rot(acc[0], 1) + _rot(acc[1], 7) + _rot(acc[2], 12) + _rot(acc[3], 18)
            for a in acc:
                h = (h ^ _lane(a)) * P1 + P4
        else:
            h = np.full(len(at), U((seed + int(P5)) % (1 << 64)))
        h = h + U(n)
        while off + 8 <= n:
            h = _rot(h ^ _lane(read8(off)), 27) * P1 + P4
            off += 8
        if off + 4 <= n:
            h = _rot(h ^ ((read8(off) & U(0xFFFFFFFF)) * P1), 23) * P2 + P3
            off += 4
        while off < n:
            h = _rot(h ^ (padded[at + off].astype(np.uint64) * P5), 11) * P1
            off += 1
        h = (h ^ (h >> U(33))) * P2
        h = (h ^ (h >> U(29))) * P3
        out[group] = h ^ (h >> U(32))
    return out


def majority_bits(hashes: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Per text the bits set in over half of its hashes; hashes of text i are first[i]:first[i+1].

    Bits are counted in 8-bit lanes of 64-bit words, at most 255 hashes a block, so eight shifted
    sums replace sixty-four.
    """
    counts = np.diff(first)
    out = np.zeros(len(counts), dtype=np.uint64)
    full = np.flatnonzero(counts)
    if not len(full):
        return out
    blocks = -(-counts[full] // 255)
    of = np.repeat(np.arange(len(full)), blocks)
    at = first[:-1][full][of] + 255 * (np.arange(len(of)) - np.repeat(np.cumsum(blocks) - blocks, blocks))
    begin = np.cumsum(blocks) - blocks
    for j in range(8):
        lanes = np.add.reduceat((hashes >> U(j)) & U(0x0101010101010101), at)
        per = np.add.reduceat(np.ascontiguousarray(lanes).view(np.uint8).reshape(-1, 8).astype(np.int64), begin, axis=0)
        on = 2 * per > counts[full][:, None]
        out[full] |= (on.astype(np.uint64) << (U(8) * np.arange(8, dtype=np.uint64) + U(j))).sum(axis=1, dtype=np.uint64)
    return out


def text_fingerprints(texts: tb.Texts, shingle: int = SHINGLE) -> np.ndarray:
    starts, ends, first = texts.words(tb.SOLID)
    lens = ends - starts
    # Words once more, with a single space between any two.
    size = lens + 1
    new_start = np.cumsum(size) - size
    flat = np.full(int(size.sum()), 0x20, dtype=np.uint8)
    inside = np.arange(int(lens.sum()))
    base = np.cumsum(lens) - lens
    flat[inside + np.repeat(new_start - base, lens)] = texts.buf[inside + np.repeat(starts - base, lens)]
    counts = np.diff(first)
    grams = np.where(counts == 0, 0, np.maximum(counts - shingle + 1, 1))
    of = np.repeat(np.arange(texts.n), grams)
    begin = first[:-1][of] + np.arange(len(of)) - np.repeat(np.cumsum(grams) - grams, grams)
    last = np.minimum(begin + shingle, first[1:][of]) - 1
    hashes = xxh64_slices(flat, new_start[begin], new_start[last] + lens[last])
    return majority_bits(hashes, np.concatenate([[0], np.cumsum(grams)]))


def fingerprints(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, keep: str | None = None) -> DataFrame:
    """id and fingerprint (a signed 64-bit integer with the fingerprint's bits) of every row; and one more column, if asked for."""
    extra = [keep] if keep else []

    def run(batches):
        for batch in batches:
            for lo, hi, texts in tb.slices(batch.column(1), lower=True):
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo), pa.array(text_fingerprints(texts, shingle).view(np.int64)), *(batch.column(2 + k).slice(lo, hi - lo) for k in range(len(extra)))],
                    names=[id_col, "fp", *extra])

    return docs.select(id_col, F.col(text_col).cast("string").alias(text_col), *extra).mapInArrow(
        run, T.StructType([id_field(docs, id_col), T.StructField("fp", T.LongType()), *(docs.schema[c] for c in extra)]))


def _syndrome(half):
    """Syndrome of the low 31 bits in the Hamming code whose column k is the number k + 1: 0 for code words."""
    out = F.lit(0)
    for b in range(5):
        mask = sum(1 << k for k in range(31) if (k + 1) >> b & 1)
        out = out + F.shiftleft(F.bit_count(half.bitwiseAND(F.lit(mask))).cast("int") % 2, b)
    return out


def _flip(position):
    """The bit that a syndrome names; no bit for zero."""
    return F.when(position > 0, F.expr("1L")).otherwise(F.expr("0L")) * F.pow(F.lit(2.0), F.greatest(position - 1, F.lit(0))).cast("long")


def _halves(df: DataFrame) -> DataFrame:
    low = F.col("fp").bitwiseAND(F.lit(0xFFFFFFFF))
    high = F.shiftrightunsigned("fp", 32)
    out = df.select("*", F.explode(F.array(F.struct(F.lit(0).alias("side"), low.alias("half")), F.struct(F.lit(1).alias("side"), high.alias("half")))).alias("_h"))
    return out.select(*df.columns, F.col("_h.side").alias("side"), F.col("_h.half").alias("half")).withColumn("syn", _syndrome(F.col("half")))


def home_anchors(distinct: DataFrame) -> DataFrame:
    """Two rows a fingerprint: each half's own anchor, within radius 1."""
    return _halves(distinct).select(
        F.struct("side", F.col("half").bitwiseXOR(_flip(F.col("syn"))).alias("code")).alias("anchor"), F.col("fp").alias("fp_home"))


def replica_anchors(distinct: DataFrame) -> DataFrame:
    """Rows for all anchors within radius 2 of each half.

    From a half with syndrome s: flipping column s reaches a code word at radius 1, and so do pairs
    of columns i, j with i xor j = s at radius 2; the free top bit may flip once besides radius 1.
    """
    s, half = F.col("syn"), F.col("half")
    one = half.bitwiseXOR(_flip(s))
    top = F.lit(1 << 31)
    pairs = F.transform(
        F.filter(F.sequence(F.lit(1), F.lit(31)), lambda i: (s > 0) & (i < i.bitwiseXOR(s))),
        lambda i: half.bitwiseXOR(_flip(i)).bitwiseXOR(_flip(i.bitwiseXOR(s))))
    codes = F.concat(F.array(one, one.bitwiseXOR(top)), pairs)
    return _halves(distinct).select("fp", "side", F.explode(codes).alias("code")).select(
        F.struct("side", "code").alias("anchor"), F.col("fp").alias("fp_far"))


def links(distinct: DataFrame, threshold: int = THRESHOLD) -> DataFrame:
    """All pairs a < b of distinct fingerprints within the threshold (at most three bits)."""
    if threshold > 3:
        raise ValueError("the covering argument holds for thresholds up to three bits")
    home, far = home_anchors(distinct), replica_anchors(distinct)
    near = F.bit_count(F.col("fp_home").bitwiseXOR(F.col("fp_far")))
    met = home.join(far, (home["anchor"] == far["anchor"]) & (F.col("fp_home") < F.col("fp_far")) & (near <= threshold))
    return met.select(F.col("fp_home").alias("a"), F.col("fp_far").alias("b")).distinct()


def components(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """(node, root): the smallest node reachable. Large-star and small-star rounds over written edges.

    Every round turns each node's edges towards its smallest neighbour, first for its larger
    neighbours, then for its smaller ones; components become stars in about log-squared rounds. A
    node's neighbours are never gathered: the minimum is an aggregate joined back.
    """
    edges = cut(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), "edges")
    node = F.col(nodes.columns[0])
    # A set of edges is told from another by its size and two sums of hashes: one small job a round.
    marks = (F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v")), F.sum(F.pmod(F.xxhash64("v", "u"), F.lit(1 << 40))))
    seen = edges.agg(*marks).first()
    if not seen[0]:
        return nodes.select(node.alias("node"), node.alias("root"))
    while True:
        both = edges.unionAll(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.u", "e.v").where("u <> v").distinct()
        release_later, edges = edges, cut(small, "edges")
        release(release_later)
        now = edges.agg(*marks).first()
        if now == seen:
            break
        seen = now
    return nodes.join(edges.select(F.col("u").alias("_u"), F.col("v").alias("root")), nodes[nodes.columns[0]] == F.col("_u"), "left").select(
        F.col(nodes.columns[0]).alias("node"), F.coalesce("root", nodes[nodes.columns[0]]).alias("root"))


def _rooted(marked: DataFrame, id_col: str, threshold: int) -> DataFrame:
    """(fp, root, least) of every distinct fingerprint: its component and the smallest id that has it."""
    distinct = cut(marked.groupBy("fp").agg(F.min(id_col).alias("least")), "distinct")
    roots = components(distinct.select("fp"), links(distinct.select("fp"), threshold))
    return cut(distinct.join(roots, distinct["fp"] == roots["node"]).select("fp", "root", "least"), "roots")


def near_duplicate_groups(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE,
                          threshold: int = THRESHOLD) -> DataFrame:
    """One row per document row: id, fp, component_id (the smallest id that links reach)."""
    marked = cut(fingerprints(docs, id_col=id_col, text_col=text_col, shingle=shingle), "fingerprints")
    named = _rooted(marked, id_col, threshold)
    smallest = named.groupBy("root").agg(F.min("least").alias("component_id"))
    classes = named.select("fp", "root").join(smallest, "root").select(F.col("fp").alias("_fp"), "component_id")
    return marked.join(classes, marked["fp"] == classes["_fp"]).select(id_col, "fp", "component_id")


def keep_one_of_each(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", similarity: float | None = SIMILARITY,
                     shingle: int | None = None, threshold: int = THRESHOLD) -> DataFrame:
    """One row of each near-duplicate group, with all columns.

    Groups are those of ``similar_groups``; with similarity=None those of the fingerprint links alone,
    as in ``near_duplicate_groups``. The row with the smallest id stays; a row without an id only
    where no row of the group has one; among rows with that id the one whose text comes first by
    fingerprint and text hash. Of rows with the same id and text one stays. Different texts of one id
    are rows like any others. The rows that go are named by id and text hash, so the join is narrow on
    one side and knows no other column.
    """
    mark, row_id, said = (free_name(docs, x) for x in ("h", "i", "t"))
    keyed = docs.select(F.col(id_col).alias(row_id), F.col(text_col).cast("string").alias(said)).withColumn(mark, F.xxhash64(said))
    if similarity is None:
        marked = cut(fingerprints(keyed, id_col=row_id, text_col=said, shingle=shingle or SHINGLE, keep=mark), "fingerprints")
        node, roots = "fp", _rooted(marked, row_id, threshold).select("fp", "root")
    else:
        marked = cut(sketches(keyed, id_col=row_id, text_col=said, shingle=shingle or SIMILAR_SHINGLE, keep=mark), "sketches")
        node, roots = "node", _similar_roots(keyed, marked, row_id, said, mark, similarity, shingle or SIMILAR_SHINGLE, threshold)
    # The first row of each node, and of each group: minima with partial results, so that no group is gathered.
    order = F.struct(F.col(row_id).isNull().alias("a"), F.col(row_id).alias("b"), F.col("fp").alias("c"), F.col(mark).alias("d"))
    first = marked.groupBy(F.col(node).alias("_node")).agg(F.min(order).alias("_first"))
    winners = cut(
        first.join(roots, first["_node"] == roots[node]).groupBy("root").agg(F.min("_first").alias("f")).select(F.col("f.b").alias("_wi"), F.col("f.d").alias("_wh")), "winners")
    rows = cut(marked.groupBy(row_id, mark).agg(F.count(F.lit(1)).alias("n")), "rows")
    is_winner = rows[row_id].eqNullSafe(winners["_wi"]) & (rows[mark] == winners["_wh"])
    kept = _without(docs, cut(rows.join(winners, is_winner, "left_anti").select(row_id, mark), "gone"), id_col, text_col, row_id, mark)
    repeated = cut(rows.where("n > 1").join(winners, is_winner, "left_semi").select(row_id, mark), "repeated")
    release(marked, winners, rows)
    if not repeated.limit(1).count():
        return kept
    # Equal rows of an id: one of them, by an aggregate with partial results.
    same = _of(docs, repeated, id_col, text_col, row_id, mark)
    one = same.groupBy(F.col(id_col), F.xxhash64(F.col(text_col).cast("string"))).agg(F.first(F.struct(*docs.columns)).alias(said))
    return _without(kept, repeated, id_col, text_col, row_id, mark).unionByName(one.select(f"{said}.*"))


def _matches(docs: DataFrame, keys: DataFrame, id_col: str, text_col: str, row_id: str, mark: str):
    return docs[id_col].eqNullSafe(keys[row_id]) & (F.xxhash64(docs[text_col].cast("string")) == keys[mark])


def _filter(keys: DataFrame) -> tuple[DataFrame, int]:
    """One row, one array of words: a filter of the keys, a column of longs, with three of about sixteen bits a key; and its number of words."""
    spark = keys.sparkSession
    size = max(64, min(keys.count() // 4 + 1, FILTER_WORDS))
    key = F.col(keys.columns[0])
    bit = keys.select(F.explode(F.array(*(F.pmod(F.xxhash64(key, F.lit(k)), F.lit(64 * size)) for k in range(3)))).alias("p"))
    words = bit.select(F.expr("p div 64").alias("w"), F.expr("shiftleft(1L, cast(p % 64 as int))").alias("b")).unionAll(spark.range(size).select(F.col("id").alias("w"), F.lit(0).cast("long").alias("b")))
    filled = words.groupBy("w").agg(F.bit_or("b").alias("b")).agg(F.sort_array(F.collect_list(F.struct("w", "b"))).alias("f"))
    return cut(filled.select(F.col("f.b").alias("_words")), "filter"), size


def _may_be(docs: DataFrame, key, kept: tuple[DataFrame, int], how: str = "left_semi") -> DataFrame:
    """The rows whose key the filter lets through: all that have one of its keys and few others; with left_anti the rest. No row is moved."""
    filled, size = kept
    name = free_name(docs, "words")
    filled, words = filled.withColumnRenamed("_words", name), F.col(name)
    hit = F.lit(True)
    for k in range(3):
        p = F.pmod(F.xxhash64(key, F.lit(k)), F.lit(64 * size))
        bit = F.call_function("shiftleft", F.lit(1).cast("long"), (p % 64).cast("int"))
        hit = hit & (F.get(words, F.shiftright(p, 6).cast("int")).bitwiseAND(bit) != 0)
    return docs.join(F.broadcast(filled), hit, how)


def _row_key(docs: DataFrame, id_col: str, text_col: str):
    return F.xxhash64(docs[id_col], F.xxhash64(docs[text_col].cast("string")))


def _without(docs: DataFrame, keys: DataFrame, *names: str) -> DataFrame:
    id_col, text_col, row_id, mark = names
    key, kept = _row_key(docs, id_col, text_col), _filter(keys.select(F.xxhash64(row_id, mark)))
    return _may_be(docs, key, kept, "left_anti").unionByName(_may_be(docs, key, kept).join(keys, _matches(docs, keys, *names), "left_anti"))


def _of(docs: DataFrame, keys: DataFrame, *names: str) -> DataFrame:
    id_col, text_col, row_id, mark = names
    kept = _filter(keys.select(F.xxhash64(row_id, mark)))
    return _may_be(docs, _row_key(docs, id_col, text_col), kept).join(keys, _matches(docs, keys, *names), "left_semi")


# ---- groups at a similarity -------------------------------------------------------------------


def distinct_shingles(texts: tb.Texts, shingle: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of every text, in order, and the first of every text (n+1 values). A shorter text is one shingle."""
    starts, ends, first = texts.words(tb.SOLID)
    wh, counts = texts.hashes(starts, ends), np.diff(first)
    own, of = [np.zeros(0, U)], [np.zeros(0, np.int64)]
    for size in range(1, shingle + 1):
        rows = np.flatnonzero(counts == size if size < shingle else counts >= shingle)
        grams = np.where(counts[rows] > 0, np.maximum(counts[rows] - size + 1, 1), 0)
        at = np.repeat(first[rows] - (np.cumsum(grams) - grams), grams) + np.arange(int(grams.sum()))
        own.append(tb.mix(tb.gram_hashes_at(wh, at, size) + U(size)))
        of.append(np.repeat(rows, grams))
    h, doc = np.concatenate(own), np.concatenate(of)
    by = np.lexsort((h, doc))
    h, doc = h[by], doc[by]
    new = np.concatenate([[True], (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])]) if len(h) else np.zeros(0, bool)
    return h[new], np.searchsorted(doc[new], np.arange(texts.n + 1))


def band_keys(h: np.ndarray, first: np.ndarray, bands: int = BANDS, least: int = LEAST) -> np.ndarray:
    """texts x bands: a hash of the text's smallest shingle hashes under one order of shingles a band. Rows without shingles are zero."""
    counts = np.diff(first)
    full = np.flatnonzero(counts)
    out = np.zeros((len(counts), bands), dtype=U)
    if not len(full):
        return out
    at, of = first[:-1][full], np.repeat(np.arange(len(full)), counts[full])
    for t in range(bands):
        x = tb.mix(h ^ tb.mix(np.array([t + 1], U)))
        key = np.full(len(full), U(t))
        for _ in range(least):
            low = np.minimum.reduceat(x, at)
            key = tb.mix(key * U(tb._ODD) + low)
            x = np.where(x == low[of], U(0xFFFFFFFFFFFFFFFF), x)
        out[full, t] = key
    return out


def sketches(docs: DataFrame, *, id_col: str, text_col: str, shingle: int = SIMILAR_SHINGLE, keep: str | None = None) -> DataFrame:
    """id, fp, node (128 bits of the set of shingles), n (distinct shingles), bands; and one more column, if asked for."""
    extra = [keep] if keep else []

    def run(batches):
        tokens.forget()
        for batch in batches:
            for lo, hi, texts in tb.slices(batch.column(1), lower=True):
                h, first = distinct_shingles(texts, shingle)
                counts = np.diff(first)
                run_a, run_b = (np.concatenate([np.zeros(1, U), np.cumsum(x, dtype=U)]) for x in (tb.mix(h), tb.mix(h * U(tb._ODD))))
                a, b = (tb.mix(r[first[1:]] - r[first[:-1]] + counts.astype(U)) for r in (run_a, run_b))
                node = pa.FixedSizeBinaryArray.from_buffers(pa.binary(16), texts.n, [None, pa.py_buffer(np.stack([a, b], axis=1).astype(">u8").tobytes())]).cast(pa.binary())
                keys = band_keys(h, first).view(np.int64)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(len(keys) + 1, dtype=np.int32) * BANDS, pa.int32()), pa.array(keys.ravel()))
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo), pa.array(majority_bits(h, first).view(np.int64)), node, pa.array(counts, pa.int64()), lists, *(batch.column(2 + k).slice(lo, hi - lo) for k in range(len(extra)))],
                    names=[id_col, "fp", "node", "n", "bands", *extra])

    return docs.select(id_col, F.col(text_col).cast("string").alias(text_col), *extra).mapInArrow(
        run, T.StructType([
            id_field(docs, id_col), T.StructField("fp", T.LongType()), T.StructField("node", T.BinaryType()), T.StructField("n", T.LongType()),
            T.StructField("bands", T.ArrayType(T.LongType())), *(docs.schema[c] for c in extra)]))


def _pairs_of(a: str, b: str):
    return F.least(a, b).alias("a"), F.greatest(a, b).alias("b")


def _anchor_candidates(classes: DataFrame, threshold: int) -> DataFrame:
    """(a, b): classes of one fingerprint with its first class, and first classes of linked fingerprints."""
    first = cut(classes.groupBy("fp").agg(F.min("node").alias("first")), "firsts")
    same = classes.join(first.withColumnRenamed("fp", "_f"), F.col("fp") == F.col("_f")).where("node <> first").select(*_pairs_of("node", "first"))
    met = links(first.select("fp"), threshold)
    left, right = first.select(F.col("fp").alias("_l"), F.col("first").alias("x")), first.select(F.col("fp").alias("_r"), F.col("first").alias("y"))
    linked = met.join(left, F.col("a") == F.col("_l")).join(right, F.col("b") == F.col("_r")).select(*_pairs_of("x", "y"))
    return same.unionAll(linked)


def _similar(pairs: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """Those pairs whose sets of shingles have at least the similarity, each compared; every pair is a bucket of two."""
    ends = pairs.select(_bucket_of_pair().alias("bucket"), F.explode(F.array("a", "b")).alias("node"))
    sizes = sets.select(F.col("node").alias("_n"), F.size("shingles").alias("n"))
    placed = _places(ends.join(sizes, F.col("node") == F.col("_n")).select("bucket", "node", "n"))
    asked = placed.select("place", F.col("node").alias("_n")).distinct()
    return _linked(placed, sets.join(asked, F.col("node") == F.col("_n")).select("place", "node", "shingles"), similarity, every=True)


def _bucket_of_pair():
    return F.xxhash64("a", "b", F.lit("pair"))


def _places(members: DataFrame) -> DataFrame:
    """(place, bucket, node) of the members (bucket, node, n: distinct shingles) that have company in their bucket.

    Buckets that hang together, by the smallest of their members' neighbours, share places of about
    ``PLACE_SHINGLES``, so a set moves once to each place and not with each of its buckets. A bucket
    with more is split: any two of its parts are a bucket of their own, so no pair is passed over.
    """
    members = members.withColumn("n", F.col("n") + SET_WEIGHT)
    sizes = members.groupBy(F.col("bucket").alias("_b")).agg(F.count(F.lit(1)).alias("size"), F.ceil(F.sum("n") / PLACE_SHINGLES).alias("parts")).where("size > 1")
    shared = members.join(sizes, F.col("bucket") == F.col("_b")).select("bucket", "node", "n", F.least("parts", "size").alias("parts"))
    own = F.pmod(F.xxhash64("node"), "parts")
    split = shared.withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.greatest(F.col("parts"), F.lit(1)) - 1))).select(
        F.when(F.col("parts") > 1, F.xxhash64("bucket", F.least(own, "other"), F.greatest(own, "other"))).otherwise(F.col("bucket")).alias("bucket"), "node", "n")
    shared = cut(split, "buckets")
    by_bucket = lambda rows, value: rows.groupBy(F.col("bucket").alias("_b")).agg(F.min(value).alias("g"), F.sum("n").alias("size"))
    near = shared.join(by_bucket(shared, F.xxhash64("node")), F.col("bucket") == F.col("_b")).groupBy(F.col("node").alias("_n")).agg(F.min("g").alias("m"))
    hung = by_bucket(shared.join(near, F.col("node") == F.col("_n")), F.col("m"))
    total = hung.groupBy(F.col("g").alias("_g")).agg(F.greatest(F.ceil(F.sum("size") / PLACE_SHINGLES), F.lit(1)).alias("places"))
    at = hung.join(total, F.col("g") == F.col("_g")).select("_b", F.xxhash64("g", F.pmod(F.xxhash64("_b"), "places")).alias("place"))
    out = cut(shared.join(at, F.col("bucket") == F.col("_b")).select("place", "bucket", "node"), "placed")
    release(shared)
    return out


class _Place:
    """The sets of shingles of a place, each in order, and the buckets they are in."""

    def __init__(self) -> None:
        self.at: dict[bytes, int] = {}
        self.sets: list[np.ndarray] = []
        self.buckets: dict[int, list[int]] = {}

    def add(self, node: bytes, shingles: np.ndarray) -> None:
        if node not in self.at:
            self.at[node] = len(self.sets)
            self.sets.append(shingles.astype(np.int64).view(U))

    def links(self, similarity: float, every: bool) -> list[tuple[int, int]]:
        """Pairs of a bucket that reach the similarity: all, or those that join what is not joined yet.

        For the latter one set after the other leads its bucket, those with the most company first, and is
        compared with all the sets after it that are in another group and whose size and wide fingerprint
        leave the similarity possible. A pair that failed in one bucket is not compared again in the next.
        """
        if not self.sets:
            return []
        sizes = np.array([len(x) for x in self.sets])
        flat = np.concatenate(self.sets)
        words = None if every else np.stack([majority_bits(tb.mix(flat + U(k)) if k else flat, np.concatenate([[0], np.cumsum(sizes)])) for k in range(WIDE)], axis=1)
        limit = WIDE_BITS + max(0, round((SIMILARITY - similarity) * 200)) if similarity > 0.5 else 64 * WIDE
        root, company = np.arange(len(sizes)), np.zeros(len(sizes), np.int64)
        buckets = [np.unique(x) for x in self.buckets.values()]
        for ids in buckets:
            company[ids] += len(ids)
        out, failed = [], {}
        for ids in buckets:
            ids = ids[np.argsort(-company[ids], kind="stable")]
            for k in range(len(ids) - 1):
                lead, rest = int(ids[k]), ids[k + 1 :]
                if not every:
                    rest = rest[root[rest] != root[lead]]
                    rest = rest[np.minimum(sizes[rest], sizes[lead]) >= similarity * np.maximum(sizes[rest], sizes[lead])]
                    rest = rest[np.bitwise_count(words[rest] ^ words[lead]).sum(axis=1, dtype=np.int64) <= limit]
                    if lead in failed and len(rest):
                        rest = rest[~np.isin(rest, np.concatenate(failed[lead]))]
                if not len(rest):
                    continue
                reached = self._alike(lead, rest, sizes, similarity)
                found = rest[reached]
                if every:
                    out += [(lead, x) for x in found.tolist()]
                    continue
                if len(buckets) > 1 and not reached.all():
                    failed.setdefault(lead, []).append(rest[~reached])
                groups, which = np.unique(root[found], return_index=True)
                out += [(lead, x) for x in found[which].tolist()]
                root[np.isin(root, groups)] = root[lead]
        return out

    def _alike(self, lead: int, rest: np.ndarray, sizes: np.ndarray, similarity: float) -> np.ndarray:
        own, out, done = self.sets[lead], [], 0
        cuts = np.flatnonzero(np.diff(np.cumsum(sizes[rest]) // PLACE_SHINGLES)) + 1
        for part in np.split(rest, cuts):
            flat = np.concatenate([self.sets[x] for x in part.tolist()])
            same = own[np.minimum(np.searchsorted(own, flat), len(own) - 1)] == flat
            both = np.add.reduceat(same, np.cumsum(sizes[part]) - sizes[part], dtype=np.int64)
            out.append(both / (len(own) + sizes[part] - both) >= similarity)
        return np.concatenate(out)


def _linked(placed: DataFrame, sets: DataFrame, similarity: float, every: bool = False) -> DataFrame:
    """(a, b): what ``_Place.links`` finds in each place; placed are (place, bucket, node), sets (place, node, shingles)."""
    rows = sets.select("place", F.lit(None).cast("long").alias("bucket"), "node", "shingles").unionAll(
        placed.select("place", "bucket", "node", F.lit(None).cast("array<long>"))).repartition("place").sortWithinPartitions("place", F.col("bucket").asc_nulls_first())

    def found(here: _Place):
        pairs, nodes = here.links(similarity, every), list(here.at)
        ends = [sorted((nodes[i], nodes[j])) for i, j in pairs]
        return pa.RecordBatch.from_arrays([pa.array([e[k] for e in ends], pa.binary()) for k in (0, 1)], names=["a", "b"])

    def run(batches):
        place, here = None, _Place()
        for batch in batches:
            at, bucket, node, values = batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), batch.column(3)
            for k in range(batch.num_rows):
                if at[k] != place:
                    yield found(here)
                    place, here = at[k], _Place()
                if bucket[k] is None:
                    here.add(node[k], values[k].values.to_numpy())
                else:
                    here.buckets.setdefault(bucket[k], []).append(here.at[node[k]])
        yield found(here)

    return rows.mapInArrow(run, "a binary, b binary")


def _similar_roots(docs: DataFrame, marked: DataFrame, id_col: str, text_col: str, mark: str, similarity: float, shingle: int, threshold: int) -> DataFrame:
    """(node, root) of every class of equal shingle sets, linked where the similarity is reached.

    Candidates come from bands, where classes whose smallest shingles agree share a bucket, and from the
    anchors, each of whose pairs is a bucket of two. All pairs of a bucket are settled in the worker that
    has its place, once, by whole sets or by links that join them already; so no pair is passed over.
    """
    order = F.struct(F.col(id_col).isNull().alias("a"), F.col(id_col).alias("i"), F.col(mark).alias("h"))
    classes = cut(marked.where("n > 0").groupBy("node").agg(F.first("fp").alias("fp"), F.first("n").alias("n"), F.first("bands").alias("bands"), F.min(order).alias("f")), "classes")
    bands = classes.select("node", "n", F.posexplode("bands").alias("band", "key")).select(F.xxhash64("band", "key").alias("bucket"), "node", "n")
    ends = _anchor_candidates(classes, threshold).distinct().select(_bucket_of_pair().alias("bucket"), F.explode(F.array("a", "b")).alias("_e"))
    paired = ends.join(classes.select("node", "n"), F.col("_e") == F.col("node")).select("bucket", "node", "n")
    placed = _places(bands.unionAll(paired))
    whose = placed.select("place", F.col("node").alias("wanted_node")).distinct()
    wanted = cut(whose.join(classes, F.col("wanted_node") == F.col("node")).select("place", "wanted_node", F.col("f.i").alias("wanted_id"), F.col("f.h").alias("wanted_hash")), "wanted")
    texts = _may_be(docs, F.xxhash64(docs[id_col], docs[mark]), _filter(wanted.select(F.xxhash64("wanted_id", "wanted_hash")).distinct())).select(id_col, mark, text_col)
    sets = _shingle_sets(texts, id_col, mark, text_col, shingle)
    moved = sets.join(wanted, sets[id_col].eqNullSafe(wanted["wanted_id"]) & (sets[mark] == wanted["wanted_hash"])).select("place", F.col("wanted_node").alias("node"), "shingles")
    edges = cut(_linked(placed, moved, similarity), "similar")
    ends = edges.select(F.col("a").alias("node")).unionAll(edges.select("b")).distinct()
    labels = components(ends, edges)
    release(classes, placed, wanted)
    every = marked.select(F.col("node").alias("_every")).distinct()
    return every.join(labels, F.col("_every") == F.col("node"), "left").select(F.col("_every").alias("node"), F.coalesce("root", "_every").alias("root"))


def _shingle_sets(texts: DataFrame, id_col: str, mark: str, text_col: str, shingle: int) -> DataFrame:
    """(id, hash, shingles) of (id, hash, text); of rows with one id and hash those that a task meets give one."""

    def run(batches):
        seen = set()
        for batch in batches:
            for lo, hi, part in tb.slices(batch.column(2), lower=True):
                h, first = distinct_shingles(part, shingle)
                lists = pa.ListArray.from_arrays(pa.array(first.astype(np.int32), pa.int32()), pa.array(h.view(np.int64)))
                out = pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), batch.column(1).slice(lo, hi - lo), lists], names=[id_col, mark, "shingles"])
                names = list(zip(out.column(0).to_pylist(), out.column(1).to_pylist()))
                new = [k for k, x in enumerate(names) if x not in seen and not seen.add(x)]
                yield out if len(new) == len(names) else out.take(pa.array(new, pa.int64()))

    return texts.mapInArrow(run, T.StructType([id_field(texts, id_col), texts.schema[mark], T.StructField("shingles", T.ArrayType(T.LongType()))]))


def similar_groups(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", similarity: float = SIMILARITY, shingle: int = SIMILAR_SHINGLE,
                   threshold: int = THRESHOLD) -> DataFrame:
    """One row per document row: id, node (its class of equal shingle sets) and component_id, the smallest id that links reach.

    Two texts are linked where their sets of shingles have a Jaccard similarity of at least the given
    one. All texts without words are one class.
    """
    mark, row_id, said = (free_name(docs, x) for x in ("h", "i", "t"))
    keyed = docs.select(F.col(id_col).alias(row_id), F.col(text_col).cast("string").alias(said)).withColumn(mark, F.xxhash64(said))
    marked = cut(sketches(keyed, id_col=row_id, text_col=said, shingle=shingle, keep=mark), "sketches")
    roots = cut(_similar_roots(keyed, marked, row_id, said, mark, similarity, shingle, threshold), "roots")
    least = marked.groupBy(F.col("node").alias("_n")).agg(F.min(row_id).alias("least"))
    named = least.join(roots, F.col("_n") == F.col("node")).select("node", "root", "least")
    smallest = named.groupBy("root").agg(F.min("least").alias("component_id"))
    classes = named.select(F.col("node").alias("_c"), "root").join(smallest, "root").select("_c", "component_id")
    return marked.join(classes, F.col("node") == F.col("_c")).select(F.col(row_id).alias(id_col), "node", "component_id")
