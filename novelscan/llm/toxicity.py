"""Toxicity by multiple-instance learning: documents are bags of sentences.

A sentence's probability is a logistic function of the sum of the weights of its words and of their
beginnings (4, 5 and 6 bytes), each counted once; the document's is their noisy-or, 1 - prod(1 - p). Only document labels are known: the gradient of the document's
log-likelihood reaches each sentence through the noisy-or, so the weights learn which sentences are
to blame. A leak, one more cause present in every document while training, takes up labels that no
sentence explains; it is not part of a score. Training takes a bounded sample (``max_rows``), whole texts each, and only features
that occur in at least ``min_docs`` of its documents. The same sentence scores then locate the offence.

Sentences end at . ! ? or a line feed. Null, empty and wordless texts have no sentence: score 0.
Without any usable label all weights are zero and scores follow the bias alone; a label other than 0
and 1 is an error. Repeated rows are
scored each; only the id and text columns are read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import textbytes as tb
from ._common import id_field, labelled_sample

MAX_ROWS = 8000
MIN_DOCS = 8
PREFIXES = (4, 5, 6)
COUNT_BITS = 24
_END = tb._class(lambda b: b in b".!?\n")


def sentences(texts: tb.Texts) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Word starts and ends, each sentence's first word (s+1), each text's first sentence (n+1), sentence starts and ends in bytes."""
    starts, ends, first = texts.words(tb.WORD)
    stops = np.flatnonzero(_END[texts.buf])
    ids = np.searchsorted(stops, starts)
    change = np.concatenate([[True], ids[1:] != ids[:-1]]) if len(ids) else np.zeros(0, bool)
    head = np.flatnonzero(change)
    begin = np.where(ids[head] > 0, stops[ids[head] - 1] + 1, 0) if len(head) else head
    return starts, ends, np.append(head, len(starts)), np.searchsorted(head, first), begin, stops[ids[head]] if len(head) else head


def features(texts: tb.Texts, starts: np.ndarray, ends: np.ndarray):
    """Kinds of features: hashes, and the words that have them."""
    every = np.arange(len(starts))
    yield texts.hashes(starts, ends), every
    for size in PREFIXES:
        at = every[ends - starts > size]
        yield tb.mix(texts.hashes(starts[at], starts[at] + size) + np.uint64(size)), at


class ToxicModel:
    def __init__(self, keys: np.ndarray, weights: np.ndarray, bias: float):
        self.keys, self.weights, self.bias = keys, weights, bias  # keys are sorted feature hashes
        self.gate = np.zeros(1 << 16, dtype=bool)
        self.gate[(keys >> np.uint64(48)).astype(np.int64)] = True

    def hits(self, texts: tb.Texts, starts: np.ndarray, ends: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Distinct (sentence, feature) pairs as sentence * number of keys + feature."""
        out = []
        for h, words in features(texts, starts, ends):
            near = np.flatnonzero(self.gate[h >> np.uint64(48)])
            found = tb.member(h[near], self.keys)
            place = words[near[found >= 0]]
            out.append((np.searchsorted(at, place, side="right") - 1) * max(len(self.keys), 1) + found[found >= 0])
        return np.unique(np.concatenate(out))

    def scores(self, texts: tb.Texts) -> tuple[np.ndarray, np.ndarray, tuple]:
        starts, ends, at, first, begin, end = sentences(texts)
        pairs, n = self.hits(texts, starts, ends, at), max(len(self.keys), 1)
        z = np.full(len(at) - 1, self.bias)
        if len(pairs):
            z += np.bincount(pairs // n, weights=self.weights[pairs % n], minlength=len(at) - 1)
        miss = np.concatenate([[0.0], np.cumsum(np.logaddexp(0, z))])
        return -np.expm1(-np.maximum(miss[first[1:]] - miss[first[:-1]], 0)), z, (first, begin, end)


def _vocabulary(rows: list[tuple[str, int]], least: int) -> np.ndarray:
    """Sorted hashes of features found in at least so many texts; counted in a table of fixed size, so a few rarer ones pass."""
    count, bits = np.zeros(1 << COUNT_BITS, dtype=np.uint16), np.uint64(64 - COUNT_BITS)
    column, kept = pa.array([t for t, _ in rows], pa.large_string()), np.zeros(0, np.uint64)
    for counting in (True, False):
        for _, _, texts in tb.slices(column, lower=True):
            starts, ends, first = texts.words(tb.WORD)
            doc = np.repeat(np.arange(texts.n, dtype=np.uint64), np.diff(first))
            for h, words in features(texts, starts, ends):
                if counting:
                    once = np.unique((doc[words] << np.uint64(COUNT_BITS)) | (h >> bits)) & np.uint64((1 << COUNT_BITS) - 1)
                    u, c = np.unique(once, return_counts=True)
                    count[u] = np.minimum(count[u] + c, 60_000).astype(np.uint16)
                else:
                    kept = np.union1d(kept, h[count[h >> bits] >= least])
    return kept


def train(rows: list[tuple[str, int]], *, min_docs: int = MIN_DOCS, epochs: int = 40, rate: float = 0.1, decay: float = 1e-2,
          batch: int = 256, least_weight: float = 0.5, least_steps: int = 600, seed: int = 11) -> ToxicModel:
    """Adam on the noisy-or log-likelihood with a small weight decay."""
    none = ToxicModel(np.zeros(0, np.uint64), np.zeros(0), -12.0)
    classes = {y for _, y in rows}
    if classes - {0, 1}:
        raise ValueError("a label is 0 or 1")
    if len(classes) < 2:
        return none
    keys = _vocabulary(rows, min_docs)
    if not len(keys):
        return none
    probe, bags = ToxicModel(keys, np.zeros(len(keys)), 0.0), []
    for _, _, texts in tb.slices(pa.array([t for t, _ in rows], pa.large_string()), lower=True):
        starts, ends, at, first, _, _ = sentences(texts)
        pairs = probe.hits(texts, starts, ends, at)
        sent, word = (pairs // len(keys)).astype(np.int32), (pairs % len(keys)).astype(np.int32)
        cut = np.searchsorted(sent, first)
        bags += [(int(first[i + 1] - first[i]), sent[cut[i] : cut[i + 1]] - np.int32(first[i]), word[cut[i] : cut[i + 1]]) for i in range(texts.n)]
    epochs = max(epochs, -(-least_steps * batch // len(rows)))
    y = np.array([v for _, v in rows], dtype=float)
    rng = np.random.default_rng(seed)
    w, b, leak = np.zeros(len(keys)), -7.0, float(np.log(y.mean() / 2))
    m1, m2, n1, n2, step = np.zeros(len(keys)), np.zeros(len(keys)), np.zeros(2), np.zeros(2), 0
    for _ in range(epochs):
        order = rng.permutation(len(rows))
        for lo in range(0, len(rows), batch):
            part = [i for i in order[lo : lo + batch] if bags[i][0]]
            if not part:
                continue
            size = np.array([bags[i][0] for i in part])
            base = np.cumsum(size) - size
            sent = np.concatenate([bags[i][1] + o for i, o in zip(part, base)])
            word = np.concatenate([bags[i][2] for i in part])
            z = np.bincount(sent, weights=w[word], minlength=int(size.sum())) + b
            loss = np.add.reduceat(np.logaddexp(0, z), base) + np.logaddexp(0, leak)
            p_doc = np.clip(-np.expm1(-loss), 1e-9, 1)
            pull = np.where(y[part] > 0, -(1 - p_doc) / p_doc, 1.0)
            g = np.repeat(pull, size) / (1 + np.exp(-z)) / len(part)
            u, back = np.unique(word, return_inverse=True)
            d = np.bincount(back, weights=g[sent], minlength=len(u)) + decay * w[u] / len(part)
            step += 1
            fix1, fix2 = 1 - 0.9**step, 1 - 0.99**step
            m1[u] += 0.1 * (d - m1[u])
            m2[u] += 0.01 * (d * d - m2[u])
            w[u] -= rate * (m1[u] / fix1) / (np.sqrt(m2[u] / fix2) + 1e-8)
            d = np.array([g.sum(), float(pull.mean() / (1 + np.exp(-leak)))])
            n1 += 0.1 * (d - n1)
            n2 += 0.01 * (d * d - n2)
            move = rate * (n1 / fix1) / (np.sqrt(n2 / fix2) + 1e-8)
            b, leak = b - float(move[0]), leak - float(move[1])
    kept = np.abs(w) >= least_weight
    return ToxicModel(keys[kept], w[kept], float(b))


def fit(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", target: str = "toxic",
        max_rows: int = MAX_ROWS) -> ToxicModel:
    return train(labelled_sample(docs, labels, target, id_col=id_col, text_col=text_col, max_rows=max_rows))


_OFFENCE = pa.list_(pa.struct([("start_byte", pa.int64()), ("end_byte", pa.int64()), ("score", pa.float64())]))


def score(docs: DataFrame, model: ToxicModel, *, id_col: str = "doc_id", text_col: str = "text", blame: float = 0.5) -> DataFrame:
    """id, score and offences: the sentences with a score of at least ``blame``, as byte ranges of the UTF-8 text."""

    def run(batches):
        for batch in batches:
            for lo, hi, texts in tb.slices(batch.column(1), lower=True):
                doc, z, (first, begin, end) = model.scores(texts)
                found: list[list] = [[] for _ in range(texts.n)]
                p = 1 / (1 + np.exp(-np.clip(z, -40, 40)))
                for s in np.flatnonzero(p >= blame).tolist():
                    d = int(np.searchsorted(first, s, side="right")) - 1
                    o = int(texts.offsets[d])
                    found[d].append({"start_byte": max(int(begin[s]) - o, 0), "end_byte": int(end[s]) - o, "score": float(p[s])})
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo), pa.array(doc), pa.array(found, _OFFENCE)], names=[id_col, "score", "offences"])

    schema = T.StructType([
        id_field(docs, id_col), T.StructField("score", T.DoubleType()),
        T.StructField("offences", T.ArrayType(T.StructType([T.StructField("start_byte", T.LongType()), T.StructField("end_byte", T.LongType()), T.StructField("score", T.DoubleType())])))])
    return docs.select(id_col, F.col(text_col).cast("string").alias(text_col)).mapInArrow(run, schema)
