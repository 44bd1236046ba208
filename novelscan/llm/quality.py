"""Quality classifier: learned vectors of hashed words, word pairs and character n-grams.

A document is the mean of the vectors of its features (words, pairs of consecutive words, and
character 3- and 4-grams that may hold a word's border); a softmax layer turns the mean into class
probabilities. Vectors and layer are trained together by minibatch stochastic gradient descent in
numpy on a bounded sample of labelled documents (``max_rows``), whole texts each.

At scoring time the layer is folded into the vectors: the score of a two-class softmax of a mean is
the sigmoid of a mean of one number per feature, so a document costs one look-up per feature.

Null and empty texts have no features: the trained bias alone scores them. Without any usable
label all scores are 0.5; a label other than 0 and 1 is an error. Repeated rows are scored each; only the id and text columns are read.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import textbytes as tb
from ._common import id_field, labelled_sample

BITS = 17
GRAMS = (3, 4)
MAX_ROWS = 4000
_SPACED = np.where(tb.SOLID, np.arange(256), 0x20).astype(np.uint8)
_PAIR, _AGAIN = np.uint64(0xD6E8FEB86659FD93), np.uint64(0xA24BAED4963EE407)  # a word and itself: one pair for all words


def features(texts: tb.Texts, bits: int = BITS) -> list[tuple[np.ndarray, np.ndarray]]:
    """Kinds of features of a slice: bucket numbers, and the first of every text (n+1 values)."""
    shift = np.uint64(64 - bits)
    starts, ends, first = texts.words(tb.SOLID)
    wh = texts.hashes(starts, ends)
    out = [((wh >> shift).astype(np.int32), first)]
    if len(wh) > 1:
        doc = np.repeat(np.arange(texts.n), np.diff(first))
        both = np.flatnonzero(doc[1:] == doc[:-1])
        pair = np.where(wh[1:] == wh[:-1], _AGAIN, tb.mix(wh[:-1] * _PAIR + wh[1:]))[both]
        out.append(((pair >> shift).astype(np.int32), np.searchsorted(doc[both], np.arange(texts.n + 1))))
    buf = _SPACED[texts.buf]
    space = np.concatenate([[0], np.cumsum(buf == 0x20, dtype=np.int32)])
    p, inv = tb.powers(len(buf) + 1)
    sums = np.zeros(len(buf) + 1, dtype=np.uint64)
    np.cumsum((buf.astype(np.uint64) + np.uint64(1)) * p[: len(buf)], out=sums[1:])
    for n in GRAMS:
        m = len(buf) - n + 1
        if m <= 0:
            continue
        inner = space[n - 1 : n - 1 + m] == space[1 : 1 + m]  # white space at the first and last place only
        at = np.flatnonzero(inner)
        h = ((sums[at + n] - sums[at]) * inv[at] + np.uint64(n)) * tb._C2
        out.append(((h >> shift).astype(np.int32), np.searchsorted(at, texts.offsets)))
    return out


@dataclass
class QualityModel:
    folded: np.ndarray  # one number a bucket
    bias: float
    bits: int = BITS

    def scores(self, texts: tb.Texts) -> np.ndarray:
        total, count = np.zeros(texts.n), np.zeros(texts.n)
        for buckets, first in features(texts, self.bits):
            run = np.concatenate([[0.0], np.cumsum(self.folded[buckets], dtype=np.float64)])
            total += run[first[1:]] - run[first[:-1]]
            count += np.diff(first)
        z = np.clip(total / np.maximum(count, 1) + self.bias, -30, 30)
        return 1 / (1 + np.exp(-z))


def train(rows: list[tuple[str, int]], *, bits: int = BITS, dim: int = 8, epochs: int = 6, batch: int = 32,
          rate: float = 4.0, least_steps: int = 600, seed: int = 7) -> QualityModel:
    """Fit vectors and softmax layer by minibatch gradient descent with a falling rate."""
    classes = {y for _, y in rows}
    if classes - {0, 1}:
        raise ValueError("a label is 0 or 1")
    if len(classes) < 2:
        return QualityModel(np.zeros(1 << bits, dtype=np.float32), 0.0, bits)
    buckets, weights, first = [], [], [0]
    for _, _, texts in tb.slices(pa.array([t for t, _ in rows], pa.large_string())):
        kinds = features(texts, bits)
        for i in range(texts.n):
            all_of = np.concatenate([b[f[i] : f[i + 1]] for b, f in kinds])
            u, c = np.unique(all_of, return_counts=True)
            buckets.append(u)
            weights.append((c / max(len(all_of), 1)).astype(np.float32))
            first.append(first[-1] + len(u))
    y = np.array([v for _, v in rows])
    epochs = max(epochs, -(-least_steps * batch // len(rows)))
    rng = np.random.default_rng(seed)
    table = rng.normal(0, 0.1, (1 << bits, dim)).astype(np.float32)
    layer, bias = rng.normal(0, 0.1, (dim, 2)).astype(np.float32), np.zeros(2, dtype=np.float32)
    steps, step = epochs * -(-len(rows) // batch), 0
    for _ in range(epochs):
        order = rng.permutation(len(rows))
        for lo in range(0, len(rows), batch):
            part = order[lo : lo + batch]
            size = [len(buckets[i]) for i in part]
            full = np.array(size) > 0
            ids, w = np.concatenate([buckets[i] for i in part]), np.concatenate([weights[i] for i in part])
            at = (np.cumsum(size) - size)[full]
            mean = np.zeros((len(part), dim), dtype=np.float32)
            if len(at):
                mean[full] = np.add.reduceat(table[ids] * w[:, None], at, axis=0)
            z = mean @ layer + bias
            z -= z.max(axis=1, keepdims=True)
            prob = np.exp(z)
            prob /= prob.sum(axis=1, keepdims=True)
            prob[np.arange(len(part)), y[part]] -= 1
            grad = prob / len(part)
            back = grad @ layer.T
            now = rate * (1 - step / steps)
            layer -= now * 0.25 * (mean.T @ grad)
            bias -= now * 0.05 * grad.sum(axis=0)
            u, where = np.unique(ids, return_inverse=True)
            row = np.repeat(np.arange(len(part)), size)
            move = np.stack([np.bincount(where, weights=w * back[row, k], minlength=len(u)) for k in range(dim)], axis=1)
            table[u] -= (now * len(part) * move).astype(np.float32)
            step += 1
    folded = (table @ (layer[:, 1] - layer[:, 0])).astype(np.float32)
    return QualityModel(folded, float(bias[1] - bias[0]), bits)


def fit(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", target: str = "quality",
        max_rows: int = MAX_ROWS) -> QualityModel:
    return train(labelled_sample(docs, labels, target, id_col=id_col, text_col=text_col, max_rows=max_rows))


def score(docs: DataFrame, model: QualityModel, *, id_col: str = "doc_id", text_col: str = "text", name: str = "score") -> DataFrame:
    """id and score of every row; one pass, no shuffle."""

    def run(batches):
        for batch in batches:
            for lo, hi, texts in tb.slices(batch.column(1)):
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array(model.scores(texts))], names=[id_col, name])

    return docs.select(id_col, F.col(text_col).cast("string").alias(text_col)).mapInArrow(
        run, T.StructType([id_field(docs, id_col), T.StructField(name, T.DoubleType())]))


def keep_good(docs: DataFrame, model: QualityModel, *, text_col: str = "text", least: float = 0.3) -> DataFrame:
    """Rows scoring at least ``least``, with all their columns; one pass, no shuffle."""
    at = docs.columns.index(text_col)

    def run(batches):
        for batch in batches:
            for lo, hi, texts in tb.slices(batch.column(at)):
                yield batch.slice(lo, hi - lo).filter(pa.array(model.scores(texts) >= least))

    return docs.mapInArrow(run, docs.schema)
