"""The scan on streams: irrevocable scores, late by the look-ahead at most.

Points are taken in position order; early ones wait, repeats and points already passed are dropped.
A position is reported once its window and look-ahead have arrived, so the reported rows are those
of the batch scan with the same look-ahead; with ``lookahead=0`` that is as soon as its window is
whole.

State is kept per series in parts: a small head (best score, counters, points that came early), the
recent points with their pending marks, and the older history in pages. A micro-batch reads the
head and the recent part; a page is written once, and read only by a search that goes back that far,
newest first. So a batch costs what it searches, not what has been kept. With ``lag`` pages beyond it
are removed and the state is bounded; without it the history is the series itself, in the state
store on disk.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from contextlib import contextmanager

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from ..functions.znorm import Windows, pow2_at_least
from ..operators.baselines import amnesic_step
from ..operators.scan import LeftDiscordScan, ScanOptions
from ..storage import fresh_path

ROWS = "series_id string, pos long, approx_score double, status string, upper_bound double, nn_pos long, reported_at long"
MAX_PAGE = 4096
STORE = "spark.sql.streaming.stateStore.providerClass"
ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


class OrderedBuffer:
    """Releases values in position order; early ones wait, old ones are dropped."""

    def __init__(self):
        self.next, self.waiting = 1, {}

    def take(self, pos: np.ndarray, value: np.ndarray) -> np.ndarray:
        for p, v in zip(pos.tolist(), value.tolist()):
            if p >= self.next:
                self.waiting.setdefault(p, v)
        out = []
        while self.next in self.waiting:
            out.append(self.waiting.pop(self.next))
            self.next += 1
        return np.array(out, dtype=float)


class OnlineScan:
    """A scan that keeps recent points and leaves older ones to a store of pages. Positions stay those of the whole series.

    pages has get(number) -> array, put(number, array) and drop(number); by default they stay in memory.
    """

    def __init__(self, options: ScanOptions, pages=None):
        self.scan, self.buffer, self.pages = LeftDiscordScan(options), OrderedBuffer(), _Memory() if pages is None else pages
        self.scan.older = self.older
        self.first_page = 0
        # What a first search needs, so that most searches read no page.
        self.recent = 2 * options.piece + min(options.ahead, 1 << 20) + options.m
        self.page = min(pow2_at_least(self.recent), MAX_PAGE)

    def older(self, lo: int, hi: int) -> np.ndarray:
        """Points lo..hi-1 of the pages."""
        parts = [self.pages.get(k) for k in range(lo // self.page, -(-hi // self.page))]
        base = lo // self.page * self.page
        return np.concatenate(parts)[lo - base : hi - base] if parts else np.zeros(0)

    def push(self, pos, value, last: bool = False) -> dict[str, np.ndarray]:
        got = self.scan.feed(self.buffer.take(pos, value).reshape(1, -1), last=last)
        got["pos"] = got["pos"] + self.scan.origin
        self._turn_over()
        return got

    def _turn_over(self) -> None:
        """Moves whole pages out of the recent part, and drops pages that no search can reach."""
        s, size = self.scan, self.page
        while min(s.next, s.values.shape[1]) > self.recent + size:
            self.pages.put(s.origin // size, s.values[0, :size])
            s.values, s._bits, s._bound, s._near = s.values[:, size:], s._bits[size:], s._bound[size:], s._near[size:]
            s.next -= size
            s.origin += size
        if s.o.lag is not None:
            while (self.first_page + 1) * size <= min(s.origin, s.origin + s.next - s.o.lag - 1):
                self.pages.drop(self.first_page)
                self.first_page += 1

    def head(self) -> bytes:
        s = self.scan
        return pickle.dumps((s.next, s.origin, s.bsf, s.record, s.last, s.kernel_calls, s.points, self.buffer.next, self.buffer.waiting, self.first_page))

    def body(self) -> bytes:
        s = self.scan
        return pickle.dumps((s.values, s._bits, s._bound, s._near))

    def restore(self, head: bytes, body: bytes) -> None:
        s = self.scan
        s.next, s.origin, s.bsf, s.record, s.last, s.kernel_calls, s.points, self.buffer.next, self.buffer.waiting, self.first_page = pickle.loads(head)
        s.values, s._bits, s._bound, s._near = pickle.loads(body)


class _Memory(dict):
    def put(self, k: int, values: np.ndarray) -> None:
        self[k] = values.copy()

    def drop(self, k: int) -> None:
        self.pop(k, None)


class _Pages:
    """Pages of one series in a map state, with those read in this micro-batch at hand."""

    def __init__(self, state):
        self.state, self.read = state, {}

    def get(self, k: int) -> np.ndarray:
        if k not in self.read:
            self.read[k] = np.frombuffer(self.state.getValue((k,))[0])
        return self.read[k]

    def put(self, k: int, values: np.ndarray) -> None:
        self.state.updateValue((k,), (np.ascontiguousarray(values).tobytes(),))

    def drop(self, k: int) -> None:
        if self.state.containsKey((k,)):
            self.state.removeKey((k,))
        self.read.pop(k, None)


class LeftDiscordProcessor(StatefulProcessor):
    def __init__(self, options: ScanOptions):
        self.options = options

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.head = handle.getValueState("head", "blob binary")
        self.body = handle.getValueState("recent", "blob binary")
        self.pages = handle.getMapState("pages", "page long", "points binary")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        online = OnlineScan(self.options, _Pages(self.pages))
        if self.head.exists():
            online.restore(self.head.get()[0], self.body.get()[0])
        parts = [b[["pos", "value"]] for b in rows]
        table = pd.concat(parts) if parts else pd.DataFrame({"pos": [], "value": []})
        got = online.push(table["pos"].to_numpy(), table["value"].to_numpy())
        self.head.update((online.head(),))
        self.body.update((online.body(),))
        n = len(got["pos"])
        if n:
            yield pd.DataFrame({
                "series_id": [key[0]] * n, "pos": got["pos"] + 1, "approx_score": got["score"], "status": got["status"], "upper_bound": np.where(np.isfinite(got["bound"]), got["bound"], np.nan),
                "nn_pos": pd.array(np.where(got["near"] >= 0, got["near"] + 1, 0), dtype="Int64"), "reported_at": [online.buffer.next - 1] * n})

    def close(self) -> None:
        pass


@contextmanager
def paged_state(spark: SparkSession):
    """State in parts needs the state store on disk; the session's own setting comes back afterwards."""
    before = spark.conf.get(STORE, None)
    spark.conf.set(STORE, ROCKS)
    try:
        yield
    finally:
        spark.conf.set(STORE, before) if before is not None else spark.conf.unset(STORE)


def stream_left_discords(points: DataFrame, m: int, split: int, **options) -> DataFrame:
    """points: streaming (series_id, pos, value, ...). One append-mode row per settled position.

    The query is to be started inside ``paged_state``, as ``run_to_end`` does.
    """
    opt = ScanOptions(m=m, split=split, **options)
    if opt.lookahead == "all":
        raise ValueError("a stream has no end to look ahead to")
    if opt.side != "left" or opt.block_lags:
        raise ValueError("a stream is scanned to the left, position by position")
    return points.select("series_id", F.col("pos").cast("long").alias("pos"), F.col("value").cast("double").alias("value")).groupBy("series_id").transformWithStateInPandas(
        LeftDiscordProcessor(opt), ROWS, "Append", "None")


class AmnesicProcessor(StatefulProcessor):
    """Scores of online clusters with forgetting: the state is the clusters and the last window's points."""

    def __init__(self, clusters: dict[str, tuple[np.ndarray, np.ndarray]], m: int, split: int):
        self.clusters, self.m, self.split = clusters, m, split

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.kept = handle.getValueState("kept", "blob binary")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        m = self.m
        if self.kept.exists():
            buffer, tail, first, c, weight = pickle.loads(self.kept.get()[0])
        else:
            c, weight = (a.copy() for a in self.clusters[key[0]])
            buffer, tail, first = OrderedBuffer(), np.zeros(0), 1
        parts = [b[["pos", "value"]] for b in rows]
        table = pd.concat(parts) if parts else pd.DataFrame({"pos": [], "value": []})
        x = np.concatenate([tail, buffer.take(table["pos"].to_numpy(), table["value"].to_numpy())])
        out = []
        for k in range(len(x) - m + 1):
            if first + k >= self.split:
                v = x[k : k + m]
                sd = v.std()
                out.append((first + k, amnesic_step((v - v.mean()) / sd if sd > 0 else np.zeros(m), c, weight)))
        done = max(0, len(x) - m + 1)
        self.kept.update((pickle.dumps((buffer, x[done:], first + done, c, weight)),))
        if out:
            yield pd.DataFrame({"series_id": [key[0]] * len(out), "pos": [p for p, _ in out], "score": [s for _, s in out]})

    def close(self) -> None:
        pass


def stream_amnesic_clusters(points: DataFrame, clusters: DataFrame, m: int, split: int) -> DataFrame:
    """Streaming form of the amnesic baseline. clusters are those of ``baselines.train_clusters``: a few rows a series, sent to the tasks.

    The query is to be started inside ``paged_state``, as ``run_to_end`` does.
    """
    found: dict[str, list] = {}
    for r in clusters.orderBy("series_id", "cluster").toLocalIterator():
        found.setdefault(r.series_id, []).append((r.centre, r.share))
    start = {k: (np.array([c for c, _ in v], dtype=float), np.array([w for _, w in v], dtype=float)) for k, v in found.items()}
    return points.select("series_id", F.col("pos").cast("long").alias("pos"), F.col("value").cast("double").alias("value")).groupBy("series_id").transformWithStateInPandas(
        AmnesicProcessor(start, m, split), "series_id string, pos long, score double", "Append", "None")


def watch_pattern(points: DataFrame, pattern: list[float], radius: float) -> DataFrame:
    """Windows of a stream within a radius of a known pattern: (series_id, pos, distance)."""
    m = len(pattern)

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        buffer, tail, first = pickle.loads(state.get[0]) if state.exists else (OrderedBuffer(), np.zeros(0), 1)
        parts = [b[["pos", "value"]] for b in batches]
        rows = pd.concat(parts) if parts else pd.DataFrame({"pos": [], "value": []})
        x = np.concatenate([tail, buffer.take(rows["pos"].to_numpy(), rows["value"].to_numpy())])
        hits = []
        if len(x) >= m:
            w = Windows(np.concatenate([np.array(pattern, float), [np.nan], x]), m)
            d = w.distances(w.query(0), m + 1, w.n)
            hits = [(first + k, float(d[k])) for k in np.flatnonzero(d <= radius).tolist()]
            first, x = first + len(x) - m + 1, x[len(x) - m + 1 :]
        state.update((pickle.dumps((buffer, x, first)),))
        if hits:
            yield pd.DataFrame({"series_id": [key[0]] * len(hits), "pos": [p for p, _ in hits], "distance": [d for _, d in hits]})

    return points.select("series_id", F.col("pos").cast("long").alias("pos"), F.col("value").cast("double").alias("value")).groupBy("series_id").applyInPandasWithState(
        step, "series_id string, pos long, distance double", "blob binary", "append", GroupStateTimeout.NoTimeout)


def replay(series: DataFrame, parts: int, *, shuffled: bool = False, repeats: bool = False) -> DataFrame:
    """A stream of a finite series: files of consecutive positions, one a micro-batch; rows out of order or repeated on request."""
    spark, path = series.sparkSession, fresh_path(series.sparkSession, "replay")
    n = series.count()
    size = -(-n // parts)
    rows = series.select("series_id", F.col("pos").cast("long").alias("pos"), F.col("value").cast("double").alias("value"))
    order = F.xxhash64("pos") if shuffled else F.col("pos")
    for k in range(parts):
        part = rows.where((F.col("pos") > k * size) & (F.col("pos") <= (k + 1) * size))
        if shuffled:  # a few points arrive in the file before or after their own
            moved = F.pmod(F.xxhash64("pos"), F.lit(10))
            home = F.floor((F.col("pos") - 1) / size) + F.when(moved == 0, 1).when(moved == 1, -1).otherwise(0)
            part = rows.where(F.least(F.greatest(home, F.lit(0)), F.lit(parts - 1)) == k)
        if repeats:
            part = part.unionAll(part.where(F.pmod(F.xxhash64("pos"), F.lit(7)) == 0))
        part.coalesce(1).sortWithinPartitions(order).write.mode("append").parquet(path)
    return spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(path)


def run_to_end(stream: DataFrame, name: str, told: list | None = None, *, at_once: bool = False) -> DataFrame:
    """Runs a finite stream until its input is used up; the appended rows as a table.

    at_once takes micro-batches as the source offers them, for sources that know no end.

    told receives a row a micro-batch: (batch, rows in, milliseconds, keys or pages in the state, state bytes).
    """
    spark = stream.sparkSession
    out, state = fresh_path(spark, name), fresh_path(spark, f"{name}-state")
    with paged_state(spark):
        writer = stream.writeStream.outputMode("append").format("parquet").option("path", out).option("checkpointLocation", state)
        if at_once:
            query = writer.start()
            query.processAllAvailable()
            query.stop()
        else:
            query = writer.trigger(availableNow=True).start()
            query.awaitTermination()
    if told is not None:
        for p in query.recentProgress:
            kept = p.stateOperators
            told.append((p.batchId, p.numInputRows, p.durationMs.get("triggerExecution", 0), sum(s.numRowsTotal for s in kept), sum(state_bytes(s) for s in kept)))
    return spark.read.schema(stream.schema).parquet(out)


def state_bytes(operator) -> int:
    """Bytes that an operator's state takes, in memory or in the store's files, by the store's own account."""
    files = operator.customMetrics.get("rocksdbSstFileSize", 0) if operator.customMetrics else 0
    return max(operator.memoryUsedBytes, files)


def event_stream(spark: SparkSession, path: str, schema) -> DataFrame:
    """Events with a usable event time: the table's type without zone is cast, watermarked, and repeats within the watermark dropped."""
    raw = spark.readStream.schema(schema).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "10 minutes").dropDuplicatesWithinWatermark(["event_id"])
