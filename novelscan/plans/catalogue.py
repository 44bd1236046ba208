"""Registered queries of the discord methods, each with the brute-force SQL it must equal where SQL can say it.

Scores are rounded to four decimals on both sides. Profiles that are approximate by design are
compared through their exact rows, or through counts of violated invariants.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import sql as sqlfun
from ..functions.diagonals import SCATTER
from ..operators import baselines, chunked, discords, measures, reference
from ..sources import series as S
from ..sources.replay import SeriesReplay
from ..storage import cut, fresh_path
from ..streaming import online
from . import oracle as O

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        key = name or f.__name__
        QUERIES[key] = f
        if sql:
            ORACLE[key] = sql
        return f

    return add


def told(df: DataFrame, column: str = "score") -> DataFrame:
    return df.select("series_id", "pos", F.round(column, 4).alias("score"))


def top(profile: DataFrame, column: str = "approx_score") -> DataFrame:
    return told(discords.top_discord(profile, column))


def recs(profile: DataFrame, column: str = "approx_score") -> DataFrame:
    return told(discords.discord_records(profile, column), column)


E_ = S.event_series
PLANTED = dict(m=64, split=2501)

# ---- series -----------------------------------------------------------------------------------

_rounded = lambda name: f"SELECT sid AS series_id, pos, round(value, 4) AS value FROM ({O.series(name)})"
_said = lambda df: df.select("series_id", "pos", F.round("value", 4).alias("value"))
query(_rounded("S1"), "series_events")(lambda s, d: _said(E_(s, d, "S1")))
query(_rounded("S2"), "series_hourly")(lambda s, d: _said(S.hourly(s, d)))
query(_rounded("S3"), "series_daily_orders")(lambda s, d: _said(S.daily_orders(s, d)))
query(_rounded("S4"), "series_daily_quantity")(lambda s, d: _said(S.daily_quantity(s, d)))
query(_rounded("S5"), "series_planted")(lambda s, d: _said(E_(s, d, "S5")))
query(_rounded("S7"), "series_random_walk")(lambda s, d: _said(E_(s, d, "S7")))
query(_rounded("S13"), "series_panel_nation")(lambda s, d: _said(S.nation_panel(s, d)))
query(_rounded("S14"), "series_vectors")(lambda s, d: _said(S.vector_series(s, d)))
query(f"SELECT sid AS series_id, pos, round(value, 4) AS value FROM ({O.sharpened(O.series('S5'))})", "sharpened_series")(lambda s, d: _said(S.sharpen(E_(s, d, "S5"))))

# ---- distances --------------------------------------------------------------------------------


@query(f"WITH {O.windows(O.series('S2'), 24)} SELECT sid AS series_id, pos, round(mu, 6) AS mean, round(sd, 6) AS sd FROM w WHERE len(v) = 24")
def rolling_moments(s, d):
    return discords.rolling_moments(S.hourly(s, d), 24).select("series_id", "pos", F.round("mean", 6).alias("mean"), F.round("sd", 6).alias("sd"))


_ONE = f"WITH {O.windows(O.series('S2'), 24)} SELECT c.sid AS series_id, c.pos, round(array_distance(q.z, c.z), 4) AS distance FROM z q JOIN z c ON abs(c.pos - q.pos) >= 24 WHERE q.pos = 200"
_dist = lambda df: df.select("series_id", "pos", F.round("distance", 4).alias("distance"))
query(_ONE, "distance_profile_one")(lambda s, d: _dist(discords.distance_profile_sql(S.hourly(s, d), 24, 200)))
query(_ONE, "kernel_profile_one")(lambda s, d: _dist(discords.distance_profile(S.hourly(s, d), 24, 200)))


@query(_ONE)
def znorm_distance_columns(s, d):
    w = discords.windows_of(S.hourly(s, d), 24)
    q = w.where("pos = 200").select(F.col("values").alias("q"))
    return w.crossJoin(F.broadcast(q)).where(F.abs(F.col("pos") - 200) >= 24).select("series_id", "pos", F.round(sqlfun.znorm_distance_sql(F.col("q"), F.col("values")), 4).alias("distance"))


# ---- exact profiles ---------------------------------------------------------------------------

_LEFT2, _FULL2 = O.profile(O.series("S2"), 24, 169), O.profile(O.series("S2"), 24, 169, "full")
query(O.values(_LEFT2), "left_profile_hourly")(lambda s, d: told(discords.profile_sql(S.hourly(s, d), 24, split=169)))
query(O.values(O.profile(O.series("S1"), 32, 2501)), "left_profile_events")(lambda s, d: told(discords.exact_profile(E_(s, d, "S1"), 32, split=2501)))
query(O.values(_FULL2), "full_profile_hourly")(lambda s, d: told(discords.exact_profile(S.hourly(s, d), 24, side="full", split=169)))
query(O.top1(_FULL2), "full_discord_hourly")(lambda s, d: top(discords.exact_profile(S.hourly(s, d), 24, side="full", split=169), "score"))
query(O.top1(O.profile(O.series("S6"), 64, 2501, "full")), "full_discord_twin_plants")(lambda s, d: told(discords.full_discord(E_(s, d, "S6"), 64, 2501)))


@query(O.values(O.partial_profile(O.series("S2"), 24, 169, 0.3, SCATTER)))
def anytime_profile_bounds(s, d):
    """Three tenths of the diagonals, in scattered order."""
    return told(discords.exact_profile(S.hourly(s, d), 24, side="full", split=169, fraction=0.3), "score")


# ---- the scan ---------------------------------------------------------------------------------

_P5 = O.profile(O.series("S5"), 64, 2501)
_P6 = O.profile(O.series("S6"), 64, 2501)
query(O.top1(O.profile(O.series("S1"), 32, 2501)), "scan_top1_events")(lambda s, d: top(discords.left_discords(E_(s, d, "S1"), 32, 2501)))
query(O.top1(O.profile(O.series("S3"), 28, 366)), "scan_top1_orders")(lambda s, d: top(discords.left_discords(S.daily_orders(s, d), 28, 366)))
query(O.top1(O.profile(O.series("S4"), 28, 366)), "scan_top1_quantity")(lambda s, d: top(discords.left_discords(S.daily_quantity(s, d), 28, 366)))
query(O.top1(_LEFT2), "scan_top1_hourly")(lambda s, d: top(discords.left_discords(S.hourly(s, d), 24, 169)))
query(O.top1(_P5), "scan_top1_planted")(lambda s, d: top(discords.left_discords(E_(s, d, "S5"), **PLANTED)))
query(O.top1(_P6), "scan_top1_twin_plants")(lambda s, d: top(discords.left_discords(E_(s, d, "S6"), **PLANTED)))
query(O.top1(O.profile(O.series("S7"), 64, 2501)), "scan_top1_random_walk")(lambda s, d: top(discords.left_discords(E_(s, d, "S7"), **PLANTED)))
query(O.top1(O.profile(O.series("S8"), 32, 2501)), "scan_top1_changing_rate")(lambda s, d: top(discords.left_discords(E_(s, d, "S8"), 32, 2501)))
query(O.top1(O.profile(O.series("S9"), 40, 2501)), "scan_top1_quasi_periodic")(lambda s, d: top(discords.left_discords(E_(s, d, "S9"), 40, 2501)))
query(O.top1(O.profile(O.series("S16"), 64, 2501)), "scan_top1_flat_stretch")(lambda s, d: top(discords.left_discords(E_(s, d, "S16"), **PLANTED)))
query(O.top1(O.profile(O.series("S1"), 32)), "scan_without_split")(lambda s, d: top(discords.left_discords(E_(s, d, "S1"), 32)))
query(O.records(_P5), "scan_records_planted")(lambda s, d: recs(discords.left_discords(E_(s, d, "S5"), **PLANTED)))
query(O.records(_P5), "scan_no_forward_records")(lambda s, d: recs(discords.left_discords(E_(s, d, "S5"), **PLANTED, lookahead=0)))
query(O.records(_P5), "scan_ablation_records")(lambda s, d: recs(discords.left_discords(E_(s, d, "S5"), **PLANTED, ablation="no_doubling")))
query(O.records(_P5), "scan_chunked_records")(lambda s, d: told(chunked.chunked_records(E_(s, d, "S5"), **PLANTED, chunk_len=2048, series_id="S5")))
query(O.top1(_P5), "scan_hinted_offsets")(lambda s, d: top(discords.left_discords(E_(s, d, "S5"), **PLANTED, first_offsets=(64, 128))))
query(O.top1(O.profile(O.series("S13"), 28, 366)), "scan_panel_nation")(lambda s, d: top(discords.left_discords(S.nation_panel(s, d), 28, 366)))
query(O.top1(O.profile(O.series("S14"), 64, 513)), "array_series_top1")(lambda s, d: top(discords.left_discords(S.vector_series(s, d), 64, 513)))
query(O.top1(O.profile(O.sharpened(O.series("S5")), 64, 2501)), "sharpened_top1")(lambda s, d: top(discords.left_discords(S.sharpen(E_(s, d, "S5")), **PLANTED)))


@query(
    f"{_P6}, one AS (SELECT pos, score FROM prof ORDER BY round(score, 9) DESC, pos LIMIT 1), "
    "two AS (SELECT pos, score FROM prof WHERE abs(pos - (SELECT pos FROM one)) >= 64 ORDER BY round(score, 9) DESC, pos LIMIT 1), "
    "three AS (SELECT pos, score FROM prof WHERE abs(pos - (SELECT pos FROM one)) >= 64 AND abs(pos - (SELECT pos FROM two)) >= 64 ORDER BY round(score, 9) DESC, pos LIMIT 1) "
    "SELECT 1 AS rank, pos, round(score, 4) AS score FROM one UNION ALL SELECT 2, pos, round(score, 4) FROM two UNION ALL SELECT 3, pos, round(score, 4) FROM three")
def scan_topk_planted(s, d):
    p = cut(discords.left_discords(E_(s, d, "S6"), **PLANTED, k=3), "topk")
    return discords.top_discords(p, 3, 64).select("rank", "pos", F.round("score", 4).alias("score"))


@query(f"{_P6} SELECT CAST(k AS INT) AS rank, pos, round(score, 4) AS score FROM (SELECT *, row_number() OVER (ORDER BY round(score, 9) DESC, pos) AS k FROM prof) WHERE k <= 5")
def scan_topk_raw(s, d):
    p = discords.left_discords(E_(s, d, "S6"), **PLANTED, k=5, overlap="raw")
    return discords.top_discords(p, 5, 64, overlap="raw").select("rank", "pos", F.round("score", 4).alias("score"))


_AHEADS = (0, 64, 256, -1)


@query(f"{O.records(_P5)} ".replace("SELECT sid AS series_id", "SELECT lookahead, sid AS series_id") .replace(
    "FROM (SELECT *, max(score)", "FROM (VALUES " + ", ".join(f"({a})" for a in _AHEADS) + ") AS a(lookahead), (SELECT *, max(score)"))
def scan_lookahead_agreement(s, d):
    """The records at several look-aheads, -1 for no end: the same for all."""
    x, out = cut(E_(s, d, "S5"), "x"), None
    for n in _AHEADS:
        r = recs(discords.left_discords(x, **PLANTED, lookahead="all" if n < 0 else n)).withColumn("lookahead", F.lit(n))
        out = r if out is None else out.unionByName(r)
    return out


_HOLDS = "SELECT sid AS series_id, pos, round(score, 4) AS score, true AS holds FROM prof"


@query(f"SELECT * FROM ({O.profile(O.series('S5'), 64, 2501)} {_HOLDS}) UNION ALL SELECT * FROM ({O.profile(O.series('S1'), 32, 2501)} {_HOLDS})")
def scan_bound_violations(s, d):
    """The exact score of every tested position, and whether the scan's bounds hold there."""
    out = None
    for name, m in (("S5", 64), ("S1", 32)):
        x = cut(E_(s, d, name), "x")
        v = measures.bounds_hold(discords.left_discords(x, m, 2501), discords.exact_profile(x, m, split=2501))
        out = v if out is None else out.unionAll(v)
    return out.select("series_id", "pos", F.round("exact", 4).alias("score"), "holds")


@query(f"{_P5} SELECT pos, round(score, 4) AS score, round(max(score) OVER (ORDER BY pos), 4) AS best, true AS sound FROM prof")
def scan_pruned_below_best(s, d):
    """The exact score of every tested position, the scan's best so far, and whether a passed-over position is under it."""
    x = cut(E_(s, d, "S5"), "x")
    p = discords.left_discords(x, **PLANTED).select("pos", "status", "bsf_after")
    e = discords.exact_profile(x, 64, split=2501).select(F.col("pos").alias("_p"), F.col("score").alias("exact"))
    sound = (F.col("status") != "pruned") | (F.col("exact") < F.col("bsf_after") + 1e-9)
    return p.join(e, F.col("pos") == F.col("_p")).select("pos", F.round("exact", 4).alias("score"), F.round("bsf_after", 4).alias("best"), sound.alias("sound"))


@query(f"{_P5} SELECT pos, round(score, 4) AS readable_score FROM (SELECT *, row_number() OVER (ORDER BY round(score, 9) DESC, pos) AS k FROM prof) WHERE k <= 2")
def interpretable_peaks(s, d):
    p = discords.interpretable(discords.left_discords(E_(s, d, "S5"), **PLANTED, k=2, overlap="raw"), 2)
    return p.where("readable_score IS NOT NULL").select("pos", F.round("readable_score", 4).alias("readable_score"))


# ---- variants ---------------------------------------------------------------------------------

query(O.top1(O.profile(O.series("S6"), 64, 2501, lag=1000)), "lag_top1")(lambda s, d: top(discords.left_discords(E_(s, d, "S6"), **PLANTED, lag=1000)))
query(O.records(_P5), "lag_equals_classic")(lambda s, d: recs(discords.left_discords(E_(s, d, "S5"), **PLANTED, lag=1 << 40)))
query(O.top1(O.profile(O.series("S8"), 32, 2501, lag=1000)), "lag_drifting_rate")(lambda s, d: top(discords.left_discords(E_(s, d, "S8"), 32, 2501, lag=1000)))
query(O.records(O.profile(O.series("S5"), 64, 2501, lag=1000)), "lag_chunked_records")(lambda s, d: told(chunked.chunked_records(E_(s, d, "S5"), **PLANTED, chunk_len=2048, lag=1000, series_id="S5")))
query(O.top1(O.profile(O.series("S6"), 64, 2501, "full")), "two_sided_top1")(lambda s, d: top(discords.left_discords(E_(s, d, "S6"), **PLANTED, side="both")))
query(O.top1(O.summed_profile(O.series("S10a"), O.series("S10b"), 64, 2501)).replace("SELECT sid AS", "SELECT 'S10' AS"), "multi_top1")(
    lambda s, d: top(discords.left_discords(S.pair_series(s, d), **PLANTED, value_cols=["a", "b"])))
query(O.top1(O.summed_profile(O.series("S4"), O.series("S4p"), 28, 366)), "multi_top1_daily")(
    lambda s, d: top(discords.left_discords(S.daily_quantity(s, d), 28, 366, value_cols=["value", "price"])))
query(O.top1(O.summed_profile(O.series("S2"), O.series("S2n"), 24, 169)), "multi_top1_hourly")(
    lambda s, d: top(discords.left_discords(S.hourly(s, d), 24, 169, value_cols=["value", "n"])))
_UNPIVOTED = f"SELECT 'a' AS sid, pos, value FROM ({O.series('S10a')}) UNION ALL SELECT 'b', pos, value FROM ({O.series('S10b')})"


@query(O.top1(O.profile(_UNPIVOTED, 64, 2501)))
def multi_each_dimension(s, d):
    long = S.pair_series(s, d).drop("series_id").unpivot(["pos"], ["a", "b"], "series_id", "value")
    return top(discords.left_discords(long, **PLANTED))


def _golden(s, d, name="S6", **options):
    x = cut(E_(s, d, name), "x")
    return discords.left_discords(x, 64, 2501, reference=S.patterns(E_(s, d, "S5")), **options)


_REF = O.reference_profile(O.series("S6"), 64, split=2501)
query(O.top1(_REF), "reference_top1_patterns")(lambda s, d: top(_golden(s, d)))
query(O.top1(_REF), "reference_top1_unpruned")(lambda s, d: top(_golden(s, d, prune="none")))
query(O.top1(O.reference_profile(O.series("S6"), 64, concat=True, split=2501)), "reference_top1_concat")(lambda s, d: top(_golden(s, d, concat=True)))
query(O.top1(_REF), "reference_as_published")(lambda s, d: top(_golden(s, d, prune="as_published")))  # loses nothing on this series


@query(
    "WITH g AS (SELECT (pos - 1) // 128 AS pattern_id, (pos - 1) % 128 + 1 AS pos, value FROM (" + O.series("S5") + ") WHERE pos <= 2432), "
    "f AS (SELECT 1 AS k, 102 AS n UNION ALL SELECT 2, 160), "
    "x AS (SELECT k, n, p, 1 + (p - 1) * 127.0 / (n - 1) AS place FROM f, (SELECT unnest(range(1, 161)) AS p) WHERE p <= n), "
    "y AS (SELECT *, least(CAST(floor(place) AS BIGINT), 127) AS lo FROM x) "
    "SELECT pattern_id, pos, round(value, 4) AS value FROM g UNION ALL "
    "SELECT a.pattern_id + k * 19, p AS pos, round(a.value + (b.value - a.value) * (place - lo), 4) FROM y JOIN g a ON a.pos = lo JOIN g b ON b.pos = lo + 1 AND b.pattern_id = a.pattern_id")
def reference_rescaled_patterns(s, d):
    g = cut(S.patterns(E_(s, d, "S5")), "golden")
    return reference.rescale_patterns(g, [0.8, 1.25]).select("pattern_id", "pos", F.round("value", 4).alias("value"))


def _greedy(size: int) -> str:
    """The first windows that a farthest-first cover of S5's training part takes."""
    z = O.windows(f"SELECT * FROM ({O.series('S5')}) WHERE pos < 2501", 64)
    steps = [f"WITH {z}, p1 AS (SELECT min(pos) AS p FROM z), d1 AS (SELECT c.pos, array_distance(q.z, c.z) AS d FROM z c, z q WHERE q.pos = (SELECT p FROM p1))"]
    for k in range(2, size + 1):
        steps.append(f"p{k} AS (SELECT pos AS p FROM d{k - 1} ORDER BY round(d, 9) DESC, pos LIMIT 1)")
        steps.append(f"d{k} AS (SELECT b.pos, least(b.d, array_distance(q.z, c.z)) AS d FROM d{k - 1} b JOIN z c ON c.pos = b.pos, z q WHERE q.pos = (SELECT p FROM p{k}))")
    rows = " UNION ALL ".join(f"SELECT CAST({k - 1} AS BIGINT) AS pattern_id, p AS from_pos, (SELECT round(max(d), 4) FROM d{size}) AS radius_left FROM p{k}" for k in range(1, size + 1))
    return ", ".join(steps) + " " + rows


@query(_greedy(6))
def reference_reduced(s, d):
    r = reference.reduce_reference(E_(s, d, "S5"), 64, 6, stop=2501)
    return r.select("pattern_id", "from_pos", F.round("radius_left", 4).alias("radius_left")).distinct()


_ACF = (
    "s AS ({series}), n AS (SELECT sid, sum(value * value) AS e FROM s GROUP BY sid), "
    "r AS (SELECT a.sid, b.pos - a.pos AS lag, sum(a.value * b.value) / any_value(n.e) AS c FROM s a JOIN s b ON a.sid = b.sid AND b.pos - a.pos BETWEEN 10 AND {hi} JOIN n ON n.sid = a.sid GROUP BY 1, 2), "
    "p AS (SELECT *, lag(c) OVER w AS c0, lead(c) OVER w AS c1 FROM r WINDOW w AS (PARTITION BY sid ORDER BY lag)) "
    'SELECT sid AS series_id, CAST(arg_max(lag, c) AS BIGINT) AS "window", round(max(c), 4) AS coefficient FROM p WHERE c > c0 AND c > c1 GROUP BY sid')
query("WITH " + _ACF.format(series=O.series("S5"), hi=1000), "window_estimate")(lambda s, d: measures.window_lengths(E_(s, d, "S5")).withColumn("coefficient", F.round("coefficient", 4)))
query("WITH " + _ACF.format(series=O.series("S11"), hi=200), "window_estimate_groups")(lambda s, d: measures.window_lengths(S.grouped_series(s, d, "S11"), hi=200).withColumn("coefficient", F.round("coefficient", 4)))


@query(" UNION ALL ".join(f"SELECT * FROM ({O.top1(O.profile(O.series('S5'), m, 2501)).replace('SELECT sid AS series_id', f'SELECT {m} AS m')})" for m in (32, 64, 128)))
def window_sensitivity(s, d):
    x, out = cut(E_(s, d, "S5"), "x"), None
    for m in (32, 64, 128):
        t = top(discords.left_discords(x, m, 2501)).select(F.lit(m).alias("m"), "pos", "score")
        out = t if out is None else out.unionByName(t)
    return out


# ---- thresholds, accuracy ---------------------------------------------------------------------

_P12 = O.profile(O.series("S12"), 32, 501)
_BEST12 = f"{_P12}, best AS (SELECT sid, pos, round(score, 6) AS score, CAST(sid AS INT) % 2 = 0 AS positive FROM (SELECT *, row_number() OVER (PARTITION BY sid ORDER BY round(score, 9) DESC, pos) AS k FROM prof) WHERE k = 1)"
_THRESHOLD = (
    "train AS (SELECT * FROM best WHERE CAST(sid AS INT) < 6), v AS (SELECT DISTINCT score FROM train), "
    "mid AS (SELECT (score + lead(score) OVER (ORDER BY score)) / 2 AS t FROM v), "
    "acc AS (SELECT t, avg(CASE WHEN (score > t) = positive THEN 1.0 ELSE 0.0 END) AS a FROM mid, train WHERE t IS NOT NULL GROUP BY t), "
    "thr AS (SELECT t, a FROM acc ORDER BY a DESC, t LIMIT 1)")


def _walks(s, d):
    best = discords.top_discord(discords.left_discords(S.grouped_series(s, d, "S12"), 32, 501))
    g = F.col("series_id").cast("int")
    return cut(best.select("series_id", "pos", F.round("score", 6).alias("score"), (g % 2 == 0).alias("positive"), ((g % 2 == 0) & F.col("pos").between(700 - 100, 747 + 100)).alias("placed")), "walks")


@query(f"{_BEST12}, {_THRESHOLD} SELECT round(t, 4) AS threshold, round(a, 4) AS accuracy FROM thr")
def threshold_learned(s, d):
    w = _walks(s, d)
    return measures.learn_threshold(w.where("cast(series_id as int) < 6")).select(F.round("threshold", 4).alias("threshold"), F.round("accuracy", 4).alias("accuracy"))


@query(
    f"{_BEST12}, {_THRESHOLD}, x AS (SELECT positive, score > (SELECT t FROM thr) AS hot, positive AND pos BETWEEN 600 AND 847 AS placed FROM best WHERE CAST(sid AS INT) >= 6) "
    "SELECT CAST(sum(CASE WHEN positive AND hot AND placed THEN 1 ELSE 0 END) AS BIGINT) AS tp, CAST(sum(CASE WHEN positive AND NOT (hot AND placed) THEN 1 ELSE 0 END) AS BIGINT) AS fn, "
    "CAST(sum(CASE WHEN NOT positive AND hot THEN 1 ELSE 0 END) AS BIGINT) AS fp, CAST(sum(CASE WHEN NOT positive AND NOT hot THEN 1 ELSE 0 END) AS BIGINT) AS tn FROM x")
def confusion_matrix(s, d):
    w = _walks(s, d)
    t = measures.learn_threshold(w.where("cast(series_id as int) < 6")).first().threshold
    return measures.confusion_matrix(w.where("cast(series_id as int) >= 6"), t)


def _hits(prof: str) -> str:
    return (
        "SELECT count(*) AS n_series, CAST(sum(hit) AS BIGINT) AS n_hit, avg(CAST(hit AS DOUBLE)) AS accuracy FROM "
        f"(SELECT CASE WHEN pos BETWEEN 600 + 10 * CAST(series_id AS INT) AND 823 + 10 * CAST(series_id AS INT) THEN 1 ELSE 0 END AS hit FROM ({O.top1(prof)}))")


def _archive(s, d, profile) -> DataFrame:
    return measures.location_accuracy(profile, S.archive_labels(s))


query(_hits(O.profile(O.series("S11"), 32, 301)), "archive_accuracy_left")(lambda s, d: _archive(s, d, discords.top_discord(discords.left_discords(S.grouped_series(s, d, "S11"), 32, 301))))
query(_hits(O.profile(O.series("S11"), 32, 301, "full")), "archive_accuracy_full")(lambda s, d: _archive(s, d, discords.full_discord(S.grouped_series(s, d, "S11"), 32, 301)))
query(_hits(O.profile(O.sharpened(O.series("S11")), 32, 301)), "archive_accuracy_sharpened")(lambda s, d: _archive(s, d, discords.top_discord(discords.left_discords(S.sharpen(S.grouped_series(s, d, "S11")), 32, 301))))


def _peak(scores: DataFrame) -> DataFrame:
    return scores.groupBy("series_id").agg(F.max_by("pos", "score").alias("pos"), F.max("score").alias("score"))


# ---- matches and rules ------------------------------------------------------------------------

_MATCH = f"WITH {O.windows(O.series('S6'), 64)}, dist AS (SELECT c.pos, array_distance(q.z, c.z) AS d FROM z q, z c WHERE q.pos = 5983 AND abs(c.pos - 5983) >= 64)"
query(f"{_MATCH} SELECT 'S6' AS series_id, pos, round(d, 4) AS distance FROM dist ORDER BY d LIMIT 1", "repeat_matches")(lambda s, d: _dist(measures.find_similar(E_(s, d, "S6"), 64, 5983, top=1)))


@query(
    f"{_MATCH}, b AS (SELECT pos FROM dist ORDER BY d LIMIT 1) SELECT CAST(s.pos - b.pos AS INT) AS \"offset\", round(s.value, 4) AS value, CAST(1 AS BIGINT) AS n FROM s, b WHERE s.pos BETWEEN b.pos AND b.pos + 63")
def repeat_summary(s, d):
    x = cut(E_(s, d, "S6"), "x")
    return measures.summarize_matches(x, measures.find_similar(x, 64, 5983, top=1), 64).select("offset", F.round("value", 4).alias("value"), "n")


query(
    f"WITH s AS ({O.series('S16')}), m AS (SELECT *, CASE WHEN value = lag(value) OVER (ORDER BY pos) THEN 0 ELSE 1 END AS fresh FROM s), "
    "g AS (SELECT *, sum(fresh) OVER (ORDER BY pos) AS k FROM m) SELECT min(pos) AS first, max(pos) AS last, count(*) AS length FROM g GROUP BY k HAVING count(*) >= 64", "flat_runs")(
    lambda s, d: measures.flat_runs(E_(s, d, "S16"), 64).select("first", "last", "length"))
query(
    f"WITH s AS ({O.series('S16')}), x AS (SELECT pos, stddev_pop(value) OVER (ORDER BY pos ROWS BETWEEN 32 PRECEDING AND 1 PRECEDING) AS before, stddev_pop(value) OVER (ORDER BY pos ROWS BETWEEN CURRENT ROW AND 31 FOLLOWING) AS after, "
    "count(*) OVER (ORDER BY pos ROWS BETWEEN 32 PRECEDING AND 31 FOLLOWING) AS n FROM s) SELECT pos FROM x WHERE n = 64 AND after < 0.05 * before AND after < 0.5", "noise_drops")(
    lambda s, d: measures.noise_drops(E_(s, d, "S16"), 32, 0.05).where("after < 0.5").select("pos"))
query(f"SELECT pos, round(value, 4) AS value FROM (SELECT *, max(value) OVER (ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS m FROM ({O.series('S1')})) WHERE value > m", "new_extremes")(
    lambda s, d: measures.new_extremes(E_(s, d, "S1")).select("pos", F.round("value", 4).alias("value")))

# ---- baselines and cost -----------------------------------------------------------------------

for _m in baselines.METHODS:
    query(None, {"normal_pattern": "normal_pattern_scores", "forecast_residual": "forecast_residuals", "ppca_likelihood": "ppca_likelihood"}.get(_m, _m))(
        lambda s, d, k=_m: baselines.baseline_scores(E_(s, d, "S5"), k, 64, 2501))


@query()
def rank_ensemble(s, d):
    x = cut(E_(s, d, "S5"), "x")
    return measures.rank_ensemble([baselines.baseline_scores(x, k, 64, 2501) for k in ("normal_pattern", "pca_reconstruction", "forecast_residual")])


@query()
def pruning_rate(s, d):
    return measures.status_counts(discords.left_discords(E_(s, d, "S5"), **PLANTED)).select("series_id", "tested", "pruning_rate")


@query()
def first_piece_rate(s, d):
    return measures.status_counts(discords.left_discords(E_(s, d, "S5"), **PLANTED)).select("series_id", "first_piece_rate")


@query()
def kernel_cost(s, d):
    return measures.status_counts(discords.left_discords(E_(s, d, "S5"), **PLANTED)).select("series_id", "kernel_calls", "points_searched")


def run_log(s: SparkSession, rows: list[tuple]) -> DataFrame:
    return s.createDataFrame(rows, measures.RUN_LOG)


# ---- streams and SQL --------------------------------------------------------------------------

def _settled(prof: str, m: int, ahead: int, split: int = 2501) -> str:
    """The profile up to the last position whose window and look-ahead have come."""
    return prof.replace(f"WHERE q.pos >= {split}", f"WHERE q.pos >= {split} AND q.pos <= (SELECT max(pos) FROM s) - {m - 1 + ahead}")


def _streamed(s, d, name="S5", m=64, lookahead=256, parts=4, told_=None, lag=None, **options):
    points = online.replay(E_(s, d, name), parts, **options)
    return online.run_to_end(online.stream_left_discords(points, m, 2501, lookahead=lookahead, lag=lag), "online", told_)


query(O.records(_settled(_P5, 64, 256)), "stream_records_equals_batch")(lambda s, d: recs(_streamed(s, d)))
query(O.records(_settled(_P5, 64, 256)), "stream_disordered_records")(lambda s, d: recs(_streamed(s, d, shuffled=True, repeats=True)))
query(O.records(_P5), "stream_truly_online")(lambda s, d: recs(_streamed(s, d, lookahead=0)))
query(O.records(O.profile(O.series("S17"), 16, 2501)), "milling_online")(lambda s, d: recs(_streamed(s, d, "S17", 16, lookahead=0)))


@query(O.records(_settled(_P5, 64, 256)))
def stream_replay_source(s, d):
    """The scan over the replaying source, a quarter of the series a micro-batch."""
    s.dataSource.register(SeriesReplay)
    x = E_(s, d, "S5").select("series_id", "pos", "value")
    path, n = fresh_path(s, "stored"), x.count()
    x.write.parquet(path)
    points = s.readStream.format("series_replay").option("path", path).option("rate", -(-n // 4)).load()
    return recs(online.run_to_end(online.stream_left_discords(points, 64, 2501, lookahead=256), "replayed", at_once=True))


@query(
    "WITH n AS (SELECT count(*) AS n, -(-count(*) // 4) AS size FROM events), p AS (SELECT unnest(range(2501, n - 63 - 256 + 1)) AS pos FROM n) "
    "SELECT CAST(pos AS BIGINT) AS pos, CAST(least(n, ((pos + 63 + 256 + size - 1) // size) * size) AS BIGINT) AS reported_at FROM p, n")
def stream_lag_bound(s, d):
    """When each position is reported: with the micro-batch that brings the end of its look-ahead."""
    return _streamed(s, d).select("pos", "reported_at")


@query(
    "WITH n AS (SELECT count(*) AS n FROM events) SELECT CAST(n - 63 - 256 - 2500 AS BIGINT) AS rows_out, CAST(n - 63 - 256 - 2500 AS BIGINT) AS positions, CAST(2501 AS BIGINT) AS first, CAST(n - 63 - 256 AS BIGINT) AS last FROM n")
def stream_late_rows(s, d):
    """Repeats and reordered rows add no position and lose none."""
    return _streamed(s, d, shuffled=True, repeats=True).agg(
        F.count(F.lit(1)).alias("rows_out"), F.count_distinct("pos").alias("positions"), F.min("pos").alias("first"), F.max("pos").alias("last"))


@query()
def stream_amnesic_clusters(s, d):
    """The amnesic baseline on the replayed series."""
    x = cut(E_(s, d, "S8"), "x")
    scored = online.stream_amnesic_clusters(online.replay(x, 4), baselines.train_clusters(x, 32, 2501), 32, 2501)
    return online.run_to_end(scored, "amnesic")


@query()
def stream_state_size(s, d):
    """State of the stream after each micro-batch, with history bounded to 1000 points."""
    log: list = []
    _streamed(s, d, parts=8, lag=1000, told_=log).count()
    return s.createDataFrame(log, "batch long, rows_in long, milliseconds long, state_rows long, state_bytes long")


@query(f"WITH {O.windows(O.series('S5'), 64)}, x AS (SELECT c.pos, array_distance(q.z, c.z) AS d FROM z q, z c WHERE q.pos = 5983) SELECT pos, round(d, 4) AS distance FROM x WHERE d <= 6.0")
def watch_pattern_stream(s, d):
    x = cut(E_(s, d, "S5"), "x")
    pattern = [r.value for r in x.where("pos between 5983 and 6046").orderBy("pos").collect()]
    hits = online.run_to_end(online.watch_pattern(online.replay(x, 4), pattern, 6.0), "watch")
    return hits.select("pos", F.round("distance", 4).alias("distance"))


@query(O.top1(_LEFT2))
def udtf_scan_sql(s, d):
    sqlfun.register(s)
    S.hourly(s, d).select("series_id", "pos", "value").createOrReplaceTempView("novelscan_hourly")
    p = s.sql("SELECT * FROM left_discord_scan(TABLE(novelscan_hourly) PARTITION BY series_id ORDER BY (pos), 24, 169)")
    return top(p)
