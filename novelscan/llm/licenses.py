"""License scan by ordered signature rules.

Rules are regular expressions over the normalised words of a text (lower case, single spaces).
Those of mentions come from families (a licence's names, its versions) and templates; those of
licence bodies are written out one by one in ``license_texts``. They have an order of priority:
identifier lines, grants, bodies, titles, short names. Each has keywords: only where a keyword's
hash stands among a text's words is a stretch of ``REACH`` words around it cut out and only rules of
that keyword are run there. Of the detections of a text, one that lies within another's interval is
dropped if the other has higher priority, or the same and a longer interval, or the same interval
and an earlier rule. What only overlaps stays.

The base phrases are found at every place by comparing consecutive word hashes.

Null and wordless texts have no detections and score 0. Repeated rows are scanned each. Only the id
and text columns are read.
"""

from __future__ import annotations

import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import textbytes as tb
from ._common import id_field
from .license_texts import SIGNATURES

# --- fixed values: base phrases and labels ---
BASE = (("mit license", "mit"), ("apache license", "apache"), ("general public license", "gpl"))
# --- end of fixed values ---

#: label stem, name pattern, keywords, versions ("" where the licence has none)
FAMILIES = (
    ("mit", r"(?:mit|expat)", ("mit", "expat"), ("",)),
    ("mit-0", r"mit (?:0|no attribution)", ("mit",), ("",)),
    ("apache", r"apache(?: software)?", ("apache",), ("1.0", "1.1", "2.0")),
    ("agpl", r"(?:gnu )?(?:affero general public|agpl)", ("affero", "agpl", "agplv3"), ("1.0", "3.0")),
    ("lgpl", r"(?:gnu )?(?:(?:lesser|library) general public|lgpl)", ("lesser", "library", "lgpl", "lgplv3", "lgplv2"), ("2.0", "2.1", "3.0")),
    ("gpl", r"(?:gnu )?(?:general public|gpl)", ("general", "gpl", "gplv2", "gplv3"), ("1.0", "2.0", "3.0")),
    ("gfdl", r"(?:gnu )?(?:free documentation|gfdl)", ("documentation", "gfdl"), ("1.1", "1.2", "1.3")),
    ("bsd-2-clause", r"(?:bsd 2 clause|simplified bsd|freebsd)", ("bsd", "freebsd"), ("",)),
    ("bsd-3-clause", r"(?:bsd 3 clause|new bsd|modified bsd|revised bsd)", ("bsd",), ("",)),
    ("bsd-4-clause", r"(?:bsd 4 clause|original bsd)", ("bsd",), ("",)),
    ("bsd", r"bsd", ("bsd",), ("",)),
    ("mpl", r"(?:mozilla public|mpl)", ("mozilla", "mpl"), ("1.0", "1.1", "2.0")),
    ("epl", r"(?:eclipse public|epl)", ("eclipse", "epl"), ("1.0", "2.0")),
    ("cddl", r"(?:common development and distribution|cddl)", ("cddl", "distribution"), ("1.0", "1.1")),
    ("cpl", r"common public", ("common",), ("1.0",)),
    ("cc-by-nc-nd", r"(?:cc by nc nd|creative commons attribution non ?commercial no ?deriv(?:ative)?s?)", ("cc", "creative"), ("1.0", "2.0", "2.5", "3.0", "4.0")),
    ("cc-by-nc-sa", r"(?:cc by nc sa|creative commons attribution non ?commercial share ?alike)", ("cc", "creative"), ("1.0", "2.0", "2.5", "3.0", "4.0")),
    ("cc-by-nc", r"(?:cc by nc|creative commons attribution non ?commercial)", ("cc", "creative"), ("1.0", "2.0", "2.5", "3.0", "4.0")),
    ("cc-by-nd", r"(?:cc by nd|creative commons attribution no ?deriv(?:ative)?s?)", ("cc", "creative"), ("1.0", "2.0", "2.5", "3.0", "4.0")),
    ("cc-by-sa", r"(?:cc by sa|creative commons attribution share ?alike)", ("cc", "creative"), ("1.0", "2.0", "2.5", "3.0", "4.0")),
    ("cc-by", r"(?:cc by|creative commons attribution)", ("cc", "creative"), ("1.0", "2.0", "2.5", "3.0", "4.0")),
    ("cc0", r"(?:cc0|creative commons zero|cc zero)", ("cc0", "creative", "cc"), ("1.0",)),
    ("isc", r"isc", ("isc",), ("",)),
    ("zlib", r"zlib(?: libpng)?", ("zlib",), ("",)),
    ("artistic", r"artistic", ("artistic",), ("1.0", "2.0")),
    ("unlicense", r"unlicense", ("unlicense",), ("",)),
    ("wtfpl", r"(?:wtfpl|do what the fuck you want to public)", ("wtfpl", "fuck"), ("",)),
    ("bsl", r"(?:boost software|bsl)", ("boost", "bsl"), ("1.0",)),
    ("busl", r"(?:business source|busl)", ("business", "busl"), ("1.1",)),
    ("eupl", r"(?:european union public|eupl)", ("european", "eupl"), ("1.0", "1.1", "1.2")),
    ("osl", r"(?:open software|osl)", ("osl", "open"), ("1.0", "2.0", "2.1", "3.0")),
    ("afl", r"(?:academic free|afl)", ("academic", "afl"), ("1.1", "1.2", "2.0", "2.1", "3.0")),
    ("ms-pl", r"(?:microsoft public|ms pl)", ("microsoft", "ms"), ("",)),
    ("ms-rl", r"(?:microsoft reciprocal|ms rl)", ("microsoft", "ms"), ("",)),
    ("ofl", r"(?:sil open font|open font|ofl)", ("sil", "font", "ofl"), ("1.0", "1.1")),
    ("odbl", r"(?:open database|odbl)", ("database", "odbl"), ("1.0",)),
    ("odc-by", r"(?:open data commons attribution|odc by)", ("odc", "commons"), ("1.0",)),
    ("pddl", r"(?:public domain dedication and|pddl)", ("dedication", "pddl"), ("1.0",)),
    ("postgresql", r"postgresql", ("postgresql",), ("",)),
    ("psf", r"(?:python software foundation|psf)", ("python", "psf"), ("2.0",)),
    ("php", r"php", ("php",), ("3.0", "3.01")),
    ("ruby", r"ruby", ("ruby",), ("",)),
    ("openssl", r"openssl", ("openssl",), ("",)),
    ("sspl", r"(?:server side public|sspl)", ("server", "sspl"), ("1.0",)),
    ("elastic", r"elastic", ("elastic",), ("2.0",)),
    ("llama", r"llama(?: [0-9]+)? community", ("llama",), ("",)),
    ("openrail", r"(?:bigscience )?open ?rail(?: m)?", ("openrail", "bigscience", "rail"), ("",)),
)
_UNDER = r"(?:licensed|licenced|released|distributed|available|published|provided|covered|shared|dual licensed) (?:to you )?(?:under|by)(?: the)?(?: terms(?: and conditions)? of)?(?: (?:the|a|an))? "
_WORD_L = r"(?: (?:license|licence|public license))"
#: An identifier line may name several licences; only the own name's words are the detection.
_SPDX = r"spdx license identifier (?:(?:[a-z0-9]+ ){1,7}?(?:or|and|with) ){0,3}?"
#: (name, priority, weight, pattern for a version, pattern without one)
TEMPLATES = (
    ("identifier", 5, 1.0, _SPDX + r"(?P<own>{name}(?: v)? ?{version}(?: (?:only|or later))?)", _SPDX + r"(?P<own>{name})"),
    ("grant", 4, 0.95, _UNDER + r"{name}" + _WORD_L + r"?(?: agreement)?(?: \w+)?(?: version| v)? ?v?{version}", _UNDER + r"{name}" + _WORD_L + r"?"),
    ("title", 3, 0.8, r"{name}" + _WORD_L + r"(?: agreement)?(?: version| v)? ?v?{version}", r"{name}" + _WORD_L),
    ("short", 2, 0.6, r"{name}(?: version| v)? ?v?{version}(?: international| unported| or later)?", None),
)
OTHER = (
    ("public-domain", 3, 0.7, r"(?:dedicated to|released into|placed in|in) the public domain", ("public",)),
    ("proprietary", 1, 0.5, r"all rights reserved", ("reserved",)),
    ("proprietary", 3, 0.7, r"(?:proprietary|commercial) (?:software )?(?:license|licence)", ("proprietary", "commercial")),
    ("unspecified", 0, 0.3, r"(?:licensed|licenced) under(?: the)? \w+(?: \w+)? (?:license|licence)", ("licensed", "licenced")),
)
#: (priority, weight) of the signatures of licence bodies
SIGNATURE = (3.5, 0.9)
REACH = 40


def _version(v: str) -> str:
    """Words of a version. A bare major number stands for x.0 only where no minor number follows."""
    major, minor = v.split(".")
    return rf"{major}(?: 0\b|\b(?! [0-9]{{1,2}}\b))" if minor == "0" else rf"{major} {minor}\b"


@lru_cache(maxsize=1)
def rules() -> list[tuple[str, int, float, float, re.Pattern, frozenset[str]]]:
    """All rules in order: (label, order, priority, weight, pattern, keywords). Less order goes first at equal priority and length."""
    out = []
    for stem, name, words, versions in FAMILIES:
        plain = versions == ("",)
        for _, priority, weight, with_version, without in TEMPLATES:
            for v in versions:
                if v:
                    out.append((priority, f"{stem}-{v}", weight, with_version.replace("{name}", name).replace("{version}", _version(v)), words))
            if without:
                out.append((priority if plain else priority - 0.5, stem, weight if plain else weight * 0.9, without.replace("{name}", name), words))
    out += [(p, label, w, pat, words) for label, p, w, pat, words in OTHER]
    out += [(SIGNATURE[0], label, SIGNATURE[1], pattern, (keyword,)) for label, keyword, pattern in SIGNATURES]
    out.sort(key=lambda r: -r[0])
    return [(label, k, p, w, re.compile(rf"\b(?:{pattern})\b"), frozenset(words)) for k, (p, label, w, pattern, words) in enumerate(out)]


#: first word, last word, order, priority, label, weight
Found = tuple[int, int, int, float, str, float]


class Scanner:
    def __init__(self):
        self.rules = rules()
        words = sorted({w for r in self.rules for w in r[5]})
        said = sorted({w for phrase, _ in BASE for w in phrase.split()})
        self.keywords = words
        h = self._hash(words + said)
        order = np.argsort(h[: len(words)])
        self.keys, self.named = h[: len(words)][order], [words[i] for i in order]
        self.hash_of = dict(zip(said, h[len(words) :]))
        self.by_word = {w: [r for r in self.rules if w in r[5]] for w in words}

    @staticmethod
    def _hash(words: list[str]) -> np.ndarray:
        t = tb.Texts(pa.array(words), lower=True)
        starts, ends, _ = t.words(tb.WORD)
        return t.hashes(starts, ends)

    def base(self, wh: np.ndarray, left: np.ndarray) -> list[tuple[np.ndarray, str]]:
        out = []
        for phrase, label in BASE:
            words = phrase.split()
            at = np.flatnonzero(wh == self.hash_of[words[0]])
            at = at[left[at] >= len(words)]
            for k, w in enumerate(words[1:], 1):
                at = at[wh[at + k] == self.hash_of[w]]
            out.append((at, label))
        return out

    def detect(self, words: list[str], offset: int, near: set[str]) -> list[Found]:
        """Detections in a stretch of words."""
        text = " ".join(words)
        ends = np.cumsum([len(w) + 1 for w in words])
        seen, out = set(), []
        for w in near:
            for label, order, priority, weight, pattern, _ in self.by_word[w]:
                if order in seen:
                    continue
                seen.add(order)
                part = "own" if "own" in pattern.groupindex else 0
                spans = np.array([m.span(part) for m in pattern.finditer(text)], dtype=np.int64).reshape(-1, 2)
                if len(spans):
                    first = np.searchsorted(ends, spans[:, 0], side="right") + offset
                    last = np.searchsorted(ends, np.maximum(spans[:, 0], spans[:, 1] - 1), side="right") + offset
                    out += [(a, b, order, priority, label, weight) for a, b in zip(first.tolist(), last.tolist())]
        return out


def resolve(found: list[Found]) -> list[Found]:
    """Drops what lies within the interval of a rule of higher priority, or of the same one if longer or, as long, of an earlier rule.

    Containment is transitive, so it does not matter whether the containing detection stays itself.
    One sweep for each priority: intervals in order of their start against the largest end so far.
    """
    if len(found) < 2:
        return list(found)
    found = sorted(set(found), key=lambda x: (x[0], -x[1], -x[3], x[2]))
    first, last = np.array([x[0] for x in found]), np.array([x[1] for x in found])
    level = np.array([x[3] for x in found])
    stays = np.ones(len(found), dtype=bool)
    for p in np.unique(level):
        own = np.flatnonzero(level == p)
        above = np.flatnonzero(level > p)
        if len(above):
            reach = np.maximum.accumulate(last[above])
            k = np.searchsorted(first[above], first[own], side="right") - 1
            stays[own[(k >= 0) & (reach[np.maximum(k, 0)] >= last[own])]] = False
        reach = np.maximum.accumulate(last[own])  # the longer of equal starts, and the earlier rule of equal intervals, come first
        stays[own[1:][reach[:-1] >= last[own[1:]]]] = False
    return [x for x, s in zip(found, stays.tolist()) if s]


def scan(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, n_words, base places (word, label) and detections of every row; one pass, no shuffle."""

    def run(batches):
        s = Scanner()
        for batch in batches:
            for lo, hi, texts in tb.slices(batch.column(1), lower=True):
                starts, ends, first = texts.words(tb.WORD)
                counts = np.diff(first)
                base: list[list] = [[] for _ in range(texts.n)]
                found: list[list] = [[] for _ in range(texts.n)]
                if len(starts):
                    wh = texts.hashes(starts, ends)
                    left = np.repeat(first[1:], counts) - np.arange(len(wh))
                    for at, label in s.base(wh, left):
                        for p, d in zip(at.tolist(), (np.searchsorted(first, at, side="right") - 1).tolist()):
                            base[d].append({"word": p - int(first[d]), "label": label})
                    hit = tb.member(wh, s.keys)
                    at = np.flatnonzero(hit >= 0)
                    doc = np.searchsorted(first, at, side="right") - 1
                    k = 0
                    while k < len(at):
                        d, a = int(doc[k]), int(at[k])
                        end, near = a, set()
                        while k < len(at) and doc[k] == d and at[k] <= end + REACH:
                            end = int(at[k])
                            near.add(s.named[int(hit[at[k]])])
                            k += 1
                        lo_w, hi_w = max(int(first[d]), a - REACH), min(int(first[d + 1]), end + REACH)
                        said = [texts.word(x, y).decode() for x, y in zip(starts[lo_w:hi_w].tolist(), ends[lo_w:hi_w].tolist())]
                        found[d] += s.detect(said, lo_w - int(first[d]), near)
                rows = [[dict(zip(("first", "last", "order", "priority", "label", "weight"), x)) for x in resolve(f)] if f else [] for f in found]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo), pa.array(counts, pa.int64()), pa.array(base, _BASE), pa.array(rows, _FOUND)],
                    names=[id_col, "n_words", "places", "detections"])

    schema = T.StructType([
        id_field(docs, id_col), T.StructField("n_words", T.LongType()),
        T.StructField("places", T.ArrayType(T.StructType([T.StructField("word", T.LongType()), T.StructField("label", T.StringType())]))),
        T.StructField("detections", T.ArrayType(T.StructType([T.StructField("first", T.LongType()), T.StructField("last", T.LongType()), T.StructField("order", T.LongType()), T.StructField("label", T.StringType()), T.StructField("weight", T.DoubleType())])))])
    return docs.select(id_col, F.col(text_col).cast("string").alias(text_col)).mapInArrow(run, schema)


_BASE = pa.list_(pa.struct([("word", pa.int64()), ("label", pa.string())]))
_FOUND = pa.list_(pa.struct([("first", pa.int64()), ("last", pa.int64()), ("order", pa.int64()), ("label", pa.string()), ("weight", pa.float64())]))


def license_digest(scanned: DataFrame, id_col: str = "doc_id") -> DataFrame:
    labels = lambda *parts: F.concat_ws(",", F.array_sort(F.array_distinct(F.concat(*parts))))
    return scanned.select(
        id_col, "n_words", F.size("places").cast("long").alias("n_base"),
        F.array_min("places.word").alias("first_word"), F.array_max("places.word").alias("last_word"),
        labels(F.col("places.label")).alias("base_labels"), labels(F.col("places.label"), F.col("detections.label")).alias("labels"),
        F.greatest(F.when(F.size("places") > 0, F.lit(0.8)).otherwise(F.lit(0.0)), F.coalesce(F.array_max("detections.weight"), F.lit(0.0))).alias("score"))
