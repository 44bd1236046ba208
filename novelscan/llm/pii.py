"""Personal data by fixed patterns and a semi-Markov conditional random field.

The base kinds (email, ip, card, phone) are found by their fixed patterns. The random field adds
what the patterns do not cover: obfuscated or differently punctuated forms of the same kinds, and
secrets (keys, passwords, tokens). It scores whole spans: a candidate segment of up to
``MAX_TOKENS`` tokens has features of the segment as a unit (digit groups, check digits, marks,
what stands before it), one weight per feature and type, and weights for adjacent types. Dynamic
programming over the tokens finds the best segmentation, boundaries and types at once. A segment
needs a digit, an @, an "at" before a dotted name, a key's prefix, or a secret's keyword with = or : before it to be a
candidate; elsewhere every token is its own segment of type other, so the programme runs only in
windows around such tokens and is exact there.

The field is trained here by gradient ascent on the conditional likelihood of generated examples
(fixed seed, ``EXAMPLES``); no document is used for it. Its spans never replace or overlap base
spans.

Null and empty texts have no spans. Offsets are code points, ends exclusive. Repeated rows are
treated each. Only the id and text columns are read.
"""

from __future__ import annotations

import math
import random
import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import textbytes as tb
from ._common import id_field

KINDS = ("email", "ip", "card", "phone", "secret")
MAX_TOKENS = 14
EXAMPLES = 260
_GATE = tb._class(lambda b: 0x30 <= b <= 0x39 or b == 0x40)

# --- fixed values: the base patterns ---
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
# --- end of fixed values ---
_NOT_DIGIT, _DIGITS, _LETTERS = re.compile(r"[^0-9]+"), re.compile(r"[0-9]+"), re.compile(r"[A-Za-z]")


def luhn(digits: str) -> bool:
    total = sum(int(d) if k % 2 == 0 else sum(divmod(2 * int(d), 10)) for k, d in enumerate(reversed(digits)))
    return total % 10 == 0


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """Spans of the four fixed patterns, leftmost and not overlapping within a kind."""
    out = []
    done, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL:
            start -= 1
        found = _DOMAIN.match(text, at + 1) if start < at else None
        if found:
            out.append(("email", start, found.end()))
            done = found.end()
        at = text.find("@", max(done, at + 1))
    for m in _IP.finditer(text):
        if all(len(x.lstrip("0")) <= 3 and int(x.lstrip("0") or 0) <= 255 for x in m.group().split(".")):
            out.append(("ip", m.start(), m.end()))
    for m in _CARD.finditer(text):
        if m.end() - m.start() <= 37:
            digits = _NOT_DIGIT.sub("", m.group())
            if 13 <= len(digits) <= 19 and luhn(digits):
                out.append(("card", m.start(), m.end()))
    for m in _PHONE.finditer(text):
        digits = _NOT_DIGIT.sub("", m.group())
        if 9 <= len(digits) <= 15:
            out.append(("phone", m.start(), m.end()))
    return out


# ---- the random field -------------------------------------------------------------------------

_TOKEN = re.compile(r"[0-9A-Za-z]+|[^\W_]+|[^\w\s]|_|\n")
_WORDS = "pass(?:word|wd|phrase)?|pwd|secret|token|api|key|auth|bearer"
_KEYWORD = re.compile(rf"(?i)({_WORDS})$")
#: What makes a candidate without a digit or an @; a match ends with the first sign of the dotted part, or of the secret.
_SPELLED = rf"(?<![0-9A-Za-z])at[ \t]{{1,2}}[0-9A-Za-z]+\.[0-9A-Za-z]|(?:{_WORDS})[\"']?[ \t]{{0,2}}[=:][ \t]{{0,2}}[\"']?[0-9A-Za-z]|(?<![0-9A-Za-z])(?-i:AKIA)[0-9A-Za-z]"
_SPELLED_TEXT, _SPELLED_BYTES = re.compile(_SPELLED, re.I | re.A), re.compile(_SPELLED.encode(), re.I)


class Window:
    """Tokens of a stretch of text and the candidate segments among them."""

    def __init__(self, text: str, tokens: list[tuple[int, int]]):
        self.text, self.tokens = text, tokens
        self.said = [text[a:b] for a, b in tokens]
        self.cands: list[tuple[int, int]] = []
        rows = []
        digits = [_DIGITS.findall(w) for w in self.said]
        letters = [len(_LETTERS.findall(w)) for w in self.said]
        ends = [w[-1].isascii() and w[-1].isalnum() for w in self.said]
        spelled = [w.lower() == "at" and self._dotted(k + 1, len(tokens) - 1) for k, w in enumerate(self.said)]
        for i, first in enumerate(self.said):
            if not (first[0].isascii() and (first[0].isalnum() or first[0] in "+(")):
                continue
            seen, given = False, self._given(i)
            # Running parts of the segment's features: digit groups, digits, letters, longest token, @, open "at"
            groups: list[str] = []
            n = alpha = longest = 0
            marks, said_at = 0, []
            for j in range(i, min(len(tokens), i + MAX_TOKENS)):
                w = self.said[j]
                if w == "\n" or tokens[j][0] - tokens[j - 1][1] > 2 and j > i:
                    break
                seen = seen or bool(digits[j]) or w == "@" or w.startswith("AKIA") or (j > i and spelled[j])
                given = given and (j == i or tokens[j][0] == tokens[j - 1][1])
                groups += digits[j]
                n += sum(map(len, digits[j]))
                alpha += letters[j]
                longest = max(longest, len(w))
                marks += w == "@"
                if j > i and spelled[j]:
                    said_at.append(j)
                if (seen or given) and ends[j]:
                    at = marks > 0 or any(k + 3 <= j for k in said_at)
                    if at or given or n >= 7 or (len(groups) == 4 and n >= 4) or longest >= 10:
                        self.cands.append((i, j + 1))
                        rows.append(self._features(i, j, groups, n, alpha, longest, at, marks))
        self.matrix = np.array(rows, dtype=np.float64).reshape(len(rows), len(FEATURES))
        self.by_end: dict[int, list[int]] = {}
        for k, (_, e) in enumerate(self.cands):
            self.by_end.setdefault(e, []).append(k)

    def _dotted(self, k: int, j: int) -> bool:
        """Whether tokens k .. k+2 are a word, a dot and a word without spaces."""
        return k + 2 <= j and self.said[k + 1] == "." and self.tokens[k][1] == self.tokens[k + 1][0] and self.tokens[k + 1][1] == self.tokens[k + 2][0]

    def _given(self, i: int) -> bool:
        """Whether a keyword and = or : stand before token i."""
        k = i - 1
        while k >= 0 and self.said[k] in ('"', "'"):
            k -= 1
        if k < 0 or self.said[k] not in ("=", ":"):
            return False
        k -= 1
        while k >= 0 and self.said[k] in ('"', "'"):
            k -= 1
        return k >= 0 and bool(_KEYWORD.search(self.said[k]))

    def _features(self, i: int, j: int, groups: list[str], n: int, letters: int, longest: int, at: bool, marks: int) -> list[float]:
        a, b = self.tokens[i][0], self.tokens[j][1]
        s = self.text[a:b]
        before = self.text[a - 1] if a else " "
        after = self.text[b] if b < len(self.text) else " "
        left = [w for w in self.said[max(0, i - 4) : i] if w not in ('"', "'", "=", ":", "is")]
        keyed = bool(left) and bool(_KEYWORD.search(left[-1]))
        only = s.replace(" ", "")
        digits_only = not letters and not at
        octets = len(groups) == 4 and all(len(g) <= 3 and int(g) <= 255 for g in groups)
        one_token = i == j
        spaced = " " in s
        return [
            1.0,
            float(at), float(at and "." in s.split("@")[-1]), float(at and spaced), float(marks > 1),
            float(digits_only), float(digits_only and 13 <= n <= 19 and luhn("".join(groups))), float(digits_only and 13 <= n <= 19),
            float(digits_only and 9 <= n <= 12), float(digits_only and n < 9 and not octets), float(n > 19),
            float(s[0] == "+"), float(s[0] == "("), float("(" in s and ")" in s), float(("(" in s) != (")" in s)),
            float(digits_only and octets), float(digits_only and octets and s.count(".") == 3), float(digits_only and len(groups) in (3, 4) and not octets),
            float(one_token and longest >= 16 and letters > 0 and n > 0), float(one_token and longest >= 16 and s.isupper()), float(one_token and s.startswith("AKIA")),
            float(keyed), float(keyed and one_token), float(keyed and not one_token),
            float(letters > 0 and not at and not one_token), float(one_token and longest < 12),
            float(before.isascii() and before.isalnum() or before in "+@_"), float(after.isascii() and after.isalnum() or after == "@"),
            float(after in "-." and b + 1 < len(self.text) and self.text[b + 1].isalnum()), float(before in "-." and a > 1 and self.text[a - 2].isalnum()),
            float(j - i + 1) / MAX_TOKENS, float(len(only)) / 40.0,
        ]


FEATURES = (
    "bias", "at", "at dotted", "at spaced", "two at", "digits only", "check digit", "13-19 digits", "9-12 digits", "few digits", "many digits",
    "plus first", "paren first", "parens", "odd paren", "octets", "dotted octets", "3-4 groups", "mixed long", "upper long", "key prefix",
    "keyed", "keyed one", "keyed more", "letters inside", "short one", "glued left", "glued right", "runs on right", "runs on left", "tokens", "length")
STATES = len(KINDS) + 1  # 0 is other


class SpanField:
    def __init__(self, weights: np.ndarray | None = None, moves: np.ndarray | None = None):
        self.weights = np.zeros((len(FEATURES), len(KINDS))) if weights is None else weights
        self.moves = np.zeros((STATES, STATES)) if moves is None else moves

    def best(self, w: Window) -> list[tuple[int, int, int]]:
        """Best segmentation: (first token, end, type number)."""
        n = len(w.tokens)
        if not w.cands:
            return []
        score = (w.matrix @ self.weights).tolist()
        moves, far = self.moves.tolist(), float("-inf")
        top = [[0.0] + [far] * len(KINDS)]
        into: list[list[float]] = []  # best way into a segment of each type that begins at a token, and from where
        came: list[list[int]] = []
        back: list[list[tuple[int, int]]] = [[]]
        for e in range(1, n + 1):
            here, best_in, best_from = top[e - 1], [], []
            for t in range(STATES):
                k = max(range(STATES), key=lambda k: here[k] + moves[k][t])  # noqa: B023
                best_in.append(here[k] + moves[k][t])
                best_from.append(k)
            into.append(best_in)
            came.append(best_from)
            now, ways = [best_in[0]] + [far] * len(KINDS), [(e - 1, best_from[0])] + [(0, 0)] * len(KINDS)
            for c in w.by_end.get(e, ()):
                s = w.cands[c][0]
                for t, x in enumerate(score[c], 1):
                    v = into[s][t] + x
                    if v > now[t]:
                        now[t], ways[t] = v, (s, came[s][t])
            top.append(now)
            back.append(ways)
        out, e, state = [], n, top[n].index(max(top[n]))
        while e:
            s, before = back[e][state]
            if state:
                out.append((s, e, state - 1))
            e, state = s, before
        return out[::-1]

    def gradient(self, w: Window, gold: list[tuple[int, int, int]]) -> tuple[np.ndarray, np.ndarray, float]:
        """Gradient of the log-likelihood of the true segments, by forward and backward sums over all segmentations."""
        n, score = len(w.tokens), w.matrix @ self.weights
        fwd, bwd = np.full((n + 1, STATES), -np.inf), np.full((n + 1, STATES), -np.inf)
        fwd[0, 0] = 0.0
        lse = np.logaddexp.reduce
        for e in range(1, n + 1):
            fwd[e, 0] = lse(fwd[e - 1] + self.moves[:, 0])
            for c in w.by_end.get(e, ()):
                fwd[e, 1:] = np.logaddexp(fwd[e, 1:], lse(fwd[w.cands[c][0]][:, None] + self.moves[:, 1:], axis=0) + score[c])
        bwd[n] = 0.0
        starts: dict[int, list[int]] = {}
        for k, (s, _) in enumerate(w.cands):
            starts.setdefault(s, []).append(k)
        for s in range(n - 1, -1, -1):
            bwd[s] = self.moves[:, 0] + bwd[s + 1, 0]
            for c in starts.get(s, ()):
                e = w.cands[c][1]
                bwd[s] = np.logaddexp(bwd[s], lse(self.moves[:, 1:] + (score[c] + bwd[e, 1:])[None, :], axis=1))
        total = lse(fwd[n])
        gw, gm = np.zeros_like(self.weights), np.zeros_like(self.moves)
        for c, (s, e) in enumerate(w.cands):
            p = np.exp(np.clip(fwd[s][:, None] + self.moves[:, 1:] + score[c][None, :] + bwd[e, 1:][None, :] - total, -700, 0))
            gm[:, 1:] -= p
            gw -= np.outer(w.matrix[c], p.sum(axis=0))
        for e in range(1, n + 1):
            gm[:, 0] -= np.exp(np.clip(fwd[e - 1] + self.moves[:, 0] + bwd[e, 0] - total, -700, 0))
        at = {c: k for k, c in enumerate(w.cands)}
        loss, pos, last = -total, 0, 0
        for s, e, t in sorted(gold):
            for _ in range(pos, s):
                gm[last, 0] += 1
                loss += self.moves[last, 0]
                last = 0
            gm[last, t + 1] += 1
            gw[:, t] += w.matrix[at[s, e]]
            loss += self.moves[last, t + 1] + score[at[s, e], t]
            pos, last = e, t + 1
        for _ in range(pos, n):
            gm[last, 0] += 1
            loss += self.moves[last, 0]
            last = 0
        return gw, gm, float(loss)


def example(rng: random.Random) -> tuple[str, list[tuple[int, int, str]]]:
    """A made-up line with some spans of known type."""
    syllables = ["la", "ter", "on", "wh", "est", "qu", "en", "zu", "mi", "co", "ra", "th", "ing"]
    digits = lambda n: "".join(rng.choice("0123456789") for _ in range(n))
    word = lambda: "".join(rng.choice(syllables) for _ in range(rng.randint(1, 3)))
    hexed = lambda n: "".join(rng.choice("0123456789abcdef") for _ in range(n))

    def card(sep: str) -> str:
        while True:
            d = digits(16)
            if luhn(d):
                return sep.join(d[k : k + 4] for k in range(0, 16, 4))

    def unchecked(n: int) -> str:
        while True:
            d = digits(n)
            if not luhn(d):
                return d

    out, spans = "", []
    for _ in range(rng.randint(3, 9)):
        out += word() + rng.choice([" ", " ", " ", ", ", ". ", ".\n"])
        pick, kind, s, lead = rng.random(), None, None, ""
        if pick < 0.14:
            kind, s = "email", f"{word()}{rng.choice(['', '.', '_'])}{digits(rng.randint(0, 3))}{rng.choice(['@', '@', ' @ ', ' at '])}{word()}.{rng.choice(['example.com', 'org', 'test.de'])}"
        elif pick < 0.24:
            kind, s = "ip", ".".join(str(rng.randint(0, 255)) for _ in range(4))
        elif pick < 0.36:
            kind, s = "card", card(rng.choice(["", " ", "-", "."]))
        elif pick < 0.52:
            a, b, c = digits(3), digits(3), digits(4)
            kind, s = "phone", rng.choice([f"+1 ({a}) {b}-{c}", f"({a}) {b}-{c}", f"+{digits(2)} {a} {b}{c}", f"00{digits(2)} {a} {b} {c}", f"{a}-{b}-{c}"])
        elif pick < 0.66:
            lead = rng.choice(["password=", "token = \"", "api_key: ", "secret=", "token: "])
            kind, s = "secret", hexed(rng.choice([18, 24, 32, 40])) if (way := rng.random()) < 0.65 else word() + digits(9) if way < 0.8 else word() + word()
        elif pick < 0.72:
            kind, s = "secret", "AKIA" + "".join(rng.choice("ABCDEFGHIJKLMNOPQRSTUVWXYZ234567") for _ in range(16))
        elif pick < 0.9:  # numbers that are none of these
            out += rng.choice([f"version {digits(1)}.{digits(1)}", digits(rng.choice([1, 2, 4, 8])), f"{digits(4)}-{digits(2)}-{digits(2)}", digits(7), unchecked(16), unchecked(16), unchecked(rng.randint(13, 19)), digits(24), f"{word()}{word()}{word()}{word()}{digits(1)}"]) + " "
        if kind:
            out += lead
            spans.append((len(out), len(out) + len(s), kind))
            out += s + ('"' if lead.endswith('"') else "") + " "
    return out + word(), spans


@lru_cache(maxsize=1)
def trained_field(examples: int = EXAMPLES, epochs: int = 3, rate: float = 0.3, decay: float = 2e-4, seed: int = 5) -> SpanField:
    rng, field = random.Random(seed), SpanField()
    data = []
    for _ in range(examples):
        text, spans = example(rng)
        w = Window(text, [m.span() for m in _TOKEN.finditer(text)])
        first, last = {a: k for k, (a, _) in enumerate(w.tokens)}, {b: k for k, (_, b) in enumerate(w.tokens)}
        gold = [(first[a], last[b] + 1, KINDS.index(t)) for a, b, t in spans]
        if not {g[:2] for g in gold} <= set(w.cands):
            raise ValueError(f"a true span is no candidate: {text!r}, {spans}")
        data.append((w, gold))
    gw2, gm2 = np.full_like(field.weights, 1e-2), np.full_like(field.moves, 1e-2)
    for _ in range(epochs):
        rng.shuffle(data)
        for w, gold in data:
            gw, gm, _ = field.gradient(w, gold)
            gw -= decay * field.weights
            gw2 += gw * gw
            gm2 += gm * gm
            field.weights += rate * gw / np.sqrt(gw2)
            field.moves += rate * gm / np.sqrt(gm2)
    return field


def field_spans(text: str, field: SpanField) -> list[tuple[str, int, int]]:
    """What the field finds in a whole text: windows of tokens around digits, @ and what else makes candidates."""
    tokens = [m.span() for m in _TOKEN.finditer(text)]
    spelled = {int(k) for k in np.searchsorted([a for a, _ in tokens], [m.end() - 1 for m in _SPELLED_TEXT.finditer(text)], side="right") - 1}
    hot = [k for k, (a, b) in enumerate(tokens) if k in spelled or text[a] == "@" or any("0" <= c <= "9" for c in text[a:b])]
    out, k = [], 0
    while k < len(hot):
        lo, hi = max(0, hot[k] - MAX_TOKENS), hot[k] + MAX_TOKENS
        while k < len(hot) and hot[k] - MAX_TOKENS <= hi:
            hi = hot[k] + MAX_TOKENS
            k += 1
        w = Window(text, tokens[lo : hi + 1])
        out += [(KINDS[t], w.tokens[s][0], w.tokens[e - 1][1]) for s, e, t in field.best(w)]
    return out


def all_spans(text: str, field: SpanField) -> tuple[list[tuple[str, int, int]], list[tuple[str, int, int]]]:
    """Base spans, and those that the field adds clear of them."""
    base = base_spans(text)
    taken = sorted((a, b) for _, a, b in base)
    starts = np.array([a for a, _ in taken])
    reach = np.maximum.accumulate([b for _, b in taken]) if taken else np.array([])

    def free(a: int, b: int) -> bool:
        k = int(np.searchsorted(starts, b))
        return k == 0 or reach[k - 1] <= a

    return base, [x for x in field_spans(text, field) if free(x[1], x[2])]


def _ordered(spans: list[tuple[str, int, int]]) -> list[tuple[str, int, int]]:
    return sorted(spans, key=lambda x: (KINDS.index(x[0]), x[1]))


def _gated(texts: tb.Texts) -> list[int]:
    """Texts with a digit, an @ or what else makes candidates: only they can have spans."""
    at = np.concatenate([np.flatnonzero(_GATE[texts.raw]), np.array([m.end() - 1 for m in _SPELLED_BYTES.finditer(texts.raw.tobytes())], dtype=np.int64)])
    return np.unique(np.searchsorted(texts.offsets, at, side="right") - 1).tolist()


_SPANS = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64()), ("base", pa.bool_())]))
SPAN_TYPE = T.ArrayType(T.StructType([T.StructField("kind", T.StringType()), T.StructField("start", T.LongType()), T.StructField("end", T.LongType()), T.StructField("base", T.BooleanType())]))


def find_spans(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id and spans (kind, start, end, base) of every row, by kind and then start; one pass, no shuffle."""
    field = trained_field()

    def run(batches):
        for batch in batches:
            for lo, hi, texts in tb.slices(batch.column(1)):
                found: list[list] = [[] for _ in range(texts.n)]
                for i in _gated(texts):
                    base, more = all_spans(texts.raw[texts.offsets[i] : texts.offsets[i + 1] - 1].tobytes().decode(), field)
                    marked = [(*x, True) for x in base] + [(*x, False) for x in more]
                    found[i] = [dict(zip(("kind", "start", "end", "base"), x)) for x in sorted(marked, key=lambda x: (KINDS.index(x[0]), x[1]))]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array(found, _SPANS)], names=[id_col, "spans"])

    return docs.select(id_col, F.col(text_col).cast("string").alias(text_col)).mapInArrow(
        run, T.StructType([id_field(docs, id_col), T.StructField("spans", SPAN_TYPE)]))


def span_digest(found: DataFrame, id_col: str = "doc_id") -> DataFrame:
    base = F.filter("spans", lambda x: x["base"])
    told = lambda spans: F.concat_ws(",", F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))))
    count = lambda kind: F.size(F.filter("spans", lambda x: x["base"] & (x["kind"] == kind))).cast("long")
    counts = [count(k).alias(f"n_{k}") for k in KINDS[:4]]
    return found.select(id_col, *counts, F.sha2(told(base), 256).alias("base_sha256"), told(F.col("spans")).alias("spans"))


def redact_text(text: str, spans: list[tuple[str, int, int]]) -> str:
    """Spans replaced by their kind in angle brackets; overlapping ones by the first one's."""
    out, at = [], 0
    for kind, a, b in sorted(spans, key=lambda x: (x[1], -x[2])):
        if a >= at:
            out += [text[at:a], f"<{kind.upper()}>"]
        at = max(at, b)
    return "".join([*out, text[at:]])


def redact(docs: DataFrame, *, text_col: str = "text", length_col: str | None = "n_chars") -> DataFrame:
    """All rows and columns, with the spans in the text replaced (and the length column brought up to date)."""
    field, at = trained_field(), docs.columns.index(text_col)
    size = docs.columns.index(length_col) if length_col in docs.columns else None

    def run(batches):
        for batch in batches:
            for lo, hi, texts in tb.slices(batch.column(at)):
                part = batch.slice(lo, hi - lo)
                new = {}
                for i in _gated(texts):
                    text = texts.raw[texts.offsets[i] : texts.offsets[i + 1] - 1].tobytes().decode()
                    base, more = all_spans(text, field)
                    if base or more:
                        new[i] = redact_text(text, base + more)
                if new:
                    said = part.column(at).to_pylist()
                    for i, s in new.items():
                        said[i] = s
                    part = part.set_column(at, part.schema.field(at), pa.array(said, part.schema.field(at).type))
                    if size is not None:
                        long = part.column(size).to_pylist()
                        for i, s in new.items():
                            long[i] = len(s)
                        part = part.set_column(size, part.schema.field(size), pa.array(long, part.schema.field(size).type))
                yield part

    return docs.mapInArrow(run, docs.schema)
