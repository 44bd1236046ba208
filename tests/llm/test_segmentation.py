"""The field's best segmentation against all segmentations of small windows."""

import random
import time

import numpy as np

from novelscan.llm import pii


def every(window, field):
    """(score, segments) of all ways to cut the window into candidates and single tokens."""
    n, score = len(window.tokens), window.matrix @ field.weights
    starts = {}
    for c, (s, e) in enumerate(window.cands):
        starts.setdefault(s, []).append((c, e))

    def walk(at, state):
        if at == n:
            yield 0.0, ()
            return
        for v, rest in walk(at + 1, 0):
            yield v + field.moves[state, 0], rest
        for c, e in starts.get(at, ()):
            for t in range(len(pii.KINDS)):
                for v, rest in walk(e, t + 1):
                    yield v + field.moves[state, t + 1] + score[c, t], ((at, e, t), *rest)

    return walk(0, 0)


def test_best_is_the_best_of_all():
    rng = random.Random(3)
    field = pii.SpanField()
    field.weights = np.random.default_rng(1).normal(0, 1, field.weights.shape)
    field.moves = np.random.default_rng(2).normal(0, 1, field.moves.shape)
    met = 0
    for _ in range(60):
        text = " ".join(rng.choice(["12345678", "ab", "x@y.zz", "+1 555", "(974)", "key=abc", "at", "9.9.9.9"]) for _ in range(3))
        w = pii.Window(text, [m.span() for m in pii._TOKEN.finditer(text)])
        if not 0 < len(w.cands) <= 12:
            continue
        met += 1
        want = max(every(w, field), key=lambda x: x[0])
        got = field.best(w)
        assert tuple(got) == want[1], text
    assert met > 15


def test_long_stretches_of_digits():
    rng = random.Random(1)
    text = " ".join(str(rng.randint(0, 10 ** rng.randint(1, 6))) for _ in range(2000))
    field, at = pii.trained_field(), time.perf_counter()
    pii.field_spans(text, field)
    one = time.perf_counter() - at
    at = time.perf_counter()
    pii.field_spans(text * 4, field)
    assert time.perf_counter() - at < 8 * one + 1  # in proportion to the length
