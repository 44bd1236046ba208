"""Baselines learn from every training window."""

import numpy as np

from novelscan.operators import baselines


def test_training_takes_every_window():
    rng, m, split = np.random.default_rng(3), 16, 9001
    x = rng.normal(size=(1, 9400)).cumsum(1)
    rows = baselines._Training(*baselines._normal(x, m), m, split)
    whole = np.concatenate(list(rows))
    assert len(rows) == len(whole) == split - m and sum(1 for _ in rows) > 1
    mu, v, var = baselines._pca(rows, 4)
    _, s, vt = np.linalg.svd(whole - whole.mean(0), full_matrices=False)
    assert np.allclose(mu, whole.mean(0)) and np.allclose(var, s**2 / (len(whole) - 1)) and np.allclose(abs((v * vt[:4]).sum(1)), 1)
    c, weight = baselines._kmeans(rows, 5, 1)
    start = whole[np.linspace(0, len(whole) - 1, 5).astype(int)]
    near = ((whole[:, None] - start[None]) ** 2).sum(2).argmin(1)
    assert np.allclose(weight, np.bincount(near, minlength=5) / len(whole)) and np.allclose(c, [whole[near == k].mean(0) for k in range(5)])
