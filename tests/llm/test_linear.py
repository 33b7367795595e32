"""Logistic regression in blocks: no second copy of the sample on the driver, and the same weights."""

import tracemalloc

import numpy as np

from nearest_groups.llm import linear


def test_fit_holds_no_copy_of_the_sample():
    dice = np.random.default_rng(3)
    x = dice.normal(size=(10_500, 100)).astype(np.float32)
    y = (dice.random(len(x)) < 1 / (1 + np.exp(-x[:, 0] - 0.5 * x[:, 1]))).astype(float)
    tracemalloc.start()
    w, mean, dev = linear.fit(x, y, ridge=1.0)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 6_000_000
    z = np.c_[np.ones(len(x)), (x - mean) / dev]
    p = linear.predict(x, (w, mean, dev))
    assert np.abs(z.T @ (p - y) + w).max() < 1e-3  # the slope is flat where the loss is least
    assert np.abs(dev - x.std(0)).max() < 1e-5 and np.abs(mean - x.mean(0)).max() < 1e-6
