"""Windows that differ only in features without weights are decoded once."""

import numpy as np

from seqphrase.crf.model import Batch, CRFModel, Weights


def test_windows_without_weights_become_one():
    rng = np.random.default_rng(2)
    model = CRFModel(["A", "B", "C"], Weights(np.array([3, 5, 9]), rng.normal(size=(3, 3)), rng.normal(size=(3, 3))))
    windows = np.stack([rng.choice([3, 5, 9], 60), np.arange(100, 160), np.full(60, -1)], 1)  # the second feature is always another, none has weights
    at, offsets = rng.integers(0, 60, 400), np.concatenate([[0], np.sort(rng.choice(401, 80, replace=False)), [400]])
    few, merged = model.weighed.alike(windows, at)
    assert len(few) == 3
    plain, joined = Batch(windows, offsets, at=at), Batch(few, offsets, at=merged)
    assert [c.to_pylist() for c in model.best(plain)] == [c.to_pylist() for c in model.best(joined)]
    assert [[r["tags"] for r in x] for x in model.best_n(plain, 3).to_pylist()] == [[r["tags"] for r in x] for x in model.best_n(joined, 3).to_pylist()]
    assert len(joined.first) < len(plain.first)
    nothing = model.weighed.alike(windows[:0], at[:0])
    assert len(nothing[0]) == len(nothing[1]) == 0
