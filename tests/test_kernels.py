"""Kernels against enumeration, gradients against differences."""

from itertools import product

import numpy as np
import pytest

from seqphrase.crf import inference
from seqphrase.crf.model import CRFModel, Weights, lbfgs, objective_part


def every_path(e, tr, n):
    out = []
    for path in product(range(e.shape[1]), repeat=n):
        out.append((sum(e[t, k] for t, k in enumerate(path)) + sum(tr[a, b] for a, b in zip(path, path[1:])), list(path)))
    return sorted(out, key=lambda c: (-c[0], c[1]))


@pytest.mark.parametrize("seed", range(6))
def test_paths_equal_enumeration(seed):
    rng = np.random.default_rng(seed)
    lengths = np.array([0, 1, 2, 4, 5])
    y = int(rng.integers(2, 5))
    e, tr = rng.integers(-9, 9, (5, 5, y)), rng.integers(-9, 9, (y, y))
    paths, score = inference.best_paths(e, tr, lengths)
    best = inference.n_best_batch(e, tr, lengths, 7)
    for i, n in enumerate(lengths):
        if not n:
            assert paths[i] == [] and score[i] == 0 and best[i] == [(0, [])]
            continue
        ranked = every_path(e[i], tr, n)
        assert score[i] == ranked[0][0]
        assert [s for s, _ in best[i]] == [s for s, _ in ranked[:7]]
        assert len({tuple(p) for _, p in best[i]}) == len(best[i])
        assert [s for s, _ in inference.n_best_paths(e[i, :n], tr, 7)] == [s for s, _ in ranked[:7]]


def test_normaliser_and_marginals():
    rng = np.random.default_rng(3)
    e, tr, lengths = rng.normal(size=(3, 4, 3)), rng.normal(size=(3, 3)), np.array([4, 2, 1])
    node, edge, z = inference.posteriors(e, tr, lengths)
    for i, n in enumerate(lengths):
        ranked = every_path(e[i], tr, n)
        assert z[i] == pytest.approx(np.log(sum(np.exp(s) for s, _ in ranked)))
        assert z[i] >= ranked[0][0]
        assert node[i, :n].sum(1) == pytest.approx(1)
        mass = sum(np.exp(s - z[i]) for s, p in ranked if p[0] == 1)
        assert node[i, 0, 1] == pytest.approx(mass)
    assert edge.sum() == pytest.approx(sum(n - 1 for n in lengths))


def test_gradient_and_training():
    rng = np.random.default_rng(5)
    ids = [[[int(rng.integers(0, 6)), 6 + int(rng.integers(0, 4))] for _ in range(n)] for n in (3, 1, 4)]
    labels = [[int(rng.integers(0, 3)) for _ in s] for s in ids]
    x = rng.normal(size=10 * 3 + 9)
    weights = lambda v: Weights(np.arange(10), v[:30].reshape(10, 3), v[30:].reshape(3, 3))
    value, state, trans = objective_part(weights(x), ids, labels)
    grad = np.concatenate([state.ravel(), trans.ravel()])
    for k in range(0, 39, 3):
        step = np.zeros(39)
        step[k] = 1e-5
        slope = (objective_part(weights(x + step), ids, labels)[0] - objective_part(weights(x - step), ids, labels)[0]) / 2e-5
        assert slope == pytest.approx(grad[k], abs=1e-4)
    seen = []

    def evaluate(v):
        f, s, t = objective_part(weights(v), ids, labels)
        seen.append(-f + v @ v / 2)
        return seen[-1], v - np.concatenate([s.ravel(), t.ravel()])

    lbfgs(evaluate, np.zeros(39), 30, 1e-9)
    assert min(seen) < seen[0] and seen[-1] <= seen[0]


def test_model_nbest_and_mask():
    rng = np.random.default_rng(7)
    model = CRFModel(["a", "b", "c"], Weights(np.arange(8), rng.normal(size=(8, 3)), rng.normal(size=(3, 3))))
    ids = [[[1], [2], [3]], [], [[7]]]
    rows = model.nbest_rows(ids, 4)
    assert [r["rank"] for r in rows[0]] == [1, 2, 3, 4]
    assert all(r["loglik"] <= 1e-6 for r in rows[0])
    assert rows[1] == [{"rank": 1, "score": 0, "loglik": 0.0, "tags": []}]
    masked = model.nbest_rows(ids, 2, [[[1], [1], []], [], [[2]]])
    assert masked[0][0]["tags"][:2] == ["b", "b"] and masked[2][0]["tags"] == ["c"] and len(masked[2]) == 1
