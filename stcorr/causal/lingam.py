"""Causal orders of linear models with non-Gaussian noise, and a constraint-based skeleton."""

from __future__ import annotations

import itertools
import math

import numpy as np

# Constants of the maximum-entropy approximation of differential entropy (published).
K1, K2, GAMMA = 79.047, 7.4129, 0.37457


def _entropy(u: np.ndarray) -> np.ndarray:
    """Approximate differential entropy of every standardised column."""
    return (1 + math.log(2 * math.pi)) / 2 - K1 * (np.mean(np.log(np.cosh(u)), axis=0) - GAMMA) ** 2 - K2 * np.mean(u * np.exp(-(u**2) / 2), axis=0) ** 2


def _standard(x: np.ndarray) -> np.ndarray:
    """Columns of mean 0 and standard deviation 1; a constant column is 0."""
    x = x - x.mean(0)
    s = x.std(0)
    return x / np.where(s > 1e-12, s, 1.0)


def _dependence(w: np.ndarray) -> np.ndarray:
    """For each standardised column, how much the others speak against it being the first cause: squared ratios summed."""
    h = _entropy(w)
    r = np.clip(w.T @ w / len(w), -1, 1)
    np.fill_diagonal(r, 0.0)
    scale = 1 / np.sqrt(np.maximum(1 - r**2, 1e-12))
    # entropy of what is left of column i after regressing it on column j
    left = np.array([_entropy((w[:, [i]] - r[i] * w) * scale[i]) for i in range(w.shape[1])])
    ratio = h[None, :] + left - h[:, None] - left.T
    np.fill_diagonal(ratio, 0.0)
    return (np.minimum(0.0, ratio) ** 2).sum(1)


def direct_lingam(x: np.ndarray, prune: float = 0.08) -> tuple[list[int], np.ndarray]:
    """Causal order and coefficients (row: effect, column: cause) of the columns of ``x``.

    Each round picks the column that is least explained by the others, by a pairwise likelihood ratio of
    entropies, and regresses it out of the rest. Coefficients follow by least squares in that order; standardised
    ones under ``prune`` are zero.
    """
    x = _standard(np.asarray(x, float)) if x.size else np.asarray(x, float)
    work, left, order = x.copy(), np.arange(x.shape[1]), []
    while len(left):
        w = _standard(work[:, left])
        k = int(np.argmin(_dependence(w))) if len(left) > 1 else 0
        root = int(left[k])
        work[:, left] = w - np.outer(w[:, k], w.T @ w[:, k] / len(w))
        order.append(root)
        left = np.delete(left, k)
    b = np.zeros((x.shape[1], x.shape[1]))
    for k in range(1, len(order)):
        causes = order[:k]
        coef = np.linalg.lstsq(x[:, causes], x[:, order[k]], rcond=None)[0]
        b[order[k], causes] = np.where(np.abs(coef) >= prune, coef, 0.0)
    return order, b


def total_effects(b: np.ndarray) -> np.ndarray:
    """Sums over all directed paths."""
    return np.linalg.inv(np.eye(len(b)) - b) - np.eye(len(b))


def partial_correlation(c: np.ndarray, i: int, j: int, given: tuple[int, ...]) -> float:
    at = [i, j, *given]
    p = np.linalg.pinv(c[np.ix_(at, at)])
    return float(np.clip(-p[0, 1] / math.sqrt(max(p[0, 0] * p[1, 1], 1e-300)), -1 + 1e-12, 1 - 1e-12))


def pc_skeleton(c: np.ndarray, n: np.ndarray | int, alpha: float = 0.05, most: int = 3) -> set[tuple[int, int]]:
    """Undirected edges that no conditioning set of up to ``most`` variables explains away (Fisher's z).

    ``n`` is a number, or a matrix of the rows that each pair has (test-wise deletion of missing values): a test uses
    the least number of its pairs. ``most`` is a parameter because the number of tests grows with its power.
    """
    d = len(c)
    size = np.full((d, d), n) if np.isscalar(n) else np.asarray(n)
    near = {i: set(range(d)) - {i} for i in range(d)}
    for level in range(most + 1):
        for i, j in itertools.combinations(range(d), 2):
            if j not in near[i]:
                continue
            for side in (near[i] - {j}, near[j] - {i}):
                done = False
                for given in itertools.combinations(sorted(side), level):
                    at = [i, j, *given]
                    rows = size[np.ix_(at, at)].min()
                    z = math.atanh(partial_correlation(c, i, j, given)) * math.sqrt(max(rows - level - 3, 1))
                    if math.erfc(abs(z) / math.sqrt(2)) > alpha:
                        near[i].discard(j)
                        near[j].discard(i)
                        done = True
                        break
                if done:
                    break
    return {(i, j) for i in near for j in near[i] if i < j}
