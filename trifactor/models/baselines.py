"""Classical classifiers on small groups in numpy: fit on (x, y), predict 0/1 for rows of z."""

from __future__ import annotations

import numpy as np

#: Distances in a block, at most (one row of them at least); training rows of the larger class in one.
BLOCK, WIDTH = 1 << 20, 256


def logistic(x: np.ndarray, y: np.ndarray, z: np.ndarray, ridge: float = 1e-6, passes: int = 25) -> np.ndarray:
    """Iteratively reweighted least squares with an intercept."""
    a = np.hstack([np.ones((len(x), 1)), x])
    w = np.zeros(a.shape[1])
    for _ in range(passes):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        h = (a * (p * (1 - p))[:, None]).T @ a + ridge * np.eye(len(w))
        step = np.linalg.solve(h, a.T @ (y - p) - ridge * w)
        w += np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-8:
            break
    return (np.hstack([np.ones((len(z), 1)), z]) @ w > 0).astype(int)


def svm(x: np.ndarray, y: np.ndarray, z: np.ndarray, passes: int = 300) -> np.ndarray:
    """Linear, hinge loss, full sub-gradient passes with steps n / t."""
    n, s = len(x), 2 * y - 1
    a = np.hstack([x, np.ones((n, 1))])
    w, lam = np.zeros(a.shape[1]), 1 / n
    for t in range(1, passes + 1):
        bad = s * (a @ w) < 1
        w -= (lam * w - (s[bad, None] * a[bad]).sum(0) / n) / (lam * t)
    return (np.hstack([z, np.ones((len(z), 1))]) @ w > 0).astype(int)


def knn(x: np.ndarray, y: np.ndarray, z: np.ndarray, k: int = 5) -> np.ndarray:
    """Majority of the ``k`` nearest (half is not enough for class 1), ties to the earlier row.

    Of ``k`` rows either enough are of one class or of the other, so the class whose
    enough-th nearest row comes first wins. The class of fewer rows gives a bound; rows of the
    other are counted below it, block by block, until they are enough. No distances of all
    pairs are taken where one class is small, and memory does not grow with both tables.
    """
    if len(x) <= k:
        return np.full(len(z), int(y.mean() > 0.5))
    enough = {0: (k + 1) // 2, 1: k // 2 + 1}
    few = int((y == 1).sum() <= (y != 1).sum())
    own, rest = np.flatnonzero((y == 1) == few), np.flatnonzero((y == 1) != few)
    out = np.full(len(z), 1 - few)
    if len(own) < enough[few]:
        return out
    xx = (x * x).sum(1)
    step, width = max(1, BLOCK // max(len(own), WIDTH)), WIDTH
    for lo in range(0, len(z), step):
        part = z[lo : lo + step]
        zz = (part * part).sum(1)
        slack = 1e-9 * (xx.max() + zz.max(initial=0))  # far above the error of expanded squares
        bound, row = _enough_th(x, own, xx, part, zz, enough[few], slack)
        # rows of the other class that come first: surely so, or else by their distances
        count, open_ = np.zeros(len(part), np.int64), np.arange(len(part))
        for at in range(0, len(rest), width):
            if not len(open_):
                break
            block = rest[at : at + width]
            gap = zz[open_, None] + xx[block] - 2 * (part[open_] @ x[block].T) - bound[open_, None]
            count[open_] += (gap < -slack).sum(1)
            i, j = np.nonzero(np.abs(gap) <= slack)
            i, j = open_[i], block[j]
            exact = ((part[i] - x[j]) ** 2).sum(1)
            np.add.at(count, i, (exact < bound[i]) | (exact == bound[i]) & (j < row[i]))
            open_ = open_[count[open_] < enough[1 - few]]
        out[lo + open_] = few
    return out


def _enough_th(x: np.ndarray, own: np.ndarray, xx: np.ndarray, z: np.ndarray, zz: np.ndarray, k: int, slack: float) -> tuple[np.ndarray, np.ndarray]:
    """Squared distance and row of the ``k``-th nearest of the rows ``own`` (ascending), ties to the earlier row."""
    about = zz[:, None] + xx[own] - 2 * (z @ x[own].T)
    edge = np.partition(about, k - 1, axis=1)[:, k - 1] + slack
    i, j = np.nonzero(about <= edge[:, None])  # the nearest are among these, in the order of rows
    exact = ((z[i] - x[own[j]]) ** 2).sum(1)
    order = np.lexsort((j, exact, i))
    at = order[np.searchsorted(i, np.arange(len(z))) + k - 1]
    return exact[at], own[j[at]]


def tree(x: np.ndarray, y: np.ndarray, z: np.ndarray, depth: int = 5, least: int = 2) -> np.ndarray:
    """Gini splits at midpoints, first best by column order."""
    out = np.zeros(len(z), int)

    def grow(rows: np.ndarray, own: np.ndarray, level: int) -> None:
        label = y[rows]
        if level == depth or len(rows) < 2 * least or label.min() == label.max():
            out[own] = int(label.mean() > 0.5)
            return
        best, gain, n = None, 1e-12, len(rows)
        base = label.mean() * (1 - label.mean())
        for k in range(x.shape[1]):
            order = np.argsort(x[rows, k], kind="stable")
            v, c = x[rows, k][order], np.cumsum(label[order])
            left = np.arange(1, n)
            ok = (v[1:] > v[:-1]) & (left >= least) & (n - left >= least)
            if not ok.any():
                continue
            p, q = c[:-1] / left, (c[-1] - c[:-1]) / (n - left)
            score = np.where(ok, base - (left * p * (1 - p) + (n - left) * q * (1 - q)) / n, -1)
            at = int(score.argmax())
            if score[at] > gain:
                gain, best = score[at], (k, (v[at] + v[at + 1]) / 2)
        if best is None:
            out[own] = int(label.mean() > 0.5)
            return
        k, limit = best
        low, zlow = x[rows, k] <= limit, z[own, k] <= limit
        grow(rows[low], own[zlow], level + 1)
        grow(rows[~low], own[~zlow], level + 1)

    grow(np.arange(len(x)), np.arange(len(z)), 0)
    return out


def naive_bayes(x: np.ndarray, y: np.ndarray, z: np.ndarray) -> np.ndarray:
    """Normal densities a class; variances get 1e-9 of the largest variance."""
    floor = 1e-9 * x.var(0).max()
    score = []
    for c in (0, 1):
        own = x[y == c]
        m, v = own.mean(0), own.var(0) + floor
        score.append(np.log(len(own) / len(x)) - 0.5 * (np.log(2 * np.pi * v) + (z - m) ** 2 / v).sum(1))
    return (score[1] > score[0]).astype(int)


def chance(x: np.ndarray, y: np.ndarray, z: np.ndarray) -> np.ndarray:
    return np.full(len(z), int(y.mean() > 0.5))


METHODS = {"logistic": logistic, "svm": svm, "knn": knn, "tree": tree, "naive_bayes": naive_bayes, "chance": chance}
