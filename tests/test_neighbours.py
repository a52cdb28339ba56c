"""The baseline of nearest rows: equal to brute force, without distances of all pairs."""

import numpy as np
from trifactor.models import baselines


class Counted(np.ndarray):
    """Counts the numbers that matrix products give."""

    made = 0

    def __array_ufunc__(self, f, how, *args, **names):
        out = getattr(f, how)(*[np.asarray(x) if isinstance(x, Counted) else x for x in args], **names)
        if f is np.matmul:
            Counted.made += out.size
        return out


def test_knn_equals_brute_force_with_ties_and_any_share_of_classes():
    draw = np.random.default_rng(0)
    for t in range(120):
        n, m, k = (int(draw.integers(lo, hi)) for lo, hi in ((1, 700), (0, 60), (1, 8)))
        x, z = draw.normal(size=(n, 3)), draw.normal(size=(m, 3))
        if t % 2:
            x, z = np.round(x), np.round(z)
        x[draw.integers(0, n, n // 3)] = x[0]
        y = (draw.random(n) < (0, 0.05, 0.5, 0.9, 1)[t % 5]).astype(float)
        want = [int(y[np.argsort(((row - x) ** 2).sum(1), kind="stable")[:k]].mean() > 0.5) if n > k else int(y.mean() > 0.5) for row in z]
        assert baselines.knn(x, y, z, k).tolist() == want


def test_knn_compares_few_rows_where_a_class_is_small():
    draw = np.random.default_rng(1)
    x, z = draw.normal(size=(20_200, 6)), draw.normal(size=(2000, 6))
    y = (np.arange(len(x)) >= 200).astype(float)
    Counted.made = 0
    found = baselines.knn(x.view(Counted), y, z)
    assert 0 < found.mean() <= 1 and 0 < Counted.made < len(x) * len(z) / 10
