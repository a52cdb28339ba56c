"""The prediction network: one hidden layer, softmax output, masked loss with a penalty, Adam, dropout."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Settings:
    """``orientation`` literal pairs abnormal rows with column 0, as the loss is printed; consistent with column 1."""

    hidden: int = 8
    lr: float = 0.005
    keep: float = 0.7
    alpha: float = 0.05
    epochs: int = 200
    reg: str = "l2"
    orientation: str = "consistent"
    reduction: str = "sum"
    activation: str = "relu"


Params = list[np.ndarray]


def start(width: int, settings: Settings, seed: str) -> Params:
    draw = np.random.default_rng(int(hashlib.md5(seed.encode()).hexdigest()[:8], 16))
    sizes = (width, settings.hidden, 2) if settings.hidden else (width, 2)
    out: Params = []
    for a, b in zip(sizes, sizes[1:], strict=False):
        edge = np.sqrt(6 / (a + b))
        out += [draw.uniform(-edge, edge, (a, b)), np.zeros(b)]
    return out


def _act(x: np.ndarray, kind: str) -> np.ndarray:
    return np.maximum(x, 0) if kind == "relu" else 1 / (1 + np.exp(-x))


def forward(params: Params, x: np.ndarray, settings: Settings = Settings(), mask: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Hidden values (after dropout, if a mask is given) and probabilities (ordinary, abnormal)."""
    h = x
    if len(params) == 4:
        h = _act(x @ params[0] + params[1], settings.activation)
        if mask is not None:
            h = h * mask
    return h, _shares(h, params)


def _shares(h: np.ndarray, params: Params) -> np.ndarray:
    """Softmax of the two outputs, column by column."""
    z = h @ params[-2] + params[-1]
    e = np.exp(z - np.maximum(z[:, 0], z[:, 1])[:, None])
    return e / (e[:, 0] + e[:, 1])[:, None]


def _target(y: np.ndarray, settings: Settings) -> np.ndarray:
    on = y if settings.orientation == "consistent" else 1 - y
    return np.stack([1 - on, on], 1)


def loss(params: Params, x: np.ndarray, y: np.ndarray, settings: Settings = Settings()) -> float:
    """Cross-entropy over labelled rows (y not nan) plus alpha times the penalty on weights and biases."""
    known = ~np.isnan(y)
    _, p = forward(params, x[known], settings)
    rows = -(np.log(np.maximum(p, 1e-300)) * _target(y[known], settings)).sum(1)
    return (rows.sum() if settings.reduction == "sum" else rows.mean()) + settings.alpha * _penalty(params, settings)


def _penalty(params: Params, settings: Settings) -> float:
    if settings.reg == "l2":
        return 0.5 * sum((w * w).sum() for w in params)
    return sum(np.abs(w).sum() for w in params) if settings.reg == "l1" else 0.0


def gradient(params: Params, x: np.ndarray, y: np.ndarray, settings: Settings = Settings(), mask: np.ndarray | None = None, weights: np.ndarray | None = None) -> Params:
    """``weights`` count rows more or less than once."""
    known = ~np.isnan(y)
    x, y = x[known], y[known]
    m = mask[known] if mask is not None else None
    plain = _act(x @ params[0] + params[1], settings.activation) if len(params) == 4 else x
    h = plain if m is None or len(params) != 4 else plain * m
    p = _shares(h, params)
    d = (p - _target(y, settings)) / (1 if settings.reduction == "sum" else max(len(y), 1))
    if weights is not None:
        d = d * weights[known][:, None]
    out = [h.T @ d, d.sum(0)]
    if len(params) == 4:
        back = d @ params[2].T
        back = back * (m if m is not None else 1) * ((plain > 0) if settings.activation == "relu" else plain * (1 - plain))
        out = [x.T @ back, back.sum(0), *out]
    if settings.reg == "l2":
        return [g + settings.alpha * w for g, w in zip(out, params, strict=True)]
    return [g + settings.alpha * np.sign(w) for g, w in zip(out, params, strict=True)] if settings.reg == "l1" else out


class Adam:
    def __init__(self, params: Params, lr: float) -> None:
        self.lr, self.t = lr, 0
        self.m, self.v = [np.zeros_like(w) for w in params], [np.zeros_like(w) for w in params]

    def step(self, params: Params, grads: Params) -> Params:
        self.t += 1
        out = []
        for k, (w, g) in enumerate(zip(params, grads, strict=True)):
            self.m[k] = 0.9 * self.m[k] + 0.1 * g
            self.v[k] = 0.999 * self.v[k] + 0.001 * g * g
            out.append(w - self.lr * (self.m[k] / (1 - 0.9**self.t)) / (np.sqrt(self.v[k] / (1 - 0.999**self.t)) + 1e-8))
        return out


def fit(x: np.ndarray, y: np.ndarray, settings: Settings = Settings(), seed: str = "42", trace: list | None = None, weights: np.ndarray | None = None) -> Params:
    """Full-batch training; rows with nan labels have no part in it."""
    known = ~np.isnan(y)
    x, y, weights = x[known], y[known], weights[known] if weights is not None else None
    params = start(x.shape[1], settings, seed)
    draw = np.random.default_rng(int(hashlib.md5(("drop" + seed).encode()).hexdigest()[:8], 16))
    adam = Adam(params, settings.lr)
    for _ in range(settings.epochs):
        mask = (draw.random((len(x), settings.hidden)) < settings.keep) / settings.keep if settings.hidden and settings.keep < 1 else None
        params = adam.step(params, gradient(params, x, y, settings, mask, weights))
        if trace is not None:
            trace.append(loss(params, x, y, settings))
    return params


def class_weights(y: np.ndarray) -> np.ndarray:
    """Weights that give both classes half of all rows' weight (nan labels: one)."""
    out = np.ones(len(y))
    n = (~np.isnan(y)).sum()
    for c in (0, 1):
        own = y == c
        if own.any():
            out[own] = n / (2 * own.sum())
    return out


def fit_distributed(rows: DataFrame, settings: Settings = Settings(), seed: str = "42", features: str = "x", label: str = "y") -> tuple[Params, list[float]]:
    """One model on rows (features array, label or null) that no task could hold: (parameters, loss of each epoch before its step).

    Each epoch is one scan: tasks sum gradients, the sums meet, and the driver takes the Adam
    step. Dropout masks are not drawn (``settings.keep`` is not used): scans could not repeat them.
    """
    known = rows.where(F.col(label).isNotNull()).select(F.col(features).cast("array<double>").alias("x"), F.col(label).cast("double").alias("y"))
    first = known.select(F.size("x").alias("w")).first()
    if first is None:
        return [], []
    params = start(first["w"], settings, seed)
    adam, trace = Adam(params, settings.lr), []
    bare = replace(settings, reg="none", reduction="sum")
    for _ in range(settings.epochs):

        def run(batches: Iterator[pa.RecordBatch], params: Params = params) -> Iterator[pa.RecordBatch]:
            total = np.zeros(sum(w.size for w in params) + 2)
            for b in batches:
                if b.num_rows:
                    x = b.column(0).flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, -1)
                    y = b.column(1).to_numpy(zero_copy_only=False)
                    total[:-2] += np.concatenate([g.ravel() for g in gradient(params, x, y, bare)])
                    total[-2:] += loss(params, x, y, bare), len(y)
            yield pa.RecordBatch.from_arrays([pa.array([total])], names=["v"])

        sums = known.mapInArrow(run, "v array<double>").select(F.posexplode("v").alias("k", "v")).groupBy("k").agg(F.sum("v").alias("v")).orderBy("k").toPandas()["v"].to_numpy()
        scale = 1 if settings.reduction == "sum" else sums[-1]
        grads, at = [], 0
        for w in params:
            g = sums[at : at + w.size].reshape(w.shape) / scale
            grads.append(g + settings.alpha * w if settings.reg == "l2" else g + settings.alpha * np.sign(w) if settings.reg == "l1" else g)
            at += w.size
        trace.append(float(sums[-2] / scale + settings.alpha * _penalty(params, settings)))
        params = adam.step(params, grads)
    return params, trace


def predict(params: Params, x: np.ndarray, settings: Settings = Settings()) -> tuple[np.ndarray, np.ndarray]:
    """Prediction (1 where the abnormal column is larger, ties 0) and its probability."""
    p = forward(params, x, settings)[1]
    return (p[:, 1] > p[:, 0]).astype(int), p[:, 1]


def variants() -> dict[str, Settings]:
    """The network and its ablations."""
    s = Settings()
    return {"network": s, "no_dropout": replace(s, keep=1.0), "no_penalty": replace(s, reg="none"), "no_hidden": replace(s, hidden=0), "sigmoid": replace(s, activation="sigmoid")}
