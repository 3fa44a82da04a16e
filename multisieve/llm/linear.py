"""Sparse logistic regression on the driver, over a bounded labelled sample."""

from __future__ import annotations

import numpy as np


class Sparse:
    """Rows of distinct feature numbers, kept as owner and feature vectors."""

    def __init__(self, owner: np.ndarray, feature: np.ndarray, rows: int, width: int):
        self.owner, self.feature, self.rows, self.width = owner, feature, rows, width
        self.scale: np.ndarray | None = None  # factor of each row's features, 1 where not given

    @classmethod
    def of(cls, lists: list[np.ndarray], width: int) -> Sparse:
        owner = np.repeat(np.arange(len(lists)), [len(x) for x in lists])
        return cls(owner, np.concatenate([*lists, np.zeros(0, np.int64)]).astype(np.int64), len(lists), width)

    def take(self, mask: np.ndarray) -> Sparse:
        number = np.cumsum(mask) - 1
        keep = mask[self.owner]
        return Sparse(number[self.owner[keep]], self.feature[keep], int(mask.sum()), self.width)

    def only(self, chosen: np.ndarray) -> Sparse:
        """The same rows over the chosen features, renumbered."""
        place = np.full(self.width, -1)
        place[chosen] = np.arange(len(chosen))
        at = place[self.feature]
        return Sparse(self.owner[at >= 0], at[at >= 0], self.rows, len(chosen))

    def dot(self, w: np.ndarray) -> np.ndarray:
        z = np.bincount(self.owner, w[self.feature], self.rows)
        return z if self.scale is None else z * self.scale

    def back(self, r: np.ndarray) -> np.ndarray:
        return np.bincount(self.feature, (r if self.scale is None else r * self.scale)[self.owner], self.width)


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def informative(x: Sparse, y: np.ndarray, count: int, least: int = 3) -> np.ndarray:
    """Features of the largest signed chi-square towards the positive or the negative class."""
    n, pos = max(1, x.rows), max(1.0, float(y.sum()))
    seen = np.bincount(x.feature, minlength=x.width).astype(float)
    hits = np.bincount(x.feature, y[x.owner], x.width)
    expect = seen * pos / n
    chi = np.where(seen >= least, (hits - expect) ** 2 / np.maximum(expect * (1 - pos / n) * (1 - seen / n), 1e-9), 0.0)
    order = np.argsort(-chi, kind="stable")[:count]
    return np.sort(order[chi[order] > 6.6])


def fit(x: Sparse, dense: np.ndarray, y: np.ndarray, *, rounds: int = 200, rate: float = 0.4, ridge: float = 0.3) -> tuple[np.ndarray, np.ndarray, float]:
    """(sparse weights, dense weights, bias) by full-batch AdaGrad with class balance."""
    n = max(1, x.rows)
    pos = y.sum()
    weight = np.where(y > 0, 0.5 / max(pos, 1), 0.5 / max(n - pos, 1)) * n
    w, v, b = np.zeros(x.width), np.zeros(dense.shape[1]), 0.0
    sw, sv, sb = np.full(x.width, 1e-8), np.full(dense.shape[1], 1e-8), 1e-8
    for _ in range(rounds):
        r = (sigmoid(x.dot(w) + dense @ v + b) - y) * weight / n
        gw, gv, gb = x.back(r) + ridge * w / n, dense.T @ r + ridge * v / n, r.sum()
        sw, sv, sb = sw + gw * gw, sv + gv * gv, sb + gb * gb
        w, v, b = w - rate * gw / np.sqrt(sw), v - rate * gv / np.sqrt(sv), b - rate * gb / np.sqrt(sb)
    return w, v, float(b)
