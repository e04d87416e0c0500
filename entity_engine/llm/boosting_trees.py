"""Gradient-boosted regression trees on the logistic loss, in numpy, for small training sets."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np


@dataclass
class Trees:
    """Trees of fixed depth as arrays: at node k of a level go to 2k or 2k + 1."""

    depth: int = 3
    rate: float = 0.2
    rounds: int = 60
    bias: float = 0.0
    features: list[np.ndarray] = field(default_factory=list)
    cuts: list[np.ndarray] = field(default_factory=list)
    leaves: list[np.ndarray] = field(default_factory=list)

    def fit(self, x: np.ndarray, y: np.ndarray) -> Trees:
        self.bias = float(np.log((y.mean() + 1e-6) / (1 - y.mean() + 1e-6)))
        score = np.full(len(y), self.bias)
        edges = [np.unique(np.quantile(col, np.linspace(0, 1, 33)[1:-1])) for col in x.T]
        bins = np.stack([np.searchsorted(e, col, "left") for e, col in zip(edges, x.T, strict=True)], 1)
        for _ in range(self.rounds):
            p = 1 / (1 + np.exp(-score))
            grad, hess = y - p, p * (1 - p)
            node = np.zeros(len(y), int)
            feats, cuts = np.zeros(2**self.depth - 1, int), np.full(2**self.depth - 1, np.inf)
            for level in range(self.depth):
                for k in range(2**level):
                    rows = np.flatnonzero(node == k)
                    best = (1e-9, 0, np.inf)
                    g, h = grad[rows].sum(), hess[rows].sum()
                    for f, e in enumerate(edges):
                        if not len(e) or not len(rows):
                            continue
                        gl = np.cumsum(np.bincount(bins[rows, f], grad[rows], len(e) + 1))[:-1]
                        hl = np.cumsum(np.bincount(bins[rows, f], hess[rows], len(e) + 1))[:-1]
                        gain = gl**2 / (hl + 1) + (g - gl) ** 2 / (h - hl + 1) - g**2 / (h + 1)
                        at = int(gain.argmax())
                        if gain[at] > best[0]:
                            best = (gain[at], f, e[at])
                    feats[2**level - 1 + k], cuts[2**level - 1 + k] = best[1], best[2]
                at = 2**level - 1 + node
                node = 2 * node + (x[np.arange(len(y)), feats[at]] > cuts[at])
            n = 2**self.depth
            leaf = self.rate * np.bincount(node, grad, n) / (np.bincount(node, hess, n) + 1)
            score += leaf[node]
            self.features.append(feats)
            self.cuts.append(cuts)
            self.leaves.append(leaf)
        return self

    def predict(self, x: np.ndarray) -> np.ndarray:
        score, rows = np.full(len(x), self.bias), np.arange(len(x))
        for feats, cuts, leaf in zip(self.features, self.cuts, self.leaves, strict=True):
            node = np.zeros(len(x), int)
            for level in range(self.depth):
                at = 2**level - 1 + node
                node = 2 * node + (x[rows, feats[at]] > cuts[at])
            score += leaf[node]
        return 1 / (1 + np.exp(-score))


def least_threshold(score: np.ndarray, y: np.ndarray, precision: float) -> float:
    """The least score from which on at least ``precision`` of the examples are positive; 1.01 if there is none."""
    order = np.argsort(-score, kind="stable")
    right = np.cumsum(y[order]) / np.arange(1, len(y) + 1)
    last = np.append(score[order][1:] != score[order][:-1], True)
    ok = np.flatnonzero((right >= precision) & last)
    return float(score[order][ok[-1]]) if len(ok) else 1.01
