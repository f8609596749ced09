"""Histogram trees in numpy: gradient boosting and random forests, flattened into arrays."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass
class FlatTrees:
    """Node tables of all trees; a leaf points to itself, so traversal is `depth` vector steps."""

    feature: np.ndarray
    threshold: np.ndarray
    left: np.ndarray
    right: np.ndarray
    value: np.ndarray
    roots: np.ndarray
    depth: int
    base: float = 0.0

    def sums(self, x: np.ndarray) -> np.ndarray:
        total, rows = np.full(len(x), self.base), np.arange(len(x))
        for root in self.roots.tolist():
            at = np.full(len(x), root)
            for _ in range(self.depth):
                at = np.where(x[rows, self.feature[at]] <= self.threshold[at], self.left[at], self.right[at])
            total += self.value[at]
        return total


def bin_edges(x: np.ndarray, bins: int = 64) -> list[np.ndarray]:
    """Split candidates of each column: midpoints of its quantiles."""
    out = []
    for c in x.T:
        q = np.unique(np.quantile(c, np.linspace(0, 1, bins + 1))) if len(c) else np.zeros(0)
        out.append((q[1:] + q[:-1]) / 2)
    return out


def _digitize(x: np.ndarray, edges: list[np.ndarray]) -> np.ndarray:
    return np.stack([np.searchsorted(e, c, "left") for e, c in zip(edges, x.T)], 1) if len(edges) else np.zeros((len(x), 0), int)


class _Grower:
    def __init__(self, binned: np.ndarray, edges: list[np.ndarray], depth: int, least: float, ridge: float):
        self.binned, self.edges, self.depth, self.least, self.ridge = binned, edges, depth, least, ridge
        self.width = max((len(e) for e in edges), default=0) + 1
        self.rows: list[list] = []

    def grow(self, who: np.ndarray, grad: np.ndarray, hess: np.ndarray, columns: np.ndarray | None = None, rng=None, tries: int | None = None) -> int:
        """Adds a tree over rows `who`; values are -grad/hess sums; returns its root."""
        root = len(self.rows)
        self.rows.append([0, np.inf, root, root, 0.0])
        todo = [(root, who, 0)]
        while todo:
            node, own, level = todo.pop()
            g, h = grad[own].sum(), hess[own].sum()
            self.rows[node][4] = float(-g / (h + self.ridge))
            if level == self.depth or h < 2 * self.least:
                continue
            best = (1e-9, None, None)
            pool = columns if columns is not None else range(self.binned.shape[1])
            if rng is not None:
                pool = rng.permutation(self.binned.shape[1])[:tries]
            for f in pool:
                if not len(self.edges[f]):
                    continue
                b = self.binned[own, f]
                gs, hs = np.bincount(b, grad[own], self.width).cumsum(), np.bincount(b, hess[own], self.width).cumsum()
                k = len(self.edges[f])
                gl, hl = gs[:k], hs[:k]
                with np.errstate(divide="ignore", invalid="ignore"):
                    gain = gl**2 / (hl + self.ridge) + (g - gl) ** 2 / (h - hl + self.ridge) - g**2 / (h + self.ridge)
                gain[(hl < self.least) | (h - hl < self.least)] = -1
                at = int(gain.argmax())
                if gain[at] > best[0]:
                    best = (gain[at], f, at)
            if best[1] is None:
                continue
            _, f, at = best
            go = self.binned[own, f] <= at
            kids = []
            for part in (own[go], own[~go]):
                kid = len(self.rows)
                self.rows.append([0, np.inf, kid, kid, 0.0])
                kids.append(kid)
                todo.append((kid, part, level + 1))
            self.rows[node][:4] = [int(f), float(self.edges[f][at]), *kids]
        return root

    def flat(self, roots: list[int], base: float, scale: float) -> FlatTrees:
        t = list(zip(*self.rows)) if self.rows else [[]] * 5
        return FlatTrees(np.array(t[0], np.int64), np.array(t[1], float), np.array(t[2], np.int64), np.array(t[3], np.int64), np.array(t[4], float) * scale, np.array(roots, np.int64), self.depth, base)


def boost(x: np.ndarray, y: np.ndarray, rounds: int = 60, depth: int = 4, rate: float = 0.15, least: float = 1.0, ridge: float = 1.0, weight: np.ndarray | None = None) -> FlatTrees:
    """Gradient boosting of the (weighted) logistic loss; sums() are log-odds. Without both classes: the prior alone."""
    weight = np.ones(len(y)) if weight is None else weight
    prior = ((weight * y).sum() + 0.5) / (weight.sum() + 1)
    base = float(np.log(prior / (1 - prior)))
    edges = bin_edges(x)
    grower, roots, margin = _Grower(_digitize(x, edges), edges, depth, least, ridge), [], np.full(len(y), base)
    if len(y) and 0 < y.sum() < len(y):
        everyone = np.arange(len(y))
        for _ in range(rounds):
            p = 1 / (1 + np.exp(-margin))
            first = len(grower.rows)
            roots.append(grower.grow(everyone, weight * (p - y), weight * p * (1 - p)))
            tree = grower.flat([roots[-1]], 0.0, rate)
            margin += tree.sums(x)
            assert first == roots[-1]
    return grower.flat(roots, base, rate)


def forest(x: np.ndarray, y: np.ndarray, trees: int = 24, depth: int = 6, seed: int = 7) -> FlatTrees:
    """Random forest: bootstrap rows, random columns per node, leaf means averaged. sums() are chances."""
    rng, edges = np.random.default_rng(seed), bin_edges(x)
    grower, roots = _Grower(_digitize(x, edges), edges, depth, 2.0, 0.0), []
    tries = max(1, int(np.ceil(np.sqrt(x.shape[1]))))
    for _ in range(trees):
        who = rng.integers(0, len(y), len(y))
        # squared loss around 0: gradient -y and hessian 1 make leaf values the means of y
        roots.append(grower.grow(who, -y.astype(float), np.ones(len(y)), rng=rng, tries=tries))
    return grower.flat(roots, 0.0, 1.0 / trees)


def to_sql(trees: FlatTrees, columns: list[str]) -> list[str]:
    """Each tree as a nested CASE over the columns, for use inside Catalyst."""

    def node(i: int) -> str:
        if trees.left[i] == i:
            return f"{trees.value[i]:.9g}D"
        return f"CASE WHEN {columns[trees.feature[i]]} <= {trees.threshold[i]:.9g}D THEN {node(int(trees.left[i]))} ELSE {node(int(trees.right[i]))} END"

    return [node(int(r)) for r in trees.roots]
