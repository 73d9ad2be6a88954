"""Gini, entropy, gain ratio and generalised gain."""

from __future__ import annotations

import numpy as np

from .base import Candidate, CountTable, SplitMethod, finish, score_key
from .subsets import best_subset


def purity(counts: np.ndarray) -> np.ndarray:
    """Sum of squared class counts over the row's total, for each row of counts (0 for an empty row)."""
    c = counts.astype(float)
    square = c[..., 0] * c[..., 0]
    for j in range(1, c.shape[-1]):
        square = square + c[..., j] * c[..., j]
    n = c.sum(axis=-1)
    return np.divide(square, n, out=np.zeros_like(square), where=n > 0)


def entropy(counts: np.ndarray) -> np.ndarray:
    """Entropy in bits of each row of counts."""
    c = counts.astype(float)
    n = c.sum(axis=-1, keepdims=True)
    p = np.divide(c, n, out=np.zeros_like(c), where=n > 0)
    return -(p * np.log2(p, out=np.zeros_like(p), where=p > 0)).sum(axis=-1)


def best_cut(values: list, keys: np.ndarray) -> int:
    """Place of the greatest key; the least value among equals."""
    return int(np.argmax(keys)) if len(keys) else -1


class Gini(SplitMethod):
    """Least weighted gini index, binary: v <= c for ordered predictors, a subset of the categories else.

    categorical: ordered (by share of class 1, exact for two classes), exhaustive, greedy, single, or auto.
    Scores are purities: (left squares / left rows + right squares / right rows) / rows; larger is better.
    """

    access, binary = "sorted", True

    def __init__(self, categorical: str = "auto"):
        self.categorical = categorical

    @staticmethod
    def split_key(left: np.ndarray, right: np.ndarray, rows: int) -> np.ndarray:
        return np.floor((purity(left) + purity(right)) / rows * 1e12 + 0.5)

    def search(self, attr: int, table: CountTable) -> Candidate:
        rows = table.rows
        c = Candidate(attr)
        if rows and len(table.values) > 1:
            if table.ordered:
                left = np.cumsum(table.counts, axis=0)[:-1]
                keys = self.split_key(left, table.totals - left, rows)
                i = best_cut(table.values, keys)
                key, cuts, groups = int(keys[i]), [float(table.values[i])], []
            else:
                key, inside = best_subset(table, self.categorical, lambda a, b: float(self.split_key(a, b, rows)[0]))
                cuts, groups = [], [[v for v, x in zip(table.values, inside) if x], [v for v, x in zip(table.values, inside) if not x]]
            if key > score_key(float(purity(table.totals[None])[0]) / rows):
                c.key, c.score, c.cuts, c.groups = int(key), key / 1e12, cuts, groups
        return finish(c, table)


class InfoGain(SplitMethod):
    """Greatest information gain: one branch for each category; a threshold for ordered predictors."""

    digits = 9

    def gains(self, table: CountTable) -> tuple[float, float, list[float], list[list[str]]]:
        """(gain, split entropy, cuts, groups) of the predictor's best split."""
        rows, totals = table.rows, table.totals
        whole = float(entropy(totals[None])[0])
        if not rows or len(table.values) < 2:
            return 0.0, 0.0, [], []
        if table.ordered:
            left = np.cumsum(table.counts, axis=0)[:-1]
            right = totals - left
            nl = left.sum(axis=1)
            gain = whole - (nl * entropy(left) + (rows - nl) * entropy(right)) / rows
            i = best_cut(table.values, np.floor(gain * 10.0**self.digits + 0.5))
            return float(gain[i]), float(entropy(np.array([[nl[i], rows - nl[i]]]))[0]), [float(table.values[i])], []
        n = table.counts.sum(axis=1)
        gain = whole - float((n * entropy(table.counts)).sum()) / rows
        return gain, float(entropy(n[None])[0]), [], [[v] for v in table.values]

    def search(self, attr: int, table: CountTable) -> Candidate:
        gain, split, cuts, groups = self.gains(table)
        c = Candidate(attr, aux=[gain, split])
        if score_key(gain, self.digits) > 0:
            c.key, c.score, c.cuts, c.groups = score_key(gain, self.digits), gain, cuts, groups
        return finish(c, table)


class GainRatio(InfoGain):
    """Gain over split entropy, among the predictors whose gain is at least the mean of those that gain."""

    def decide(self, found: list[Candidate]) -> Candidate | None:
        ready = [c for c in found if c.splits]
        if not ready:
            return None
        mean = sum(c.aux[0] for c in ready) / len(ready)
        ready = [c for c in ready if score_key(c.aux[0], self.digits) >= score_key(mean, self.digits) and c.aux[1] > 0]
        for c in ready:
            c.score = c.aux[0] / c.aux[1]
            c.key = score_key(c.score, self.digits)
        return super().decide(ready)


class GeneralizedGain(InfoGain):
    """Categories whose own gain (against all others) reaches `tolerance` times the best keep a branch; the rest share one."""

    def __init__(self, tolerance: float = 0.9):
        self.tolerance = tolerance

    def gains(self, table: CountTable) -> tuple[float, float, list[float], list[list[str]]]:
        if table.ordered or len(table.values) < 2:
            return super().gains(table)
        rows, totals = table.rows, table.totals
        whole = float(entropy(totals[None])[0])
        n = table.counts.sum(axis=1)
        each = whole - (n * entropy(table.counts) + (rows - n) * entropy(totals - table.counts)) / rows
        keep = np.floor(each * 1e9 + 0.5) >= np.floor(self.tolerance * each.max() * 1e9 + 0.5)
        groups = [[v] for v, k in zip(table.values, keep) if k]
        rest = [v for v, k in zip(table.values, keep) if not k]
        groups += [rest] if rest else []
        place = {v: i for i, g in enumerate(groups) for v in g}
        kids = np.zeros((len(groups), table.counts.shape[1]), np.int64)
        np.add.at(kids, [place[v] for v in table.values], table.counts)
        m = kids.sum(axis=1)
        return whole - float((m * entropy(kids)).sum()) / rows, float(entropy(m[None])[0]), [], groups
