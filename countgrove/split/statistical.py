"""Split methods that rest on tests: merged chi-square, F with linear discriminants, unbiased selection."""

from __future__ import annotations

import math

import numpy as np

from .base import Candidate, CountTable, SplitMethod, finish, score_key
from .stats import chi2_sf, f_sf


def chi_square(counts: np.ndarray) -> tuple[float, int]:
    """Pearson's statistic of a table of counts and its degrees of freedom; empty rows and columns left out."""
    c = counts[counts.sum(axis=1) > 0][:, counts.sum(axis=0) > 0].astype(float)
    if c.shape[0] < 2 or c.shape[1] < 2:
        return 0.0, 0
    expected = c.sum(axis=1, keepdims=True) * c.sum(axis=0, keepdims=True) / c.sum()
    return float(((c - expected) ** 2 / expected).sum()), (c.shape[0] - 1) * (c.shape[1] - 1)


def p_key(p: float) -> int:
    """Greater for smaller p; a p too small for a float counts as the least one."""
    return score_key(-math.log10(max(p, 1e-300)), 9)


def anova_f(table: CountTable) -> tuple[float, float, float]:
    """F over the classes of an ordered predictor, from class n, sum and sum of squares; and its degrees of freedom."""
    v = np.array(table.values, float)
    n = table.counts.sum(axis=0).astype(float)
    there = n > 0
    s, q = table.counts.T @ v, table.counts.T @ (v * v)
    n, s, q = n[there], s[there], q[there]
    d1, d2 = len(n) - 1, n.sum() - len(n)
    if d1 < 1 or d2 < 1:
        return 0.0, 0, 0
    between = (s * s / n).sum() - s.sum() ** 2 / n.sum()
    within = (q - s * s / n).sum()
    return (math.inf if within <= 0 < between else 0.0 if within <= 0 else float(between / d1 / (within / d2))), d1, d2


def levene_f(table: CountTable) -> tuple[float, float, float]:
    """F of the absolute deviations from class means."""
    v = np.array(table.values, float)
    n = table.counts.sum(axis=0).astype(float)
    there = np.flatnonzero(n > 0)
    mean = (table.counts.T @ v)[there] / n[there]
    dev = np.abs(v[:, None] - mean[None, :])
    c = table.counts[:, there].astype(float)
    m, s, q = n[there], (c * dev).sum(axis=0), (c * dev * dev).sum(axis=0)
    d1, d2 = len(m) - 1, m.sum() - len(m)
    if d1 < 1 or d2 < 1:
        return 0.0, 0, 0
    between, within = (s * s / m).sum() - s.sum() ** 2 / m.sum(), (q - s * s / m).sum()
    return (math.inf if within <= 0 < between else 0.0 if within <= 0 else float(between / d1 / (within / d2))), d1, d2


class ChiSquareMerge(SplitMethod):
    """Alike values are merged (neighbours only, where ordered) until all differ; the p of what is left, times the number of ways to merge, decides.

    Ordered predictors begin with `start` intervals of about equal rows.
    """

    def __init__(self, alpha_merge: float = 0.05, alpha_split: float = 0.05, start: int = 10):
        self.alpha_merge, self.alpha_split, self.start = alpha_merge, alpha_split, start

    def search(self, attr: int, table: CountTable) -> Candidate:
        if len(table.values) < 2:
            return finish(Candidate(attr), table)
        groups = [[i] for i in range(len(table.values))]
        if table.ordered and len(groups) > self.start:
            share = (np.cumsum(table.counts.sum(axis=1)) - 1) * self.start // table.rows
            groups = [g.tolist() for g in np.split(np.arange(len(groups)), np.flatnonzero(np.diff(share)) + 1)]
        first = len(groups)
        cells = [table.counts[g].sum(axis=0) for g in groups]
        while len(groups) > 1:
            pairs = [(i, i + 1) for i in range(len(groups) - 1)] if table.ordered else [(i, j) for i in range(len(groups)) for j in range(i + 1, len(groups))]
            stats = [chi_square(np.stack([cells[i], cells[j]])) for i, j in pairs]
            ps = [chi2_sf(x, d) for x, d in stats]
            k = int(np.argmax(ps))
            if ps[k] <= self.alpha_merge:
                break
            i, j = pairs[k]
            groups[i], cells[i] = groups[i] + groups[j], cells[i] + cells[j]
            del groups[j], cells[j]
        x, d = chi_square(np.stack(cells))
        p = min(1.0, chi2_sf(x, d) * self.ways(first, len(groups), table.ordered)) if len(groups) > 1 else 1.0
        c = Candidate(attr, aux=[x, p])
        if len(groups) > 1 and p <= self.alpha_split:
            c.key, c.score = p_key(p), p
            if table.ordered:
                c.cuts = [float(table.values[g[-1]]) for g in groups[:-1]]
            else:
                c.groups = [[table.values[i] for i in g] for g in groups]
        return finish(c, table)

    @staticmethod
    def ways(values: int, groups: int, ordered: bool) -> float:
        """How many ways there are to merge so many values into so many groups."""
        if ordered:
            return float(math.comb(values - 1, groups - 1))
        return float(sum((-1) ** i * math.comb(groups, i) * (groups - i) ** values for i in range(groups))) / math.factorial(groups)


class FStatLinear(SplitMethod):
    """The predictor of greatest F; intervals bounded midway between neighbouring class means (at most one for each class).

    Categories are first placed on an axis: their share of the class that is most frequent at the node. No split if F < f0.
    """

    def __init__(self, f0: float = 4.0):
        self.f0 = f0

    @staticmethod
    def placed(table: CountTable) -> tuple[CountTable, list]:
        """The table along a number axis, and the values in that order."""
        if table.ordered:
            return table, list(table.values)
        share = table.counts[:, int(np.argmax(table.totals))] / np.maximum(1, table.counts.sum(axis=1))
        order = sorted(range(len(share)), key=lambda i: (share[i], table.values[i]))
        return CountTable(True, [float(share[i]) for i in order], table.counts[order]), [table.values[i] for i in order]

    def search(self, attr: int, table: CountTable) -> Candidate:
        line, names = self.placed(table)
        f, _, _ = anova_f(line) if len(line.values) > 1 else (0.0, 0, 0)
        c = Candidate(attr, aux=[f])
        if f >= self.f0:
            n = line.counts.sum(axis=0).astype(float)
            means = np.sort((line.counts.T @ np.array(line.values))[n > 0] / n[n > 0])
            values = np.array(line.values)
            at = np.searchsorted((means[1:] + means[:-1]) / 2, values, side="left")
            edges = np.flatnonzero(np.diff(at)) + 1
            parts = np.split(np.arange(len(values)), edges)
            if len(parts) > 1:
                c.key, c.score = score_key(min(f, 1e6), 6), f
                if table.ordered:
                    c.cuts = [float(values[p[-1]]) for p in parts[:-1]]
                else:
                    c.groups = [[names[i] for i in p] for p in parts]
        return finish(c, table)


class UnbiasedTests(SplitMethod):
    """The predictor of least p (ANOVA or Levene for ordered ones, chi-square for categories), then a binary split.

    Classes are put into two superclasses by their means; the cut is where two normal densities cross.
    """

    binary = True

    def __init__(self, alpha: float = 0.05):
        self.alpha = alpha

    def search(self, attr: int, table: CountTable) -> Candidate:
        c = Candidate(attr, aux=[1.0])
        if len(table.values) < 2:
            return finish(c, table)
        if table.ordered:
            means, spreads = anova_f(table), levene_f(table)
            p = min(f_sf(*means), f_sf(*spreads))
            c.aux = [p, means[0], spreads[0]]
        else:
            p = chi2_sf(*chi_square(table.counts))
            c.aux = [p]
        if p <= self.alpha:
            line, names = FStatLinear.placed(table)
            cut = self.crossing(line)
            k = min(max(int(np.searchsorted(np.array(line.values), cut, side="right")), 1), len(names) - 1)
            c.key, c.score = p_key(p), p
            if table.ordered:
                c.cuts = [float(line.values[k - 1])]
            else:
                c.groups = [names[:k], names[k:]]
        return finish(c, table)

    @staticmethod
    def crossing(line: CountTable) -> float:
        """Where the densities of two superclasses of classes meet, between their means."""
        v = np.array(line.values, float)
        n = line.counts.sum(axis=0).astype(float)
        there = np.flatnonzero(n > 0)
        mean = (line.counts.T @ v)[there] / n[there]
        low, high = mean.min(), mean.max()
        side = (mean - low > high - mean).astype(int) if high > low else np.array([int(i > 0) for i in range(len(there))])
        for _ in range(20):  # two means
            m = [np.average(mean[side == s], weights=n[there][side == s]) if (side == s).any() else (low, high)[s] for s in (0, 1)]
            new = (np.abs(mean - m[1]) < np.abs(mean - m[0])).astype(int)
            if (new == side).all() or len(set(new.tolist())) < 2:
                break
            side = new
        stat = []
        for s in (0, 1):
            w = line.counts[:, there[side == s]].sum(axis=1).astype(float)
            mu = (w * v).sum() / max(1.0, w.sum())
            stat.append((w.sum(), mu, (w * (v - mu) ** 2).sum() / max(1.0, w.sum())))
        (na, ma, va), (nb, mb, vb) = sorted(stat, key=lambda t: t[1])
        if va <= 0 or vb <= 0 or na <= 0 or nb <= 0:
            return (ma + mb) / 2
        a, b = va - vb, 2 * (ma * vb - mb * va)
        k = mb * mb * va - ma * ma * vb + 2 * va * vb * math.log(na * math.sqrt(vb) / (nb * math.sqrt(va)))
        roots = [-k / b] if abs(a) < 1e-12 * max(va, vb) and b else []
        if not roots and abs(a) > 0 and (disc := b * b - 4 * a * k) >= 0:
            roots = [(-b + math.sqrt(disc)) / (2 * a), (-b - math.sqrt(disc)) / (2 * a)]
        inside = [r for r in roots if ma <= r <= mb]
        return inside[0] if inside else (ma + mb) / 2
