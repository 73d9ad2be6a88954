"""What a split method is given and gives back."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np


@dataclass
class CountTable:
    """One predictor's counts at one node: values ascending, counts[value, class]."""

    ordered: bool
    values: list
    counts: np.ndarray

    @property
    def totals(self) -> np.ndarray:
        return self.counts.sum(axis=0)

    @property
    def rows(self) -> int:
        return int(self.counts.sum())


@dataclass
class Candidate:
    """What a method found for one predictor. A split has either cuts (child i takes values up to cuts[i], the last
    child the rest) or groups (child i takes the categories in groups[i]). aux: numbers the method needs to decide."""

    attr: int
    key: int = -(1 << 62)
    score: float = 0.0
    cuts: list[float] = field(default_factory=list)
    groups: list[list[str]] = field(default_factory=list)
    children: list[list[int]] = field(default_factory=list)
    child_values: list[int] = field(default_factory=list)
    totals: list[int] = field(default_factory=list)
    entries: int = 0
    aux: list[float] = field(default_factory=list)

    @property
    def splits(self) -> bool:
        return len(self.children) > 1


@dataclass
class Criterion:
    """A node's split: predictor and child predicates; categories never seen go to the child with most rows."""

    attr: int
    ordered: bool
    cuts: tuple[float, ...] = ()
    groups: tuple[tuple[str, ...], ...] = ()
    default: int = 0

    @property
    def width(self) -> int:
        return len(self.cuts) + 1 if self.ordered else len(self.groups)

    def child_of(self, value) -> int:
        if self.ordered:
            return sum(1 for c in self.cuts if not value <= c)
        return next((i for i, g in enumerate(self.groups) if value in g), self.default)


def score_key(score: float, digits: int = 12) -> int:
    """Integer order of scores, the same in every engine."""
    return math.floor(score * 10.0**digits + 0.5)


def finish(c: Candidate, table: CountTable) -> Candidate:
    """Fill in totals, entries and the children's class counts from the split."""
    c.totals, c.entries = [int(x) for x in table.totals], len(table.values)
    if c.cuts:
        at = np.searchsorted(np.array(c.cuts), np.array(table.values, float), side="left")
        n = len(c.cuts) + 1
    elif c.groups:
        place = {v: i for i, g in enumerate(c.groups) for v in g}
        at, n = np.array([place[v] for v in table.values]), len(c.groups)
    else:
        return c
    kids = np.zeros((n, table.counts.shape[1]), np.int64)
    np.add.at(kids, at, table.counts)
    c.children, c.child_values = [[int(x) for x in k] for k in kids], [int(x) for x in np.bincount(at, minlength=n)]
    return c


class SplitMethod:
    """search() sees one table at a time; decide() sees what was found for all predictors of a node.

    access: 'sorted' if a single pass in value order over presorted lists is enough, else 'any'.
    """

    access = "any"
    binary = False

    def search(self, attr: int, table: CountTable) -> Candidate:
        raise NotImplementedError

    def decide(self, found: list[Candidate]) -> Candidate | None:
        """The candidate of greatest key, the first predictor among equals; None if nothing is gained."""
        best = max((c for c in found if c.splits), key=lambda c: (c.key, -c.attr), default=None)
        return best


class _UserMethod(SplitMethod):
    def __init__(self, search: Callable[[CountTable], tuple[float, list, list]]):
        self.user = search

    def search(self, attr: int, table: CountTable) -> Candidate:
        score, cuts, groups = self.user(table)
        return finish(Candidate(attr, score_key(score), score, list(cuts), [list(g) for g in groups]), table)


def split_method(search: Callable[[CountTable], tuple[float, list, list]]) -> SplitMethod:
    """A method from one function: count table to (score, cuts, groups); empty cuts and groups mean no split."""
    return _UserMethod(search)
