"""The in-memory builder: the yardstick of the 'same tree', and the finisher of small families."""

from __future__ import annotations

import pickle
from collections import deque
from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame

from ..schema import Attribute
from ..shipping import ship
from ..split.base import Candidate, CountTable, Criterion, SplitMethod
from ..tree import Node, NodeState, Tree


@dataclass(frozen=True)
class StopRule:
    """A node is split if it has at least min_rows rows of two classes or more, lies above max_depth and gains enough.

    local_rows: families up to this size are finished in memory (0: none are).
    """

    min_rows: int = 2
    max_depth: int | None = None
    min_gain: float = 0.0
    local_rows: int = 0

    def may_split(self, node: Node) -> bool:
        return node.rows >= self.min_rows and sum(1 for t in node.totals if t) > 1 and (self.max_depth is None or node.depth < self.max_depth)


def decide(tree: Tree, node: Node, found: list[Candidate], method: SplitMethod, stop: StopRule) -> list[Node]:
    """Give the node its criterion and children, or let it die; returns the children that may be split further."""
    best = method.decide(found) if stop.may_split(node) else None
    if best is not None and stop.min_gain > 0:
        base = sum(t * t for t in node.totals) / node.rows / node.rows if method.access == "sorted" else 0.0
        if best.score - base < stop.min_gain:
            best = None
    if best is None:
        tree.transition(node, NodeState.DEAD)
        return []
    sizes = [sum(c) for c in best.children]
    crit = Criterion(best.attr, tree.attributes[best.attr].ordered, tuple(best.cuts), tuple(tuple(g) for g in best.groups), sizes.index(max(sizes)))
    kids = tree.add_children(node, crit, best.children, best.score)
    live = [k for k in kids if stop.may_split(k)]
    for k in kids:
        if k not in live:
            tree.transition(k, NodeState.DEAD)
    return live


#: Rows taken at once where values are coded and counted.
CHUNK = 1 << 22


def _narrow(v: np.ndarray) -> np.ndarray:
    """The values in the smallest integer type that holds them exactly, if there is one."""
    if len(v) and np.isfinite(v).all() and (v == np.trunc(v)).all():
        lo, hi = v.min(), v.max()
        for kind in (np.int8, np.int16, np.int32):
            if np.iinfo(kind).min <= lo and hi <= np.iinfo(kind).max:
                return v.astype(kind)
    return v


class Columns:
    """Encoded rows gathered batch by batch, narrow; then coded: a sorted key for each distinct value and its number for each row."""

    def __init__(self, attributes: tuple[Attribute, ...]):
        self.attributes = attributes
        self.parts: list[list[np.ndarray]] = [[] for _ in attributes]
        self.places: list[dict] = [{} for _ in attributes]
        self.cls: list[np.ndarray] = []

    def add(self, columns: Sequence[np.ndarray], cls: np.ndarray) -> None:
        for a, part, place, v in zip(self.attributes, self.parts, self.places, columns):
            if a.ordered:
                part.append(_narrow(v))
            else:
                keys, at = np.unique(v, return_inverse=True)
                part.append(np.array([place.setdefault(k, len(place)) for k in keys.tolist()], np.int32)[at.ravel()])
        self.cls.append(cls.astype(np.int8))

    def coded(self) -> tuple[list[np.ndarray], list[np.ndarray], np.ndarray]:
        """(keys of each predictor, codes of each predictor, classes); what was gathered is given up on the way."""
        keys, codes = [], []
        for i, a in enumerate(self.attributes):
            part, self.parts[i] = self.parts[i], []
            if a.ordered:
                own = np.unique(np.concatenate([np.unique(x) for x in part]))
                spot = lambda x: np.searchsorted(own, x)  # noqa: E731, B023
            else:
                names = np.array(list(self.places[i]), object)
                order = np.argsort(names)
                own, rank = names[order], np.empty(len(order), np.int32)
                rank[order] = np.arange(len(order))
                spot = lambda x: rank[x]  # noqa: E731, B023
            code = np.empty(sum(map(len, part)), np.min_scalar_type(max(0, len(own) - 1)))
            at = 0
            for j, x in enumerate(part):
                code[at : at + len(x)] = spot(x)
                at += len(x)
                part[j] = None
            keys.append(own.astype(float) if a.ordered else own)
            codes.append(code)
        return keys, codes, np.concatenate(self.cls)


def coded_cells(keys: np.ndarray, codes: np.ndarray, cls: np.ndarray, rows: np.ndarray | None, classes: int) -> tuple[np.ndarray, np.ndarray]:
    """The values that the rows have (None: all rows), ascending, and their class counts."""
    n = len(cls) if rows is None else len(rows)
    if n * 8 < len(keys):
        own = codes if rows is None else codes[rows]
        found, at = np.unique(own, return_inverse=True)
        cells = np.bincount(at.ravel().astype(np.int64) * classes + (cls if rows is None else cls[rows]), minlength=len(found) * classes)
        return keys[found], cells.reshape(-1, classes)
    cells = np.zeros(len(keys) * classes, np.int64)
    for lo in range(0, n, CHUNK):
        some = slice(lo, lo + CHUNK) if rows is None else rows[lo : lo + CHUNK]
        cells += np.bincount(codes[some].astype(np.int64) * classes + cls[some], minlength=len(cells))
    cells = cells.reshape(-1, classes)
    there = cells.any(axis=1)
    return keys[there], cells[there]


def _coded_table(keys: np.ndarray, codes: np.ndarray, cls: np.ndarray, rows: np.ndarray | None, classes: int, ordered: bool) -> CountTable:
    values, cells = coded_cells(keys, codes, cls, rows, classes)
    return CountTable(ordered, values.tolist(), cells)


def grow_columns(held: Columns, classes: list, method: SplitMethod, stop: StopRule, depth: int = 0) -> Tree:
    """Grow from gathered rows; depth is the root's depth in a larger tree."""
    attributes = held.attributes
    keys, codes, cls = held.coded()
    tree = Tree(attributes, classes, np.bincount(cls, minlength=len(classes)).tolist())
    tree.root.depth = depth
    if not stop.may_split(tree.root):
        tree.transition(tree.root, NodeState.DEAD)
        return tree
    todo: deque = deque([(tree.root, None)])
    while todo:
        node, rows = todo.popleft()
        found = [method.search(a.position, _coded_table(keys[a.position], codes[a.position], cls, rows, len(classes), a.ordered)) for a in attributes]
        live = decide(tree, node, found, method, stop)
        if node.criterion is None:
            continue
        c = node.criterion
        own = keys[c.attr]
        if c.ordered:
            at = np.searchsorted(np.array(c.cuts), own, side="left")
        else:  # values that the node's rows lack go nowhere
            place = {x: i for i, g in enumerate(c.groups) for x in g}
            at = np.array([place.get(x, -1) for x in own])
        at = at.astype(np.min_scalar_type(-len(node.children) - 1))
        went = at[codes[c.attr] if rows is None else codes[c.attr][rows]]
        ids = [n.node_id for n in live]
        for i, k in enumerate(node.children):
            if k in ids:
                inside = np.flatnonzero(went == i).astype(np.int32 if len(cls) < 1 << 31 else np.int64)
                todo.append((tree.nodes[k], inside if rows is None else rows[inside]))
    return tree


def grow_arrays(columns: list[np.ndarray], cls: np.ndarray, attributes: tuple[Attribute, ...], classes: list, method: SplitMethod, stop: StopRule, depth: int = 0) -> Tree:
    """Grow from arrays."""
    held = Columns(attributes)
    held.add(columns, cls)
    return grow_columns(held, classes, method, stop, depth)


def grow_local(pdf: pd.DataFrame, attributes: tuple[Attribute, ...], classes: list, method: SplitMethod, stop: StopRule, depth: int = 0) -> Tree:
    """Grow from an encoded pandas frame (a0, a1, ..., cls)."""
    columns = [pdf[a.column].to_numpy(float) if a.ordered else pdf[a.column].astype(str).to_numpy(object) for a in attributes]
    return grow_arrays(columns, pdf["cls"].to_numpy(np.int64), attributes, classes, method, stop, depth)


def arrays_of(batch: pa.RecordBatch, attributes: tuple[Attribute, ...]) -> tuple[list[np.ndarray], np.ndarray]:
    return [batch.column(a.column).to_numpy(zero_copy_only=False) for a in attributes], batch.column("cls").to_numpy(zero_copy_only=False)


def grow_on_driver(rows: DataFrame, attributes: tuple[Attribute, ...], classes: list, method: SplitMethod, stop: StopRule) -> Tree:
    """Grow from encoded rows in the driver's memory; they come partition by partition and are kept narrow."""
    ship(rows.sparkSession)

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            columns, cls = arrays_of(batch, attributes)
            sent = pickle.dumps(([_narrow(v) if a.ordered else v for a, v in zip(attributes, columns)], cls.astype(np.int8)), 5)
            yield pa.RecordBatch.from_arrays([pa.array([sent], pa.binary())], ["sent"])

    held = Columns(attributes)
    for r in rows.select(*[a.column for a in attributes], "cls").mapInArrow(pack, "sent binary").toLocalIterator(prefetchPartitions=True):
        held.add(*pickle.loads(r["sent"]))
    return grow_columns(held, classes, method, stop) if held.cls else Tree(attributes, classes, [0] * len(classes))


def grow_families(rows: DataFrame, key: str, attributes: tuple[Attribute, ...], classes: int, method: SplitMethod, stop: StopRule, depths: dict[int, int] | None = None) -> dict[int, Tree]:
    """A tree for each value of the key column (BIGINT), each grown in one task; a task takes its families one after the other, batch by batch."""
    ship(rows.sparkSession)
    index, depths = list(range(classes)), depths or {}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def done(k: int, held: Columns) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([k], pa.int64()), pa.array([grow_columns(held, index, method, stop, depths.get(k, 0)).to_json()])], ["family", "tree"])

        now, held = None, None
        for batch in batches:
            family = batch.column(key).to_numpy()
            columns, cls = arrays_of(batch, attributes)
            ends = [*(np.flatnonzero(family[1:] != family[:-1]) + 1).tolist(), len(family)] if len(family) else []
            for lo, hi in zip([0, *ends], ends):
                if family[lo] != now:
                    if held is not None:
                        yield done(now, held)
                    now, held = int(family[lo]), Columns(attributes)
                held.add([v[lo:hi] for v in columns], cls[lo:hi])
        if held is not None:
            yield done(now, held)

    sorted_rows = rows.select(key, *[a.column for a in attributes], "cls").repartition(key).sortWithinPartitions(key)
    return {r["family"]: Tree.from_json(r["tree"]) for r in sorted_rows.mapInArrow(run, "family bigint, tree string").collect()}
