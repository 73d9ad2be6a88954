"""The encoded base as coded blocks: what repeated scans of it read.

A block holds up to BLOCK_ROWS rows of one node's family: for each predictor, in a column of its own, the sorted distinct values and every row's number
among them, in the narrowest type. A scan reads the predictors that it counts or routes by, sends a block's rows down the tree and counts those of the wanted
nodes by their numbers; one small table for each (block, node, predictor) leaves it. Tables of a (node, predictor) are added up, as they come, in the task
that searches them. Families are written by dividing each block by itself; no row is dealt out.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.counts import class_columns
from ..schema import Attribute
from ..shipping import ship
from ..sources.tables import Scratch
from ..split.base import Candidate, CountTable, Criterion, SplitMethod
from ..tree import Tree
from .local import Columns, arrays_of, coded_cells
from .search import LARGE_TABLE, ROW, ROW_KIND, from_row, row_of, search

#: Rows of a block; about 14 bytes each where values repeat.
BLOCK_ROWS = 1 << 21
#: Entries of tables not yet added up that a task holds.
LOOSE_ENTRIES = 1 << 20


def write_blocks(rows: DataFrame, attributes: tuple[Attribute, ...], store: Scratch, name: str = "blocks", most: int | None = None) -> DataFrame:
    """Encoded rows as blocks of the root, each in a file of its own; as few tasks write as there are cores, so that blocks are full (most: rows of one)."""
    ship(rows.sparkSession)
    limit = min(most or BLOCK_ROWS, BLOCK_ROWS)

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for held in gathered(batches, attributes, limit):
            yield packed_block(0, *held.coded(), attributes)

    narrow = rows.select(*[a.column for a in attributes], "cls").coalesce(rows.sparkSession.sparkContext.defaultParallelism)
    return store.write(narrow.mapInArrow(pack, block_kind(attributes)), name, per_file=1)


def block_kind(attributes: tuple[Attribute, ...]) -> str:
    return "".join(f"{c}, " for c in ("node_id bigint", *(f"{a.column} binary" for a in attributes))) + "cls binary"


def packed_block(node: int, keys: list, codes: list, cls: np.ndarray, attributes: tuple[Attribute, ...]) -> pa.RecordBatch:
    binary = lambda x: pa.array([pickle.dumps(x, 5)], pa.binary())
    return pa.RecordBatch.from_arrays([pa.array([node], pa.int64()), *(binary((keys[i], codes[i])) for i in range(len(attributes))), binary(cls)], ["node_id", *(a.column for a in attributes), "cls"])


def opened(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, dict[int, np.ndarray], dict[int, np.ndarray], np.ndarray | None]]:
    """(node, keys, codes, classes) of each block; keys and codes by predictor, of those that were read."""
    for batch in batches:
        places = [(int(c[1:]), c) for c in batch.schema.names if c not in ("node_id", "cls")]
        for i in range(batch.num_rows):
            held = {k: pickle.loads(batch.column(c)[i].as_buffer()) for k, c in places}
            cls = pickle.loads(batch.column("cls")[i].as_buffer()) if "cls" in batch.schema.names else None
            yield batch.column("node_id")[i].as_py(), {k: v[0] for k, v in held.items()}, {k: v[1] for k, v in held.items()}, cls


def gathered(batches: Iterator[pa.RecordBatch], attributes: tuple[Attribute, ...], limit: int) -> Iterator[Columns]:
    """The rows of a task, `limit` at a time."""
    held, n = Columns(attributes), 0
    for batch in batches:
        columns, cls = arrays_of(batch, attributes)
        at = 0
        while at < len(cls):
            to = min(len(cls), at + limit - n)
            held.add([v[at:to] for v in columns], cls[at:to])
            n, at = n + to - at, to
            if n == limit:
                yield held
                held, n = Columns(attributes), 0
    if n:
        yield held


def steps_to(tree: Tree, wanted: set[int], tops: set[int]) -> dict[int, tuple[Criterion, list[int]]]:
    """Criterion and children of the nodes that lie between one of the tops and a wanted node; only edges that lead to a wanted one have a child."""
    paths: dict[int, set[int]] = {}
    for k in wanted:
        while k not in tops and (up := tree.nodes[k].parent) is not None:
            known = up in paths
            paths.setdefault(up, set()).add(k)
            if known:
                break
            k = up
    return {k: (tree.nodes[k].criterion, [c if c in kids else -1 for c in tree.nodes[k].children]) for k, kids in paths.items()}


def families_of(steps: dict[int, tuple[Criterion, list[int]]], top: int, keys: dict, codes: dict, wanted: set[int]) -> Iterator[tuple[int, np.ndarray | None]]:
    """(node, its rows in a block of the top's family) for the wanted nodes; None stands for all rows."""
    todo: list[tuple[int, np.ndarray | None]] = [(top, None)]
    while todo:
        k, rows = todo.pop()
        if k in wanted:
            yield k, rows
        if k not in steps:
            continue
        c, children = steps[k]
        if c.ordered:
            at = np.searchsorted(np.array(c.cuts), keys[c.attr], side="left")
        else:
            place = {x: i for i, g in enumerate(c.groups) for x in g}
            at = np.array([place.get(x, c.default) for x in keys[c.attr]])
        at = at.astype(np.min_scalar_type(max(1, len(children))))
        went = at[codes[c.attr] if rows is None else codes[c.attr][rows]]
        for i, child in enumerate(children):
            if child >= 0:
                inside = np.flatnonzero(went == i).astype(np.int32)
                if len(inside):
                    todo.append((child, inside if rows is None else rows[inside]))


def family_of(path: list[tuple[Criterion, int]], keys: dict, codes: dict) -> np.ndarray | None:
    """A block's rows that go the whole path of (criterion, child); None stands for all. Each predictor is compared once, by the numbers of the values that pass."""
    passes: dict[int, np.ndarray] = {}
    for c, i in path:
        own = keys[c.attr]
        if c.ordered:
            at = np.searchsorted(np.array(c.cuts), own, side="left")
        else:
            place = {x: j for j, g in enumerate(c.groups) for x in g}
            at = np.array([place.get(x, c.default) for x in own])
        passes[c.attr] = (at == i) & passes.get(c.attr, True)
    inside = None
    for k, good in passes.items():
        numbers = np.flatnonzero(good)
        if not len(numbers):
            return numbers.astype(np.int32)
        lo, hi = int(numbers[0]), int(numbers[-1])
        if len(numbers) <= hi - lo:  # not one range of values
            here = good[codes[k]]
        else:
            here = codes[k] <= hi
            if lo:
                here &= codes[k] >= lo
        inside = here if inside is None else inside & here
    return None if inside is None else np.flatnonzero(inside).astype(np.int32)


def columns_read(steps: dict[int, tuple[Criterion, list[int]]], attributes: Iterable[Attribute]) -> list[str]:
    """Columns of the predictors that are counted or decide the way."""
    return ["node_id", *(f"a{k}" for k in sorted({a.position for a in attributes} | {c.attr for c, _ in steps.values()})), "cls"]


def block_tables(blocks: DataFrame, tree: Tree, nodes: list[int], attributes: tuple[Attribute, ...], classes: int, rows: bool, tops: Iterable[int] = (0,)) -> DataFrame:
    """Counts of each block by itself: rows of entries (a count group not yet added up), or (node_id, attr, part) with a packed table each."""
    wanted = set(nodes)
    steps = steps_to(tree, wanted, set(tops))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for top, keys, codes, cls in opened(batches):
            for k, own in families_of(steps, top, keys, codes, wanted):
                for a in attributes:
                    values, counts = coded_cells(keys[a.position], codes[a.position], cls, own, classes)
                    yield sent_table(k, a, values, counts, rows)

    return blocks.select(*columns_read(steps, attributes)).mapInArrow(run, sent_kind(classes, rows))


def divide_blocks(blocks: DataFrame, tree: Tree, nodes: list[int], attributes: tuple[Attribute, ...], tops: Iterable[int]) -> DataFrame:
    """The blocks of the tops' families divided into blocks of the nodes' families, whole rows."""
    wanted = set(nodes)
    steps = steps_to(tree, wanted, set(tops))
    ship(blocks.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for top, keys, codes, cls in opened(batches):
            for k, own in families_of(steps, top, keys, codes, wanted):
                parts = [recoded(keys[a.position], codes[a.position], own) for a in attributes]
                yield packed_block(k, [x for x, _ in parts], [x for _, x in parts], cls if own is None else cls[own], attributes)

    return blocks.mapInArrow(run, block_kind(attributes))


def recoded(keys: np.ndarray, codes: np.ndarray, rows: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
    """The values that the rows have, ascending, and each row's number among them."""
    if rows is None:
        return keys, codes
    own = codes[rows]
    if len(own) * 8 < len(keys):
        found, at = np.unique(own, return_inverse=True)
        return keys[found], at.ravel().astype(np.min_scalar_type(max(0, len(found) - 1)))
    there = np.zeros(len(keys), bool)
    there[own] = True
    rank = np.cumsum(there) - 1
    return keys[there], rank.astype(np.min_scalar_type(max(0, int(rank[-1]))))[own]


def sent_kind(classes: int, rows: bool) -> str:
    cells = "".join(f", {c} bigint" for c in class_columns(classes))
    return "node_id bigint, attr int, " + (f"ov double, cv string{cells}" if rows else "part binary")


def sent_table(node: int, a: Attribute, values: np.ndarray, counts: np.ndarray, rows: bool) -> pa.RecordBatch:
    """A block's table of one node and predictor, as rows of entries or packed."""
    n = len(values)
    if rows:
        ov = pa.array(values, pa.float64()) if a.ordered else pa.nulls(n, pa.float64())
        cv = pa.nulls(n, pa.string()) if a.ordered else pa.array(values, pa.string())
        return pa.RecordBatch.from_arrays([pa.array(np.full(n, node, np.int64)), pa.array(np.full(n, a.position, np.int32)), ov, cv, *(pa.array(x) for x in counts.T)], ["node_id", "attr", "ov", "cv", *class_columns(counts.shape[1])])
    packed = pickle.dumps((values, counts.astype(np.min_scalar_type(int(counts.max(initial=0))))), 5)
    return pa.RecordBatch.from_arrays([pa.array([node], pa.int64()), pa.array([a.position], pa.int32()), pa.array([packed], pa.binary())], ["node_id", "attr", "part"])


def add_up(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """One table from several, values ascending. Whole numbers that lie close are added up in place, others are sorted."""
    if len(parts) == 1:
        return parts[0][0], parts[0][1].astype(np.int64)
    values, counts = np.concatenate([v for v, _ in parts]), np.concatenate([c.astype(np.int64) for _, c in parts])
    sums = lambda at, n: np.stack([np.bincount(at, counts[:, j], n).astype(np.int64) for j in range(counts.shape[1])], axis=1)
    if values.dtype == float and np.isfinite(values).all():
        lo, width = values.min(), values.max() - values.min()
        if width < 4 * len(values) and (values == np.trunc(values)).all():
            cells = sums((values - lo).astype(np.int64), int(width) + 1)
            there = np.flatnonzero(cells.any(axis=1))
            return there + lo, cells[there]
    values, at = np.unique(values, return_inverse=True)
    return values, sums(at.ravel(), len(values))


def search_blocks(blocks: DataFrame, tree: Tree, nodes: list[int], attributes: tuple[Attribute, ...], classes: int, method: SplitMethod, largest: int | None, tops: Iterable[int] = (0,)) -> dict[int, list[Candidate]]:
    """Candidates by node, in predictor order. largest: entries of the largest table; tables of unknown or great size go to the cluster's search as rows.
    tops: whose families the blocks hold."""
    ship(blocks.sparkSession)
    return search_parts(lambda rows: block_tables(blocks, tree, nodes, attributes, classes, rows, tops), attributes, classes, method, len(nodes), largest, blocks.sparkSession)


def search_parts(tables: Callable[[bool], DataFrame], attributes: tuple[Attribute, ...], classes: int, method: SplitMethod, nodes: int, largest: int | None, spark: SparkSession) -> dict[int, list[Candidate]]:
    """Candidates from the blocks' tables, which come as rows of entries (True) or packed (False)."""
    if largest is None or largest > LARGE_TABLE:
        cells = class_columns(classes)
        counts = tables(True).groupBy("node_id", "attr", "ov", "cv").agg(*[F.sum(c).alias(c) for c in cells])
        return search(counts, attributes, classes, method, None, nodes, largest)
    ship(spark)
    ordered = {a.position: a.ordered for a in attributes}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def done() -> pa.RecordBatch:
            values, counts = add_up(parts)
            table = CountTable(ordered[now[1]], values if ordered[now[1]] and method.access == "sorted" else values.tolist(), counts)
            return pa.RecordBatch.from_pylist([row_of(now[0], method.search(now[1], table))], schema=ROW)

        now, parts, loose = None, [], 0
        for batch in batches:
            for node, attr, part in zip(batch.column("node_id").to_pylist(), batch.column("attr").to_pylist(), batch.column("part")):
                if (node, attr) != now:
                    if now is not None:
                        yield done()
                    now, parts, loose = (node, attr), [], 0
                parts.append(pickle.loads(part.as_buffer()))
                loose += len(parts[-1][0])
                if loose > LOOSE_ENTRIES and len(parts) > 1:
                    parts, loose = [add_up(parts)], 0
        if now is not None:
            yield done()

    out: dict[int, list[Candidate]] = {}
    for r in tables(False).repartition("node_id", "attr").sortWithinPartitions("node_id", "attr").mapInArrow(run, ROW_KIND).collect():
        out.setdefault(r["node_id"], []).append(from_row(r))
    for found in out.values():
        found.sort(key=lambda c: c.attr)
    return out


def block_rows(blocks: DataFrame, tree: Tree, nodes: list[int], attributes: tuple[Attribute, ...], tops: Iterable[int] = (0,)) -> DataFrame:
    """The encoded rows (node_id, the predictors given, cls) of the nodes' families."""
    ship(blocks.sparkSession)
    wanted = set(nodes)
    steps = steps_to(tree, wanted, set(tops))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for top, keys, codes, cls in opened(batches):
            for k, own in families_of(steps, top, keys, codes, wanted):
                n = len(cls) if own is None else len(own)
                for lo in range(0, n, 100_000):
                    some = slice(lo, lo + 100_000) if own is None else own[lo : lo + 100_000]
                    columns = [pa.array(keys[a.position][codes[a.position][some]], pa.float64() if a.ordered else pa.string()) for a in attributes]
                    y = cls[some].astype(np.int32)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(y), k, np.int64)), *columns, pa.array(y)], ["node_id", *(a.column for a in attributes), "cls"])

    kind = ", ".join(["node_id bigint", *(f"{a.column} {'double' if a.ordered else 'string'}" for a in attributes), "cls int"])
    return blocks.select(*columns_read(steps, attributes)).mapInArrow(run, kind)
