"""Presorted attribute lists kept block by block: the lists of a block's rows are divided by a probe that knows these rows only.

A block holds up to LIST_ROWS rows. For each predictor it has one list of (value, class, row number), presorted once, and cut into the segments of the
nodes. To divide a node, the list of its criterion's predictor says which child each row number goes to; every other list is then probed in its order,
so that segments stay sorted. Nothing is dealt out or sorted again: only tables of class counts leave a block.
"""

from __future__ import annotations

import pickle
import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..grow import blocks as bl
from ..grow.engine import GrowResult
from ..grow.local import Columns, StopRule, arrays_of, decide
from ..ledger import Ledger
from ..schema import Attribute, RecordSchema, encode
from ..shipping import ship
from ..sources.tables import Scratch
from ..split.base import SplitMethod
from ..split.impurity import Gini
from ..tree import Tree

#: Rows of a block: its nine lists take about 65 bytes a row.
LIST_ROWS = 1 << 18


def presort(columns: Columns) -> tuple[list, dict]:
    """(keys, {node: lists}) of a block, all rows at node 0; a list is (numbers of the values, classes, row numbers), in value order."""
    keys, codes, cls = columns.coded()
    lists = []
    for code in codes:
        order = np.argsort(code, kind="stable").astype(np.int32)
        lists.append((code[order], cls[order], order))
    return keys, {0: lists}


def divided(keys: list, segments: dict, tree: Tree, live: set[int], hash_rows: int | None) -> dict:
    """The segments of the live children. hash_rows bounds the row numbers that one probe covers; there are as many passes as that takes."""
    out = {}
    size = 1 + max((int(s[0][2].max()) for s in segments.values() if len(s[0][2])), default=-1)
    step = hash_rows or size
    for k, lists in segments.items():
        node = tree.nodes[k]
        kids = [(i, c) for i, c in enumerate(node.children) if c in live]
        if not kids:
            continue
        c = node.criterion
        if c.ordered:
            at = np.searchsorted(np.array(c.cuts), keys[c.attr], side="left")
        else:
            place = {x: i for i, g in enumerate(c.groups) for x in g}
            at = np.array([place.get(x, c.default) for x in keys[c.attr]])
        code, _, row = lists[c.attr]
        goes = at[code].astype(np.int16)
        sent = [np.empty(len(lst[2]), np.int16) for lst in lists]
        for lo in range(0, size, step):
            probe = np.empty(min(step, size - lo), np.int16)
            inside = (row >= lo) & (row < lo + step)
            probe[row[inside] - lo] = goes[inside]
            for lst, to in zip(lists, sent):
                inside = (lst[2] >= lo) & (lst[2] < lo + step)
                to[inside] = probe[lst[2][inside] - lo]
        for i, child in kids:
            mine = [to == i for to in sent]
            if mine[0].any():
                out[child] = [tuple(x[m] for x in lst) for lst, m in zip(lists, mine)]
    return out


def _tables(keys: list, segments: dict, attributes: tuple[Attribute, ...], classes: int) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(node, predictor, values, class counts) of the segments, by the runs of equal values in each list."""
    for k, lists in segments.items():
        for a in attributes:
            code, cls, _ = lists[a.position]
            first = np.flatnonzero(np.concatenate([[True], code[1:] != code[:-1]]))
            counts = np.stack([np.add.reduceat((cls == j).astype(np.int64), first) for j in range(classes)], axis=1)
            yield k, a.position, keys[a.position][code[first]], counts


def grow_block_lists(train: DataFrame, schema: RecordSchema, stop: StopRule | None = None, method: SplitMethod | None = None, scratch: str | None = None, hash_rows: int | None = None) -> GrowResult:
    """Grow by attribute lists kept block by block; only methods that read values in order fit them. Row ids are numbers within a block."""
    stop, method = stop or StopRule(), method or Gini()
    if method.access != "sorted":
        raise ValueError("attribute lists serve methods that read each predictor once in value order")
    spark, attributes = train.sparkSession, schema.attributes
    ship(spark)
    store, ledger = Scratch(spark, scratch), Ledger("attribute_list", 8 * (len(attributes) + 1))
    limit, m = LIST_ROWS, len(attributes)
    try:
        rows, classes = encode(train, schema)
        J = max(1, len(classes))
        tree = Tree(attributes, classes)

        def create(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for held in bl.gathered(batches, attributes, limit):
                yield _packed(presort(held), sum(map(len, held.cls)))

        began = time.perf_counter()
        narrow = rows.select(*[a.column for a in attributes], "cls").coalesce(spark.sparkContext.defaultParallelism)
        lists = store.write(narrow.mapInArrow(create, "block binary, rows bigint"), "lists", per_file=1)
        ledger.notes.append({"create_lists_s": time.perf_counter() - began})
        first = lists.groupBy().sum("rows").first()[0] or 0  # no table of the root has more entries
        frontier, largest = [tree.root], first
        while frontier:
            level, began = frontier[0].depth, time.perf_counter()
            found = bl.search_parts(lambda as_rows: _count(lists, attributes, J, as_rows), attributes, J, method, len(frontier), largest, spark)
            live, read = [], sum(n.rows for n in frontier)
            for n in frontier:
                cs = found.get(n.node_id, [])
                if not n.totals and cs:
                    n.totals = list(cs[0].totals)
                    read = n.rows
                live.extend(decide(tree, n, cs, method, stop))
            largest = max((c.entries for cs in found.values() for c in cs), default=None)
            ledger.add("list", level, read * m, 0, 0, time.perf_counter() - began, 24)
            if not live:
                break
            began, moved = time.perf_counter(), sum(n.rows for n in live)
            ledger.hash_rows = max(ledger.hash_rows, min(moved, limit, hash_rows or limit))
            old, lists = lists, store.write(_divide(lists, tree, {n.node_id for n in live}, hash_rows), f"lists{level}", per_file=1)
            store.drop(old)
            ledger.add("list", level, read * m, moved * m, 0, time.perf_counter() - began, 24)
            frontier = live
    finally:
        store.clear()
    ledger.close()
    return GrowResult(tree, ledger)


def _packed(block: tuple, rows: int) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([pickle.dumps(block, 5)], pa.binary()), pa.array([rows], pa.int64())], ["block", "rows"])


def _opened(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple]:
    for batch in batches:
        for block in batch.column("block"):
            yield pickle.loads(block.as_buffer())


def _count(lists: DataFrame, attributes: tuple[Attribute, ...], classes: int, as_rows: bool) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for keys, segments in _opened(batches):
            for k, a, values, counts in _tables(keys, segments, attributes, classes):
                yield bl.sent_table(k, attributes[a], values, counts, as_rows)

    return lists.select("block").mapInArrow(run, bl.sent_kind(classes, as_rows))


def _divide(lists: DataFrame, tree: Tree, live: set[int], hash_rows: int | None) -> DataFrame:
    sent = lists.sparkSession.sparkContext.broadcast(tree.to_json())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tree = Tree.from_json(sent.value)
        for keys, segments in _opened(batches):
            if out := divided(keys, segments, tree, live, hash_rows):
                yield _packed((keys, out), sum(len(x[0][2]) for x in out.values()))

    return lists.select("block").mapInArrow(run, "block binary, rows bigint")
