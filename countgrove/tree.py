"""Trees, routing of rows to nodes, rules, scoring and comparison."""

from __future__ import annotations

import json
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from enum import Enum

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .shipping import ship
from .schema import Attribute
from .split.base import Criterion

#: Above so many edges a nested CASE no longer compiles to one method; rows are then routed in Arrow batches.
JOIN_LEVELS = 24
CASE_NODES = 80


class NodeState(Enum):
    """What happens to a row that reaches the node."""

    UNDECIDED = "undecided"
    FILL = "fill"
    WRITE = "write"
    FILL_WRITE = "fill_write"
    SEND = "send"
    DEAD = "dead"


@dataclass
class Node:
    node_id: int
    parent: int | None
    depth: int
    path: str
    totals: list[int]
    state: NodeState = NodeState.UNDECIDED
    criterion: Criterion | None = None
    children: list[int] = field(default_factory=list)
    score: float = 0.0

    @property
    def rows(self) -> int:
        return sum(self.totals)

    @property
    def majority(self) -> int:
        """The class of most rows; the first one among equals."""
        return max(range(len(self.totals)), key=lambda j: (self.totals[j], -j)) if self.totals else 0

    @property
    def heap(self) -> int:
        """Number in a binary heap: root 1, children 2k and 2k + 1."""
        k = 1
        for step in self.path.split(".")[1:]:
            k = 2 * k + int(step)
        return k


class Tree:
    def __init__(self, attributes: tuple[Attribute, ...], classes: list, totals: list[int] | None = None):
        self.attributes, self.classes = attributes, classes
        self.nodes: dict[int, Node] = {0: Node(0, None, 0, "0", totals or [])}

    @property
    def root(self) -> Node:
        return self.nodes[0]

    def open(self, node: Node) -> bool:
        """Rows can reach it: it is the root, or its parent sends them on."""
        return node.parent is None or self.nodes[node.parent].state is NodeState.SEND

    def transition(self, node: Node, state: NodeState) -> None:
        """Change a node's state, if the change is one the schema allows."""
        S = NodeState
        if node.state is S.DEAD and state is not S.DEAD:
            raise ValueError(f"node {node.node_id} is dead")
        if state in (S.FILL, S.WRITE, S.FILL_WRITE) and not self.open(node):
            raise ValueError(f"node {node.node_id} is not open")
        if state is S.SEND and (node.criterion is None or not node.children or not self.open(node)):
            raise ValueError(f"node {node.node_id} cannot send rows yet")
        if state is S.UNDECIDED and node.state is not S.UNDECIDED:
            raise ValueError(f"node {node.node_id} was decided already")
        node.state = state
        up = node
        while state is S.DEAD and up.parent is not None:
            up = self.nodes[up.parent]
            if not all(self.nodes[c].state is S.DEAD for c in up.children):
                break
            up.state = S.DEAD

    def add_children(self, node: Node, criterion: Criterion, totals: list[list[int]], score: float = 0.0) -> list[Node]:
        node.criterion, node.score = criterion, score
        out = []
        for i, t in enumerate(totals):
            child = Node(len(self.nodes), node.node_id, node.depth + 1, f"{node.path}.{i}", list(t))
            self.nodes[child.node_id] = child
            node.children.append(child.node_id)
            out.append(child)
        self.transition(node, NodeState.SEND)
        return out

    def below(self, node_id: int) -> Iterator[Node]:
        todo = [node_id]
        while todo:
            node = self.nodes[todo.pop(0)]
            yield node
            todo.extend(node.children)

    @property
    def leaves(self) -> list[Node]:
        return [n for n in self.below(0) if not n.children]

    @property
    def internal(self) -> list[Node]:
        return [n for n in self.below(0) if n.children]

    def summary(self) -> dict[str, int]:
        return {"nodes": len(self.internal) + len(self.leaves), "leaves": len(self.leaves), "internal": len(self.internal), "depth": max(n.depth for n in self.below(0))}

    def canonical(self) -> list[tuple]:
        """What two equal trees share, whatever grew them."""
        return sorted((n.path, tuple(n.totals), None if n.criterion is None or not n.children else (n.criterion.attr, n.criterion.cuts, tuple(tuple(sorted(g)) for g in n.criterion.groups))) for n in self.below(0))

    def to_json(self) -> str:
        nodes = [{"id": n.node_id, "parent": n.parent, "depth": n.depth, "path": n.path, "totals": n.totals, "state": n.state.value, "children": n.children, "score": n.score, "criterion": None if n.criterion is None else {"attr": n.criterion.attr, "ordered": n.criterion.ordered, "cuts": list(n.criterion.cuts), "groups": [list(g) for g in n.criterion.groups], "default": n.criterion.default}} for n in self.nodes.values()]
        return json.dumps({"attributes": [[a.position, a.name, a.ordered] for a in self.attributes], "classes": self.classes, "nodes": nodes})

    @classmethod
    def from_json(cls, text: str) -> Tree:
        d = json.loads(text)
        tree = cls(tuple(Attribute(*a) for a in d["attributes"]), d["classes"])
        tree.nodes = {}
        for n in d["nodes"]:
            c = n["criterion"]
            crit = None if c is None else Criterion(c["attr"], c["ordered"], tuple(c["cuts"]), tuple(tuple(g) for g in c["groups"]), c["default"])
            tree.nodes[n["id"]] = Node(n["id"], n["parent"], n["depth"], n["path"], n["totals"], NodeState(n["state"]), crit, n["children"], n["score"])
        return tree

    def graft(self, node: Node, other: Tree) -> None:
        """Put another tree's root in the node's place."""
        ids = {0: node.node_id}
        for n in other.below(0):
            mine = self.nodes[ids[n.node_id]]
            if n.children:
                kids = self.add_children(mine, n.criterion, [other.nodes[c].totals for c in n.children], n.score)
                ids.update({c: k.node_id for c, k in zip(n.children, kids)})
        for n in other.leaves:
            self.transition(self.nodes[ids[n.node_id]], NodeState.DEAD)


def child_index(c: Criterion, columns: dict[int, str]) -> Column:
    """Which child a row goes to, as an expression over encoded columns."""
    col = F.col(columns[c.attr])
    if c.ordered:
        return sum(((col > F.lit(x)).cast("int") for x in c.cuts), F.lit(0))
    out = F.lit(c.default)
    for i, g in reversed(list(enumerate(c.groups))):
        out = F.when(col.isin(list(g)), F.lit(i)).otherwise(out)
    return out


def edge_predicates(c: Criterion, column: str) -> list[str]:
    """SQL conditions of the children, disjoint and covering all values; the default child takes what no other names."""
    quote = lambda v: "'" + v.replace("'", "''") + "'"
    if c.ordered:
        bounds = [None, *c.cuts, None]
        return [" AND ".join(([f"{column} > {lo!r}"] if lo is not None else []) + ([f"{column} <= {hi!r}"] if hi is not None else [])) for lo, hi in zip(bounds, bounds[1:])]
    named = [f"{column} IN ({', '.join(map(quote, g))})" for g in c.groups]
    others = [v for i, g in enumerate(c.groups) if i != c.default for v in g]
    named[c.default] = f"{column} NOT IN ({', '.join(map(quote, others))})" if others else "TRUE"
    return named


def route_case(tree: Tree, top: int = 0) -> Column:
    """Node reached from `top`, as one nested CASE."""
    columns = {a.position: a.column for a in tree.attributes}

    def step(node: Node) -> Column:
        if not node.children:
            return F.lit(node.node_id).cast("bigint")
        index, out = child_index(node.criterion, columns), step(tree.nodes[node.children[-1]])
        for i in range(len(node.children) - 2, -1, -1):
            out = F.when(index == i, step(tree.nodes[node.children[i]])).otherwise(out)
        return out

    return step(tree.nodes[top])


def route_rows(tree: Tree, columns: dict[int, np.ndarray], start: np.ndarray) -> np.ndarray:
    """Node reached by each row of arrays, from its start node."""
    out = start.copy()
    todo = [(int(k), np.flatnonzero(start == k)) for k in np.unique(start)]
    while todo:
        k, rows = todo.pop()
        node = tree.nodes[k]
        if not node.children or not len(rows):
            out[rows] = k
            continue
        c = node.criterion
        v = columns[c.attr][rows]
        if c.ordered:
            at = np.searchsorted(np.array(c.cuts), v, side="left")
        else:
            place = {x: i for i, g in enumerate(c.groups) for x in g}
            at = np.array([place.get(x, c.default) for x in v])
        todo.extend((child, rows[at == i]) for i, child in enumerate(node.children))
    return out


def _route_arrow(batches: Iterable[pa.RecordBatch], tree_json, columns: list[str]) -> Iterator[pa.RecordBatch]:
    tree = Tree.from_json(tree_json.value)
    for batch in batches:
        arrays = {a.position: batch.column(a.column).to_numpy(zero_copy_only=False) for a in tree.attributes}
        start = batch.column("node_id").to_numpy()
        keep = [batch.column(c) for c in columns if c != "node_id"]
        yield pa.RecordBatch.from_arrays([*keep, pa.array(route_rows(tree, arrays, start))], [*(c for c in columns if c != "node_id"), "node_id"])


def _route_join(rows: DataFrame, tree: Tree, tops: list[int] | None) -> DataFrame:
    """A step down for each level by a broadcast join with the criteria of that level's nodes: a row for each, all in one stage."""
    spark = rows.sparkSession
    ordered = any(a.ordered for a in tree.attributes)
    value = lambda columns, kind: F.element_at(F.array(*[F.col(c).cast(kind) if c else F.lit(None).cast(kind) for c in columns]), F.col("__at") + 1)
    out = rows if tops is not None else rows.withColumn("node_id", F.lit(0).cast("bigint"))
    level = [tree.nodes[t] for t in (tops if tops is not None else [0])]
    level = [n for n in level if n.children]
    schema = "__node bigint, __at int, __cuts array<double>, __place map<string,int>, __default int, __kids array<bigint>"
    while level:
        table = []
        for n in level:
            c = n.criterion
            place = {} if c.ordered else {v: i for i, g in enumerate(c.groups) for v in g}
            table.append((n.node_id, c.attr, list(c.cuts) if c.ordered else None, place, c.default, list(n.children)))
        steps = F.broadcast(spark.createDataFrame(table, schema))
        names = out.columns
        place = {a.position: a for a in tree.attributes}
        by = [place[i] for i in range(len(place))]
        number = value([a.column if a.ordered else None for a in by], "double") if ordered else F.lit(None).cast("double")
        name = value([None if a.ordered else a.column for a in by], "string")
        child = F.when(F.col("__cuts").isNotNull(), F.size(F.filter("__cuts", lambda c: ~F.coalesce(number <= c, F.lit(False))))).otherwise(F.coalesce(F.try_element_at("__place", F.coalesce(name, F.lit(""))), F.col("__default")))
        met = out.join(steps, F.col("node_id") == F.col("__node"), "left")
        to = F.when(F.col("__node").isNotNull(), F.element_at("__kids", child + 1)).otherwise(F.col("node_id"))
        out = met.select(*[to.alias("node_id") if c == "node_id" else F.col(c) for c in names])
        level = [tree.nodes[k] for n in level for k in n.children if tree.nodes[k].children]
    return out


def route(rows: DataFrame, tree: Tree, tops: Iterable[int] | None = None, how: str | None = None) -> DataFrame:
    """Rows with `node_id`, the node each one reaches. tops: rows already carry a node_id among these and start there.

    how: 'case' (compiled expression), 'join' (a broadcast join a level) or 'arrow' (batches over the broadcast tree); by the number of
    edges and levels if not given.
    """
    tops = list(tops) if tops is not None else None
    below = [n for t in (tops if tops is not None else [0]) for n in tree.below(t)]
    inner = sum(len(n.children) for n in below)
    if how is None:
        tall = max((n.depth for n in below), default=0) - min((n.depth for n in below), default=0)
        how = "case" if inner <= CASE_NODES else "join" if tall <= JOIN_LEVELS else "arrow"
    if how == "case":
        if tops is None:
            return rows.withColumn("node_id", route_case(tree))
        expr = F.col("node_id")
        for t in tops:
            if tree.nodes[t].children:
                expr = F.when(F.col("node_id") == t, route_case(tree, t)).otherwise(expr)
        return rows.withColumn("node_id", expr)
    if how == "join":
        return _route_join(rows, tree, tops)
    if tops is None:
        rows = rows.withColumn("node_id", F.lit(0).cast("bigint"))
    ship(rows.sparkSession)
    sent = rows.sparkSession.sparkContext.broadcast(tree.to_json())
    names = [c for c in rows.columns if c != "node_id"]
    kinds = ", ".join(f"{c} {rows.schema[c].dataType.simpleString()}" for c in names) + ", node_id bigint"
    columns = rows.columns
    return rows.mapInArrow(lambda b: _route_arrow(b, sent, columns), kinds)


def path_predicate(tree: Tree, node_id: int, by_name: bool = False) -> str:
    """SQL condition of a node's family over encoded (or named) columns."""
    parts, node = [], tree.nodes[node_id]
    while node.parent is not None:
        up = tree.nodes[node.parent]
        a = tree.attributes[up.criterion.attr]
        parts.append(edge_predicates(up.criterion, a.name if by_name else a.column)[up.children.index(node.node_id)])
        node = up
    return " AND ".join(reversed(parts)) or "TRUE"


def family(rows: DataFrame, tree: Tree, node_id: int) -> DataFrame:
    """Rows that reach the node; the condition can be pushed into the scan."""
    return rows.where(path_predicate(tree, node_id))


def predict(rows: DataFrame, tree: Tree) -> DataFrame:
    """Encoded rows (no class needed) with node_id, prediction (class index) and confidence (share of its class at the leaf)."""
    routed = route(rows, tree)
    leaves = tree.leaves
    if len(leaves) <= CASE_NODES:
        pred, conf = F.lit(None).cast("int"), F.lit(None).cast("double")
        for n in leaves:
            pred = F.when(F.col("node_id") == n.node_id, F.lit(n.majority)).otherwise(pred)
            conf = F.when(F.col("node_id") == n.node_id, F.lit(n.totals[n.majority] / max(1, n.rows))).otherwise(conf)
        return routed.withColumns({"prediction": pred, "confidence": conf})
    marks = rows.sparkSession.createDataFrame([(n.node_id, n.majority, n.totals[n.majority] / max(1, n.rows)) for n in leaves], "node_id bigint, prediction int, confidence double")
    return routed.join(F.broadcast(marks), "node_id")  # one row for each leaf


def rules(tree: Tree, spark: SparkSession) -> DataFrame:
    """One row per leaf: node_id, depth, predicate, class, support, errors."""
    rows = [(n.node_id, n.depth, path_predicate(tree, n.node_id, True), str(tree.classes[n.majority]), n.rows, n.rows - n.totals[n.majority]) for n in tree.leaves]
    return spark.createDataFrame(rows, "node_id bigint, depth int, predicate string, class string, support bigint, errors bigint")


def splits_frame(tree: Tree, spark: SparkSession, deep: bool = False) -> DataFrame:
    """One row per internal node of a binary tree over ordered predictors, by heap number.

    deep: the number as a string of decimal digits, for trees of 63 levels or more, whose numbers exceed 64 bits.
    """
    rows = [(str(n.heap) if deep else n.heap, n.depth, tree.attributes[n.criterion.attr].name, float(n.criterion.cuts[0]), n.rows, tree.nodes[n.children[0]].rows) for n in tree.internal]
    return spark.createDataFrame(rows, f"node {'string' if deep else 'bigint'}, depth int, attr string, cut double, n_rows bigint, n_left bigint")


def nodes_frame(tree: Tree, spark: SparkSession) -> DataFrame:
    """All nodes with their edges, for storage."""
    rows = [(n.node_id, n.parent, n.depth, n.path, n.state.value, n.criterion.attr if n.children else None, [(p, c) for p, c in zip(edge_predicates(n.criterion, tree.attributes[n.criterion.attr].name), n.children)] if n.children else [], n.majority, n.totals) for n in tree.below(0)]
    return spark.createDataFrame(rows, "node_id bigint, parent bigint, depth int, path string, state string, attr int, edges array<struct<predicate:string,child:bigint>>, class int, counts array<bigint>")


def tree_to_sql(tree: Tree) -> str:
    """A CASE expression over the named columns that gives the class."""
    parts = [f"WHEN {path_predicate(tree, n.node_id, True)} THEN '{str(tree.classes[n.majority]).replace(chr(39), chr(39) * 2)}'" for n in tree.leaves]
    return "CASE " + " ".join(parts) + " END"


def render(tree: Tree) -> str:
    """Indented text."""
    out = []

    def show(node: Node, edge: str) -> None:
        label = f"-> {tree.classes[node.majority]} {node.totals}" if not node.children else f"[{tree.attributes[node.criterion.attr].name}]"
        out.append("  " * node.depth + f"{edge} {label}".strip())
        if node.children:
            for p, c in zip(edge_predicates(node.criterion, tree.attributes[node.criterion.attr].name), node.children):
                show(tree.nodes[c], p)

    show(tree.root, "")
    return "\n".join(out)


def same_tree(a: Tree, b: Tree) -> bool:
    return a.canonical() == b.canonical()


def save_tree(tree: Tree, spark: SparkSession, path: str) -> None:
    spark.createDataFrame([(tree.to_json(),)], "json string").coalesce(1).write.mode("overwrite").text(path)


def load_tree(spark: SparkSession, path: str) -> Tree:
    return Tree.from_json(spark.read.text(path).first()[0])


def criterion_violations(rows: DataFrame, tree: Tree) -> DataFrame:
    """Internal nodes whose edge conditions do not hold exactly once on each row of the family (must be empty)."""
    out = None
    for n in tree.internal:
        hits = " + ".join(f"CAST(({p}) AS INT)" for p in edge_predicates(n.criterion, tree.attributes[n.criterion.attr].column))
        bad = family(rows, tree, n.node_id).where(f"({hits}) <> 1").select(F.lit(n.node_id).cast("bigint").alias("node_id"))
        out = bad if out is None else out.union(bad)
    none = rows.select(F.lit(0).cast("bigint").alias("node_id")).where("false")
    return (out if out is not None else none).groupBy("node_id").agg(F.count("*").alias("n_rows"))
