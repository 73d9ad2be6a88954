"""Bottom-up pruning: each way turns subtrees into leaves and returns a new tree."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .tree import Node, NodeState, Tree, route


def _copy(tree: Tree) -> Tree:
    return Tree.from_json(tree.to_json())


def _cut(tree: Tree, node: Node) -> None:
    for n in list(tree.below(node.node_id))[1:]:
        del tree.nodes[n.node_id]
    node.children, node.criterion, node.state = [], None, NodeState.DEAD


def _bottom_up(tree: Tree) -> list[Node]:
    return sorted(tree.internal, key=lambda n: (-n.depth, n.path))


def errors(node: Node) -> int:
    return node.rows - (node.totals[node.majority] if node.totals else 0)


def _leaves(tree: Tree, node: Node) -> list[Node]:
    return [n for n in tree.below(node.node_id) if not n.children]


def prune_cost_complexity(tree: Tree, alpha: float) -> Tree:
    """Weakest link first: cut while a subtree saves at most alpha error share per leaf."""
    out = _copy(tree)
    n = max(1, out.root.rows)
    while out.root.children:
        def link(node: Node) -> float:
            kept = _leaves(out, node)
            return (errors(node) - sum(map(errors, kept))) / n / (len(kept) - 1)

        weakest = min(_bottom_up(out), key=lambda x: (link(x), -x.depth, x.path))
        if link(weakest) > alpha:
            break
        _cut(out, weakest)
    return out


def prune_pessimistic(tree: Tree) -> Tree:
    """Half an error is added for each leaf; a subtree goes if a leaf is within one standard error of it."""
    out = _copy(tree)
    for node in sorted(out.internal, key=lambda n: (n.depth, n.path)):
        if node.node_id not in out.nodes or not node.children:
            continue
        kept = _leaves(out, node)
        below = sum(map(errors, kept)) + 0.5 * len(kept)
        if errors(node) + 0.5 <= below + math.sqrt(max(0.0, below * (node.rows - below)) / max(1, node.rows)):
            _cut(out, node)
    return out


def _leaf_bits(node: Node) -> float:
    """Bits to state the classes of a leaf's rows, given their counts, and the counts themselves."""
    n, k = node.rows, len(node.totals)
    data = sum(t * math.log2(n / t) for t in node.totals if t)
    return data + (k - 1) / 2 * math.log2(max(1.0, n / 2)) + math.log2(max(1, k))


def prune_description_length(tree: Tree) -> Tree:
    """Keep a split only if stating it and its parts takes fewer bits than stating the classes at once."""
    out = _copy(tree)
    attributes, cost = max(1, len(out.attributes)), {}
    for node in sorted(out.below(0), key=lambda n: (-n.depth, n.path)):
        leaf = 1 + _leaf_bits(node)
        if node.children:
            c = node.criterion
            split = 1 + math.log2(attributes) + (len(c.cuts) * math.log2(max(2, node.rows)) if c.ordered else sum(map(len, c.groups)))
            whole = split + sum(cost[k] for k in node.children)
            if leaf <= whole:
                _cut(out, node)
            cost[node.node_id] = min(leaf, whole)
        else:
            cost[node.node_id] = leaf
    return out


def holdout_counts(rows: DataFrame, tree: Tree) -> DataFrame:
    """(node_id, cls, n) of held-out rows at the leaves."""
    return route(rows, tree).groupBy("node_id", "cls").agg(F.count("*").alias("n"))


def prune_reduced_error(tree: Tree, held_out: DataFrame) -> Tree:
    """Cut, from below, every subtree that makes no fewer errors on held-out rows than a leaf would."""
    out = _copy(tree)
    seen = {n.node_id: [0] * len(out.classes) for n in out.below(0)}
    for r in holdout_counts(held_out, out).collect():
        node = out.nodes[r["node_id"]]
        while node is not None:
            seen[node.node_id][r["cls"]] += r["n"]
            node = out.nodes[node.parent] if node.parent is not None else None
    wrong = lambda n: sum(seen[n.node_id]) - seen[n.node_id][n.majority]
    for node in _bottom_up(out):
        if wrong(node) <= sum(wrong(x) for x in _leaves(out, node)):
            _cut(out, node)
    return out


def prune(tree: Tree, how: str, **options) -> Tree:
    ways = {"cost_complexity": prune_cost_complexity, "pessimistic": prune_pessimistic, "description_length": prune_description_length, "reduced_error": prune_reduced_error}
    return ways[how](tree, **options)
