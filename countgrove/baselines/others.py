"""Other baselines: naive rescans, discretised predictors, samples at each node, partitioned trees that vote, and Spark ML."""

from __future__ import annotations

from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.storagelevel import StorageLevel

from ..grow.blocks import family_of, opened, search_parts, sent_kind, sent_table, write_blocks
from ..grow.engine import Growth, GrowResult
from ..grow.local import StopRule, coded_cells, decide, grow_families
from ..grow.search import search
from ..ledger import Ledger
from ..operators.counts import class_counts, count_groups
from ..shipping import ship
from ..schema import Attribute, RecordSchema, encode
from ..sources.tables import Scratch
from ..split.base import Candidate, SplitMethod
from ..split.impurity import Gini
from ..tree import Node, Tree, family, predict


#: Scans of a node that run at once.
SCANS = 6
#: Rows of a block that scans go through at hand.
NAIVE_ROWS = 1 << 20


def grow_naive(train: DataFrame, schema: RecordSchema, method: SplitMethod | None = None, stop: StopRule | None = None, coded: bool = False) -> GrowResult:
    """Each node reads its family from the base once for each predictor; the base is encoded once, and a node's scans run side by side.

    coded: the base is written as coded blocks. The scans of a level run side by side: a block is held until each of them has gone through all its rows by itself.
    """
    method, stop = method or Gini(), stop or StopRule()
    ship(train.sparkSession)
    rows, classes = encode(train, schema)
    tree, ledger = Tree(schema.attributes, classes), Ledger("naive", 8 * (len(schema.attributes) + 1))
    store = Scratch(train.sparkSession) if coded else None
    base = write_blocks(rows, schema.attributes, store, most=NAIVE_ROWS) if coded else rows.persist(StorageLevel.MEMORY_AND_DISK)
    sizes: dict[int, int] = {}  # entries of a node's largest table

    def scans(level: list[Node]) -> Iterator[tuple[Node, Iterator[list[Candidate]]]]:
        if coded:
            known = [sizes.get(n.parent) for n in level]
            by = search_parts(lambda rows: scan_tables(base, tree, level, schema.attributes, len(classes), rows), schema.attributes, len(classes), method, len(level), None if None in known else max(known), train.sparkSession)
        for node in level:
            if coded:
                yield node, ([c for c in by.get(node.node_id, []) if c.attr == a.position] for a in schema.attributes)
                continue
            own = family(base, tree, node.node_id).withColumn("node_id", F.lit(node.node_id).cast("bigint"))
            yield node, pool.map(lambda a: search(class_counts(own, a, len(classes)), (a,), len(classes), method).get(node.node_id, []), schema.attributes)  # noqa: B023

    level, total = [tree.root], None
    try:
        with ThreadPoolExecutor(SCANS) as pool:
            while level:
                after = []
                for node, by in scans(level):
                    found = []
                    for some in by:
                        found.extend(some)
                        total = total or (sum(found[0].totals) if found else 0)
                        ledger.add("fill", node.depth, total, 0, found[-1].entries if found else 0)
                    if not node.totals and found:
                        node.totals = list(found[0].totals)
                    sizes[node.node_id] = max((c.entries for c in found), default=0)
                    after.extend(decide(tree, node, found, method, stop))
                level = after
    finally:
        if coded:
            store.clear()
        else:
            base.unpersist()
    ledger.close()
    return GrowResult(tree, ledger)


def scan_tables(blocks: DataFrame, tree: Tree, nodes: list[Node], attributes: tuple[Attribute, ...], classes: int, rows: bool) -> DataFrame:
    """Each block's tables of the nodes, every one by a scan of its own that looks for the family among all rows of the block."""
    paths: dict[int, list] = {}
    for n in nodes:
        path, at = paths.setdefault(n.node_id, []), n
        while at.parent is not None:
            up = tree.nodes[at.parent]
            path.append((up.criterion, up.children.index(at.node_id)))
            at = up

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, keys, codes, cls in opened(batches):
            for k, path in paths.items():
                for a in attributes:
                    own = family_of(path, keys, codes)
                    if own is None or len(own):
                        values, counts = coded_cells(keys[a.position], codes[a.position], cls, own, classes)
                        yield sent_table(k, a, values, counts, rows)

    return blocks.mapInArrow(run, sent_kind(classes, rows))


def discretize(train: DataFrame, columns: tuple[str, ...], bins: int, how: str = "equal_width") -> DataFrame:
    """Ordered columns replaced by the index of their bin (0 to bins - 1).

    equal_width and equal_depth only; bin edges come from one aggregate (bins numbers a column).
    """
    if how == "equal_width":
        ends = train.agg(*[F.min(c).cast("double").alias(f"{c}_lo") for c in columns], *[F.max(c).cast("double").alias(f"{c}_hi") for c in columns]).first()
        exprs = {c: F.least(F.lit(bins - 1), F.floor((F.col(c).cast("double") - ends[f"{c}_lo"]) * bins / ((ends[f"{c}_hi"] - ends[f"{c}_lo"]) or 1.0))).cast("bigint") for c in columns}
    elif how == "equal_depth":
        cuts = train.agg(*[F.percentile_approx(F.col(c).cast("double"), [i / bins for i in range(1, bins)], 10_000).alias(c) for c in columns]).first()
        exprs = {c: sum(((F.col(c).cast("double") > F.lit(x)).cast("int") for x in sorted(set(cuts[c]))), F.lit(0)).cast("bigint") for c in columns}
    else:
        raise ValueError("how: equal_width or equal_depth")
    return train.withColumns(exprs)


def entropy_bins(values: list, counts, most: int) -> list[float]:
    """Cuts that lower entropy most, one after the other, while there are fewer than `most` bins."""
    import numpy as np

    from ..split.base import CountTable
    from ..split.impurity import InfoGain

    parts, cuts = [(np.array(values, float), counts)], []
    while len(cuts) < most - 1:
        gains = [(InfoGain().gains(CountTable(True, v.tolist(), c)), i) for i, (v, c) in enumerate(parts)]
        (gain, _, cut, _), i = max(gains, key=lambda g: g[0][0] * parts[g[1]][1].sum())
        if gain <= 0 or not cut:
            break
        v, c = parts.pop(i)
        inside = v <= cut[0]
        parts += [(v[inside], c[inside]), (v[~inside], c[~inside])]
        cuts.append(cut[0])
    return sorted(cuts)


def grow_discretized(train: DataFrame, schema: RecordSchema, bins: int = 32, how: str = "equal_depth", **options) -> GrowResult:
    """Grow over binned ordered predictors."""
    from ..grow.engine import grow_tree

    if how == "entropy":
        ship(train.sparkSession)
        rows, classes = encode(train, schema)
        wanted = [a for a in schema.attributes if a.ordered]
        counts = count_groups(rows.withColumn("node_id", F.lit(0).cast("bigint")), wanted, len(classes))
        cells = [f"n_{j}" for j in range(len(classes))]

        def cuts_of(pdf: pd.DataFrame) -> pd.DataFrame:
            pdf = pdf.sort_values("ov")
            return pd.DataFrame({"attr": [pdf["attr"].iloc[0]], "cuts": [entropy_bins(pdf["ov"].tolist(), pdf[cells].to_numpy(), bins)]})

        cuts = {r["attr"]: r["cuts"] for r in counts.groupBy("attr").applyInPandas(cuts_of, "attr int, cuts array<double>").collect()}
        exprs = {a.name: sum(((F.col(a.name).cast("double") > F.lit(x)).cast("int") for x in cuts.get(a.position, [])), F.lit(0)).cast("bigint") for a in wanted}
        binned = train.withColumns(exprs)
    else:
        binned = discretize(train, schema.ordered, bins, how)
    return grow_tree(binned, schema, **options)


class _Sampled(Growth):
    """Counts come from a share of each node's rows, drawn anew at each node."""

    fraction, seed = 0.1, 1

    def counted(self, rows, nodes, attributes):
        drawn = F.pmod(F.xxhash64(*[c for c in rows.columns if c != "cls"], F.lit(self.seed)), F.lit(1 << 30)) < int(self.fraction * (1 << 30))
        return super().counted(rows.where(drawn), nodes, attributes)


def grow_sampled(train: DataFrame, schema: RecordSchema, fraction: float = 0.1, seed: int = 1, method: SplitMethod | None = None, stop: StopRule | None = None) -> GrowResult:
    """Decide every node from a sample of its rows; counts in the tree are the samples'."""
    stop = stop or StopRule()
    scaled = StopRule(max(2, int(stop.min_rows * fraction)), stop.max_depth, stop.min_gain)
    g = _Sampled(train, schema, method or Gini(), scaled, None, None, "rescan", "stack", None, "prune", None, "all", False)
    g.fraction, g.seed = fraction, seed
    g.rescan()
    g.ledger.strategy = "sampled"
    g.ledger.close()
    return GrowResult(g.tree, g.ledger)


def grow_partitioned(train: DataFrame, schema: RecordSchema, k: int = 4, method: SplitMethod | None = None, stop: StopRule | None = None, classes: list | None = None) -> list[Tree]:
    """k trees, each grown in memory from one share of the rows (the share must fit a worker, coded). classes: looked up if not given."""
    method, stop = method or Gini(), stop or StopRule()
    ship(train.sparkSession)
    rows, classes = encode(train, schema, classes)
    share = F.pmod(F.xxhash64(*rows.columns), F.lit(k)).cast("int")
    scaled = StopRule(max(2, stop.min_rows // k), stop.max_depth, stop.min_gain)
    found = grow_families(rows.withColumn("part", share.cast("bigint")), "part", schema.attributes, len(classes), method, scaled)
    trees = [found[p] for p in sorted(found)]
    for t in trees:
        t.classes = classes
    return trees


def vote(rows: DataFrame, trees: list[Tree]) -> DataFrame:
    """Encoded rows with the class that most trees predict (the least one among equals)."""
    for i, t in enumerate(trees):
        rows = predict(rows, t).drop("node_id", "confidence").withColumnRenamed("prediction", f"p{i}")
    votes = [sum(((F.col(f"p{i}") == j).cast("int") for i in range(len(trees))), F.lit(0)) for j in range(len(trees[0].classes))]
    best = F.greatest(*[v * 1000 - j for j, v in enumerate(votes)]) if len(votes) > 1 else F.lit(1000)
    pred = F.lit(0)
    for j, v in reversed(list(enumerate(votes))):
        pred = F.when(v * 1000 - j == best, F.lit(j)).otherwise(pred)
    return rows.withColumn("prediction", pred).drop(*[f"p{i}" for i in range(len(trees))])


def spark_ml_tree(train: DataFrame, schema: RecordSchema, max_depth: int = 10, bins: int = 64, min_rows: int = 1):
    """Spark ML's binned decision tree over the same encoded ordered predictors; (model, rows with features)."""
    from pyspark.ml.classification import DecisionTreeClassifier
    from pyspark.ml.feature import VectorAssembler

    rows, _ = encode(train, schema)
    ready = VectorAssembler(inputCols=[a.column for a in schema.attributes if a.ordered], outputCol="features").transform(rows)
    model = DecisionTreeClassifier(labelCol="cls", maxDepth=max_depth, maxBins=bins, minInstancesPerNode=min_rows).fit(ready)
    return model, ready
