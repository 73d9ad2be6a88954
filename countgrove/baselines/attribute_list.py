"""Presorted attribute lists: one (value, class, row id) list for each predictor, divided by joins on the row id.

Options: one joint list for all categorical predictors; their children's histograms built from the list while it is divided; and a bound
on the rows of the join's hash table, beyond which the division makes several passes.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..grow.engine import GrowResult
from ..grow.local import StopRule, decide
from ..grow.search import _from_window, purity_key, search
from ..ledger import Ledger
from ..operators.counts import count_groups
from ..schema import RecordSchema, encode
from ..sources.tables import Scratch
from ..split.base import SplitMethod
from ..split.impurity import Gini
from ..tree import Tree, child_index


def attribute_list(rows: DataFrame, column: str) -> DataFrame:
    """One predictor's list, in value order across and within partitions; `shard` numbers these. Equal values of a node share one."""
    return in_order(rows.select("row_id", "node_id", F.col(column).alias("v"), "cls"))


def in_order(lst: DataFrame) -> DataFrame:
    return lst.repartitionByRange("node_id", "v").sortWithinPartitions("node_id", "v").withColumn("shard", F.spark_partition_id())


def list_splits(lst: DataFrame, attr: int, classes: int) -> DataFrame:
    """Best cut of each node from its written list: running class counts over the rows, in value order.

    Each shard is run through by itself; what lies before it comes from the shards' class totals, a row for each node and shard. So
    no task sees a whole list.
    """
    hit = [(F.col("cls") == j).cast("bigint") for j in range(classes)]
    each = lst.groupBy("node_id", "shard").agg(*[F.sum(h).alias(f"e_{j}") for j, h in enumerate(hit)], F.count("*").alias("d"))
    w = Window.partitionBy("node_id").orderBy("shard")
    before, whole = w.rowsBetween(Window.unboundedPreceding, -1), w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    offsets = each.select("node_id", "shard", *[F.coalesce(F.sum(f"e_{j}").over(before), F.lit(0)).alias(f"b_{j}") for j in range(classes)], *[F.sum(f"e_{j}").over(whole).alias(f"t_{j}") for j in range(classes)])
    upto = Window.partitionBy("node_id", "shard").orderBy("v").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    run = lst.select("node_id", "shard", "v", *[F.sum(h).over(upto).alias(f"s_{j}") for j, h in enumerate(hit)]).join(offsets, ["node_id", "shard"])
    run = run.select("node_id", "v", *[(F.col(f"s_{j}") + F.col(f"b_{j}")).alias(f"l_{j}") for j in range(classes)], *[f"t_{j}" for j in range(classes)])
    key = purity_key([F.col(f"l_{j}") for j in range(classes)], [F.col(f"t_{j}") for j in range(classes)])
    best = F.max(F.struct(key.alias("key"), (-F.col("v")).alias("minus"), F.lit(0).cast("bigint").alias("rank"), *[f"l_{j}" for j in range(classes)])).alias("b")
    return run.groupBy("node_id").agg(best, F.count("*").alias("entries"), *[F.max(f"t_{j}").alias(f"t_{j}") for j in range(classes)]).withColumn("attr", F.lit(attr))


def divide(lst: DataFrame, child_map: DataFrame, passes: int = 1) -> DataFrame:
    """The list's rows with their new nodes, still in value order; `passes` shares of the map are joined one after the other."""
    out = None
    for p in range(passes):
        part = child_map if passes == 1 else child_map.where(F.pmod("row_id", F.lit(passes)) == p)
        joined = lst.drop("node_id", "shard").join(part, "row_id").withColumnRenamed("child", "node_id")
        out = joined if out is None else out.unionByName(joined)
    return out


def grow_attribute_list(train: DataFrame, schema: RecordSchema, stop: StopRule | None = None, method: SplitMethod | None = None, scratch: str | None = None, categorical_list: str = "joint", fuse_histograms: bool = True, hash_rows: int | None = None, keep_scratch: bool = False) -> GrowResult:
    """Grow by attribute lists; only methods that read values in order fit them."""
    stop, method = stop or StopRule(), method or Gini()
    if method.access != "sorted":
        raise ValueError("attribute lists serve methods that read each predictor once in value order")
    if not schema.row_id:
        raise ValueError("attribute lists need a row id")
    rows, classes = encode(train, schema)
    rows = rows.withColumn("node_id", F.lit(0).cast("bigint"))
    spark, J, attributes = train.sparkSession, len(classes), schema.attributes
    store, ledger = Scratch(spark, scratch), Ledger("attribute_list", 8 * (len(attributes) + 1))
    ordered, loose = [a for a in attributes if a.ordered], [a for a in attributes if not a.ordered]
    groups = [loose] if loose and categorical_list == "joint" else [[a] for a in loose]
    began = time.perf_counter()
    lists = {a.position: store.write(attribute_list(rows, a.column), f"list{a.position}") for a in ordered}
    joint = {g[0].position: store.write(rows.select("row_id", "node_id", "cls", *[a.column for a in g]), f"joint{g[0].position}") for g in groups}
    ledger.notes.append({"create_lists_s": time.perf_counter() - began})
    tree = Tree(attributes, classes)
    frontier = [tree.root]
    total, histograms = None, None
    try:
        while frontier:
            level, ids = frontier[0].depth, [n.node_id for n in frontier]
            began = time.perf_counter()
            found: dict[int, list] = {}
            plans = None
            for a in ordered:
                best = list_splits(lists[a.position], a.position, J)
                plans = best if plans is None else plans.unionByName(best)
            for r in plans.collect() if plans is not None else []:
                found.setdefault(r["node_id"], []).append(_from_window(r, J))
            for g in groups:
                counts = histograms[g[0].position] if histograms else count_groups(joint[g[0].position], g, J)
                for k, cs in search(counts, tuple(g), J, method, "arrow").items():
                    found.setdefault(k, []).extend(cs)
            live, read = [], sum(n.rows for n in frontier)
            for n in frontier:
                cs = sorted(found.get(n.node_id, []), key=lambda c: c.attr)
                if not n.totals and cs:
                    n.totals = list(cs[0].totals)
                    read = total = n.rows
                live.extend(decide(tree, n, cs, method, stop))
            scanned = len(ordered) + (0 if histograms else len(groups))
            ledger.add("list", level, read * scanned, 0, 0, time.perf_counter() - began, 24)
            if not live:
                break
            began = time.perf_counter()
            live_ids = [n.node_id for n in live]
            pieces = None
            for a in attributes:
                won = [n for n in frontier if n.children and n.criterion.attr == a.position and set(n.children) & set(live_ids)]
                if not won:
                    continue
                source = lists[a.position] if a.ordered else next(joint[g[0].position] for g in groups if a in g)
                column = "v" if a.ordered else a.column
                child = F.lit(None).cast("bigint")
                for n in won:
                    index = child_index(n.criterion, {a.position: column})
                    for i, c in enumerate(n.children):
                        if c in live_ids:
                            child = F.when((F.col("node_id") == n.node_id) & (index == i), F.lit(c).cast("bigint")).otherwise(child)
                piece = source.where(F.col("node_id").isin([n.node_id for n in won])).select("row_id", child.alias("child")).where("child is not null")
                pieces = piece if pieces is None else pieces.unionByName(piece)
            child_map = store.write(pieces, f"map{level}")
            moved = sum(n.rows for n in live)
            ledger.hash_rows = max(ledger.hash_rows, moved)
            passes = 1 if not hash_rows else -(-moved // hash_rows)
            lists = {p: store.write(in_order(divide(lst, child_map, passes)), f"list{p}") for p, lst in lists.items()}
            joint = {p: store.write(divide(j, child_map, passes), f"joint{p}") for p, j in joint.items()}
            histograms = {g[0].position: count_groups(joint[g[0].position], g, J) for g in groups} if fuse_histograms and groups else None
            ledger.add("list", level, read * (len(ordered) + len(groups)) * passes, moved * (len(ordered) + len(groups)), 0, time.perf_counter() - began, 24)
            frontier = live
    finally:
        if not keep_scratch:
            store.clear()
    ledger.close()
    return GrowResult(tree, ledger)


def list_blowup(train: DataFrame, schema: RecordSchema) -> tuple[int, int]:
    """(bytes of a base row, bytes of its rows in the lists), eight bytes a field."""
    m = len(schema.attributes)
    return 8 * (m + 1), 8 * 3 * len(schema.ordered) + (8 * (2 + len(schema.categorical)) if schema.categorical else 0)
