"""Split search over count groups on the cluster: one small row for each (node, predictor) reaches the driver.

ways: 'arrow' gives each (node, predictor) table to the split method in a Python worker; 'window' and 'sharded' are
JVM-only plans for gini over ordered predictors. 'sharded' cuts every table into value ranges, so that the root's tables,
however large, are spread over all tasks: class totals before each range come from one row per range.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..operators.counts import class_columns, class_counts
from ..shipping import ship
from ..schema import Attribute
from ..split.base import Candidate, CountTable, SplitMethod, finish
from ..split.impurity import Gini

_KEY_NONE = -1


#: Tables of more entries are searched in value ranges where there are too few of them to keep all cores busy.
LARGE_TABLE = 5_000_000
TABLES_PER_CORE = 4


def search(counts: DataFrame, attributes: tuple[Attribute, ...], classes: int, method: SplitMethod, how: str | None = None, nodes: int = 1, largest: int | None = 0) -> dict[int, list[Candidate]]:
    """Candidates by node, in predictor order. nodes: how many there are; largest: entries of the largest table (None: not known)."""
    ship(counts.sparkSession)
    loose = tuple(a for a in attributes if not a.ordered)
    if isinstance(method, Gini) and loose and len(loose) < len(attributes) and how != "arrow":  # categories go to the method, ordered predictors to JVM plans
        ordered = tuple(a for a in attributes if a.ordered)
        mine = F.col("attr").isin([a.position for a in loose])
        out = search(counts.where(~mine), ordered, classes, method, how, nodes, largest)
        for k, found in search(counts.where(mine), loose, classes, method, "arrow").items():
            out[k] = sorted([*out.get(k, []), *found], key=lambda c: c.attr)
        return out
    plain = isinstance(method, Gini) and not loose
    if how == "sharded" and isinstance(method, Gini) and not plain:
        how = "arrow"
    few = (largest is None or largest > LARGE_TABLE) and nodes * len(attributes) < TABLES_PER_CORE * counts.sparkSession.sparkContext.defaultParallelism
    how = how or (("sharded" if few else "window") if plain else "arrow")
    if how in ("window", "sharded") and not plain:
        raise ValueError(f"the {how} search is for gini over ordered predictors")
    if how == "sharded":
        placed = counts.repartitionByRange("attr", "node_id", "ov").withColumn("shard", F.spark_partition_id()).persist()
        try:
            rows = _finish_window(_sharded(placed, classes), classes).collect()
        finally:
            placed.unpersist()
    else:
        rows = (_arrow(counts, attributes, classes, method) if how == "arrow" else _finish_window(_running(counts, classes), classes)).collect()
    out: dict[int, list[Candidate]] = {}
    for r in rows:
        if how == "arrow":
            c = from_row(r)
        else:
            c = _from_window(r, classes)
        out.setdefault(r["node_id"], []).append(c)
    for found in out.values():
        found.sort(key=lambda c: c.attr)
    return out


def _arrow(counts: DataFrame, attributes: tuple[Attribute, ...], classes: int, method: SplitMethod) -> DataFrame:
    ordered = {a.position: a.ordered for a in attributes}
    cells = class_columns(classes)

    def run(table: pa.Table) -> pa.Table:
        node, attr = table.column("node_id")[0].as_py(), table.column("attr")[0].as_py()
        name = "ov" if ordered[attr] else "cv"
        order = pc.sort_indices(table.column(name))
        matrix = np.stack([table.column(c).to_numpy() for c in cells], axis=1)[order.to_numpy()]
        c = method.search(attr, CountTable(ordered[attr], table.column(name).take(order).to_pylist(), matrix))
        return pa.Table.from_pylist([row_of(node, c)], schema=ROW)

    return counts.groupBy("node_id", "attr").applyInArrow(run, ROW_KIND)


def row_of(node: int, c: Candidate) -> dict:
    return {"node_id": node, "attr": c.attr, "key": c.key, "score": float(c.score), "cuts": c.cuts, "groups": c.groups, "children": c.children, "child_values": c.child_values, "totals": c.totals, "entries": c.entries, "aux": [float(x) for x in c.aux]}


def from_row(r) -> Candidate:
    return Candidate(r["attr"], r["key"], r["score"], list(r["cuts"]), [list(g) for g in r["groups"]], [list(k) for k in r["children"]], list(r["child_values"]), list(r["totals"]), r["entries"], list(r["aux"]))


_LONGS = pa.list_(pa.int64())
ROW_KIND = "node_id bigint, attr int, key bigint, score double, cuts array<double>, groups array<array<string>>, children array<array<bigint>>, child_values array<bigint>, totals array<bigint>, entries bigint, aux array<double>"
ROW = pa.schema([("node_id", pa.int64()), ("attr", pa.int32()), ("key", pa.int64()), ("score", pa.float64()), ("cuts", pa.list_(pa.float64())), ("groups", pa.list_(pa.list_(pa.string()))), ("children", pa.list_(_LONGS)), ("child_values", _LONGS), ("totals", _LONGS), ("entries", pa.int64()), ("aux", pa.list_(pa.float64()))])


def purity_key(left: list[Column], totals: list[Column]) -> Column:
    """The gini key of a cut, in the same arithmetic as everywhere else."""

    def squares(parts: list[Column]) -> Column:
        out = parts[0].cast("double") * parts[0].cast("double")
        for p in parts[1:]:
            out = out + p.cast("double") * p.cast("double")
        return out

    right = [t - x for x, t in zip(left, totals)]
    nl, nr, n = (sum(parts[1:], parts[0]).cast("double") for parts in (left, right, totals))
    score = (squares(left) / nl + squares(right) / nr) / n
    return F.when((nl > 0) & (nr > 0), F.floor(score * F.lit(1e12) + F.lit(0.5)).cast("bigint")).otherwise(F.lit(_KEY_NONE).cast("bigint"))


def _running(counts: DataFrame, classes: int) -> DataFrame:
    """Class counts up to each value (l_j), of the table (t_j), and the value's rank."""
    w = Window.partitionBy("node_id", "attr")
    upto = w.orderBy("ov").rowsBetween(Window.unboundedPreceding, 0)
    cells = class_columns(classes)
    whole = w.orderBy("ov").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return counts.select("node_id", "attr", "ov", *[F.sum(c).over(upto).alias(f"l_{j}") for j, c in enumerate(cells)], *[F.sum(c).over(whole).alias(f"t_{j}") for j, c in enumerate(cells)], F.count("*").over(upto).alias("rank"))


def _sharded(placed: DataFrame, classes: int) -> DataFrame:
    """The same columns as _running, from tables spread over value ranges (shard)."""
    cells = class_columns(classes)
    each = placed.groupBy("node_id", "attr", "shard").agg(*[F.sum(c).alias(c) for c in cells], F.count("*").alias("d"))
    w = Window.partitionBy("node_id", "attr").orderBy("shard")
    before = w.rowsBetween(Window.unboundedPreceding, -1)
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    offsets = each.select("node_id", "attr", "shard", *[F.coalesce(F.sum(c).over(before), F.lit(0)).alias(f"b_{j}") for j, c in enumerate(cells)], *[F.sum(c).over(whole).alias(f"t_{j}") for j, c in enumerate(cells)], F.coalesce(F.sum("d").over(before), F.lit(0)).alias("b_rank"))
    inner = Window.partitionBy("node_id", "attr", "shard").orderBy("ov").rowsBetween(Window.unboundedPreceding, 0)
    local = placed.select("node_id", "attr", "shard", "ov", *[F.sum(c).over(inner).alias(f"s_{j}") for j, c in enumerate(cells)], F.count("*").over(inner).alias("s_rank"))
    both = local.join(offsets, ["node_id", "attr", "shard"])  # a row for each range and table: a few thousand at most
    return both.select("node_id", "attr", "ov", *[(F.col(f"s_{j}") + F.col(f"b_{j}")).alias(f"l_{j}") for j in range(classes)], *[f"t_{j}" for j in range(classes)], (F.col("s_rank") + F.col("b_rank")).alias("rank"))


def search_ranges(rows: DataFrame, a: Attribute, cuts: list[float], classes: int) -> tuple[dict[int, Candidate], list[int]]:
    """Gini candidates of one ordered predictor by node, its tables counted one value range (up to each cut) after the other; and the entries
    that each pass held. What lies before a range comes from the ranges' class totals, a row for each node and range."""
    spark, cells, v = rows.sparkSession, class_columns(classes), F.col(a.column)
    part = F.size(F.filter(F.array(*[F.lit(float(c)) for c in cuts]), lambda c: c < v)) if cuts else F.lit(0)
    hits = [F.count_if(F.col("cls") == j).alias(n) for j, n in enumerate(cells)]
    sums: dict[int, dict[int, list[int]]] = {}
    for r in rows.groupBy("node_id", part.alias("part")).agg(*hits).collect():
        sums.setdefault(r["node_id"], {})[r["part"]] = [r[c] for c in cells]
    totals = {k: [sum(x) for x in zip(*by.values())] for k, by in sums.items()}
    before = {k: [0] * classes for k in sums}
    best: dict[int, dict] = {}
    held = []
    names = [*(f"b_{j}" for j in range(classes)), *(f"t_{j}" for j in range(classes))]
    upto = Window.partitionBy("node_id", "attr").orderBy("ov").rowsBetween(Window.unboundedPreceding, 0)
    for p in range(len(cuts) + 1):
        here = [k for k in sums if p in sums[k]]
        if not here:
            continue
        offsets = spark.createDataFrame([(k, *before[k], *totals[k]) for k in here], "node_id bigint, " + ", ".join(f"{n} bigint" for n in names))
        inside = rows
        if p > 0:
            inside = inside.where(v > float(cuts[p - 1]))
        if p < len(cuts):
            inside = inside.where(v <= float(cuts[p]))
        local = class_counts(inside, a, classes).select("node_id", "attr", "ov", *[F.sum(c).over(upto).alias(f"s_{j}") for j, c in enumerate(cells)], F.count("*").over(upto).alias("rank"))
        run = local.join(F.broadcast(offsets), "node_id")  # a row for each node
        run = run.select("node_id", "attr", "ov", *[(F.col(f"s_{j}") + F.col(f"b_{j}")).alias(f"l_{j}") for j in range(classes)], *names[classes:], "rank")
        held.append(0)
        for r in _finish_window(run, classes).collect():
            k, b = r["node_id"], r["b"].asDict()
            done = best.setdefault(k, {"attr": a.position, "b": None, "entries": 0} | {f"t_{j}": t for j, t in enumerate(totals[k])})
            b["rank"] += done["entries"]
            if done["b"] is None or (b["key"], b["minus"]) > (done["b"]["key"], done["b"]["minus"]):
                done["b"] = b
            done["entries"] += r["entries"]
            held[-1] += r["entries"]
        for k in here:
            before[k] = [x + y for x, y in zip(before[k], sums[k][p])]
    return {k: _from_window(r, classes) for k, r in best.items()}, held


def _finish_window(running: DataFrame, classes: int) -> DataFrame:
    key = purity_key([F.col(f"l_{j}") for j in range(classes)], [F.col(f"t_{j}") for j in range(classes)])
    best = F.max(F.struct(key.alias("key"), (-F.col("ov")).alias("minus"), "rank", *[f"l_{j}" for j in range(classes)])).alias("b")
    return running.groupBy("node_id", "attr").agg(best, F.max("rank").alias("entries"), *[F.max(f"t_{j}").alias(f"t_{j}") for j in range(classes)])


def _from_window(r, classes: int) -> Candidate:
    b, totals = r["b"], [r[f"t_{j}"] for j in range(classes)]
    n = sum(totals)
    c = Candidate(r["attr"], totals=totals, entries=r["entries"])
    whole = finish(Candidate(r["attr"]), CountTable(True, [0.0], np.array([totals])))
    base = int(np.floor(float(sum(float(t) * float(t) for t in whole.totals) / n) / n * 1e12 + 0.5)) if n else 0
    if b["key"] > base:
        left = [b[f"l_{j}"] for j in range(classes)]
        c.key, c.score, c.cuts = b["key"], b["key"] / 1e12, [-b["minus"]]
        c.children = [left, [t - x for t, x in zip(totals, left)]]
        c.child_values = [b["rank"], r["entries"] - b["rank"]]
    return c
