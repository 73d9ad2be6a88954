"""How large count groups are and will be, and what to do when they do not fit."""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BYTES_PER_CELL = 4


def group_sizes(counts: DataFrame, classes: int) -> DataFrame:
    """(node_id, attr, entries, cells, bytes): cells are the counts that are not zero; bytes keep one for every class."""
    nonzero = sum((F.when(F.col(f"n_{j}") > 0, 1).otherwise(0) for j in range(classes)), F.lit(0))
    return counts.groupBy("node_id", "attr").agg(F.count("*").alias("entries"), F.sum(nonzero).cast("bigint").alias("cells")).withColumn("bytes", F.col("entries") * classes * BYTES_PER_CELL)


def estimate_child_sizes(parent: dict[int, int], split_attr: int, child_values: Sequence[int]) -> list[dict[int, int]]:
    """A child's tables are taken as large as the parent's; that of the split attribute is known exactly."""
    return [parent | {split_attr: n} for n in child_values]


def distinct_estimates(rows: DataFrame, attributes, how: str = "hll", fraction: float = 0.1, seed: int = 1) -> DataFrame:
    """(node_id, attr, entries) estimated from rows: 'hll' over all of them, 'sample' by the first-order jackknife."""
    if how == "hll":
        wide = rows.groupBy("node_id").agg(*[F.approx_count_distinct(a.column, 0.02).alias(a.column) for a in attributes])
    elif how == "sample":
        part = rows.sample(fraction, seed)
        wide = None
        for a in attributes:
            kinds = part.groupBy("node_id", a.column).agg(F.count("*").alias("n")).groupBy("node_id").agg(F.count("*").alias("d"), F.sum((F.col("n") == 1).cast("int")).alias("once"), F.sum("n").alias("rows"))
            est = kinds.select("node_id", F.round(F.col("d") / (1 - (1 - fraction) * F.col("once") / F.col("rows"))).cast("bigint").alias(a.column))
            wide = est if wide is None else wide.join(est, "node_id")
    else:
        raise ValueError("how: hll or sample")
    entries = ", ".join(f"{a.position}, cast({a.column} as bigint)" for a in attributes)
    return wide.selectExpr("node_id", f"stack({len(attributes)}, {entries}) as (attr, entries)")


def pack_nodes(sizes: dict[int, int], buffer: int) -> list[list[int]]:
    """Nodes in groups that fit the buffer: largest first, each into the first group with room; ties by node."""
    groups: list[list[int]] = []
    room: list[int] = []
    for node, size in sorted(sizes.items(), key=lambda x: (-x[1], x[0])):
        for i, left in enumerate(room):
            if size <= left:
                groups[i].append(node)
                room[i] -= size
                break
        else:
            groups.append([node])
            room.append(buffer - size)
    return groups


def choose_prefill(items: Sequence[tuple[int, int, int]], capacity: int) -> set[int]:
    """items: (node, rows, entries). By rows for each entry while they fit, or the one item of most rows if that saves more.

    What it saves is at least half of the most that could be saved.
    """
    fits = [i for i in items if i[2] <= capacity]
    if not fits:
        return set()
    chosen, left, saved = set(), capacity, 0
    for node, rows, entries in sorted(fits, key=lambda i: (-i[1] / max(1, i[2]), i[0])):
        if entries <= left:
            chosen.add(node)
            left -= entries
            saved += rows
    best = max(fits, key=lambda i: (i[1], -i[0]))
    return {best[0]} if best[1] > saved else chosen


def choose_prefill_plain(items: Sequence[tuple[int, int, int]], capacity: int) -> set[int]:
    """By ratio alone, stopping at the first that does not fit: no bound on what it misses."""
    chosen, left = set(), capacity
    for node, _, entries in sorted(items, key=lambda i: (-i[1] / max(1, i[2]), i[0])):
        if entries > left:
            break
        chosen.add(node)
        left -= entries
    return chosen


def choose_prefill_exact(items: Sequence[tuple[int, int, int]], capacity: int) -> set[int]:
    """The best choice, by dynamic programming over the capacity (for tests)."""
    best: list[tuple[int, frozenset]] = [(0, frozenset())] * (capacity + 1)
    for node, rows, entries in items:
        for c in range(capacity, entries - 1, -1):
            with_it = best[c - entries][0] + rows
            if with_it > best[c][0]:
                best[c] = (with_it, best[c - entries][1] | {node})
    return set(best[capacity][1])


def split_vertical(sizes: dict[int, int], buffer: int) -> tuple[list[int], list[list[int]]]:
    """Predictors counted together, and groups of large ones counted apart: the fewest are set apart that let the rest fit."""
    if sizes and max(sizes.values()) > buffer:
        raise ValueError("one count table alone exceeds the buffer; use the sharded strategy")
    small, large, total = dict(sizes), {}, sum(sizes.values())
    while total > buffer:
        a = max(small, key=lambda k: (small[k], k))
        large[a] = small.pop(a)
        total -= large[a]
    return sorted(small), [sorted(g) for g in pack_nodes(large, buffer)]


def value_ranges(rows: DataFrame, column: str, buffer: int, margin: float = 1.08, bins: int = 256) -> list[tuple[float, int]]:
    """Consecutive value ranges (upper bound, estimated entries) that cover a column; each holds at most `buffer` distinct values by
    estimate. Bins of equal width are counted and joined up; one that alone exceeds the buffer is divided again."""
    v = F.col(column)
    finite = rows.where(F.abs(v) < float("inf")).agg(F.min(v).alias("lo"), F.max(v).alias("hi")).first()
    lo, hi = finite["lo"], finite["hi"]
    if lo is None:
        lo = hi = 0.0
    width = (hi / bins - lo / bins) or 1.0
    at = F.when(v > hi, bins).when(v < lo, -1).otherwise(F.least(F.floor((v - lo) / width), F.lit(bins - 1)))
    found = rows.groupBy(at.cast("int").alias("bin")).agg(F.max(v).alias("hi"), F.min(v).alias("lo"), F.approx_count_distinct(v, 0.02).alias("n")).orderBy("bin").collect()
    out: list[tuple[float, int]] = []
    for r in found:
        entries = math.ceil(margin * r["n"])
        if entries > buffer and r["lo"] < r["hi"] and len(found) > 1:
            out.extend(value_ranges(rows.where((v >= r["lo"]) & (v <= r["hi"])), column, buffer, margin, bins))
        elif out and out[-1][1] + entries <= buffer:
            out[-1] = (r["hi"], out[-1][1] + entries)
        else:
            out.append((r["hi"], entries))
    return out


def choose_strategy(sizes: dict[int, int], buffer: int | None) -> str:
    """The group fits: prefill; each table alone fits: vertical; else sharded."""
    if buffer is None or sum(sizes.values()) <= buffer:
        return "prefill"
    return "vertical" if max(sizes.values()) <= buffer else "sharded"
