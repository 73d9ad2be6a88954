"""Class-count tables: for each node, predictor and value, how many rows of each class.

A count group is a DataFrame (node_id, attr, ov, cv, n_0 ... n_{J-1}); ov holds ordered values, cv categories.
Counts are additive: groups can be merged and subtracted.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..shipping import ship
from ..schema import Attribute

KEYS = ["node_id", "attr", "ov", "cv"]


def class_columns(classes: int) -> list[str]:
    return [f"n_{j}" for j in range(classes)]


def _by_class(classes: int) -> list[Column]:
    return [F.count_if(F.col("cls") == j).alias(f"n_{j}") for j in range(classes)]


def _pieces(a: Attribute) -> tuple[Column, Column]:
    ov = F.col(a.column) if a.ordered else F.lit(None).cast("double")
    cv = F.lit(None).cast("string") if a.ordered else F.col(a.column)
    return ov, cv


def class_counts(rows: DataFrame, attribute: Attribute, classes: int) -> DataFrame:
    """The class-count table of one predictor, by node; the scan reads that predictor and the class only."""
    ov, cv = _pieces(attribute)
    narrow = rows.select("node_id", F.lit(attribute.position).alias("attr"), ov.alias("ov"), cv.alias("cv"), "cls")
    return narrow.groupBy(*KEYS).agg(*_by_class(classes))


def count_groups(rows: DataFrame, attributes: Sequence[Attribute], classes: int, plan: str = "stack") -> DataFrame:
    """Count groups of all nodes in one scan. plan: stack, explode, grouping_sets, union (one scan each), arrow.

    Rows are expanded by predictor inside the scan stage and summed there before the exchange on (node, predictor, value).
    """
    if not attributes:
        raise ValueError("no predictors to count")
    if plan == "union":
        out = class_counts(rows, attributes[0], classes)
        for a in attributes[1:]:
            out = out.unionByName(class_counts(rows, a, classes))
        return out
    if plan == "stack" and all(a.ordered for a in attributes):
        entries = ", ".join(f"{a.position}, {a.column}" for a in attributes)
        long = rows.selectExpr("node_id", "cls", f"stack({len(attributes)}, {entries}) as (attr, ov)")
        counted = long.groupBy("node_id", "attr", "ov").agg(*_by_class(classes))
        return counted.select("node_id", "attr", "ov", F.lit(None).cast("string").alias("cv"), *class_columns(classes))
    if plan == "stack":
        entries = ", ".join(f"{a.position}, {a.column if a.ordered else 'cast(null as double)'}, {'cast(null as string)' if a.ordered else a.column}" for a in attributes)
        long = rows.selectExpr("node_id", "cls", f"stack({len(attributes)}, {entries}) as (attr, ov, cv)")
        return long.groupBy(*KEYS).agg(*_by_class(classes))
    if plan == "explode":
        entries = [F.struct(F.lit(a.position).alias("attr"), _pieces(a)[0].alias("ov"), _pieces(a)[1].alias("cv")) for a in attributes]
        long = rows.select("node_id", "cls", F.explode(F.array(*entries)).alias("e")).select("node_id", "cls", "e.*")
        return long.groupBy(*KEYS).agg(*_by_class(classes))
    if plan == "grouping_sets":
        names = [a.column for a in attributes]
        sets = rows.groupingSets([[F.col("node_id"), F.col(n)] for n in names], F.col("node_id"), *[F.col(n) for n in names]).agg(F.grouping_id().alias("g"), *_by_class(classes))
        m, full = len(names), (1 << len(names)) - 1
        attr, ov, cv = F.lit(None).cast("int"), F.lit(None).cast("double"), F.lit(None).cast("string")
        for i, a in enumerate(attributes):
            here = F.col("g") == full - (1 << (m - 1 - i))
            attr = F.when(here, F.lit(a.position)).otherwise(attr)
            ov, cv = F.when(here, _pieces(a)[0]).otherwise(ov), F.when(here, _pieces(a)[1]).otherwise(cv)
        return sets.select("node_id", attr.alias("attr"), ov.alias("ov"), cv.alias("cv"), *class_columns(classes))
    if plan == "arrow":
        ship(rows.sparkSession)
        cells = ", ".join(f"n_{j} bigint" for j in range(classes))
        rows = rows.select("node_id", "cls", *[a.column for a in attributes])
        partial = rows.mapInArrow(lambda x: _partial(x, tuple(attributes), classes), f"node_id bigint, attr int, ov double, cv string, {cells}")
        return partial.groupBy(*KEYS).agg(*[F.sum(c).alias(c) for c in class_columns(classes)])
    raise ValueError(f"no such plan: {plan}")


def _partial(batches: Iterable[pa.RecordBatch], attributes: tuple[Attribute, ...], classes: int) -> Iterator[pa.RecordBatch]:
    """Counts of each batch by itself."""
    for batch in batches:
        if not batch.num_rows:
            continue
        node = batch.column("node_id").to_numpy()
        cls = batch.column("cls").to_numpy()
        for a in attributes:
            values = batch.column(a.column).dictionary_encode()
            codes = values.indices.to_numpy()
            keys, at = np.unique(np.stack([node, codes], axis=1), axis=0, return_inverse=True)
            cells = np.zeros((len(keys), classes), np.int64)
            np.add.at(cells, (at.ravel(), cls), 1)
            shown = values.dictionary.take(pa.array(keys[:, 1]))
            n = len(keys)
            ov = shown if a.ordered else pa.nulls(n, pa.float64())
            cv = pa.nulls(n, pa.string()) if a.ordered else shown
            yield pa.RecordBatch.from_arrays([pa.array(keys[:, 0]), pa.array(np.full(n, a.position, np.int32)), ov, cv, *map(pa.array, cells.T)], ["node_id", "attr", "ov", "cv", *class_columns(classes)])


def merge_counts(a: DataFrame, b: DataFrame) -> DataFrame:
    """The count group of both groups' rows together."""
    cells = [c for c in a.columns if c.startswith("n_")]
    return a.unionByName(b).groupBy(*KEYS).agg(*[F.sum(c).alias(c) for c in cells])


def subtract_counts(parent: DataFrame, child: DataFrame) -> DataFrame:
    """The count group of the parent's rows that are not the child's; entries that become empty go. node_id is ignored."""
    cells = [c for c in parent.columns if c.startswith("n_")]
    signed = parent.unionByName(child.select(*KEYS, *[(-F.col(c)).alias(c) for c in cells]))
    left = signed.groupBy("attr", "ov", "cv").agg(*[F.sum(c).alias(c) for c in cells])
    return left.where(sum((F.col(c) for c in cells), F.lit(0)) > 0)


def salted_count_groups(rows: DataFrame, attributes: Sequence[Attribute], classes: int, salts: int = 16) -> DataFrame:
    """The same counts by two exchanges: families are first counted in `salts` shares, exact because counts add up."""
    shared = rows.withColumn("node_id", F.col("node_id") * salts + F.pmod(F.monotonically_increasing_id(), F.lit(salts)))
    partial = count_groups(shared, attributes, classes).withColumn("node_id", F.floor(F.col("node_id") / salts).cast("bigint"))
    return partial.groupBy(*KEYS).agg(*[F.sum(c).alias(c) for c in class_columns(classes)])
