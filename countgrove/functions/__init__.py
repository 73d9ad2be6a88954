"""Functions over class counts, for SQL and DataFrames."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..tree import Tree, path_predicate, route_rows


def gini_of(counts: Column) -> Column:
    """Gini index of an array of class counts."""
    n = F.aggregate(counts, F.lit(0.0), lambda s, x: s + x.cast("double"))
    squares = F.aggregate(counts, F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double"))
    return F.when(n > 0, 1 - squares / n / n).otherwise(F.lit(0.0))


def entropy_of(counts: Column) -> Column:
    """Entropy in bits of an array of class counts."""
    n = F.aggregate(counts, F.lit(0.0), lambda s, x: s + x.cast("double"))
    return -F.aggregate(counts, F.lit(0.0), lambda s, x: s + F.when(x > 0, x / n * F.log2(x / n)).otherwise(F.lit(0.0)))


def route_udf(tree: Tree):
    """Vectorised: a struct of the encoded predictors to the node reached."""
    text = tree.to_json()

    @F.pandas_udf(T.LongType())
    def reach(rows: pd.DataFrame) -> pd.Series:
        t = Tree.from_json(text)
        columns = {a.position: rows[a.column].to_numpy() for a in t.attributes}
        import numpy as np

        return pd.Series(route_rows(t, columns, np.zeros(len(rows), np.int64)))

    return reach


@F.pandas_udf(T.DoubleType())
def gini_agg(classes: pd.Series) -> float:
    """Gini index of a group's class indexes."""
    share = classes.value_counts(normalize=True)
    return float(1 - (share * share).sum()) if len(classes) else 0.0


@F.pandas_udf(T.DoubleType())
def entropy_agg(classes: pd.Series) -> float:
    """Entropy in bits of a group's class indexes."""
    import numpy as np

    share = classes.value_counts(normalize=True)
    return float(-(share * np.log2(share)).sum()) if len(classes) else 0.0


@F.udtf(returnType="node_id: bigint, depth: int, predicate: string, class: string, support: bigint")
class TreeRules:
    """Table function: a tree's JSON to one row per leaf."""

    def eval(self, text: str):
        tree = Tree.from_json(text)
        for n in tree.leaves:
            yield n.node_id, n.depth, path_predicate(tree, n.node_id, True), str(tree.classes[n.majority]), n.rows


def register_functions(spark: SparkSession) -> None:
    """gini_agg, entropy_agg and tree_rules for SQL, and gini_of / entropy_of as SQL functions."""
    spark.udf.register("gini_agg", gini_agg)
    spark.udf.register("entropy_agg", entropy_agg)
    spark.udtf.register("tree_rules", TreeRules)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION gini_of(c ARRAY<BIGINT>) RETURNS DOUBLE RETURN CASE WHEN aggregate(c, 0D, (s, x) -> s + x) > 0 THEN 1 - aggregate(c, 0D, (s, x) -> s + CAST(x AS DOUBLE) * x) / aggregate(c, 0D, (s, x) -> s + x) / aggregate(c, 0D, (s, x) -> s + x) ELSE 0D END")
