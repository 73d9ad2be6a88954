"""Accuracy of predictions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .tree import Tree, predict


def confusion(rows: DataFrame, tree: Tree) -> DataFrame:
    """(actual, predicted, n) over encoded rows with a class."""
    return predict(rows, tree).groupBy(F.col("cls").alias("actual"), F.col("prediction").alias("predicted")).agg(F.count("*").alias("n"))


def class_measures(cells: DataFrame) -> DataFrame:
    """(cls, support, precision, recall) of each class."""
    actual = cells.groupBy(F.col("actual").alias("cls")).agg(F.sum("n").alias("support"), F.sum(F.when(F.col("actual") == F.col("predicted"), F.col("n")).otherwise(0)).alias("hits"))
    said = cells.groupBy(F.col("predicted").alias("cls")).agg(F.sum("n").alias("said"))
    return actual.join(said, "cls", "left").select("cls", "support", F.coalesce(F.col("hits") / F.col("said"), F.lit(0.0)).alias("precision"), (F.col("hits") / F.col("support")).alias("recall"))


def accuracy(cells: DataFrame) -> float:
    r = cells.agg(F.sum(F.when(F.col("actual") == F.col("predicted"), F.col("n")).otherwise(0)).alias("hits"), F.sum("n").alias("n")).first()
    return r["hits"] / r["n"] if r["n"] else 0.0
