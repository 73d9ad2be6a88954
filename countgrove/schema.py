"""Which columns of a relation are predictors, of what kind, and which is the class label.

encode() turns a relation into the engine's rows: columns a0, a1, ... (DOUBLE for ordered predictors, STRING for
categorical ones), `cls` (index of the class) and, where the schema names one, `row_id`.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

MAX_CLASSES = 32
NULL_CATEGORY = "\x00null"


@dataclass(frozen=True)
class Attribute:
    position: int
    name: str
    ordered: bool

    @property
    def column(self) -> str:
        return f"a{self.position}"


@dataclass(frozen=True)
class RecordSchema:
    """nulls: 'reject' raises on a null predictor; 'branch' makes null a category, or lets it pass every upper bound (it goes right)."""

    ordered: tuple[str, ...]
    categorical: tuple[str, ...] = ()
    label: str = "cls"
    row_id: str | None = None
    nulls: str = "reject"

    @property
    def attributes(self) -> tuple[Attribute, ...]:
        names = [*self.ordered, *self.categorical]
        return tuple(Attribute(i, n, i < len(self.ordered)) for i, n in enumerate(names))


def ordered_key(df: DataFrame, name: str) -> Column:
    """A DOUBLE that orders like the column: times by microsecond, dates by day, -0.0 as 0.0."""
    kind, col = df.schema[name].dataType, F.col(name)
    if isinstance(kind, T.TimestampNTZType):
        col = F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', `{name}`)")
    elif isinstance(kind, T.TimestampType):
        col = F.unix_micros(col)
    elif isinstance(kind, T.DateType):
        col = F.datediff(col, F.lit("1970-01-01").cast("date"))
    elif isinstance(kind, T.DayTimeIntervalType):
        col = F.extract(F.lit("SECOND"), col)
    elif isinstance(kind, T.DecimalType) and kind.precision > 15:
        raise ValueError(f"{name}: DECIMAL over 15 digits has no exact DOUBLE key; use rank_encode")
    return col.cast("double") + F.lit(0.0)


def class_values(df: DataFrame, label: str) -> list:
    """The classes in ascending order; more than MAX_CLASSES is an error."""
    values = [r[0] for r in df.select(F.col(label)).where(F.col(label).isNotNull()).distinct().limit(MAX_CLASSES + 1).collect()]
    if len(values) > MAX_CLASSES:
        raise ValueError(f"{label} has more than {MAX_CLASSES} classes")
    return sorted(values)


def encode(df: DataFrame, schema: RecordSchema, classes: list | None = None) -> tuple[DataFrame, list]:
    """Rows with a label, encoded; and the classes. Rows whose label is null are left out."""
    classes = class_values(df, schema.label) if classes is None else classes
    columns = predictors(df, schema)
    cls = F.lit(None).cast("int")
    for i, c in enumerate(classes):
        cls = F.when(F.col(schema.label) == F.lit(c), F.lit(i)).otherwise(cls)
    if schema.row_id:
        columns.append(F.col(schema.row_id).cast("bigint").alias("row_id"))
    return df.select(*columns, cls.alias("cls")).where("cls is not null"), classes


def predictors(df: DataFrame, schema: RecordSchema) -> list[Column]:
    """The encoded predictor columns, also for rows without a label."""
    out = []
    for a in schema.attributes:
        if schema.nulls == "branch":
            instead = F.lit(float("inf")) if a.ordered else F.lit(NULL_CATEGORY)
        else:
            instead = F.raise_error(F.lit(f"null in predictor {a.name}")).cast("double" if a.ordered else "string")
        key = ordered_key(df, a.name) if a.ordered else F.col(a.name).cast("string")
        out.append(F.coalesce(key, instead).alias(a.column))
    return out


def infer_schema(df: DataFrame, label: str, row_id: str | None = None, max_categories: int = 64, skip: tuple[str, ...] = ()) -> RecordSchema:
    """Numbers and times are ordered; strings and booleans of at most max_categories values are categorical."""
    ordered, text = [], []
    for f in df.schema:
        if f.name in (label, row_id, *skip):
            continue
        if isinstance(f.dataType, (T.NumericType, T.TimestampType, T.TimestampNTZType, T.DateType)):
            ordered.append(f.name)
        elif isinstance(f.dataType, (T.StringType, T.BooleanType)):
            text.append(f.name)
    if text:
        kinds = df.agg(*[F.approx_count_distinct(c).alias(c) for c in text]).first()
        text = [c for c in text if kinds[c] <= max_categories]
    return RecordSchema(tuple(ordered), tuple(text), label, row_id)


def expand_vector(df: DataFrame, col: str, dims: int, prefix: str = "e") -> DataFrame:
    """An array column as columns prefix_0 ... prefix_{dims-1}."""
    return df.select("*", *[F.get(F.col(col), i).cast("double").alias(f"{prefix}_{i}") for i in range(dims)]).drop(col)


def rank_encode(df: DataFrame, col: str, out: str) -> DataFrame:
    """An exact ordered key for values without a DOUBLE one: their dense rank among the distinct values.

    Ranks are made by a range exchange over the distinct values and the partitions' sizes.
    """
    values = df.select(col).where(F.col(col).isNotNull()).distinct().repartitionByRange(col).sortWithinPartitions(col)
    placed = values.withColumn("__at", F.monotonically_increasing_id()).persist()
    sizes = {r[0]: r[1] for r in placed.groupBy(F.shiftright("__at", 33)).count().collect()}
    base, before = 0, []
    for p in sorted(sizes):
        before += [F.lit(p), F.lit(base).cast("bigint")]
        base += sizes[p]
    rank = (F.create_map(*before)[F.shiftright("__at", 33)] if before else F.lit(0)) + F.col("__at").bitwiseAND(F.lit((1 << 33) - 1))
    return df.join(placed.select(col, rank.alias(out)), col, "left")
