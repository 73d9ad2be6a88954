"""Reading the given tables and other files; scratch tables between passes."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_tables(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    return {n: table(spark, sf_dir, n) for n in TABLES}


def register_views(spark: SparkSession, sf_dir: str) -> None:
    for name, df in load_tables(spark, sf_dir).items():
        df.createOrReplaceTempView(name)


def read_any(spark: SparkSession, path: str, format: str, schema: T.StructType | str | None = None, **options: str) -> DataFrame:
    """csv, json, orc, text or parquet files; csv and json need a schema."""
    if format in ("csv", "json") and schema is None:
        raise ValueError(f"{format} needs an explicit schema")
    reader = spark.read.format(format).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


class Scratch:
    """Tables written between passes, in the folder that driver and executors share (spark.checkpoint.dir)."""

    def __init__(self, spark: SparkSession, folder: str | None = None):
        self.spark = spark
        base = folder or spark.conf.get("spark.checkpoint.dir", None)
        if not base:
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
            base = f"{tempfile.gettempdir()}/countgrove-checkpoints"
        self.folder = f"{base.rstrip('/')}/grow-{uuid.uuid4().hex}"
        self.made = 0

    def write(self, df: DataFrame, name: str, cluster_by: str | None = None, partition_by: str | None = None, per_file: int | None = None, per_group: int | None = None) -> DataFrame:
        """Write and read back. cluster_by sorts rows within tasks, so that row groups carry tight bounds of that column; per_file: rows of a file at most; per_group: rows of a row group."""
        path = f"{self.folder}/{name}-{self.made}"
        self.made += 1
        if cluster_by:
            df = df.sortWithinPartitions(cluster_by)
        writer = df.write
        if partition_by:
            writer = writer.partitionBy(partition_by)
        if per_file:
            writer = writer.option("maxRecordsPerFile", per_file)
        if per_group:
            writer = writer.option("parquet.block.row.count.limit", per_group)
        writer.parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, written: DataFrame) -> None:
        """Delete a table of this folder that is not read any more."""
        for path in {f.rsplit("/", 1)[0] for f in written.inputFiles()}:
            if path.rstrip("/").rsplit("/", 1)[0].endswith(self.folder.rsplit("/", 1)[1]):
                self._delete(path)

    def clear(self) -> None:
        self._delete(self.folder)

    def _delete(self, folder: str) -> None:
        path = self.spark._jvm.org.apache.hadoop.fs.Path(folder)
        path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)


def write_partitions(routed: DataFrame, scratch: Scratch, name: str, per_node_folders: bool = False) -> DataFrame:
    """Families by node. One folder for each node is for small trees only; else rows are clustered by node."""
    return scratch.write(routed, name, None if per_node_folders else "node_id", "node_id" if per_node_folders else None)


def write_spill(routed: DataFrame, scratch: Scratch, columns: list[str], name: str = "spill") -> DataFrame:
    """The narrow copy (node_id, the given predictors, cls)."""
    return scratch.write(routed.select("node_id", *columns, "cls"), name, "node_id")


def synth_records(spark: SparkSession, n: int, seed: int = 1, function: int = 1, noise: float = 0.0, extra: int = 0) -> DataFrame:
    """n generated records with nine predictors and the label of function 1 or 7; values depend on row and seed alone.

    noise: share of labels turned over. extra: further predictors x0, x1, ... without meaning.
    """

    def draw(k: int):
        return F.pmod(F.xxhash64("rid", F.lit(seed), F.lit(k)), F.lit(1 << 40)) / float(1 << 40)

    rows = spark.range(n).withColumnRenamed("id", "rid")
    rows = rows.select("rid", F.floor(20000 + draw(1) * 130001).alias("salary"), F.floor(draw(2) * 65001).alias("c"), F.floor(20 + draw(3) * 61).alias("age"), F.floor(draw(4) * 5).alias("elevel"), F.floor(1 + draw(5) * 20).alias("car"), F.floor(draw(6) * 9).alias("zip"), draw(7).alias("h"), F.floor(1 + draw(8) * 30).alias("hyears"), F.floor(draw(9) * 500001).alias("loan"), *[F.floor(draw(20 + i) * 1000).alias(f"x{i}") for i in range(extra)])
    rows = rows.withColumn("commission", F.when(F.col("salary") > 75000, F.lit(0)).otherwise(10000 + F.col("c"))).withColumn("hvalue", F.floor((F.col("zip") + 1) * 50000 + F.col("h") * (F.col("zip") + 1) * 100000)).drop("c", "h")
    if function == 1:
        y = (F.col("age") < 40) | (F.col("age") >= 60)
    elif function == 7:
        y = 67 * (F.col("salary") + F.col("commission")) - 20 * F.col("loan") - 2000000 > 0
    else:
        raise ValueError("function 1 or 7")
    turned = draw(10) < noise
    return rows.withColumn("y", F.when(turned, 1 - y.cast("int")).otherwise(y.cast("int")))
