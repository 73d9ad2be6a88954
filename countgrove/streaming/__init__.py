"""Count tables as streaming state, and scoring of streams. Counts add up, so what has streamed in equals the batch."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.counts import count_groups
from ..schema import RecordSchema, encode, predictors
from ..sources.tables import table
from ..tree import Tree, predict


def stream_events(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1) -> DataFrame:
    """events as a stream; ts becomes a timestamp, as watermarks need one."""
    schema = table(spark, sf_dir, "events").schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", "events.parquet" if not sf_dir.endswith("events.parquet") else "*.parquet").parquet(sf_dir)
    if schema["ts"].dataType.typeName() == "timestamp_ntz":  # read as UTC, whatever the session's zone
        return stream.withColumn("ts", F.timestamp_micros(F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts)")))
    return stream


def stream_counts(stream: DataFrame, schema: RecordSchema, classes: list, tree: Tree | None = None) -> DataFrame:
    """Class counts by node, predictor and value (update or complete mode)."""
    from ..tree import route

    rows, _ = encode(stream, schema, classes)
    rows = rows.withColumn("node_id", F.lit(0).cast("bigint")) if tree is None else route(rows, tree, how="case")
    return count_groups(rows, schema.attributes, len(classes), "stack")


def stream_predict(stream: DataFrame, tree: Tree, schema: RecordSchema, keep: list[str]) -> DataFrame:
    """The kept columns with the predicted class index; no state."""
    coded = stream.select(*keep, *predictors(stream, schema))
    return predict(coded, tree).select(*keep, "prediction")


def tumbling(events: DataFrame, size: str = "1 day", late: str = "1 hour", by: str = "event_type") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", size).alias("w"), by).agg(F.count("*").alias("n"), F.sum("value").alias("total"))


def sliding(events: DataFrame, size: str = "1 day", step: str = "6 hours", late: str = "1 hour", by: str = "event_type") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", size, step).alias("w"), by).agg(F.count("*").alias("n"))


def sessions(events: DataFrame, gap: str = "2 hours", late: str = "1 hour", by: str = "user_id") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), by).agg(F.count("*").alias("n"))


def distinct_events(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each event once, as long as repeats come within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def clicks_to_purchases(events: DataFrame, within: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Each purchase with the clicks of the same user shortly before it (stream-stream interval join)."""
    c = events.where("event_type = 'click'").select(F.col("user_id").alias("cu"), F.col("ts").alias("cts"), F.col("event_id").alias("click_id")).withWatermark("cts", late)
    p = events.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("purchase_id")).withWatermark("ts", late)
    return p.join(c, F.expr(f"cu = user_id AND cts <= ts AND cts >= ts - INTERVAL {within}")).select("purchase_id", "click_id", "user_id", "ts")


def drift(scored: DataFrame, limit: float = 0.5, least: int = 20) -> DataFrame:
    """scored: (user_id, wrong). Running rows, errors and a flag for each user whose error share passes the limit."""

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, bad = state.get if state.exists else (0, 0)
        for pdf in frames:
            n, bad = n + len(pdf), bad + int(pdf["wrong"].sum())
        state.update((n, bad))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "errors": [bad], "regrow": [n >= least and bad > limit * n]})

    return scored.groupBy("user_id").applyInPandasWithState(run, "user_id bigint, n bigint, errors bigint, regrow boolean", "n bigint, errors bigint", "update", GroupStateTimeout.NoTimeout)


def regrow_on_drift(stream: DataFrame, schema: RecordSchema, tree: Tree, limit: float, grow, path: str):
    """foreachBatch sink: keeps arrived rows at `path`, and calls grow(all rows) for a new tree once a batch's error share passes the limit."""
    held = {"tree": tree, "grown": 0}

    def batch(df: DataFrame, epoch: int) -> None:
        df.write.mode("append").parquet(path)
        rows, _ = encode(df, schema, held["tree"].classes)
        r = predict(rows, held["tree"]).agg(F.count("*").alias("n"), F.sum((F.col("prediction") != F.col("cls")).cast("int")).alias("bad")).first()
        if r["n"] and r["bad"] > limit * r["n"]:
            held["tree"] = grow(df.sparkSession.read.parquet(path))
            held["grown"] += 1

    return stream.writeStream.foreachBatch(batch), held
