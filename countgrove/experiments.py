"""The experiment runs on the given tables: time, pages, group size, skew, attributes, and comparison with attribute lists.

Buffers are multiples of the root group's entries; families below a hundredth of the rows stay leaves.
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .baselines.attribute_list import attribute_list, divide, grow_attribute_list
from .catalog import root_entries
from .grow import StopRule, grow_tree
from .grow.search import search
from .ledger import linearity, physical
from .operators import sizes as sz
from .operators.counts import class_counts, count_groups
from .schema import RecordSchema, encode
from .sources.tables import Scratch, synth_records
from .sources.views import NINE, generator_schema, generator_view
from .split import Gini

STRATEGIES = {"rewrite": 1.22, "prefill": 1.22, "vertical": 0.88}
DEPTH = 5


def _run(train: DataFrame, schema: RecordSchema, strategy: str, buffer: int | None, depth: int = DEPTH, min_rows: int | None = None) -> dict:
    n = train.count()
    stop = StopRule(max(2, min_rows or n // 100), depth)
    if strategy == "attribute_list":
        r = grow_attribute_list(train, schema, stop)
    else:
        r = grow_tree(train, schema, Gini(), strategy, stop, buffer)
    return {"strategy": strategy, "rows": n, "seconds": round(r.ledger.seconds, 2), "pages": r.ledger.pages(), "rows_read": r.ledger.rows_read, "rows_written": r.ledger.rows_written, "peak_entries": r.ledger.peak_entries, "saved_rows": r.ledger.saved_rows, "hash_rows": r.ledger.hash_rows, **r.tree.summary()}


def _base(spark: SparkSession, sf_dir: str) -> DataFrame:
    return generator_view(spark, sf_dir).repartition(spark.sparkContext.defaultParallelism).persist()


def group_sizes(spark, sf_dir) -> list[dict]:
    """Entries of the root group by predictor, and its memory at four bytes a count."""
    rows, _ = encode(_base(spark, sf_dir), generator_schema(7))
    found = sz.group_sizes(count_groups(rows.withColumn("node_id", F.lit(0).cast("bigint")), generator_schema(7).attributes, 2), 2).orderBy("attr").collect()
    out = [{"predictor": NINE[r["attr"]], "entries": r["entries"], "bytes": r["bytes"]} for r in found]
    return [*out, {"predictor": "all", "entries": sum(r["entries"] for r in out), "bytes": sum(r["bytes"] for r in out)}]


def _scale(function: int, strategies: dict, shares=(0.2, 0.6, 1.0)):
    def run(spark, sf_dir) -> list[dict]:
        whole, schema, out = _base(spark, sf_dir), generator_schema(function), []
        for share in shares:
            part = whole.where(F.pmod(F.xxhash64("rid"), F.lit(100)) < int(share * 100)).persist()
            entries = root_entries(part, schema)
            out += [{"share": share, **_run(part, schema, s, int(entries * b) if b else None)} for s, b in strategies.items()]
            part.unpersist()
        for s in strategies:
            own = [r for r in out if r["strategy"] == s]
            for what in ("seconds", "pages"):
                slope, _, r2 = linearity([r["rows"] for r in own], [r[what] for r in own])
                out.append({"strategy": s, "line_of": what, "slope_per_million": slope * 1e6, "r_squared": round(r2, 4)})
        return out

    return run


def _records(function: int, millions=(1, 2, 3)):
    """Generated records of the published sizes, written once and read from disk by every pass."""

    def run(spark, sf_dir) -> list[dict]:
        schema, out, store = RecordSchema(NINE, (), "y", "rid"), [], Scratch(spark)
        try:
            for m in millions:
                df = store.write(synth_records(spark, m * 1_000_000, function=function).repartition(spark.sparkContext.defaultParallelism), f"records{m}")
                entries = root_entries(df, schema)
                for s, b in STRATEGIES.items():
                    began = physical(spark)
                    row = _run(df, schema, s, int(entries * b), min_rows=10_000)
                    ended = physical(spark)
                    out.append({"millions": m, "entries": entries, **row, "input_mb": (ended["input_bytes"] - began["input_bytes"]) >> 20, "shuffle_mb": (ended["shuffle_write_bytes"] - began["shuffle_write_bytes"]) >> 20})
        finally:
            store.clear()
        for s in STRATEGIES:
            own = [r for r in out if r.get("strategy") == s and "millions" in r]
            for what in ("seconds", "pages", "input_mb"):
                slope, _, r2 = linearity([r["rows"] for r in own], [r[what] for r in own])
                out.append({"strategy": s, "line_of": what, "slope_per_million": round(slope * 1e6, 2), "r_squared": round(r2, 4)})
        return out

    return run


def largest_table(train: DataFrame, schema: RecordSchema) -> int:
    """Entries of the root's largest table (estimated)."""
    return max(train.agg(*[F.approx_count_distinct(n, 0.01).alias(n) for n in schema.ordered]).first())


def _coarse(df: DataFrame, f: float) -> DataFrame:
    """Large predictors on a grid, so that the root group has about f of its entries."""
    step = max(1, round(1 / f))
    return df.withColumns({c: F.col(c) - F.col(c) % (step * 2) if step > 1 else F.col(c) for c in ("salary", "commission", "hvalue", "loan")})


def _group_size(grow_buffer: bool):
    def run(spark, sf_dir) -> list[dict]:
        base, schema, out = _base(spark, sf_dir), generator_schema(1), []
        fixed = root_entries(base, schema)
        for f in (0.2, 0.6, 1.0):
            df = _coarse(base, f).persist()
            own = root_entries(df, schema)
            for s, b in STRATEGIES.items():
                out.append({"share": f, "entries": own, **_run(df, schema, s, int((own if s != "vertical" else largest_table(df, schema)) * 1.1 if grow_buffer else fixed * b))})
            df.unpersist()
        return out

    return run


def skew(spark, sf_dir) -> list[dict]:
    """Two loan columns share a fixed number of values unevenly."""
    base, out = _base(spark, sf_dir), []
    total = root_entries(base, generator_schema(1)) // 2
    names = (*[n for n in NINE if n != "loan"], "loan1", "loan2")
    for s in (0.1, 0.3, 0.5):
        df = base.withColumns({"loan1": F.pmod(F.xxhash64("rid"), F.lit(max(1, int(s * total)))), "loan2": F.pmod(F.xxhash64("rid", F.lit(7)), F.lit(max(1, int((1 - s) * total))))}).persist()
        schema = RecordSchema(names, (), "f1", "rid")
        own = root_entries(df, schema)
        out += [{"skew": s, "entries": own, **_run(df, schema, k, int(own * b))} for k, b in STRATEGIES.items()]
        df.unpersist()
    return out


def more_attributes(spark, sf_dir) -> list[dict]:
    """Columns without meaning are added; the tree must stay the same."""
    base, out = _base(spark, sf_dir), []
    for m in (0, 4, 8):
        df = base.withColumns({f"x{i}": F.pmod(F.xxhash64("rid", F.lit(i)), F.lit(20_000 // max(1, m))) for i in range(m)}).persist() if m else base
        schema = RecordSchema((*NINE, *[f"x{i}" for i in range(m)]), (), "f1", "rid")
        own = root_entries(df, schema)
        out += [{"extra": m, "entries": own, **_run(df, schema, k, int(own * b))} for k, b in STRATEGIES.items()]
    return out


def sort_cost(spark, sf_dir) -> list[dict]:
    """Making one sorted list for each predictor, against sorting its count table once for each level of the tree."""
    rows, _ = encode(_base(spark, sf_dir), generator_schema(7))
    rows, attributes, store = rows.withColumn("node_id", F.lit(0).cast("bigint")).persist(), generator_schema(7).attributes, Scratch(spark)
    rows.count()
    began = time.perf_counter()
    for a in attributes:
        store.write(attribute_list(rows, a.column), "list")
    lists = time.perf_counter() - began
    tables = [class_counts(rows, a, 2).persist() for a in attributes]
    for t in tables:
        t.count()
    began = time.perf_counter()
    for t in tables:
        t.orderBy("node_id", "ov").write.format("noop").mode("overwrite").save()
    once = time.perf_counter() - began
    store.clear()
    return [{"create_lists_s": round(lists, 2), "sort_counts_once_s": round(once, 2), "ratio_of_one_sort": round(lists / once, 2)}]


def partition_cost(spark, sf_dir) -> list[dict]:
    """Finding the root's criterion and dividing its family, by count groups and by attribute lists."""
    schema = generator_schema(7)
    rows, _ = encode(_base(spark, sf_dir), schema)
    rows, store = rows.withColumn("node_id", F.lit(0).cast("bigint")).persist(), Scratch(spark)
    rows.count()
    began = time.perf_counter()
    best = Gini().decide(search(count_groups(rows, schema.attributes, 2), schema.attributes, 2, Gini())[0])
    left = F.when(F.col(f"a{best.attr}") <= best.cuts[0], 1).otherwise(2).cast("bigint")
    store.write(rows.withColumn("node_id", left), "families", "node_id")
    groups = time.perf_counter() - began
    lists = {a.position: store.write(attribute_list(rows, a.column), "list") for a in schema.attributes}
    from .baselines.attribute_list import list_splits

    began = time.perf_counter()
    plans = None
    for p, lst in lists.items():
        plans = list_splits(lst, p, 2) if plans is None else plans.unionByName(list_splits(lst, p, 2))
    plans.collect()
    child = store.write(lists[best.attr].select("row_id", F.when(F.col("v") <= best.cuts[0], 1).otherwise(2).cast("bigint").alias("child")), "map")
    for p, lst in lists.items():
        store.write(divide(lst, child).repartitionByRange("node_id", "v").sortWithinPartitions("node_id", "v"), "divided")
    by_lists = time.perf_counter() - began
    store.clear()
    return [{"by_counts_s": round(groups, 2), "by_lists_s": round(by_lists, 2), "ratio": round(by_lists / groups, 2)}]


EXPERIMENTS = {
    "group_sizes": group_sizes,
    "scale_f1": _scale(1, STRATEGIES),
    "scale_f7": _scale(7, STRATEGIES),
    "records_f1": _records(1),
    "records_f7": _records(7),
    "group_size_fixed_buffer": _group_size(False),
    "group_size_and_buffer": _group_size(True),
    "skew": skew,
    "more_attributes": more_attributes,
    "lists_f1": _scale(1, {"prefill": 1.22, "vertical": 0.88, "attribute_list": None}, (0.5, 1.0)),
    "lists_f7": _scale(7, {"prefill": 1.22, "vertical": 0.88, "attribute_list": None}, (0.5, 1.0)),
    "sort_cost": sort_cost,
    "partition_cost": partition_cost,
}


def main(names: list[str], sf_dir: str, cpus: int) -> None:
    from .session import make_session

    spark = make_session("experiments", cpus, **{"spark.driver.memory": "16g"})
    os.makedirs("bench_results", exist_ok=True)
    for name in names or EXPERIMENTS:
        rows = EXPERIMENTS[name](spark, sf_dir)
        with open(f"bench_results/{name}.json", "w") as f:
            json.dump({"experiment": name, "data": sf_dir, "cpus": cpus, "rows": rows}, f, indent=1)
        print(name, *rows, sep="\n  ", flush=True)
        spark.catalog.clearCache()
    spark.stop()
