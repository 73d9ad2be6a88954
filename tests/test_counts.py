import pytest
from pyspark.sql import functions as F

from countgrove.operators import counts as cc
from countgrove.operators import sizes as sz
from countgrove.plans.explain import formatted
from countgrove.schema import RecordSchema, encode, expand_vector, infer_schema, rank_encode

ROWS = [(1.0, "x", "A"), (1.0, "y", "A"), (2.0, "x", "A"), (2.0, "y", "B"), (3.0, "y", "B"), (3.0, "z", "B")]


def six(spark):
    schema = RecordSchema(("v",), ("c",), "label")
    rows, classes = encode(spark.createDataFrame(ROWS, "v double, c string, label string"), schema)
    return rows.withColumn("node_id", F.lit(0).cast("bigint")), schema, classes


def key(r):
    return (r["attr"], r["ov"] if r["ov"] is not None else r["cv"], r["n_0"], r["n_1"])


@pytest.mark.parametrize("plan", ["stack", "explode", "grouping_sets", "union", "arrow"])
def test_plans_agree(spark, plan):
    rows, schema, classes = six(spark)
    assert classes == ["A", "B"]
    got = sorted(key(r) for r in cc.count_groups(rows, schema.attributes, 2, plan).collect() if r["attr"] == 0)
    assert got == [(0, 1.0, 2, 0), (0, 2.0, 1, 1), (0, 3.0, 0, 2)]
    got = sorted(key(r) for r in cc.count_groups(rows, schema.attributes, 2, plan).collect() if r["attr"] == 1)
    assert got == [(1, "x", 2, 0), (1, "y", 1, 2), (1, "z", 0, 1)]


def test_counts_add_and_subtract(spark):
    rows, schema, _ = six(spark)
    rows = rows.withColumn("half", F.col("a0") <= 1)
    whole = cc.count_groups(rows, schema.attributes, 2)
    a, b = (cc.count_groups(rows.where(h), schema.attributes, 2) for h in ("half", "not half"))
    as_set = lambda df: sorted(map(key, df.collect()), key=str)
    assert as_set(cc.merge_counts(a, b)) == as_set(whole) == as_set(cc.salted_count_groups(rows, schema.attributes, 2, 3))
    assert as_set(cc.subtract_counts(whole, a)) == as_set(b)
    sizes = {r["attr"]: (r["entries"], r["cells"], r["bytes"]) for r in sz.group_sizes(whole, 2).collect()}
    assert sizes == {0: (3, 4, 24), 1: (3, 4, 24)}


def test_scan_reads_only_what_is_counted(spark, data):
    schema = RecordSchema(("l_quantity",), (), "l_returnflag")
    rows, _ = encode(spark.read.parquet(f"{data}/lineitem.parquet"), schema, ["A", "N", "R"])
    plan = formatted(cc.count_groups(rows.withColumn("node_id", F.lit(0).cast("bigint")), schema.attributes, 3))
    read = next(line for line in plan.splitlines() if line.startswith("ReadSchema"))
    assert "l_quantity" in read and "l_returnflag" in read and "l_tax" not in read
    assert plan.count("Exchange") and "Python" not in plan


def test_encoding(spark):
    df = spark.sql("SELECT * FROM VALUES (1, timestamp'2024-01-01 00:00:00', 'a', -0.0D, true, 'p'), (2, timestamp'2024-01-02 00:00:00', NULL, 0.0D, false, 'q'), (3, NULL, 'b', 1.0D, true, NULL) AS t(i, ts, s, d, b, y)")
    schema = infer_schema(df, "y")
    assert schema.ordered == ("i", "ts", "d") and schema.categorical == ("s", "b")
    rows, classes = encode(df, RecordSchema(schema.ordered, schema.categorical, "y", nulls="branch"))
    assert classes == ["p", "q"] and rows.count() == 2
    assert rows.select("a2").distinct().count() == 1
    with pytest.raises(Exception, match="null in predictor"):
        encode(df, RecordSchema((), ("s",), "y"))[0].collect()
    wide = expand_vector(spark.createDataFrame([([1.0, 2.0],)], "v array<double>"), "v", 3)
    assert wide.columns == ["e_0", "e_1", "e_2"] and tuple(wide.first()) == (1.0, 2.0, None)
    coded = rank_encode(spark.createDataFrame([("b",), ("a",), ("b",), (None,)], "k string"), "k", "r")
    assert sorted((str(r["k"]), r["r"]) for r in coded.collect()) == [("None", None), ("a", 0), ("b", 1), ("b", 1)]


def test_empty(spark):
    schema = RecordSchema(("v",), (), "label")
    rows, classes = encode(spark.createDataFrame([], "v double, label string"), schema)
    assert classes == [] and cc.count_groups(rows.withColumn("node_id", F.lit(0).cast("bigint")), schema.attributes, 1).count() == 0
