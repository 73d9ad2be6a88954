import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from countgrove.functions import TreeRules, entropy_of, gini_of, register_functions, route_udf
from countgrove.operators.relational import range_join
from countgrove.split import Criterion
from countgrove.schema import Attribute
from countgrove.tree import Tree

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def rows_of(df):
    df = df[sorted(df.columns)]
    return sorted(tuple(str(None if v != v else v) for v in r) for r in df.itertuples(index=False, name=None))


@pytest.mark.parametrize("name", ["counts_group_root", "best_split_gini_sharded", "tree_f1_prefill", "cube_class_distribution", "asof_purchase", "range_join_bins", "events_tumbling", "events_session", "stream_counts_events", "stream_predict_events", "predict_f7", "noise_attr_tree_diff"])
def test_query_equals_sql(spark, name):
    data = "/root/testdata/sf0.01"  # where the generator's row ids are unique
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{data}/{t}.parquet'")
    assert rows_of(entry.queries()[name](spark, data).toPandas()) == rows_of(con.execute(entry.oracle_sql()[name]).fetchdf())


def test_entry(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_functions(spark):
    df = spark.createDataFrame([([3, 1],), ([4, 0],), ([0, 0],)], "c array<bigint>")
    got = df.select(gini_of(F.col("c")).alias("g"), entropy_of(F.col("c")).alias("e")).collect()
    assert [round(r["g"], 6) for r in got] == [0.375, 0.0, 0.0] and round(got[0]["e"], 6) == 0.811278
    register_functions(spark)
    assert spark.sql("SELECT gini_of(array(3L, 1L)) AS g").first()["g"] == 0.375
    tree = Tree((Attribute(0, "v", True),), ["n", "y"], [2, 2])
    tree.add_children(tree.root, Criterion(0, True, (1.5,)), [[2, 0], [0, 2]])
    rows = spark.createDataFrame([(1.0,), (2.0,)], "a0 double")
    assert sorted(r[0] for r in rows.select(route_udf(tree)(F.struct("a0"))).collect()) == [1, 2]
    assert TreeRules(F.lit(tree.to_json())).count() == 2


def test_range_join_without_broadcast(spark):
    bins = spark.createDataFrame([(0, 0.0, 5.0), (1, 5.0, 9.0), (2, 20.0, 30.0)], "bin int, lo double, hi double")
    rows = spark.createDataFrame([(v,) for v in (0.0, 4.9, 5.0, 8.0, 9.0, 25.0, -1.0)], "v double")
    want = sorted((r["v"], r["bin"]) for r in range_join(rows, bins, "v").collect())
    got = sorted((r["v"], r["prev_bin"]) for r in range_join(rows, bins, "v", most=0).collect())
    assert want == got == [(0.0, 0), (4.9, 0), (5.0, 1), (8.0, 1), (25.0, 2)]


def test_drift_regrows(spark, data, tmp_path):
    from countgrove.grow import StopRule, grow_tree
    from countgrove.schema import RecordSchema
    from countgrove.streaming import regrow_on_drift, stream_events

    schema = RecordSchema(("value",), (), "y")
    wrong = Tree(schema.attributes, [0, 1], [1, 0])
    stream = stream_events(spark, data).withColumn("y", F.lit(1))
    writer, held = regrow_on_drift(stream, schema, wrong, 0.5, lambda df: grow_tree(df, schema, strategy="rescan", stop=StopRule(max_depth=1)).tree, str(tmp_path / "arrived"))
    q = writer.start()
    q.processAllAvailable()
    q.stop()
    assert held["grown"] == 1


def test_full_trees_go_beyond_the_depth_of_the_sql(spark, data):
    from countgrove import catalog
    from countgrove.grow.local import grow_local
    from countgrove.schema import encode
    from countgrove.split import Gini
    from countgrove.tree import splits_frame

    train, schema = catalog.generator(spark, data)
    rows, classes = encode(train, schema)
    local = grow_local(rows.toPandas(), schema.attributes, classes, Gini(), catalog.stop_rule(train, None))
    want = sorted(map(tuple, splits_frame(local, spark).collect()))
    assert max(n.depth for n in local.nodes.values()) > catalog.DEPTH
    for name in ("tree_full_f7_rescan", "tree_full_f7_prefill"):
        assert sorted(map(tuple, entry.queries()[name](spark, data).collect())) == want
    assert {"tree_full_f1_sharded", "tree_full_f7_naive", "tree_full_f7_attribute_list", "tree_full_docs_quality", "tree_full_vectors"} <= set(entry.queries())


def test_salted_join_repeats_no_side_on_the_driver(spark):
    """The repeated side counts by its size before it is repeated, so it would be broadcast."""
    from countgrove.operators.relational import salted_join

    left = spark.range(1_000).select((F.col("id") % 7).alias("k"), F.col("id").alias("v"))
    right = spark.range(5).select(F.col("id").alias("k"), (F.col("id") * 10).alias("w"))
    out = salted_join(left, right, "k", 4)
    assert "Broadcast" not in out._jdf.queryExecution().executedPlan().toString()
    assert sorted(map(tuple, out.collect())) == sorted(map(tuple, left.join(right, "k").collect()))
