import pytest
from pyspark.sql import functions as F

from countgrove.baselines.attribute_list import grow_attribute_list
from countgrove.baselines.others import grow_discretized, grow_naive, grow_partitioned, grow_sampled, spark_ml_tree, vote
from countgrove.evaluate import accuracy, class_measures, confusion
from countgrove.grow import StopRule, grow_local, grow_tree
from countgrove.grow.engine import BufferTooSmall
from countgrove.prune import prune
from countgrove.schema import RecordSchema, encode
from countgrove.sources.tables import synth_records
from countgrove.sources.views import NINE, generator_schema, generator_view
from countgrove.split import ChiSquareMerge, FStatLinear, GainRatio, GeneralizedGain, Gini, InfoGain, UnbiasedTests
from countgrove.tree import NodeState, Tree, criterion_violations, load_tree, render, route, rules, same_tree, save_tree, tree_to_sql

E0 = 16_040  # entries of the root group at the smallest size


@pytest.fixture(scope="module")
def train(spark, data):
    df = generator_view(spark, data).withColumn("rid", F.monotonically_increasing_id()).persist()
    df.count()
    return df


@pytest.fixture(scope="module")
def local(train):
    schema = generator_schema(7)
    rows, classes = encode(train, schema)
    pdf = rows.toPandas()
    return lambda stop, method=Gini(): grow_local(pdf, schema.attributes, classes, method, stop)


def test_reference_tree(local, train):
    tree = local(StopRule(min_rows=60))
    assert tree.summary() == {"nodes": 95, "leaves": 48, "internal": 47, "depth": 9}
    assert tree.root.criterion.cuts == (256410.0,) and tree.attributes[tree.root.criterion.attr].name == "loan"
    schema = generator_schema(1)
    rows, classes = encode(train, schema)
    f1 = grow_local(rows.toPandas(), schema.attributes, classes, Gini(), StopRule(min_rows=60))
    assert f1.summary()["leaves"] == 3 and {f1.attributes[n.criterion.attr].name for n in f1.internal} == {"age"}


@pytest.mark.parametrize("strategy, options", [("rescan", {}), ("rescan", {"buffer_entries": int(1.3 * E0)}), ("rewrite", {}), ("switchover", {"buffer_entries": int(1.7 * E0)}), ("prefill", {"buffer_entries": int(1.7 * E0)}), ("prefill", {"buffer_entries": int(2.6 * E0), "write_scope": "unfilled"}), ("vertical", {"buffer_entries": E0 // 2}), ("vertical", {"buffer_entries": E0 // 2, "spill": "materialize"}), ("sharded", {}), ("auto", {"buffer_entries": E0 // 2})])
def test_same_tree(train, local, strategy, options):
    stop = StopRule(min_rows=60, max_depth=4)
    r = grow_tree(train, generator_schema(7), Gini(), strategy, stop, **options)
    assert same_tree(r.tree, local(stop))
    if "buffer_entries" in options and strategy != "auto":
        assert r.ledger.peak_entries <= options["buffer_entries"]
    assert all(n.state is NodeState.DEAD for n in r.tree.leaves)


@pytest.mark.parametrize("strategy, share", [("rescan", 1.1), ("rewrite", 1.1), ("switchover", 1.1), ("prefill", 1.1), ("vertical", 0.6)])
def test_buffer_is_kept_over_the_whole_tree(train, local, strategy, share):
    """No pass holds more entries than the buffer, whatever the depth."""
    stop = StopRule(min_rows=150)
    r = grow_tree(train, generator_schema(7), Gini(), strategy, stop, int(share * E0))
    assert same_tree(r.tree, local(stop)) and r.ledger.peak_entries <= share * E0


def test_tables_larger_than_the_buffer_are_counted_in_ranges(train, local):
    """One table alone exceeds the buffer: vertical counts it in value ranges."""
    stop = StopRule(min_rows=300, max_depth=2)
    for spill in ("prune",):
        r = grow_tree(train, generator_schema(7), Gini(), "vertical", stop, E0 // 4, spill=spill)
        assert same_tree(r.tree, local(stop)) and r.ledger.peak_entries <= E0 // 4


def test_ranges_cover_uneven_values(spark):
    from countgrove.operators.sizes import value_ranges

    rows = spark.createDataFrame([(float(v),) for v in [*range(500), 10**9, 10**12, float("inf")]], "a0 double")
    ends = [hi for hi, _ in value_ranges(rows, "a0", 60)]
    held = [rows.where((F.col("a0") > lo) & (F.col("a0") <= hi)).count() for lo, hi in zip([float("-inf"), *ends], ends)]
    assert sum(held) == 503 and max(held) <= 60 and value_ranges(rows.limit(0), "a0", 60) == []


def test_trees_of_many_levels_have_numbers(spark):
    """A chain of 80 splits: heap numbers exceed 64 bits."""
    from countgrove.tree import splits_frame

    rows = spark.createDataFrame([(float(2**i), i % 2) for i in range(81)], "v double, y int")
    schema = RecordSchema(("v",), (), "y")
    tree = grow_tree(rows, schema, Gini(), "prefill", StopRule(local_rows=1_000)).tree
    found = splits_frame(tree, spark, deep=True).collect()
    assert len(found) == 80 and max(r["depth"] for r in found) >= 63
    assert {r["node"] for r in found} == {str(n.heap) for n in tree.internal}


def test_rows_in_memory_are_narrow(train, local):
    """Nine DOUBLE predictors and a class take 23 bytes a row; codes no more; the tree grown on the driver is the same."""
    import numpy as np

    from countgrove.grow.local import Columns, grow_on_driver

    schema, stop = generator_schema(7), StopRule(min_rows=300, max_depth=3)
    rows, classes = encode(train, schema)
    assert same_tree(grow_on_driver(rows, schema.attributes, classes, Gini(), stop), local(stop))
    pdf = rows.toPandas()
    held = Columns(schema.attributes)
    held.add([pdf[a.column].to_numpy() for a in schema.attributes], pdf["cls"].to_numpy())
    assert sum(x[0].nbytes for x in [*held.parts, held.cls]) <= 23 * len(pdf)
    keys, codes, _ = held.coded()
    assert sum(c.nbytes for c in codes) <= 23 * len(pdf)
    assert all(np.array_equal(k[c], pdf[a.column]) for k, c, a in zip(keys, codes, schema.attributes))


def test_families_too_large_for_a_worker_are_grown_by_levels(train, local, monkeypatch):
    from countgrove.grow import engine

    stop = StopRule(min_rows=300, max_depth=3)
    monkeypatch.setattr(engine, "WORKER_VALUES", 9 * 700)
    held = []
    whole = engine.grow_families
    monkeypatch.setattr(engine, "grow_families", lambda rows, *a: held.append(rows.groupBy("node_id").count().agg(F.max("count")).first()[0]) or whole(rows, *a))
    r = grow_tree(train, generator_schema(7), Gini(), "prefill", StopRule(300, 3, local_rows=10_000))
    assert same_tree(r.tree, local(stop)) and held and max(held) <= 700


def test_local_finish_reads_the_base_once(spark, data, monkeypatch):
    """The query's scans read coded blocks, a worker is given 20 million values at most, and its tree is that of one worker."""
    from countgrove import catalog
    from countgrove.grow import blocks, engine

    monkeypatch.setattr(blocks, "BLOCK_ROWS", 700)
    monkeypatch.setattr(engine, "count_groups", None)
    monkeypatch.setattr(engine, "route", None)
    got = catalog.QUERIES["tree_f7_local_finish"](spark, data)
    assert engine.WORKER_VALUES <= 20_000_000
    assert sorted(got.collect()) == sorted(catalog.QUERIES["tree_f7_local"](spark, data).collect())


@pytest.mark.parametrize("method, how", [(Gini(), "rescan"), (Gini("single"), "prefill"), (InfoGain(), "rescan"), (ChiSquareMerge(), "rescan")])
def test_coded_blocks_grow_the_same_tree(train, monkeypatch, method, how):
    """Small blocks, tables added up in several steps, tables searched by rows at the root, families that end in a worker."""
    from countgrove.grow import blocks

    monkeypatch.setattr(blocks, "BLOCK_ROWS", 900)
    schema = RecordSchema(("salary", "commission", "age", "loan"), ("elevel", "car"), "f7", "rid")
    rows, classes = encode(train, schema)
    pdf = rows.toPandas()
    stop = StopRule(min_rows=100, max_depth=4, local_rows=400)
    r = grow_tree(train, schema, method, how, stop, coded=True)
    assert same_tree(r.tree, grow_local(pdf, schema.attributes, classes, method, StopRule(100, 4)))
    with pytest.raises(ValueError):
        grow_tree(train, schema, method, "rewrite", stop, coded=True)


def test_coded_blocks_keep_the_buffer_and_odd_sets(spark, train, local):
    stop = StopRule(min_rows=150, max_depth=5)
    r = grow_tree(train, generator_schema(7), Gini(), "rescan", stop, int(1.1 * E0), coded=True)
    assert same_tree(r.tree, local(stop)) and r.ledger.peak_entries <= 1.1 * E0
    assert [p.rows_read for p in r.ledger.passes] == [train.count()] * r.ledger.scans
    schema = RecordSchema(("v",), ("c",), "y", nulls="branch")
    make = lambda rows: spark.createDataFrame(rows, "v double, c string, y int")
    for rows in ([], [(1.0, "a", 1)], [(1.0, "a", 0), (1.0, "a", 1)]):
        assert grow_tree(make(rows), schema, Gini(), "rescan", coded=True).tree.summary()["nodes"] == 1
    nulls = make([(None, "a", 1), (1.0, None, 0), (2.0, "b", 0), (None, "b", 1)])
    tree = grow_tree(nulls, schema, Gini(), "rescan", coded=True).tree
    assert tree.summary()["leaves"] == 2 and tree.root.criterion.cuts == (2.0,)


@pytest.mark.parametrize("name, schema", [("tree_full_f7_rescan", generator_schema(7)), ("tree_full_gini_subsets", RecordSchema(("salary", "commission", "age"), ("elevel", "car", "zip"), "f7", "rid"))])
def test_full_rescans_read_coded_blocks(spark, data, monkeypatch, name, schema):
    """No scan goes back to the tables; the query's tree is that of the in-memory builder."""
    from countgrove import catalog
    from countgrove.grow import blocks, engine

    monkeypatch.setattr(blocks, "BLOCK_ROWS", 2_000)
    monkeypatch.setattr(engine, "route", None)
    got = sorted((r["parent"] if "parent" in r else r["attr"], r["depth"]) for r in map(lambda r: r.asDict(), catalog.QUERIES[name](spark, data).collect()) if r["depth"])
    rows, classes = encode(generator_view(spark, data), schema)
    pdf = rows.toPandas()
    tree = grow_local(pdf, schema.attributes, classes, Gini(), StopRule(max(2, len(pdf) // 100)))
    if name == "tree_full_f7_rescan":
        assert got == sorted((schema.attributes[n.criterion.attr].name, n.depth) for n in tree.internal if n.depth)
    else:
        assert sorted(d for _, d in got) == sorted(n.depth for n in tree.below(0) if n.depth)


def test_tables_are_added_up_alike():
    import numpy as np

    from countgrove.grow.blocks import add_up

    one = (np.array([1.0, 2.0, 5.0]), np.array([[1, 0], [2, 1], [0, 255]], np.uint8))
    two = (np.array([2.0, 4.0]), np.array([[3, 1], [1, 1]], np.uint8))
    for step in (1.0, 0.5, 1e12):
        values, counts = add_up([(one[0] * step, one[1]), (two[0] * step, two[1]), (one[0] * step, one[1])])
        assert values.tolist() == [step, 2 * step, 4 * step, 5 * step] and counts.tolist() == [[2, 0], [7, 3], [1, 1], [0, 510]]
    names = add_up([(np.array(["a", "c"], object), one[1][:2]), (np.array(["b", "c"], object), one[1][:2])])
    assert names[0].tolist() == ["a", "b", "c"] and names[1].tolist() == [[1, 0], [1, 0], [4, 2]]


def test_shares_are_grown_batch_by_batch(spark, train):
    """With batches far smaller than a share, each share's tree is that of its rows."""
    schema, stop = RecordSchema(("salary", "loan"), ("car",), "f7", "rid"), StopRule(min_rows=300, max_depth=3)
    rows, classes = encode(train, schema)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "100")
    try:
        trees = grow_partitioned(train, schema, 3, Gini(), stop)
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    pdf = rows.withColumn("part", F.pmod(F.xxhash64(*rows.columns), F.lit(3))).toPandas()
    for p, t in enumerate(trees):
        assert same_tree(t, grow_local(pdf[pdf["part"] == p], schema.attributes, [0, 1], Gini(), StopRule(100, 3)))


@pytest.mark.parametrize("share", [0.5, 0.25])
def test_vertical_keeps_families_as_blocks(train, local, monkeypatch, share):
    """The passes are those over rows, also where tables are counted in value ranges; no family is routed or counted as rows of the base."""
    from countgrove.grow import blocks, engine

    stop = StopRule(min_rows=500, max_depth=3)
    plain = grow_tree(train, generator_schema(7), Gini(), "vertical", stop, int(share * E0))
    monkeypatch.setattr(blocks, "BLOCK_ROWS", 1_500)
    monkeypatch.setattr(engine, "route", None)
    monkeypatch.setattr(engine, "count_groups", None)
    r = grow_tree(train, generator_schema(7), Gini(), "vertical", stop, int(share * E0), coded=True)
    cost = lambda x: [(p.kind, p.level, p.rows_read, p.rows_written, p.entries) for p in x.ledger.passes]
    assert same_tree(r.tree, local(stop)) and cost(r) == cost(plain) and r.ledger.peak_entries <= share * E0
    with pytest.raises(ValueError):
        grow_tree(train, generator_schema(7), Gini(), "vertical", stop, E0 // 2, spill="materialize", coded=True)


def test_naive_growth_encodes_the_base_once(spark, monkeypatch):
    from countgrove.baselines import others

    df, schema, stop = synth_records(spark, 2_000, 3, 1), RecordSchema(("salary", "age"), (), "y", "rid"), StopRule(min_rows=40)
    held = []
    plain = others.search
    monkeypatch.setattr(others, "search", lambda counts, *a: held.append("InMemoryRelation" in counts._jdf.queryExecution().withCachedData().toString()) or plain(counts, *a))
    r = grow_naive(df, schema, Gini(), stop)
    rows, classes = encode(df, schema)
    assert same_tree(r.tree, grow_local(rows.toPandas(), schema.attributes, classes, Gini(), stop))
    assert len(held) == r.ledger.scans and len(held) > 2 and all(held)


@pytest.mark.parametrize("loose", [(), ("elevel", "car")])
def test_naive_scans_read_coded_blocks(train, monkeypatch, loose):
    """Each node and predictor still scans all rows by itself; the tree and the ledger are those of scans of the encoded base."""
    from countgrove.baselines import others
    from countgrove.grow import blocks

    schema, stop = RecordSchema(("salary", "commission", "loan"), loose, "f7", "rid"), StopRule(min_rows=900)
    plain = grow_naive(train, schema, Gini(), stop)
    monkeypatch.setattr(blocks, "BLOCK_ROWS", 700)
    monkeypatch.setattr(others, "family", None)
    r = grow_naive(train, schema, Gini(), stop, coded=True)
    cost = lambda x: [(p.kind, p.level, p.rows_read, p.entries) for p in x.ledger.passes]
    assert same_tree(r.tree, plain.tree) and cost(r) == cost(plain) and r.tree.summary()["internal"] > 3


def test_full_naive_query_scans_blocks(spark, data, monkeypatch):
    from countgrove import catalog
    from countgrove.baselines import others

    monkeypatch.setattr(others, "family", None)
    got = sorted((r["attr"], r["depth"], r["cut"], r["n_rows"]) for r in catalog.QUERIES["tree_full_f7_naive"](spark, data).collect())
    rows, classes = encode(generator_view(spark, data), generator_schema(7))
    pdf = rows.toPandas()
    tree = grow_local(pdf, generator_schema(7).attributes, classes, Gini(), StopRule(max(2, len(pdf) // 100)))
    assert got == sorted((NINE[n.criterion.attr], n.depth, n.criterion.cuts[0], n.rows) for n in tree.internal)


def test_ways_to_route_agree(train):
    schema = RecordSchema(("salary", "age", "loan"), ("car", "zip"), "f7", "rid")
    tree = grow_tree(train, schema, GeneralizedGain(0.5), "rescan", StopRule(min_rows=100, max_depth=4)).tree
    rows, _ = encode(train, schema, [0, 1])
    got = [{(r["row_id"], r["node_id"]) for r in route(rows, tree, how=how).select("row_id", "node_id").collect()} for how in ("case", "join", "arrow")]
    assert got[0] == got[1] == got[2]
    tops = [n.node_id for n in tree.below(0) if n.depth == 1]
    above = route(rows, tree, how="case").select("*").drop("node_id").withColumn("node_id", F.lit(tops[0]).cast("bigint"))
    down = [{(r["row_id"], r["node_id"]) for r in route(above, tree, tops, how).select("row_id", "node_id").collect()} for how in ("case", "join", "arrow")]
    assert down[0] == down[1] == down[2]


def test_mixed_schemas_search_in_the_jvm(train):
    """Ordered predictors go to value ranges, categories to the method; the tree is that of one worker."""
    schema, stop = RecordSchema(("salary", "age", "loan"), ("car", "zip"), "f7", "rid"), StopRule(min_rows=100, max_depth=3)
    trees = [grow_tree(train, schema, Gini(), s, stop, search_by=how).tree for s, how in (("sharded", None), ("rescan", None), ("rescan", "arrow"))]
    assert same_tree(trees[0], trees[1]) and same_tree(trees[0], trees[2])


def test_no_task_holds_a_list(train):
    from countgrove.baselines.attribute_list import attribute_list, list_splits

    rows = encode(train, generator_schema(7), [0, 1])[0].withColumn("node_id", F.lit(0).cast("bigint"))
    plan = list_splits(attribute_list(rows, "a0"), 0, 2)._jdf.queryExecution().optimizedPlan().toString()
    runs = [line for line in plan.splitlines() if "Window" in line and "RangeFrame" in line]
    assert runs and all("shard" in line for line in runs)


def test_costs(train):
    stop, schema = StopRule(min_rows=60, max_depth=4), generator_schema(7)
    n = train.count()
    rewrite = grow_tree(train, schema, Gini(), "rewrite", stop)
    for level, scans, read, written, _ in rewrite.ledger.by_level():
        live = sum(x.rows for x in rewrite.tree.nodes.values() if x.depth == level and stop.may_split(x))
        if level:
            above = sum(x.rows for x in rewrite.tree.nodes.values() if x.depth == level - 1 and stop.may_split(x)) if level > 1 else n
            assert (scans, read, written) == (2, above + live, live)
    rescan = grow_tree(train, schema, Gini(), "rescan", stop)
    assert [p.rows_read for p in rescan.ledger.passes] == [n] * rescan.ledger.scans and rescan.ledger.rows_written == 0
    plain, filled = (grow_tree(train, schema, Gini(), s, stop, int(1.7 * E0)).ledger for s in ("switchover", "prefill"))
    assert filled.saved_rows > 0
    with pytest.raises(BufferTooSmall):
        grow_tree(train, schema, Gini(), "rewrite", stop, E0 // 4)


@pytest.mark.parametrize("method", [InfoGain(), GainRatio(), GeneralizedGain(0.5), ChiSquareMerge(), FStatLinear(), UnbiasedTests(), Gini()])
def test_methods_scale_unchanged(train, method):
    schema = RecordSchema(("salary", "commission", "age", "loan"), ("elevel", "car"), "f7", "rid")
    rows, classes = encode(train, schema)
    stop = StopRule(min_rows=100, max_depth=2)
    assert same_tree(grow_tree(train, schema, method, "prefill", stop).tree, grow_local(rows.toPandas(), schema.attributes, classes, method, stop))


def test_small_families_end_in_memory(train, local):
    stop = StopRule(min_rows=60, max_depth=6)
    r = grow_tree(train, generator_schema(7), Gini(), "prefill", StopRule(60, 6, local_rows=2_000))
    assert same_tree(r.tree, local(stop))


@pytest.mark.parametrize("options", [{}, {"hash_rows": 2_000}, {"categorical_list": "separate", "fuse_histograms": False}])
def test_attribute_lists(train, options):
    schema = RecordSchema(("salary", "commission", "loan"), ("elevel", "car"), "f7", "rid")
    rows, classes = encode(train, schema)
    stop = StopRule(min_rows=60, max_depth=2)
    r = grow_attribute_list(train, schema, stop, **options)
    assert same_tree(r.tree, grow_local(rows.toPandas(), schema.attributes, classes, Gini(), stop))
    assert r.ledger.hash_rows > 0
    with pytest.raises(ValueError):
        grow_attribute_list(train, schema, stop, InfoGain())


@pytest.mark.parametrize("hash_rows", [None, 300])
def test_attribute_lists_by_blocks(train, monkeypatch, hash_rows):
    """Blocks of 1,000 rows, probes of fewer, categories too; no exchange carries a list."""
    from countgrove.baselines import block_lists

    monkeypatch.setattr(block_lists, "LIST_ROWS", 1_000)
    schema, stop = RecordSchema(("salary", "commission", "loan"), ("elevel", "car"), "f7", "rid"), StopRule(min_rows=60)
    rows, classes = encode(train, schema)
    r = block_lists.grow_block_lists(train, schema, stop, hash_rows=hash_rows)
    assert same_tree(r.tree, grow_local(rows.toPandas(), schema.attributes, classes, Gini(), stop))
    assert 0 < r.ledger.hash_rows <= (hash_rows or 1_000)
    with pytest.raises(ValueError):
        block_lists.grow_block_lists(train, schema, stop, InfoGain())


def test_list_queries_stay_within_blocks(spark, data, monkeypatch):
    """Also at the size whose generator repeats a row id."""
    from countgrove import catalog
    from countgrove.baselines import attribute_list

    monkeypatch.setattr(attribute_list, "divide", None)
    rows, classes = encode(generator_view(spark, data), generator_schema(7))
    pdf = rows.toPandas()
    for name, depth in (("tree_full_f7_attribute_list", None), ("tree_f7_attribute_list", 4)):
        tree = grow_local(pdf, generator_schema(7).attributes, classes, Gini(), StopRule(max(2, len(pdf) // 100), depth))
        got = [(r["node"], r["attr"], r["cut"], r["n_rows"]) for r in catalog.QUERIES[name](spark, data).collect()]
        assert sorted(got) == sorted((n.heap, tree.attributes[n.criterion.attr].name, n.criterion.cuts[0], n.rows) for n in tree.internal)


def test_other_baselines(train, local):
    schema = generator_schema(7)
    rows, _ = encode(train, schema)
    stop = StopRule(min_rows=300, max_depth=3)
    assert same_tree(grow_naive(train, schema, Gini(), StopRule(300, 1)).tree, local(StopRule(300, 1)))
    whole = accuracy(confusion(rows, local(stop)))
    for how in ("equal_width", "equal_depth", "entropy"):
        assert grow_discretized(train, schema, 16, how, stop=StopRule(300, 2)).tree.summary()["depth"] == 2
    assert accuracy(confusion(rows, grow_sampled(train, schema, 0.3, stop=stop).tree)) > whole - 0.1
    voted = vote(rows, grow_partitioned(train, schema, 3, Gini(), stop))
    assert voted.where("prediction = cls").count() > (whole - 0.1) * rows.count()
    model, ready = spark_ml_tree(train, schema, 3)
    assert model.transform(ready).where("prediction = cls").count() > (whole - 0.1) * rows.count()


def test_trees_kept_and_shown(spark, train, local, tmp_path):
    tree, schema = local(StopRule(min_rows=300)), generator_schema(7)
    rows, _ = encode(train, schema)
    assert same_tree(tree, Tree.from_json(tree.to_json()))
    save_tree(tree, spark, str(tmp_path / "tree"))
    assert same_tree(tree, load_tree(spark, str(tmp_path / "tree")))
    leaf = {n.node_id: n.rows for n in tree.leaves}
    for how in ("case", "arrow"):
        assert {r["node_id"]: r["count"] for r in route(rows, tree, how=how).groupBy("node_id").count().collect()} == leaf
    assert rules(tree, spark).agg(F.sum("support")).first()[0] == rows.count() == sum(leaf.values())
    said = train.select(F.expr(tree_to_sql(tree)).cast("int").alias("p"), "f7").where("p = f7").count()
    cells = confusion(rows, tree)
    assert said == round(accuracy(cells) * rows.count()) and class_measures(cells).count() == 2
    assert criterion_violations(rows, tree).count() == 0 and render(tree).startswith("[loan]")


def test_pruning(train, local):
    schema = generator_schema(7)
    rows, _ = encode(train.withColumn("f7", F.when(F.col("rid") % 13 == 0, 1 - F.col("f7")).otherwise(F.col("f7"))), schema)
    whole = local(StopRule(min_rows=10))
    for how, options in (("cost_complexity", {"alpha": 0.002}), ("pessimistic", {}), ("description_length", {}), ("reduced_error", {"held_out": rows})):
        cut = prune(whole, how, **options)
        assert cut.summary()["nodes"] < whole.summary()["nodes"]
        paths = {n.path: n for n in whole.below(0)}
        assert all(n.path in paths and (not n.children or n.criterion == paths[n.path].criterion) for n in cut.below(0))
    assert accuracy(confusion(rows, cut)) >= accuracy(confusion(rows, whole))


def test_states():
    tree = Tree((), [0, 1], [3, 3])
    with pytest.raises(ValueError):
        tree.transition(tree.root, NodeState.SEND)
    tree.transition(tree.root, NodeState.FILL)
    from countgrove.split import Criterion

    kids = tree.add_children(tree.root, Criterion(0, True, (1.0,)), [[3, 0], [0, 3]])
    tree.transition(kids[0], NodeState.WRITE)
    for k in kids:
        tree.transition(k, NodeState.DEAD)
    assert tree.root.state is NodeState.DEAD
    with pytest.raises(ValueError):
        tree.transition(kids[0], NodeState.FILL)


def test_odd_training_sets(spark):
    schema = RecordSchema(("v",), ("c",), "y")
    make = lambda rows: spark.createDataFrame(rows, "v double, c string, y int")
    for rows in ([], [(1.0, "a", 1)], [(1.0, "a", 1)] * 5, [(1.0, "a", 0), (1.0, "a", 1)]):
        for s in ("rescan", "rewrite", "prefill", "vertical"):
            assert grow_tree(make(rows), schema, Gini(), s).tree.summary()["nodes"] == 1
    nulls = make([(None, "a", 1), (1.0, None, 0), (2.0, "b", 0), (None, "b", 1)])
    tree = grow_tree(nulls, RecordSchema(("v",), ("c",), "y", nulls="branch"), Gini(), "rescan").tree
    assert tree.summary()["leaves"] == 2 and tree.root.criterion.cuts == (2.0,)


def test_generated_records(spark):
    df = synth_records(spark, 4_000, 3, 1, extra=2)
    assert synth_records(spark, 4_000, 3, 1, extra=2).exceptAll(df.repartition(3)).count() == 0
    tree = grow_tree(df, RecordSchema(tuple(NINE), (), "y", "rid"), Gini(), "rescan", StopRule(min_rows=40)).tree
    wide = grow_tree(df, RecordSchema((*NINE, "x0", "x1"), (), "y", "rid"), Gini(), "rescan", StopRule(min_rows=40)).tree
    assert same_tree(tree, wide) and tree.summary()["leaves"] == 3
