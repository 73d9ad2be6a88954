"""Queries of the tree engine by name, and the SQL that must give the same rows.

Every query is a callable of (spark, sf_dir). Trees stop at nodes of a hundredth of the rows; those with SQL at depth 4 too (less where stated),
as the recursive SQL is slow, while the tree_full_ queries grow the whole tree and have none: tests hold them against the in-memory grower.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .baselines import attribute_list as lists
from .baselines import others
from .baselines.block_lists import grow_block_lists
from .grow.engine import grow_tree
from .grow.local import StopRule, grow_on_driver
from .grow.search import purity_key, search
from .operators import counts as cc
from .operators import sizes as sz
from .plans import oracle as o
from .schema import RecordSchema, encode
from .sources import views as vw
from .sources.tables import Scratch, register_views, table
from .split import ChiSquareMerge, FStatLinear, GainRatio, GeneralizedGain, Gini, InfoGain, UnbiasedTests
from .tree import Tree, criterion_violations, family, nodes_frame, path_predicate, predict, route, splits_frame

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
DEPTH = 4
NINE = list(vw.NINE)


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def sql_query(name: str, spark_sql: str, sql: str | None = None) -> None:
    """A query whose Spark SQL and oracle are (nearly) the same text over the given tables."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        register_views(spark, sf_dir)
        return spark.sql(spark_sql)

    QUERIES[name] = run
    ORACLES[name] = sql or spark_sql


def generator(spark: SparkSession, sf_dir: str, function: int = 7, categorical: bool = False) -> tuple[DataFrame, RecordSchema]:
    return vw.generator_view(spark, sf_dir), vw.generator_schema(function, categorical)


def root_rows(spark: SparkSession, sf_dir: str, function: int = 7) -> tuple[DataFrame, RecordSchema]:
    train, schema = generator(spark, sf_dir, function)
    rows, _ = encode(train, schema, [0, 1])
    return rows.withColumn("node_id", F.lit(0).cast("bigint")), schema


def stop_rule(train: DataFrame, depth: int | None = DEPTH) -> StopRule:
    return StopRule(min_rows=max(2, train.count() // 100), max_depth=depth)


#: Values (rows times predictors) of a family that one worker finishes in memory, where a tree may be dozens of levels deep.
LOCAL_VALUES = 8_000_000


def whole_rule(train: DataFrame, predictors: int) -> StopRule:
    """Family size alone stops growth; families that fit a worker are finished there, so that a level costs no pass of its own."""
    return StopRule(min_rows=max(2, train.count() // 100), local_rows=LOCAL_VALUES // predictors)


# -- counts and sizes -----------------------------------------------------------------------------------------

G, D = vw.GENERATOR_SQL, vw.DOCUMENT_SQL
COUNTS = o.counts_sql(G, NINE, "f7")


@query("counts_single", "SELECT ov, n_0, n_1 FROM (" + COUNTS + ") c WHERE attr = 2")
def counts_single(spark, sf_dir):
    rows, schema = root_rows(spark, sf_dir)
    return cc.class_counts(rows, schema.attributes[2], 2).select("ov", "n_0", "n_1")


def _counts_root(plan: str):
    def run(spark, sf_dir):
        rows, schema = root_rows(spark, sf_dir)
        return cc.count_groups(rows, schema.attributes, 2, plan).select("attr", "ov", "n_0", "n_1")

    return run


for _plan, _name in (("stack", "counts_group_root"), ("explode", "counts_explode"), ("grouping_sets", "counts_grouping_sets"), ("union", "counts_union"), ("arrow", "counts_arrow")):
    query(_name, COUNTS)(_counts_root(_plan))


@query("counts_salted", COUNTS)
def counts_salted(spark, sf_dir):
    rows, schema = root_rows(spark, sf_dir)
    return cc.salted_count_groups(rows, schema.attributes, 2).select("attr", "ov", "n_0", "n_1")


@query("counts_group_level1", f"WITH base AS (SELECT rid, {', '.join(NINE)}, CAST(f7 AS BIGINT) AS y, CASE WHEN loan <= 250000 THEN 1 ELSE 2 END AS node_id FROM ({G}) q), cells AS (" + " UNION ALL ".join(f"SELECT node_id, {i} AS attr, CAST({p} AS DOUBLE) AS ov, y FROM base" for i, p in enumerate(NINE)) + ") SELECT CAST(node_id AS BIGINT) AS node_id, attr, ov, CAST(sum(1 - y) AS BIGINT) AS n_0, CAST(sum(y) AS BIGINT) AS n_1 FROM cells GROUP BY node_id, attr, ov")
def counts_group_level1(spark, sf_dir):
    rows, schema = root_rows(spark, sf_dir)
    halves = rows.withColumn("node_id", F.when(F.col("a8") <= 250000, 1).otherwise(2).cast("bigint"))
    return cc.count_groups(halves, schema.attributes, 2).select("node_id", "attr", "ov", "n_0", "n_1")


@query("counts_merge", COUNTS)
def counts_merge(spark, sf_dir):
    rows, schema = root_rows(spark, sf_dir)
    part = lambda k: cc.count_groups(rows.where(F.col("row_id") % 2 == k), schema.attributes, 2)
    return cc.merge_counts(part(0), part(1)).select("attr", "ov", "n_0", "n_1")


@query("counts_subtract", o.counts_sql(G + " WHERE age > 40", NINE, "f7"))
def counts_subtract(spark, sf_dir):
    rows, schema = root_rows(spark, sf_dir)
    whole, left = cc.count_groups(rows, schema.attributes, 2), cc.count_groups(rows.where("a2 <= 40"), schema.attributes, 2)
    return cc.subtract_counts(whole, left).select("attr", "ov", "n_0", "n_1")


SIZES = f"SELECT attr, count(*) AS entries, CAST(sum(CASE WHEN n_0 > 0 THEN 1 ELSE 0 END + CASE WHEN n_1 > 0 THEN 1 ELSE 0 END) AS BIGINT) AS cells, count(*) * 8 AS bytes FROM ({COUNTS}) c GROUP BY attr"


@query("group_sizes_root", SIZES)
def group_sizes_root(spark, sf_dir):
    rows, schema = root_rows(spark, sf_dir)
    return sz.group_sizes(cc.count_groups(rows, schema.attributes, 2), 2).drop("node_id")


@query("group_sizes_generator", "SELECT " + ", ".join(f"count(DISTINCT {p}) AS {p}" for p in NINE) + f" FROM ({G}) q")
def group_sizes_generator(spark, sf_dir):
    return vw.generator_view(spark, sf_dir).agg(*[F.count_distinct(p).alias(p) for p in NINE])


@query("size_estimate_children", f"WITH b AS ({o.best_cut_sql(G, NINE, 'f7')}), w AS (SELECT attr AS a, cut FROM b QUALIFY row_number() OVER (ORDER BY score_key DESC, attr) = 1), c AS ({COUNTS}) SELECT side, CAST(c.attr AS INTEGER) AS attr, CAST(CASE WHEN c.attr = w.a THEN sum(CASE WHEN (side = 0) = (c.ov <= w.cut) THEN 1 ELSE 0 END) ELSE count(*) END AS BIGINT) AS entries FROM c, w, (SELECT 0 AS side UNION ALL SELECT 1) s GROUP BY side, c.attr, w.a")
def size_estimate_children(spark, sf_dir):
    rows, schema = root_rows(spark, sf_dir)
    found = search(cc.count_groups(rows, schema.attributes, 2), schema.attributes, 2, Gini())[0]
    best = Gini().decide(found)
    kids = sz.estimate_child_sizes({c.attr: c.entries for c in found}, best.attr, best.child_values)
    return spark.createDataFrame([(i, a, n) for i, k in enumerate(kids) for a, n in k.items()], "side int, attr int, entries bigint")


@query("size_estimate_error", f"WITH c AS ({COUNTS}), base AS ({G}) " + " UNION ALL ".join(f"SELECT {i} AS attr, (SELECT count(*) FROM c WHERE attr = {i}) AS estimated, count(DISTINCT {p}) AS actual FROM base WHERE loan <= 250000" for i, p in enumerate(NINE)))
def size_estimate_error(spark, sf_dir):
    rows, schema = root_rows(spark, sf_dir)
    est = sz.group_sizes(cc.count_groups(rows, schema.attributes, 2), 2).select("attr", F.col("entries").alias("estimated"))
    true = sz.group_sizes(cc.count_groups(rows.where("a8 <= 250000"), schema.attributes, 2), 2).select("attr", F.col("entries").alias("actual"))
    return est.join(true, "attr")


@query("size_estimate_hll")
def size_estimate_hll(spark, sf_dir):
    rows, schema = root_rows(spark, sf_dir)
    return sz.distinct_estimates(rows, schema.attributes)


@query("size_estimate_sample")
def size_estimate_sample(spark, sf_dir):
    rows, schema = root_rows(spark, sf_dir)
    return sz.distinct_estimates(rows, schema.attributes, "sample", 0.2)


# -- split search ---------------------------------------------------------------------------------------------


def _best_cuts(how: str):
    def run(spark, sf_dir):
        rows, schema = root_rows(spark, sf_dir)
        found = search(cc.count_groups(rows, schema.attributes, 2), schema.attributes, 2, Gini(), how)[0]
        return spark.createDataFrame([(c.attr, c.cuts[0], c.key, sum(c.children[0])) for c in found if c.splits], "attr int, cut double, score_key bigint, n_left bigint")

    return run


BEST = o.best_cut_sql(G, NINE, "f7")
for _how, _name in (("window", "best_split_gini_root"), ("sharded", "best_split_gini_sharded"), ("arrow", "best_split_gini_arrow")):
    query(_name, BEST)(_best_cuts(_how))

_H = lambda a, b: f"(CASE WHEN {a} > 0 THEN -CAST({a} AS DOUBLE) / ({a} + {b}) * ln(CAST({a} AS DOUBLE) / ({a} + {b})) / ln(2.0) ELSE 0 END + CASE WHEN {b} > 0 THEN -CAST({b} AS DOUBLE) / ({a} + {b}) * ln(CAST({b} AS DOUBLE) / ({a} + {b})) / ln(2.0) ELSE 0 END)"
_CATS = ["elevel", "car", "zip"]
_CAT_CELLS = f"WITH base AS ({G}), cells AS (" + " UNION ALL ".join(f"SELECT {i} AS attr, CAST({c} AS VARCHAR) AS v, CAST(f7 AS BIGINT) AS y FROM base" for i, c in enumerate(_CATS)) + "), c AS (SELECT attr, v, count(*) AS n, CAST(sum(y) AS BIGINT) AS n1 FROM cells GROUP BY attr, v), t AS (SELECT attr, CAST(sum(n) AS BIGINT) AS tn, CAST(sum(n1) AS BIGINT) AS t1 FROM c GROUP BY attr)"
_GAIN = f"{_H('t1', '(tn - t1)')} - sum(n * {_H('n1', '(n - n1)')}) / tn"


def _category_rows(spark, sf_dir):
    train = vw.generator_view(spark, sf_dir)
    schema = RecordSchema((), tuple(_CATS), "f7", "rid")
    return encode(train, schema, [0, 1])[0].withColumn("node_id", F.lit(0).cast("bigint")), schema


@query("best_split_entropy_root", _CAT_CELLS + f" SELECT c.attr, CAST(count(*) AS BIGINT) AS branches, round({_GAIN}, 9) AS gain FROM c JOIN t ON t.attr = c.attr GROUP BY c.attr, tn, t1")
def best_split_entropy_root(spark, sf_dir):
    rows, schema = _category_rows(spark, sf_dir)
    found = search(cc.count_groups(rows, schema.attributes, 2), schema.attributes, 2, InfoGain())[0]
    return spark.createDataFrame([(c.attr, len(c.groups), round(c.aux[0], 9)) for c in found], "attr int, branches bigint, gain double")


@query("best_split_gain_ratio_root", _CAT_CELLS + f" SELECT c.attr, round(({_GAIN}) / (sum(-CAST(n AS DOUBLE) / tn * ln(CAST(n AS DOUBLE) / tn)) / ln(2.0)), 9) AS ratio FROM c JOIN t ON t.attr = c.attr GROUP BY c.attr, tn, t1")
def best_split_gain_ratio_root(spark, sf_dir):
    rows, schema = _category_rows(spark, sf_dir)
    found = search(cc.count_groups(rows, schema.attributes, 2), schema.attributes, 2, GainRatio())[0]
    return spark.createDataFrame([(c.attr, round(c.aux[0] / c.aux[1], 9)) for c in found if c.aux[1] > 0], "attr int, ratio double")


@query("best_split_gid_root", _CAT_CELLS + f", e AS (SELECT c.attr, v, {_H('t1', '(tn - t1)')} - (n * {_H('n1', '(n - n1)')} + (tn - n) * {_H('(t1 - n1)', '(tn - n - t1 + n1)')}) / tn AS g FROM c JOIN t ON t.attr = c.attr), own AS (SELECT attr, count(*) AS held, sum(CASE WHEN floor(g * 1e9 + 0.5) >= floor(0.5 * m * 1e9 + 0.5) THEN 1 ELSE 0 END) AS branches FROM (SELECT attr, g, max(g) OVER (PARTITION BY attr) AS m FROM e) x GROUP BY attr) SELECT attr, CAST(branches + CASE WHEN branches < held THEN 1 ELSE 0 END AS BIGINT) AS branches FROM own")
def best_split_gid_root(spark, sf_dir):
    """Values of enough gain have a branch each, the others share one."""
    rows, schema = _category_rows(spark, sf_dir)
    found = search(cc.count_groups(rows, schema.attributes, 2), schema.attributes, 2, GeneralizedGain(0.5))[0]
    return spark.createDataFrame([(c.attr, len(c.groups)) for c in found], "attr int, branches bigint")


@query("split_chi2_root", _CAT_CELLS + " SELECT c.attr, round(sum((n1 - CAST(n AS DOUBLE) * t1 / tn) * (n1 - CAST(n AS DOUBLE) * t1 / tn) / (CAST(n AS DOUBLE) * t1 / tn) + ((n - n1) - CAST(n AS DOUBLE) * (tn - t1) / tn) * ((n - n1) - CAST(n AS DOUBLE) * (tn - t1) / tn) / (CAST(n AS DOUBLE) * (tn - t1) / tn)), 6) AS chi2, CAST(count(*) - 1 AS BIGINT) AS df FROM c JOIN t ON t.attr = c.attr GROUP BY c.attr")
def split_chi2_root(spark, sf_dir):
    """The chi-square method with nothing merged."""
    rows, schema = _category_rows(spark, sf_dir)
    found = search(cc.count_groups(rows, schema.attributes, 2), schema.attributes, 2, ChiSquareMerge(1.0, 1.0))[0]
    return spark.createDataFrame([(c.attr, round(c.aux[0], 6), len(c.groups) - 1) for c in found], "attr int, chi2 double, df bigint")


_ORD = ["salary", "age", "loan"]
_ORD_CELLS = f"WITH base AS ({G}), cells AS (" + " UNION ALL ".join(f"SELECT {i} AS attr, CAST({c} AS DOUBLE) AS v, f7 AS y FROM base" for i, c in enumerate(_ORD)) + ")"
_F = "(sum(s * s / n) - sum(s) * sum(s) / sum(n)) / (count(*) - 1) / (sum(q - s * s / n) / (sum(n) - count(*)))"


def _ordered_found(spark, sf_dir, method):
    train = vw.generator_view(spark, sf_dir)
    schema = RecordSchema(tuple(_ORD), (), "f7", "rid")
    rows = encode(train, schema, [0, 1])[0].withColumn("node_id", F.lit(0).cast("bigint"))
    return search(cc.count_groups(rows, schema.attributes, 2), schema.attributes, 2, method)[0]


@query("split_fstat_root", _ORD_CELLS + f", p AS (SELECT attr, y, count(*) AS n, sum(v) AS s, sum(v * v) AS q FROM cells GROUP BY attr, y) SELECT attr, round({_F}, 4) AS f FROM p GROUP BY attr")
def split_fstat_root(spark, sf_dir):
    found = _ordered_found(spark, sf_dir, FStatLinear())
    return spark.createDataFrame([(c.attr, round(c.aux[0], 4)) for c in found], "attr int, f double")


@query("split_levene_root", _ORD_CELLS + f", m AS (SELECT attr, y, sum(v) / count(*) AS mean FROM cells GROUP BY attr, y), d AS (SELECT c.attr, c.y, abs(c.v - m.mean) AS v FROM cells c JOIN m ON m.attr = c.attr AND m.y = c.y), p AS (SELECT attr, y, count(*) AS n, sum(v) AS s, sum(v * v) AS q FROM d GROUP BY attr, y) SELECT attr, round({_F}, 3) AS f FROM p GROUP BY attr")
def split_levene_root(spark, sf_dir):
    found = _ordered_found(spark, sf_dir, UnbiasedTests())
    return spark.createDataFrame([(c.attr, round(c.aux[2], 3)) for c in found], "attr int, f double")


@query("subset_split_two_class", _CAT_CELLS + f", r AS (SELECT c.attr, sum(n) OVER w AS l, sum(n1) OVER w AS l1, tn AS t, t1 FROM c JOIN t ON t.attr = c.attr WINDOW w AS (PARTITION BY c.attr ORDER BY CAST(n1 AS DOUBLE) / n, v ROWS UNBOUNDED PRECEDING)) SELECT attr, max({o.key_of('l1', '(l - l1)', 't1', '(t - t1)')}) AS score_key FROM r WHERE l < t GROUP BY attr")
def subset_split_two_class(spark, sf_dir):
    rows, schema = _category_rows(spark, sf_dir)
    found = search(cc.count_groups(rows, schema.attributes, 2), schema.attributes, 2, Gini("ordered"))[0]
    return spark.createDataFrame([(c.attr, c.key) for c in found], "attr int, score_key bigint")


@query("subset_split_single", _CAT_CELLS + f" SELECT c.attr, max({o.key_of('n1', '(n - n1)', 't1', '(tn - t1)')}) AS score_key FROM c JOIN t ON t.attr = c.attr GROUP BY c.attr")
def subset_split_single(spark, sf_dir):
    rows, schema = _category_rows(spark, sf_dir)
    found = search(cc.count_groups(rows, schema.attributes, 2), schema.attributes, 2, Gini("single"))[0]
    return spark.createDataFrame([(c.attr, c.key) for c in found], "attr int, score_key bigint")


# -- whole trees ----------------------------------------------------------------------------------------------


def root_entries(train: DataFrame, schema: RecordSchema) -> int:
    r = train.agg(*[F.approx_count_distinct(n, 0.01).alias(n) for n in schema.ordered]).first()
    return sum(r.asDict().values())


@contextmanager
def written(train: DataFrame, schema: RecordSchema) -> Iterator[DataFrame]:
    """The training columns, computed once and read back from a scratch table."""
    store = Scratch(train.sparkSession)
    try:
        yield store.write(train.select(schema.row_id, *schema.ordered, *schema.categorical, schema.label), "train")
    finally:
        store.clear()


def _tree(function: int, strategy: str, depth: int | None = DEPTH):
    def run(spark, sf_dir):
        train, schema = generator(spark, sf_dir, function)
        if depth is None and (strategy == "rescan" or strategy == "vertical" and function == 7):  # dozens of scans: of coded blocks
            share = {"rescan": 1.5, "vertical": 0.6}[strategy]
            with written(train, schema) as rows:
                return splits_frame(grow_tree(rows, schema, Gini(), strategy, stop_rule(rows, depth), int(root_entries(rows, schema) * share), coded=True).tree, spark)
        train = train.repartition(spark.sparkContext.defaultParallelism).persist()
        try:
            whole = root_entries(train, schema)
            share = {"switchover": 1.7, "prefill": 1.7, "rescan": 1.5, "vertical": 0.6}.get(strategy)
            buffer = int(whole * share) if share else None
            tree = grow_tree(train, schema, Gini(), strategy, stop_rule(train, depth), buffer).tree
            return splits_frame(tree, spark)
        finally:
            train.unpersist()

    return run


for _f in (1, 7):
    for _s in ("rewrite", "rescan", "switchover", "prefill", "vertical", "sharded"):
        query(f"tree_f{_f}_{_s}", o.tree_sql(G, NINE, f"f{_f}", DEPTH))(_tree(_f, _s))
        query(f"tree_full_f{_f}_{_s}")(_tree(_f, _s, None))


def _tree_lists(function: int, depth: int | None):
    def run(spark, sf_dir):
        train, schema = generator(spark, sf_dir, function)
        if function == 7:
            with written(train, schema) as rows:
                return splits_frame(grow_block_lists(rows, schema, stop_rule(rows, depth)).tree, spark)
        return splits_frame(lists.grow_attribute_list(train, schema, stop_rule(train, depth)).tree, spark)

    return run


query("tree_f1_attribute_list", o.tree_sql(G, NINE, "f1", DEPTH))(_tree_lists(1, DEPTH))
query("tree_f7_attribute_list", o.tree_sql(G, NINE, "f7", DEPTH))(_tree_lists(7, DEPTH))
query("tree_full_f1_attribute_list")(_tree_lists(1, None))
query("tree_full_f7_attribute_list")(_tree_lists(7, None))


@query("tree_f7_naive", o.tree_sql(G, NINE, "f7", 1))
def tree_f7_naive(spark, sf_dir):
    train, schema = generator(spark, sf_dir)
    return splits_frame(others.grow_naive(train, schema, Gini(), stop_rule(train, 1)).tree, spark)


@query("tree_full_f7_naive")
def tree_full_f7_naive(spark, sf_dir):
    train, schema = generator(spark, sf_dir)
    with written(train, schema) as rows:  # hundreds of scans: of coded blocks
        return splits_frame(others.grow_naive(rows, schema, Gini(), stop_rule(rows, None), coded=True).tree, spark)


@query("tree_f7_local", o.tree_sql(G, NINE, "f7", DEPTH))
def tree_f7_local(spark, sf_dir):
    train, schema = generator(spark, sf_dir)
    rows, classes = encode(train, schema)
    return splits_frame(grow_on_driver(rows, schema.attributes, classes, Gini(), stop_rule(train)), spark)


@query("tree_f7_local_finish", o.tree_sql(G, NINE, "f7", DEPTH))
def tree_f7_local_finish(spark, sf_dir):
    train, schema = generator(spark, sf_dir)
    n = train.count()
    return splits_frame(grow_tree(train, schema, Gini(), "prefill", StopRule(max(2, n // 100), DEPTH, local_rows=n // 2), coded=True).tree, spark)


def _view_tree(name: str, predictors: tuple[str, ...], label: str, depth: int = 3):
    def run(spark, sf_dir, limit=depth):
        train = vw.view(spark, sf_dir, name)
        stop = stop_rule(train, limit) if limit else whole_rule(train, len(predictors))
        return splits_frame(grow_tree(train, RecordSchema(predictors, (), label, "rid"), Gini(), "prefill", stop).tree, spark, deep=not limit)

    query_name = {"document": f"tree_docs_{label}", "event": "tree_events", "turn": "tree_turns", "star": "tree_noise", "page": "tree_pages"}[name]
    query(query_name, o.tree_sql(vw.VIEWS[name], list(predictors), label, depth))(run)
    query(query_name.replace("tree_", "tree_full_", 1))(lambda spark, sf_dir: run(spark, sf_dir, None))


_view_tree("document", ("chars", "blanks", "shouts", "bars", "marks"), "quality")
_view_tree("document", ("chars", "blanks", "shouts", "bars", "marks"), "toxic")
_view_tree("event", ("value", "cohort", "turn"), "y", 2)
_view_tree("turn", ("chars", "turn", "questions"), "y", 3)
_view_tree("star", ("quantity", "discount", "tax", "p_size"), "y", 2)
_view_tree("page", ("chars", "paragraphs", "slashes"), "y", 2)
_VEC = ", ".join(f"CAST(embedding[{i + 1}] AS DOUBLE) AS e_{i}" for i in range(16))


@query("tree_vectors", o.tree_sql(f"SELECT vec_id AS rid, {_VEC}, CASE WHEN label = 0 THEN 1 ELSE 0 END AS y FROM embeddings", [f"e_{i}" for i in range(16)], "y", 2))
def tree_vectors(spark, sf_dir):
    train = vw.vector_view(spark, sf_dir, 16)
    return splits_frame(grow_tree(train, RecordSchema(tuple(f"e_{i}" for i in range(16)), (), "y", "rid"), Gini(), "prefill", stop_rule(train, 2)).tree, spark)


@query("tree_full_vectors")
def tree_full_vectors(spark, sf_dir):
    """All 64 dimensions."""
    train = vw.vector_view(spark, sf_dir)
    return splits_frame(grow_tree(train, RecordSchema(tuple(f"e_{i}" for i in range(64)), (), "y", "rid"), Gini(), "prefill", whole_rule(train, 64)).tree, spark, deep=True)


_ROLES = ("chars", "turn", "questions")
_TURN_ROLES = "SELECT conv_id * 1000 + turn AS rid, CAST(length(text) AS BIGINT) AS chars, turn, CAST(length(text) - length(replace(text, '?', '')) AS BIGINT) AS questions, CAST(dense_rank() OVER (ORDER BY role) - 1 AS INTEGER) AS y FROM conversations"


@query("tree_turns_roles", o.tree_many_sql(_TURN_ROLES, list(_ROLES), "y", 3, 3))
def tree_turns_roles(spark, sf_dir):
    """All three roles as classes."""
    register_views(spark, sf_dir)
    train = spark.sql(_TURN_ROLES)
    return splits_frame(grow_tree(train, RecordSchema(_ROLES, (), "y", "rid"), Gini(), "prefill", stop_rule(train, 3)).tree, spark)


_ALL_DIMS = [f"e_{i}" for i in range(64)]


@query("tree_vectors_classes", o.tree_many_sql("SELECT vec_id AS rid, " + ", ".join(f"CAST(embedding[{i + 1}] AS DOUBLE) AS e_{i}" for i in range(64)) + ", label AS y FROM embeddings", _ALL_DIMS, "y", 10, 3))
def tree_vectors_classes(spark, sf_dir):
    """All 64 dimensions, all ten classes."""
    train = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("rid"), *[F.col("embedding")[i].cast("double").alias(f"e_{i}") for i in range(64)], F.col("label").alias("y"))
    return splits_frame(grow_tree(train, RecordSchema(tuple(_ALL_DIMS), (), "y", "rid"), Gini(), "prefill", stop_rule(train, 3)).tree, spark)


@query("tree_vectors_classes_sharded", ORACLES["tree_vectors_classes"])
def tree_vectors_classes_sharded(spark, sf_dir):
    train = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("rid"), *[F.col("embedding")[i].cast("double").alias(f"e_{i}") for i in range(64)], F.col("label").alias("y"))
    return splits_frame(grow_tree(train, RecordSchema(tuple(_ALL_DIMS), (), "y", "rid"), Gini(), "sharded", stop_rule(train, 3)).tree, spark)


def _method_tree(method, ordered=("salary", "commission", "age"), loose=("elevel", "car", "zip"), depth: int = 2):
    def run(spark, sf_dir):
        train, schema = vw.generator_view(spark, sf_dir), RecordSchema(ordered, loose, "f7", "rid")
        if depth is None:
            with written(train, schema) as rows:
                tree = grow_tree(rows, schema, method, "rescan", stop_rule(rows, depth), coded=True).tree
        else:
            tree = grow_tree(train, schema, method, "rescan", stop_rule(train, depth)).tree
        return nodes_frame(tree, spark).drop("edges")

    return run


def _more_methods() -> None:
    for name, method in (("entropy_multiway", InfoGain()), ("gain_ratio", GainRatio()), ("generalized_gain", GeneralizedGain(0.5)), ("chi_square_merge", ChiSquareMerge()), ("f_stat_linear", FStatLinear()), ("unbiased_tests", UnbiasedTests()), ("gini_subsets", Gini())):
        query(f"tree_{name}")(_method_tree(method))
        query(f"tree_full_{name}")(_method_tree(method, depth=None))


_more_methods()

# equal-width bins of every ordered predictor, then the same tree growth over bin numbers
_BINNED = "SELECT rid, " + ", ".join(f"CAST(least(31, floor((CAST({p} AS DOUBLE) - min({p}) OVER ()) * 32 / CASE WHEN max({p}) OVER () = min({p}) OVER () THEN 1 ELSE CAST(max({p}) OVER () AS DOUBLE) - min({p}) OVER () END)) AS BIGINT) AS {p}" for p in NINE) + f", f7 FROM ({G}) g2"


@query("tree_discretized", o.tree_sql(_BINNED, NINE, "f7", 3))
def tree_discretized(spark, sf_dir):
    train, schema = generator(spark, sf_dir)
    return splits_frame(others.grow_discretized(train, schema, 32, "equal_width", strategy="rescan", stop=stop_rule(train, 3)).tree, spark)


@query("tree_sampled")
def tree_sampled(spark, sf_dir):
    train, schema = generator(spark, sf_dir)
    return splits_frame(others.grow_sampled(train, schema, 0.25, stop=stop_rule(train, 3)).tree, spark)


@query("trees_partitioned")
def trees_partitioned(spark, sf_dir):
    train, schema = generator(spark, sf_dir)
    rows, classes = encode(train, schema, [0, 1])
    trees = others.grow_partitioned(train, schema, 4, Gini(), stop_rule(train), classes)
    return others.vote(rows, trees).groupBy("cls", "prediction").agg(F.count("*").alias("n"))


# -- scoring, rules, partitions -------------------------------------------------------------------------------


def f7_tree(spark: SparkSession, sf_dir: str, depth: int = 3) -> tuple[Tree, DataFrame, RecordSchema]:
    train, schema = generator(spark, sf_dir)
    rows, _ = encode(train, schema, [0, 1])
    return grow_tree(train, schema, Gini(), "prefill", stop_rule(train, depth)).tree, rows, schema


_LEAFED = o.leaf_rows_sql(G, NINE, "f7", 3)
_MAJOR = ", lm AS (SELECT node, count(*) AS n, CAST(sum(y) AS BIGINT) AS n1, CASE WHEN sum(y) > count(*) - sum(y) THEN 1 ELSE 0 END AS prediction FROM leafed GROUP BY node)"


@query("predict_f7", _LEAFED + _MAJOR + " SELECT rid AS row_id, prediction, round(CAST(greatest(n1, n - n1) AS DOUBLE) / n, 9) AS confidence FROM leafed JOIN lm ON lm.node = leafed.node")
def predict_f7(spark, sf_dir):
    tree, rows, _ = f7_tree(spark, sf_dir)
    return predict(rows, tree).select("row_id", "prediction", F.round("confidence", 9).alias("confidence"))


@query("predict_arrow_f7", ORACLES["predict_f7"].replace(", round(CAST(greatest(n1, n - n1) AS DOUBLE) / n, 9) AS confidence", ""))
def predict_arrow_f7(spark, sf_dir):
    tree, rows, _ = f7_tree(spark, sf_dir)
    leaf = spark.createDataFrame([(n.node_id, n.majority) for n in tree.leaves], "node_id bigint, prediction int")
    return route(rows, tree, how="arrow").join(F.broadcast(leaf), "node_id").select("row_id", "prediction")


@query("confusion_f7", _LEAFED + _MAJOR + " SELECT CAST(y AS INTEGER) AS actual, prediction AS predicted, count(*) AS n FROM leafed JOIN lm ON lm.node = leafed.node GROUP BY y, prediction")
def confusion_f7(spark, sf_dir):
    from .evaluate import confusion

    tree, rows, _ = f7_tree(spark, sf_dir)
    return confusion(rows, tree)


@query("rules_f7", _LEAFED + " SELECT node, count(*) AS support, CAST(least(sum(y), count(*) - sum(y)) AS BIGINT) AS errors FROM leafed GROUP BY node")
def rules_f7(spark, sf_dir):
    tree, _, _ = f7_tree(spark, sf_dir)
    return spark.createDataFrame([(n.heap, n.rows, n.rows - n.totals[n.majority]) for n in tree.leaves], "node bigint, support bigint, errors bigint")


@query("rules_as_predicates", _LEAFED + " SELECT node, count(*) AS support FROM leafed GROUP BY node")
def rules_as_predicates(spark, sf_dir):
    tree, rows, _ = f7_tree(spark, sf_dir)
    marked = F.coalesce(*[F.when(F.expr(path_predicate(tree, n.node_id)), F.lit(n.heap).cast("bigint")) for n in tree.leaves])
    return rows.groupBy(marked.alias("node")).agg(F.count("*").alias("support"))


@query("family_of_leaf", _LEAFED + ", first AS (SELECT min(node) AS node FROM leafed) SELECT rid AS row_id FROM leafed WHERE node = (SELECT node FROM first)")
def family_of_leaf(spark, sf_dir):
    tree, rows, _ = f7_tree(spark, sf_dir)
    return family(rows, tree, min(tree.leaves, key=lambda n: n.heap).node_id).select("row_id")


@query("criterion_cover_violations", "SELECT CAST(0 AS BIGINT) AS node_id, CAST(0 AS BIGINT) AS n_rows WHERE 1 = 0")
def criterion_cover_violations(spark, sf_dir):
    tree, rows, _ = f7_tree(spark, sf_dir)
    return criterion_violations(rows, tree)


@query("partition_conservation", f"SELECT count(*) AS n_rows, CAST(sum(f7) AS BIGINT) AS n_ones FROM ({G}) q")
def partition_conservation(spark, sf_dir):
    from .sources.tables import Scratch, write_partitions

    tree, rows, _ = f7_tree(spark, sf_dir)
    return write_partitions(route(rows, tree), Scratch(spark), "conserved").agg(F.count("*").alias("n_rows"), F.sum("cls").alias("n_ones"))


@query("holdout_counts", _LEAFED + " SELECT node, CAST(y AS INTEGER) AS cls, count(*) AS n FROM leafed WHERE rid % 5 = 0 GROUP BY node, y")
def holdout(spark, sf_dir):
    from .prune import holdout_counts

    tree, rows, _ = f7_tree(spark, sf_dir)
    heap = spark.createDataFrame([(n.node_id, n.heap) for n in tree.leaves], "node_id bigint, node bigint")
    return holdout_counts(rows.where("row_id % 5 = 0"), tree).join(F.broadcast(heap), "node_id").select("node", "cls", "n")


@query("pruned_f7")
def pruned_f7(spark, sf_dir):
    from .prune import prune

    tree, rows, _ = f7_tree(spark, sf_dir, 4)
    ways = {"cost_complexity": {"alpha": 0.002}, "pessimistic": {}, "description_length": {}, "reduced_error": {"held_out": rows.where("row_id % 5 = 0")}}
    return spark.createDataFrame([(how, *map(prune(tree, how, **kw).summary().get, ("nodes", "leaves", "depth"))) for how, kw in ways.items()], "how string, nodes bigint, leaves bigint, depth bigint")


# -- strategy internals and costs -----------------------------------------------------------------------------


@query("prefill_candidates", o.tree_ctes(G, NINE, "f7", 2) + ", k AS (SELECT node, count(*) AS benefit FROM grown WHERE depth = 2 GROUP BY node) SELECT node, benefit, CAST(row_number() OVER (ORDER BY benefit DESC, node) AS INTEGER) AS place FROM k")
def prefill_candidates(spark, sf_dir):
    tree, rows, _ = f7_tree(spark, sf_dir, 2)
    kids = [(n.heap, n.rows) for n in tree.below(0) if n.depth == 2]
    return spark.createDataFrame(kids, "node bigint, benefit bigint").withColumn("place", F.row_number().over(Window.orderBy(F.desc("benefit"), "node")))


def _growth(spark, sf_dir, strategy: str, share: float | None, depth: int = DEPTH, **options):
    train, schema = generator(spark, sf_dir)
    train = train.repartition(spark.sparkContext.defaultParallelism).persist()
    try:
        buffer = int(root_entries(train, schema) * share) if share else None
        return grow_tree(train, schema, Gini(), strategy, stop_rule(train, depth), buffer, **options)
    finally:
        train.unpersist()


# rewriting reads and writes the families of the nodes that may be split: those of a level are read to be divided, written, and read to be counted
_LIVE = o.tree_ctes(G, NINE, "f7", DEPTH) + f", nodes AS (SELECT depth, node, count(*) AS t, sum(y) AS t1 FROM grown GROUP BY depth, node), live AS (SELECT depth, CAST(sum(t) AS BIGINT) AS held FROM nodes WHERE depth BETWEEN 1 AND {DEPTH - 1} AND t >= greatest(2, (SELECT m FROM least)) AND t1 > 0 AND t1 < t GROUP BY depth), steps AS (SELECT depth, held, coalesce(lag(held) OVER (ORDER BY depth), (SELECT count(*) FROM base)) AS above FROM live)"
_PAGES = lambda rows: f"CAST(ceil({rows} * {8 * (len(NINE) + 1)} / 32768.0) AS BIGINT)"


@query("pages_by_level_f7", _LIVE + f" SELECT 'rewrite' AS strategy, 0 AS level, CAST(1 AS BIGINT) AS scans, count(*) AS rows_read, CAST(0 AS BIGINT) AS rows_written, {_PAGES('count(*)')} AS pages FROM base UNION ALL SELECT 'rewrite', depth, CAST(2 AS BIGINT), CAST(above + held AS BIGINT), held, {_PAGES('above')} + 2 * {_PAGES('held')} FROM steps")
def pages_by_level_f7(spark, sf_dir):
    return _growth(spark, sf_dir, "rewrite", None).ledger.frame(spark)


@query("rows_by_level_rescan_f7", _LIVE + " SELECT CAST(0 AS INTEGER) AS level, CAST(1 AS BIGINT) AS scans, count(*) AS rows_read FROM base UNION ALL SELECT depth, CAST(1 AS BIGINT), (SELECT count(*) FROM base) FROM steps")
def rows_by_level_rescan_f7(spark, sf_dir):
    """Without a buffer each level is one scan of the base."""
    return _growth(spark, sf_dir, "rescan", None).ledger.frame(spark).select("level", "scans", "rows_read")


# nodes at depth two with their rows and the entries of their count groups
_ITEMS = o.tree_ctes(G, NINE, "f7", 2) + ", held AS (SELECT g.node, g.rid FROM grown g WHERE g.depth = 2), sized AS (SELECT node, CAST(sum(d) AS BIGINT) AS entries FROM (SELECT h.node, c.attr, count(DISTINCT c.v) AS d FROM held h JOIN cells c ON c.rid = h.rid GROUP BY h.node, c.attr) x GROUP BY node), items AS (SELECT h.node, count(*) AS n, any_value(z.entries) AS entries FROM held h JOIN sized z ON z.node = h.node GROUP BY h.node), room AS (SELECT CAST(sum(entries) AS BIGINT) // 2 AS capacity FROM items)"


def depth_two_items(spark, sf_dir) -> list[tuple[int, int, int]]:
    tree, rows, schema = f7_tree(spark, sf_dir, 2)
    names = {n.node_id: (n.heap, n.rows) for n in tree.below(0) if n.depth == 2}
    routed = route(rows, tree).where(F.col("node_id").isin(list(names)))
    entries: dict[int, int] = {}
    for r in sz.group_sizes(cc.count_groups(routed, schema.attributes, 2), 2).collect():
        entries[r["node_id"]] = entries.get(r["node_id"], 0) + r["entries"]
    return [(*names[k], e) for k, e in entries.items()]


@query("prefill_choice", _ITEMS + ", fits AS (SELECT *, row_number() OVER (ORDER BY -CAST(n AS DOUBLE) / entries, node) AS k FROM items, room WHERE entries <= capacity), walk AS (SELECT CAST(0 AS BIGINT) AS k, (SELECT capacity FROM room) AS spare, CAST(0 AS BIGINT) AS node, CAST(0 AS BIGINT) AS saved UNION ALL SELECT f.k, CASE WHEN f.entries <= w.spare THEN w.spare - f.entries ELSE w.spare END, CASE WHEN f.entries <= w.spare THEN f.node ELSE 0 END, CASE WHEN f.entries <= w.spare THEN f.n ELSE 0 END FROM walk w JOIN fits f ON f.k = w.k + 1), single AS (SELECT node, n FROM fits ORDER BY n DESC, node LIMIT 1) SELECT node FROM walk WHERE node > 0 AND (SELECT sum(saved) FROM walk) >= (SELECT n FROM single) UNION ALL SELECT node FROM single WHERE n > (SELECT sum(saved) FROM walk)")
def prefill_choice(spark, sf_dir):
    """Which of the nodes at depth two are filled along with the write, when half of their entries fit."""
    items = depth_two_items(spark, sf_dir)
    chosen = sz.choose_prefill(items, sum(e for _, _, e in items) // 2)
    return spark.createDataFrame([(k,) for k in sorted(chosen)], "node bigint")


@query("rescan_groups", _ITEMS + ", ranked AS (SELECT node, entries, row_number() OVER (ORDER BY entries DESC, node) AS k FROM items), walk AS (SELECT CAST(0 AS BIGINT) AS k, CAST([] AS BIGINT[]) AS rooms, CAST(0 AS BIGINT) AS node, CAST(0 AS BIGINT) AS grp UNION ALL SELECT k, CASE WHEN spot > len(rooms) THEN list_append(rooms, capacity - entries) ELSE list_concat(list_append(rooms[:spot - 1], rooms[spot] - entries), rooms[spot + 1:]) END, node, CAST(spot AS BIGINT) FROM (SELECT r.k, r.node, r.entries, w.rooms, (SELECT capacity FROM room) AS capacity, coalesce(nullif(list_position(list_transform(w.rooms, lambda x: x >= r.entries), true), 0), len(w.rooms) + 1) AS spot FROM walk w JOIN ranked r ON r.k = w.k + 1) step) SELECT node, grp AS scan FROM walk WHERE node > 0")
def rescan_groups(spark, sf_dir):
    """Which nodes at depth two share a scan, when half of their entries fit."""
    items = depth_two_items(spark, sf_dir)
    groups = sz.pack_nodes({k: e for k, _, e in items}, sum(e for _, _, e in items) // 2)
    return spark.createDataFrame([(k, i + 1) for i, g in enumerate(groups) for k in g], "node bigint, scan bigint")


@query("rows_read_by_strategy")
def rows_read_by_strategy(spark, sf_dir):
    out = []
    for s, share in (("rescan", 1.5), ("rewrite", None), ("switchover", 1.7), ("prefill", 1.7), ("vertical", 0.6)):
        g = _growth(spark, sf_dir, s, share, 3).ledger
        out.append((s, g.scans, g.rows_read, g.rows_written, g.pages(), g.peak_entries, g.saved_rows))
    return spark.createDataFrame(out, "strategy string, scans bigint, rows_read bigint, rows_written bigint, pages bigint, peak_entries bigint, saved_rows bigint")


@query("vertical_spill_counts", f"SELECT CAST(hvalue AS DOUBLE) AS ov, CAST(sum(1 - f7) AS BIGINT) AS n_0, CAST(sum(f7) AS BIGINT) AS n_1 FROM ({G}) q GROUP BY hvalue")
def vertical_spill_counts(spark, sf_dir):
    from .sources.tables import Scratch, write_spill

    rows, schema = root_rows(spark, sf_dir)
    a = next(a for a in schema.attributes if a.name == "hvalue")
    return cc.class_counts(write_spill(rows, Scratch(spark), [a.column]), a, 2).select("ov", "n_0", "n_1")


@query("attr_list_salary", f"SELECT rid AS row_id, CAST(salary AS DOUBLE) AS v, f7 AS cls FROM ({G}) q")
def attr_list_salary(spark, sf_dir):
    rows, _ = root_rows(spark, sf_dir)
    return lists.attribute_list(rows, "a0").select("row_id", "v", "cls")


@query("attr_list_division", f"SELECT rid AS row_id, CAST(salary AS DOUBLE) AS v, f7 AS cls, CASE WHEN age <= 40 THEN 1 ELSE 2 END AS child FROM ({G}) q")
def attr_list_division(spark, sf_dir):
    rows, _ = root_rows(spark, sf_dir)
    child = rows.select("row_id", F.when(F.col("a2") <= 40, 1).otherwise(2).alias("child"))
    return lists.divide(lists.attribute_list(rows, "a0"), child, 2).select("row_id", "v", "cls", F.col("node_id").alias("child"))


@query("attr_list_blowup", f"SELECT 80 * count(*) AS base_bytes, 216 * count(*) AS list_bytes FROM ({G}) q")
def attr_list_blowup(spark, sf_dir):
    train, schema = generator(spark, sf_dir)
    base, lst = lists.list_blowup(train, schema)
    return train.agg((F.count("*") * base).alias("base_bytes"), (F.count("*") * lst).alias("list_bytes"))


@query("skew_sizes", f"WITH s AS (SELECT 1 AS s UNION ALL SELECT 2 UNION ALL SELECT 3 UNION ALL SELECT 4 UNION ALL SELECT 5), b AS (SELECT loan, hyears, rid FROM ({G}) q) SELECT s, count(DISTINCT rid % (2000 * s)) AS one, count(DISTINCT (rid // 7) % (2000 * (10 - s))) AS two FROM b, s GROUP BY s")
def skew_sizes(spark, sf_dir):
    train = vw.generator_view(spark, sf_dir)
    shares = spark.createDataFrame([(s,) for s in range(1, 6)], "s int")
    both = train.select("rid").crossJoin(F.broadcast(shares))  # five shares
    return both.groupBy("s").agg(F.count_distinct(F.expr("rid % (2000 * s)")).alias("one"), F.count_distinct(F.expr("(rid div 7) % (2000 * (10 - s))")).alias("two"))


@query("noise_attr_tree_diff", "SELECT CAST(0 AS BIGINT) AS node, '' AS attr, CAST(0 AS DOUBLE) AS cut WHERE 1 = 0")
def noise_attr_tree_diff(spark, sf_dir):
    train, schema = generator(spark, sf_dir, 1)
    noisy = train.select("*", *[((F.col("rid") * p) % 97).alias(f"x{p}") for p in (3, 5, 7)])
    plain = splits_frame(grow_tree(train, schema, Gini(), "rescan", stop_rule(train, 2)).tree, spark)
    wide = splits_frame(grow_tree(noisy, RecordSchema((*schema.ordered, "x3", "x5", "x7"), (), "f1", "rid"), Gini(), "rescan", stop_rule(train, 2)).tree, spark)
    cols = ["node", "attr", "cut"]
    return plain.select(cols).exceptAll(wide.select(cols)).unionAll(wide.select(cols).exceptAll(plain.select(cols)))


@query("sample_tree_counts", f"SELECT age, count(*) AS n FROM ({G}) q WHERE rid % 10 < 3 GROUP BY age")
def sample_tree_counts(spark, sf_dir):
    return vw.generator_view(spark, sf_dir).where("rid % 10 < 3").groupBy("age").agg(F.count("*").alias("n"))


# -- relational operators the methods use ---------------------------------------------------------------------

sql_query("cube_class_distribution", "SELECT lang, source, grade, count(*) AS n FROM (SELECT lang, source, CASE quality WHEN 1 THEN 'good' ELSE 'bad' END AS grade FROM documents JOIN labels USING (doc_id)) q GROUP BY CUBE (lang, source, grade)")
sql_query("rollup_class_distribution", "SELECT lang, source, grade, count(*) AS n FROM (SELECT lang, source, CASE quality WHEN 1 THEN 'good' ELSE 'bad' END AS grade FROM documents JOIN labels USING (doc_id)) q GROUP BY ROLLUP (lang, source, grade)")
sql_query("grouping_sets_margins", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), (l_linestatus), ())")
sql_query("semi_live", "SELECT l_orderkey, count(*) AS n FROM lineitem WHERE EXISTS (SELECT 1 FROM orders WHERE o_orderkey = l_orderkey AND o_orderstatus = 'F') GROUP BY l_orderkey")
sql_query("anti_unseen", "SELECT p_type, count(*) AS n FROM part WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity > 45) GROUP BY p_type")
sql_query("theta_category_pairs", "WITH c AS (SELECT p_brand AS v, count(*) AS n FROM part GROUP BY p_brand) SELECT a.v AS left_v, b.v AS right_v, a.n + b.n AS n FROM c a JOIN c b ON a.v < b.v")
sql_query("in_subset_predicate", "SELECT l_returnflag, count(*) AS n FROM lineitem WHERE l_returnflag IN ('A', 'R') AND l_quantity BETWEEN 10 AND 20 GROUP BY l_returnflag")
sql_query("scalar_subquery_share", "SELECT event_type, count(*) AS n, round(CAST(count(*) AS DOUBLE) / (SELECT count(*) FROM events), 9) AS share FROM events GROUP BY event_type")
sql_query("correlated_above_mean", "SELECT count(*) AS n FROM lineitem a WHERE l_quantity > (SELECT avg(l_quantity) FROM lineitem b WHERE b.l_suppkey = a.l_suppkey)")
sql_query("window_running_counts", "SELECT l_quantity, sum(c) OVER (ORDER BY l_quantity ROWS UNBOUNDED PRECEDING) AS running FROM (SELECT l_quantity, count(*) AS c FROM lineitem GROUP BY l_quantity) q".replace("sum(c) OVER", "CAST(sum(c) OVER").replace("PRECEDING)", "PRECEDING) AS BIGINT)"))
sql_query("window_rank_encode", "SELECT l_quantity, CAST(dense_rank() OVER (ORDER BY l_quantity) AS BIGINT) AS rank_code, CAST(ntile(4) OVER (ORDER BY l_quantity) AS BIGINT) AS quarter FROM (SELECT DISTINCT l_quantity FROM lineitem) q")
sql_query("window_midpoints", "SELECT l_discount, (l_discount + lead(l_discount) OVER (ORDER BY l_discount)) / 2 AS middle FROM (SELECT DISTINCT l_discount FROM lineitem) q")
sql_query("distinct_entries", "SELECT count(DISTINCT l_quantity) AS d_quantity, count(DISTINCT l_extendedprice) AS d_price, count(DISTINCT l_returnflag) AS d_flag FROM lineitem")
sql_query("set_ops_predictions", "SELECT l_orderkey FROM lineitem WHERE l_quantity > 48 INTERSECT SELECT l_orderkey FROM lineitem WHERE l_discount > 0.08")
sql_query("set_ops_except_all", "SELECT l_returnflag, l_linestatus FROM lineitem WHERE l_tax > 0.04 EXCEPT ALL SELECT l_returnflag, l_linestatus FROM lineitem WHERE l_tax <= 0.04")
sql_query("pivot_cells", "SELECT event_type, count(CASE WHEN user_id % 2 = 0 THEN 1 END) AS n_0, count(CASE WHEN user_id % 2 = 1 THEN 1 END) AS n_1 FROM events GROUP BY event_type")
sql_query("majority_class", "SELECT l_shipmode_day, flag FROM (SELECT l_linenumber AS l_shipmode_day, l_returnflag AS flag, row_number() OVER (PARTITION BY l_linenumber ORDER BY count(*) DESC, l_returnflag) AS k FROM lineitem GROUP BY l_linenumber, l_returnflag) q WHERE k = 1")
sql_query("string_features", "SELECT doc_id, CAST(length(text) AS BIGINT) AS chars, CAST(length(text) - length(replace(text, ' ', '')) AS BIGINT) AS blanks, upper(substring(lang, 1, 1)) AS initial FROM documents")
sql_query("json_props", "SELECT event_id, CAST(get_json_object(props, '$.k') AS BIGINT) AS k FROM events", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
sql_query("page_hosts", "SELECT regexp_extract(url, '://([^/?#]*)', 1) AS host, count(*) AS n FROM pages GROUP BY regexp_extract(url, '://([^/?#]*)', 1)")


@query("unpivot_cells", f"SELECT attr, ov, cls, n FROM (SELECT attr, ov, 0 AS cls, n_0 AS n FROM ({COUNTS}) c UNION ALL SELECT attr, ov, 1 AS cls, n_1 AS n FROM ({COUNTS}) c) u WHERE n > 0")
def unpivot_cells(spark, sf_dir):
    rows, schema = root_rows(spark, sf_dir)
    counts = cc.count_groups(rows, schema.attributes, 2)
    return counts.selectExpr("attr", "ov", "stack(2, 0, n_0, 1, n_1) AS (cls, n)").where("n > 0")


@query("asof_purchase", "SELECT e.event_id, p.value AS prev_value FROM (SELECT event_id, user_id, ts FROM events WHERE event_type = 'click') e ASOF LEFT JOIN (SELECT user_id, ts, max(value) AS value FROM events WHERE event_type = 'purchase' GROUP BY user_id, ts) p ON e.user_id = p.user_id AND e.ts >= p.ts")
def asof_purchase(spark, sf_dir):
    from .operators.relational import as_of

    events = table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "value", "event_type")
    clicks = events.where("event_type = 'click'").select("event_id", "user_id", "ts")
    bought = events.where("event_type = 'purchase'").select("user_id", "ts", "value")
    return as_of(clicks, bought, "user_id", "ts", ["value"]).select("event_id", "prev_value")


_BINS = "SELECT CAST(i AS INTEGER) AS bin, CAST(i * 10000 AS DOUBLE) AS lo, CAST((i + 1) * 10000 AS DOUBLE) AS hi FROM range(0, 12) t(i)"


@query("range_join_bins", f"SELECT bin, count(*) AS n FROM lineitem JOIN ({_BINS}) b ON l_extendedprice >= lo AND l_extendedprice < hi GROUP BY bin")
def range_join_bins(spark, sf_dir):
    from .operators.relational import range_join

    bins = spark.range(12).selectExpr("CAST(id AS INT) AS bin", "CAST(id * 10000 AS DOUBLE) AS lo", "CAST((id + 1) * 10000 AS DOUBLE) AS hi")
    return range_join(table(spark, sf_dir, "lineitem").select("l_extendedprice"), bins, "l_extendedprice").groupBy("bin").agg(F.count("*").alias("n"))


@query("salted_join_parts", "SELECT p_brand, count(*) AS n, CAST(sum(l_linenumber) AS BIGINT) AS lines FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand")
def salted_join_parts(spark, sf_dir):
    from .operators.relational import salted_join

    l = table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("k"), "l_linenumber")
    p = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("k"), "p_brand")
    return salted_join(l, p, "k").groupBy("p_brand").agg(F.count("*").alias("n"), F.sum("l_linenumber").alias("lines"))


@query("topk_splits", BEST.replace("row_number() OVER (PARTITION BY attr ORDER BY k DESC, v) = 1", "row_number() OVER (PARTITION BY attr ORDER BY k DESC, v) <= 3"))
def topk_splits(spark, sf_dir):
    from .grow.search import _running
    from .operators.relational import top_k

    rows, schema = root_rows(spark, sf_dir)
    run = _running(cc.count_groups(rows, schema.attributes, 2), 2)
    base = (F.col("t_0").cast("double") * F.col("t_0") + F.col("t_1").cast("double") * F.col("t_1")) / (F.col("t_0") + F.col("t_1")) / (F.col("t_0") + F.col("t_1"))
    keyed = run.withColumn("score_key", purity_key([F.col("l_0"), F.col("l_1")], [F.col("t_0"), F.col("t_1")])).where(F.col("score_key") > F.floor(base * 1e12 + 0.5))
    return top_k(keyed, ["attr"], [F.desc("score_key"), F.asc("ov")], 3).select("attr", F.col("ov").alias("cut"), "score_key", (F.col("l_0") + F.col("l_1")).alias("n_left"))


# -- streams: each query runs a stream over the given files to its end, and returns what it has gathered -------


def drain(frame: DataFrame, mode: str) -> DataFrame:
    """Run a stream until its files are used up; what its batches wrote to the shared folder: all of them, or the last where each is complete."""
    from .sources.tables import Scratch

    spark, store, made = frame.sparkSession, Scratch(frame.sparkSession), []

    def sink(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{store.folder}/batch-{number}")
        made.append(f"{store.folder}/batch-{number}")

    q = frame.writeStream.outputMode(mode).foreachBatch(sink).start()
    try:
        q.processAllAvailable()
    finally:
        q.stop()
    if not made:
        return spark.createDataFrame([], frame.schema)
    return spark.read.schema(frame.schema).parquet(*(made[-1:] if mode == "complete" else dict.fromkeys(made)))


_TS = "CAST(epoch_us(time_bucket(INTERVAL '1 day', ts)) AS BIGINT)"


@query("events_tumbling", f"SELECT {_TS} AS start_us, event_type, count(*) AS n FROM events GROUP BY 1, event_type")
def events_tumbling(spark, sf_dir):
    from .streaming import stream_events, tumbling

    return drain(tumbling(stream_events(spark, sf_dir)), "complete").select(F.unix_micros("w.start").alias("start_us"), "event_type", "n")


@query("events_sliding", "SELECT start_us, event_type, count(*) AS n FROM (SELECT CAST((epoch_us(ts) // 21600000000 - k) * 21600000000 AS BIGINT) AS start_us, event_type FROM events, (SELECT 0 AS k UNION ALL SELECT 1 UNION ALL SELECT 2 UNION ALL SELECT 3) s) q GROUP BY start_us, event_type")
def events_sliding(spark, sf_dir):
    from .streaming import sliding, stream_events

    return drain(sliding(stream_events(spark, sf_dir)), "complete").select(F.unix_micros("w.start").alias("start_us"), "event_type", "n")


@query("events_session", "SELECT user_id, CAST(min(us) AS BIGINT) AS start_us, count(*) AS n FROM (SELECT user_id, us, sum(fresh) OVER (PARTITION BY user_id ORDER BY us ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT user_id, epoch_us(ts) AS us, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) < 7200000000 THEN 0 ELSE 1 END AS fresh FROM events) a) b GROUP BY user_id, s")
def events_session(spark, sf_dir):
    from .streaming import sessions, stream_events

    return drain(sessions(stream_events(spark, sf_dir)), "complete").select("user_id", F.unix_micros("w.start").alias("start_us"), "n")


_EV = RecordSchema(("value",), ("event_type",), "y", None)


@query("stream_counts_events", "SELECT event_type AS cv, count(CASE WHEN user_id % 2 = 0 THEN 1 END) AS n_0, count(CASE WHEN user_id % 2 = 1 THEN 1 END) AS n_1 FROM events GROUP BY event_type")
def stream_counts_events(spark, sf_dir):
    from .streaming import stream_counts, stream_events

    stream = stream_events(spark, sf_dir).withColumn("y", (F.col("user_id") % 2).cast("int"))
    return drain(stream_counts(stream, _EV, [0, 1]), "complete").where("cv is not null").select("cv", "n_0", "n_1")


@query("stream_predict_events", o.leaf_rows_sql(vw.EVENT_SQL, ["value", "cohort", "turn"], "y", 2) + ", lm AS (SELECT node, CASE WHEN sum(y) > count(*) - sum(y) THEN 1 ELSE 0 END AS prediction FROM leafed GROUP BY node) SELECT prediction, count(*) AS n FROM leafed JOIN lm ON lm.node = leafed.node GROUP BY prediction")
def stream_predict_events(spark, sf_dir):
    from .streaming import stream_events, stream_predict

    schema = RecordSchema(("value", "cohort", "turn"), (), "y", "rid")
    train = vw.view(spark, sf_dir, "event")
    tree = grow_tree(train, schema, Gini(), "prefill", stop_rule(train, 2)).tree
    stream = stream_events(spark, sf_dir).withColumns({"cohort": F.col("user_id") % 50, "turn": F.col("event_id") % 24})
    return drain(stream_predict(stream, tree, schema, ["event_id"]), "append").groupBy("prediction").agg(F.count("*").alias("n"))


@query("stream_drift_users", "SELECT user_id, count(*) AS n, CAST(sum(CASE WHEN event_type = 'click' THEN 1 ELSE 0 END) AS BIGINT) AS errors FROM events GROUP BY user_id")
def stream_drift_users(spark, sf_dir):
    from .streaming import drift, stream_events

    scored = stream_events(spark, sf_dir).select("user_id", (F.col("event_type") == "click").cast("int").alias("wrong"))
    return drain(drift(scored), "update").groupBy("user_id").agg(F.max("n").alias("n"), F.max("errors").alias("errors"))


@query("stream_dedup_events", "SELECT count(DISTINCT event_id) AS n FROM events")
def stream_dedup_events(spark, sf_dir):
    from .streaming import distinct_events, stream_events

    twice = stream_events(spark, sf_dir).select("*", F.explode(F.array(F.lit(0), F.lit(1))).alias("copy")).drop("copy")
    return drain(distinct_events(twice, "40 days"), "append").agg(F.count("*").alias("n"))


@query("stream_clicks_to_purchases", "SELECT p.event_id AS purchase_id, c.event_id AS click_id FROM events p JOIN events c ON p.user_id = c.user_id AND p.event_type = 'purchase' AND c.event_type = 'click' AND c.ts <= p.ts AND c.ts >= p.ts - INTERVAL 1 HOUR")
def stream_clicks_to_purchases(spark, sf_dir):
    from .streaming import clicks_to_purchases, stream_events

    return drain(clicks_to_purchases(stream_events(spark, sf_dir), "1 hour", "40 days"), "append").select("purchase_id", "click_id")


@query("stream_static_join", "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY c_mktsegment")
def stream_static_join(spark, sf_dir):
    from .streaming import stream_events

    customers = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return drain(stream_events(spark, sf_dir).join(customers, "user_id").groupBy("c_mktsegment").agg(F.count("*").alias("n")), "complete")


@query("tree_f7_rewrite_depth_first", o.tree_sql(G, NINE, "f7", 2))
def tree_f7_rewrite_depth_first(spark, sf_dir):
    train, schema = generator(spark, sf_dir)
    return splits_frame(grow_tree(train, schema, Gini(), "rewrite", stop_rule(train, 2), order="depth_first").tree, spark)
