import itertools
import zlib

import numpy as np
import pyarrow as pa

from countgrove.llm import quality, toxicity
from countgrove.llm.support import utf8

DATA = "/root/testdata/sf0.01"


def test_toxicity_held_out(spark):
    docs, labels = spark.read.parquet(f"{DATA}/documents.parquet"), spark.read.parquet(f"{DATA}/labels.parquet")
    out = toxicity.toxicity(docs, labels).join(labels, "doc_id").collect()
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in out)
    held = [r for r in out if r["held_out"]]
    assert sum(r["predicted"] == r["toxic"] for r in held) >= 0.9 * len(held)
    said = [r for r in out if r["predicted"]]
    assert sum(r["toxic"] for r in said) >= 0.9 * len(said) and all(0 <= r["score"] <= 1 for r in out)


def test_toxicity_recall(spark):
    path = DATA.replace("0.01", "0.1")
    docs, labels = spark.read.parquet(f"{path}/documents.parquet"), spark.read.parquet(f"{path}/labels.parquet")
    out = toxicity.toxicity(docs, labels).join(labels, "doc_id").where("held_out").collect()
    toxic, said = [r for r in out if r["toxic"]], [r for r in out if r["predicted"]]
    assert sum(r["predicted"] for r in toxic) >= 0.78 * len(toxic)
    assert sum(r["toxic"] for r in said) >= 0.9 * len(said)


def test_toxicity_odd_rows(spark):
    docs = spark.createDataFrame([(1, "you are an idiot and a moron, worthless scum", 0.1), (2, None, 0.2), (3, "", 0.3), (None, "a fine day", 0.4)], "doc_id bigint, text string, score double")
    none = spark.createDataFrame([], "doc_id bigint, toxic int")
    out = {r["doc_id"]: r for r in toxicity.toxicity(docs, none).collect()}
    assert out[1]["predicted"] == 1 and out[2]["score"] == out[3]["score"] < 0.5 and out[None]["predicted"] == 0
    assert toxicity.toxicity(docs.limit(0), none).count() == 0


def test_label_model_finds_accuracies_and_doubles():
    rng = np.random.default_rng(5)
    y = rng.random(20_000) < 0.2
    rate = np.array([[0.02, 0.7], [0.05, 0.6], [0.01, 0.5], [0.1, 0.4]])
    votes = np.stack([rng.random(len(y)) < np.where(y, hi, lo) for lo, hi in rate], axis=1).astype(float)
    votes = np.column_stack([votes, votes[:, 0]])  # the last voter repeats the first
    patterns, counts = np.unique(votes, axis=0, return_counts=True)
    first = np.stack([np.full(5, 0.05), np.full(5, 0.5)])
    m = toxicity.fit_label_model(patterns, counts.astype(float), first, 0.2)
    assert abs(m.share - 0.2) < 0.05
    for c in (0, 1):  # the double depends on its original, and then says nothing of its own
        a, b = (0, 4) if m.parents[c][4] == 0 else (4, 0)
        assert m.parents[c][b] == a and m.rates[c][b][0] < 0.01 < 0.98 < m.rates[c][b][1]
    acc, true = m.accuracy(patterns, counts.astype(float)), [(votes[:, i] * y).sum() / votes[:, i].sum() for i in range(5)]
    assert np.abs(acc - true).max() < 0.08


def test_trees_of_dependence_equal_brute_force():
    """The tree of greatest mutual information, against all spanning trees of five voters."""
    rng = np.random.default_rng(8)
    v = (rng.random((4000, 5)) < 0.4).astype(float)
    v[:, 3] = np.where(rng.random(4000) < 0.8, v[:, 1], v[:, 3])
    v[:, 4] = np.where(rng.random(4000) < 0.7, v[:, 3], v[:, 4])

    def info(i, j):
        return sum(p * np.log(p / ((v[:, i] == a).mean() * (v[:, j] == b).mean())) for a in (0, 1) for b in (0, 1) if (p := ((v[:, i] == a) & (v[:, j] == b)).mean()))

    edges = list(itertools.combinations(range(5), 2))

    def spans(tree):
        seen, more = {0}, True
        while more:
            more = False
            for a, b in tree:
                if (a in seen) != (b in seen):
                    seen |= {a, b}
                    more = True
        return len(seen) == 5

    best = max((t for t in itertools.combinations(edges, 4) if spans(t)), key=lambda t: sum(info(*e) for e in t))
    parents = toxicity.dependence_tree(v, np.ones(4000))
    assert {tuple(sorted((i, p))) for i, p in enumerate(parents.tolist()) if p >= 0} == set(best)


def test_pattern_voters():
    texts = ["a fine day", "WHAT ARE THEY DOING", "no!!! really", "you st*pid thing", "sooooo good", "you are an idiot", "i will kill you", "just shut up now", "!!!!!!", "", "NASA AND I", "moron, said you"]
    data, offsets = utf8(pa.array(texts))
    said = [{toxicity.PATTERNS[j] for j in np.flatnonzero(r)} for r in toxicity.pattern_votes(data, offsets)]
    assert said == [set(), {"capitals"}, {"marks"}, {"disguised"}, {"stretched"}, {"aimed"}, {"threatened"}, {"dismissed"}, {"shout", "marks"}, set(), set(), {"aimed"}]
    assert len(toxicity.LEXICONS) + toxicity.MINED_VOTERS + len(toxicity.PATTERNS) >= 20


def test_quality_held_out(spark):
    docs, labels = spark.read.parquet(f"{DATA}/documents.parquet"), spark.read.parquet(f"{DATA}/labels.parquet")
    out = quality.quality(docs, labels).join(labels, "doc_id").collect()
    held = [r for r in out if zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0]
    assert sum(r["predicted"] == r["quality"] for r in held) >= 0.95 * len(held)
    good = [r for r in held if r["quality"]]
    assert sum(r["predicted"] for r in good) >= 0.98 * len(good)


def test_quality_odd_rows(spark):
    docs = spark.createDataFrame([(1, "a b", "s", "en", 3, 1.0), (2, None, None, None, None, None), (None, "", "s", None, 0, 2.0)], "doc_id bigint, text string, source string, lang string, n_chars bigint, score double")
    labels = spark.createDataFrame([], "doc_id bigint, quality int")
    assert [r["score"] for r in quality.quality(docs, labels).collect()] == [0.5] * 3
    kept = quality.good_rows(docs, quality.fit(docs, labels))
    assert kept.columns == docs.columns and kept.count() == 3
    assert quality.quality(docs.limit(0), labels).count() == 0


def pool_of(a, b):
    return lambda work: sum(work(a[i : i + 700], b[i : i + 700]) for i in range(0, len(a), 700))


def test_views_teach_each_other():
    rng = np.random.default_rng(2)
    y = rng.integers(0, 2, 6000)
    a = y[:, None] * 2.0 + rng.normal(size=(6000, 2))
    b = np.concatenate([y[:, None] * 2.0 + rng.normal(size=(6000, 1)), rng.normal(size=(6000, 25))], axis=1)  # hard to learn from few labels
    few = np.arange(6000) < 60
    alone = quality.co_train(a[few], b[few], y[few], pool_of(a[~few], b[~few]), rounds=0)
    taught = quality.co_train(a[few], b[few], y[few], pool_of(a[~few], b[~few]))
    acc = lambda m: [((p >= 0.5) == y).mean() for p in m.scores(a, b)]
    assert acc(taught)[1] > acc(alone)[1] + 0.03 and acc(taught)[2] > max(0.93, acc(alone)[2] - 0.01)


def test_sums_and_thresholds_equal_brute_force():
    rng = np.random.default_rng(4)
    x, y, w = np.concatenate([rng.normal(size=(900, 3)), np.ones((900, 1))], axis=1), rng.integers(0, 2, 900), rng.normal(size=4)
    got = quality.newton_sums(x, y, w)
    p = 1 / (1 + np.exp(-x @ w))
    assert got[0] == 900 and np.allclose(got[1:5], sum(xi * (pi - yi) for xi, pi, yi in zip(x, p, y)))
    assert np.allclose(got[5:].reshape(4, 4), sum(np.outer(xi, xi) * pi * (1 - pi) for xi, pi in zip(x, p)))
    z = np.clip(rng.normal(scale=6, size=5000), -29, 29)
    counts = np.histogram(z, quality.STEPS, (-quality.MOST_LOGIT, quality.MOST_LOGIT))[0]
    low, high = quality.thresholds(counts, 0.05, 0.6)
    step = 2 * quality.MOST_LOGIT / quality.STEPS
    assert (z >= high).sum() <= 250 <= (z >= high - 2 * step).sum() and (z <= low).sum() <= 250 <= (z <= low + 2 * step).sum()
    low, high = quality.thresholds(counts, 0.9, 0.95)
    assert (-low, high) == (np.log(19), np.log(19)) or np.allclose([-low, high], np.log(19))


def test_both_views_count(spark):
    """Either view alone says less of held-out rows than both together, or as much; each says something."""
    docs, labels = spark.read.parquet(f"{DATA}/documents.parquet"), spark.read.parquet(f"{DATA}/labels.parquet")
    out = quality.quality(docs, labels).join(labels, "doc_id").where(toxicity.held_out("doc_id", 5, 0)).collect()
    right = lambda c: sum((r[c] >= 0.5) == (r["quality"] == 1) for r in out) / len(out)
    most = max(sum(r["quality"] for r in out), sum(1 - r["quality"] for r in out)) / len(out)
    assert right("score") >= max(right("content_score"), right("metadata_score")) - 0.02 and right("content_score") >= most
