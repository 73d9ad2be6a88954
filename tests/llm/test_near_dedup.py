import itertools
import random
import re

import numpy as np
import pyarrow as pa

from countgrove.llm import near_dedup as nd
from countgrove.llm.support import blocks, segment_hash, shingles, sort_rows, utf8, word_spans


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))


def brute(rows, k, percent):
    sets = [(i, {tuple(w[j : j + k]) for j in range(max(1, len(w) - k + 1))} if (w := words(t)) else set()) for i, t in rows]
    up = list(range(len(sets)))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in itertools.combinations(range(len(sets)), 2):
        s, t = sets[a][1], sets[b][1]
        if s and t and 100 * len(s & t) >= percent * len(s | t):
            up[find(a)] = find(b)
    groups = {}
    for x in range(len(sets)):
        groups.setdefault(find(x), []).append(sets[x][0])
    least = {r: min(i for i in g if i is not None) if any(i is not None for i in g) else None for r, g in groups.items()}
    return sorted((i, len(s), least[find(x)]) for x, (i, s) in enumerate(sets) if i is not None)


def corpus(seed=4):
    rng = random.Random(seed)
    vocabulary = [f"W{i}" for i in range(300)]
    rows = []
    for _ in range(25):
        base = [rng.choice(vocabulary) for _ in range(rng.choice([1, 2, 3, 8, 40, 120, 400]))]
        for _ in range(rng.choice([1, 1, 2, 12])):
            edited = list(base)
            for _ in range(rng.randrange(0, 1 + len(base) // 25)):
                edited[rng.randrange(len(edited))] = rng.choice(vocabulary)
            rows.append(" ".join(edited))
    rows += ["", None, "   \t\n", "one", "ONE", "one two", "é one", rows[0]]
    rng.shuffle(rows)
    return [(100 + i, t) for i, t in enumerate(rows)]


def test_equals_brute_force(spark):
    rows = corpus()
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    for k, percent in ((3, 85), (5, 80)):
        out = nd.near_duplicates(df, k=k, percent=percent).collect()
        assert sorted((r["doc_id"], r["n_shingles"], r["component_id"]) for r in out) == brute(rows, k, percent)
        assert all(r["kept"] == (r["doc_id"] == r["component_id"]) for r in out)


def test_hot_group_of_edited_copies(spark):
    rng = random.Random(1)
    base = [f"w{i}" for i in range(150)]
    rows = []
    for i in range(300):
        t = list(base)
        for _ in range(rng.randrange(0, 9)):
            t[rng.randrange(len(t))] = f"x{rng.randrange(10**6)}"
        rows.append((i, " ".join(t)))
    out = nd.near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string"), k=3, percent=85, broadcast_ids=0).collect()
    assert sorted((r["doc_id"], r["n_shingles"], r["component_id"]) for r in out) == brute(rows, 3, 85)


def test_template_family_below_the_threshold(spark, monkeypatch):
    """Texts of one template that are not quite similar enough share hot words, yet are not held against each other pair by pair."""
    rng = random.Random(4)
    base = [f"w{i}" for i in range(180)]
    rows = [(i, " ".join(base + [f"own{i}x{j}" for j in range(28)])) for i in range(240)] + [(900 + i, " ".join(base)) for i in range(2)]
    written, plain = {}, nd.keep

    def noting(df, name):
        out = plain(df, name)
        written[name] = max(written.get(name, 0), out.count())
        return out

    monkeypatch.setattr(nd, "keep", noting)
    out = nd.near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string"), k=1, percent=85).collect()
    rng.shuffle(rows)
    assert sorted((r["doc_id"], r["n_shingles"], r["component_id"]) for r in out) == brute(rows, 1, 85)
    assert written.get("dedup-rest", 0) < 1000 < 240 * 239 / 2


def test_one_id_with_two_texts(spark):
    a, b = " ".join(f"a{i}" for i in range(40)), " ".join(f"b{i}" for i in range(40))
    df = spark.createDataFrame([(1, a), (1, b), (2, a + " x"), (3, b + " y")], "doc_id bigint, text string")
    out = sorted((r["doc_id"], r["component_id"]) for r in nd.near_duplicates(df).collect())
    assert out == [(1, 1), (1, 1), (2, 1), (3, 1)]


def test_band_widths():
    assert [nd.band_width(p) for p in (80, 85, 95)] == [6, 8, 8]


def test_odd_tables(spark):
    empty = spark.createDataFrame([], "doc_id bigint, text string")
    assert nd.near_duplicates(empty).count() == 0
    odd = spark.createDataFrame([(None, "a b c d", 1, "z"), (2, "a b c d", 2, "z"), (2, "a b c d", 2, "z"), (3, None, None, None)], "doc_id bigint, text string, n bigint, node string")
    out = nd.near_duplicates(odd).collect()
    assert sorted((str(r["doc_id"]), r["component_id"], r["kept"]) for r in out) == [("2", 2, True), ("2", 2, True), ("3", 3, True), ("None", 2, False)]


def test_registers_estimate_jaccard():
    rng = np.random.default_rng(3)
    for j in (0.2, 0.5, 0.85, 1.0):
        shared, own = int(2000 * 2 * j / (1 + j)), 2000 - int(2000 * 2 * j / (1 + j))
        both, a, b = (rng.integers(0, 2**64, n, dtype=np.uint64) for n in (shared, own, own))
        x, y = np.unique(np.concatenate([both, a])), np.unique(np.concatenate([both, b]))
        ends = np.array([0, len(x)]), np.array([0, len(y)])
        est, used = nd.corrected_jaccard(nd.registers(x, ends[0]), nd.registers(y, ends[1]), np.array([len(x)]), np.array([len(y)]))
        assert used[0] == 256 and abs(est[0] - j) < 0.12


def test_chains_of_links(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101), (7, 7)], "a bigint, b bigint")
    comps = {}
    for r in nd.components(links).collect():
        comps.setdefault(r["comp"], set()).add(r["node"])
    assert sorted(map(len, comps.values())) == [2, 41]


def test_block_hashes_are_those_of_words():
    texts = ["The cat  the CAT", "", None, "a b\tc d", "ünï cöde"]
    seen = {}
    for lo, hi, data, offsets in blocks(pa.array(texts), 8):
        s, e, before = word_spans(data, offsets)
        h = segment_hash(data, s, e)
        for i in range(hi - lo):
            for w, x in zip(words(texts[lo + i]), h[before[i] : before[i + 1]], strict=True):
                assert seen.setdefault(w, x) == x
    assert len(set(seen.values())) == len(seen)
    data, offsets = utf8(pa.array(texts))
    s, e, before = word_spans(data, offsets)
    sets, ends = sort_rows(*shingles(segment_hash(data, s, e), before, 3))
    assert np.diff(ends).tolist() == [2, 0, 0, 2, 1]
