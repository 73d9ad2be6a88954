import collections
import random
import re

from countgrove.llm import decontaminate as dc


def words(t):
    return re.findall(r"[^\W_]+", (t or "").lower())


def sh(w):
    return [tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))] if w else []


def brute(docs, items):
    out = {}
    for i, t in docs:
        s = sh(words(t))
        for b, u in items:
            c = sh(words(u))
            if i is None or not s or not c:
                continue
            width, ci, best = min(len(c), len(s)), collections.Counter(c), 0.0
            for st in range(len(s) - width + 1):
                both = sum((ci & collections.Counter(s[st : st + width])).values())
                best = max(best, both / (width + len(c) - both))
            if best >= 0.8:
                out[i, b] = best
    return out


def tables(spark):
    rng = random.Random(3)
    vocabulary = [f"w{i}" for i in range(400)] + ["été", "naïve", "über"]
    text = lambda n: [rng.choice(vocabulary) for _ in range(n)]
    items = [(i, text(n)) for i, n in enumerate([1, 3, 5, 6, 12, 25, 40, 60, 30, 30])]
    docs = []
    for i in range(60):
        body = text(rng.choice([0, 3, 30, 200]))
        if i % 2:
            passage = list(rng.choice(items[2:])[1])
            for _ in range(rng.choice([0, 0, 1, 2])):
                passage[rng.randrange(len(passage))] = rng.choice(vocabulary)
            passage = passage[: len(passage) - rng.choice([0, 0, 3])]
            at = rng.randrange(len(body) + 1)
            body[at:at] = passage
        docs.append((i, ", ".join(body).upper()))
    docs += [(100, None), (101, ""), (102, "..."), (None, " ".join(items[6][1])), (103, " ".join(items[6][1])), (103, " ".join(items[6][1]))]
    items = [(i, " ".join(w)) for i, w in items] + [(50, None), (51, "")]
    return docs, items, spark.createDataFrame([(i, t, 1.0, "x") for i, t in docs], "doc_id bigint, text string, similarity double, item string"), spark.createDataFrame(items, "item_id bigint, text string")


def test_equals_brute_force(spark):
    docs, items, d, b = tables(spark)
    want = brute(docs, items)
    for limit in (dc.BROADCAST_ROWS, 0):
        got = {(r["doc_id"], r["item_id"]): r["similarity"] for r in dc.find_leaks(d, b, broadcast_rows=limit).collect()}
        assert set(got) == set(want) and len(want) >= 8
        assert all(abs(got[k] - want[k]) < 1e-12 for k in want)


def test_rows_that_stay(spark):
    docs, items, d, b = tables(spark)
    gone = {i for i, _ in brute(docs, items)}
    left = [r["doc_id"] for r in dc.decontaminate(d, b).collect()]
    assert sorted(map(str, left)) == sorted(str(i) for i, _ in docs if i not in gone)
    assert dc.find_leaks(d, b.limit(0)).count() == 0 and dc.find_leaks(d.limit(0), b).count() == 0


def test_blocks_meet_every_near_fingerprint(spark):
    rng = random.Random(1)
    rows = []
    for n in range(200):
        a = rng.getrandbits(64)
        b = a
        for bit in rng.sample(range(64), dc.RADIUS):
            b ^= 1 << bit
        rows.append((n, a - (1 << 64) if a >> 63 else a, b - (1 << 64) if b >> 63 else b))
    df = spark.createDataFrame(rows, "n int, a bigint, b bigint")
    x = df.selectExpr("n", "a AS fp").select("n", dc._blocks(False)).select("n", "b.*")
    y = df.selectExpr("n", "b AS fp").select("n", dc._blocks(True)).select("n", "b.*")
    assert x.join(y, ["n", "block", "value"]).select("n").distinct().count() == len(rows)


def test_fingerprints_of_many_shingles(spark):
    """Counts of bits beyond 65,535 do not run into one another."""
    rng = random.Random(2)
    common, seldom = -1, 0x5555555555555555
    values = [common] * 70_000 + [seldom] * 60_000
    df = spark.createDataFrame([(1, v) for v in values], "g int, h bigint")
    assert dc.fingerprints(df, ["g"]).first()["fp"] == -1
    places = spark.createDataFrame([(1, i, rng.getrandbits(63)) for i in range(300)], "key int, at int, h bigint")
    windows = spark.createDataFrame([(1, w, s) for w, s in ((1, 0), (7, 4), (300, 0), (250, 50))], "key int, width int, start int")
    h = {r["at"]: r["h"] for r in places.collect()}
    for r in dc.window_fingerprints(places, windows, ["key"]).collect():
        mine = [h[i] for i in range(r["start"], r["start"] + r["width"])]
        want = sum(1 << b for b in range(64) if 2 * sum(v >> b & 1 for v in mine) > len(mine))
        assert r["fp"] & (2**64 - 1) == want


def test_long_item(spark):
    """An item of 20,000 words within a longer text: thousands of windows of that length."""
    rng = random.Random(7)
    item = [f"w{rng.randrange(3000)}" for _ in range(20_000)]
    body = [f"v{rng.randrange(3000)}" for _ in range(3000)] + item[:19_500] + [f"u{rng.randrange(3000)}" for _ in range(3000)]
    docs = spark.createDataFrame([(1, " ".join(body)), (2, " ".join(body[:3000]))], "doc_id bigint, text string")
    items = spark.createDataFrame([("long", " ".join(item))], "item_id string, text string")
    (r,) = dc.find_leaks(docs, items).collect()
    m = len(item) - 4
    assert (r["doc_id"], r["item_id"], r["n_words"]) == (1, "long", 20_000)
    assert abs(r["similarity"] - (19_496 / (2 * m - 19_496))) < 1e-9 and 2500 <= r["start_word"] <= 3000


def test_all_texts_of_an_item_and_its_type(spark):
    a, b = ("one two three four five six seven eight nine ten", "red green blue black white pink grey brown gold jade")
    docs = spark.createDataFrame([(1, f"x {a} y"), (2, f"x {b} y")], "doc_id bigint, text string")
    items = spark.createDataFrame([("i", a), ("i", b), ("i", a)], "item_id string, text string")
    assert sorted((r["doc_id"], r["item_id"], r["similarity"]) for r in dc.find_leaks(docs, items).collect()) == [(1, "i", 1.0), (2, "i", 1.0)]
    empty = dc.find_leaks(docs, items.limit(0))
    assert empty.count() == 0 and empty.schema["item_id"].dataType.simpleString() == "string"


def test_plan_has_no_python(spark):
    _, _, d, b = tables(spark)
    plan = dc.find_leaks(d, b)._jdf.queryExecution().toString()
    assert not re.search("Python|Pandas|Arrow", plan)
