import random
import re

import pyarrow as pa

from countgrove.llm import line_dedup as ld
from countgrove.llm.support import utf8


def units(t):
    starts = {0} | {m.end() for m in re.finditer(r"\n", t)}
    for m in re.finditer(r"[.!?](?=[ \t\x0b\x0c\r\n])", t):
        k = m.end()
        while k < len(t) and t[k] in " \t\x0b\x0c\r\n":
            k += 1
        starts.add(k)
    s = sorted(x for x in starts if x < len(t))
    return [t[a:b] for a, b in zip(s, s[1:] + [len(t)])]


def own_words(u):
    return [w.translate({i: i + 32 for i in range(65, 91)}) for w in re.findall(r"[A-Za-z0-9\x80-\U0010ffff]+", u)]


def keys(t, least):
    """The words that stand for each unit, or None where it is left alone."""
    out, us = [], units(t)
    for i, u in enumerate(us):
        w, k = own_words(u), i
        own = len(w)
        while len(w) < least and k:
            k -= 1
            w = own_words(us[k]) + w
        out.append((tuple(w), own) if own and len(w) >= least else None)
    return us, out


def brute(rows, least):
    """(id, units that stay) by holding all units in memory."""
    keeper = {}
    for i, t in rows:
        for k in keys(t or "", least)[1]:
            if k is not None:
                keeper[k] = min(i, keeper.get(k, i))
    out = []
    for i, t in rows:
        us, ks = keys(t or "", least)
        seen, gone = set(), []
        for k in ks:
            gone.append(k is not None and (keeper[k] != i or k in seen))
            seen.add(k)
        out.append((i, us, gone))
    return out


def random_text(rng):
    return "".join(rng.choice(["a ", "B ", "é ", "foo ", "bar ", ". ", "!\n", "\n", "\n\n", "x y z ", "  ", "? "]) for _ in range(rng.randrange(0, 60)))


def test_units_and_digests():
    rng = random.Random(5)
    for _ in range(150):
        texts = [random_text(rng) for _ in range(4)]
        data, offsets = utf8(pa.array(texts))
        starts, _, digests, judged = ld.unit_digests(data, offsets, 4)
        want = [(u, k) for t in texts for u, k in zip(*keys(t, 4))]
        assert [bytes(data[a:b]).decode() for a, b in zip(starts, [*starts[1:], len(data)])] == [u for u, _ in want]
        assert [k is not None for _, k in want] == judged.tolist()
        seen = {}
        for (_, k), d in zip(want, digests.tolist()):
            if k is not None:
                assert seen.setdefault(k, d) == d
        assert len(set(seen.values())) == len(seen)


def test_equals_brute_force(spark):
    """Every character of a unit that stays is kept, and of one that goes only its line's end may be."""
    rng = random.Random(8)
    rows = [(i, random_text(rng)) for i in range(60)] + [(200, None), (201, ""), (202, "only one line of its own words here\n")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    out = {r["doc_id"]: r for r in ld.remove_repeats(df, min_words=4, whole_lines=False).collect()}
    lost = 0
    for i, us, gone in brute(rows, 4):
        r, t = out[i], dict(rows)[i]
        if t is None:
            assert r["text"] is None and r["removed"] == []
            continue
        keep = [True] * len(t)
        for a, b in r["removed"]:
            keep[a:b] = [False] * (b - a)
        assert "".join(c for c, k in zip(t, keep) if k) == r["text"]
        at = 0
        for u, g in zip(us, gone):
            mine = keep[at : at + len(u)]
            body = len(u.rstrip("\n")) if g else len(u)
            assert (not any(mine[:body])) if g and body else all(mine) or g, (i, u, g)
            lost += g
            at += len(u)
    assert lost > 20


def test_null_ids_repeated_ids_and_clashing_names(spark):
    line = "a line of some words that stands in many texts"
    rows = [(None, f"{line}\nfirst of no id", "r"), (None, f"{line}\nsecond of no id", "r"), (None, f"{line}\nfirst of no id", "r"), (4, f"{line}\nfour", "r"), (4, f"four again\n{line}", "r"), (4, f"{line}\nfour", "r"), (9, line, None)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, removed string")
    out = ld.remove_repeats(df)
    assert out.columns == ["doc_id", "text", "removed", "removed_"]
    got = [(r["doc_id"], r["text"], r["removed"]) for r in out.collect()]
    assert len(got) == len(rows) and sorted(map(str, (r[2] for r in got))) == ["None"] + ["r"] * 6
    four = [t for i, t, _ in got if i == 4]
    assert sum(line in t for t in four) in (1, 2) and len({t for t in four if line in t}) == 1  # one text of the id keeps it, in all its copies
    assert not any(line in t for i, t, _ in got if i != 4)
    none = ld.remove_repeats(df.where("doc_id is null")).collect()
    held = [r["text"] for r in none if line in r["text"]]
    assert len(set(held)) == 1 and len(held) in (1, 2)


def test_both_digests_decide(spark, monkeypatch):
    """Units that differ stay apart even if all first digests are equal."""
    judge = ld._judge

    def blunt(*args):
        at, digests, judged, digest = judge(*args)
        return at, digests, judged, lambda *x: _same(digest(*x))

    def _same(d):
        d["a"] = 7
        return d

    monkeypatch.setattr(ld, "_judge", blunt)
    data, offsets = utf8(pa.array(["one line\nanother line\none line"]))
    _, _, first, _, digests = ld.passages(data, offsets, 10, True)
    assert len(first) == 3 and digests[0] == digests[2] != digests[1]


def test_earliest_stays(spark):
    passage = "this very passage of more than ten words is found in several places. And so is this second sentence of more than ten words, too."
    df = spark.createDataFrame([(5, f"Five starts here {passage} Its own end.", "x"), (3, f"{passage}\nThree.", "y"), (9, f"Nine.\n{passage}", "z"), (7, "Clean.", "w"), (None, passage, "v"), (3, f"{passage}\nThree.", "y")], "doc_id bigint, text string, removed string")
    out = [(r["doc_id"], r["text"]) for r in ld.remove_repeats(df, removed_col="spans", whole_lines=False).collect()]
    by = dict(out)
    assert [t for i, t in out if i == 3] == [f"{passage}\nThree."] * 2 and by[7] == "Clean."
    assert "second sentence" not in by[5] and by[5].startswith("Five starts here") and by[5].endswith("Its own end.")
    assert by[9] == "Nine.\n" and by[None] == ""
    assert ld.remove_repeats(df.limit(0), removed_col="spans").count() == 0


def test_whole_lines_of_any_length(spark):
    """Each line that holds a word is removed wherever an earlier one has its words, whatever stands around it."""
    rng = random.Random(9)
    pool = ["Read more", "a. b! C?", "One. Two words. And three more words here.", "  indented line", "é", "---", "", "this is a line of ten words and one more word. Yes."]
    rows = [(i, "\n".join(rng.choice([*pool, f"own {i} {j}"]) for j in range(rng.randrange(1, 12)))) for i in range(40)] + [(90, None), (91, "Read more"), (92, "own line. Read more")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    out = {r["doc_id"]: r for r in ld.remove_repeats(df).collect()}
    seen = set()
    for i, t in rows:
        if t is None:
            assert out[i]["text"] is None
            continue
        want = []
        for line in t.split("\n"):
            w = tuple(own_words(line))
            if w and w not in seen:
                want.append(w)
                seen.add(w)
        got = [w for w in (tuple(own_words(line)) for line in out[i]["text"].split("\n")) if w]
        assert got == want, i
        rest, at = [], 0
        for s in out[i]["removed"]:
            rest.append(t[at : s["start"]])
            at = s["end"]
        assert "".join([*rest, t[at:]]) == out[i]["text"]


def test_query_removes_short_lines(spark, tmp_path):
    from countgrove.llm.queries import op7_substring_dedup

    rows = [(1, "Subscribe now\nFirst body"), (2, "Second body\nSubscribe now\nIts end"), (3, "subscribe, now!")]
    spark.createDataFrame(rows, "doc_id bigint, text string").write.parquet(f"{tmp_path}/documents.parquet")
    out = {r["doc_id"]: r["text"] for r in op7_substring_dedup(spark, str(tmp_path)).collect()}
    assert out == {1: rows[0][1], 2: "Second body\nIts end", 3: ""}
