import random

import numpy as np
import pytest

from countgrove.llm import langid


def test_automaton_holds_all_substrings_and_no_others():
    rng = random.Random(1)
    for _ in range(60):
        docs = [[rng.randrange(2, 5) for _ in range(rng.randrange(1, 25))] for _ in range(rng.randrange(1, 4))]
        moves = langid.suffix_automaton([s for d in docs for s in [*d, -1]])
        automata, roots = langid.lay([moves, moves], 6)
        inside = {tuple(d[i:j]) for d in docs for i in range(len(d)) for j in range(i + 1, len(d) + 1)}

        def accepts(w):
            state = roots[1:]
            for c in w:
                state, miss = automata.step(state, np.array([c]))
                if miss[0]:
                    return False
            return True

        assert all(map(accepts, inside))
        for _ in range(60):
            w = tuple(rng.randrange(2, 5) for _ in range(rng.randrange(1, 8)))
            assert accepts(w) == (w in inside)
        model = langid.LanguageModel(["x"], np.arange(10), automata, roots[1:], np.ones(1))
        w = [rng.randrange(1, 6) for _ in range(rng.randrange(1, 60))]
        assert model.phrases([np.array(w, np.int32)])[0, 0] == greedy(w, inside)


def greedy(w, inside):
    n = i = 0
    while i < len(w):
        j = i + 1
        while j <= len(w) and tuple(w[i:j]) in inside:
            j += 1
        i, n = max(j - 1, i + 1), n + 1
    return n


@pytest.mark.parametrize("lane", [1, 2, 3, 7, 1024])
def test_lanes_do_not_change_phrases(monkeypatch, lane):
    monkeypatch.setattr(langid, "LANE", lane)
    rng = random.Random(lane)
    docs = [[rng.randrange(2, 5) for _ in range(80)] for _ in range(3)]
    inside = [{tuple(d[i:j]) for i in range(len(d)) for j in range(i + 1, len(d) + 1)} for d in docs]
    automata, roots = langid.lay([langid.suffix_automaton([*d, -1]) for d in docs], 6)
    model = langid.LanguageModel(["x", "y", "z"], np.arange(10), automata, roots, np.ones(3))
    rows = [np.array([rng.randrange(1, 6) for _ in range(rng.randrange(0, 120))], np.int32) for _ in range(30)]
    rows += [np.array(docs[0], np.int32), np.array(docs[1] * 3, np.int32)]
    assert model.phrases(rows).tolist() == [[greedy(r.tolist(), i) for i in inside] for r in rows]


def test_a_phrase_longer_than_a_lane():
    text = [2 + (i * i + i // 7) % 5 for i in range(5000)]
    automata, roots = langid.lay([langid.suffix_automaton(text)], 8)
    model = langid.LanguageModel(["x"], np.arange(10), automata, roots, np.ones(1))
    assert [model.phrases([np.array(text[:n], np.int32)])[0, 0] for n in (1, 1024, 1025, 2500, 5000)] == [1] * 5


def test_wide_alphabets_stay_small():
    rng = random.Random(3)
    moves = langid.suffix_automaton([2 + int(3000 * rng.random() ** 2) for _ in range(24_000)])
    automata, _ = langid.lay([moves], 3002)
    assert automata.owner.nbytes + automata.target.nbytes < 4 << 20


def test_little_text_is_no_handicap(spark):
    """A language that learned from a tenth of the others' text is found as well."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").where("lang in ('de', 'en')").select("doc_id", "text", "lang")
    few = docs.where("lang = 'de'").orderBy("doc_id").limit(12).selectExpr("doc_id", "substring(text, 1, 400) AS text", "lang").union(docs.where("lang = 'en'"))
    model = langid.fit(few)
    assert model.learned[0] < 0.25 * model.learned[1]
    out = langid.identify(docs, model).join(docs.select("doc_id", "lang"), "doc_id").collect()
    assert sum(r["lang"] == r["lang_pred"] for r in out) >= 0.97 * len(out)


def test_held_out_accuracy(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    out = langid.identify(docs).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert sum(r["lang"] == r["lang_pred"] for r in out) >= 0.97 * len(out)
    assert all(0 <= r["score"] <= 1 for r in out)


def test_odd_rows(spark):
    df = spark.createDataFrame([(i, "der hund und die katze " * 5, "de", "s") for i in range(9)] + [(20 + i, "the dog and the cat " * 5, "en", "s") for i in range(9)] + [(50, None, "en", "s"), (51, "123 ... !", None, "s"), (None, "the cat and", None, None), (52, "und die katze", None, "s"), (53, "", "de", "s")], "doc_id bigint, text string, lang string, score string")
    out = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in langid.identify(df).collect()}
    assert out[50] == out[51] == out[53] == ("und", 0.0) and out[None][0] == "en" and out[52][0] == "de"
    assert langid.identify(df.limit(0)).count() == 0
