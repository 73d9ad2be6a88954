"""Language identification by cross-parsing entropy.

A suffix automaton of labelled text is built for each language. A text is parsed greedily into the longest phrases
that occur in a language's text; the language with the least entropy (phrases for each symbol, times the logarithm of what the language
learned from, so that languages of less text do not lose by it) wins. The automata are sparse: rows of transitions are
laid over one another in one array, each entry with its owner. Many texts are stepped through all languages at once, in lanes of 1,024 symbols. A
lane after a text's first begins wherever the one before it ended: all lanes are parsed from the root at once, then each is parsed again
from its predecessor's last state, up to where both parses hold the same state. So phrases run over the ends of lanes and the result does not depend on them.

Symbols: letters, lower-cased; every run of other characters is one blank. Letters seen in no training text
match nowhere.

Bounds (parameters): each language learns from at most `train_docs` documents and `train_symbols` symbols.

Defined results: null texts and texts without a letter are `und` with score 0; ties go to the language that comes first
in order; with nothing to learn from every text is `und`; repeated rows get equal results; an empty table gives an
empty table.
"""

from __future__ import annotations

import sys
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .support import ship
from .toxicity import held_out

TRAIN_DOCS = 60
TRAIN_SYMBOLS = 24_000
LANE = 1_024
LANES = 4_096
BLANK, STRANGE = 0, 1


def letters() -> np.ndarray:
    """For each code point: its lower-cased letter's code point, or 0 for what is no letter."""
    out = np.zeros(sys.maxunicode + 1, np.int32)
    for c in range(sys.maxunicode + 1):
        if chr(c).isalpha():
            out[c] = ord(chr(c).lower()[0])
    return out


_letters: list[np.ndarray] = []


def letter_table() -> np.ndarray:
    if not _letters:
        _letters.append(letters())
    return _letters[0]


def symbols(text: str, alphabet: np.ndarray | None = None) -> np.ndarray:
    """The text's letters (or their places in `alphabet`) with one blank for each run of other characters."""
    points = letter_table()[np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.int32)]
    if len(points) > 1:
        points = points[np.concatenate(([True], (points[1:] != 0) | (points[:-1] != 0)))]
    return points if alphabet is None else alphabet[points]


def suffix_automaton(text: list[int]) -> list[dict[int, int]]:
    """Transitions of the automaton of all substrings: the next state by symbol, for each state; the root is 0."""
    moves: list[dict[int, int]] = [{}]
    link, length, last = [-1], [0], 0
    for s in text:
        if s < 0:  # a border between documents: no phrase runs over it
            last = 0
            continue
        if (q := moves[last].get(s)) is not None and length[q] == length[last] + 1:
            last = q
            continue
        cur = len(moves)
        moves.append({})
        length.append(length[last] + 1)
        link.append(0)
        p = last
        while p >= 0 and s not in moves[p]:
            moves[p][s] = cur
            p = link[p]
        if p >= 0:
            q = moves[p][s]
            if length[p] + 1 == length[q]:
                link[cur] = q
            else:
                copy = len(moves)
                moves.append(dict(moves[q]))
                length.append(length[p] + 1)
                link.append(link[q])
                while p >= 0 and moves[p].get(s) == q:
                    moves[p][s] = copy
                    p = link[p]
                link[q] = copy
                if length[cur] == length[copy]:  # the state meant is the copy itself
                    cur = copy
                else:
                    link[cur] = copy
        last = cur
    return moves


def _columns(lanes: list[np.ndarray]) -> np.ndarray:
    out = np.zeros((max(map(len, lanes), default=0), len(lanes)), np.int32)
    for j, c in enumerate(lanes):
        out[: len(c), j] = c
    return out


@dataclass
class Automata:
    """Transitions of all languages. A state is the place where its row begins: symbol s leads from q to `target[q + s]`, where `owner[q + s]` is q."""

    owner: np.ndarray
    target: np.ndarray

    def step(self, state: np.ndarray, symbol: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The next states, and where there is none."""
        at = state + symbol
        return self.target.take(at), self.owner.take(at) != state


def lay(languages: list[list[dict[int, int]]], width: int) -> tuple[Automata, np.ndarray]:
    """The languages' automata in shared arrays, and their roots: each state's row begins where its entries find room and no other row begins."""
    owners, targets, roots, first = [], [], [], 0
    for moves in languages:
        size = 2 * sum(map(len, moves)) + 2 * len(moves) + 2 * width
        free = unused = (1 << size) - 1
        base = [0] * len(moves)
        for q in sorted(range(len(moves)), key=lambda q: -len(moves[q])):
            room = unused
            for s in moves[q]:
                room &= free >> s
            while not room:  # rows that do not interlock: the array grows
                more = ((1 << size) - 1) << size
                free, unused, size = free | more, unused | more, 2 * size
                room = unused
                for s in moves[q]:
                    room &= free >> s
            spot = room & -room
            base[q] = spot.bit_length() - 1
            unused ^= spot
            for s in moves[q]:
                free ^= spot << s
        size = max(base, default=0) + width
        owner, target = np.full(size, -1, np.int32), np.zeros(size, np.int32)
        entries = np.array([(base[q] + s, base[q], base[to]) for q, m in enumerate(moves) for s, to in m.items()], np.int64).reshape(-1, 3)
        owner[entries[:, 0]], target[entries[:, 0]] = entries[:, 1] + first, entries[:, 2] + first
        owners.append(owner)
        targets.append(target)
        roots.append(base[0] + first)
        first += size
    empty = [np.full(width, -1, np.int32)]
    return Automata(np.concatenate(owners or empty), np.concatenate(targets or empty)), np.array(roots, np.int32)


@dataclass
class LanguageModel:
    """The automata of all languages, with the number of symbols each learned from."""

    names: list[str]
    alphabet: np.ndarray
    automata: Automata
    roots: np.ndarray
    learned: np.ndarray

    def _move(self, now: np.ndarray, s: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Next states of (languages, lanes), and where a phrase begins."""
        then, miss = self.automata.step(now, s)
        home = self.roots[:, None]
        if miss.any():
            lang, lane = np.nonzero(miss)
            to, unknown = self.automata.step(self.roots[lang], s[lane])
            then[lang, lane] = np.where(unknown, self.roots[lang], to)
        return then, miss | (now == home)  # the root is held only at a text's start and after a letter that matches nowhere

    def _parse(self, lanes: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        """Phrases and last states of lanes (longest first) parsed from the roots."""
        sizes = np.array([len(c) for c in lanes])
        steps = _columns(lanes)
        state = np.repeat(self.roots[:, None], len(lanes), axis=1)
        count = np.zeros(state.shape)
        alive = np.searchsorted(-sizes, -np.arange(len(steps)), side="left")  # lanes longer than the step
        for t, k in enumerate(alive.tolist()):
            state[:, :k], begun = self._move(state[:, :k], steps[t, :k])
            count[:, :k] += begun
        return count, state

    def _parse_on(self, lanes: list[np.ndarray], start: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """How many phrases more lanes have when parsed from `start` instead of the roots, and their last states: -1 where both parses met."""
        more, ended = np.zeros(start.shape), np.full(start.shape, -1, np.int32)
        at, sizes, steps = np.arange(len(lanes)), np.array([len(c) for c in lanes]), _columns(lanes)
        mine, plain = start.copy(), np.repeat(self.roots[:, None], len(lanes), axis=1)
        for t in range(len(steps)):
            if t % 8 == 0 or t >= sizes.min(initial=LANE):
                done = sizes <= t
                ended[:, at[done]] = np.where(mine[:, done] == plain[:, done], -1, mine[:, done])
                left = ~done & (mine != plain).any(axis=0)
                at, sizes, steps, mine, plain = at[left], sizes[left], steps[:, left], mine[:, left], plain[:, left]
                if not len(at):
                    return more, ended
            mine, begun = self._move(mine, steps[t])
            more[:, at] += begun
            plain, begun = self._move(plain, steps[t])
            more[:, at] -= begun
        ended[:, at] = np.where(mine == plain, -1, mine)
        return more, ended

    def phrases(self, rows: list[np.ndarray]) -> np.ndarray:
        """Phrases of each row of symbols in each language."""
        cuts = [(i, a) for i, r in enumerate(rows) for a in range(0, len(r), LANE)]
        cuts.sort(key=lambda c: -min(LANE, len(rows[c[0]]) - c[1]))
        lanes = [rows[i][a : a + LANE] for i, a in cuts]
        count, plain = np.zeros((len(self.names), len(lanes))), np.zeros((len(self.names), len(lanes)), np.int32)
        for lo in range(0, len(lanes), LANES):
            count[:, lo : lo + LANES], plain[:, lo : lo + LANES] = self._parse(lanes[lo : lo + LANES])
        place = {c: j for j, c in enumerate(cuts)}
        before = np.array([place.get((i, a - LANE), -1) for i, a in cuts], int)
        more, last, start = np.zeros(count.shape), plain.copy(), np.repeat(self.roots[:, None], len(lanes), axis=1)
        while True:  # lanes that did not begin where their predecessor ends; mostly one turn, as parses meet soon
            wrong = np.flatnonzero((before >= 0) & (last[:, before] != start).any(axis=0)) if len(lanes) else ()
            if not len(wrong):
                break
            start[:, wrong] = last[:, before[wrong]]
            for lo in range(0, len(wrong), LANES):
                some = wrong[lo : lo + LANES]
                more[:, some], ended = self._parse_on([lanes[j] for j in some], start[:, some])
                last[:, some] = np.where(ended < 0, plain[:, some], ended)
        out = np.zeros((len(rows), len(self.names)))
        np.add.at(out, np.array([i for i, _ in cuts], int), (count + more).T)
        return out

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        rows, at = [], []
        for i, t in enumerate(texts):
            if t and self.names:
                row = symbols(t, self.alphabet)
                if (row != BLANK).any():
                    rows.append(row)
                    at.append(i)
        names, scores = ["und"] * len(texts), [0.0] * len(texts)
        if rows:
            rate = self.phrases(rows) / np.array([len(r) for r in rows])[:, None] * np.log2(self.learned + 2.0)
            best = rate.argmin(axis=1)
            ranked = np.sort(rate, axis=1)
            sure = 1 - ranked[:, 0] / ranked[:, 1] if rate.shape[1] > 1 else np.ones(len(rows))
            for i, b, s in zip(at, best, sure):
                names[i], scores[i] = self.names[b], float(0.5 + 0.5 * s)
        return names, scores


def fit(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", train_docs: int = TRAIN_DOCS, train_symbols: int = TRAIN_SYMBOLS) -> LanguageModel:
    """Learn from rows that are not held out and have a language."""
    plain = docs.select(docs[id_col].alias("key"), docs[text_col].cast("string").alias("text"), docs[lang_col].cast("string").alias("lang"))
    ready = plain.where("lang is not null").where(~held_out("key", 3, 1))
    ranked = ready.where(F.length("text") > 0).select("lang", "text", F.xxhash64("key").alias("turn"))
    # one row per language and draw, found by partial aggregation: the rows of least hash, in `train_docs` classes
    drawn = ranked.groupBy("lang", F.pmod("turn", F.lit(train_docs)).alias("draw")).agg(F.min(F.struct("turn", F.substring("text", 1, train_symbols).alias("text"))).alias("row"))
    pieces: dict[str, list[np.ndarray]] = {}
    for r in sorted(drawn.select("lang", "draw", "row.text").collect(), key=lambda r: (r["lang"], r["draw"])):
        pieces.setdefault(r["lang"], []).append(symbols(r["text"]))
    names, texts = sorted(pieces), {}
    for lang in names:
        share = max(1, train_symbols // len(pieces[lang]))
        texts[lang] = [p[:share] for p in pieces[lang] if len(p)]
        left = train_symbols - sum(map(len, texts[lang]))
        for p in pieces[lang]:
            if left > 0 and len(p) > share:
                texts[lang].append(p[share : share + left])
                left -= len(texts[lang][-1])
    known = np.unique(np.concatenate([np.zeros(1, np.int32), *(p for ps in texts.values() for p in ps)]))
    alphabet = np.full(sys.maxunicode + 1, STRANGE, np.int32)
    alphabet[0] = BLANK
    for i, c in enumerate(known[known > 0]):
        alphabet[c] = i + 2
    automata = []
    for lang in names:
        row: list[int] = []
        for p in texts[lang]:
            row.extend(alphabet[p].tolist())
            row.append(-1)
        automata.append(suffix_automaton(row))
    laid, roots = lay(automata, int(alphabet.max()) + 1)
    return LanguageModel(names, alphabet, laid, roots, np.array([sum(map(len, texts[lang])) for lang in names], float))


def _predict(batches: Iterable[pa.RecordBatch], model) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, 2048):
            part = batch.slice(at, 2048)
            names, scores = model.value.predict(part.column(1).to_pylist())
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(names, pa.string()), pa.array(scores, pa.float64())], ["key", "lang_pred", "score"])


def identify(docs: DataFrame, model: LanguageModel | None = None, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """The id column, held_out, lang_pred and score of every row; fits a model on `docs` where none is given."""
    ship(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(model or fit(docs, id_col, text_col, lang_col))
    plain = docs.select(docs[id_col].alias("key"), docs[text_col].cast("string").alias("text"))
    out = plain.mapInArrow(lambda x: _predict(x, sent), f"key {plain.schema['key'].dataType.simpleString()}, lang_pred string, score double")
    return out.select(F.col("key").alias(id_col), held_out("key", 3, 1).alias("held_out"), "lang_pred", "score")
