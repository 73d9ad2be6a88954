"""Toxicity by weak supervision.

Twenty-two voters look at each text: built-in insult lexicons, pattern voters (shouting in marks and capitals, disguised letters, stretched letters,
insults and threats aimed at somebody, dismissals), and lexicons that are mined each from another choice of parts of the labelled rows.
A generative label model learns from the vote patterns of all documents how often each voter speaks on each class, and which
voters depend on each other: within each class the votes form a tree, the one of greatest mutual information, and each voter's rate is
estimated for either vote of the one it depends on. Its posteriors label a bounded sample of rows, on which a linear classifier
over word features is trained. Scores are calibrated on the sample's own labels.

Bounds (parameters): at most `toxic_rows` + `other_rows` labelled rows are used for mining and training; at
most `features` words carry weight. Vote patterns are counted over all documents.

Defined results: null, empty and word-free texts get the score of a text without any known word; rows
without labels are scored like others; with no labelled rows the built-in lexicons alone decide; repeated
rows get equal scores; an empty table gives an empty table.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .support import _LANES, blocks, mix, segment_hash, ship, sort_rows, word_spans

TOXIC_ROWS = 2_000
OTHER_ROWS = 4_000
FEATURES = 512
MINED_VOTERS = 8
MINED_PARTS = 4
#: Words that insult, by voter.
LEXICONS = {
    "intellect": "idiot moron stupid imbecile dumb fool idiota estupido estúpido idiote imbécile crétin dummkopf trottel blöd",
    "worth": "worthless pathetic loser useless failure inutile perdant versager nutzlos inútil perdedor",
    "filth": "trash scum garbage filth vermin ordure racaille abschaum dreck basura escoria",
    "disgust": "disgusting vile revolting dégoûtant ekelhaft widerlich asqueroso repugnante",
    "mockery": "clown joke freak bouffon witzfigur payaso",
    "threat": "kill murder tuer töten matar",
}
#: Words that address or name somebody, and pairs of words that dismiss somebody.
ADDRESS = "you your you're youre u ur he she they him them du dich dir dein ihr euch tu te toi ton vous usted ustedes él ella"
DISMISSALS = "shut up|get lost|go away|hate you|screw you|fuck you|fuck off|drop dead|halt die|halt's maul|verpiss dich|hau ab|ta gueule|ferme la|dégage toi|cállate ya|vete ya|te odio"
PATTERNS = ("shout", "capitals", "marks", "disguised", "stretched", "aimed", "threatened", "dismissed")
#: Bytes that are no part of a word: ASCII other than letters, digits and the apostrophe.
_BREAKS = np.array([b < 128 and not (chr(b).isalnum() or b == 39) for b in range(256)])


def word_keys(words: Iterable[str]) -> np.ndarray:
    """Sorted hashes of words, as row_words gives them."""
    out = []
    for w in words:
        raw = np.frombuffer(w.encode(), np.uint8)
        out.append(segment_hash(raw, np.array([0]), np.array([len(raw)]))[0])
    return np.unique(np.array(out, np.uint64))


def row_words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct word hashes of each text of a block, and the number before each text."""
    starts, ends, before = word_spans(data, offsets, _BREAKS)
    return sort_rows(segment_hash(data, starts, ends), before)


class Finder:
    """Looks many hashes up in a small sorted set of keys with a value each."""

    def __init__(self, keys: np.ndarray, values: np.ndarray):
        order = np.argsort(keys)
        self.keys, self.values = keys[order], values[order]
        self.maybe = np.zeros(1 << 20, bool)
        self.maybe[(self.keys >> np.uint64(44)).astype(np.int64)] = True

    def find(self, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Positions of the hashes that are keys, and their values."""
        at = np.flatnonzero(self.maybe[(hashes >> np.uint64(44)).astype(np.int64)])
        if not len(at) or not len(self.keys):
            return at[:0], self.values[:0]
        k = np.minimum(np.searchsorted(self.keys, hashes[at]), len(self.keys) - 1)
        hit = self.keys[k] == hashes[at]
        return at[hit], self.values[k[hit]]


def _pair_key(first: np.ndarray, second: np.ndarray) -> np.ndarray:
    return mix(first * _LANES[0] + second * _LANES[1])


_INSULTS = word_keys(" ".join(v for k, v in LEXICONS.items() if k != "threat").split())
_THREATS = word_keys(LEXICONS["threat"].split())
_ADDRESS = word_keys(ADDRESS.split())
_DISMISSALS = np.unique(np.concatenate([_pair_key(*(word_keys([w]) for w in pair.split())) for pair in DISMISSALS.split("|")]))


def _among(hashes: np.ndarray, keys: np.ndarray) -> np.ndarray:
    return keys[np.minimum(np.searchsorted(keys, hashes), len(keys) - 1)] == hashes


def pattern_votes(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """One row of votes (0 or 1) for each text of a block, in the order of PATTERNS."""
    rows = len(offsets) - 1
    out = np.zeros((rows, len(PATTERNS)), bool)
    starts, ends, before = word_spans(data, offsets, _BREAKS)
    if not len(starts):
        return out
    words = segment_hash(data, starts, ends)
    row = np.searchsorted(before, np.arange(len(words)), side="right") - 1
    marks = np.diff(np.searchsorted(np.flatnonzero(data == 33), offsets))
    out[:, 0] = marks > np.maximum(3, np.diff(before) // 4)

    def mark(column: int, at: np.ndarray) -> None:
        out[row[at], column] = True

    upper = np.concatenate(([0], np.cumsum((data >= 65) & (data <= 90))))
    loud = (upper[ends] - upper[starts] == ends - starts) & (ends - starts >= 3)
    run = loud[:-2] & loud[1:-1] & loud[2:] & (row[:-2] == row[2:]) if len(loud) > 2 else np.zeros(0, bool)
    mark(1, np.flatnonzero(run))
    bang = (data == 33) | (data == 63)
    triple = np.flatnonzero(bang[:-2] & bang[1:-1] & bang[2:]) if len(data) > 2 else np.zeros(0, int)
    out[np.searchsorted(offsets, triple, side="right") - 1, 2] = True
    letter = ((data | 32) >= 97) & ((data | 32) <= 122)
    odd = np.isin(data, np.frombuffer(b"*@$#", np.uint8))
    masked = np.flatnonzero(letter[:-2] & odd[1:-1] & letter[2:]) if len(data) > 2 else np.zeros(0, int)
    out[np.searchsorted(offsets, masked, side="right") - 1, 3] = True
    same = data[1:] == data[:-1]
    long = np.flatnonzero(same[:-2] & same[1:-1] & same[2:] & letter[:-3]) if len(data) > 3 else np.zeros(0, int)
    out[np.searchsorted(offsets, long, side="right") - 1, 4] = True
    aimed, insult, threat = _among(words, _ADDRESS), _among(words, _INSULTS), _among(words, _THREATS)
    for far in (1, 2, 3):
        near = row[:-far] == row[far:]
        mark(5, np.flatnonzero(near & ((aimed[:-far] & insult[far:]) | (insult[:-far] & aimed[far:]))))
        if far < 3:
            mark(6, np.flatnonzero(near & threat[:-far] & aimed[far:]))
    mark(7, np.flatnonzero((row[:-1] == row[1:]) & _among(_pair_key(words[:-1], words[1:]), _DISMISSALS)))
    return out


@dataclass
class Voters:
    """Each says 'toxic' or abstains: lexicon voters (a word's value tells, bit by bit, which hold it), then pattern voters."""

    finder: Finder
    count: int

    def lexicon_votes(self, hashes: np.ndarray, before: np.ndarray) -> np.ndarray:
        out = np.zeros(len(before) - 1, np.int64)
        at, who = self.finder.find(hashes)
        np.bitwise_or.at(out, np.searchsorted(before, at, side="right") - 1, who)
        return out

    def votes(self, hashes: np.ndarray, before: np.ndarray, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Bit patterns, one for each text."""
        out = self.lexicon_votes(hashes, before)
        return out | (pattern_votes(data, offsets).astype(np.int64) << (self.count + np.arange(len(PATTERNS)))).sum(axis=1)


def _patterns(batches: Iterable[pa.RecordBatch], voters) -> Iterator[pa.RecordBatch]:
    seen: dict[int, int] = {}
    for batch in batches:
        for _, _, data, offsets in blocks(batch.column(0)):
            for p, n in zip(*np.unique(voters.value.votes(*row_words(data, offsets), data, offsets), return_counts=True)):
                seen[int(p)] = seen.get(int(p), 0) + int(n)
    yield pa.RecordBatch.from_arrays([pa.array(list(seen.keys()), pa.int64()), pa.array(list(seen.values()), pa.int64())], ["pattern", "n"])


def _sample_words(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for lo, hi, data, offsets in blocks(batch.column("text")):
            words, before = row_words(data, offsets)
            said = (pattern_votes(data, offsets).astype(np.int64) << np.arange(len(PATTERNS))).sum(axis=1)
            raw = [words[i:j].tobytes() for i, j in zip(before[:-1].tolist(), before[1:].tolist())]
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), batch.column(1).slice(lo, hi - lo), pa.array(said), pa.array(raw, pa.binary())], ["toxic", "part", "said", "words"])


@dataclass
class LabelModel:
    """Class share, and for each class (second axis: voters) the rate at which a voter speaks by its parent's vote (third axis); -1: no parent."""

    share: float
    parents: np.ndarray
    rates: np.ndarray

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        z = np.full(len(votes), np.log(self.share / (1 - self.share)))
        for c, sign in ((0, -1.0), (1, 1.0)):
            up = np.where(self.parents[c] >= 0, votes[:, self.parents[c]], 0).astype(int)
            p = np.take_along_axis(self.rates[c][None], up[..., None], axis=2)[..., 0]
            z += sign * np.log(np.where(votes > 0, p, 1 - p)).sum(axis=1)
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))

    def accuracy(self, votes: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """Share of each voter's words 'toxic' that are right, over counted patterns."""
        p = self.posterior(votes)
        return ((p * counts) @ votes) / np.maximum(1e-9, counts @ votes)


def dependence_tree(votes: np.ndarray, held: np.ndarray) -> np.ndarray:
    """Each voter's parent in the spanning tree of greatest mutual information between votes (rows weigh `held`); the root's is -1."""
    n, m = held.sum() + 2.0, votes.shape[1]
    one = (held @ votes + 1) / n
    both = ((votes * held[:, None]).T @ votes + 2 * np.outer(one, one)) / n
    info = np.zeros((m, m))
    for a in (0, 1):
        for b in (0, 1):
            joint = np.clip(both if a and b else one[:, None] - both if a else one[None] - both if b else 1 - one[:, None] - one[None] + both, 1e-12, 1)
            info += joint * np.log(joint / np.outer(one if a else 1 - one, one if b else 1 - one))
    parents, inside, best, source = np.full(m, -1), np.zeros(m, bool), np.full(m, -np.inf), np.zeros(m, int)
    at = 0
    for _ in range(m - 1):
        inside[at] = True
        closer = ~inside & (info[at] > best)
        best[closer], source[closer] = info[at][closer], at
        at = int(np.argmax(np.where(inside, -np.inf, best)))
        parents[at] = source[at]
    return parents


def fit_label_model(patterns: np.ndarray, counts: np.ndarray, first: np.ndarray, share: float, rounds: int = 30, firm: float = 0.1) -> LabelModel:
    """Expectation maximisation over counted vote patterns (rows of 0 and 1), begun from the rates `first` (class, voter).

    `first` goes on to stand for a share `firm` of the rows, so that voters who never speak together (on texts of different
    languages) stay in one class. Voters count as independent in the first half of the rounds; then each class's tree of
    dependence is found, and found again in each round.
    """
    m = patterns.shape[1]
    rates = np.repeat(np.clip(first, 1e-3, 0.999)[:, :, None], 2, axis=2)
    model = LabelModel(float(np.clip(share, 0.01, 0.5)), np.full((2, m), -1), rates)
    if not len(counts):
        return model
    for turn in range(rounds):
        p = model.posterior(patterns)
        parents, rates = np.full((2, m), -1), np.empty((2, m, 2))
        for c, q in ((0, 1 - p), (1, p)):
            held = q * counts
            prior = firm * held.sum() + 1.0
            plain = (held @ patterns + prior * first[c]) / (held.sum() + prior)
            rates[c] = plain[:, None]
            if turn >= rounds // 2 and m > 1:
                parents[c] = dependence_tree(patterns, held)
                for i in np.flatnonzero(parents[c] >= 0):
                    up = patterns[:, parents[c][i]] > 0
                    for v, side in ((0, ~up), (1, up)):
                        rates[c, i, v] = (held[side] @ patterns[side, i] + 5 * plain[i]) / (held[side].sum() + 5)
        model = LabelModel(float(np.clip((p * counts).sum() / counts.sum(), 0.005, 0.5)), parents, np.clip(rates, 1e-4, 0.9999))
    return model


def _bits(patterns: np.ndarray, m: int) -> np.ndarray:
    return ((patterns[:, None] >> np.arange(m)) & 1).astype(float)


def _mine(words: np.ndarray, row: np.ndarray, toxic: np.ndarray, among: np.ndarray) -> np.ndarray:
    """Hashes of words that occur almost only in toxic rows of those marked in `among`."""
    keys, at = np.unique(words, return_inverse=True)
    yes = np.bincount(at, toxic[row], len(keys))
    no = np.bincount(at, 1 - toxic[row], len(keys))
    share = max(1e-6, toxic[among].mean() if among.any() else 0.0)
    odds = ((yes + 0.2) / share) / ((no + 0.2) / max(1e-6, 1 - share))
    return keys[(yes >= max(4, 0.006 * toxic.sum())) & (odds > 20)]


def fit_linear(x: np.ndarray, y: np.ndarray, l2: float = 1e-3, steps: int = 400, rate: float = 0.1) -> tuple[np.ndarray, float]:
    """Logistic regression on soft labels by Adam."""
    w, b = np.zeros(x.shape[1]), 0.0
    m, v = np.zeros(len(w) + 1), np.zeros(len(w) + 1)
    for t in range(1, steps + 1):
        d = (1 / (1 + np.exp(-np.clip(x @ w + b, -30, 30))) - y) / max(1, len(y))
        g = np.append(x.T @ d + l2 * w, d.sum())
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        step = rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
        w, b = w - step[:-1], b - step[-1]
    return w, float(b)


def held_out(key: str | F.Column, mod: int, rest: int) -> F.Column:
    """crc32 of the key as text leaves this rest."""
    return F.crc32(F.coalesce(F.col(key).cast("string"), F.lit("")).cast("binary")) % mod == rest


@dataclass
class ToxicityModel:
    finder: Finder
    bias: float
    scale: tuple[float, float]
    label_model: LabelModel

    def scores(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        words, before = row_words(data, offsets)
        at, weight = self.finder.find(words)
        row = np.searchsorted(before, at, side="right") - 1
        z = self.bias + np.bincount(row, weight, len(offsets) - 1)
        return 1 / (1 + np.exp(-np.clip(self.scale[0] * z + self.scale[1], -30, 30)))


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", toxic_rows: int = TOXIC_ROWS, other_rows: int = OTHER_ROWS, features: int = FEATURES) -> ToxicityModel:
    """Learn from labels of rows that are not held out and from the vote patterns of all texts."""
    ship(docs.sparkSession)
    sc = docs.sparkSession.sparkContext
    marked = labels.select(labels[id_col].alias("key"), labels[label_col].cast("int").alias("toxic")).where("key is not null and toxic in (0, 1)").where(~held_out("key", 5, 0))
    marked = marked.groupBy("key").agg(F.max("toxic").alias("toxic"))
    part = lambda t, n: marked.where(F.col("toxic") == t).orderBy(F.xxhash64("key"), "key").limit(n)
    chosen = part(1, toxic_rows).union(part(0, other_rows))
    plain = docs.select(docs[id_col].alias("key"), docs[text_col].cast("string").alias("text"))
    rows = plain.join(F.broadcast(chosen), "key").select("toxic", F.xxhash64("text").alias("part"), "text").mapInArrow(_sample_words, "toxic int, part bigint, said bigint, words binary").collect()
    rows.sort(key=lambda r: (r["part"], r["toxic"]))
    toxic = np.array([r["toxic"] for r in rows], float)
    each = [np.frombuffer(r["words"], np.uint64) for r in rows]
    before = np.concatenate(([0], np.cumsum([len(e) for e in each]))).astype(np.int64)
    words = np.concatenate([np.zeros(0, np.uint64), *each])
    row = np.repeat(np.arange(len(rows)), np.diff(before))

    held: dict[int, int] = {}  # voters by word, bit by bit
    for i, text in enumerate(LEXICONS.values()):
        for w in word_keys(text.split()).tolist():
            held[w] = held.get(w, 0) | 1 << i
    built_in = np.array(sorted(held), np.uint64)
    part = np.array([r["part"] for r in rows], np.int64)
    for j in range(MINED_VOTERS if len(rows) else 0):  # each from another choice of parts of the labelled rows
        mine = (part + j) % MINED_VOTERS < MINED_PARTS
        here = mine[row]
        for w in _mine(words[here], row[here], np.where(mine, toxic, 0.0), mine).tolist():
            held[w] = held.get(w, 0) | 1 << len(LEXICONS) + j
    keys = np.array(list(held), np.uint64)
    n_lex = len(LEXICONS) + MINED_VOTERS
    voters = Voters(Finder(keys, np.array(list(held.values()), np.int64)), n_lex)
    m = n_lex + len(PATTERNS)

    counted = plain.select("text").mapInArrow(lambda x, v=sc.broadcast(voters): _patterns(x, v), "pattern bigint, n bigint").groupBy("pattern").agg(F.sum("n").alias("n")).collect()
    patterns = _bits(np.array([r["pattern"] for r in counted], np.int64), m) if counted else np.zeros((0, m))
    counts = np.array([r["n"] for r in counted], float)

    said = np.array([r["said"] for r in rows], np.int64)
    votes = _bits(voters.lexicon_votes(words, before) | said << n_lex, m) if len(rows) else np.zeros((0, m))
    first = np.stack([np.full(m, 0.02), np.full(m, 0.3)])
    if len(rows):
        for c in (0, 1):
            own = votes[toxic == c]
            first[c] = (own.sum(axis=0) + first[c]) / (len(own) + 1)
    model = fit_label_model(patterns, counts, first, 0.1)

    posterior = model.posterior(votes) if len(rows) else np.zeros(0)
    vocabulary, at = np.unique(words, return_inverse=True)
    yes, no = np.bincount(at, posterior[row], len(vocabulary)), np.bincount(at, 1 - posterior[row], len(vocabulary))
    gap = np.abs(np.log((yes + 0.5) / (posterior.sum() + 1)) - np.log((no + 0.5) / ((1 - posterior).sum() + 1)))
    gap = np.where(yes + no >= 3, gap * np.sqrt(np.minimum(yes + no, 30)), 0)
    picked = np.flatnonzero(gap > 0)
    picked = np.sort(picked[np.argsort(-gap[picked])[:features]])
    place = np.full(len(vocabulary), -1)
    place[picked] = np.arange(len(picked))
    x = np.zeros((len(rows), len(picked)), np.float32)
    mine = place[at] >= 0
    x[row[mine], place[at[mine]]] = 1
    if len(rows) and posterior.max() > 0.5 > posterior.min():
        w, b = fit_linear(x, posterior, l2=1e-4, steps=800)
        z = x @ w + b
        (scale,), shift = fit_linear(z[:, None], toxic, l2=0, steps=200) if 0 < toxic.sum() < len(toxic) else ((1.0,), 0.0)
        weights, known = w, vocabulary[picked]
        # the sample holds more toxic rows than the corpus: take the label model's share as the base
        shift += np.log(model.share / (1 - model.share)) - np.log(max(1, toxic.sum()) / max(1, len(toxic) - toxic.sum())) if toxic.sum() else 0.0
        scale = max(scale, 0.1)
    else:
        known, weights, b, scale, shift = built_in, np.full(len(built_in), 3.0), -2.0, 1.0, 0.0
    return ToxicityModel(Finder(known, weights), b, (float(scale), float(shift)), model)


def _score(batches: Iterable[pa.RecordBatch], model) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for lo, hi, data, offsets in blocks(batch.column(1)):
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array(model.value.scores(data, offsets))], ["key", "score"])


def score(docs: DataFrame, model: ToxicityModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The id column and `score` (0 to 1) of every row."""
    ship(docs.sparkSession)
    plain = docs.select(docs[id_col].alias("key"), docs[text_col].cast("string").alias("text"))
    sent = docs.sparkSession.sparkContext.broadcast(model)
    return plain.mapInArrow(lambda x: _score(x, sent), f"key {plain.schema['key'].dataType.simpleString()}, score double").withColumnRenamed("key", id_col)


def toxicity(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic") -> DataFrame:
    """Fit and score: the id column, held_out, score and predicted (score >= 0.5)."""
    ship(docs.sparkSession)
    out = score(docs, fit(docs, labels, id_col, text_col, label_col), id_col, text_col)
    return out.select(id_col, held_out(id_col, 5, 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
