"""Removal of repeated passages by hashing lines and sentences.

A text is divided into units: lines, and within a line its sentences. Every line that holds a word is judged as a whole, by its
normalised words (ASCII case folded, punctuation and white space left out), however few. Its division into sentences is
judged too, so that passages set into other lines are found; a sentence of fewer than `min_words` words is too
common to judge by itself: its digest also covers the units before it, back until `min_words` are reached; where the
text begins before that, it is left alone. With `whole_lines=False` lines are units like sentences. Digests have 128 bits and are grouped
over all documents; the earliest ranked occurrence (least id, then least hash of the text, then first in the text) stays and all others go. Only digests, ids and flags
are shuffled; they are written once, and texts move once, to meet their lists of repeated digests.

Defined results: null texts stay null and empty ones empty; a null id ranks last, and rows of one id (or of none) rank by a hash of their
texts, so that identical rows lose the same units and different ones share none; within one text only the first of equal units stays, if any; an empty
table gives an empty table; other columns are carried along, whatever their names; where one has the name of the column of places, this gets a `_` more.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .support import _LANES, _STEP, blocks, join_hot, keep, mix, segment_hash, ship, word_spans

MIN_WORDS = 10
_BREAKS = np.array([b < 128 and not chr(b).isalnum() for b in range(256)])
_BLANK = np.zeros(256, bool)
_BLANK[[32, 9, 11, 12, 13]] = True
_STOP = np.zeros(256, bool)
_STOP[[33, 46, 63]] = True


def unit_bounds(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start of every unit of a block (texts, lines, sentences), and the number of units before each text.

    A unit runs up to the next unit's start; the blanks after it belong to it.
    """
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    gap = _BLANK[data] | (data == 10)
    first = np.zeros(len(data) + 1, bool)
    first[1:] = data == 10
    ends = np.flatnonzero(_STOP[data[:-1]] & gap[1:])  # a full stop before white space
    if len(ends):
        close = offsets[np.searchsorted(offsets, ends, side="right")]  # where the stop's text ends
        solid = np.append(np.flatnonzero(~gap), len(data))
        after = solid[np.searchsorted(solid, ends + 1)]
        first[after[after < close]] = True
    first[offsets] = True
    starts = np.flatnonzero(first[:-1])
    return starts, np.searchsorted(starts, offsets)


#: Two digests in one; they order and compare as a pair.
DIGEST = np.dtype([("a", np.uint64), ("b", np.uint64)])


def _running(words: np.ndarray, step: int) -> tuple[np.ndarray, np.ndarray]:
    """Running sums of the words, each times its own power of `step`, and the powers of its inverse."""
    n = len(words) + 1
    forward = np.cumprod(np.concatenate((np.ones(1, np.uint64), np.full(n - 1, step, np.uint64))))
    back = np.cumprod(np.concatenate((np.ones(1, np.uint64), np.full(n - 1, pow(step, -1, 2**64), np.uint64))))
    return np.concatenate((np.zeros(1, np.uint64), np.cumsum(words * forward[:-1]))), back


def _judge(data: np.ndarray, offsets: np.ndarray, min_words: int, starts: np.ndarray, before: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, Callable]:
    """(words before each unit, units' digests, whether they are judged, digest of the words begin to end with the last `own` removable)."""
    ws, we, _ = word_spans(data, offsets, _BREAKS)
    words = segment_hash(data, ws, we)
    at = np.append(np.searchsorted(ws, starts), len(ws))  # words before each unit
    row_first = np.repeat(at[before[:-1]], np.diff(before))  # words before the unit's text
    # the last unit start from which at least min_words words lie before the unit's end
    need = at[1:] - min_words
    own = np.diff(at)
    unit = np.searchsorted(at[:-1], need, side="right") - 1
    begin = np.where(own >= min_words, at[:-1], at[np.maximum(unit, 0)])
    judged = (own > 0) & (need >= row_first)
    begin = np.maximum(begin, row_first)
    sums = [(*_running(words, _STEP), 11), (*_running(mix(words ^ _LANES[10]), int(_LANES[9])), 13)]

    def digest(begin: np.ndarray, end: np.ndarray, own: np.ndarray) -> np.ndarray:
        out = np.empty(len(begin), DIGEST)
        for name, (total, back, lane) in zip("ab", sums):
            out[name] = mix((total[end] - total[begin]) * back[begin] + (end - begin).astype(np.uint64) * _LANES[lane] + own.astype(np.uint64) * _LANES[12])
        return out

    return at, digest(begin, at[1:], own), judged, digest


def unit_digests(data: np.ndarray, offsets: np.ndarray, min_words: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(starts, units before each text, digests, judged): judged is False where a unit is left alone."""
    starts, before = unit_bounds(data, offsets)
    if not len(starts):
        return starts, before, np.zeros(0, DIGEST), np.zeros(0, bool)
    _, digests, judged, _ = _judge(data, offsets, min_words, starts, before)
    return starts, before, digests, judged


def passages(data: np.ndarray, offsets: np.ndarray, min_words: int, whole_lines: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(unit starts, units before each text, first unit, end unit, digests) of all that is judged: units and, if asked for, whole lines; in order of place."""
    starts, before = unit_bounds(data, offsets)
    if not len(starts):
        zero = np.zeros(0, np.int64)
        return starts, before, zero, zero, np.zeros(0, DIGEST)
    at, digests, judged, digest = _judge(data, offsets, min_words, starts, before)
    unit = np.flatnonzero(judged)
    if not whole_lines:
        return starts, before, unit, unit + 1, digests[unit]
    opens = np.zeros(len(data) + 1, bool)
    opens[1:] = data == 10
    opens[offsets] = True
    first = np.flatnonzero(opens[starts])
    end = np.append(first[1:], len(starts))
    own = at[end] - at[first]
    wordy = np.concatenate(([0], np.cumsum(np.diff(at) > 0)))
    sole = (wordy[end] - wordy[first] == 1) & (own >= min_words)  # the line's one unit of words has this digest already
    line = (own > 0) & ~sole
    first, end, own = first[line], end[line], own[line]
    lines = digest(at[first], at[end], own)
    first, end, digests = np.concatenate((unit, first)), np.concatenate((unit + 1, end)), np.concatenate((digests[unit], lines))
    order = np.lexsort((end, first))
    return starts, before, first[order], end[order], digests[order]


def _occurrences(batches: Iterable[pa.RecordBatch], min_words: int, whole_lines: bool) -> Iterator[pa.RecordBatch]:
    """Each text's distinct judged digests, and whether it holds them more than once."""
    for batch in batches:
        for lo, hi, data, offsets in blocks(batch.column("text")):
            _, before, unit, _, digests = passages(data, offsets, min_words, whole_lines)
            row = np.repeat(np.arange(hi - lo), np.diff(before))[unit]
            order = np.lexsort((digests["b"], digests["a"], row))
            row, digests = row[order], digests[order]
            first = np.ones(len(row), bool)
            first[1:] = (row[1:] != row[:-1]) | (digests[1:] != digests[:-1])
            last = np.append(first[1:], True)
            twice, spot = ~(first & last)[first], pa.array(lo + row[first])
            halves = [pa.array(np.ascontiguousarray(digests[n][first]).view(np.int64)) for n in "ab"]
            yield pa.RecordBatch.from_arrays([*halves, batch.column("key").take(spot), batch.column("mark").take(spot), pa.array(twice)], ["digest", "second", "key", "mark", "twice"])


def cut(text: str, digests: np.ndarray, all_of: np.ndarray, min_words: int, whole_lines: bool = True) -> tuple[str, list[tuple[int, int]]]:
    """The text without its passages of these digests (without all of them, or all but the first), and their places."""
    data = np.frombuffer(text.encode("utf-8"), np.uint8)
    starts, _, first, end, mine = passages(data, np.array([0, len(data)]), min_words, whole_lines)
    ends = np.append(starts[1:], len(data))
    every, seen = dict(zip(digests.tolist(), all_of.tolist())), set()
    hit = np.zeros(len(mine), bool)
    for i, d in enumerate(mine.tolist()):
        if d in every:
            hit[i] = every[d] or d in seen
            seen.add(d)
    edges = np.zeros(len(starts) + 1, np.int64)
    np.add.at(edges, first[hit], 1)
    np.add.at(edges, end[hit], -1)
    gone = np.cumsum(edges[:-1]) > 0
    if not gone.any():
        return text, []
    points = np.cumsum((data & 0xC0) != 0x80)
    keep, spans = np.ones(len(data), bool), []
    for i in np.flatnonzero(gone).tolist():
        a, b = int(starts[i]), int(ends[i])
        if data[b - 1] == 10 and a and data[a - 1] != 10 and not (i and gone[i - 1] and keep[a - 1 : a].sum() == 0 and _line_gone(data, keep, a)):
            b -= 1  # the line's earlier part stays, so does its end
        if b > a:
            keep[a:b] = False
            p, q = int(points[a]) - 1, int(points[b - 1])
            if spans and spans[-1][1] == p:
                spans[-1] = (spans[-1][0], q)
            else:
                spans.append((p, q))
    return data[keep].tobytes().decode("utf-8"), spans


def _line_gone(data: np.ndarray, keep: np.ndarray, a: int) -> bool:
    """Everything of the line before byte a has been removed."""
    line = a
    while line and data[line - 1] != 10:
        line -= 1
    return not keep[line:a].any()


def _apply(batches: Iterable[pa.RecordBatch], min_words: int, whole_lines: bool) -> Iterator[pa.RecordBatch]:
    kind = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))
    for batch in batches:
        for at in range(0, batch.num_rows, 256):
            part = batch.slice(at, 256)
            texts, spans = [], []
            for text, gone in zip(part.column("text"), part.column("gone")):
                if text.is_valid and gone.is_valid:
                    flat = gone.values
                    digests = np.empty(len(flat), DIGEST)
                    for name, column in zip("ab", ("digest", "second")):
                        digests[name] = flat.field(column).to_numpy(zero_copy_only=False).view(np.uint64)
                    new, places = cut(text.as_py(), digests, flat.field("every").to_numpy(zero_copy_only=False), min_words, whole_lines)
                else:
                    new, places = text.as_py(), []
                texts.append(new)
                spans.append([{"start": a, "end": b} for a, b in places])
            yield pa.RecordBatch.from_arrays([part.column("row"), pa.array(texts, pa.string()), pa.array(spans, kind)], ["row", "text", "spans"])


def _marked(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(key, mark, text) of the rows; rows of one key and mark have one text."""
    text = docs[text_col].cast("string")
    return docs.select(docs[id_col].alias("key"), F.xxhash64(text).alias("mark"), text.alias("text"))


def repeated_units(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_words: int = MIN_WORDS, whole_lines: bool = True) -> DataFrame:
    """(key, mark, digest, second, every): what each document loses; every = False where its first unit of the digest stays."""
    ship(docs.sparkSession)
    plain = _marked(docs, id_col, text_col)
    kind = plain.schema["key"].dataType.simpleString()
    seen = keep(plain.mapInArrow(lambda x: _occurrences(x, min_words, whole_lines), f"digest bigint, second bigint, key {kind}, mark bigint, twice boolean"), "line-digests")
    # one digest and a count choose the rows that may repeat; both digests decide among these
    often = seen.groupBy("digest").agg(F.count("*").alias("n"), F.max("twice").alias("more")).where("n > 1 or more").select("digest", "n")
    seen = keep(join_hot(seen, keep(often, "line-often"), ["digest"], "n").drop("n"), "line-repeats")
    rank = F.struct(F.col("key").isNull().alias("last"), "key", "mark")
    keepers = seen.groupBy("digest", "second").agg(F.min(rank).alias("keeper"), F.count("*").alias("n"), F.max("twice").alias("more")).where("n > 1 or more").select("digest", "second", "keeper", "n")
    stays = F.col("key").eqNullSafe(F.col("keeper.key")) & (F.col("mark") == F.col("keeper.mark"))
    return join_hot(seen, keep(keepers, "line-keepers"), ["digest", "second"], "n").where(F.col("twice") | ~stays).select("key", "mark", "digest", "second", (~stays).alias("every"))


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_words: int = MIN_WORDS, removed_col: str = "removed", whole_lines: bool = True) -> DataFrame:
    """All rows and columns, the text without repeated lines and sentences, and `removed_col`: their (start, end) in the original, in characters."""
    lists = repeated_units(docs, id_col, text_col, min_words, whole_lines).groupBy("key", "mark").agg(F.collect_set(F.struct("digest", "second", "every")).alias("gone"))
    text = docs[text_col].cast("string")
    rows = docs.select(F.struct(*[docs[c].alias(f"c{i}") for i, c in enumerate(docs.columns) if c != text_col]).alias("row"), docs[id_col].alias("key"), F.xxhash64(text).alias("mark"), text.alias("text"))
    both = rows.join(lists, rows["key"].eqNullSafe(lists["key"]) & (rows["mark"] == lists["mark"]), "left").select("row", "text", "gone")
    kind = rows.schema["row"].dataType.simpleString()
    out = both.mapInArrow(lambda x: _apply(x, min_words, whole_lines), f"row {kind}, text string, spans array<struct<start:int,end:int>>")
    while removed_col.lower() in (c.lower() for c in docs.columns):
        removed_col += "_"
    return out.select(*[F.col("text" if c == text_col else f"row.c{i}").alias(c) for i, c in enumerate(docs.columns)], F.col("spans").alias(removed_col))
