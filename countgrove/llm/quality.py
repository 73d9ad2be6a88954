"""Quality classifier by co-training.

Two views of a document, its text (how varied, repetitive, shouted or symbol-laden it is) and its metadata (source, language, length),
get a logistic classifier each. Over rounds each view labels the documents it is surest of, out of all that have no label, and these join the
training rows of the other view. Each view is then calibrated on labelled rows that neither trained on, and a last
logistic step over both calibrated views scores all documents.

Both views' features are written once. A round takes two kinds of passes over them: one counts the views' scores of all unlabelled rows in fine steps,
from which follow the scores that the surest `share` of each side reach (a view that labelled rows kept apart do not bear out teaches nothing); the others sum the gradients and curvatures of Newton's method, a
matrix of features for each view. So any number of rows may carry pseudo-labels, and only such sums reach the driver. Pseudo-labelled rows
together weigh as much as the labelled ones at most, at every size.

Bounds (parameters): at most `labelled_rows` labelled rows are used; the commonest `KINDS` values of a category have a feature each, the others share hashed ones.

Defined results: null metadata are a category of their own and a null length is the text's; null and empty texts have the
features of an empty text; without labels of both kinds every score is 0.5 and every row is predicted good;
repeated rows get equal scores; an empty table gives an empty table.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .support import blocks, keep, per_row_sum, segment_hash, ship, sort_rows, word_spans
from .toxicity import held_out

LABELLED_ROWS = 8_000
ROUNDS = 4
HASHED = 16
KINDS = 200
STEPS = 2_048
MOST_LOGIT = 30.0
_CLASSES = {"upper": range(65, 91), "lower": [*range(97, 123), *range(128, 256)], "digit": range(48, 58), "symbol": [ord(c) for c in "$%&*#@^~<>{}[]=+_\\"], "bar": [124], "shout": [33], "stop": [46, 44, 59, 58, 63], "line": [10]}
_LUT = {}
for _name, _codes in _CLASSES.items():
    _LUT[_name] = np.zeros(256, np.int64)
    _LUT[_name][list(_codes)] = 1


def content_features(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """One row of numbers for each text of a block."""
    size = np.diff(offsets).astype(float)
    starts, ends, before = word_spans(data, offsets)
    words = segment_hash(data, starts, ends)
    n = np.diff(before).astype(float)
    kinds = np.diff(sort_rows(words, before)[1]).astype(float)
    again = np.zeros(len(words), np.int64)
    again[1:] = words[1:] == words[:-1]
    again[before[:-1][before[:-1] < len(words)]] = 0
    share = lambda name: per_row_sum(_LUT[name][data], offsets) / np.maximum(1, size)
    logn = np.log1p(n)
    varied = kinds / np.maximum(1, n)
    columns = [
        logn, varied, np.log1p(kinds), logn - np.log1p(kinds), varied * logn, per_row_sum(again, before) / np.maximum(1, n),
        np.minimum(30, size / np.maximum(1, n)), *(share(c) for c in _LUT),
    ]
    x = np.stack(columns, axis=1)
    return np.concatenate([x, np.sqrt(x[:, 5:])], axis=1)


def metadata_features(kinds: list[list[str | None]], length: np.ndarray, known: tuple[dict, ...]) -> np.ndarray:
    """A cell for each known category, hashed ones for others, and the logarithm of the length."""
    width = sum(len(k) + HASHED for k in known)
    x, first = np.zeros((len(length), width + 2)), 0
    for values, cells in zip(kinds, known):
        at = [cells[v] if v in cells else len(cells) + zlib.crc32(("" if v is None else "=" + v).encode()) % HASHED for v in values]
        x[np.arange(len(at)), first + np.array(at, int)] = 1
        first += len(cells) + HASHED
    x[:, -2] = np.log1p(length)
    x[:, -1] = x[:, -2] ** 2
    return x


@dataclass
class Logistic:
    mean: np.ndarray
    scale: np.ndarray
    weight: np.ndarray
    bias: float

    def logits(self, x: np.ndarray) -> np.ndarray:
        return np.clip(((x - self.mean) / self.scale) @ self.weight + self.bias, -MOST_LOGIT, MOST_LOGIT)


def fit_logistic(x: np.ndarray, y: np.ndarray, l2: float = 1.0, steps: int = 25) -> Logistic:
    """Newton's method on standardised features."""
    mean, scale = x.mean(axis=0), x.std(axis=0)
    scale[scale < 1e-9] = 1
    z = np.concatenate([(x - mean) / scale, np.ones((len(x), 1))], axis=1)
    w = np.zeros(z.shape[1])
    ridge = np.full(len(w), l2)
    ridge[-1] = 1e-6
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        g = z.T @ (p - y) + ridge * w
        h = (z * np.maximum(p * (1 - p), 1e-6)[:, None]).T @ z + np.diag(ridge)
        step = np.linalg.solve(h, g)
        w = w - step * min(1.0, 5 / max(1e-9, np.abs(step).max()))
        if np.abs(step).max() < 1e-6:
            break
    return Logistic(mean, scale, w[:-1], float(w[-1]))


@dataclass
class QualityModel:
    views: tuple[Logistic, Logistic] | None
    joint: Logistic | None
    kinds: tuple[dict, ...]

    def scores(self, content: np.ndarray, metadata: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Probabilities of good quality: by text, by metadata, by both."""
        if self.views is None:
            even = np.full(len(content), 0.5)
            return even, even, even
        z = np.stack([self.views[0].logits(content), self.views[1].logits(metadata)], axis=1)
        each = 1 / (1 + np.exp(-z))
        return each[:, 0], each[:, 1], 1 / (1 + np.exp(-self.joint.logits(z)))


class Round:
    """The views of a round, and from which logits on each side (bad, good) a view labels rows for the other."""

    def __init__(self, views: list[Logistic], edges: list[tuple[float, float]]):
        self.views, self.edges = views, edges


def pseudo_labels(x: tuple[np.ndarray, np.ndarray], rounds: list[Round]) -> np.ndarray:
    """What each view is told of each row by the other: 1, 0, or -1 for nothing; the first round to tell decides."""
    out = np.full((2, len(x[0])), -1)
    for r in rounds:
        for v in (0, 1):
            z = r.views[v].logits(x[v])
            said = np.where(z >= r.edges[v][1], 1, np.where(z <= r.edges[v][0], 0, -1))
            out[1 - v] = np.where(out[1 - v] < 0, said, out[1 - v])
    return out


def newton_sums(z: np.ndarray, y: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Gradient and curvature of the logistic loss at weights w, flat, after the number of rows; z has a column of ones."""
    p = 1 / (1 + np.exp(-np.clip(z @ w, -MOST_LOGIT, MOST_LOGIT)))
    return np.concatenate(([len(y)], z.T @ (p - y), ((z * np.maximum(p * (1 - p), 1e-6)[:, None]).T @ z).ravel()))


def _standard(model: Logistic, x: np.ndarray) -> np.ndarray:
    return np.concatenate([(x - model.mean) / model.scale, np.ones((len(x), 1))], axis=1)


def thresholds(counts: np.ndarray, share: float, sure: float) -> tuple[float, float]:
    """From counts of logits in fine steps: the logits that the surest `share` of rows reach on either side, no less sure than `sure`."""
    grid = np.linspace(-MOST_LOGIT, MOST_LOGIT, STEPS + 1)
    least, most = np.log(sure / (1 - sure)), share * counts.sum()
    down = np.searchsorted(np.cumsum(counts), most, side="right")  # whole steps that hold no more than the share
    up = np.searchsorted(np.cumsum(counts[::-1]), most, side="right")
    return min(grid[down], -least), max(grid[STEPS - up], least)


def trusted(edges: tuple[float, float], z: np.ndarray, y: np.ndarray, sure: float, gain: float = 0.1) -> tuple[float, float]:
    """The thresholds, less those beyond which labelled rows (logits z, labels y) do not bear the view out.

    A view teaches nothing unless it lowers the loss on these rows by a share of `gain` from that of the classes' shares alone.
    """
    base = np.clip(y.mean(), 1e-6, 1 - 1e-6)
    alone = -(base * np.log(base) + (1 - base) * np.log(1 - base))
    if np.mean(np.logaddexp(0, np.where(y == 1, -z, z))) > (1 - gain) * alone:
        return -np.inf, np.inf
    right = [np.mean(y[far] == side) if far.any() else 0.0 for side, far in ((0, z <= edges[0]), (1, z >= edges[1]))]
    return edges[0] if right[0] >= sure else -np.inf, edges[1] if right[1] >= sure else np.inf


def co_train(content: np.ndarray, metadata: np.ndarray, labels: np.ndarray, pool, rounds: int = ROUNDS, share: float = 0.05, sure: float = 0.95, steps: int = 4, l2: float = 1.0) -> QualityModel:
    """labels: 1 or 0. `pool(work)` gives the sum of work(content, metadata) (an array) over blocks of all unlabelled rows."""
    if len(labels) < 4 or len(set(labels.tolist())) < 2:
        return QualityModel(None, None, ())
    at = np.arange(len(labels))
    check = at[at % 4 == 0] if all(set(labels[at % 4 == r].tolist()) == {0, 1} for r in (0, 1)) else at
    train = at[at % 4 != 0] if len(check) < len(at) else at
    x = (content, metadata)
    y = labels[train].astype(float)
    views = [fit_logistic(x[v][train], y, l2) for v in (0, 1)]
    done: list[Round] = []
    for _ in range(rounds):
        now = list(views)

        def count(c: np.ndarray, m: np.ndarray, now=now) -> np.ndarray:
            step = lambda z: np.minimum(((z + MOST_LOGIT) / (2 * MOST_LOGIT) * STEPS).astype(int), STEPS - 1)
            return np.concatenate([np.bincount(step(now[v].logits(a)), minlength=STEPS) for v, a in ((0, c), (1, m))]).astype(float)

        counts = pool(count).reshape(2, STEPS)
        done = [*done, Round(now, [trusted(thresholds(counts[v], share, sure), now[v].logits(x[v][check]), labels[check], sure) for v in (0, 1)])]
        for _ in range(steps):
            weights = [np.append(v.weight, v.bias) for v in views]

            def sums(c: np.ndarray, m: np.ndarray, done=done, views=tuple(views), weights=weights) -> np.ndarray:
                told, parts = pseudo_labels((c, m), done), []
                for v, a in ((0, c), (1, m)):
                    mine = told[v] >= 0
                    parts.append(newton_sums(_standard(views[v], a[mine]), told[v][mine].astype(float), weights[v]))
                return np.concatenate(parts)

            total, first, far = pool(sums), 0, 0.0
            for v in (0, 1):
                d = len(weights[v])
                part = total[first : first + 1 + d + d * d]
                first += len(part)
                own = newton_sums(_standard(views[v], x[v][train]), y, weights[v])
                both = own + part * min(1.0, len(train) / max(1.0, part[0]))
                ridge = np.append(np.full(d - 1, l2), 1e-6)
                step = np.linalg.solve(both[1 + d :].reshape(d, d) + np.diag(ridge), both[1 : 1 + d] + ridge * weights[v])
                w = weights[v] - step * min(1.0, 5 / max(1e-9, np.abs(step).max()))
                views[v] = Logistic(views[v].mean, views[v].scale, w[:-1], float(w[-1]))
                far = max(far, float(np.abs(step).max()))
            if far < 1e-3:
                break
    z = np.stack([views[v].logits(x[v][check]) for v in (0, 1)], axis=1)
    y = labels[check].astype(float)
    for v in (0, 1):  # calibration: a scale and a shift of each view's logits
        c = fit_logistic(z[:, [v]], y, l2=0.1)
        slope = max(0.05, c.weight[0] / c.scale[0]) if v == 0 else max(0.0, c.weight[0] / c.scale[0])
        shift = c.bias - slope * c.mean[0]
        views[v].weight, views[v].bias = views[v].weight * slope, views[v].bias * slope + shift
    z = np.stack([views[v].logits(x[v][check]) for v in (0, 1)], axis=1)
    return QualityModel((views[0], views[1]), fit_logistic(z, y, l2=0.1), ())


def _features(batch: pa.RecordBatch, known: tuple[dict, ...]) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    for lo, hi, data, offsets in blocks(batch.column("text")):
        values = [batch.column(f"kind{j}").slice(lo, hi - lo).to_pylist() for j in range(len(known))]
        sizes = batch.column("length").slice(lo, hi - lo).to_numpy(zero_copy_only=False).astype(float)
        yield lo, hi, content_features(data, offsets), metadata_features(values, sizes, known)


def _plain(docs: DataFrame, id_col: str, text_col: str, kinds: tuple[str, ...], length_col: str) -> DataFrame:
    length = F.coalesce(docs[length_col].cast("double"), F.length(docs[text_col]).cast("double"), F.lit(0.0))
    return docs.select(docs[id_col].alias("key"), docs[text_col].cast("string").alias("text"), *[docs[c].cast("string").alias(f"kind{j}") for j, c in enumerate(kinds)], F.greatest(length, F.lit(0.0)).alias("length"))


def categories(docs: DataFrame, kinds: tuple[str, ...], most: int = KINDS) -> tuple[dict, ...]:
    """For each category column: its commonest values, numbered."""
    out = []
    for c in kinds:
        rows = docs.groupBy(docs[c].cast("string").alias("v")).count().orderBy(F.desc("count"), "v").limit(most).collect()
        out.append({r["v"]: i for i, r in enumerate(rows)})
    return tuple(out)


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", kinds: tuple[str, ...] = ("source", "lang"), length_col: str = "n_chars", labelled_rows: int = LABELLED_ROWS) -> QualityModel:
    """Learn from labelled rows that are not held out (crc32 of the id, rest 0 of 5), and from all rows without a label that are not held out."""
    spark = docs.sparkSession
    ship(spark)
    marked = labels.select(labels[id_col].alias("key"), labels[label_col].cast("int").alias("y")).where("key is not null and y in (0, 1)").where(~held_out("key", 5, 0)).groupBy("key").agg(F.max("y").alias("y"))
    chosen = marked.orderBy(F.xxhash64("key"), "key").limit(labelled_rows)
    known = categories(docs, kinds)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, c, m in _features(batch, known):
                raw = np.ascontiguousarray(np.concatenate([c, m], axis=1), np.float32)
                rows = pa.FixedSizeBinaryArray.from_buffers(pa.binary(raw.shape[1] * 4), len(raw), [None, pa.py_buffer(raw)]).cast(pa.binary())
                yield pa.RecordBatch.from_arrays([batch.column("y").slice(lo, hi - lo), batch.column("order").slice(lo, hi - lo), rows], ["y", "order", "x"])

    rows = _plain(docs, id_col, text_col, kinds, length_col).where("key is not null").where(~held_out("key", 5, 0)).join(F.broadcast(chosen), "key", "left")
    rows = keep(rows.withColumn("order", F.xxhash64("key", "text")).drop("key").mapInArrow(run, "y int, order bigint, x binary"), "quality-features")
    own = sorted(rows.where("y is not null").collect(), key=lambda r: r["order"])
    if not own:
        return QualityModel(None, None, known)
    x = np.stack([np.frombuffer(r["x"], np.float32) for r in own]).astype(float)
    cut = x.shape[1] - (sum(len(k) + HASHED for k in known) + 2)
    unlabelled = rows.where("y is null").select("x")

    def pool(work) -> np.ndarray:
        def task(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total = np.zeros(0)
            for batch in batches:
                for at in range(0, batch.num_rows, 8_192):
                    part = np.frombuffer(b"".join(batch.column(0).slice(at, 8_192).to_pylist()), np.float32).reshape(-1, x.shape[1]).astype(float)
                    got = work(part[:, :cut], part[:, cut:])
                    total = total + got if len(total) else got
            if len(total):
                yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], ["sums"])

        total = work(x[:0, :cut], x[:0, cut:])
        for r in unlabelled.mapInArrow(task, "sums binary").toLocalIterator():  # a row of sums a task
            total = total + np.frombuffer(r["sums"])
        return total

    model = co_train(x[:, :cut], x[:, cut:], np.array([r["y"] for r in own]), pool)
    model.kinds = known
    return model


def score(docs: DataFrame, model: QualityModel, id_col: str = "doc_id", text_col: str = "text", kinds: tuple[str, ...] = ("source", "lang"), length_col: str = "n_chars") -> DataFrame:
    """The id column and content_score, metadata_score, score (0 to 1, higher is better) and predicted of every row."""
    ship(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, c, m in _features(batch, sent.value.kinds):
                yield pa.RecordBatch.from_arrays([batch.column("key").slice(lo, hi - lo), *map(pa.array, sent.value.scores(c, m))], ["key", "content_score", "metadata_score", "score"])

    plain = _plain(docs, id_col, text_col, kinds, length_col)
    out = plain.mapInArrow(run, f"key {plain.schema['key'].dataType.simpleString()}, content_score double, metadata_score double, score double")
    return out.select(F.col("key").alias(id_col), "content_score", "metadata_score", "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def good_rows(docs: DataFrame, model: QualityModel, text_col: str = "text", kinds: tuple[str, ...] = ("source", "lang"), length_col: str = "n_chars", least: float = 0.5) -> DataFrame:
    """The rows, with all their columns, whose score is at least `least`."""
    ship(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(model)
    width = len(docs.columns)
    extra = _plain(docs, docs.columns[0], text_col, kinds, length_col).columns[1:]
    length = F.greatest(F.coalesce(docs[length_col].cast("double"), F.length(docs[text_col]).cast("double"), F.lit(0.0)), F.lit(0.0))
    both = docs.select(*[docs[c].alias(f"c{i}") for i, c in enumerate(docs.columns)], docs[text_col].cast("string").alias("text"), *[docs[c].cast("string").alias(f"kind{j}") for j, c in enumerate(kinds)], length.alias("length"))
    assert both.columns[width:] == extra

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, c, m in _features(batch, sent.value.kinds):
                part = pa.RecordBatch.from_arrays([batch.column(i).slice(lo, hi - lo) for i in range(width)], batch.schema.names[:width])
                yield part.filter(pa.array(sent.value.scores(c, m)[2] >= least))

    kinds_sql = ", ".join(f"c{i} {docs.schema[c].dataType.simpleString()}" for i, c in enumerate(docs.columns))
    return both.mapInArrow(run, kinds_sql).toDF(*docs.columns)


def quality(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    return score(docs, fit(docs, labels, id_col, text_col), id_col, text_col)
