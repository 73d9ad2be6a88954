"""Near-duplicate groups of documents by HyperMinHash.

1. Each text's distinct k-word shingles are hashed once. The leading 8 bits choose one of 256 buckets; a bucket
   keeps its least remaining hash as a register: count of leading zeros and the 10 bits after the leading one.
2. Documents with the same shingle set are one node, by a 128-bit digest of the set; each node has a number of its own.
3. Bands of compressed registers (8 at 0.85, 6 at 0.8: so many that a pair at the threshold meets but once in 10,000 times in none) are the search keys; bands of empty buckets only are left out.
4. In each band bucket all members are held against two of them, never all against each other: the least node, and
   the most central one, whose buckets hold most (the original of a large group of edited copies). The Jaccard estimate from the registers, corrected for accidental collisions,
   must lie within four standard deviations of the threshold; then the full shingle sets decide.
5. Links give components (contraction by joins). Members of buckets that still hold more than one component are
   compared exactly across components: each set is ordered from rare to frequent shingles, two sets above the threshold
   must share a shingle that is among the first fifth (at 0.8) of the larger set and the first ninth of the smaller one, and the places where they meet bound what they can share.

Nothing is capped. Hot buckets cost their size, not its square, in steps 1 to 4. In step 5 sets that differ from a common template by shingles of their own
do not meet, since these fill their first places; sets with the same rare shingles meet pair by pair. Hot bands, nodes and tokens are dealt over many tasks.

Defined results: null, empty and word-free texts have no shingles and are linked with nothing; fewer words than
k make one shingle; equal rows share a component; a null id gets the component of its text's other
documents (null if none) and is never kept by id; an empty table gives an empty table.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .support import _LANES, blocks, join_hot, keep, mix, per_row_sum, segment_hash, ship, shingles, sort_rows, word_spans

BUCKETS = 256
MISSED = 1e-4
EMPTY = 0xFFFF
MANTISSA = 10
BROADCAST_IDS = 1_000_000
SALTS = 32
_U = np.uint64
#: Fixed value: the published constant of expected accidental register collisions.
COLLISIONS = 0.169919487159739093975315012348


def row_sets(data: np.ndarray, offsets: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of each text of a block, and the number before each text."""
    starts, ends, before = word_spans(data, offsets)
    return sort_rows(*shingles(segment_hash(data, starts, ends), before, k))


def set_digests(sets: np.ndarray, before: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit digests of each set, as signed integers."""
    a = mix(per_row_sum(mix(sets ^ _LANES[3]), before) + _LANES[4])
    b = mix(per_row_sum(mix(sets ^ _LANES[5]), before) + _LANES[6])
    return a.view(np.int64), b.view(np.int64)


def registers(sets: np.ndarray, before: np.ndarray) -> np.ndarray:
    """HyperMinHash registers, one row of 256 for each set; EMPTY where a bucket is."""
    rows = len(before) - 1
    out = np.full((rows, BUCKETS), EMPTY, np.uint16)
    if not len(sets):
        return out
    row = np.repeat(np.arange(rows), np.diff(before))
    cell = row * BUCKETS + (sets >> _U(56)).astype(np.int64)
    first = np.ones(len(sets), bool)
    first[1:] = cell[1:] != cell[:-1]
    rest = (sets[first] << _U(8)) >> _U(16)  # 48 bits after the bucket's 8
    _, exponent = np.frexp(rest.astype(np.float64))
    zeros = 48 - exponent
    after = ((rest << zeros.astype(np.uint64)) >> _U(47 - MANTISSA)) & _U((1 << MANTISSA) - 1)
    out.ravel()[cell[first]] = (zeros.astype(np.uint16) << np.uint16(MANTISSA)) | after.astype(np.uint16)
    return out


def corrected_jaccard(a: np.ndarray, b: np.ndarray, n: np.ndarray, m: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Estimates from register rows, less the collisions to be expected by accident; and the buckets in use."""
    used = (a != EMPTY) | (b != EMPTY)
    same = ((a == b) & used).sum(axis=1)
    most, least = np.maximum(n, m).astype(float), np.maximum(1, np.minimum(n, m)).astype(float)
    ratio = most / least
    accidental = COLLISIONS * 2.0 ** (8 - MANTISSA) * 4 * ratio / (1 + ratio) ** 2
    buckets = np.maximum(1, used.sum(axis=1))
    return np.maximum(0.0, same - accidental) / buckets, buckets


def _sketch(batches: Iterable[pa.RecordBatch], k: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for lo, hi, data, offsets in blocks(batch.column(1)):
            sets, before = row_sets(data, offsets, k)
            a, b = set_digests(sets, before)
            regs = registers(sets, before)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).slice(lo, hi - lo), pa.array(np.diff(before)), pa.array(a), pa.array(b), pa.array([r.tobytes() for r in regs], pa.binary())],
                ["key", "n", "d1", "d2", "sketch"],
            )


def band_width(percent: int) -> int:
    """Registers to a band: the most, up to 8, with which a pair at the threshold meets in no band once in 10,000 times at most."""
    t = percent / 100
    return next((w for w in range(8, 1, -1) if (1 - t**w) ** (BUCKETS // w) <= MISSED), 1)


def _bands(batches: Iterable[pa.RecordBatch], width: int) -> Iterator[pa.RecordBatch]:
    bands = BUCKETS // width
    for batch in batches:
        for at in range(0, batch.num_rows, 1024):
            part = batch.slice(at, 1024)
            regs = np.frombuffer(b"".join(part.column("sketch").to_pylist()), np.uint16).reshape(-1, BUCKETS)[:, : bands * width].reshape(-1, bands, width)
            there = (regs != EMPTY).any(axis=2)
            h = np.broadcast_to(np.arange(bands, dtype=np.uint64) * _LANES[9], there.shape).copy()
            for j in range(width):
                h += regs[..., j].astype(np.uint64) * _LANES[j]
            row, band = np.nonzero(there)
            nodes, sizes = part.column("node").to_numpy(zero_copy_only=False), part.column("n").to_numpy(zero_copy_only=False)
            yield pa.RecordBatch.from_arrays([pa.array(mix(h)[row, band].view(np.int64)), pa.array(nodes[row]), pa.array(sizes[row])], ["band", "node", "n"])


def _estimates(batches: Iterable[pa.RecordBatch], percent: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, 1024):
            part = batch.slice(at, 1024)
            a, b = (np.frombuffer(b"".join(part.column(c).to_pylist()), np.uint16).reshape(-1, BUCKETS) for c in ("sa", "sb"))
            est, used = corrected_jaccard(a, b, part.column("na").to_numpy(), part.column("nb").to_numpy())
            t = percent / 100
            near = est >= t - 4 * np.sqrt(t * (1 - t) / used)
            yield part.select(["a", "b"]).filter(pa.array(near))


def _own_sets(batches: Iterable[pa.RecordBatch], k: int) -> Iterator[tuple[pa.Array, np.ndarray, np.ndarray]]:
    """(nodes, sets, number before each) of the rows whose text has the digest of the node it is to stand for."""
    for batch in batches:
        for lo, hi, data, offsets in blocks(batch.column("text")):
            sets, before = row_sets(data, offsets, k)
            same = np.ones(hi - lo, bool)
            for name, mine in zip(("d1", "d2"), set_digests(sets, before)):
                same &= batch.column(name).slice(lo, hi - lo).to_numpy() == mine
            sizes = np.diff(before)
            yield batch.column("node").slice(lo, hi - lo).filter(pa.array(same)), sets[np.repeat(same, sizes)], np.concatenate(([0], np.cumsum(sizes[same])))


def _sets(batches: Iterable[pa.RecordBatch], k: int) -> Iterator[pa.RecordBatch]:
    """Each node and its full set, 48 bits of each hash."""
    for nodes, sets, before in _own_sets(batches, k):
        raw = np.ascontiguousarray(sets.view(np.uint8).reshape(-1, 8)[:, 2:]).tobytes()
        yield pa.RecordBatch.from_arrays([nodes, pa.array([raw[6 * i : 6 * j] for i, j in zip(before[:-1].tolist(), before[1:].tolist())], pa.binary())], ["node", "members"])


def _wide(members: bytes) -> np.ndarray:
    out = np.zeros((len(members) // 6, 8), np.uint8)
    out[:, 2:] = np.frombuffer(members, np.uint8).reshape(-1, 6)
    return out.view(np.uint64).ravel()


def _exact(batches: Iterable[pa.RecordBatch], percent: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        linked, last, kept = [], None, np.zeros(0, np.uint64)
        for x, y in zip(batch.column("ma"), batch.column("mb")):
            a, raw = _wide(x.as_py()), y.as_py()
            if raw != last:
                last, kept = raw, _wide(raw)
            at = np.searchsorted(kept, a)
            both = int((kept[np.minimum(at, max(0, len(kept) - 1))] == a).sum()) if len(kept) and len(a) else 0
            linked.append(both > 0 and 100 * both >= percent * (len(a) + len(kept) - both))
        yield batch.select(["a", "b"]).filter(pa.array(linked, pa.bool_()))


def _texts(wanted: DataFrame, nodes: DataFrame, docs: DataFrame, broadcast_ids: int) -> DataFrame:
    """(node, d1, d2, text) of the documents that stand for the wanted nodes; their ids are broadcast up to a checked number.

    Rows of the same id with another text come along; their digests tell them apart.
    """
    keys = keep(nodes.join(wanted, "node", "left_semi").select("key", "node", "d1", "d2").where("key is not null"), "dedup-keys")
    small = keys.count() <= broadcast_ids
    return docs.join(F.broadcast(keys) if small else keys, "key").select("node", "d1", "d2", "text")


def _verified(pairs: DataFrame, nodes: DataFrame, docs: DataFrame, k: int, percent: int, broadcast_ids: int) -> DataFrame:
    """Those pairs (a, b) of nodes whose full sets pass the threshold."""
    side = lambda s: nodes.select(F.col("node").alias(s), F.col("n").alias(f"n{s}"), F.col("sketch").alias(f"s{s}"))
    sized = pairs.join(side("a"), "a").join(side("b"), "b").where(100 * F.least("na", "nb") >= percent * F.greatest("na", "nb"))
    near = keep(sized.mapInArrow(lambda x: _estimates(x, percent), "a bigint, b bigint"), "dedup-near")
    wanted = near.select(F.col("a").alias("node")).union(near.select(F.col("b").alias("node"))).distinct()
    sets = keep(_texts(wanted, nodes, docs, broadcast_ids).mapInArrow(lambda x: _sets(x, k), "node bigint, members binary"), "dedup-sets")
    members = lambda s: sets.select(F.col("node").alias(s), F.col("members").alias(f"m{s}"))
    both = near.join(members("b"), "b").join(members("a"), "a").select("a", "b", "ma", "mb")
    return keep(both.mapInArrow(lambda x: _exact(x, percent), "a bigint, b bigint").distinct(), "dedup-links")


def components(links: DataFrame) -> DataFrame:
    """(node, comp) for each node of the links (a, b); comp is one node of the component.

    Each round every component takes the least neighbouring one's name (followed one step further), and
    links are redrawn between components, until none is left.
    """
    edges = keep(links.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "cc-links")
    labels = keep(edges.select(F.explode(F.array("a", "b")).alias("node")).distinct().withColumn("comp", F.col("node")), "cc-labels")
    while not edges.isEmpty():
        ends = edges.select(F.explode(F.array(F.struct(F.col("a").alias("x"), F.col("b").alias("y")), F.struct(F.col("b").alias("x"), F.col("a").alias("y")))).alias("e")).select("e.*")
        step = keep(ends.groupBy("x").agg(F.min("y").alias("y")).select("x", F.least("x", "y").alias("y")), "cc-step")
        jump = keep(step.join(step.select(F.col("x").alias("y"), F.col("y").alias("z")), "y").select("x", F.least("y", "z").alias("to")), "cc-jump")
        labels = keep(labels.join(jump.withColumnRenamed("x", "comp"), "comp", "left").select("node", F.coalesce("to", "comp").alias("comp")), "cc-labels")
        for end in ("a", "b"):
            edges = edges.join(jump.select(F.col("x").alias(end), "to"), end).drop(end).withColumnRenamed("to", end)
        edges = keep(edges.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "cc-links")
    return labels


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = 5, percent: int = 80, broadcast_ids: int = BROADCAST_IDS) -> DataFrame:
    """One row per document: id, n_shingles, component_id (least id reachable over links) and kept.

    Documents are linked where 100 * intersection >= percent * union of their sets of k-word shingles.
    """
    ship(docs.sparkSession)
    plain = docs.select(docs[id_col].alias("key"), docs[text_col].cast("string").alias("text"))
    kind = plain.schema["key"].dataType.simpleString()
    sketches = keep(plain.mapInArrow(lambda x: _sketch(x, k), f"key {kind}, n bigint, d1 bigint, d2 bigint, sketch binary"), "dedup-sketches")
    nodes = sketches.where("n > 0").groupBy("d1", "d2").agg(F.min("key").alias("key"), F.first("n").alias("n"), F.first("sketch").alias("sketch"), F.count("*").alias("copies"))
    nodes = keep(nodes.withColumn("node", F.monotonically_increasing_id()), "dedup-nodes")
    width = band_width(percent)
    bands = nodes.select("node", "n", "sketch").mapInArrow(lambda x: _bands(x, width), "band bigint, node bigint, n bigint")
    buckets = bands.groupBy("band").agg(F.min("node").alias("low"), F.max("node").alias("high"), F.count("*").alias("held")).where("low <> high").select("band", "low", "held")
    found = keep(join_hot(bands, keep(buckets, "dedup-buckets"), ["band"], "held"), "dedup-found")
    central = found.groupBy("node").agg(F.sum("held").alias("reach"))
    tops = found.join(central, "node").groupBy("band").agg(F.max(F.struct("reach", "node")).alias("top"), F.first("held").alias("rows")).select("band", F.col("top.node").alias("high"), "rows")
    shared = keep(join_hot(found, keep(tops, "dedup-tops"), ["band"], "rows").drop("rows"), "dedup-shared")
    ends = shared.select("node", F.explode(F.array_distinct(F.array("low", "high"))).alias("end")).where("node <> end")
    first = ends.select(F.least("node", "end").alias("a"), F.greatest("node", "end").alias("b")).distinct()
    links = _verified(first, nodes, plain, k, percent, broadcast_ids)
    labels = components(links)
    rest = _rest(shared, labels, nodes, plain, k, percent, broadcast_ids)
    if rest is not None:
        more = _verified(rest, nodes, plain, k, percent, broadcast_ids)
        labels = components(links.union(more))
    named = nodes.select("node", "key").join(labels, "node").groupBy("comp").agg(F.min("key").alias("component_id"))
    named = labels.join(named, "comp").select("node", "component_id")
    single = nodes.select("d1", "d2", "node", F.col("key").alias("own"), "copies").join(named, "node", "left").select("d1", "d2", F.coalesce("component_id", "own").alias("component_id"), "copies")
    some = F.col("n") > 0
    whole = sketches.select("key", "n", *[F.when(some, F.col(c)).alias(c) for c in ("d1", "d2")])
    out = join_hot(whole, keep(single, "dedup-named"), ["d1", "d2"], "copies", "left").withColumn("component_id", F.coalesce("component_id", "key"))
    return out.select(F.col("key").alias(id_col), F.col("n").alias("n_shingles"), "component_id", F.coalesce(F.col("key") == F.col("component_id"), F.lit(False)).alias("kept"))


def _tokens(batches: Iterable[pa.RecordBatch], k: int) -> Iterator[pa.RecordBatch]:
    for nodes, sets, before in _own_sets(batches, k):
        yield pa.RecordBatch.from_arrays([nodes.take(pa.array(np.repeat(np.arange(len(nodes)), np.diff(before)))), pa.array(sets.view(np.int64))], ["node", "token"])


def _rest(shared: DataFrame, labels: DataFrame, nodes: DataFrame, docs: DataFrame, k: int, percent: int, broadcast_ids: int) -> DataFrame | None:
    """Pairs of different components that may pass the threshold, among members of buckets with several components."""
    named = shared.where("held > 2").join(labels, "node", "left").withColumn("comp", F.coalesce("comp", "node"))
    several = named.groupBy("band").agg(F.min("comp").alias("first"), F.max("comp").alias("last")).where("first <> last").select("band")
    open_ = keep(named.join(several, "band", "left_semi").select("node", "comp", "n").distinct(), "dedup-open")
    if open_.isEmpty():
        return None
    tokens = keep(_texts(open_, nodes, docs, broadcast_ids).mapInArrow(lambda x: _tokens(x, k), "node bigint, token bigint"), "dedup-tokens")
    often = tokens.groupBy("token").agg(F.count("*").alias("often")).where("often > 1")
    ranked = tokens.join(often, "token", "left").groupBy("node").agg(F.array_sort(F.collect_set(F.struct(F.coalesce("often", F.lit(1)).alias("often"), "token"))).alias("row"))
    size = F.size("row")
    first = F.slice("row", 1, size - F.ceil(F.lit(percent) * size / 100).cast("int") + 1)
    heads = ranked.select("node", F.posexplode(first).alias("at", "e")).where("e.often > 1").select("node", "at", F.col("e.token").alias("token"))
    heads = keep(heads.join(open_, "node").select("token", "node", "at", "n", "comp"), "dedup-heads")
    # the larger set's first places (all of `heads`) against the first ones of the smaller, which are fewer
    x, y = (heads.select("token", *(F.col(c).alias(c + s) for c in ("node", "at", "n", "comp"))) for s in "xy")
    y = y.where(F.col("aty") <= F.col("ny") - F.ceil(F.lit(2 * percent) * F.col("ny") / (100 + percent)))
    held = F.greatest(F.lit(100), F.lit(heads.count()) / 1000)  # fewer than a thousand tokens hold more rows
    hot = F.broadcast(heads.groupBy("token").agg(F.count("*").alias("rows")).where(F.col("rows") > held).select("token", F.lit(True).alias("hot")))
    deal = lambda df, salt: df.join(hot, "token", "left").withColumn("salt", salt).drop("hot")
    x = deal(x, F.when(F.col("hot"), F.pmod(F.xxhash64("nodex"), F.lit(SALTS)).cast("int")).otherwise(0))
    y = deal(y, F.explode(F.when(F.col("hot"), F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(F.lit(0)))))
    least = F.lit(percent) * (F.col("nx") + F.col("ny"))  # times what both must share, 100 + percent
    can = (F.lit(100 + percent) * F.least(F.col("nx") - F.col("atx"), F.col("ny") - F.col("aty"))) >= least
    larger = (F.col("nx") > F.col("ny")) | ((F.col("nx") == F.col("ny")) & (F.col("nodex") > F.col("nodey")))
    met = x.join(y, ["token", "salt"]).where(larger & (F.col("compx") != F.col("compy")) & (100 * F.col("ny") >= percent * F.col("nx")) & can)
    out = keep(met.select(F.least("nodex", "nodey").alias("a"), F.greatest("nodex", "nodey").alias("b")).distinct(), "dedup-rest")
    return None if out.isEmpty() else out
