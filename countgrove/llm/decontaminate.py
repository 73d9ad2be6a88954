"""Benchmark decontamination by SimHash over item-sized windows, in DataFrame operations only.

1. Words are runs of letters and digits, lower-cased; shingles are five words in a row (fewer words: all of them).
2. A window of a document is as long as a benchmark item. A window at the threshold must hold a known number of the
   item's shingles, and so at least one of the item's rarest ones; only documents and items that share such a one are looked at further, and
   windows come from where the document holds that many: nothing is lost.
3. Windows and items get 64-bit SimHash fingerprints, each shingle weighted by how often it occurs. A window's bit counts are the
   difference of two running sums over the document's places, so work follows places and windows, not their product.
4. Multi-index blocks: fingerprints are divided into ten blocks; the index holds each item's blocks and all blocks one
   bit away. Two fingerprints within 19 bits agree in one block up to one bit, so every such pair is met.
5. The exact weighted similarity of the shingles (sum of lesser counts over sum of greater ones) decides. A place counts for
   the windows that hold it but not too many earlier places of its shingle; a running sum over the starts of those ranges gives all windows at once.

The items are broadcast behind a check of their number; beyond it they are joined by a shuffle.

Defined results: null, empty and word-free texts and items match nothing; rows with a null id are not reported; repeated
rows are reported once; all texts of an item id count, and the best is reported; of equal windows the first one counts; empty tables give empty tables.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .support import keep

K = 5
PERCENT = 80
BLOCKS = 10
RADIUS = 2 * BLOCKS - 1
BROADCAST_ROWS = 500_000


def word_array(text: Column) -> Column:
    return F.array_remove(F.split(F.lower(text), r"[^\p{L}\p{N}]+"), "")


def n_shingles(words: str, k: int) -> Column:
    return F.when(F.size(words) >= k, F.size(words) - (k - 1)).otherwise(F.least(F.size(words), F.lit(1)))


def shingle_at(words: str, at: Column, k: int) -> Column:
    """Hash of the shingle at a place; what a short text lacks counts as null."""
    return F.xxhash64(*[F.get(F.col(words), at + j) for j in range(k)])


LANES = 32
_LANE_NAMES = [f"lane{i}" for i in range(LANES)]


def _lanes(h: str) -> list[Column]:
    """The hash's 64 bits, two to a number in lanes of 32 bits, so that sums over fewer than 2 ** 32 rows never run over."""
    return [F.shiftrightunsigned(h, 2 * i).bitwiseAND(F.lit(1)) + F.shiftleft(F.shiftrightunsigned(h, 2 * i + 1).bitwiseAND(F.lit(1)), 32) for i in range(LANES)]


def _fingerprint(n: str) -> Column:
    """The bits that more than half of `n` shingles have, from the sums of their lanes."""
    out = F.lit(0).cast("bigint")
    for i, lane in enumerate(_LANE_NAMES):
        for at, count in ((2 * i, F.col(lane).bitwiseAND(F.lit((1 << 32) - 1))), (2 * i + 1, F.shiftrightunsigned(lane, 32))):
            value = 1 << at if at < 63 else -(1 << 63)
            out = out.bitwiseOR(F.when(2 * count > F.col(n), F.lit(value).cast("bigint")).otherwise(F.lit(0).cast("bigint")))
    return out


def fingerprints(rows: DataFrame, by: list[str]) -> DataFrame:
    """rows (by..., h): one row for each group with n (its shingles) and fp (its SimHash)."""
    sums = rows.groupBy(*by).agg(F.count("*").alias("n"), *[F.sum(x).alias(name) for x, name in zip(_lanes("h"), _LANE_NAMES)])
    return sums.select(*by, "n", _fingerprint("n").alias("fp"))


def window_fingerprints(places: DataFrame, windows: DataFrame, by: list[str]) -> DataFrame:
    """places (by..., at, h) and windows (by..., width, start): the windows with `fp`, the SimHash of their places.

    One shuffle by document: each window asks for the running sums before its first place and at its last one.
    """
    ends = windows.select(*by, "width", "start", F.explode(F.array(F.struct((F.col("start") - 1).alias("at"), F.lit(-1).alias("sign")), F.struct((F.col("start") + F.col("width") - 1).alias("at"), F.lit(1).alias("sign")))).alias("e"))
    ends = ends.select(*by, F.col("e.at").alias("at"), F.lit(None).cast("bigint").alias("h"), "width", "start", F.col("e.sign").alias("sign"))
    own = places.select(*by, F.col("at").cast("int").alias("at"), "h", F.lit(None).cast("int").alias("width"), F.lit(None).cast("int").alias("start"), F.lit(0).alias("sign"))
    both = ends.unionByName(own).repartition(*by)
    so_far = Window.partitionBy(*by).orderBy("at", F.col("sign") != 0).rowsBetween(Window.unboundedPreceding, 0)
    sums = [F.coalesce(F.sum(x).over(so_far), F.lit(0)).alias(name) for x, name in zip(_lanes("h"), _LANE_NAMES)]
    asked = both.select(*by, "width", "start", "sign", *sums).where("sign <> 0")
    found = asked.groupBy(*by, "width", "start").agg(*[F.sum(F.col("sign") * F.col(name)).alias(name) for name in _LANE_NAMES])
    return found.select(*by, "width", "start", _fingerprint("width").alias("fp"))


def _block_bounds() -> list[tuple[int, int]]:
    return [(64 * i // BLOCKS, 64 * (i + 1) // BLOCKS) for i in range(BLOCKS)]


def _blocks(near: bool) -> Column:
    """Array of (block, value) of `fp`; with `near` also the values one bit away."""
    out = []
    for i, (a, b) in enumerate(_block_bounds()):
        value = F.shiftrightunsigned("fp", a).bitwiseAND(F.lit((1 << (b - a)) - 1))
        for flip in [0, *((1 << j for j in range(b - a)) if near else ())]:
            out.append(F.struct(F.lit(i).alias("block"), value.bitwiseXOR(F.lit(flip)).alias("value")))
    return F.explode(F.array(*out)).alias("b")


def _small(df: DataFrame, limit: int) -> DataFrame:
    return F.broadcast(df) if df.count() <= limit else df


def find_leaks(
    docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", k: int = K, percent: int = PERCENT, broadcast_rows: int = BROADCAST_ROWS
) -> DataFrame:
    """(id, item id, start_word, n_words, similarity) of each item found in a document: its best window."""
    texts = docs.select(docs[id_col].alias("key"), docs[text_col].cast("string").alias("text")).where("key is not null and text is not null")
    rows = texts.select("key", F.xxhash64("text").alias("mark"), word_array(F.col("text")).alias("words"))
    own = items.select(items[item_col].alias("item"), word_array(items[item_text_col].cast("string")).alias("words")).where(F.col("item").isNotNull() & (F.size("words") > 0))
    own = keep(own.distinct().withColumn("t", F.monotonically_increasing_id()).withColumn("m", n_shingles("words", k)), "leak-items")  # t: one text of an item
    names = own.select("t", "item", "m")
    entries = own.select("t", "m", "words", F.explode(F.sequence(F.lit(0), F.col("m") - 1)).alias("at")).select("t", "m", shingle_at("words", F.col("at"), k).alias("h"))
    item_counts = keep(entries.groupBy("t", "m", "h").agg(F.count("*").cast("int").alias("c")), "leak-item-counts")

    # places of documents that hold some item's shingle
    placed = rows.select("key", "mark", "words", n_shingles("words", k).alias("n"), F.posexplode("words").alias("at", "word")).where("at < n")
    placed = placed.select("key", "mark", "n", "at", shingle_at("words", F.col("at"), k).alias("h"))
    hits = keep(placed.join(_small(item_counts.select("h").distinct(), broadcast_rows), "h", "left_semi"), "leak-hits")
    # of each item the rarest shingles that a match cannot lack all of: it shares `percent` of the item at least
    often = hits.groupBy("h").agg(F.count("*").alias("often"))
    ranked = item_counts.join(_small(often, broadcast_rows), "h").withColumn("before", F.sum("c").over(Window.partitionBy("t").orderBy("often", "h")) - F.col("c"))
    absent = F.col("m") - F.sum("c").over(Window.partitionBy("t"))  # shingles that no document has
    rare = keep(ranked.withColumn("absent", absent).where(F.col("before") + F.col("absent") <= F.col("m") - F.ceil(F.lit(percent) * F.col("m") / 100)).select("t", "h"), "leak-rare")
    pairs = keep(hits.join(_small(rare, broadcast_rows), "h").select("key", "mark", "t").distinct(), "leak-pairs")
    shared_hits = hits.join(_small(pairs, broadcast_rows // 5), ["key", "mark"]).join(_small(item_counts, broadcast_rows), ["t", "h"])
    shared_hits = keep(shared_hits.select("key", "mark", "n", "t", "m", "c", "at", "h").distinct(), "leak-shared")
    per_item = shared_hits.groupBy("key", "mark", "n", "t", "m").agg(F.array_sort(F.collect_set("at")).alias("places"))
    width = F.least("n", "m").cast("int")
    need = F.ceil(F.lit(percent) * (width + F.col("m")) / (100 + percent)).cast("int")
    per_item = per_item.withColumn("width", width).withColumn("need", need).where("size(places) >= need and need > 0")
    # each run of `need` places that fits one window gives a range of starts
    tails = per_item.select("key", "mark", "n", "t", "width", "need", "places", F.explode(F.sequence(F.lit(0), F.size("places") - F.col("need"))).alias("i"))
    head, tail = F.get("places", F.col("i")), F.get("places", F.col("i") + F.col("need") - 1)
    tails = tails.select("key", "mark", "t", "width", F.greatest(F.lit(0), tail - F.col("width") + 1).alias("low"), F.least(head, F.col("n") - F.col("width")).cast("int").alias("high")).where("low <= high")
    windows = keep(tails.select("key", "mark", "width", F.explode(F.sequence("low", "high")).alias("start")).distinct(), "leak-windows")

    spans = keep(windows.groupBy("key", "mark").agg(F.min("start").alias("low"), F.max(F.col("start") + F.col("width")).alias("high")), "leak-spans")
    again = rows.join(_small(spans, broadcast_rows), ["key", "mark"]).select("key", "mark", "words", F.explode(F.sequence("low", F.col("high") - 1)).alias("at")).select("key", "mark", "at", shingle_at("words", F.col("at"), k).alias("h")).distinct()
    marks = window_fingerprints(again, windows, ["key", "mark"]).select("*", _blocks(False)).select("key", "mark", "width", "start", "fp", "b.*")
    repeat = item_counts.withColumn("c", F.explode(F.sequence(F.lit(1), F.col("c"))))
    index = fingerprints(repeat, ["t", "m"]).select("t", "m", F.col("fp"), _blocks(True)).select("t", "m", F.col("fp").alias("item_fp"), "b.*")
    # an item meets windows of its own length, or those of a whole document that is shorter
    met = marks.join(_small(keep(index, "leak-index"), broadcast_rows), ["block", "value"]).where((F.col("width") <= F.col("m")) & (F.lit(100) * F.col("width") >= F.lit(percent) * F.col("m")))
    close = keep(met.where(F.bit_count(F.col("fp").bitwiseXOR(F.col("item_fp"))) <= RADIUS).select("key", "mark", "width", "start", "t").distinct(), "leak-close")
    best = _similarities(shared_hits, close, percent).join(_small(names, broadcast_rows), "t").groupBy("key", "item").agg(F.max(F.struct("similarity", (-F.col("start")).alias("s"), F.col("width").alias("w"))).alias("b"))
    return best.select(F.col("key").alias(id_col), F.col("item").alias("item_id"), (-F.col("b.s")).alias("start_word"), (F.col("b.w") + (k - 1)).alias("n_words"), "b.similarity")


def _similarities(shared_hits: DataFrame, windows: DataFrame, percent: int) -> DataFrame:
    """(key, mark, t, width, start, similarity) of the windows (key, mark, t, width, start) that pass, by exact weighted counts."""
    by = ["key", "mark", "t"]
    wanted = windows.select(*by).distinct()
    here = shared_hits.join(wanted, by, "left_semi").groupBy(*by, "n", "m", "c", "h").agg(F.array_sort(F.collect_set("at")).alias("places"))
    # a place counts unless the window holds as many earlier ones of its shingle as the item has
    one = here.select(*by, F.least("n", "m").cast("int").alias("width"), "m", "c", "places", F.posexplode("places").alias("i", "at"))
    after = F.coalesce(F.get("places", F.col("i") - F.col("c")) + 1, F.lit(0))
    low = F.greatest(after, F.col("at") - F.col("width") + 1, F.lit(0))
    turns = one.select(*by, "m", F.explode(F.array(F.struct(low.alias("start"), F.lit(1).alias("step")), F.struct((F.col("at") + 1).alias("start"), F.lit(-1).alias("step")))).alias("e"))
    turns = turns.select(*by, "m", "e.*", F.lit(None).cast("int").alias("width"))
    asked = windows.select(*by, F.lit(None).cast("int").alias("m"), "start", F.lit(0).alias("step"), "width")
    so_far = Window.partitionBy(*by).orderBy("start", F.col("width").isNotNull()).rowsBetween(Window.unboundedPreceding, 0)
    told = turns.unionByName(asked).select(*by, F.max("m").over(so_far).alias("m"), "start", "width", F.sum("step").over(so_far).alias("shared")).where("width is not null")
    passed = told.where(F.lit(100) * F.col("shared") >= F.lit(percent) * (F.col("width") + F.col("m") - F.col("shared")))
    return passed.select(*by, "width", "start", (F.col("shared") / (F.col("width") + F.col("m") - F.col("shared"))).alias("similarity"))


def decontaminate(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", **options) -> DataFrame:
    """The rows of documents in which no benchmark item was found, all columns; rows with a null id stay."""
    leaks = find_leaks(docs, items, id_col, **options).select(F.col(id_col).alias("__leaked")).distinct()
    return docs.join(leaks, docs[id_col] == leaks["__leaked"], "left_anti")
