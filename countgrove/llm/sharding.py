"""Balanced label propagation: linked rows move towards their neighbours' shards under capacity quotas.

Links are given as memberships (row, hub): rows of one hub are neighbours of each other. Each round joins
rows with what their hubs hold by shard, picks the shard that holds most neighbours, and admits moves under
quotas: swaps in both directions, and the room left in the target. Equal holdings are told apart by a hash of hub
and shard, so that ties give flow in both directions. Quotas are met by gain: rows with the most
to gain go first, found from a histogram over (from, to, gain class) of at most 64 x 16 cells, the only thing that
reaches the driver. What the quotas kept apart is then settled: each hub takes, as a whole, the shard that holds most of
it. A last distributed sort (shard wanted, hub, row) is cut into equal runs, so that one
size law holds exactly and a hub is divided only where a run ends.

Defined results: null keys and texts are rows like others; a row of no hub stays where its hash put it;
repeated rows each get a slot of their own; an empty table gives an empty table.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .support import join_hot, keep

SHARDS = 8
ROUNDS = 3
SLACK = 0.02
GAIN_CLASSES = 16


def _hub_shares(state: DataFrame) -> DataFrame:
    """For each hub: its members by shard, as a map (at most as many entries as shards)."""
    counts = state.where("hub is not null").groupBy("hub", "shard").agg(F.count("*").alias("n"))
    return counts.groupBy("hub").agg(F.map_from_entries(F.collect_list(F.struct("shard", "n"))).alias("held"), F.sum("n").alias("members")).where("members > 1")


def _best_held() -> Column:
    """The greatest entry of `held`, as (less: its negated count, draw, to: its shard); ties by a hash of hub and shard."""
    entry = F.transform(F.map_entries("held"), lambda e: F.struct((-e["value"]).alias("less"), F.xxhash64("hub", e["key"]).alias("draw"), e["key"].alias("to")))
    return F.array_min(entry)


def _admission(wanted: DataFrame, sizes: dict[int, int], shards: int) -> list[tuple[int, int, int, float]]:
    """(from, to, gain class, share admitted) under the quotas."""
    cells = wanted.where("goal <> shard").groupBy("shard", "goal", "gain").agg(F.count("*").alias("n")).collect()
    flow: dict[tuple[int, int], int] = {}
    for c in cells:
        flow[c["shard"], c["goal"]] = flow.get((c["shard"], c["goal"]), 0) + c["n"]
    cap = sum(sizes.values()) / shards * (1 + SLACK)
    into = {t: sum(n for (_, g), n in flow.items() if g == t) for t in range(shards)}
    out = []
    for (s, g), n in flow.items():
        quota = min(n, flow.get((g, s), 0)) + max(0.0, cap - sizes.get(g, 0)) * n / into[g]
        for c in sorted((c for c in cells if (c["shard"], c["goal"]) == (s, g)), key=lambda c: -c["gain"]):
            share = min(1.0, quota / c["n"]) if quota > 0 else 0.0
            out.append((s, g, c["gain"], share))
            quota -= c["n"]
    return out


def propagate(rows: DataFrame, shards: int = SHARDS, rounds: int = ROUNDS) -> DataFrame:
    """rows: (row, hub) with any further columns; adds `shard`, the one each row would rather be in."""
    state = keep(rows.withColumn("shard", F.pmod(F.xxhash64("row"), F.lit(shards)).cast("int")), "shard-labels")
    for turn in range(rounds):
        sizes = {r["shard"]: r["count"] for r in state.groupBy("shard").count().collect()}
        if not sizes:
            return state
        held = F.col("held")
        goal = keep(_hub_shares(state).withColumn("best", _best_held()), "shard-goals")
        wanted = join_hot(state, goal, ["hub"], "members", "left")
        here = F.coalesce(held[F.col("shard")], F.lit(0))
        gain = F.least(F.lit(GAIN_CLASSES - 1), F.floor(F.log2(F.greatest(F.lit(1), -F.col("best.less") - here)))).cast("int")
        wanted = wanted.withColumn("goal", F.coalesce("best.to", "shard")).withColumn("gain", F.when(F.col("goal") != F.col("shard"), gain).otherwise(0))
        wanted = keep(wanted.select(*state.columns, "goal", "gain"), "shard-wishes")
        admitted = _admission(wanted, sizes, shards)
        if not admitted:
            break
        share = F.create_map(*[F.lit(x) for s, g, c, p in admitted for x in (f"{s}:{g}:{c}", p)])
        drawn = F.pmod(F.xxhash64("row", "hub", F.lit(turn)), F.lit(1_000_000)) / 1e6
        moves = drawn < F.coalesce(share[F.concat_ws(":", "shard", "goal", "gain")], F.lit(0.0))
        state = keep(wanted.withColumn("shard", F.when(moves, F.col("goal")).otherwise(F.col("shard"))).drop("goal", "gain"), "shard-labels")
    return state


def settle(state: DataFrame) -> DataFrame:
    """Gives all members of a hub the shard that holds most of it; for rows of one hub at most, before `even_runs`."""
    home = keep(_hub_shares(state).select("hub", "members", _best_held()["to"].alias("home")), "shard-homes")
    return join_hot(state, home, ["hub"], "members", "left").withColumn("shard", F.coalesce("home", "shard")).select(*state.columns)


def even_runs(labelled: DataFrame, order: list[str], shards: int = SHARDS) -> DataFrame:
    """Replaces `shard` so that counts differ by one at most, in runs of the given order; adds `slot`, gapless from 0.

    The order is made by a range exchange; ranks come from row numbers within each written partition and the
    partitions' sizes (one number each), so no task sees all rows.
    """
    ranged = labelled.repartitionByRange(*[F.col(c) for c in order]).sortWithinPartitions(*order)
    placed = keep(ranged.withColumn("at", F.monotonically_increasing_id()), "shard-order")
    part = F.shiftright("at", 33)
    starts, n = [], 0
    for r in sorted(placed.groupBy(part.alias("part")).count().collect()):
        starts.append((r["part"], n))
        n += r["count"]
    if not starts:
        return placed.drop("at").withColumn("slot", F.lit(0).cast("bigint"))
    before = F.broadcast(placed.sparkSession.createDataFrame(starts, "part bigint, before bigint"))  # a row a partition
    placed = placed.withColumn("part", part).join(before, "part")
    rank = F.col("before") + F.col("at").bitwiseAND(F.lit((1 << 33) - 1))
    firsts = [s * n // shards for s in range(shards)]
    shard = sum((F.col("rank") >= F.lit(f)).cast("int") for f in firsts[1:])
    first = F.element_at(F.array(*[F.lit(f).cast("bigint") for f in firsts]), F.col("shard") + 1)
    return placed.withColumn("rank", rank).withColumn("shard", shard).withColumn("slot", F.col("rank") - first).drop("at", "rank", "part", "before")


def cut_links(assigned: DataFrame) -> DataFrame:
    """One row: memberships, and those outside the shard that holds most of their hub."""
    shares = assigned.where("hub is not null").groupBy("hub", "shard").agg(F.count("*").alias("n")).groupBy("hub").agg(F.sum("n").alias("members"), F.max("n").alias("most"))
    return shares.where("members > 1").agg(F.coalesce(F.sum("members"), F.lit(0)).alias("members"), F.coalesce(F.sum(F.col("members") - F.col("most")), F.lit(0)).alias("cut"))


def shard_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shards: int = SHARDS, rounds: int = ROUNDS) -> DataFrame:
    """Shards of documents under the law `rows`; documents of equal text are linked.

    Returns the id, size (UTF-8 bytes + 1), text_crc32, law, shard, slot, grown_shard (null under this law).
    """
    text = F.col("text")
    plain = docs.select(docs[id_col].alias("row"), docs[text_col].cast("string").alias("text"))
    rows = plain.select(
        "row",
        (F.coalesce(F.octet_length(text), F.lit(0)) + 1).cast("bigint").alias("size"),
        F.crc32(F.coalesce(text, F.lit("")).cast("binary")).alias("text_crc32"),
        F.when(text.isNotNull(), F.concat_ws(":", F.xxhash64(text), F.octet_length(text), F.crc32(text.cast("binary")))).alias("hub"),
    )
    labelled = settle(propagate(rows, shards, rounds))
    out = even_runs(labelled, ["shard", "hub", "row"], shards)
    return out.select(F.col("row").alias(id_col), "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
