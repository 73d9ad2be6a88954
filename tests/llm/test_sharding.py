import collections
import zlib

from pyspark.sql import functions as F

from countgrove.llm import sharding


def test_law_slots_and_groups(spark, data):
    docs = spark.read.parquet(f"{data}/documents.parquet").select("doc_id", "text")
    extra = spark.createDataFrame([(10_000 + i, "the very same text") for i in range(20)] + [(20_000, None), (20_001, ""), (None, "z"), (20_001, "")], "doc_id bigint, text string")
    both = docs.union(extra)
    out = sharding.shard_documents(both).collect()
    n = both.count()
    assert len(out) == n
    sizes = collections.Counter(r["shard"] for r in out)
    assert set(sizes) == set(range(8)) and max(sizes.values()) - min(sizes.values()) <= 1
    for s in range(8):
        assert sorted(r["slot"] for r in out if r["shard"] == s) == list(range(sizes[s]))
    texts = {r["doc_id"]: r["text"] for r in both.collect()}
    for r in out:
        raw = (texts[r["doc_id"]] or "").encode()
        assert r["size"] == len(raw) + 1 and r["text_crc32"] == zlib.crc32(raw) and r["law"] == "rows" and r["grown_shard"] is None
    shards = collections.defaultdict(set)
    for r in out:
        if texts[r["doc_id"]] is not None:
            shards[texts[r["doc_id"]]].add(r["shard"])
    held = [len(s) for t, s in shards.items() if sum(v == t for v in texts.values()) > 1]
    assert sum(x > 1 for x in held) <= 7  # only runs that end inside a group divide it


def test_links_are_cut_less_than_by_hash(spark):
    rows = spark.createDataFrame([(i, f"h{i // 25}") for i in range(1000)], "row bigint, hub string")
    start = sharding.propagate(rows, rounds=0)
    end = sharding.propagate(rows, rounds=3)
    assert sharding.cut_links(end).first()["cut"] < 0.5 * sharding.cut_links(start).first()["cut"]
    sizes = {r["shard"]: r["count"] for r in end.groupBy("shard").count().collect()}
    assert max(sizes.values()) <= 1000 / 8 * 1.4


def test_pairs_are_joined(spark):
    """Pairs give no flow back and the low shards fill at once; only the seven ends of runs may divide one."""
    docs = spark.createDataFrame([(i, f"pair {i % 800}" if i < 1600 else f"alone {i}") for i in range(4000)], "doc_id bigint, text string")
    out = sharding.shard_documents(docs).select(F.col("text_crc32").alias("hub"), "shard")
    assert sharding.cut_links(out).first()["cut"] <= 7


def test_empty(spark):
    assert sharding.shard_documents(spark.createDataFrame([], "doc_id bigint, text string")).count() == 0
