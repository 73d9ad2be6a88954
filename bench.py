"""Headline timings as one JSON line: python bench.py (BENCH_SF_DIR, BENCH_CPUS).

With arguments it repeats the experiments instead: python bench.py experiments [name ...], results in bench_results/.
"""

from __future__ import annotations

import json
import os
import sys
import time

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))


def headline() -> None:
    from countgrove import catalog
    from countgrove.baselines.attribute_list import grow_attribute_list
    from countgrove.grow import StopRule, grow_tree
    from countgrove.session import make_session
    from countgrove.split import Gini

    spark = make_session("bench", CPUS, **{"spark.driver.memory": "16g"})
    took: dict[str, float] = {}

    def timed(name: str, f) -> None:
        began = time.perf_counter()
        f()
        took[name] = round(time.perf_counter() - began, 3)

    sink = lambda df: df.write.format("noop").mode("overwrite").save()
    for name in ("counts_group_root", "best_split_gini_root", "best_split_gini_sharded"):
        sink(catalog.QUERIES[name](spark, SF_DIR))  # code and files warm
        timed(name, lambda n=name: sink(catalog.QUERIES[n](spark, SF_DIR)))
    for f in (1, 7):
        train, schema = catalog.generator(spark, SF_DIR, f)
        train = train.repartition(CPUS).persist()  # the files have one row group each
        n = train.count()
        whole = catalog.root_entries(train, schema)
        stop = StopRule(min_rows=max(2, n // 100), max_depth=4)
        for strategy, share in (("rescan", None), ("rewrite", None), ("prefill", 1.22), ("vertical", 0.88), ("sharded", None)):
            timed(f"f{f}_{strategy}", lambda: grow_tree(train, schema, Gini(), strategy, stop, int(whole * share) if share else None))
        timed(f"f{f}_attribute_list", lambda: grow_attribute_list(train, schema, stop))
        took[f"f{f}_speedup_over_lists"] = round(took[f"f{f}_attribute_list"] / took[f"f{f}_prefill"], 2)
        train.unpersist()
    seconds = {k: v for k, v in took.items() if "speedup" not in k}
    print(json.dumps({"metric": "tree growth and count tables", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": took, "sf": SF_DIR.rsplit("sf", 1)[-1]}))
    spark.stop()


if __name__ == "__main__":
    if sys.argv[1:2] == ["experiments"]:
        from countgrove import experiments

        experiments.main(sys.argv[2:], SF_DIR, CPUS)
    else:
        headline()
