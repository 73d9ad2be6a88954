"""What growing a tree costs, in logical scans and rows, pages, entries and seconds."""

from __future__ import annotations

import math
import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

PAGE_BYTES = 32_768


@dataclass
class Pass:
    """One pass over stored rows. kind: fill, partition, spill or list."""

    kind: str
    level: int
    rows_read: int
    rows_written: int
    entries: int
    seconds: float
    row_bytes: int

    def pages(self, page_bytes: int = PAGE_BYTES) -> int:
        return math.ceil(self.rows_read * self.row_bytes / page_bytes) + math.ceil(self.rows_written * self.row_bytes / page_bytes)


@dataclass
class Ledger:
    strategy: str
    row_bytes: int
    passes: list[Pass] = field(default_factory=list)
    saved_rows: int = 0
    hash_rows: int = 0
    started: float = field(default_factory=time.perf_counter)
    ended: float | None = None
    notes: list[dict] = field(default_factory=list)

    def add(self, kind: str, level: int, read: int, written: int = 0, entries: int = 0, seconds: float = 0.0, row_bytes: int | None = None) -> None:
        self.passes.append(Pass(kind, level, read, written, entries, seconds, row_bytes or self.row_bytes))

    def close(self) -> None:
        self.ended = time.perf_counter()

    @property
    def seconds(self) -> float:
        return (self.ended or time.perf_counter()) - self.started

    @property
    def rows_read(self) -> int:
        return sum(p.rows_read for p in self.passes)

    @property
    def rows_written(self) -> int:
        return sum(p.rows_written for p in self.passes)

    @property
    def peak_entries(self) -> int:
        return max((p.entries for p in self.passes), default=0)

    @property
    def scans(self) -> int:
        return sum(1 for p in self.passes if p.rows_read)

    def pages(self, page_bytes: int = PAGE_BYTES) -> int:
        return sum(p.pages(page_bytes) for p in self.passes)

    def by_level(self) -> list[tuple[int, int, int, int, int]]:
        """(level, scans, rows read, rows written, pages)."""
        out = []
        for level in sorted({p.level for p in self.passes}):
            own = [p for p in self.passes if p.level == level]
            out.append((level, sum(1 for p in own if p.rows_read), sum(p.rows_read for p in own), sum(p.rows_written for p in own), sum(p.pages() for p in own)))
        return out

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = [(self.strategy, level, scans, read, written, pages) for level, scans, read, written, pages in self.by_level()]
        return spark.createDataFrame(rows, "strategy string, level int, scans bigint, rows_read bigint, rows_written bigint, pages bigint")


def linearity(x: list[float], y: list[float]) -> tuple[float, float, float]:
    """Slope, intercept and R squared of the least-squares line."""
    n = len(x)
    mx, my = sum(x) / n, sum(y) / n
    sxx = sum((a - mx) ** 2 for a in x)
    sxy = sum((a - mx) * (b - my) for a, b in zip(x, y))
    syy = sum((b - my) ** 2 for b in y)
    slope = sxy / sxx if sxx else 0.0
    return slope, my - slope * mx, (sxy * sxy / (sxx * syy) if sxx and syy else 1.0)


def physical(spark: SparkSession) -> dict[str, int]:
    """What Spark's own stage metrics have summed up so far in this application: input, shuffle and spill bytes, input rows."""
    jvm = spark._jvm
    none = jvm.java.util.ArrayList()
    out = {"input_bytes": 0, "input_rows": 0, "shuffle_write_bytes": 0, "shuffle_read_bytes": 0, "spill_bytes": 0}
    stages = spark.sparkContext._jsc.sc().statusStore().stageList(none, False, False, spark.sparkContext._gateway.new_array(jvm.double, 0), none)
    for i in range(stages.size()):
        s = stages.apply(i)
        for k, v in (("input_bytes", s.inputBytes()), ("input_rows", s.inputRecords()), ("shuffle_write_bytes", s.shuffleWriteBytes()), ("shuffle_read_bytes", s.shuffleReadBytes()), ("spill_bytes", s.diskBytesSpilled())):
            out[k] += v
    return out
