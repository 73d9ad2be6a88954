"""A look at physical plans, for tests that hold them to what they should be."""

from __future__ import annotations

import contextlib
import io

from pyspark.sql import DataFrame


def formatted(df: DataFrame) -> str:
    out = io.StringIO()
    with contextlib.redirect_stdout(out):
        df.explain("formatted")
    return out.getvalue()


def exchanges(df: DataFrame) -> int:
    """Shuffles in the plan (broadcasts not counted)."""
    return sum(1 for line in formatted(df).splitlines() if line.strip().split(" ")[-2:-1] == ["Exchange"] or (" Exchange (" in line and "BroadcastExchange" not in line))
