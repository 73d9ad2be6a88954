"""Strategies that read the data while a tree grows. All of them grow the same tree."""

from .engine import GrowResult, StopRule, grow_tree
from .local import grow_local

__all__ = ["GrowResult", "StopRule", "grow_local", "grow_tree"]
