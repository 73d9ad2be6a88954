"""Split methods: each reads count tables one predictor at a time, then decides."""

from .base import Candidate, Criterion, CountTable, SplitMethod, split_method
from .impurity import GainRatio, GeneralizedGain, Gini, InfoGain
from .statistical import ChiSquareMerge, FStatLinear, UnbiasedTests

__all__ = ["Candidate", "ChiSquareMerge", "CountTable", "Criterion", "FStatLinear", "GainRatio", "GeneralizedGain", "Gini", "InfoGain", "SplitMethod", "UnbiasedTests", "split_method"]
