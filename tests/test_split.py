import math

import numpy as np
import pytest

from countgrove.split import ChiSquareMerge, CountTable, FStatLinear, GainRatio, GeneralizedGain, Gini, InfoGain, UnbiasedTests, split_method
from countgrove.split.stats import chi2_sf, f_sf


def table(ordered, cells):
    return CountTable(ordered, [c[0] for c in cells], np.array([c[1:] for c in cells], np.int64))


def test_gini_tie_goes_to_the_smaller_threshold():
    c = Gini().search(0, table(True, [(1.0, 2, 0), (2.0, 1, 1), (3.0, 0, 2)]))
    assert c.cuts == [1.0] and c.score == 0.75 and c.children == [[2, 0], [1, 3]] and c.child_values == [1, 2]


def test_gini_subsets():
    cells = [("a", 9, 1), ("b", 1, 9), ("c", 8, 2), ("d", 2, 8)]
    for how in ("ordered", "exhaustive", "greedy", "auto"):
        c = Gini(how).search(0, table(False, cells))
        assert sorted(map(sorted, c.groups)) == [["a", "c"], ["b", "d"]]
    assert Gini("single").search(0, table(False, cells)).key < c.key
    three = [(v, *np.random.default_rng(i).integers(0, 20, 3)) for i, v in enumerate("abcdefgh")]
    best = Gini("exhaustive").search(0, table(False, three))
    assert Gini("greedy").search(0, table(False, three)).key <= best.key


def test_nothing_to_split():
    for m in (Gini(), InfoGain(), GainRatio(), GeneralizedGain(), ChiSquareMerge(), FStatLinear(), UnbiasedTests()):
        for t in (table(True, [(1.0, 3, 4)]), table(False, [("a", 3, 4)]), table(True, [(1.0, 2, 2), (2.0, 2, 2)])):
            assert not m.search(0, t).splits, type(m)


def test_entropy_family():
    t = table(False, [("a", 4, 0), ("b", 0, 4), ("c", 2, 2)])
    c = InfoGain().search(0, t)
    assert c.groups == [["a"], ["b"], ["c"]] and abs(c.aux[0] - (1 - 4 / 12)) < 1e-12
    assert abs(c.aux[1] - math.log2(3)) < 1e-12
    assert GeneralizedGain(0.9).search(0, t).groups == [["a"], ["b"], ["c"]]
    narrow, wide = InfoGain().search(0, table(False, [("a", 5, 1), ("b", 1, 5)])), InfoGain().search(1, table(False, [(f"v{i}", i % 2, 1 - i % 2) for i in range(12)]))
    assert GainRatio().decide([narrow, wide]).attr == 1


def test_tails():
    for x, df, p in ((3.841458820694124, 1, 0.05), (18.307038053275146, 10, 0.05), (6.6348966010212145, 1, 0.01), (124.34211340400407, 100, 0.05)):
        assert abs(chi2_sf(x, df) - p) < 1e-9
    for x, a, b, p in ((4.351243503329285, 1, 20, 0.05), (3.3258345304130126, 5, 10, 0.05), (5.636326186402402, 5, 10, 0.01)):
        assert abs(f_sf(x, a, b) - p) < 1e-7
    assert chi2_sf(0, 3) == 1.0 and f_sf(0, 2, 5) == 1.0


def test_chi_square_merges_alike_values():
    c = ChiSquareMerge().search(0, table(False, [("a", 90, 10), ("b", 88, 12), ("c", 10, 90)]))
    assert sorted(map(sorted, c.groups)) == [["a", "b"], ["c"]] and c.aux[1] < 1e-6
    c = ChiSquareMerge().search(0, table(True, [(float(i), 50 if i < 5 else 5, 5 if i < 5 else 50) for i in range(10)]))
    assert c.cuts == [4.0]


def test_discriminants_cut_between_class_means():
    t = table(True, [(float(v), max(0, 30 - 6 * abs(v - 3)), max(0, 30 - 6 * abs(v - 12))) for v in range(16)])
    assert 6 <= FStatLinear().search(0, t).cuts[0] <= 8 and 6 <= UnbiasedTests().search(0, t).cuts[0] <= 8


def test_own_method():
    m = split_method(lambda t: (1.0, [t.values[0]], []) if t.ordered and len(t.values) > 1 else (0.0, [], []))
    assert m.search(0, table(True, [(1.0, 1, 0), (2.0, 0, 1)])).children == [[1, 0], [0, 1]]
    assert pytest.approx(1.0) == m.search(0, table(True, [(1.0, 1, 0), (2.0, 0, 1)])).score
