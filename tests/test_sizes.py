import random

from countgrove.operators import sizes as sz


def saved(items, chosen):
    return sum(r for n, r, _ in items if n in chosen)


def test_knapsack_examples():
    items = [(1, 10, 10), (2, 9, 3), (3, 9, 4), (4, 1, 1)]
    assert saved(items, sz.choose_prefill(items, 10)) == 19 == saved(items, sz.choose_prefill_exact(items, 10))
    trap = [(1, 2, 1), (2, 10, 10)]
    assert saved(trap, sz.choose_prefill(trap, 10)) == 10 and saved(trap, sz.choose_prefill_plain(trap, 10)) == 2


def test_knapsack_saves_at_least_half():
    rng = random.Random(1)
    for _ in range(300):
        items = [(i, rng.randrange(1, 100), rng.randrange(1, 60)) for i in range(rng.randrange(1, 9))]
        cap = rng.randrange(1, 100)
        chosen = sz.choose_prefill(items, cap)
        assert sum(e for n, _, e in items if n in chosen) <= cap
        assert 2 * saved(items, chosen) >= saved(items, sz.choose_prefill_exact(items, cap))


def test_packing_and_vertical():
    groups = sz.pack_nodes({1: 5, 2: 7, 3: 3, 4: 2}, 10)
    assert sorted(n for g in groups for n in g) == [1, 2, 3, 4] and groups == [[2, 3], [1, 4]]
    small, large = sz.split_vertical({0: 50, 1: 30, 2: 5, 3: 5}, 60)
    assert small == [1, 2, 3] and large == [[0]]
    assert sz.choose_strategy({0: 5, 1: 6}, 20) == "prefill" and sz.choose_strategy({0: 5, 1: 6}, 8) == "vertical" and sz.choose_strategy({0: 5, 1: 6}, 5) == "sharded"
    assert sz.estimate_child_sizes({0: 9, 1: 4}, 1, [1, 3]) == [{0: 9, 1: 1}, {0: 9, 1: 3}]
