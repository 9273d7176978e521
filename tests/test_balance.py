from itertools import product

import pytest

from basketgrove.operators import balance
from basketgrove.plans.workloads import EXAMPLE

CELLS = {int(b, 2): n for b, n in EXAMPLE.items()}


@pytest.mark.parametrize(("groups", "order", "held"), [(2, "listed", [29, 51]), (2, "descending", [39, 41]), (3, "listed", [19, 21, 40]), (3, "descending", [28, 25, 27]), (4, "listed", [14, 36, 15, 15]), (4, "descending", [24, 19, 17, 20]), (7, "listed", [14, 12, 10, 6, 28, 5, 5]), (7, "descending", [24, 14, 12, 10, 6, 9, 5])])
def test_greedy_on_the_worked_example(groups, order, held):
    assert balance.loads(balance.greedy_groups(CELLS, groups, order), CELLS, groups) == held


def test_objective_of_the_worked_example():
    f = lambda held: balance.squared_deviation(held)
    assert f([29, 51]) == (484, 2) and f([39, 41]) == (4, 2) and f([40, 40]) == (0, 2)


def test_optimal_split_is_even_and_bounds_the_greedy_one():
    held = balance.loads(balance.optimal_two_way(CELLS), CELLS, 2)
    assert sorted(held) == [40, 40]


def test_the_optimal_split_is_in_two_and_bounded():
    with pytest.raises(ValueError, match="two groups"):
        balance.greedy_groups(CELLS, 4, "optimal")
    with pytest.raises(ValueError, match="too many"):
        balance.optimal_two_way({c: 10**9 for c in range(100)})


def test_the_optimal_split_of_few_chunks_has_no_bound_on_transactions():
    cells = {c: 10**9 + 3**c for c in range(8)}
    assert sum(balance.loads(balance.optimal_two_way(cells), cells, 2)) == sum(cells.values())


def test_greedy_bound_and_idle_groups():
    plan = balance.greedy_groups({1: 5, 2: 3}, 5, "descending")
    held = balance.loads(plan, {1: 5, 2: 3}, 5)
    assert max(held) <= sum(held) / 5 + 5 and held.count(0) == 3


def test_native_fold_equals_the_driver_fold(spark):
    hist = spark.createDataFrame([(c, format(c, "03b"), n) for c, n in CELLS.items()], "chunk long, bits string, n_tx long")
    for groups, order in product((2, 3, 7), ("listed", "descending")):
        native = {r["chunk"]: r["grp"] for r in balance.greedy_native(hist, groups, order).collect()}
        assert native == balance.greedy_groups(CELLS, groups, order)


def test_groups_for_threads():
    assert balance.groups_for_threads(8) == 7 and balance.groups_for_threads(2, dedicated_producer=False) == 2 and balance.groups_for_threads(1) == 1


def test_choice_of_top_items_never_passes_the_frequent_ones():
    from basketgrove.operators.chunks import choose_top_n

    even = {c: 10 for c in range(4096)}
    assert choose_top_n(even, 12, 2, 25) == 1 and choose_top_n(even, 12, 7, 25) <= 10
    assert choose_top_n({0: 97, 1: 3}, 12, 7, 25) == 10 and choose_top_n({0: 97, 1: 3}, 12, 7, 4) == 4


def test_contrasting_groups_cover_all_chunks():
    for kind in ("round_robin", "modulo"):
        plan = balance.naive_groups(CELLS, 3, kind)
        assert sum(balance.loads(plan, CELLS, 3)) == 80
        greedy = balance.loads(balance.greedy_groups(CELLS, 3, "descending"), CELLS, 3)
        assert balance.squared_deviation(greedy)[0] <= balance.squared_deviation(balance.loads(plan, CELLS, 3))[0]
