"""Runs found wanting in the second round."""

import pytest

from cohesion.operators import level, lister


@pytest.mark.parametrize("order", ["reverse", "shuffle"])
def test_one_run_gives_all_passes_of_a_trace(spark, order):
    pairs = [(a, b) for a in range(1, 13) for b in range(a + 1, 13) if (a * b) % 5 != 2]
    e = spark.createDataFrame(pairs, "src long, dst long")
    # before, each number of passes was run from the start, and masks were made again in each pass
    got = level.sequential(e, 3, 7, order, at=(1, 4, 7))
    for room in (0, 2_000_000):
        for t in (1, 4, 7):
            assert sorted(got.where(f"t = {t}").select("v", "r").collect()) == sorted(level.sequential(e, 3, t, order, room=room).collect())
    with pytest.raises(ValueError):
        level.sequential(e, 3, 7, at=(0, 4))


@pytest.mark.parametrize("order", ["reverse", "forward", "shuffle"])
def test_triangles_are_poured_in_the_order_of_the_lister(order):
    masks, outs, root = [0b111110, 0b101100, 0b111000, 0b010000, 0b100000, 0], [9, 4, 7, 2, 8, 5], 6
    got, want = dict.fromkeys([root, *outs], 0), dict.fromkeys([root, *outs], 0)
    mine, theirs = lister.picks(order, 3), lister.picks(order, 3)
    for _ in range(5):
        lister.pour(root, outs, masks, 3, got, mine)
        for path in lister.each(masks, 2, theirs):
            want[min([root, *(outs[j] for j in path)], key=lambda v: (want[v], v))] += 1
        assert got == want
