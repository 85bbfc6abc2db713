"""Graphs by memberships against the plain listing."""

import random
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from cohesion.operators import cliques, extract, graph, level, shared, twins
from cohesion.plans import catalogue


@pytest.fixture(scope="module")
def rows(spark):
    """1,500 members of unlike groups, few of them alone or in no triangle; ids neither dense nor all positive."""
    rng = random.Random(3)
    out = [(f"g{g}", v * 7 - 900) for v in range(1500) for g in rng.sample(range(400), rng.randint(1, 13))]
    return spark.createDataFrame(out + out[:500] + [(None, 1), ("g1", None)], "g string, m long")


def same(a, b):
    return sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect()))


def test_counts_and_loads(spark, rows):
    g, e = shared.gather(rows, "g", "m", 2), graph.project(rows, "g", "m", 2).select("src", "dst").cache()
    c = cliques.numbered(cliques.list_join(e, 3)).cache()
    assert not g.twinned() and c.count() > 200
    assert same(shared.edges(g), e)
    assert same(shared.listed(g), cliques.triangles(e))
    assert same(twins.degrees(g), graph.degrees(e))
    assert same(shared.core_numbers(g, shared.degrees(g)), graph.core_numbers(e))
    assert same(twins.members_of_triangles(g), cliques.degrees(c))
    assert twins.count(g).first()[0] == c.count()
    assert twins.sizes(g).first()[:] == (graph.degrees(e).count(), e.count())
    for t in (1, 3):
        assert same(twins.synchronous(g, t), level.synchronous(c, t))
    assert same(twins.frank_wolfe(g, 2).select("v", F.round("r", 9)), level.frank_wolfe(c, 3, 2).select("v", F.round("r", 9)))
    ranked = extract.ranking(level.synchronous(c, 1)).cache()
    columns = ["i", "v", "r", "y", "cum_y"]
    assert same(twins.completions(g, ranked).select(columns), extract.completions(c, ranked).select(columns))


@pytest.mark.parametrize("n", [1, 63, 64, 700])
def test_blocks_are_cut_anywhere(n):
    # all members share two groups: every pair is adjacent
    p = shared.Placed(np.array([0, n, 2 * n]), np.tile(np.arange(n, dtype=np.int32)[::-1], 2), n, 2)
    for lo, hi in ((0, n), (n // 3, n // 2), (max(0, n - 1), n)):
        first, second, last = shared._block(p, lo, hi, True)
        want = [(n - 1 - v) * (n - 2 - v) // 2 if lo <= v < hi else 0 for v in range(n)]
        assert first.tolist() == want and second.sum() == sum(want)
        assert last.tolist() == [int(v >= lo + 2 and lo < hi) for v in range(n)]


def test_sums_of_wide_rows():
    x = np.full((3, 4104), np.uint64(2**64 - 1))
    assert shared._ones(x).tolist() == [4104 * 64] * 3


def test_none_and_too_many(spark, rows):
    g = shared.gather(spark.createDataFrame([], "g string, m long"), "g", "m", 2)
    assert twins.count(g).first()[0] == 0 and twins.sizes(g).first()[:] == (0, 0)
    assert all(df.isEmpty() for df in (twins.members_of_triangles(g), twins.synchronous(g, 1), shared.edges(g), shared.listed(g), twins.degrees(g)))
    assert shared.gather(rows, "g", "m", 2, most=100) is None and shared.gather(rows, "g", "m", 2, members=100) is None


@pytest.mark.parametrize("name", ["cliques3", "graph_stats", "clique_degree", "peel_batch_round0", "best_prefix", "completions", "fw_weights", "level_sets"])
def test_user_graph_makes_no_pairs(spark, sf, monkeypatch, name):
    # before, all pairs of users of a group were made and shuffled
    monkeypatch.setattr(graph, "classes", None)
    assert not catalogue.QUERIES[name](spark, sf).isEmpty()


def test_twins_are_seen(spark):
    rng = random.Random(1)
    groups = {v: rng.sample(range(30), 4) for v in range(20)}
    out = [(g, v + 100 * i) for v, gs in groups.items() for g in gs for i in range(3)]
    assert shared.gather(spark.createDataFrame(out, "g long, m long"), "g", "m", 2).twinned()
    pairs = {(a, b) for a, b in combinations(groups, 2) if len(set(groups[a]) & set(groups[b])) >= 2}
    got = shared.gather(spark.createDataFrame([r for r in out if r[1] < 100], "g long, m long"), "g", "m", 2)
    assert {tuple(r) for r in shared.edges(got).collect()} == pairs
