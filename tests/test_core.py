"""Closed forms, brute force over subsets, flow, and golden optima."""

from fractions import Fraction
from itertools import combinations

import numpy as np
import pytest

from cohesion.operators import baseline, cliques, exact, extract, graph, level
from cohesion.plans import catalogue, workloads


def two_cliques():
    return [*combinations(range(1, 6), 2), *combinations(range(6, 10), 2), (5, 6), (9, 10), (10, 11), (10, 12), (11, 12)]


def edges(spark, pairs):
    return spark.createDataFrame(pairs, "src long, dst long")


@pytest.mark.parametrize("k,total", [(2, 21), (3, 15), (4, 6), (5, 1)])
def test_counts(spark, k, total):
    e = edges(spark, two_cliques())
    for order in ("degree", "core", "id"):
        assert cliques.list_join(e, k, order).count() == total
    assert cliques.count(e, k).first()[0] == total


def test_k4_trace(spark):
    """Sequential and synchronous units on a complete graph of four vertices."""
    c = cliques.list_join(edges(spark, list(combinations(range(1, 5), 2))), 3)
    loads = lambda df: [r.r for r in df.orderBy("v").collect()]
    assert [loads(level.stored(c, t, "reverse")) for t in (1, 2, 3)] == [[t] * 4 for t in (1, 2, 3)]
    assert [loads(level.synchronous(c, t)) for t in (1, 2, 3)] == [[3, 1, 0, 0], [3, 1, 3, 1], [3, 4, 3, 2]]
    want = [[7 / 3, 1, 1 / 3, 1 / 3], [7 / 6, 1 / 2, 5 / 3, 2 / 3], [7 / 10, 3 / 2, 1, 4 / 5]]
    for t in (1, 2, 3):
        assert np.allclose(loads(level.frank_wolfe(c, 3, t)), want[t - 1])
        assert np.allclose(loads(level.loads_of(level.frank_wolfe_weights(c, 3, t))), want[t - 1])
    r = extract.report(c, level.stored(c, 1), 3, 1).first()
    assert (r.density, r.ub, r.rel_err) == (1, 1, 0)
    with pytest.raises(ValueError):
        level.stored(c, 0)


def test_blocked_keeps_units(spark):
    c = cliques.list_join(edges(spark, two_cliques()), 3)
    assert level.blocked(edges(spark, two_cliques()), 3, 3, 4, 2).agg({"r": "sum"}).first()[0] == 45


def brute(rows, n):
    best = (Fraction(0), 0)
    for bits in range(1, 1 << n):
        s = {v for v in range(n) if bits >> v & 1}
        best = max(best, (Fraction(sum(all(v in s for v in c) for c in rows), len(s)), len(s)))
    return best


@pytest.mark.parametrize("seed", range(12))
def test_exact_against_subsets(seed):
    rng = np.random.default_rng(seed)
    n, k = 8, int(rng.integers(2, 5))
    e = {p for p in combinations(range(n), 2) if rng.random() < 0.6}
    rows = [c for c in combinations(range(n), k) if all(p in e for p in combinations(c, 2))]
    if not rows:
        return
    want, size = brute(rows, n)
    got = exact.certify(np.array(rows), n, k)
    members = set(got["members"])
    assert got["certified"] and Fraction(sum(set(c) <= members for c in rows), len(members)) == want and len(members) == size
    assert exact.flow_search(np.array(rows), n)[1] == want
    assert baseline.greedy(np.array(rows), n)[2] >= want / k


def test_golden(spark, sf):
    for k, top in ((3, 101), (4, 75)):
        c = cliques.list_join(catalogue.nav_link(spark, sf), k)
        r = exact.solve(c, k).first()
        assert (r.cliques, r.s, r.certified) == (top, 24, True)


def test_batch(spark):
    e = edges(spark, two_cliques())
    rows = baseline.peel_batch(cliques.list_join(e, 3), graph.degrees(e), 3, 0.1).orderBy("round").collect()
    assert [(r.n, r.cliques, r.density) for r in rows] == [(12, 15, 1.25), (5, 10, 2.0)]
    with pytest.raises(ValueError):
        baseline.peel_batch(cliques.list_join(e, 3), graph.degrees(e), 3, 0)


def test_trend(spark, sf):
    """Sequential levelling is ahead of the synchronous form, and both improve with passes."""
    r = {(x.method, x.t): x.rel_err for x in workloads.QUERIES["convergence"](spark, sf).collect()}
    assert r["sequential", 16] < r["sequential", 1] and r["synchronous", 16] < r["synchronous", 1] and r["sequential", 16] < r["synchronous", 16]
