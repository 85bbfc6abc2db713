"""Linear-memory levelling, exact tests, facade, special cases."""

from collections import Counter
from itertools import combinations

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from cohesion.operators import baseline, cliques, exact, extract, graph, level, lister, measure
from cohesion.operators.facade import METHODS, KCliqueDensest
from cohesion.plans import catalogue

from test_core import brute, edges, two_cliques


def complete(n):
    return list(combinations(range(1, n + 1), 2))


def loads(df):
    return {r.v: r.r for r in df.collect()}


def in_order(pairs, k, order="reverse"):
    """Cliques in depth-first order by (degree, id), as plain tuples."""
    deg = Counter(v for p in pairs for v in p)
    rank = {v: i for i, v in enumerate(sorted(deg, key=lambda v: (deg[v], v)))}
    es = {frozenset(p) for p in pairs}
    found = [sorted(c, key=rank.get) for c in combinations(sorted(deg), k) if all(frozenset(p) in es for p in combinations(c, 2))]
    return sorted(found, key=lambda c: [rank[v] for v in c], reverse=order == "reverse"), deg


def plain_levelling(pairs, k, passes, order="reverse"):
    found, deg = in_order(pairs, k, order)
    r = dict.fromkeys(deg, 0)
    for _ in range(passes):
        for c in found:
            r[min(c, key=lambda v: (r[v], v))] += 1
    return r


def some_graph(seed, n=14, p=0.5):
    rng = np.random.default_rng(seed)
    return [e for e in combinations(range(1, n + 1), 2) if rng.random() < p]


@given(st.integers(0, 10**6), st.integers(2, 5), st.sampled_from(["reverse", "forward"]))
@settings(max_examples=40, deadline=None)
def test_kernel_lists_in_rank_order(seed, k, order):
    """Root by root with masks: the same cliques in the same order as sorting all of them."""
    pairs = some_graph(seed, 10)
    want, deg = in_order(pairs, k, order)
    by = sorted(deg, key=lambda v: (deg[v], v))
    es = {frozenset(p) for p in pairs}
    outs = {v: [w for w in by[i + 1 :] if frozenset((v, w)) in es] for i, v in enumerate(by)}
    got, total = [], 0
    for i in lister.turns(len(by), order):
        own = outs[by[i]]
        m = lister.masks(own, [[w for w in own if w in outs[x]] for x in own])
        got += [[by[i], *(own[j] for j in path)] for path in lister.each(m, k - 1, lister.picks(order))]
        total += lister.count(m, k - 1)
    assert got == want and total == len(want)


@pytest.mark.parametrize("k,passes,order", [(2, 3, "reverse"), (3, 4, "reverse"), (3, 2, "forward"), (4, 5, "reverse")])
def test_sequential_against_plain(spark, k, passes, order):
    pairs = some_graph(3)
    want = plain_levelling(pairs, k, passes, order)
    e = edges(spark, pairs)
    assert loads(level.sequential(e, k, passes, order)) == want
    assert loads(level.blocked(e, k, passes, 1, 1, order)) == want


def test_blocked_counts_each_clique_once(spark):
    pairs = some_graph(5, 20)
    e = edges(spark, pairs)
    total = len(in_order(pairs, 4)[0])
    for order in ("reverse", "forward", "shuffle"):
        assert sum(loads(level.blocked(e, 4, 3, 4, 3, order)).values()) == 3 * total
    roots = cliques.egos(e, "core")
    got = Counter(frozenset(r.members) for r in cliques.stream(roots, 4).collect())
    assert got == Counter(map(frozenset, in_order(pairs, 4)[0])) and cliques.count_stream(roots, 4).first()[0] == total


def test_streamed_reading_equals_stored(spark, sf):
    e = catalogue.nav_link(spark, sf)
    r = level.sequential(e, 3, 4)
    ranked = extract.ranking(r)
    stored = extract.completions(cliques.list_join(e, 3), ranked)
    streamed = extract.completions_stream(cliques.egos(e), ranked, 3)
    assert stored.select("i", "v", "y", "cum_y").exceptAll(streamed.select("i", "v", "y", "cum_y")).count() == 0


def test_tasks_hold_no_cliques(spark):
    """A complete graph of 40 has 658,008 cliques of 5; the roots hold 780 arcs and 9,880 pairs of them."""
    e = edges(spark, complete(40))
    held = cliques.egos(e).agg(F.sum(F.size("outs")), F.sum(F.expr("aggregate(inner, 0, (s, x) -> s + size(x))"))).first()
    assert tuple(held) == (780, 9880)
    assert cliques.count_stream(cliques.egos(e), 5).first()[0] == 658_008
    got = loads(level.blocked(e, 4, 1, 2, 2))
    assert sum(got.values()) == 91_390


def test_core_numbers_and_components(spark):
    pairs = [*complete(5), (5, 6), *[(i, i + 1) for i in range(6, 40)], (50, 51), (51, 52), (50, 52)]
    e = edges(spark, pairs)
    want = {v: 4 if v < 6 else 1 if v < 41 else 2 for v in {x for p in pairs for x in p}}
    assert {r.v: r.core for r in graph.core_numbers(e).collect()} == want
    assert {r.v: r.core for r in graph.core_waves(e).collect()} == want
    assert {r.v: r.component for r in graph.components(e).collect()} == {v: 1 if v < 50 else 50 for v in want}
    assert cliques.max_size(cliques.egos(e)).first()[0] == 5
    assert tuple(measure.graph_stats(e).first()) == (43, 48, 4, 5)


def test_hot_group_in_parts(spark):
    """A group cut in parts gives each pair once; too many pairs are refused by name."""
    rows = spark.createDataFrame([(1, i) for i in range(50)] + [(2, i) for i in range(5)] + [(3, None), (None, 3)], "g long, m long")
    got = {(r.src, r.dst): r.w for r in graph.project(rows, "g", "m", 1, part=7).collect()}
    assert got == {p: 2 if p[1] < 5 else 1 for p in combinations(range(50), 2)}
    assert graph.project(rows, "g", "m", 1, max_group=10).count() == 10
    with pytest.raises(MemoryError):
        graph.project(rows, "g", "m", 1, max_pairs=1000)


def test_shingles_similarity_names(spark):
    docs = spark.createDataFrame([(1, "a b c d e f g h"), (2, "x b c d e f g h"), (3, "q r s"), (4, None), (5, "a b c d e f g h")], "doc_id long, text string")
    got = {(r.src, r.dst): r.w for r in graph.shingle_overlap(docs, 5, 1).collect()}
    assert got == {(1, 2): 3, (1, 5): 4, (2, 5): 3}
    rng = np.random.default_rng(1)
    x = rng.normal(size=(80, 6))
    y = x / np.linalg.norm(x, axis=1, keepdims=True)
    vec = spark.createDataFrame([(i, [float(a) for a in r]) for i, r in enumerate(x)], "k long, e array<double>")
    assert {tuple(r) for r in graph.similarity(vec, "k", "e", 0.6).collect()} == {(i, j) for i, j in combinations(range(80), 2) if y[i] @ y[j] >= 0.6}
    named = spark.createDataFrame([("x", "y"), ("y", "z")], "src string, dst string")
    ids = graph.encode(named)
    back = graph.decode(graph.decode(graph.renumber(named, ids), ids, "src"), ids, "dst")
    assert {tuple(r) for r in back.collect()} == {("x", "y"), ("y", "z")}


def test_count_approx_is_unbiased(spark):
    e = edges(spark, some_graph(9, 24))
    total = cliques.count(e, 3).first()[0]
    got = [cliques.count_approx(e, 3, 0.5, s).first() for s in range(12)]
    assert abs(np.mean([r.estimate for r in got]) - total) < 3 * np.sqrt(np.mean([r.stderr**2 for r in got]) / 12) + 1
    assert cliques.count_approx(e, 3, 1.0).first().estimate == total


def test_complete_graph_needs_no_flow(spark):
    c = cliques.list_join(edges(spark, complete(8)), 3)
    for test, calls in (("improved", 0), ("classical", 0), ("flow", 1)):
        r = exact.solve(c, 3, test=test).first()
        assert (r.s, r.cliques, r.flow_calls, r.certified, r.iterations) == (8, 56, calls, True, 1)
    assert exact.saturation_test(c).first()[0]
    t = exact.tentative_densest(c, 3, 2).collect()
    assert len(t) == 8 and all(r.stable and r.gap for r in t)


def test_flow_follows_long_paths():
    pairs = [(i, i + 1) for i in range(3000)] + [(3000 + i, 3000 + j) for i, j in combinations(range(1, 8), 2)] + [(3000, 3001)]
    rows = np.array(pairs)
    assert exact.flow_search(rows, 3008)[1] == 3


@pytest.mark.parametrize("seed", range(8))
def test_stable_block_holds_every_optimum(seed):
    pairs = [(a - 1, b - 1) for a, b in some_graph(seed, 8, 0.6)]
    es = set(pairs)
    for k in (2, 3, 4):
        rows = [c for c in combinations(range(8), k) if all(p in es for p in combinations(c, 2))]
        if not rows:
            continue
        want, size = brute(rows, 8)
        for test in ("improved", "classical", "flow"):
            got = exact.certify(np.array(rows), 8, k, test=test)
            assert got["certified"] and len(got["members"]) == size
            assert got["cliques"] == want * size


def test_gap_test_only_accepts_optima():
    rng = np.random.default_rng(3)
    for _ in range(60):
        n = int(rng.integers(3, 8))
        rows = [c for c in combinations(range(n), 3) if rng.random() < 0.6]
        if not rows:
            continue
        at = np.array(rows)
        units = np.zeros(at.shape, np.int64)
        units[np.arange(len(rows)), rng.integers(0, 3, len(rows))] += 1
        if exact.gap_test(exact.sums(at, units, n), 1, n, 3, len(rows)):
            assert brute(rows, n)[0] * n == len(rows)


@pytest.mark.parametrize("method", METHODS)
def test_facade(spark, method):
    found = KCliqueDensest(3, method, iterations=2 if method == "blocked" else 8, blocks=2, subrounds=2).run(edges(spark, two_cliques() + [(2, 1), (7, 7), (1, 2)]))
    row = found.report.first()
    assert sorted(r.v for r in found.members.collect()) == [1, 2, 3, 4, 5] and row.density == 2.0 and row.s == 5
    assert row.ub is None or row.ub >= 2.0
    if method in ("exact", "flow"):
        assert row.ub == 2.0 and row.rel_err == 0


def test_facade_special_cases(spark):
    e = edges(spark, [(1, 2), (2, 3)])
    more = spark.createDataFrame([(9,)], "v long")
    for k, density in ((1, 1.0), (3, 0.0), (7, 0.0)):
        found = KCliqueDensest(k).run(e, more)
        assert sorted(r.v for r in found.members.collect()) == [1, 2, 3, 9] and found.report.first().density == density
    assert KCliqueDensest(2, "sequential").run(e, more).report.first().density == 2 / 3
    assert KCliqueDensest(3).run(e.limit(0)).report.first().s == 0
    star = edges(spark, [(1, i) for i in range(2, 9)])
    assert KCliqueDensest(3, "exact").run(star).report.first().rel_err is None
    found = KCliqueDensest(3, "sequential", iterations=64, tol=0.05).run(edges(spark, two_cliques()))
    trace = found.trace.orderBy("t").collect()
    assert trace[-1].rel_err <= 0.05 and all(r.rel_err > 0.05 for r in trace[:-1]) and found.loads.count() == 12
    triangles = edges(spark, [(a + 3 * i, b + 3 * i) for i in range(4) for a, b in ((1, 2), (2, 3), (1, 3))])
    assert KCliqueDensest(3, "exact").run(triangles).report.first().s == 12
    for bad in ({"k": 0}, {"k": 3, "iterations": 0}, {"k": 3, "method": "none"}, {"k": 3, "method": "batch", "eps": 0.0}):
        with pytest.raises(ValueError):
            KCliqueDensest(**bad)


def test_budgets_are_named(spark):
    e = edges(spark, complete(6))
    c = cliques.list_join(e, 3)
    for run in (lambda: level.sequential(e, 3, 1, budget=3), lambda: level.stored(c, 1, budget=3), lambda: level.tracked(c, 3, 1, budget=3), lambda: exact.solve(c, 3, budget=3), lambda: baseline.peel_greedy(c, 3)):
        with pytest.raises(MemoryError, match="budget of 3"):
            run()


def test_infeasible_start(spark):
    bad = spark.createDataFrame([([1, 2, 3], [0.5, 0.5, 0.5])], "members array<long>, a array<double>")
    with pytest.raises(Exception, match="no feasible spread"):
        level.tracked(bad, 3, 1, bad).collect()
    assert not extract.feasible(bad).first()[0]


def test_sample_is_shuffled_and_whole_at_full_rate(spark):
    c = cliques.list_join(edges(spark, some_graph(2, 16)), 3)
    got, kept, rate = level.sampled(c, 4, 10**6)
    assert rate == 1.0 and kept.count() == c.count() and sum(loads(got).values()) == 4 * c.count()
    a, b = (sorted(tuple(r.members) for r in cliques.sample(x, 0.4, 5).select(F.array_sort("members").alias("members")).collect()) for x in (c, c.repartition(7)))
    assert a == b and 0 < len(a) < c.count()
    assert sum(loads(level.sampled(c, 2, 20, mode="sync")[0]).values()) == 2 * level.sampled(c, 2, 20)[1].count()


def test_bounds_hold(spark):
    """Density <= optimum <= bound for every method, and every i-set is below its own bound."""
    pairs = some_graph(11, 10, 0.6)
    e = edges(spark, pairs)
    rows = [tuple(v - 1 for v in c) for c in in_order(pairs, 3)[0]]
    best = float(brute(rows, 10)[0])
    c = cliques.list_join(e, 3)
    for r, t in ((level.sequential(e, 3, 3), 3), (level.blocked(e, 3, 3, 2, 2), 3), (level.synchronous(c, 3), 3), (level.frank_wolfe(c, 3, 3), 1)):
        x = extract.report(c, r, 3, t).first()
        assert x.density <= best + 1e-9 <= x.ub + 2e-9
        ranked = extract.ranking(r)
        for i in (3, 5, 8):
            top = max(sum(set(q) <= set(s) for q in rows) / i for s in combinations(range(10), i))
            assert top <= extract.upper_at(ranked, 3, i, t).first()[0] + 1e-9


def test_measures_of_runs(spark):
    trace = spark.createDataFrame([(1, 2.0, 5.0), (4, 2.5, 3.0)], "t int, density double, ub double")
    assert {(r.t, r.density_change, r.ub_change) for r in measure.delta_from_first(trace).collect()} == {(1, 0.0, 0.0), (4, 0.5, -2.0)}
    assert measure.approx_ratio(1.0, 2.0) == 0.5 and measure.relative_error(0.0, 1.0) is None
    assert measure.speedup({1: 4.0, 2: 2.0}) == {1: 1.0, 2: 2.0}
    assert measure.within_budget(lambda s, t: t, 0.0) == (1, 1)
    a, b = (spark.createDataFrame([(i,) for i in x], "v long") for x in ((1, 2, 3), (2, 3, 4, 5)))
    assert tuple(measure.agreement(a, b).first()) == (0.4, 1, 2, 3)
    r = spark.createDataFrame([(1, 3.0), (2, 0.0)], "v long, r double")
    level_loads = spark.createDataFrame([(1, 1.5), (2, 1.5)], "v long, r double")
    assert measure.objective_gap(r, level_loads).first()[0] == 4.5
    assert measure.iterations_for(1.0, 2, 3) == 22
