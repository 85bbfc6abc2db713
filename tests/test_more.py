"""Measures, splits, settling, hypergraphs, tracked levelling, relational twins, streaming."""

import os
from itertools import combinations

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from cohesion.operators import cliques, exact, extract, hyper, level, measure
from cohesion.plans import relational, workloads

from test_core import edges, two_cliques


def test_chain_closed_form(spark):
    c = cliques.list_join(edges(spark, two_cliques()), 3)
    got = {r.v: (r.block, round(r.density, 9)) for r in hyper.decomposition(hyper.weighted(c)).collect()}
    want = {v: (1, 2.0) if v < 6 else (2, 1.0) if v < 10 else (3, round(1 / 3, 9)) for v in range(1, 13)}
    assert got == want


def test_quotient_merges(spark):
    h = spark.createDataFrame([([1, 2], 2), ([2, 3], 1), ([1, 2, 3], 1)], "members array<long>, w long")
    got = hyper.quotient(h, spark.createDataFrame([(1,)], "v long"))
    assert sorted((tuple(r.members), r.w) for r in got.collect()) == [((2,), 2), ((2, 3), 2)]
    d = hyper.density(h, spark.createDataFrame([(1,), (2,)], "v long")).first()
    assert (d.s, d.weight, d.density) == (2, 2, 1.0)


def test_tracked_uniform(spark):
    c = cliques.list_join(edges(spark, list(combinations(range(1, 5), 2))), 3)
    for t in (1, 2, 3):
        w = level.tracked(c, 3, t)
        assert np.allclose([r.r for r in level.loads_of(w).collect()], 1)
        assert extract.feasible(w).first()[0]


def test_split_settle_stable(spark):
    """Few passes already part the blocks of the closed form; settling makes the first one stable."""
    c = cliques.list_join(edges(spark, two_cliques()), 3)
    w = level.tracked(c, 3, 8)
    blocks = extract.split_by_load(extract.completions(c, extract.ranking(level.loads_of(w))), chunk=4)
    assert {r.v for r in blocks.where("block = 1").collect()} == set(range(1, 6))
    back = extract.settle_back(w, blocks)
    assert extract.feasible(back).first()[0] and extract.stable(back, blocks.where("block = 1")).first()[0]


def test_hull_against_pooling():
    for seed in range(20):
        y = np.random.default_rng(seed).integers(0, 4, 30)
        pools = []
        for v in y.tolist():
            pools.append([v, 1])
            while len(pools) > 1 and pools[-2][0] * pools[-1][1] <= pools[-1][0] * pools[-2][1]:
                v2, n2 = pools.pop()
                pools[-1] = [pools[-1][0] + v2, pools[-1][1] + n2]
        ends = [0, *np.cumsum([n for _, n in pools]).tolist()]
        assert extract._hull(list(range(31)), [0, *y.cumsum().tolist()]) == ends


def test_measures(spark):
    e = edges(spark, two_cliques())
    c, s = cliques.list_join(e, 3), spark.range(1, 6).select(F.col("id").alias("v"))
    assert tuple(measure.density(c, s).first()) == (5, 10, 2.0)
    assert measure.edge_density(e, s).first()[0] == 1.0
    assert measure.jaccard(s, s.where("v < 5")).first()[0] == 0.8
    assert measure.density(c, s.limit(0)).first()["density"] is None
    assert measure.upper_sampled(5.0, 1.0, 100) == 5.0 and measure.upper_sampled(5.0, 0.5, 100) is None
    assert measure.upper_sampled(500.0, 0.5, 100) > 1000
    assert exact.solve_sampled(c, 3).first()["density"] == 2.0
    with pytest.raises(ValueError):
        measure.min_rate(100, 0.1, 1.0)


@pytest.mark.parametrize("name", sorted(relational.SQL) + sorted(workloads.SQL))
def test_twins(spark, sf, name):
    con = duckdb.connect()
    for f in os.listdir(sf):
        con.execute(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{sf}/{f}'")
    df = (relational.QUERIES | workloads.QUERIES)[name](spark, sf)
    ran = con.execute((relational.SQL | workloads.SQL)[name])
    names = [x[0] for x in ran.description]
    want = sorted(repr(tuple(r[names.index(k)] for k in df.columns)) for r in ran.fetchall())
    assert sorted(names) == sorted(df.columns) and sorted(repr(tuple(r)) for r in df.collect()) == want


def test_exact_methods_agree(spark, sf):
    r = {(x.graph, x.k, x.method): (x.density, x.s) for x in workloads.exact_methods(spark, sf).collect()}
    assert len(r) == 10 and all(v == r[g, k, "flow"] for (g, k, m), v in r.items())
