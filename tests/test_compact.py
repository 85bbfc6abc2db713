"""Roots made block by block against the joins and the plain roots."""

import random

import pytest
from pyspark.sql import functions as F

from cohesion.functions.shared import keep
from cohesion.operators import cliques, compact, extract, graph, level
from cohesion.plans import catalogue


def _members(df):
    return sorted(tuple(sorted(r[0])) for r in df.select("members").collect())


@pytest.fixture(scope="module", params=["ids", "far ids"])
def edges(spark, request):
    """A random graph of 60 vertices with two that are adjacent to all."""
    rng = random.Random(5)
    pairs = {(a, b) for a in range(60) for b in range(a + 1, 60) if rng.random() < 0.25 or a in (3, 20)}
    pairs |= {(3, v) for v in range(60, 400)}
    name = (lambda v: v - 30) if request.param == "ids" else (lambda v: (v - 30) * 10**15)
    return keep(spark.createDataFrame([(name(a), name(b)) for a, b in sorted(pairs)], "src long, dst long"))


@pytest.mark.parametrize("k", [2, 3, 4, 5])
@pytest.mark.parametrize("room", [40, 10**6])
def test_roots_of_blocks_list_all_cliques(spark, edges, k, room):
    found = keep(compact.roots(edges, k, room=room))
    want = _members(cliques.list_join(edges, k))
    assert _members(compact.stream(found, k)) == want
    assert compact.count(found, k).first()[0] == len(want)
    some = graph.degrees(edges).where(F.abs(F.xxhash64("v")) % 3 > 0).select("v")
    inside = cliques.count_stream(cliques.egos(graph.induce(edges, some)), k).first()[0]
    assert compact.count(found, k, some).first()[0] == inside
    assert compact.count(found, k, some.where("v is null")).first()[0] == 0


def test_nothing_to_list(spark, edges):
    none = keep(edges.where("src is null"))
    assert compact.roots(none, 3).isEmpty()
    found = compact.roots(keep(spark.createDataFrame([(1, 2), (2, 3)], "src long, dst long")), 3)
    assert found.isEmpty() and compact.count(found, 3).first()[0] == 0
    with pytest.raises(ValueError):
        compact.roots(edges, 1)


def test_smaller_samples_are_in_the_largest(spark, edges):
    found, every = keep(compact.roots(edges, 4, room=100)), keep(cliques.list_join(edges, 4))
    total = every.count()
    most = keep(compact.sample(found, 4, 300 / total))
    for sigma in (100, 300):
        loads, kept, rate = level.sampled(every, 3, sigma)
        again = level.sampled(most, 3, sigma, total=total)
        assert rate < 1 and again[2] == rate and _members(again[1]) == _members(kept)
        assert sorted(again[0].collect()) == sorted(loads.collect())
        assert extract.best_prefix_sampled(edges, again[1], again[0], 4, found)[1].first() == extract.best_prefix_sampled(edges, kept, loads, 4)[1].first()


def test_arcs_do_not_carry_lists_to_their_roots(spark, sf):
    """Before, each arc took a list of neighbours along where the lists are too many to be broadcast, as at size."""
    e = keep(catalogue.part_copurchase(spark, sf))
    before, name = spark.conf.get("spark.sql.autoBroadcastJoinThreshold"), "spark.sql.autoBroadcastJoinThreshold"
    status = spark.sparkContext._jsc.sc().statusStore()

    def shuffled(make):
        before = sum(s.shuffleWriteBytes() for s in _stages(status))
        keep(make())
        return sum(s.shuffleWriteBytes() for s in _stages(status)) - before

    spark.conf.set(name, "-1")
    try:
        assert 5 * shuffled(lambda: compact.roots(e, 5)) < shuffled(lambda: cliques.egos(e))
    finally:
        spark.conf.set(name, before)


def _stages(status):
    seq = status.stageList(None, False, False, getattr(status, "stageList$default$4")(), None)
    return [seq.apply(i) for i in range(seq.size())]
