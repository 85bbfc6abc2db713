"""Graphs by classes of twins against the plain listing."""

import random
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from cohesion.operators import cliques, extract, graph, level, twins
from cohesion.plans import catalogue
from cohesion.sources import files


@pytest.fixture(scope="module")
def shared(spark):
    """Groups in which some members have twins, adjacent to each other or not, a few of them in no triangle; and their edges by hand."""
    rng = random.Random(5)
    groups = {v: sorted(rng.sample(range(14), rng.randint(1, 6))) for v in range(16)}
    groups |= {v + 100 * i: groups[v] for v in range(12) for i in range(1, 1 + v % 4)} | {7000: [90, 91, 92], 7001: [90, 91, 92]}
    rows = [(f"g{g}", v) for v, gs in groups.items() for g in gs for _ in range(2)] + [(None, 1), ("g1", None)]
    edges = {(a, b): w for a, b in combinations(sorted(groups), 2) if (w := len(set(groups[a]) & set(groups[b]))) >= 2}
    return spark.createDataFrame(rows, "g string, m long"), edges


@pytest.mark.parametrize("always", [True, False])
def test_edges(spark, shared, always):
    rows, edges = shared
    g = graph.classes(rows, "g", "m", 2)
    assert g.members.select("c").distinct().count() < g.members.count() / 2
    got = graph.expand(g) if always else graph.project(rows, "g", "m", 2)
    assert {(r.src, r.dst): r.w for r in got.collect()} == edges and got.count() == len(edges)


def test_pairs_are_made_of_classes_only(spark):
    # 40 members of the same 50 groups: 39,000 pairs in the groups, none of which is made
    rows = spark.range(40).select(F.col("id").alias("m"), F.explode(F.sequence(F.lit(1), F.lit(50))).alias("g"))
    g = graph.classes(rows, "g", "m", 3)
    assert g.pairs.count() == 0 and twins.sizes(g).first()[:] == (40, 780) and twins.count(g).first()[0] == 9880


def test_counts_and_loads(spark, shared):
    rows, _ = shared
    g, e = graph.classes(rows, "g", "m", 2), graph.project(rows, "g", "m", 2).select("src", "dst")
    c = cliques.numbered(cliques.list_join(e, 3))
    same = lambda a, b: sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect()))
    assert same(twins.degrees(g), graph.degrees(e))
    assert same(twins.members_of_triangles(g), cliques.degrees(c))
    assert twins.count(g).first()[0] == c.count()
    assert twins.sizes(g).first()[:] == (graph.degrees(e).count(), e.count())
    assert same(graph.core_numbers_of(g).join(g.members.withColumnRenamed("v", "m"), F.col("v") == F.col("c")).select("m", "core"), graph.core_numbers(e))
    assert same(twins.synchronous(g, 3), level.synchronous(c, 3))
    assert same(twins.frank_wolfe(g, 2).select("v", F.round("r", 9)), level.frank_wolfe(c, 3, 2).select("v", F.round("r", 9)))
    ranked = extract.ranking(level.synchronous(c, 1)).cache()
    columns = ["i", "v", "r", "y", "cum_y"]
    assert same(twins.completions(g, ranked).select(columns), extract.completions(c, ranked).select(columns))


def test_no_edges(spark):
    g = graph.classes(spark.createDataFrame([], "g string, m long"), "g", "m", 2)
    assert twins.count(g).first()[0] == 0 and twins.sizes(g).first()[:] == (0, 0) and twins.members_of_triangles(g).isEmpty()


@pytest.mark.parametrize("form", ["csv", "json", "text"])
def test_text_formats_are_compressed(spark, tmp_path, form):
    edges = spark.range(1000).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"))
    files.write_edges(edges, str(tmp_path / form), form)
    assert list((tmp_path / form).glob("*.gz")) and files.read_edges(spark, str(tmp_path / form), form).exceptAll(edges).isEmpty()


def test_inline_rows_meet_a_given_table(spark, sf):
    from cohesion.plans import relational

    names = [f.rsplit("/", 1)[-1] for f in relational.QUERIES["src_inline"](spark, sf).inputFiles()]
    assert "lineitem.parquet" in names or any(n.startswith("part-") for n in names)


def test_triangles_are_listed_from_classes(spark, shared):
    rows, _ = shared
    g, e = graph.classes(rows, "g", "m", 2), graph.project(rows, "g", "m", 2).select("src", "dst")
    got, want = twins.listed(g), cliques.triangles(e)
    assert got.columns == ["m1", "m2", "m3"] and sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_user_triangles_do_not_move_edges_of_twins(spark, sf, tmp_path, monkeypatch):
    events = spark.read.parquet(f"{sf}/events.parquet")
    top = events.agg(F.max("user_id")).first()[0] + 1
    events.unionByName(events.withColumn("user_id", F.col("user_id") + top)).write.parquet(f"{tmp_path}/events.parquet")
    want = sorted(map(tuple, catalogue.cliques.triangles(catalogue.user_coactive(spark, str(tmp_path))).collect()))
    # before, the edges of all members were made and met by joins
    monkeypatch.setattr(graph, "expand", None)
    assert sorted(map(tuple, catalogue.QUERIES["cliques3"](spark, str(tmp_path)).collect())) == want
