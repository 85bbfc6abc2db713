"""Triangles of a graph of classes of twins (graph.classes), counted per vertex and never stored.

A triangle takes its members from three adjacent classes, two from a tight class and one from a neighbour, or all from a tight class.
Where ties between vertices are settled by an order, each vertex counts the triangles in which it is the first, or the last, by its place.
Counts and loads also take the memberships of a graph without twins (shared.Shared).
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.shared import keep
from . import cliques as cl
from . import extract, graph, lister, shared
from .graph import Classes
from .shared import Shared


def triangles_of(g: Classes | Shared, which: str = "all", places: DataFrame | None = None) -> DataFrame:
    """(v, y) of every vertex of an edge: its triangles, or by `places` (v, i) those in which it is `first` or `last`.

    One task at a time holds the places of one class's neighbours and the pairs of classes adjacent among them.
    """
    if isinstance(g, Shared):
        return shared.triangles_of(g, which, places)
    x = g.members.select("v", "c", F.lit(0).cast("long").alias("i")) if places is None else g.members.join(places.select("v", "i"), "v")
    packed = x.groupBy("c").agg(F.sort_array(F.collect_list(F.struct("i", "v"))).alias("x")).join(g.own.select("c", "tight"), "c")
    packed = keep(packed.select(F.col("c").alias("b"), "tight", F.col("x.i").alias("at"), F.col("x.v").alias("vs")))
    both = g.pairs.select(F.explode(F.array(F.struct(F.col("src").alias("a"), F.col("dst").alias("b")), F.struct(F.col("dst").alias("a"), F.col("src").alias("b")))).alias("e")).select("e.a", "e.b")
    nothing = F.array().cast("array<long>")
    nodes = both.join(packed, "b").select("a", "b", "tight", "at", nothing.alias("vs")).unionByName(packed.select(F.col("b").alias("a"), "b", "tight", "at", "vs"))
    tri = cl.list_join(g.pairs.select("src", "dst"), 3)
    m = F.col("members")
    sides = F.array(*[F.struct(m[i].alias("a"), m[j].alias("x"), m[k].alias("y")) for i, j, k in ((0, 1, 2), (1, 0, 2), (2, 0, 1))])
    links = tri.select(F.explode(sides).alias("e")).select("e.a", "e.x", "e.y")

    def run(key, own: pd.DataFrame, link: pd.DataFrame) -> pd.DataFrame:
        names, tight, at = own["b"].tolist(), own["tight"].to_numpy(bool), [np.asarray(x, np.int64) for x in own["at"]]
        if key[0] not in names:  # none of the class has a place, so it is in no triangle
            return pd.DataFrame({"v": [], "y": []}).astype("int64")
        me = names.index(key[0])
        place = {b: n for n, b in enumerate(names)}
        near = np.zeros((len(names), len(names)))
        p, q = (np.array([place[b] for b in link[c].tolist()], np.int64) for c in "xy")
        near[p, q] = near[q, p] = 1
        near[me, :] = near[:, me] = float(tight[me])
        near[me, me] = 0
        here = at[me]
        if which == "all":
            seen = np.tile(np.array([len(x) for x in at], float), (len(here), 1))
            seen[:, me] -= 1
        elif which == "first":
            seen = np.stack([len(x) - np.searchsorted(x, here, "right") for x in at], axis=1).astype(float)
        else:
            seen = np.stack([np.searchsorted(x, here, "left") for x in at], axis=1).astype(float)
        twice = (seen @ near * seen).sum(axis=1) + (seen * (seen - 1) * tight).sum(axis=1)
        vs = np.asarray(own["vs"].iloc[me], np.int64)
        return pd.DataFrame({"v": vs, "y": np.rint(twice / 2).astype(np.int64)})

    return nodes.groupBy("a").cogroup(links.groupBy("a")).applyInPandas(run, "v long, y long")


def listed(g: Classes) -> DataFrame:
    """(m1, m2, m3) of every triangle of the members, ascending; only triangles of classes travel, their members are named where they are returned."""
    lists = keep(g.members.groupBy("c").agg(F.collect_list("v").alias("vs")), tidy=True)
    m = F.col("members")
    rows = cl.list_join(g.pairs.select("src", "dst"), 3).select(m[0].alias("x"), m[1].alias("y"), m[2].alias("z"))
    tight = g.own.where("tight").select(F.col("c").alias("x"))
    both = g.pairs.select("src", "dst").unionByName(g.pairs.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    rows = rows.unionByName(tight.join(both.withColumnRenamed("src", "x"), "x").select("x", F.col("x").alias("y"), F.col("dst").alias("z")))
    rows = keep(rows.unionByName(tight.select("x", F.col("x").alias("y"), F.col("x").alias("z"))), tidy=True)
    for c in "xyz":
        rows = rows.join(lists.select(F.col("c").alias(c), F.col("vs").alias(f"{c}s")), c)
    rows = rows.select("x", "y", "z", "ys", "zs", F.explode("xs").alias("a")).select("x", "y", "z", "zs", "a", F.explode("ys").alias("b"))
    rows = rows.where("x <> y or a < b").select("y", "z", "a", "b", F.explode("zs").alias("d")).where("y <> z or b < d")
    middle = F.greatest(F.least("a", "b"), F.least(F.greatest("a", "b"), "d"))
    return rows.select(F.least("a", "b", "d").alias("m1"), middle.alias("m2"), F.greatest("a", "b", "d").alias("m3"))


def members_of_triangles(g: Classes | Shared) -> DataFrame:
    """(v, cdeg) of the vertices in a triangle."""
    return triangles_of(g).where("y > 0").select("v", F.col("y").alias("cdeg"))


def _hits(g: Classes | Shared, loads: DataFrame) -> DataFrame:
    """(v, hits): triangles in which v is the lightest by (load, id), loads that differ by rounding only being equal."""
    least = keep(extract.ranking(loads.select("v", (-F.round("r", 9)).alias("r"))))
    # vertices in no triangle have no load and no place, and are in none here either
    return triangles_of(g, "first", least).select("v", F.col("y").alias("hits"))


def synchronous(g: Classes | Shared, passes: int) -> DataFrame:
    """(v, r) of level.synchronous with k = 3."""
    if isinstance(g, Shared):
        loads, passes = keep(shared.opening(g)), passes - 1
    else:
        loads = keep(members_of_triangles(g).select("v", F.lit(0).cast("long").alias("r")))
    for _ in range(passes):
        loads = keep(loads.join(_hits(g, loads), "v", "left").select("v", (F.col("r") + F.coalesce("hits", F.lit(0))).cast("long").alias("r")))
    return loads


def frank_wolfe(g: Classes | Shared, rounds: int) -> DataFrame:
    """(v, r) of level.frank_wolfe with k = 3 and steps 2/(t+2)."""
    loads = keep(members_of_triangles(g).select("v", (F.col("cdeg") / F.lit(3.0)).alias("r")))
    for t in range(1, rounds + 1):
        step = 2 / (t + 2)
        loads = keep(loads.join(_hits(g, loads), "v", "left").select("v", (F.col("r") * (1 - step) + step * F.coalesce("hits", F.lit(0))).alias("r")))
    return loads


def completions(g: Classes | Shared, ranked: DataFrame) -> DataFrame:
    """(i, v, r, y, cum_y): triangles whose last member stands at position i."""
    y = triangles_of(g, "last", ranked)
    return extract.running(ranked.join(y, "v", "left").withColumn("y", F.coalesce("y", F.lit(0)).cast("long")), "y")


def count(g: Classes | Shared) -> DataFrame:
    """One row: the triangles of all members."""
    if isinstance(g, Shared):  # each once, by its first member
        every = g.spark.createDataFrame(pd.DataFrame({"v": g.ids, "i": np.arange(len(g.ids))}), "v long, i long")
        return shared.triangles_of(g, "first", every).agg(F.coalesce(F.sum("y"), F.lit(0)).alias("cliques"))
    return triangles_of(g).agg(F.coalesce(F.sum("y") / 3, F.lit(0)).cast("long").alias("cliques"))


def sizes(g: Classes | Shared) -> DataFrame:
    """One row (n, m): members with an edge, and edges."""
    if isinstance(g, Shared):
        return shared.degrees(g).agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.expr("sum(deg) div 2"), F.lit(0)).cast("long").alias("m"))
    own = g.own.select("c", "n")
    a, b = (own.select(F.col("c").alias(x), F.col("n").alias(f"n_{x}")) for x in ("src", "dst"))
    pairs = g.pairs.join(a, "src").join(b, "dst").select((F.col("n_src") * F.col("n_dst")).alias("m"))
    m = pairs.unionByName(g.own.where("tight").select(F.expr("cast(n * (n - 1) div 2 as long)").alias("m"))).agg(F.coalesce(F.sum("m"), F.lit(0)).alias("m"))
    return _met(g).join(own, "c").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).join(m)


def _met(g: Classes) -> DataFrame:
    return g.pairs.select(F.explode(F.array("src", "dst")).alias("c")).unionByName(g.own.where("tight").select("c")).distinct()


def degrees(g: Classes | Shared) -> DataFrame:
    """(v, deg) of the members with an edge."""
    if isinstance(g, Shared):
        return shared.degrees(g)
    n = g.own.select(F.col("c").alias("dst"), "n")
    both = g.pairs.select("src", "dst").unionByName(g.pairs.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    x = both.join(n, "dst").select(F.col("src").alias("c"), "n").unionByName(g.own.where("tight").select("c", (F.col("n") - 1).alias("n")))
    return g.members.join(x.groupBy("c").agg(F.sum("n").alias("deg")), "c").select("v", "deg")


def max_size(g: Classes) -> DataFrame:
    """One row k_max: the size of a largest clique of members; a tight class counts with all of them."""
    worth = g.own.select("c", F.when(F.col("tight"), F.col("n")).otherwise(1).cast("long").alias("x"))
    roots = keep(cl.egos(g.pairs.select("src", "dst")))
    near = roots.select("u", F.posexplode("outs").alias("p", "c")).join(worth, "c").groupBy("u").agg(F.sort_array(F.collect_list(F.struct("p", "x"))).alias("xs"))
    rows = roots.join(near, "u").join(worth.select(F.col("c").alias("u"), "x"), "u").select("outs", "inner", F.col("xs.x").alias("xs"), "x")

    def run(frames):
        best = 0
        for f in frames:
            for o, i, xs, x in zip(f["outs"], f["inner"], f["xs"], f["x"]):
                if x + xs.sum() > best:
                    best = lister.widest(lister.masks(o.tolist(), [n.tolist() for n in i]), best, xs.tolist(), int(x))
        yield pd.DataFrame({"c": [best]})

    alone = g.own.where("tight").select(F.col("n").alias("c"))
    return rows.mapInPandas(run, "c long").unionByName(alone).agg(F.coalesce(F.max("c"), F.lit(0)).cast("long").alias("k_max"))


def stats(g: Classes) -> DataFrame:
    """The row of measure.graph_stats."""
    core = graph.core_numbers_of(g).agg(F.max("core").alias("core"))
    return sizes(g).join(core).join(max_size(g)).select("n", "m", "core", "k_max")


def edge_density(g: Classes, members: DataFrame) -> DataFrame:
    """The row of measure.edge_density."""
    held = keep(g.members.join(members.select("v").distinct(), "v").groupBy("c").agg(F.count(F.lit(1)).alias("x")))
    a, b = (held.select(F.col("c").alias(c), F.col("x").alias(f"x_{c}")) for c in ("src", "dst"))
    across = g.pairs.select("src", "dst").join(a, "src").join(b, "dst").select((F.col("x_src") * F.col("x_dst")).alias("m"))
    within = held.join(g.own.where("tight").select("c"), "c").select(F.expr("x * (x - 1) div 2").alias("m"))
    m = across.unionByName(within).agg(F.coalesce(F.sum("m"), F.lit(0)).alias("m"))
    s = members.select("v").distinct().agg(F.count(F.lit(1)).alias("s"))
    return m.join(s).select((2 * F.col("m") / F.nullif(F.col("s") * (F.col("s") - 1), F.lit(0))).alias("edge_density"))


def restrict(g: Classes, members: DataFrame) -> Classes:
    """The classes of the subgraph of members (column v)."""
    held = keep(g.members.join(members.select("v").distinct(), "v").select("v", "c"))
    n = keep(held.groupBy("c").agg(F.count(F.lit(1)).alias("n")))
    own = g.own.select("c", "w", "tight").join(n, "c").select("c", "n", "w", (F.col("tight") & (F.col("n") > 1)).alias("tight"))
    pairs = g.pairs.join(n.select(F.col("c").alias("src")), "src", "left_semi").join(n.select(F.col("c").alias("dst")), "dst", "left_semi")
    return Classes(held, keep(pairs.select(g.pairs.columns)), keep(own))


def density(g: Classes, members: DataFrame) -> DataFrame:
    """The row of measure.density for triangles."""
    s = members.select("v").distinct().agg(F.count(F.lit(1)).alias("s"))
    return count(restrict(g, members)).join(s).select("s", "cliques", (F.col("cliques") / F.nullif("s", F.lit(0))).alias("density"))


def _matrix_task(g: Classes, budget: int, solve) -> DataFrame:
    """One row density from solve(adjacency of classes, sizes, members of each class), in one task after a check of the number of classes."""
    if (size := g.own.count()) > budget:
        raise MemoryError(f"{size} classes exceed the budget of {budget} for one task; use peel_batch of stored cliques")
    own = g.own.select("c", "tight").join(g.members.groupBy("c").agg(F.sort_array(F.collect_list("v")).alias("vs")), "c").withColumn("g", F.lit(0))

    def run(key, f: pd.DataFrame, pairs: pd.DataFrame) -> pd.DataFrame:
        f = f.sort_values("c").reset_index(drop=True)
        ids = f["c"].to_numpy()
        near = np.diag(f["tight"].to_numpy(float))
        a, b = (np.searchsorted(ids, pairs[c].to_numpy(np.int64)) for c in ("src", "dst"))
        near[a, b] = near[b, a] = 1
        return pd.DataFrame({"density": [float(solve(near, f["vs"].map(len).to_numpy(float), f["vs"].tolist()))]})

    return own.groupBy("g").cogroup(g.pairs.select("src", "dst", F.lit(0).alias("at")).groupBy("at")).applyInPandas(run, "density double")


def _triangles(near: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Triangles of one member of each class of n members."""
    seen = near * (n - np.eye(len(n)))
    return np.rint((((seen @ near) * seen).sum(axis=1) - seen @ near.diagonal()) / 2)


def peel_batch(g: Classes, eps: float, budget: int = 8_000) -> DataFrame:
    """One row: the best density of baseline.peel_batch with k = 3; twins leave in the same round."""

    def solve(near, n, _):
        keeps = np.flatnonzero(((near * (1 - np.eye(len(n)))).any(axis=1)) | (near.diagonal() > 0))
        best = 0.0
        while len(keeps):
            m = n[keeps]
            deg = _triangles(near[np.ix_(keeps, keeps)], m)
            total, size = round(float((deg * m).sum()) / 3), int(m.sum())
            if not total:
                break
            best = max(best, total / size)
            keeps = keeps[deg >= 3 * (1 + eps) * total / size]
        return best

    if eps <= 0:
        raise ValueError("eps must be positive")
    return _matrix_task(g, budget, solve)


def peel_greedy(g: Classes, budget: int = 8_000) -> DataFrame:
    """One row: the best density of baseline.peel_greedy with k = 3, member by member in its order."""

    def solve(near, n, vs):
        deg = _triangles(near, n)
        some = np.flatnonzero(deg > 0)
        near, n, deg, vs = near[np.ix_(some, some)], n[some], deg[some], [np.asarray(vs[i]) for i in some]
        if not len(some):
            return 0.0
        tight, gone = near.diagonal().copy(), np.zeros(len(n), np.int64)
        first = np.array([v[0] for v in vs])
        total, left = round(float((deg * n).sum()) / 3), int(n.sum())
        best = total / left
        while left > 1:
            c = np.flatnonzero(deg == deg.min())
            c = int(c[first[c].argmin()])
            total, left = total - int(deg[c]), left - 1
            b = np.flatnonzero(near[c] * (n > 0))
            # triangles of a member of b with the one that leaves: their common neighbours, neither being its own
            deg[b] -= near[np.ix_(b, b)] @ n[b] - tight[c] - tight[b]
            n[c] -= 1
            gone[c] += 1
            if n[c]:
                first[c] = vs[c][gone[c]]
            else:
                deg[c] = np.inf
            best = max(best, total / left)
        return best

    return _matrix_task(g, budget, solve)
