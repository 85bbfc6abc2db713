"""Listing, counting, sampling and ordering of k-cliques over an oriented graph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.shared import keep
from . import graph, lister


def adjacency(arcs: DataFrame) -> DataFrame:
    return arcs.groupBy("u").agg(F.sort_array(F.collect_list("v")).alias("outs"))


def _expand(arcs: DataFrame, k: int, roots=None) -> DataFrame:
    """(members, cand) of partial cliques of k-1 members whose candidates each complete one."""
    adj = adjacency(arcs)
    first = adj if roots is None else adj.where(roots)
    state = first.select(F.array("u").alias("members"), F.col("outs").alias("cand")).where(F.size("cand") >= k - 1)
    for have in range(1, k - 1):
        step = state.select("members", "cand", F.explode("cand").alias("u")).join(adj, "u")
        state = step.select(F.concat("members", F.array("u")).alias("members"), F.array_intersect("cand", "outs").alias("cand")).where(F.size("cand") >= k - have - 1)
    return state


def list_join(edges: DataFrame, k: int, order: str = "degree") -> DataFrame:
    """Each k-clique once, members in ascending rank; one join per level with early cuts."""
    if k < 1:
        raise ValueError("k must be positive")
    if k == 1:
        return graph.degrees(edges).select(F.array("v").alias("members"))
    arcs = graph.orient(edges, graph.rank(edges, order))
    return _expand(arcs, k).select("members", F.explode("cand").alias("x")).select(F.concat("members", F.array("x")).alias("members"))


def triangles(edges: DataFrame) -> DataFrame:
    """Wedge-closing joins over ids: a < b < c."""
    e, f, g = (edges.select(F.col("src").alias(a), F.col("dst").alias(b)) for a, b in (("a", "b"), ("b", "c"), ("a", "c")))
    return e.join(f, "b").join(g, ["a", "c"]).select("a", "b", "c")


def count(edges: DataFrame, k: int, order: str = "degree") -> DataFrame:
    """One row: K, the last level counted without expansion."""
    if k == 1:
        return graph.degrees(edges).agg(F.count(F.lit(1)).alias("cliques"))
    arcs = graph.orient(edges, graph.rank(edges, order))
    return _expand(arcs, k).agg(F.coalesce(F.sum(F.size("cand")), F.lit(0)).cast("long").alias("cliques"))


def count_approx(edges: DataFrame, k: int, share: float, seed: int = 1) -> DataFrame:
    """Estimate of K and its standard error from a hash sample of roots; only sampled roots are expanded."""
    arcs = graph.orient(edges, graph.rank(edges))
    chosen = F.pmod(F.xxhash64("u", F.lit(seed)), F.lit(1 << 30)) < int(share * (1 << 30))
    per_root = _expand(arcs, k, chosen).groupBy(F.col("members")[0].alias("u")).agg(F.sum(F.size("cand")).alias("c"))
    return per_root.agg((F.coalesce(F.sum("c"), F.lit(0)) / share).alias("estimate"), F.sqrt(F.coalesce(F.sum(F.col("c") * F.col("c")), F.lit(0)) * (1 - share) / share**2).alias("stderr"))


def egos(edges: DataFrame, order: str = "degree") -> DataFrame:
    """(u, eu, outs, inner) of each root: its neighbours of higher rank, ascending, and for each the ones among them that are its own.

    What the lister needs of a root; cliques of any size are listed from it anew in each pass and never stored.
    """
    arcs = keep(graph.ranked_arcs(edges, graph.rank(edges, order)))
    adj = arcs.groupBy("u").agg(F.collect_list("v").alias("outs"))
    near = arcs.join(adj.select("u", F.col("outs").alias("own")), "u").join(adj.select(F.col("u").alias("v"), F.col("outs").alias("theirs")), "v", "left")
    rows = near.select("u", "eu", F.struct("ev", "v", F.coalesce(F.array_intersect("own", "theirs"), F.array().cast("array<long>")).alias("near")).alias("x"))
    return rows.groupBy("u", "eu").agg(F.sort_array(F.collect_list("x")).alias("x")).select("u", "eu", F.col("x.v").alias("outs"), F.col("x.near").alias("inner"))


def stream(roots: DataFrame, k: int) -> DataFrame:
    """Each k-clique once, listed root by root in the tasks that hold the roots; memory for one root at a time."""
    import pandas as pd

    def run(frames):
        for f in frames:
            for r in f.itertuples():
                outs = [int(v) for v in r.outs]
                found = [[int(r.u), *(outs[j] for j in path)] for path in lister.each(lister.masks(outs, [n.tolist() for n in r.inner]), k - 1, lister.picks("reverse"))]
                for i in range(0, len(found), 10_000):
                    yield pd.DataFrame({"members": found[i : i + 10_000]})

    if k < 1:
        raise ValueError("k must be positive")
    return roots.where(F.size("outs") >= k - 1).select("u", "outs", "inner").mapInPandas(run, "members array<long>")


def count_stream(roots: DataFrame, k: int) -> DataFrame:
    """One row: K, counted root by root without listing the last level."""
    import pandas as pd

    def run(frames):
        for f in frames:
            yield pd.DataFrame({"c": [lister.count(lister.masks(o.tolist(), [n.tolist() for n in i]), k - 1) for o, i in zip(f["outs"], f["inner"])]})

    got = roots.where(F.size("outs") >= k - 1).select("outs", "inner").mapInPandas(run, "c long")
    return got.agg(F.coalesce(F.sum("c"), F.lit(0)).cast("long").alias("cliques"))


def max_size(roots: DataFrame) -> DataFrame:
    """One row k_max: the size of a largest clique, by branch and bound in each root; tasks cut at what they have found."""
    import pandas as pd

    def run(frames):
        best = 0
        for f in frames:
            for o, i in zip(f["outs"], f["inner"]):
                if len(o) > best:
                    best = lister.widest(lister.masks(o.tolist(), [n.tolist() for n in i]), best)
        yield pd.DataFrame({"c": [best + 1 if best else 0]})

    return roots.select("outs", "inner").mapInPandas(run, "c long").agg(F.coalesce(F.max("c"), F.lit(0)).cast("long").alias("k_max"))


def numbered(cliques: DataFrame) -> DataFrame:
    """Stored cliques with a number each (cid), so that groups of a clique's rows have a short key."""
    return cliques if "cid" in cliques.columns else keep(cliques.withColumn("cid", F.monotonically_increasing_id()))


def with_ranks(cliques: DataFrame, order: DataFrame) -> DataFrame:
    """Stored cliques with `ranks`, the order key of each member in turn; equal keys are told apart by id."""
    c = numbered(cliques)
    x = c.select("cid", F.posexplode("members").alias("i", "v")).join(order.select("v", F.col("eta.o").alias("o")), "v")
    got = x.groupBy("cid").agg(F.sort_array(F.collect_list(F.struct("i", "v", "o"))).alias("x"))
    return got.select("cid", F.col("x.v").alias("members"), F.col("x.o").alias("ranks"))


def degrees(cliques: DataFrame) -> DataFrame:
    return cliques.select(F.explode("members").alias("v")).groupBy("v").agg(F.count(F.lit(1)).alias("cdeg"))


def inside(cliques: DataFrame, members: DataFrame) -> DataFrame:
    """Cliques all of whose members (column v) are in the set."""
    c = numbered(cliques)
    full = c.select("cid", F.explode("members").alias("v"), F.size("members").alias("k")).join(members.select("v").distinct(), "v").groupBy("cid", "k").agg(F.count(F.lit(1)).alias("n")).where("n = k")
    return c.join(full.select("cid"), "cid", "left_semi").select(F.array_sort("members").alias("members"))


def sample(cliques: DataFrame, rate: float, seed: int = 1) -> DataFrame:
    """Bernoulli sample by hash of the sorted members: the same at every partitioning."""
    return cliques.where(F.pmod(F.xxhash64(F.array_sort("members"), F.lit(seed)), F.lit(1 << 52)) < int(min(rate, 1.0) * (1 << 52)))
