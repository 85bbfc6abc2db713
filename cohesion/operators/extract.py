"""From loads to vertex sets: ranking, completions, best prefix, bound, blocks."""

from __future__ import annotations

from collections import Counter

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.shared import binomial, keep
from . import cliques as cl
from . import compact, graph, lister


def ranking(loads: DataFrame) -> DataFrame:
    """(v, r, i): position by (load descending, id), by a range-partitioned sort and partition offsets."""
    parts = keep(loads.select("v", "r").repartitionByRange(F.desc("r"), F.col("v")).withColumn("p", F.spark_partition_id()))
    stats = parts.groupBy("p").agg(F.count(F.lit(1)).alias("n"))
    before = stats.withColumn("before", F.coalesce(F.sum("n").over(Window.orderBy("p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    local = parts.withColumn("j", F.row_number().over(Window.partitionBy("p").orderBy(F.desc("r"), "v")))
    return local.join(F.broadcast(before), "p").select("v", "r", (F.col("j") + F.col("before")).cast("long").alias("i"))


def running(ranked: DataFrame, column: str, chunk: int = 65_536) -> DataFrame:
    """Adds cum_<column>: sums up to position i, in chunks of positions so no task holds all rows."""
    x = ranked.withColumn("c", F.floor((F.col("i") - 1) / chunk))
    sums = x.groupBy("c").agg(F.sum(column).alias("s"))
    before = sums.withColumn("before", F.coalesce(F.sum("s").over(Window.orderBy("c").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("s")
    w = Window.partitionBy("c").orderBy("i").rowsBetween(Window.unboundedPreceding, 0)
    return x.withColumn("own", F.sum(column).over(w)).join(F.broadcast(before), "c").withColumn(f"cum_{column}", F.col("own") + F.col("before")).drop("c", "own", "before")


def completions(cliques: DataFrame, ranked: DataFrame) -> DataFrame:
    """(i, v, r, y, cum_y): cliques whose last member stands at position i."""
    c = cl.numbered(cliques).select("cid", F.explode("members").alias("v")).join(ranked.select("v", "i"), "v")
    y = c.groupBy("cid").agg(F.max("i").alias("i")).groupBy("i").agg(F.count(F.lit(1)).alias("y"))
    return running(ranked.join(y, "i", "left").withColumn("y", F.coalesce("y", F.lit(0))), "y")


def completions_stream(roots: DataFrame, ranked: DataFrame, k: int) -> DataFrame:
    """The same from roots (cliques.egos): cliques are listed and placed root by root, and only counts leave the task."""
    import pandas as pd

    places = roots.select("u", F.explode(F.concat(F.array("u"), "outs")).alias("v")).join(ranked.select("v", "i"), "v")
    places = places.groupBy("u").agg(F.map_from_entries(F.collect_list(F.struct("v", "i"))).alias("place"))

    def run(frames):
        for f in frames:
            total = Counter()
            for u, outs, inner, place in zip(f["u"], f["outs"], f["inner"], f["place"]):
                outs = outs.tolist()
                total += lister.last_places(int(u), outs, lister.masks(outs, [n.tolist() for n in inner]), k, dict(place))
            yield pd.DataFrame({"i": list(total), "y": list(total.values())}).astype("int64")

    x = roots.where(F.size("outs") >= k - 1).select("u", "outs", "inner").join(places, "u")
    y = x.mapInPandas(run, "i long, y long").groupBy("i").agg(F.sum("y").alias("y"))
    return running(ranked.join(y, "i", "left").withColumn("y", F.coalesce("y", F.lit(0))), "y")


def best_prefix(done: DataFrame) -> DataFrame:
    """One row (s, density, cliques) of the densest prefix, the longest on ties."""
    top = done.select((F.col("cum_y") / F.col("i")).alias("density"), F.col("i").alias("s"), F.col("cum_y").alias("cliques"))
    best = top.agg(F.max(F.struct("density", "s", "cliques")).alias("b"))
    return best.select("b.s", "b.density", "b.cliques")


def prefix_members(ranked: DataFrame, best: DataFrame) -> DataFrame:
    """The vertices (column v) of the best prefix."""
    return ranked.join(F.broadcast(best.select("s")), F.col("i") <= F.col("s")).select("v")


def best_prefix_sampled(edges: DataFrame, kept: DataFrame, loads: DataFrame, k: int, found: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """The best prefix by the sampled cliques: its vertices, and one row (s, cliques, density) in the original graph, by
    listing once inside it. found: compact.roots(edges, k), in which the cliques of the prefix are counted without shuffling edges."""
    ranked = keep(ranking(loads))
    members = keep(prefix_members(ranked, best_prefix(completions(kept, ranked))))
    inside = cl.count_stream(cl.egos(graph.induce(edges, members)), k) if found is None else compact.count(found, k, members)
    return members, inside.join(members.agg(F.count(F.lit(1)).alias("s"))).select("s", "cliques", (F.col("cliques") / F.col("s")).alias("density"))


def upper_bound(ranked: DataFrame, k: int, passes: int = 1) -> DataFrame:
    """One row ub: the largest, over i, of min(C(i,k)/i, mean of the i largest loads)."""
    x = running(ranked, "r").withColumn("mean", F.col("cum_r") / (F.col("i") * F.lit(float(passes))))
    return x.agg(F.max(F.least(binomial(F.col("i"), k) / F.col("i"), "mean")).alias("ub"))


def upper_at(ranked: DataFrame, k: int, i: int, passes: int = 1) -> DataFrame:
    """The bound for vertex sets of exactly i members."""
    x = running(ranked, "r").where(F.col("i") == i)
    return x.select(F.least(binomial(F.col("i"), k) / F.col("i"), F.col("cum_r") / (F.col("i") * F.lit(float(passes)))).alias("ub"))


def level_sets(loads: DataFrame) -> DataFrame:
    """(level, load, size) of vertices with equal load, heaviest first; levels are numbered by a range-partitioned sort."""
    sizes = loads.groupBy(F.round("r", 9).alias("load")).agg(F.count(F.lit(1)).alias("size"))
    levels = ranking(sizes.select(F.col("load").alias("r"), F.col("load").alias("v")))
    return sizes.join(levels.select(F.col("r").alias("load"), F.col("i").cast("int").alias("level")), "load").select("load", "size", "level")


def report(cliques: DataFrame, loads: DataFrame, k: int, passes: int) -> DataFrame:
    """One row: s, density, cliques, ub, rel_err."""
    ranked = keep(ranking(loads))
    return _row(completions(cliques, ranked), ranked, k, passes)


def report_stream(roots: DataFrame, loads: DataFrame, k: int, passes: int) -> DataFrame:
    """The same without stored cliques."""
    ranked = keep(ranking(loads))
    return _row(completions_stream(roots, ranked, k), ranked, k, passes)


def _row(done: DataFrame, ranked: DataFrame, k: int, passes: int) -> DataFrame:
    b, u = best_prefix(done), upper_bound(ranked, k, passes)
    return b.join(u).withColumn("rel_err", F.when(F.col("density") > 0, (F.col("ub") - F.col("density")) / F.col("density")))


def _hull(x: list[int], y: list[int]) -> list[int]:
    """Positions of the corners of the least concave majorant, equal slopes merged."""
    out: list[int] = []
    for i in range(len(x)):
        while len(out) > 1 and (y[out[-1]] - y[out[-2]]) * (x[i] - x[out[-1]]) <= (y[i] - y[out[-1]]) * (x[out[-1]] - x[out[-2]]):
            out.pop()
        out.append(i)
    return out


def split_by_load(done: DataFrame, chunk: int = 65_536) -> DataFrame:
    """(v, i, block, density) from completions: blocks end at the corners of the majorant of (i, cum_y).

    Chunks of positions give their own corners first; only those meet in one task.
    """
    origin = done.sparkSession.createDataFrame([(0, 0)], "i long, cum_y long")

    def corners(f):
        f = f.sort_values("i")
        return f.iloc[_hull(f["i"].tolist(), f["cum_y"].tolist())][["i", "cum_y"]]

    local = done.select("i", "cum_y", F.floor(F.col("i") / chunk).alias("c")).groupBy("c").applyInPandas(corners, "i long, cum_y long")
    ends = keep(local.unionByName(origin).withColumn("c", F.lit(0)).groupBy("c").applyInPandas(corners, "i long, cum_y long"))
    w = Window.orderBy("i")
    ends = ends.select("i", F.row_number().over(w).alias("n"), ((F.col("cum_y") - F.lag("cum_y").over(w)) / (F.col("i") - F.lag("i").over(w))).alias("density")).where("i > 0")
    marked = done.select("v", "i").join(ends.select("i", F.lit(1).cast("long").alias("last")), "i", "left").withColumn("last", F.coalesce("last", F.lit(0)))
    placed = running(marked, "last").select("v", "i", (F.col("cum_last") - F.col("last") + 1).cast("int").alias("block"))
    return placed.join(ends.select((F.col("n") - 1).cast("int").alias("block"), "density"), "block").select("v", "i", "block", "density")


def settle_back(weights: DataFrame, blocks: DataFrame) -> DataFrame:
    """(members, a): each clique's weight outside its last block goes to its members there, in equal parts."""
    w = keep(weights.withColumn("cid", F.monotonically_increasing_id()))
    z = w.select("cid", F.posexplode("members").alias("pos", "v")).join(blocks.select("v", "block"), "v")
    z = w.join(z.groupBy("cid").agg(F.sort_array(F.collect_list(F.struct("pos", "block"))).alias("s")), "cid")
    z = z.withColumn("b", F.transform("s", lambda x: x["block"])).withColumn("top", F.array_max("b"))
    moved = F.aggregate(F.zip_with("b", "a", lambda b, a: F.when(b < F.col("top"), a).otherwise(0.0)), F.lit(0.0), lambda s, x: s + x)
    z = z.withColumn("part", moved / F.size(F.filter("b", lambda b: b == F.col("top"))))
    return z.select("members", F.zip_with("b", "a", lambda b, a: F.when(b == F.col("top"), a + F.col("part")).otherwise(0.0)).alias("a"))


def feasible(weights: DataFrame, tol: float = 1e-9) -> DataFrame:
    """One row feasible: every clique gives one unit, no weight is negative."""
    total = F.aggregate("a", F.lit(0.0), lambda s, x: s + x)
    return weights.agg(F.coalesce(F.bool_and((F.abs(total - 1) < tol) & F.forall("a", lambda x: x >= -tol)), F.lit(True)).alias("feasible"))


def stable(weights: DataFrame, members: DataFrame, tol: float = 1e-12) -> DataFrame:
    """One row stable: loads inside exceed all loads outside, and no crossing clique gives anything inside."""
    z = weights.select(F.monotonically_increasing_id().alias("c"), F.explode(F.arrays_zip("members", "a")).alias("z")).select("c", F.col("z.members").alias("v"), F.col("z.a").alias("a"))
    z = keep(z.join(members.select("v", F.lit(1).alias("own")), "v", "left").withColumn("own", F.coalesce("own", F.lit(0))))
    r = z.groupBy("v", "own").agg(F.sum("a").alias("r")).agg(F.min(F.when(F.col("own") == 1, F.col("r"))).alias("low"), F.max(F.when(F.col("own") == 0, F.col("r"))).alias("high"))
    bad = z.groupBy("c").agg(F.min("own").alias("lo"), F.sum(F.col("own") * F.col("a")).alias("given")).agg(F.count_if((F.col("lo") == 0) & (F.col("given") > tol)).alias("bad"))
    return r.join(bad).select(((F.col("bad") == 0) & (F.col("high").isNull() | (F.col("low") > F.col("high")))).alias("stable"))
