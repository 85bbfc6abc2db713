"""Measures of a vertex set, a spread of loads, a method's run."""

from __future__ import annotations

import math
import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.shared import keep
from . import cliques as cl
from . import graph


def density(cliques: DataFrame, members: DataFrame) -> DataFrame:
    """One row (s, cliques, density) of a set (column v) in the original graph; an empty set has density null."""
    inside = cl.inside(cliques, members).agg(F.count(F.lit(1)).alias("cliques"))
    return inside.join(members.select("v").distinct().agg(F.count(F.lit(1)).alias("s"))).select("s", "cliques", (F.col("cliques") / F.nullif("s", F.lit(0))).alias("density"))


def edge_density(edges: DataFrame, members: DataFrame) -> DataFrame:
    """One row edge_density: the share of the set's pairs that are edges; null below two members."""
    m = graph.induce(edges, members).agg(F.count(F.lit(1)).alias("m"))
    s = members.select("v").distinct().agg(F.count(F.lit(1)).alias("s"))
    return m.join(s).select((2 * F.col("m") / F.nullif(F.col("s") * (F.col("s") - 1), F.lit(0))).alias("edge_density"))


def objective(loads: DataFrame, passes: int = 1) -> DataFrame:
    """One row q: the sum of squared loads, which levelling lowers."""
    r = F.col("r") / F.lit(float(passes))
    return loads.agg(F.coalesce(F.sum(r * r), F.lit(0.0)).alias("q"))


def curvature_bound(max_degree: int, cliques: int) -> int:
    return 2 * max_degree * cliques


def iterations_for(eps: float, max_degree: int, cliques: int) -> int:
    """Convex steps of size 2/(t+2) after which the loads are within eps (Euclidean) of the level optimum."""
    return max(1, math.ceil(2 * curvature_bound(max_degree, cliques) / eps**2) - 2)


def load_gap(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row gap: Euclidean distance of two load tables (missing vertices count as 0)."""
    x = a.select("v", F.col("r").alias("x")).join(b.select("v", F.col("r").alias("y")), "v", "full")
    d = F.coalesce("x", F.lit(0.0)) - F.coalesce("y", F.lit(0.0))
    return x.agg(F.sqrt(F.coalesce(F.sum(d * d), F.lit(0.0))).alias("gap"))


def jaccard(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row jaccard of two vertex sets; 1 for two empty sets."""
    x = a.select("v").distinct().withColumn("x", F.lit(1)).join(b.select("v").distinct().withColumn("y", F.lit(1)), "v", "full")
    return x.agg(F.coalesce(F.count_if(F.col("x").isNotNull() & F.col("y").isNotNull()) / F.nullif(F.count(F.lit(1)), F.lit(0)), F.lit(1.0)).alias("jaccard"))


def agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row (jaccard, only_a, only_b, symmetric_difference) of two vertex sets."""
    x = a.select("v").distinct().withColumn("x", F.lit(1)).join(b.select("v").distinct().withColumn("y", F.lit(1)), "v", "full")
    only_a, only_b = F.count_if(F.col("y").isNull()), F.count_if(F.col("x").isNull())
    return x.agg(F.coalesce(1 - (only_a + only_b) / F.nullif(F.count(F.lit(1)), F.lit(0)), F.lit(1.0)).alias("jaccard"), only_a.alias("only_a"), only_b.alias("only_b"), (only_a + only_b).alias("symmetric_difference"))


def objective_gap(loads: DataFrame, best: DataFrame) -> DataFrame:
    """One row gap: how far the objective of loads is above that of the level loads."""
    return objective(loads).select(F.col("q").alias("a")).join(objective(best).select(F.col("q").alias("b"))).select((F.col("a") - F.col("b")).alias("gap"))


def relative_error(density: float, ub: float) -> float | None:
    """How far the bound is above the density, in densities; None at density 0."""
    return (ub - density) / density if density > 0 else None


def approx_ratio(density: float, best: float) -> float | None:
    """The share of the optimum that a set reaches; None where the optimum is 0."""
    return density / best if best > 0 else None


def delta_from_first(trace: DataFrame) -> DataFrame:
    """trace (t, density, ub) with the change of both against the row of the fewest passes."""
    first = trace.agg(F.min(F.struct("t", "density", "ub")).alias("f")).select(F.col("f.density").alias("d0"), F.col("f.ub").alias("u0"))
    return trace.join(first).withColumn("density_change", F.col("density") - F.col("d0")).withColumn("ub_change", F.col("ub") - F.col("u0")).drop("d0", "u0")


def timed(run):
    """(result, seconds) of a function that returns a DataFrame, all rows computed."""
    began = time.perf_counter()
    out = keep(run())
    return out, time.perf_counter() - began


def speedup(seconds: dict[int, float]) -> dict[int, float]:
    """Seconds with one worker over seconds with each number of workers."""
    return {p: seconds[1] / s for p, s in seconds.items()}


def within_budget(one_pass, seconds: float, most: int = 1_000_000) -> tuple[int, object]:
    """(passes, last state) of repeating one_pass(state, t) until `seconds` have gone by; the pass under way is finished."""
    began, state, t = time.perf_counter(), None, 0
    while t < most and (t == 0 or time.perf_counter() - began < seconds):
        state, t = one_pass(state, t + 1), t + 1
    return t, state


def graph_stats(edges: DataFrame) -> DataFrame:
    """One row (n, m, core, k_max): vertices, edges, the largest core number, the size of a largest clique."""
    core = graph.core_numbers(edges).agg(F.count(F.lit(1)).alias("n"), F.max("core").alias("core"))
    return core.join(edges.agg(F.count(F.lit(1)).alias("m"))).join(cl.max_size(cl.egos(edges))).select("n", "m", "core", "k_max")


def state_rows(method: str, cliques: int, k: int, n: int, sigma: int = 10_000_000) -> int:
    """Rows a method keeps between passes: per clique member, per sampled clique, or per vertex."""
    return {"frank_wolfe_weights": k * cliques, "tracked": k * cliques, "flow": cliques + n, "sampled": min(sigma, cliques)}.get(method, n)


def min_rate(n: int, eps: float, dense: float) -> float:
    """Sampling rate that keeps densities within eps with high probability, given a density of at least ln n."""
    if dense < math.log(max(n, 2)):
        raise ValueError("the density must be at least ln n")
    return min(1.0, 6 * math.log(n) / (eps * eps * dense))


def upper_sampled(ub: float, rate: float, n: int) -> float | None:
    """Bound on the full graph from the bound on a sample; None where the sample is too thin to promise one."""
    if rate >= 1:
        return ub
    dense = math.nextafter(ub, math.inf)
    if dense <= 6 * math.log(max(n, 2)):
        return None
    return dense / ((1 - math.sqrt(6 * math.log(n) / dense)) * rate)
