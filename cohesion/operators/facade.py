"""One entry to the methods: choose, run, read members, report, loads, trace."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.shared import keep
from . import baseline, exact, extract, graph, level, measure
from . import cliques as cl

METHODS = ("sequential", "blocked", "synchronous", "frank_wolfe", "tracked", "sampled", "sampled_synchronous", "exact", "flow", "flow_sampled", "greedy", "batch")


@dataclass
class Found:
    """members (v); report, one row (method, k, t, s, density, ub, rel_err, flow_calls); loads (v, r) where the method has some; trace."""

    members: DataFrame
    report: DataFrame
    loads: DataFrame | None = None
    trace: DataFrame | None = None


@dataclass(frozen=True)
class KCliqueDensest:
    """The vertex set with most k-cliques for each vertex.

    edges (src, dst) may hold loops, both directions and repeats. k = 1 counts vertices: all of them, at density 1. Without a clique the
    answer is all vertices at density 0, with no relative error. tol stops levelling early: passes are doubled up to `iterations` until
    the relative error is at most tol. vertices adds isolated ones.
    """

    k: int
    method: str = "blocked"
    iterations: int = 16
    sigma: int = 10_000_000
    eps: float = 0.1
    order: str = "reverse"
    rank: str = "degree"
    blocks: int = 16
    subrounds: int = 8
    tol: float | None = None
    seed: int = 1
    budget: int = 2_000_000

    def __post_init__(self):
        if self.k < 1 or self.iterations < 1:
            raise ValueError("k and iterations must be positive")
        if self.method not in METHODS:
            raise ValueError(f"method must be one of {METHODS}")
        if self.method == "batch" and self.eps <= 0:
            raise ValueError("eps must be positive")

    def run(self, edges: DataFrame, vertices: DataFrame | None = None) -> Found:
        e = keep(graph.canonical_edges(edges))
        vs = e.select(F.explode(F.array("src", "dst")).alias("v"))
        vs = keep((vs if vertices is None else vs.unionByName(vertices.select("v"))).distinct())
        roots = keep(cl.egos(e, self.rank))
        if self.k == 1 or not cl.count_stream(roots, self.k).first()[0]:
            return self._whole(vs)
        if self.method in ("sequential", "blocked"):
            return self._level(e, vs, roots)
        c = cl.numbered(cl.stream(roots, self.k))
        if self.method in ("exact", "flow", "flow_sampled"):
            got = exact.solve_sampled(c, self.k, self.sigma, self.seed) if self.method == "flow_sampled" else exact.solve(cl.with_ranks(c, graph.rank(e, self.rank)), self.k, "flow" if self.method == "flow" else "certify", self.budget)
            got = keep(got)
            return self._found(got.select(F.explode("members").alias("v")), got, certified=self.method != "flow_sampled")
        if self.method in ("greedy", "batch"):
            got = keep(baseline.peel_greedy(c, self.budget).where("member").select("v", F.col("best_density").alias("density")) if self.method == "greedy" else baseline.peel_batch_members(c, vs, self.k, self.eps))
            return self._found(got.select("v"), got.agg(F.count(F.lit(1)).alias("s"), F.max("density").alias("density")))
        t = self.iterations
        if self.method.startswith("sampled"):
            loads, kept, rate = level.sampled(c, t, self.sigma, self.seed, "sync" if self.method.endswith("synchronous") else "sequential")
            members, row = extract.best_prefix_sampled(e, kept, loads, self.k)
            ub = extract.upper_bound(extract.ranking(loads), self.k, t).first()["ub"]
            bound = measure.upper_sampled(ub, rate, vs.count())
            return self._found(members, row, loads, bound)
        div = 1 if self.method in ("frank_wolfe", "tracked") else t
        loads = keep({"synchronous": lambda: level.synchronous(c, t), "frank_wolfe": lambda: level.frank_wolfe(c, self.k, t), "tracked": lambda: level.loads_of(level.tracked(cl.with_ranks(c, graph.rank(e, self.rank)), self.k, t))}[self.method]())
        return self._read(roots, vs, loads, div, t)

    def _level(self, e, vs, roots) -> Found:
        dealt = level.prepare(e, self.k, self.blocks, self.subrounds, self.rank) if self.method == "blocked" else None
        t, rows, out = (1 if self.tol is not None else self.iterations), [], None
        while True:
            loads = level.sequential(e, self.k, t, self.order, self.rank, self.seed) if dealt is None else level.blocked(e, self.k, t, self.blocks, self.subrounds, self.order, self.rank, dealt, self.seed)
            out = self._read(roots, vs, keep(loads), t, t)
            row = out.report.first()
            rows.append((t, row["s"], row["density"], row["ub"], row["rel_err"]))
            if self.tol is None or t >= self.iterations or row["rel_err"] <= self.tol:
                break
            t = min(2 * t, self.iterations)
        out.trace = e.sparkSession.createDataFrame(rows, "t int, s long, density double, ub double, rel_err double")
        return out

    def _read(self, roots, vs, loads, div: int, t: int) -> Found:
        loads = keep(vs.join(loads, "v", "left").select("v", F.coalesce("r", F.lit(0)).alias("r")))
        ranked = keep(extract.ranking(loads))
        best = keep(extract.best_prefix(extract.completions_stream(roots, ranked, self.k)))
        ub = extract.upper_bound(ranked, self.k, div).first()["ub"]
        return self._found(extract.prefix_members(ranked, best), best, loads, ub, t)

    def _found(self, members, row, loads=None, ub=None, t: int | None = None, certified: bool = False) -> Found:
        r = row.first().asDict()
        density = r["density"]
        ub = density if certified and r.get("certified", True) else ub
        t = r.get("iterations", self.iterations) if t is None else t
        err = None if ub is None else measure.relative_error(density, ub)
        report = members.sparkSession.createDataFrame([(self.method, self.k, t, r["s"], density, ub, err, r.get("flow_calls"))], "method string, k int, t int, s long, density double, ub double, rel_err double, flow_calls int")
        return Found(keep(members), report, loads)

    def _whole(self, vs) -> Found:
        n, density = vs.count(), 1.0 if self.k == 1 else 0.0
        report = vs.sparkSession.createDataFrame([(self.method, self.k, 0, n, density, density, 0.0 if density else None, 0)], "method string, k int, t int, s long, density double, ub double, rel_err double, flow_calls int")
        return Found(vs, report, vs.withColumn("r", F.lit(int(density)).cast("long")))
