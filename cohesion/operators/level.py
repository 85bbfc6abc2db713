"""Load levelling: every clique spreads one unit over its members.

`light(C)` is the member with the smallest (load, id). Loads are integer units; divide by the number of passes. `sequential` and `blocked`
list the cliques anew in each pass from roots and their neighbours, so what they keep grows with vertices and arcs, not
with cliques; the forms that need a weight for each clique, or a sample of them, take stored cliques.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.shared import keep
from . import cliques as cl
from . import graph, lister


def _start(cliques: DataFrame) -> DataFrame:
    return cliques.select(F.explode("members").alias("v")).distinct().withColumn("r", F.lit(0).cast("long"))


def _hits(cliques: DataFrame, loads: DataFrame) -> DataFrame:
    """(v, hits): how many cliques have v as their lightest member, loads that differ by rounding only being equal; cliques are numbered."""
    light = cliques.select("cid", F.explode("members").alias("v")).join(loads, "v").groupBy("cid").agg(F.min(F.struct(F.round("r", 9).alias("r"), "v")).alias("x"))
    return light.groupBy(F.col("x.v").alias("v")).agg(F.count(F.lit(1)).alias("hits"))


def synchronous(cliques: DataFrame, passes: int) -> DataFrame:
    """(v, r) after passes in which all cliques see the loads of the pass's start."""
    _check(passes)
    cliques = cl.numbered(cliques)
    loads = _start(cliques)
    for t in range(passes):
        loads = loads.join(_hits(cliques, loads), "v", "left").select("v", (F.col("r") + F.coalesce("hits", F.lit(0))).alias("r"))
        if t % 2:
            loads = keep(loads)
    return loads


def frank_wolfe(cliques: DataFrame, k: int, rounds: int, step: str = "2/(t+2)") -> DataFrame:
    """(v, r) of the convex steps from the uniform start; one value per vertex is enough, for loads follow r <- (1-g) r + g hits."""
    _check(rounds)
    cliques = cl.numbered(cliques)
    loads = cl.degrees(cliques).select("v", (F.col("cdeg") / F.lit(float(k))).alias("r"))
    for t in range(1, rounds + 1):
        g = 2 / (t + 2) if step == "2/(t+2)" else 1 / (t + 1)
        loads = keep(loads.join(_hits(cliques, loads), "v", "left").select("v", (F.col("r") * (1 - g) + g * F.coalesce("hits", F.lit(0))).alias("r")))
    return loads


def frank_wolfe_weights(cliques: DataFrame, k: int, rounds: int, step: str = "2/(t+2)") -> DataFrame:
    """(members, a): the weights kept for each (clique, member); the memory-hungry form."""
    _check(rounds)
    x = cliques.select("members", F.transform("members", lambda _: F.lit(1.0 / k)).alias("a"))
    for t in range(1, rounds + 1):
        g = 2 / (t + 2) if step == "2/(t+2)" else 1 / (t + 1)
        c = x.select("members", "a", F.explode("members").alias("v")).join(loads_of(x), "v")
        c = c.groupBy("members", "a").agg(F.min(F.struct(F.round("r", 9).alias("r"), "v")).alias("x"))
        x = keep(c.select("members", F.zip_with("a", "members", lambda a, m: a * (1 - g) + F.when(m == F.col("x.v"), g).otherwise(0.0)).alias("a")))
    return x


def loads_of(weights: DataFrame) -> DataFrame:
    """(v, r): sums of the weights that members receive."""
    z = weights.select(F.explode(F.arrays_zip("members", "a")).alias("z"))
    return z.groupBy(F.col("z.members").alias("v")).agg(F.sum("z.a").alias("r"))


def pour(members: np.ndarray, loads: np.ndarray, passes: int = 1) -> np.ndarray:
    """Sequential passes over index rows (cliques x k); loads are changed in place; ties go to the smallest index."""
    rows, r = np.sort(members, axis=1).tolist(), loads.tolist()
    for _ in range(passes):
        for c in rows:
            best = c[0]
            low = r[best]
            for v in c[1:]:
                if r[v] < low:
                    best, low = v, r[v]
            r[best] += 1
    loads[:] = r
    return loads


def ordered(members: np.ndarray, order: str, seed: int = 1, rank: np.ndarray | None = None) -> np.ndarray:
    """Positions of the rows in the order of a depth-first listing: by the ranks of their members, ascending within a row.

    `reverse` takes the highest rank first at every level, `forward` the lowest; rank is the place of each index, its own by default.
    """
    if order == "shuffle":
        return np.random.default_rng(seed).permutation(len(members))
    if not len(members):
        return np.arange(0)
    places = np.sort(members if rank is None else rank[members], axis=1)
    at = np.lexsort(places.T[::-1])
    return at[::-1] if order == "reverse" else at


def stored(cliques: DataFrame, passes: int, order: str = "shuffle", seed: int = 1, budget: int = 20_000_000) -> DataFrame:
    """(v, r) of a strictly sequential run over stored cliques, such as a sample, in a single task; ranks are ids."""
    _check(passes)
    if (size := cliques.count()) > budget:
        raise MemoryError(f"{size} stored cliques exceed the budget of {budget} for one task; use blocked() or a smaller sample")

    def run(f: pd.DataFrame) -> pd.DataFrame:
        ids, at = np.unique(np.stack(f["members"].to_numpy()), return_inverse=True)
        at = np.sort(at.reshape(len(f), -1), axis=1)
        at = at[np.lexsort(at.T[::-1])]  # a start that depends on no partitioning
        return pd.DataFrame({"v": ids, "r": pour(at[ordered(at, order, seed)], np.zeros(len(ids), np.int64), passes)})

    return cliques.select("members", F.lit(0).alias("g")).groupBy("g").applyInPandas(run, "v long, r long")


def sequential(edges: DataFrame, k: int, passes: int, order: str = "reverse", rank: str = "degree", seed: int = 1, budget: int = 50_000_000, at: tuple[int, ...] | None = None, room: int = 2_000_000) -> DataFrame:
    """(v, r) of strictly sequential passes in a single task that holds the arcs and one load for each vertex, and lists anew in each pass.

    The reference form, bounded by `budget` arcs; blocked() is the form for many machines. at: rows (t, v, r) after each of these passes
    instead, from one run. The bit masks of roots with up to `room` arcs in all stay from pass to pass; those of others are made again.
    """
    _check(passes)
    if at is not None:
        _check(min(at))
        passes = max(at)
    if (size := edges.count()) > budget:
        raise MemoryError(f"{size} edges exceed the budget of {budget} for one task; use blocked()")
    arcs = graph.ranked_arcs(edges, graph.rank(edges, rank)).select("u", "v", F.col("eu.o").alias("ou"), F.col("ev.o").alias("ov"), F.lit(0).alias("g"))

    def run(f: pd.DataFrame) -> pd.DataFrame:
        u, v = f["u"].to_numpy(), f["v"].to_numpy()
        place = {x: i for i, (_, x) in enumerate(sorted(set(zip(f["ou"].tolist(), u.tolist())) | set(zip(f["ov"].tolist(), v.tolist()))))}
        outs: dict[int, list[int]] = {x: [] for x in place}
        for a, b in zip(u.tolist(), v.tolist()):
            outs[a].append(b)
        for x in outs:
            outs[x].sort(key=place.__getitem__)
        sets = {x: set(o) for x, o in outs.items()}
        loads = dict.fromkeys(place, 0)
        pick = lister.picks(order, seed)
        names, ids, held, arcs_held, done = list(place), sorted(place), {}, 0, []
        for t in range(1, passes + 1):
            for i in lister.turns(len(names), order, seed):
                own = outs[names[i]]
                if len(own) < k - 1:
                    continue
                if (bits := held.get(i)) is None:
                    bits = lister.masks(own, [[w for w in own if w in sets[x]] for x in own])
                    if t < passes and arcs_held + len(own) <= room:
                        held[i], arcs_held = bits, arcs_held + len(own)
                lister.pour(names[i], own, bits, k, loads, pick)
            if t in marks:
                done.append(pd.DataFrame({"t": t, "v": ids, "r": [loads[x] for x in ids]}).astype("int64"))
        out = pd.concat(done)
        return out if at is not None else out[["v", "r"]]

    marks = {passes} if at is None else set(at)
    return arcs.groupBy("g").applyInPandas(run, "v long, r long" if at is None else "t long, v long, r long")


def _check(passes: int) -> None:
    if passes < 1:
        raise ValueError("at least one pass is needed")


def prepare(edges: DataFrame, k: int, blocks: int = 16, subrounds: int = 8, rank: str = "degree") -> DataFrame:
    """Roots dealt to blocks and sub-rounds by hash, written by sub-round; what blocked() and the placing of cliques read."""
    roots = cl.egos(edges, rank).where(F.size("outs") >= k - 1)
    h = F.pmod(F.xxhash64("u", F.lit(3)), F.lit(blocks * subrounds))
    return keep(roots.select("u", "eu", "outs", "inner", (h % blocks).cast("int").alias("block"), F.floor(h / blocks).cast("int").alias("turn")), "turn")


def blocked(edges: DataFrame, k: int, passes: int, blocks: int = 16, subrounds: int = 8, order: str = "reverse", rank: str = "degree", roots: DataFrame | None = None, seed: int = 1, start: DataFrame | None = None) -> DataFrame:
    """(v, r) of block-sequential levelling, the form for many machines.

    Roots are dealt to blocks and sub-rounds by hash. In a sub-round each block lists the cliques of its roots one by one and
    levels them on a private copy of the loads; the increments are then added up. Only the loads that a block's roots touch travel to it,
    and only one increment for each of these comes back; no clique is stored or sent. start: loads of earlier passes over the same cliques.
    """
    _check(passes)
    roots = prepare(edges, k, blocks, subrounds, rank) if roots is None else roots
    loads = keep(edges.select(F.explode(F.array("src", "dst")).alias("v")).distinct().withColumn("r", F.lit(0).cast("long"))) if start is None else start
    # loads that each block needs in each sub-round: the same in all passes
    need = keep(roots.select("turn", "block", F.explode(F.concat(F.array("u"), "outs")).alias("v")).distinct(), "turn")

    def run(key, c: pd.DataFrame, r: pd.DataFrame) -> pd.DataFrame:
        before = dict(zip(r["v"].tolist(), r["r"].tolist()))
        now, pick = dict(before), lister.picks(order, seed)
        c = c.assign(o=[(e["o"], e["v"]) for e in c["eu"]]).sort_values("o").reset_index(drop=True)
        for i in lister.turns(len(c), order, seed):
            outs = c["outs"][i].tolist()
            lister.pour(int(c["u"][i]), outs, lister.masks(outs, [n.tolist() for n in c["inner"][i]]), k, now, pick)
        up = [(v, x - before[v]) for v, x in now.items() if x > before[v]]
        return pd.DataFrame(up, columns=["v", "inc"]).astype("int64")

    for _ in range(passes):
        for turn in range(subrounds):
            held = need.where(F.col("turn") == turn).select(F.col("block").alias("at"), "v").join(loads, "v")
            inc = roots.where(F.col("turn") == turn).groupBy("block").cogroup(held.groupBy("at")).applyInPandas(run, "v long, inc long")
            inc = inc.groupBy("v").agg(F.sum("inc").alias("inc"))
            loads = keep(loads.join(inc, "v", "left").select("v", (F.col("r") + F.coalesce("inc", F.lit(0))).alias("r")))
    return loads


def sampled(cliques: DataFrame, passes: int, sigma: int = 10_000_000, seed: int = 1, mode: str = "sequential", total: int | None = None) -> tuple[DataFrame, DataFrame, float]:
    """(loads, kept cliques, rate) of levelling on a Bernoulli sample of about sigma cliques, shuffled by seed; mode `sync` takes the synchronous form.

    total: the number of all cliques, where `cliques` is itself a sample of them by the same seed at the same or a higher rate.
    """
    total = cliques.count() if total is None else total
    rate = min(1.0, sigma / total) if total else 1.0
    kept = keep(cl.sample(cliques, rate, seed))
    loads = synchronous(kept, passes) if mode == "sync" else stored(kept, passes, "shuffle", seed)
    return loads, kept, rate


def tracked(cliques: DataFrame, k: int, passes: int, start: DataFrame | None = None, budget: int = 5_000_000) -> DataFrame:
    """(members, a) of sequential passes with a weight for each (clique, member), from the uniform or a given feasible start.

    Cliques come in reverse order of the ranks (column `ranks`, see cliques.with_ranks), or of the ids where there are none.

    Inherently sequential: one task, after a check of the number of cliques.
    """
    _check(passes)
    x = cliques.select("members", F.array_repeat(F.lit(1.0 / k), k).alias("a"), *[c for c in cliques.columns if c == "ranks"]) if start is None else start.select("members", "a", *[c for c in start.columns if c == "ranks"])
    if (size := x.count()) > budget:
        raise MemoryError(f"{size} cliques exceed the budget of {budget} for one task; use blocked() or a sample")

    def run(f: pd.DataFrame) -> pd.DataFrame:
        rows, a = np.stack(f["members"].to_numpy()), np.stack(f["a"].to_numpy()).astype(float)
        if (np.abs(a.sum(axis=1) - 1) > 1e-9).any() or (a < -1e-9).any():
            raise ValueError("the start is no feasible spread")
        ids, at = np.unique(rows, return_inverse=True)
        at = at.reshape(rows.shape)
        place = None
        if "ranks" in f.columns:  # members come with the order key of each
            keys = np.zeros(len(ids), np.int64)
            keys[at.ravel()] = np.concatenate(f["ranks"].to_numpy())
            place = np.empty(len(ids), np.int64)
            place[np.lexsort((np.arange(len(ids)), keys))] = np.arange(len(ids))
        turn = ordered(at, "reverse", rank=place)
        rows, a, at = rows[turn], a[turn], at[turn]
        # units are scaled by t + 1, so a pass adds whole ones
        load, listed = np.bincount(at.ravel(), a.ravel(), len(ids)).tolist(), at.tolist()
        for _ in range(passes):
            for c, m in enumerate(listed):
                j = min(range(len(m)), key=lambda j: (round(load[m[j]], 9), m[j]))
                load[m[j]] += 1
                a[c, j] += 1
        return pd.DataFrame({"members": list(rows), "a": list(a / (passes + 1))})

    return x.withColumn("g", F.lit(0)).groupBy("g").applyInPandas(run, "members array<long>, a array<double>")
