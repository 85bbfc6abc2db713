"""A graph of members that share groups, held as its memberships: no pair of members is made, stored or moved.

Every task holds the memberships (16 bytes each) and finds the neighbours of a member by counting along its groups. Triangles are counted per
vertex by bit rows of neighbours that come later in an order, block by block, in tasks of equal work.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.shared import keep


@dataclass
class Shared:
    """ids: members in ascending order; gptr, gmem: the members of each group as positions in ids; w: groups that neighbours share at least."""

    spark: SparkSession
    ids: np.ndarray
    gptr: np.ndarray
    gmem: np.ndarray
    w: int

    def twinned(self) -> bool:
        """Have half of the members or more the groups of another?"""
        marks = np.random.default_rng(1).integers(0, 1 << 62, (2, len(self.gptr)))
        own = np.repeat(np.arange(len(self.gptr) - 1), np.diff(self.gptr))
        sums = np.zeros((2, len(self.ids)), np.int64)
        for s, m in zip(sums, marks):
            np.add.at(s, self.gmem, m[own])
        return 2 * len(np.unique(sums, axis=1).T) <= len(self.ids)


def gather(rows: DataFrame, group: str, member: str, min_support: int, most: int = 40_000_000, members: int = 250_000) -> Shared | None:
    """The graph of rows' memberships, collected by the driver; None beyond `most` memberships or so many members."""
    gm = rows.select(F.col(group).alias("g"), F.col(member).cast("long").alias("m")).where("g is not null and m is not null")
    lists = gm.groupBy("g").agg(F.collect_set("m").alias("ms")).where(F.size("ms") > 1).select("ms").persist()
    try:
        if (lists.agg(F.sum(F.size("ms"))).first()[0] or 0) > most:
            return None
        got = lists.toArrow()["ms"].combine_chunks()
    finally:
        lists.unpersist()
    sizes = np.asarray(got.value_lengths()).astype(np.int64)
    ids, at = np.unique(np.asarray(got.flatten()).astype(np.int64), return_inverse=True)
    if len(ids) > members:
        return None
    return Shared(rows.sparkSession, ids, np.concatenate([[0], np.cumsum(sizes)]), at.astype(np.int32), min_support)


class Placed:
    """Memberships of members 0..n-1 in the order of their places; the members of a group ascend."""

    def __init__(self, gptr, gmem, n, w):
        group = np.repeat(np.arange(len(gptr) - 1, dtype=np.int32), np.diff(gptr))
        turn = np.lexsort((gmem, group))
        self.gmem, self.n, self.w = gmem[turn].astype(np.int32), n, w
        turn = np.argsort(self.gmem, kind="stable")
        self.mptr = np.concatenate([[0], np.cumsum(np.bincount(self.gmem, minlength=n))])
        self.next = (turn + 1).astype(np.int32)  # where the members after it stand in gmem, for each membership of a member
        self.start, self.end = (gptr[k:][group[turn]].astype(np.int32) for k in (0, 1))

    def _shared(self, v: int, begins: np.ndarray, base: int, size: int) -> np.ndarray:
        a, b = self.mptr[v], self.mptr[v + 1]
        parts = [self.gmem[i:j] for i, j in zip(begins[a:b].tolist(), self.end[a:b].tolist())]
        if not parts:
            return np.zeros(size, bool)
        return np.bincount(np.concatenate(parts) - base, minlength=size) >= self.w

    def near(self, v: int) -> np.ndarray:
        """The neighbours of v."""
        got = self._shared(v, self.start, 0, self.n)
        got[v] = False
        return np.flatnonzero(got)

    def after(self, v: int) -> np.ndarray:
        """The neighbours of v that come later."""
        return np.flatnonzero(self._shared(v, self.next, v, self.n - v)) + v

    def later(self, lo: int, hi: int, base: int) -> np.ndarray:
        """Bit rows of members lo..hi: their later neighbours from `base`, a multiple of 64 up to lo."""
        words = -(-(self.n - base) // 64)
        out = np.zeros((hi - lo, words), np.uint64)
        for v in range(lo, hi):
            bits = np.packbits(self._shared(v, self.next, base, self.n - base), bitorder="little")
            out[v - lo].view(np.uint8)[: len(bits)] = bits
        return out


def _ones(x: np.ndarray) -> np.ndarray:
    """Bits that are set in each row."""
    return np.bitwise_count(x).sum(axis=1, dtype=np.uint32).astype(np.int64)


def _met(p: Placed, lo: int, hi: int, step: int = 1024):
    """(v, at, x, j) for members v in lo..hi: some of its later neighbours, and for each the bits, from j on, of the later ones that it shares with v.

    x holds until the next is taken.
    """
    base = lo // 64 * 64
    mine = p.later(lo, hi, base)
    for j in range(base, p.n, step):
        begin, end = max(j, lo), min(j + step, p.n)
        theirs = p.later(begin, end, j)
        skip = (j - base) // 64
        heads = np.unpackbits(np.ascontiguousarray(mine[:, skip : skip + step // 64]).view(np.uint8), axis=1, bitorder="little", count=end - j)[:, begin - j :]
        tail = mine[:, skip:]
        room = np.empty_like(theirs)
        for v in range(min(hi, end) - lo):
            at = np.flatnonzero(heads[v])
            if len(at):
                x = np.take(theirs, at, axis=0, out=room[: len(at)], mode="clip")
                x &= tail[v]
                yield lo + v, begin + at, x, j


def _block(p: Placed, lo: int, hi: int, marks: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Triangles of which the first vertex is in lo..hi: how many each vertex is the first of, the second of, and (marks) if it is the last of any."""
    first, second = np.zeros(p.n, np.int64), np.zeros(p.n, np.int64)
    base = lo // 64 * 64
    last = np.zeros(-(-(p.n - base) // 64), np.uint64)
    for v, at, x, j in _met(p, lo, hi):
        ones = _ones(x)
        first[v] += ones.sum()
        second[at] += ones
        if marks:
            last[(j - base) // 64 :] |= np.bitwise_or.reduce(x, axis=0)
    found = np.zeros(p.n, np.int64)
    found[base:] = np.unpackbits(last.view(np.uint8), bitorder="little")[: p.n - base]
    return first, second, found


def _passes(g: Shared, order: np.ndarray, marks: bool = False) -> DataFrame:
    """(v, first, second, last) of the members ids[order], taken in this order; last is 1 or 0 and only with marks."""
    n, spark = len(order), g.spark
    place = np.full(len(g.ids), -1, np.int32)
    place[order] = np.arange(n, dtype=np.int32)
    at = place[g.gmem]
    keeps = at >= 0
    p = Placed(np.concatenate([[0], np.cumsum(keeps)])[g.gptr], at[keeps], n, g.w)
    tasks = max(1, min(2 * spark.sparkContext.defaultParallelism, n // 256))
    ends = np.rint(n * (1 - (1 - np.arange(tasks + 1) / tasks) ** (1 / 3))).astype(int).tolist()
    sent = spark.sparkContext.broadcast((p, g.ids[order]))

    def run(frames):
        p, names = sent.value
        for f in frames:
            for t in f["id"].tolist():
                if ends[t] < ends[t + 1]:
                    first, second, last = _block(p, ends[t], ends[t + 1], marks)
                    some = np.flatnonzero((first > 0) | (second > 0) | (last > 0))
                    yield pd.DataFrame({"v": names[some], "first": first[some], "second": second[some], "last": last[some]})

    got = spark.range(0, tasks, 1, tasks).mapInPandas(run, "v long, first long, second long, last long")
    got = keep(got.groupBy("v").agg(F.sum("first").alias("first"), F.sum("second").alias("second"), F.max("last").alias("last")))
    sent.destroy()
    return got


def _tasks(g: Shared, share: int = 64):
    """The memberships in the order of ids for all tasks, their number, and one row for each."""
    context = g.spark.sparkContext
    tasks = max(1, min(8 * context.defaultParallelism, len(g.ids) // share))
    return context.broadcast((Placed(g.gptr, g.gmem, len(g.ids), g.w), g.ids)), tasks, g.spark.range(0, tasks, 1, tasks)


def edges(g: Shared) -> DataFrame:
    """(src, dst) of the graph, each made where it is returned."""
    sent, tasks, rows = _tasks(g)

    def run(frames):
        p, ids = sent.value
        for f in frames:
            for t in f["id"].tolist():
                for i in range(t, p.n, 32 * tasks):
                    own = range(i, min(i + 32 * tasks, p.n), tasks)
                    near = [p.after(v) for v in own]
                    yield pd.DataFrame({"src": np.repeat(ids[own], [len(b) for b in near]), "dst": ids[np.concatenate(near)]})

    return rows.mapInPandas(run, "src long, dst long")


def listed(g: Shared, room: int = 1 << 24) -> DataFrame:
    """(m1, m2, m3) of every triangle, ascending, listed in the tasks that return them."""
    sent, tasks, rows = _tasks(g)

    def run(frames):
        p, ids = sent.value
        for f in frames:
            for t in f["id"].tolist():
                for v, at, x, j in _met(p, p.n * t // tasks, p.n * (t + 1) // tasks):
                    step = max(1, room // (64 * x.shape[1]))
                    for i in range(0, len(at), step):
                        a, b = np.nonzero(np.unpackbits(x[i : i + step].view(np.uint8), axis=1, bitorder="little").view(bool))
                        for k in range(0, len(a), 1 << 20):
                            m2, m3 = at[i + a[k : k + (1 << 20)]], j + b[k : k + (1 << 20)]
                            yield pd.DataFrame({"m1": ids[np.full(len(m2), v)], "m2": ids[m2], "m3": ids[m3]})

    return rows.mapInPandas(run, "m1 long, m2 long, m3 long")


def triangles_of(g: Shared, which: str = "all", places: DataFrame | None = None) -> DataFrame:
    """(v, y) of the vertices with any: their triangles, or by `places` (v, i) those in which they are `first` or `last`."""
    order = np.arange(len(g.ids)) if places is None else np.searchsorted(g.ids, places.orderBy("i").select("v").toPandas()["v"].to_numpy(np.int64))
    if which != "all":
        return _passes(g, order if which == "first" else order[::-1]).where("first > 0").select("v", F.col("first").alias("y"))
    both = _passes(g, order).select("v", (F.col("first") + F.col("second")).alias("y")).unionByName(_passes(g, order[::-1]).select("v", F.col("first").alias("y")))
    return both.groupBy("v").agg(F.sum("y").alias("y")).where("y > 0")


def opening(g: Shared) -> DataFrame:
    """(v, r) of the vertices in a triangle: triangles in which each has the smallest id, the loads after one synchronous pass."""
    return _passes(g, np.arange(len(g.ids)), True).where("first > 0 or second > 0 or last > 0").select("v", F.col("first").alias("r"))


def degrees(g: Shared) -> DataFrame:
    """(v, deg) of the members with an edge."""
    sent, tasks, rows = _tasks(g)

    def run(frames):
        p, ids = sent.value
        for f in frames:
            for t in f["id"].tolist():
                own = np.arange(t, p.n, tasks)
                yield pd.DataFrame({"v": ids[own], "deg": np.array([len(p.near(v)) for v in own.tolist()], np.int64)})

    return rows.mapInPandas(run, "v long, deg long").where("deg > 0")


def core_numbers(g: Shared, deg: DataFrame) -> DataFrame:
    """(v, core) from the degrees, by taking members of the least degree away one after the other, in one task: a member's neighbours are
    found once, when it leaves."""
    sent = _tasks(g)[0]

    def run(key: tuple, f: pd.DataFrame) -> pd.DataFrame:
        p, ids = sent.value
        own, gone = np.searchsorted(ids, f["v"].to_numpy(np.int64)), np.iinfo(np.int64).max
        left = np.full(p.n, gone)
        left[own] = f["deg"].to_numpy(np.int64)
        core, level = np.zeros(p.n, np.int64), 0
        for _ in range(len(own)):
            v = int(left.argmin())
            level = max(level, int(left[v]))
            core[v], left[v] = level, gone
            b = p.near(v)
            left[b[left[b] != gone]] -= 1
        return pd.DataFrame({"v": ids[own], "core": core[own]})

    return deg.withColumn("g", F.lit(0)).groupBy("g").applyInPandas(run, "v long, core long")
