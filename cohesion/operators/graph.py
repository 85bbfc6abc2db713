"""Edges from tables, vertex ids, degrees, cores, orders, orientation."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.shared import keep


def canonical_edges(pairs: DataFrame, a: str = "src", b: str = "dst") -> DataFrame:
    """Distinct undirected edges src < dst without loops or nulls."""
    return pairs.select(F.least(a, b).alias("src"), F.greatest(a, b).alias("dst"), F.col(a).alias("x"), F.col(b).alias("y")).where("x <> y").select("src", "dst").distinct()


@dataclass
class Classes:
    """A graph in which members of equal groups (twins) are one class: they have the same neighbours outside it.

    members (v, c): the class of each member, named by its smallest; pairs (src, dst, w): classes whose members are adjacent, src < dst;
    own (c, n, w, tight): size, groups, and whether the class's members are adjacent to each other.
    """

    members: DataFrame
    pairs: DataFrame
    own: DataFrame


def classes(rows: DataFrame, group: str, member: str, min_support: int = 1, max_group: int | None = None, max_pairs: float = 1e13, part: int = 2000, always: bool = True) -> Classes | DataFrame:
    """The classes of the graph of members that share at least min_support groups; only one member of a class is paired.

    Groups are equal if two 64-bit hash sums of them and their number are. always=False gives the plain edges (src, dst, w) where fewer than
    half of the members have a twin.
    """
    gm = keep(rows.select(F.col(group).alias("g"), F.col(member).alias("m")).where("g is not null and m is not null").distinct())
    sizes = gm.groupBy("g").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    if max_group is not None:
        sizes = sizes.where(F.col("n") <= max_group)
    pairs = sizes.agg(F.coalesce(F.sum(F.col("n") * (F.col("n") - 1.0) / 2), F.lit(0.0))).first()[0]
    if pairs > max_pairs:
        raise MemoryError(f"{pairs:.3g} pairs of members exceed max_pairs={max_pairs:.3g}; set max_group or a finer group")
    x = gm.join(sizes, "g")
    marks = ["k", "h1", "h2"]
    marked = x.groupBy("m").agg(F.count(F.lit(1)).alias("k"), F.bit_xor(F.xxhash64("g")).alias("h1"), F.bit_xor(F.xxhash64("g", F.lit(7))).alias("h2"))
    marked = keep(marked)
    same = marked.groupBy(marks).agg(F.min("m").alias("c"), F.count(F.lit(1)).alias("n"))
    known = same.agg(F.count(F.lit(1)).alias("classes"), F.coalesce(F.sum("n"), F.lit(0)).alias("members")).first()
    some = always or 2 * known["classes"] <= known["members"]
    if some:
        same = keep(same)
        x = x.join(same.select(F.col("c").alias("m")), "m", "left_semi")
    x = x.withColumn("c", F.ceil(F.col("n") / part).cast("int")).withColumn("p", F.pmod(F.xxhash64("m"), F.col("c")).cast("int"))
    others = F.explode(F.sequence(F.lit(0), F.col("c") - 1))
    left = x.select("g", F.col("m").alias("src"), F.col("p").alias("i"), others.alias("j"))
    right = x.select("g", F.col("m").alias("dst"), F.col("p").alias("j"), others.alias("i"))
    both = left.join(right, ["g", "i", "j"]).where("src < dst")
    both = both.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("w")).where(F.col("w") >= min_support)
    if not some:
        return both
    members = keep(marked.join(same.select(*marks, "c"), marks).select(F.col("m").alias("v"), "c"))
    return Classes(members, keep(both), same.select("c", "n", F.col("k").alias("w"), ((F.col("n") > 1) & (F.col("k") >= min_support)).alias("tight")))


def expand(g: Classes) -> DataFrame:
    """The edges (src, dst, w) of all members; none is moved after it is made."""
    a, b = (g.members.select(F.col("c").alias(c), F.col("v").alias(v)) for c, v in (("src", "a"), ("dst", "b")))
    across = g.pairs.join(a, "src").join(b, "dst").select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"), "w")
    x = g.members.join(g.own.where("tight").select("c", "w"), "c")
    within = x.select("c", "w", F.col("v").alias("src")).join(x.select("c", F.col("v").alias("dst")), "c").where("src < dst").select("src", "dst", "w")
    return across.unionByName(within)


def project(rows: DataFrame, group: str, member: str, min_support: int = 1, max_group: int | None = None, max_pairs: float = 1e13, part: int = 2000) -> DataFrame:
    """Edges between members that share at least min_support groups; w counts the groups.

    The number of pairs is known from the groups' sizes before any is made; beyond max_pairs an error names it. Groups above `part` members
    are cut into parts and joined part by part, so a hot group is no single task. max_group leaves out larger groups. Where half of the
    members or more have equal groups, one of each class is paired and the edges are those of its members.
    """
    got = classes(rows, group, member, min_support, max_group, max_pairs, part, always=False)
    return expand(got) if isinstance(got, Classes) else got


def shingle_overlap(docs: DataFrame, q: int = 5, min_shared: int = 10, least: int = 2, most: int = 200, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Edges between documents that share min_shared distinct runs of q words; runs in fewer than `least` or more than `most` documents do not count."""
    words = F.filter(F.split(F.lower(text), r"\s+"), lambda w: w != "")
    x = docs.select(F.col(key).alias("m"), words.alias("w")).where("m is not null").where(F.size("w") >= q)
    runs = F.transform(F.sequence(F.lit(1), F.size("w") - (q - 1)), lambda i: F.xxhash64(F.array_join(F.slice("w", i, q), " ")))
    x = x.select("m", F.explode(F.array_distinct(runs)).alias("g")).distinct()
    shared = x.groupBy("g").agg(F.count(F.lit(1)).alias("n")).where(F.col("n").between(least, most)).select("g")
    return project(x.join(shared, "g", "left_semi"), "g", "m", min_shared)


def encode(edges: DataFrame) -> DataFrame:
    """(name, v): dense ids in the order of names, by a range-partitioned sort and one offset per partition."""
    names = edges.select(F.explode(F.array("src", "dst")).alias("name")).distinct()
    parts = keep(names.repartitionByRange("name").withColumn("p", F.spark_partition_id()))
    sizes = parts.groupBy("p").agg(F.count(F.lit(1)).alias("n"))
    offsets = sizes.withColumn("before", F.sum("n").over(Window.orderBy("p").rowsBetween(Window.unboundedPreceding, -1)))
    local = parts.withColumn("i", F.row_number().over(Window.partitionBy("p").orderBy("name")))
    return local.join(F.broadcast(offsets), "p").select("name", (F.col("i") + F.coalesce("before", F.lit(0))).cast("long").alias("v"))


def renumber(edges: DataFrame, ids: DataFrame) -> DataFrame:
    """Edges with names replaced by ids."""
    a = ids.select(F.col("name").alias("src"), F.col("v").alias("a"))
    b = ids.select(F.col("name").alias("dst"), F.col("v").alias("b"))
    return edges.join(a, "src").join(b, "dst").select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"))


def decode(df: DataFrame, ids: DataFrame, column: str = "v") -> DataFrame:
    """df with the names of its ids in place of the ids."""
    names = ids.select(F.col("v").alias("_v"), F.col("name").alias("_name"))
    return df.join(names, F.col(column) == F.col("_v")).withColumn(column, F.col("_name")).drop("_v", "_name")


def induce(edges: DataFrame, members: DataFrame) -> DataFrame:
    """Edges with both ends among members (column v)."""
    s = members.select("v")
    return edges.join(s.withColumnRenamed("v", "src"), "src", "left_semi").join(s.withColumnRenamed("v", "dst"), "dst", "left_semi").select(edges.columns)


def degrees(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("v")).groupBy("v").agg(F.count(F.lit(1)).alias("deg"))


def core_numbers(edges: DataFrame, most: int = 10_000) -> DataFrame:
    """(v, core): each vertex takes the h-index of its neighbours' values until none changes, from the degrees down.

    A vertex's neighbours are counted by value, so no list of them meets anywhere; few rounds reach the end also on long paths.
    """
    both = edges.select(F.explode(F.array(F.struct(F.col("src").alias("v"), F.col("dst").alias("u")), F.struct(F.col("dst").alias("v"), F.col("src").alias("u")))).alias("e"))
    return _h_index(both.select("e.v", "e.u", F.lit(1).cast("long").alias("times")), most)


def core_numbers_of(g: Classes, most: int = 10_000) -> DataFrame:
    """(v, core) of the classes that have an edge, v being the class: twins have the same core number, so a neighbour class counts as often
    as it has members."""
    n = g.own.select(F.col("c").alias("u"), F.col("n").alias("times"))
    both = g.pairs.select(F.explode(F.array(F.struct(F.col("src").alias("v"), F.col("dst").alias("u")), F.struct(F.col("dst").alias("v"), F.col("src").alias("u")))).alias("e"))
    loops = g.own.where("tight").select(F.col("c").alias("v"), F.col("c").alias("u"), (F.col("n") - 1).alias("times"))
    return _h_index(both.select("e.v", "e.u").join(n, "u").select("v", "u", "times").unionByName(loops), most)


def _h_index(both: DataFrame, most: int) -> DataFrame:
    both = keep(both)
    now = keep(both.groupBy("v").agg(F.sum("times").alias("core")))
    for _ in range(most):
        seen = both.join(now, "v").join(now.select(F.col("v").alias("u"), F.col("core").alias("other")), "u").groupBy("v", "core", F.least("core", "other").alias("x")).agg(F.sum("times").alias("n"))
        above = F.sum("n").over(Window.partitionBy("v").orderBy(F.desc("x")))
        new = keep(seen.withColumn("h", F.least("x", above)).groupBy("v", "core").agg(F.max("h").alias("h")))
        changed = not new.where("h < core").isEmpty()
        now = new.select("v", F.col("h").alias("core"))
        if not changed:
            return now
    raise RuntimeError("core numbers did not settle")


def core_waves(edges: DataFrame) -> DataFrame:
    """(v, core, wave) by peeling all vertices of degree <= level at once, level by level."""
    left, done, level, wave = keep(edges.select("src", "dst")), [], 0, 0
    while not left.isEmpty():
        d = keep(degrees(left))
        level = max(level, d.agg(F.min("deg")).first()[0])
        out = keep(d.where(F.col("deg") <= level).select("v", F.lit(level).alias("core"), F.lit(wave).alias("wave")))
        done.append(out)
        gone = out.select("v")
        rest = left.join(gone.withColumnRenamed("v", "src"), "src", "left_anti").join(gone.withColumnRenamed("v", "dst"), "dst", "left_anti")
        rest = keep(rest.select("src", "dst"))
        # vertices that lose their last edge leave at this level too
        lone = d.select("v").join(gone, "v", "left_anti").join(degrees(rest), "v", "left_anti")
        wave += 1
        done.append(keep(lone.select("v", F.lit(level).alias("core"), F.lit(wave).alias("wave"))))
        left, wave = rest, wave + 1
    out = done[0] if done else degrees(edges).select("v", F.lit(0).alias("core"), F.lit(0).alias("wave"))
    for x in done[1:]:
        out = out.unionByName(x)
    return out


def rank(edges: DataFrame, by: str = "degree") -> DataFrame:
    """(v, eta): a total order given as a sortable struct, so no global window is needed."""
    if by == "core":
        return core_waves(edges).select("v", F.struct(F.col("wave").cast("long").alias("o"), "v").alias("eta"))
    o = {"degree": F.col("deg"), "id": F.lit(0)}[by].cast("long")
    return degrees(edges).select("v", F.struct(o.alias("o"), "v").alias("eta"))


def ranked_arcs(edges: DataFrame, order: DataFrame) -> DataFrame:
    """Arcs (u, eu, v, ev) from the lower to the higher rank, with both ranks."""
    a = order.select(F.col("v").alias("src"), F.col("eta").alias("ea"))
    b = order.select(F.col("v").alias("dst"), F.col("eta").alias("eb"))
    up = F.col("ea") < F.col("eb")
    pick = lambda x, y, n: F.when(up, F.col(x)).otherwise(F.col(y)).alias(n)
    return edges.join(a, "src").join(b, "dst").select(pick("src", "dst", "u"), pick("ea", "eb", "eu"), pick("dst", "src", "v"), pick("eb", "ea", "ev"))


def orient(edges: DataFrame, order: DataFrame) -> DataFrame:
    """Arcs (u, v) from the lower to the higher rank."""
    return ranked_arcs(edges, order).select("u", "v")


def components(edges: DataFrame, most: int = 100) -> DataFrame:
    """(v, component): the smallest vertex that each vertex reaches, by alternating star contraction."""
    star = lambda e: e.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct()
    now, last = keep(star(edges.select(F.col("src").alias("a"), F.col("dst").alias("b")))), None
    for _ in range(most):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("a"), F.col("m").alias("b"))
        large = star(large)
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u")
        now = keep(star(small.select(F.col("v").alias("a"), F.col("m").alias("b")).unionByName(small.select(F.col("u").alias("a"), F.col("m").alias("b")))))
        mark = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if mark == last:
            break
        last = mark
    else:
        raise RuntimeError("components did not settle")
    every = edges.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    return every.join(now.select(F.col("u").alias("v"), F.col("v").alias("component")), "v", "left").select("v", F.coalesce("component", "v").alias("component"))


def similarity(vectors: DataFrame, key: str, vec: str, tau: float) -> DataFrame:
    """Edges between unit-scaled vectors with cosine of at least tau, by blocks of a numpy product.

    Exact, hence quadratic in the vectors; rows travel in blocks of about 2048 vectors.
    """
    import numpy as np
    import pandas as pd

    x = vectors.select(F.col(key).cast("long").alias("v"), F.col(vec).cast("array<double>").alias("e")).where("v is not null and e is not null")
    blocks = max(1, -(-x.count() // 2048))
    x = x.withColumn("b", F.pmod(F.xxhash64("v"), F.lit(blocks)).cast("int")).groupBy("b").agg(F.collect_list("v").alias("v"), F.flatten(F.collect_list("e")).alias("e"))
    left = x.withColumn("c", F.explode(F.sequence("b", F.lit(blocks - 1))))
    pairs = left.join(x.select(F.col("b").alias("c"), F.col("v").alias("v2"), F.col("e").alias("e2")), "c")

    def run(frames):
        for f in frames:
            for r in f.itertuples():
                p, q = (np.asarray(e).reshape(len(v), -1) for v, e in ((r.v, r.e), (r.v2, r.e2)))
                p, q = (m / np.maximum(np.linalg.norm(m, axis=1, keepdims=True), 1e-300) for m in (p, q))
                i, j = np.nonzero(p @ q.T >= tau)
                a, b = np.asarray(r.v)[i], np.asarray(r.v2)[j]
                ok = a < b if r.b == r.c else a != b
                yield pd.DataFrame({"src": np.minimum(a, b)[ok], "dst": np.maximum(a, b)[ok]})

    return pairs.select("b", "c", "v", "e", "v2", "e2").mapInPandas(run, "src long, dst long").distinct()
