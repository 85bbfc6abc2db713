"""DartMinHash near-duplicate classes of weighted word runs.

A document is a set of runs of five words, each weighing as often as it occurs. Every unit cell of a run's weight is a region at
which hashed darts arrive (a Poisson process of the rank); a dart names a coordinate, and the earliest dart of each coordinate is
kept. Two documents agree on a coordinate with the probability of their weighted Jaccard likeness. Work is near (cells + k log k).

Documents with the same weighted runs are one from the start. A bucket is a band of coordinates; its members are compared with its
smallest and then, where some differ, with its largest document; then the members of the buckets that still hold several classes are
compared across the classes, block by block, so a pair that shares a bucket is never dropped unseen; a block tells only links that join
classes. Clear cases are settled by the signatures' estimate, the others by the exact weighted Jaccard likeness. Links are
joined to classes by alternating star contraction.

Words are case-folded pieces between white space; fewer than five words make one run. A text that is null or without words, and a row
without an id, is a class of its own. Rows of one id and equal runs are one document; rows of one id and other runs are
documents of their own with the same id. Empty tables give no rows. Only doc_id and text are read, so other columns cannot clash.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, DoubleType

from .common import FRAME_BYTES, Scratch, map_frames, maybe_in, mix64, plain_ids, scratch

GOLD = np.uint64(0x9E3779B97F4A7C15)
_WORDS: dict[str, int] = {}


def shingles(text: str | None, q: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct 64-bit hashes of q-word runs, and how often each occurs."""
    words = (text or "").casefold().split()
    if not words:
        return np.empty(0, np.uint64), np.empty(0, np.int64)
    if len(_WORDS) > 50_000:
        _WORDS.clear()
    for w in set(words).difference(_WORDS):
        _WORDS[w] = xxhash.xxh3_64_intdigest(w.encode("utf-8", "surrogatepass"))
    hashes = np.fromiter(map(_WORDS.__getitem__, words), np.uint64, len(words))
    n = max(1, len(words) - q + 1)
    out = np.zeros(n, np.uint64)
    for place in range(min(q, len(words))):
        out = out * GOLD + hashes[place : place + n]
    return np.unique(mix64(out), return_counts=True)


def unit_cells(elements: np.ndarray, weights: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The unit cells of weighted elements: their hashes, the element of each, and its level within the weight."""
    count = np.ceil(weights).astype(np.int64)
    of = np.repeat(np.arange(len(elements)), count)
    level = np.arange(len(of)) - (count.cumsum() - count)[of]
    cells = elements[of]
    up = level > 0
    cells[up] = mix64(cells[up] + level[up].astype(np.uint64) * GOLD)
    return cells, of, level


def signature(elements: np.ndarray, weights: np.ndarray | None = None, k: int = 150, seed: int = 1) -> np.ndarray:
    """k 32-bit names of the earliest darts of a non-empty weighted set."""
    return signatures([elements], None if weights is None else [weights], k, seed)[0]


def signatures(sets: list[np.ndarray], weights: list[np.ndarray] | None = None, k: int = 150, seed: int = 1) -> np.ndarray:
    """One row of k names for each non-empty set; the darts of all sets are thrown together."""
    with np.errstate(over="ignore"):
        sizes = np.array([len(x) for x in sets])
        cells, owner, room = np.concatenate(sets), np.repeat(np.arange(len(sets)), sizes), None
        total = sizes.astype(np.float64)
        if weights is not None:
            w = np.concatenate(weights).astype(np.float64)
            cells, of, level = unit_cells(cells, w)
            owner, room = owner[of], np.minimum(1.0, w[of] - level)
            total = np.bincount(owner, room, len(sets))
            room = room if (room < 1).any() else None
        limit = (np.log(k) + 2) / total  # k ln k + 2k darts at a rate of k for each unit of rank
        state = mix64(cells ^ np.uint64(seed * 0x5851F42D4C957F2D % 2**64))

        def waits(s):
            return -np.log((s >> np.uint64(11)).astype(np.float64) / 2**53 + 2**-54) / k

        rank = waits(state)
        best, name = np.full(len(sets) * k, np.inf), np.zeros(len(sets) * k, np.uint32)
        while True:
            at = np.flatnonzero(rank <= limit[owner])
            while len(at):
                dart, r = mix64(state[at] + GOLD), rank[at]
                state[at] = mix64(dart ^ GOLD)
                rank[at] = r + waits(state[at])
                c, d = owner[at] * k + (dart % np.uint64(k)).astype(np.int64), (dart >> np.uint64(32)).astype(np.uint32)
                if room is not None:
                    ok = (mix64(dart) >> np.uint64(11)).astype(np.float64) / 2**53 < room[at]
                    c, d, r = c[ok], d[ok], r[ok]
                np.minimum.at(best, c, r)
                won = r == best[c]
                name[c[won]] = d[won]
                at = at[rank[at] <= limit[owner[at]]]
            short = ~np.isfinite(best.reshape(len(sets), k)).all(axis=1)
            if not short.any():
                return name.reshape(len(sets), k)
            limit[short] *= 2


def digest(elements: np.ndarray, weights: np.ndarray) -> bytes:
    return xxhash.xxh3_128_digest(elements.tobytes() + weights.astype("<i8").tobytes())


def sketches(docs: DataFrame, k: int, q: int, seed: int) -> DataFrame:
    """doc_id, set (digest of the weighted runs), sig of every row; set and sig are null for rows without an id or a word."""

    def throw(held):
        sigs = signatures([x for _, x, _ in held], [w for _, _, w in held], k, seed)
        return [(i, digest(x, w), sig.tobytes()) for (i, x, w), sig in zip(held, sigs)]

    def frame(rows):
        return pd.DataFrame({"doc_id": pd.array([r[0] for r in rows], "Int64"), "set": [r[1] for r in rows], "sig": [r[2] for r in rows]})

    def run(frames):
        for f in frames:
            held, cells, bare = [], 0, []
            for doc_id, text in zip(plain_ids(f["doc_id"]), f["text"]):
                x, w = shingles(text if isinstance(text, str) else None, q)
                if len(x) and doc_id is not None:
                    held.append((doc_id, x, w))
                    cells += int(w.sum())
                else:
                    bare.append((doc_id, None, None))
                if cells > 30_000:
                    yield frame(throw(held))
                    held, cells = [], 0
            if held or bare:
                yield frame((throw(held) if held else []) + bare)

    x = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return map_frames(x, run, "doc_id long, set binary, sig binary", FRAME_BYTES)


@F.pandas_udf(DoubleType())
def likeness(a: pd.Series, b: pd.Series) -> pd.Series:
    """Share of equal coordinates of two signatures."""
    return pd.Series([float(np.mean(np.frombuffer(x, np.uint32) == np.frombuffer(y, np.uint32))) for x, y in zip(a, b)], dtype=float)


@F.pandas_udf(BinaryType())
def run_digest(text: pd.Series, q: pd.Series) -> pd.Series:
    """Digest of a text's weighted runs, null without a word."""
    got = [shingles(t if isinstance(t, str) else None, int(n)) for t, n in zip(text, q)]
    return pd.Series([digest(x, w) if len(x) else None for x, w in got], dtype=object)


def pair_up(pairs: DataFrame, reps: DataFrame) -> DataFrame:
    """Adds the estimated likeness to pairs (a, b)."""
    a, b = (reps.select(F.col("rep").alias(n), F.col("sig").alias(f"sig_{n}")) for n in "ab")
    return pairs.join(a, "a").join(b, "b").select("a", "b", likeness("sig_a", "sig_b").alias("est"))


def cells_of(want: DataFrame, nodes: DataFrame, docs: DataFrame, q: int, s: Scratch) -> DataFrame:
    """(node, cells) of the wanted nodes; nodes has (node, rep, set). Cells are sorted 64-bit numbers in a row.

    Only the texts that a hash filter of the wanted ids lets through are moved. Equal weights mean equal unit cells, so the likeness of
    the cells' sets is that of the weights.
    """
    want = s.settle(want.join(nodes.select("node", "rep", "set"), "node"), "wanted")

    def run(frames):
        for f in frames:
            got = [shingles(t, q) for t in f["text"]]
            cells = [np.sort(unit_cells(x, w)[0]).tobytes() for x, w in got]
            yield pd.DataFrame({"id": f["id"], "set": [digest(x, w) for x, w in got], "cells": cells})

    texts = docs.where(F.col("doc_id").isNotNull() & F.col("text").isNotNull()).select(F.col("doc_id").cast("long").alias("key"), F.col("text").cast("string").alias("text"))
    ids = want.select(F.col("rep").alias("key")).distinct()
    some = maybe_in(texts, ids).where("maybe").select("key", "text").join(ids, "key", "left_semi").select(F.col("key").alias("id"), "text")
    sets = map_frames(some, run, "id long, set binary, cells binary", FRAME_BYTES)
    sets = sets.join(want, (sets["id"] == want["rep"]) & (sets["set"] == want["set"])).select("node", "cells").dropDuplicates(["node"])
    return s.settle(sets, "cells")


def jaccard(a: np.ndarray, b: np.ndarray) -> float:
    """Likeness of two sorted sets."""
    n = int(np.isin(a, b, assume_unique=True).sum()) if len(a) < len(b) else int(np.isin(b, a, assume_unique=True).sum())
    return n / (len(a) + len(b) - n)


@F.pandas_udf(DoubleType())
def exact_likeness(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([jaccard(np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)) for x, y in zip(a, b)], dtype=float)


def exact(pairs: DataFrame, nodes: DataFrame, docs: DataFrame, q: int, s: Scratch) -> DataFrame:
    """Adds the exact weighted Jaccard likeness of pairs (a, b) of nodes."""
    sets = cells_of(pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct(), nodes, docs, q, s)
    a, b = (sets.select(F.col("node").alias(n), F.col("cells").alias(f"cells_{n}")) for n in "ab")
    return pairs.select("a", "b").join(a, "a").join(b, "b").select("a", "b", exact_likeness("cells_a", "cells_b").alias("j"))


def components(links: DataFrame, s: Scratch, most: int = 60) -> DataFrame:
    """(id, class_id) of the vertices of links (a, b); class_id is the smallest id that is reached."""
    star = lambda e: e.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct()
    edges, last = s.settle(star(links), "links"), None
    for _ in range(most):
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct("v", "m"), F.struct(F.col("u").alias("v"), "m"))).alias("e")).select(F.col("e.v").alias("u"), F.col("e.m").alias("v"))
        edges = s.settle(small.where("u <> v").distinct(), "links")
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == last:
            break
        last = now
    else:
        raise RuntimeError("components did not settle")
    return edges.select(F.col("u").alias("id"), F.col("v").alias("class_id"))


def cross(members: DataFrame, reps: DataFrame, nodes: DataFrame, docs: DataFrame, k: int, rows: int, threshold: float, margin: float, q: int, s: Scratch, chunk: int = 400) -> DataFrame:
    """(a, b) links between the classes that meet in open buckets; members has (rep, band, class).

    Buckets that share members form a cluster. In a cluster, members outside its largest class are compared with all others, in blocks of
    `chunk` by `chunk` members, so neither a large bucket nor a large class lands in one task; a pair counts if it shares a
    band. A block tells of each pair of classes one link at most, so what it gives does not grow with its pairs.
    """
    low = members.groupBy("band").agg(F.min("rep").alias("low"))
    cluster = components(members.join(low, "band").select(F.col("rep").alias("a"), F.col("low").alias("b")), s).select(F.col("id").alias("rep"), F.col("class_id").alias("cluster"))
    x = s.settle(members.select("rep", "class").distinct().join(cluster, "rep", "left").select("rep", "class", F.coalesce("cluster", "rep").alias("cluster")), "clustered")
    sizes = x.groupBy("cluster", "class").agg(F.count(F.lit(1)).alias("n")).groupBy("cluster").agg(F.max(F.struct("n", "class")).alias("m"), F.sum("n").alias("n"))
    parts = sizes.select("cluster", F.col("m.class").alias("main"), F.ceil((F.col("n") - F.col("m.n")) / chunk).cast("int").alias("few"), F.ceil(F.col("m.n") / chunk).cast("int").alias("many")).where("few > 0")
    cells = cells_of(x.join(parts.select("cluster"), "cluster", "left_semi").select(F.col("rep").alias("node")), nodes, docs, q, s).withColumnRenamed("node", "rep")
    h = F.xxhash64("rep", F.lit(5))
    x = x.join(parts, "cluster").withColumn("c", F.when(F.col("class") == F.col("main"), F.col("few") + F.pmod(h, "many")).otherwise(F.pmod(h, "few")).cast("int"))
    x = x.join(reps.select("rep", "sig"), "rep").join(cells, "rep")
    up = "transform(sequence(0, least(c, few - 1)), i -> struct(i AS i, c AS j))"
    down = "CASE WHEN c < few THEN transform(sequence(c + 1, few + many - 1), j -> struct(c AS i, j AS j)) ELSE array() END"
    x = x.select("cluster", "rep", "class", "c", "sig", "cells", F.explode(F.expr(f"concat({up}, {down})")).alias("t")).select("cluster", "t.i", "t.j", "rep", "class", "c", "sig", "cells")
    x = x.repartition("cluster", "i", "j").sortWithinPartitions("cluster", "i", "j", "rep")
    bands = k // rows

    def compare(f):
        sig = np.frombuffer(b"".join(f["sig"]), np.uint32).reshape(-1, k)
        cell = [np.frombuffer(c, np.uint64) for c in f["cells"]]
        rep, cls, c, (i, j) = f["rep"].to_numpy(np.int64), f["class"].to_numpy(np.int64), f["c"].to_numpy(np.int64), f[["i", "j"]].iloc[0]
        top = {int(v): int(v) for v in cls}

        def root(v):
            while top[v] != v:
                top[v] = v = top[top[v]]
            return v

        there, out = np.flatnonzero(c == j), []
        for one in np.flatnonzero(c == i):
            others = there[there > one] if i == j else there
            others = others[cls[others] != cls[one]]
            equal = sig[others] == sig[one]
            est = equal.mean(axis=1)
            shared = equal[:, : bands * rows].reshape(-1, bands, rows).all(axis=2).any(axis=1)
            at = np.flatnonzero(shared & (est > threshold - margin))
            for o in at[np.argsort(-est[at], kind="stable")]:
                a, b = root(int(cls[one])), root(int(cls[others[o]]))
                if a != b and (est[o] >= threshold + margin or jaccard(cell[one], cell[others[o]]) >= threshold):
                    top[max(a, b)] = min(a, b)
                    out.append((int(rep[one]), int(rep[others[o]])))
        return pd.DataFrame(out, columns=["a", "b"]).astype("int64")

    def run(frames):
        held = None
        for f in frames:
            f = f if held is None else pd.concat([held, f], ignore_index=True)
            if not len(f):
                continue
            key = f[["cluster", "i", "j"]].to_numpy(np.int64)
            cuts = [0, *(np.flatnonzero((key[1:] != key[:-1]).any(axis=1)) + 1)]
            for start, end in zip(cuts, cuts[1:]):
                yield compare(f.iloc[start:end])
            held = f.iloc[cuts[-1] :]
        if held is not None and len(held):
            yield compare(held)

    return map_frames(x, run, "a long, b long")


def bands_of(sig, k: int, rows: int):
    """(at, band) of each band of coordinates."""
    cut = lambda i: F.xxhash64(F.substring(sig, i * 4 * rows + F.lit(1), F.lit(4 * rows)), i)
    return F.transform(F.sequence(F.lit(0), F.lit(k // rows - 1)), lambda i: F.struct(i.cast("int").alias("at"), cut(i).alias("band")))


def labelled(docs: DataFrame, s: Scratch, threshold: float, k: int, rows: int, q: int, seed: int, margin: float) -> DataFrame:
    """(doc_id, set, group, class_id) of every row; group is a number of the class, null for rows that are a class of their own."""
    sk = s.settle(sketches(docs, k, q, seed), "sketches")
    held = sk.where("set is not null")
    # equal runs have equal signatures
    same = held.groupBy("set").agg(F.min("doc_id").alias("rep"), F.first("sig").alias("sig"))
    # an id with unlike texts gives several nodes: all but ids of one text are named anew
    mixed = held.groupBy("doc_id").agg(F.min("set").alias("lo"), F.max("set").alias("hi")).where("lo <> hi").select(F.col("doc_id").alias("rep"), F.lit(True).alias("mixed"))
    mixed = s.settle(mixed, "mixed")
    plain = mixed.isEmpty()
    nodes = same.withColumn("node", F.col("rep")) if plain else same.join(mixed, "rep", "left").select("set", "rep", "sig", F.when(F.col("mixed"), F.xxhash64("set", "rep")).otherwise(F.col("rep")).alias("node"))
    nodes = s.settle(nodes.select("node", "rep", "set", "sig"), "nodes")
    reps = nodes.select(F.col("node").alias("rep"), "sig")
    left = reps.select("rep", F.explode(bands_of(F.col("sig"), k, rows)).alias("x")).select("rep", "x.at", "x.band")
    ends = left.groupBy("band").agg(F.min("rep").alias("lo"), F.max("rep").alias("hi")).where("lo <> hi")
    ends = s.settle(ends, "ends")
    shared = maybe_in(left.withColumn("key", F.col("band")), ends.select(F.col("band").alias("key"))).where("maybe").select("rep", "at", "band")
    first = s.settle(shared.join(ends, "band"), "shared")
    # only signatures of documents that share a bucket are compared
    met = first.select(F.col("rep").alias("key")).distinct()
    reps = s.settle(maybe_in(reps.withColumn("key", F.col("rep")), met).where("maybe").select("rep", "sig"), "met")

    def linked(est):
        est = s.settle(est, "pairs")
        doubtful = est.where(F.abs(F.col("est") - threshold) < margin).select("a", "b")
        near = est.where(F.col("est") >= threshold + margin).select("a", "b")
        return s.settle(near.unionByName(exact(doubtful, nodes, docs, q, s).where(F.col("j") >= threshold).select("a", "b")), "near")

    found, members = [], first
    for head in ("lo", "hi"):
        x = members.where(F.col("rep") != F.col(head)).withColumn("a", F.least("rep", head)).withColumn("b", F.greatest("rep", head))
        found.append(linked(pair_up(x.select("a", "b").distinct(), reps)))
        # a bucket with a member unlike this head is looked at again
        apart = x.join(found[-1], ["a", "b"], "left_anti").select("band").distinct()
        members = s.settle(members.join(apart, "band", "left_semi"), "apart")
        if members.isEmpty():
            break
    links = found[0] if len(found) == 1 else found[0].unionByName(found[1])
    groups = s.settle(components(links, s), "groups")
    # all members of the buckets that still hold several groups: every pair of unlike group is compared
    group_of = lambda x, of, name: x.join(groups.select(F.col("id").alias(of), F.col("class_id").alias(name)), of, "left").withColumn(name, F.coalesce(name, of))
    members = group_of(first.select("rep", "at", "band"), "rep", "class")
    open_bands = members.groupBy("band").agg(F.min("class").alias("lo"), F.max("class").alias("hi")).where("lo <> hi").select("band")
    members = s.settle(members.join(open_bands, "band", "left_semi"), "members")
    if not members.isEmpty():
        late = s.settle(cross(members.select("rep", "band", "class"), reps, nodes, docs, k, rows, threshold, margin, q, s), "late")
        if not late.isEmpty():
            groups = s.settle(components(links.unionByName(late), s), "groups")
    got = held.select("doc_id", "set").join(nodes.select("set", "node"), "set").join(groups.select(F.col("id").alias("node"), F.col("class_id").alias("group")), "node", "left")
    got = got.select("doc_id", "set", F.coalesce("group", "node").alias("group"))
    if plain:
        got = got.withColumn("class_id", F.col("group"))
    else:
        got = got.join(got.groupBy("group").agg(F.min("doc_id").alias("class_id")), "group").select("doc_id", "set", "group", "class_id")
    bare = sk.where("set is null").select("doc_id", "set", F.lit(None).cast("long").alias("group"), F.col("doc_id").alias("class_id"))
    return got.unionByName(bare)


def near_duplicates(docs: DataFrame, threshold: float = 0.8, k: int = 150, rows: int = 5, q: int = 5, seed: int = 1, margin: float = 0.13) -> DataFrame:
    """doc_id, class_id of every row; class_id is the smallest doc_id of the class."""
    with scratch(docs.sparkSession) as s:
        out = Scratch(docs.sparkSession).settle(labelled(docs.select("doc_id", "text"), s, threshold, k, rows, q, seed, margin).select("doc_id", "class_id"), "classes")
    return out


def keep_one(docs: DataFrame, threshold: float = 0.8, k: int = 150, rows: int = 5, q: int = 5, seed: int = 1, margin: float = 0.13) -> DataFrame:
    """docs with one row of each class, of its smallest id; rows without an id or a word stay.

    Rows whose id is neither dropped nor repeated pass a hash filter and are not moved.
    """
    with scratch(docs.sparkSession) as s:
        every = s.settle(labelled(docs.select("doc_id", "text"), s, threshold, k, rows, q, seed, margin), "labelled")
        got = every.where("set is not null")
        several = got.join(got.groupBy("group").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("group"), "group", "left_semi")
        first = several.groupBy("group").agg(F.min(F.struct("doc_id", "set")).alias("f")).select("f.*", F.lit(True).alias("first"))
        fate = several.groupBy("doc_id", "set").agg(F.count(F.lit(1)).alias("n")).join(first, ["doc_id", "set"], "left").where("first is null or n > 1")
        plain = every.where("doc_id is not null").groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).where("n > 1").isEmpty()
        fate = Scratch(docs.sparkSession).settle(fate.select(F.col("doc_id").alias("_id"), F.col("set").alias("_set"), F.coalesce("first", F.lit(False)).alias("_first")), "fate")
    row = docs.select(F.struct([docs[c] for c in docs.columns]).alias("_row"), docs["doc_id"].cast("long").alias("key"), docs["text"].cast("string").alias("_text"))
    ids = fate.select(F.col("_id").alias("key")).distinct()
    row = maybe_in(row, ids)
    some, kept = row.where("maybe"), [row.where("not maybe")]
    if plain:
        kept.append(some.join(ids, "key", "left_anti"))
    else:
        # rows of one id are told apart by their runs
        kept.append(some.join(ids, "key", "left_anti"))
        looked = some.join(ids, "key", "left_semi").withColumn("_runs", run_digest("_text", F.lit(q)))
        looked = looked.join(fate, (F.col("key") == F.col("_id")) & (F.col("_runs") == F.col("_set")), "left")
        kept += [looked.where("_first is null"), looked.where("_first").dropDuplicates(["key", "_runs"])]
    out = kept[0].select("_row.*")
    for x in kept[1:]:
        out = out.unionByName(x.select("_row.*"))
    return out
