"""Canonical exact digest: NFKC, case folding, white-space folding, then a 128-bit xxhash, with byte comparison of equal buckets.

Null text counts as empty. Repeated rows have equal fingerprints; rows of one doc_id with different texts are
told apart by text. Null ids sort last in descending order. Empty tables give no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import unicodedata

import pandas as pd
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

from .common import map_frames, maybe_in, plain_ids, settle


def canonical(text: str | None) -> str:
    """Normalised, case-folded text with single spaces."""
    folded = unicodedata.normalize("NFKC", text or "").casefold()
    return " ".join(unicodedata.normalize("NFKC", folded).split())


def digest(text: str | None) -> str:
    return xxhash.xxh3_128_hexdigest(canonical(text).encode("utf-8", "surrogatepass"))


def edit(text: str, following: str) -> str:
    """text with its last third replaced by as many first code points of the following text."""
    cut = len(text) // 3
    return text[: len(text) - cut] + following[:cut]


@F.pandas_udf(StringType())
def canonical_udf(s: pd.Series) -> pd.Series:
    return s.map(canonical)


EDITED = "doc_id long, n_chars long, edited_sha256 string, digest string, check string, edited_digest string, edited_check string, near_edited double, near_next double"


def check(canon: str) -> str:
    """A second hash, of another kind, of a canonical text: it tells texts of one digest apart."""
    return hashlib.blake2b(canon.encode("utf-8", "surrogatepass"), digest_size=16).hexdigest()


def facts(doc_id, text: str, following: str) -> tuple:
    new = edit(text, following)
    own, changed, nxt = canonical(text), canonical(new), canonical(following)
    wide = [xxhash.xxh3_128_hexdigest(x.encode("utf-8", "surrogatepass")) for x in (own, changed)]
    # likeness is settled by the canonical texts themselves
    return doc_id, len(text), hashlib.sha256(new.encode("utf-8", "surrogatepass")).hexdigest(), wide[0], check(own), wide[1], check(changed), float(own == changed), float(own == nxt)


def edited_digests(docs: DataFrame) -> DataFrame:
    """Digests of each text and of its edited form, and their likeness to it and to the next document, by descending doc_id.

    Texts move once, by range. A partition's last row waits for the first row of the next partition; the
    first text of all also follows the last.
    """
    names = [x.split()[0] for x in EDITED.split(",")]

    def frame(rows):
        f = pd.DataFrame(rows, columns=[*names, "part", "role", "text"])
        return f.assign(doc_id=pd.array([r[0] for r in rows], "Int64"), n_chars=pd.array([r[1] for r in rows], "Int64"))

    def run(frames):
        part, held, first, blank = TaskContext.get().partitionId(), None, True, (None,) * len(names)
        for f in frames:
            rows = []
            for doc_id, text in zip(plain_ids(f["doc_id"]), f["text"]):
                if first:
                    rows.append((*blank, part, "first", text))
                    first = False
                else:
                    rows.append((*facts(*held, text), part, "row", None))
                held = (doc_id, text)
            if rows:
                yield frame(rows)
        if held:
            yield frame([(held[0], *blank[1:], part, "last", held[1])])

    x = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    order = F.desc_nulls_last("doc_id")
    x = x.repartitionByRange(order).sortWithinPartitions(order, "text")
    x = settle(map_frames(x, run, EDITED + ", part int, role string, text string"), "edited")
    # two rows per partition at most
    firsts = x.where("role = 'first'").select(F.col("part").alias("p"), F.col("text").alias("following"))
    firsts = firsts.withColumn("prev", F.lag("p").over(Window.orderBy("p")))
    top = firsts.agg(F.max("p")).first()[0]
    firsts = firsts.withColumn("prev", F.coalesce("prev", F.lit(top).cast("int")))

    def close(frames):
        for f in frames:
            rows = [facts(i, t, n) for i, t, n in zip(plain_ids(f["doc_id"]), f["text"], f["following"])]
            yield pd.DataFrame(rows, columns=names).assign(doc_id=pd.array([r[0] for r in rows], "Int64"))

    ends = map_frames(x.where("role = 'last'").join(firsts, F.col("part") == F.col("prev")).select("doc_id", "text", "following"), close, EDITED)
    return x.where("role = 'row'").drop("part", "role", "text").unionByName(ends)


def collisions(docs: DataFrame, digests: DataFrame) -> DataFrame:
    """(digest) of the equal buckets in which different canonical texts meet, stored or edited.

    Stored texts of equal buckets are compared byte by byte: only those that a hash filter of the shared buckets' ids lets through
    move. Edited texts, which are stored nowhere, are told apart by a second wide hash.
    """
    pairs = digests.select("digest", "check").unionByName(digests.select(F.col("edited_digest").alias("digest"), F.col("edited_check").alias("check")))
    unlike = pairs.groupBy("digest").agg(F.min("check").alias("a"), F.max("check").alias("b")).where("a <> b").select("digest")
    shared = digests.groupBy("digest").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("digest")
    ids = settle(digests.join(shared, "digest", "left_semi").select(F.col("doc_id").alias("key")).where("key is not null").distinct(), "shared")
    texts = docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("key"), F.col("text").cast("string").alias("text"))
    texts = maybe_in(texts, ids).where("maybe").select("key", "text").join(ids, "key", "left_semi").select(canonical_udf("text").alias("canon"))
    texts = texts.withColumn("digest", digest_udf("canon"))
    # smallest and largest text of a bucket meet after each task has found its own
    return unlike.union(texts.groupBy("digest").agg(F.min("canon").alias("a"), F.max("canon").alias("b")).where("a <> b").select("digest")).distinct()


@F.pandas_udf(StringType())
def digest_udf(s: pd.Series) -> pd.Series:
    return s.map(digest)


def fingerprint(docs: DataFrame, find=collisions) -> DataFrame:
    """Per document: n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next.

    A fingerprint is the digest; in a bucket with different texts, the digest and the second hash.
    """
    x = settle(edited_digests(docs), "digests")
    mixed = settle(find(docs, x).select(F.col("digest").alias("bucket")).distinct(), "collisions")
    own, changed = F.col("digest"), F.col("edited_digest")
    if not mixed.isEmpty():  # buckets with different texts are as rare as collisions of 128 bits
        buckets = F.broadcast(mixed)
        x = x.join(buckets, x["digest"] == buckets["bucket"], "left").withColumn("_own", F.col("bucket").isNotNull()).drop("bucket")
        x = x.join(buckets, x["edited_digest"] == buckets["bucket"], "left").withColumn("_edited", F.col("bucket").isNotNull()).drop("bucket")
        own, changed = F.when(F.col("_own"), F.concat_ws("-", "digest", "check")).otherwise(own), F.when(F.col("_edited"), F.concat_ws("-", "edited_digest", "edited_check")).otherwise(changed)
    return x.select("doc_id", "n_chars", "edited_sha256", own.alias("fingerprint"), changed.alias("edited_fingerprint"), "near_edited", "near_next")
