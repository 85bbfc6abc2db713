"""Fixed-width bit packing of token ids.

A block holds whole documents: a header, the documents' ids and lengths, and all token ids at the width that the
vocabulary needs. Blocks are written as binary rows of a columnar file in ascending doc_id order, each with its
offset in its shard, so any block can be opened alone and unpacked with numpy.

Null text counts as empty (the end id only); null ids come first; repeated rows are separate documents, ordered
by text. Empty tables write no block. Other columns are ignored.
"""

from __future__ import annotations

import struct
import zlib

import numpy as np
import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import VOCABULARY, encode, map_frames, new_path, plain_ids, tokenizer

MAGIC = b"BITS"
BLOCKS = "shard int, block int, start_in_shard long, n_ids long, payload binary"


def pack_bits(ids: np.ndarray, width: int) -> bytes:
    if width in (8, 16, 32):  # whole bytes
        return np.asarray(ids).astype(f"<u{width // 8}").tobytes()
    on = (np.asarray(ids, np.uint32)[:, None] >> np.arange(width, dtype=np.uint32)) & np.uint32(1)
    return np.packbits(on.astype(np.uint8).ravel(), bitorder="little").tobytes()


def unpack_bits(data: bytes, width: int, start: int, count: int) -> np.ndarray:
    """ids start .. start+count, touching only their own bytes."""
    if width in (8, 16, 32):
        return np.frombuffer(data, f"<u{width // 8}", count, start * width // 8).astype(np.uint32)
    first = start * width
    raw = np.frombuffer(data, np.uint8)[first // 8 : -(-(first + count * width) // 8)]
    bits = np.unpackbits(raw, bitorder="little")[first % 8 :][: count * width].reshape(count, width)
    return (bits.astype(np.uint32) << np.arange(width, dtype=np.uint32)).sum(axis=1, dtype=np.uint32)


def make_block(doc_ids: list, parts: list[np.ndarray], width: int) -> bytes:
    known = np.array([d is not None for d in doc_ids], np.uint8)
    head = struct.pack("<4sBII", MAGIC, width, len(doc_ids), sum(map(len, parts)))
    return head + known.tobytes() + np.array([d or 0 for d in doc_ids], "<i8").tobytes() + np.array([len(p) for p in parts], "<i8").tobytes() + pack_bits(np.concatenate(parts), width)


def _header(data: bytes):
    """(width, known, doc ids, lengths, where the ids begin) of a block."""
    magic, width, n, _ = struct.unpack_from("<4sBII", data)
    if magic != MAGIC:
        raise ValueError("not a block of packed ids")
    at = struct.calcsize("<4sBII")
    known, ids, sizes = np.frombuffer(data, np.uint8, n, at), np.frombuffer(data, "<i8", n, at + n), np.frombuffer(data, "<i8", n, at + 9 * n)
    return width, known, ids, sizes, at + 17 * n


def open_block(data: bytes):
    """Yields (doc_id or None, start in the block, ids) of a block."""
    width, known, ids, sizes, at = _header(data)
    every, start = unpack_bits(memoryview(data)[at:], width, 0, int(sizes.sum())), 0
    for k, i, s in zip(known.tolist(), ids.tolist(), sizes.tolist()):
        yield (i if k else None), start, every[start : start + s]
        start += s


def write(docs: DataFrame, path: str, end_id: int = 2, vocabulary: str = VOCABULARY, block_ids: int = 65_536) -> None:
    width = max(1, (max(tokenizer(vocabulary).get_vocab_size(), end_id + 1) - 1).bit_length())
    end = np.array([end_id], "<u4")

    def run(frames):
        shard, block, start, ids, parts, held = TaskContext.get().partitionId(), 0, 0, [], [], 0

        def flush():
            nonlocal block, start, ids, parts, held
            out = pd.DataFrame([(shard, block, start, held, make_block(ids, parts, width))], columns=["shard", "block", "start_in_shard", "n_ids", "payload"])
            block, start, ids, parts, held = block + 1, start + held, [], [], 0
            return out

        for f in frames:
            for doc_id, got in zip(plain_ids(f["doc_id"]), encode(f["text"], vocabulary)):
                ids.append(doc_id)
                parts.append(np.concatenate([got, end]))
                held += len(parts[-1])
                if held >= block_ids:
                    yield flush()
        if ids:
            yield flush()

    x = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")
    map_frames(x, run, BLOCKS).write.parquet(path)


def blocks(spark: SparkSession, path: str) -> DataFrame:
    """The blocks with `before`, the ids in all shards before theirs."""
    x = spark.read.schema(BLOCKS).parquet(path)
    # one row per written shard: as many as shuffle partitions
    total, before = 0, []
    for r in x.groupBy("shard").agg(F.sum("n_ids").alias("n")).orderBy("shard").collect():
        before.append((r["shard"], total))
        total += r["n"]
    return x.join(F.broadcast(spark.createDataFrame(before, "shard int, before long")), "shard")


def read(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document in the files, from their bits."""

    def run(frames):
        for f in frames:
            rows = [(d, b + s + at, len(ids), zlib.crc32(ids.astype("<u4", copy=False))) for b, s, p in zip(f["before"], f["start_in_shard"], f["payload"]) for d, at, ids in open_block(p)]
            out = pd.DataFrame(rows, columns=["doc_id", "start", "n_tokens", "ids_crc32"])
            yield out.assign(doc_id=pd.array([r[0] for r in rows], "Int64"))

    x = blocks(spark, path).select("before", "start_in_shard", "payload")
    return map_frames(x, run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def read_span(spark: SparkSession, path: str, start: int, count: int) -> DataFrame:
    """(position, id) of `count` ids from position `start` of the whole data set; only blocks that hold some of them are opened, and of
    these only the bytes of the span."""
    stop = start + count

    def run(frames):
        for f in frames:
            for b, s, n, data in zip(f["before"], f["start_in_shard"], f["n_ids"], f["payload"]):
                first = int(b) + int(s)
                lo, hi = max(start, first), min(stop, first + int(n))
                if lo < hi:
                    width, _, _, _, at = _header(data)
                    yield pd.DataFrame({"position": np.arange(lo, hi), "id": unpack_bits(memoryview(data)[at:], width, lo - first, hi - lo).astype(np.int64)})

    first = F.col("before") + F.col("start_in_shard")
    x = blocks(spark, path).where((first < stop) & (first + F.col("n_ids") > start)).select("before", "start_in_shard", "n_ids", "payload")
    return map_frames(x, run, "position long, id long")


def round_trip(docs: DataFrame, **options) -> DataFrame:
    path = new_path(docs.sparkSession, "bits")
    write(docs, path, **options)
    return read(docs.sparkSession, path)
