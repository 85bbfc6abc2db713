"""Helpers shared by the operators of this subpackage."""

from __future__ import annotations

import atexit
import ctypes
import os
import re
import shutil
import string
import sys
import tempfile
import unicodedata
import uuid
from array import array
from contextlib import contextmanager
from itertools import chain, filterfalse

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

VOCABULARY = "word_bpe_49k.json"
FILTER_BITS = 1 << 26
FRAME_BYTES = 2 << 20


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a temporary one only where none is set and all run on this machine."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    own = tempfile.mkdtemp(prefix="cohesion-")
    atexit.register(shutil.rmtree, own, True)
    spark.conf.set("spark.checkpoint.dir", own)
    return own


def _folder(spark: SparkSession, path: str):
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return at, at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


def new_path(spark: SparkSession, kind: str) -> str:
    """A fresh path in the shared folder, deleted when the driver ends."""
    path = f"{shared_dir(spark)}/cohesion-{kind}-{uuid.uuid4().hex}"
    at, system = _folder(spark, path)
    system.deleteOnExit(at)
    return path


class Scratch:
    """Tables of one computation in the shared folder; close() deletes them once the result is written."""

    def __init__(self, spark: SparkSession):
        self.spark, self.paths = spark, []

    def settle(self, df: DataFrame, kind: str = "table") -> DataFrame:
        path = new_path(self.spark, kind)
        self.paths.append(path)
        df.write.parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def close(self) -> None:
        for path in self.paths:
            at, system = _folder(self.spark, path)
            system.delete(at, True)
        self.paths = []


@contextmanager
def scratch(spark: SparkSession):
    held = Scratch(spark)
    try:
        yield held
    finally:
        held.close()


def settle(df: DataFrame, kind: str = "table") -> DataFrame:
    """Writes df to the shared folder and reads it back: cuts lineage, survives lost executors, computes once."""
    return Scratch(df.sparkSession).settle(df, kind)


def short_batches(spark: SparkSession, rows: int = 1_000) -> None:
    """Arrow batches of at most so many rows for the rest of the session: those of 10,000 texts take some 30 MB in the JVM and again in Python."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(name)) <= rows:
        spark.conf.set(name, rows)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


_EXACT = {pa.int64(): pd.Int64Dtype(), pa.int32(): pd.Int32Dtype()}


def to_frame(data) -> pd.DataFrame:
    """pandas frame of an Arrow batch or table; integers beside nulls stay integers."""
    data = pa.Table.from_batches([data]) if isinstance(data, pa.RecordBatch) else data
    return data.to_pandas(types_mapper=_EXACT.get)


def _arrow_schema(schema: str) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    return to_arrow_schema(StructType.fromDDL(schema))


def give_back() -> None:
    """Hands memory that a finished task no longer needs back to the system: workers live on, idle or under the next stage."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def pieces_of(batch: pa.RecordBatch, most: int | None):
    """The batch in slices of about `most` bytes, of one row at least."""
    rows = len(batch) if most is None or batch.nbytes <= most else max(1, len(batch) * most // batch.nbytes)
    return [batch.slice(i, rows) for i in range(0, len(batch), rows)] if len(batch) else [batch]


def map_frames(df: DataFrame, run, schema: str, most: int | None = None) -> DataFrame:
    """mapInArrow for a function from frames to frames, in which 64-bit ids beside nulls stay exact.

    most: bytes of a frame, for functions that take rows one by one; frames of whole batches otherwise.
    """
    target = _arrow_schema(schema)

    def go(batches):
        for out in run(to_frame(p) for b in batches for p in pieces_of(b, most)):
            for b in pa.Table.from_pandas(out, schema=target, preserve_index=False).to_batches():
                yield b
        give_back()

    return df.mapInArrow(go, schema)


def apply_frames(grouped, run, schema: str) -> DataFrame:
    """applyInArrow for a function (key, frame) -> frame, in which 64-bit ids beside nulls stay exact."""
    target = _arrow_schema(schema)

    def go(key, t):
        return pa.Table.from_pandas(run(tuple(k.as_py() for k in key), to_frame(t)), schema=target, preserve_index=False)

    return grouped.applyInArrow(go, schema)


def plain_ids(column) -> list:
    """Python integers of an id column, None for nulls."""
    return [None if i is pd.NA or i is None else int(i) for i in column]


_LOADED: dict = {}


def tokenizer(name: str = VOCABULARY):
    """The public tokenizer of that file name (or path), loaded once per worker."""
    if name not in _LOADED:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        path = name
        if not os.path.isabs(name):
            from cohesion import _tokenizer_assets

            path = _tokenizer_assets.path(name)
        _LOADED[name] = Tokenizer.from_file(str(path))
    return _LOADED[name]


def id_bytes(ids: list[int]) -> bytes:
    """Little-endian unsigned 32-bit integers."""
    out = array("I", ids)
    if out.itemsize != 4 or sys.byteorder != "little":
        return np.array(ids, "<u4").tobytes()
    return out.tobytes()


class Memory:
    """A dictionary of at most two generations of `room` entries: what was met last stays."""

    def __init__(self, room: int):
        self.room, self.young, self.old = room, {}, {}

    def missing(self, *keys: list, turn: bool = True) -> list:
        """Keys without an entry, once each; all others stand in `young` afterwards, which may outgrow `room` by one call.

        turn: whether a full memory may begin a new generation.
        """
        need = set(filterfalse(self.young.__contains__, chain.from_iterable(keys)))
        if turn and len(self.young) + len(need) > self.room:
            self.old, self.young, need = self.young, {}, set(chain.from_iterable(keys))
        old = self.old
        if not old:
            return list(need)
        self.young.update((k, old[k]) for k in need if k in old)
        return [k for k in need if k not in old]


class WordIds:
    """Ids of texts, word by word, with one memory of the words met and of the words without capitals and the marks at their ends.

    Exact for vocabularies that drop white space before they look for pieces and part letters from marks, since no piece then
    spans two of these; for others the text goes to the tokenizer whole.
    """

    ODD = re.compile(r"[\x1c-\x1f]")  # white space to str.split, not to the tokenizer
    GAP = re.compile(r"[^\S\x1c-\x1f]+")
    LETTERS = ["Reading", "\u00c9l\u00e8ve", "\u4e2d\u6587", "a", "\u0436\u0416"]
    # bytes that are no printable characters stand for themselves moved behind the 256 bytes, in order
    BYTES = {b: 256 + i for i, b in enumerate(b for b in range(256) if not (33 <= b <= 126 or 161 <= b <= 172 or b >= 174))}
    PROBE = ["a", "b\u00e9", ",", "\tc's", "\u4e2d", "Abc", "1", "\n'll", "d"]

    def __init__(self, name: str, room: int = 400_000):
        self.tok, self.words = tokenizer(name), Memory(room)
        run = getattr(self.tok, "encode_batch_fast", self.tok.encode_batch)
        self.encode = lambda texts: [id_bytes(e.ids) for e in run(texts, add_special_tokens=False)] if texts else []
        whole, glued, parts = *self.encode([" ".join(self.PROBE), "abc,;ABC.d!"]), self.encode(self.PROBE)
        self.by_word = self.encode([" "]) == [b""] and whole == b"".join(parts) and glued == b"".join(self.encode(["abc", ",;", "abc", ".", "d", "!"]))
        self.model = self.tok.model
        try:
            self.by_model = self.encode(self.LETTERS) == [self.letters(x.lower()) for x in self.LETTERS]
        except Exception:  # a model that cannot be asked for one piece
            self.by_model = False

    def letters(self, word: str) -> bytes:
        """Ids of a lower-case word of letters, straight from the tokenizer's model."""
        if not word.isascii():
            word = word.encode().decode("latin-1").translate(self.BYTES)
        return id_bytes([t.id for t in self.model.tokenize(word)])

    def fresh(self, words: list[str]) -> list[str]:
        """Enters words not met before, and returns all that it entered; a word of letters alone, with marks behind, is looked up without these."""
        plain, odd, made, cores, tails, marks = [], [], [], [], [], string.punctuation
        for w in words:
            core = w if w.isalpha() else w.rstrip(marks)
            if core.isascii():
                ok, low = core.isalpha(), core.lower()
            else:  # letters whose lower case is one letter each and that no composition changes
                ok = core.isalpha() and (low := "".join(map(str.lower, core))).isalpha() and unicodedata.is_normalized("NFC", core) and len(low) == len(core)
            if not ok:
                odd.append(w)
            elif low == w:
                plain.append(w)
            else:
                made.append(w)
                cores.append(low)
                tails.append(w[len(low) :])
        known = self.words.young
        self._enter(plain, odd)
        behind = set(tails)
        new = self.words.missing(cores, behind, turn=False)
        self._enter([x for x in new if x not in behind], [x for x in new if x in behind])
        get = known.__getitem__
        known.update(zip(made, map(bytes.__add__, map(get, cores), map(get, tails))))
        return words + new

    def _enter(self, plain: list[str], odd: list[str]) -> None:
        if not self.by_model:
            plain, odd = [], plain + odd
        self.words.young.update(zip(plain, map(self.letters, plain)))
        self.words.young.update(zip(odd, self.encode(odd)))

    def __call__(self, texts: list[str]) -> list[np.ndarray]:
        if not self.by_word:
            return [np.frombuffer(x, "<u4") for x in self.encode(texts)]
        parts = [t.split() if not self.ODD.search(t) else [w for w in self.GAP.split(t) if w] for t in texts]
        new = self.fresh(self.words.missing(*parts))
        known = self.words.young
        out = [np.frombuffer(b"".join(map(known.__getitem__, p)), "<u4") for p in parts]
        for w in new:
            if len(w) > 48:
                del known[w]
        return out


_WORD_IDS: dict = {}


def encode(texts, name: str = VOCABULARY, batch_chars: int = 300_000, room: int = 400_000):
    """Yields the ids of each text (None counts as empty) without special tokens, as little-endian unsigned 32-bit arrays.

    room: words that a worker remembers in each of two generations; about 0.2 kB each.
    """
    if name not in _WORD_IDS or _WORD_IDS[name].words.room != room:
        _WORD_IDS[name] = WordIds(name, room)
    held, chars = [], 0
    for t in texts:
        t = t if isinstance(t, str) else ""
        held.append(t)
        chars += len(t)
        if chars > batch_chars:
            yield from _WORD_IDS[name](held)
            held, chars = [], 0
    if held:
        yield from _WORD_IDS[name](held)


def crc_mod(column, n: int):
    """crc32 of the id as text, modulo n; null ids count as remainder 0."""
    return F.coalesce(F.crc32(column.cast("string").cast("binary")) % n, F.lit(0))


def mix64(x):
    """Finaliser of a 64-bit hash on a numpy uint64 array."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _place(key, bits: int):
    h = F.pmod(F.xxhash64(key, F.lit(23)), F.lit(bits))
    return F.shiftright(h, 15).cast("int"), h.bitwiseAND(F.lit(32767).cast("long"))


def maybe_in(rows: DataFrame, keys: DataFrame, bits: int = FILTER_BITS) -> DataFrame:
    """rows plus `maybe`: false only for rows whose `key` is surely not among keys (column key).

    A hash filter of a fixed number of bits (8 MB) whatever the number of keys, broadcast in pieces of 4 KB: rows that pass it
    by chance cost work, never results, so an exact join follows.
    """
    part, bit = _place(F.col("key"), bits)
    pieces = keys.select(part.alias("piece"), bit.alias("bit")).groupBy("piece").agg(F.bitmap_construct_agg("bit").alias("bitmap"))
    x = rows.withColumn("piece", part).withColumn("bit", bit).join(F.broadcast(pieces), "piece", "left")
    byte = F.conv(F.hex(F.expr("substring(bitmap, cast(bit div 8 AS int) + 1, 1)")), 16, 10).cast("int")
    on = F.expr("cast(bit % 8 AS int)")
    hit = byte.bitwiseAND(F.element_at(F.array(*[F.lit(1 << i) for i in range(8)]), on + 1)) != 0
    return x.withColumn("maybe", F.coalesce(hit, F.lit(False))).drop("piece", "bit", "bitmap")
