"""Defined edge cases of the operators and the pipeline: null and 64-bit ids, long texts, empty tables, clashing columns."""

import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from cohesion.llm import bitsliced, dartmin, fingerprints, hostsuffix, idpacking, langid, licenses, mixing, packing, quality
from cohesion.llm.common import encode, maybe_in, new_path, tokenizer

BIG = 9007199254740993
WORDS = "the of and to in is that for it as was with be by on not he his but at"
ROWS = [(BIG, f"{WORDS} {i}", "en", "a") for i in range(1)] + [(None, f"{WORDS} again and again", "en", None), (BIG + 2, None, None, "a"), (3, "", "en", "b"), (4, "word " * 40_000, "en", "b"), (4, "word " * 40_000, "en", "b")]


@pytest.fixture(scope="module")
def odd(spark):
    """Ids beside nulls, empty and long texts, repeated rows, and columns that clash with the operators' own."""
    x = spark.createDataFrame(ROWS, "doc_id long, text string, lang string, source string").coalesce(1)
    clash = ["score", "rep", "sig", "set", "key", "node", "maybe", "piece", "bit", "x", "y", "n", "shard", "size", "times", "taken", "_row", "_text", "_id", "_source", "part", "role", "digest", "band", "held_out", "predicted", "lang_pred"]
    return x.select("*", *[F.lit(i).alias(c) for i, c in enumerate(clash)])


def ids_of(df):
    return sorted((r.doc_id for r in df.select("doc_id").collect()), key=lambda i: (i is None, i or 0))


EVERY = sorted((r[0] for r in ROWS), key=lambda i: (i is None, i or 0))
LABELS = [(BIG, 1), (3, 0), (4, 0), (None, 1), (7, None)]


@pytest.mark.parametrize("name", ["pack", "fingerprint", "mix", "identify", "classify", "round_trip", "near_duplicates"])
def test_ids_stay(spark, odd, name):
    labels = spark.createDataFrame(LABELS, "doc_id long, quality int")
    run = {
        "pack": packing.pack, "fingerprint": fingerprints.fingerprint, "mix": mixing.mix, "identify": langid.identify,
        "classify": lambda d: quality.classify(d, labels), "round_trip": idpacking.round_trip, "near_duplicates": dartmin.near_duplicates,
    }[name]
    got = run(odd)
    if name == "pack":
        got = got.where("start = 0")
    assert ids_of(got) == EVERY
    assert run(odd.limit(0)).count() == 0


def test_stages_keep_rows_whole(spark, odd, tmp_path):
    import corpus_pipeline

    spark.createDataFrame(LABELS, "doc_id long, quality int").write.parquet(str(tmp_path / "labels.parquet"))
    for df in (odd, odd.limit(0)):
        df.write.mode("overwrite").parquet(str(tmp_path / "documents.parquet"))
        for _, stage in corpus_pipeline.STAGES[:-1]:
            out = stage(spark, df, str(tmp_path))
            assert out.schema.fieldNames() == odd.schema.fieldNames()
            assert out.exceptAll(df.unionAll(df)).count() == 0
        assert set(ids_of(corpus_pipeline.run(spark, str(tmp_path)))) <= set(EVERY)


def test_quality_stage_keeps_what_scores_half(spark, odd):
    labels = spark.createDataFrame(LABELS, "doc_id long, quality int")
    model = quality.fit(odd, labels)
    want = [r.doc_id for r in quality.apply(odd, model).collect() if r.score >= 0.5]
    assert sorted(map(str, (r.doc_id for r in quality.keep_good(odd, model).collect()))) == sorted(map(str, want))


def test_tables_add_up():
    """The score is the logistic of the sum of one entry for each feature and pair."""
    rng = np.random.default_rng(0)
    x = rng.normal(size=(400, 3))
    y = (x[:, 0] * x[:, 1] + x[:, 2] > 0).astype(float)
    m = quality.train(x, y, rounds=30, pair_rounds=20)
    for row, got in zip(x[:50], quality.score(m, x[:50])):
        f = m["base"]
        for v, e, t in zip(row, m["edges"], m["tables"]):
            f += t[sum(v >= c for c in e)]
        for i, j, a, b, t in m["pairs"]:
            f += t[sum(row[i] >= c for c in a), sum(row[j] >= c for c in b)]
        assert abs(got - 1 / (1 + np.exp(-f))) < 1e-12
    assert ((quality.score(m, x) > 0.5) == y).mean() > 0.9


def test_repeated_id_with_other_texts(spark):
    """Texts of one id are documents of their own: none is lost, and each class keeps one row."""
    a, b, c = (" ".join(f"{p}{i}" for i in range(60)) for p in "abc")
    rows = [(5, a), (5, b), (2, a), (7, b), (9, c), (9, c), (9, None), (None, a)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted((r.doc_id, r.text) for r in dartmin.keep_one(df).collect() if r.text and r.doc_id) == [(2, a), (5, b), (9, c)]
    assert sorted((r.doc_id, r.class_id) for r in dartmin.near_duplicates(df).collect() if r.doc_id) == [(2, 2), (5, 2), (5, 5), (7, 5), (9, 9), (9, 9), (9, 9)]


def test_weights_count(spark):
    """The same runs in other numbers are other documents: 40 and 20 repeats of a line are alike by a half."""
    line = " ".join(f"w{i}" for i in range(30))
    df = spark.createDataFrame([(1, f"{line} " * 40), (2, f"{line} " * 20), (3, f"{line} " * 38)], "doc_id long, text string")
    assert sorted((r.doc_id, r.class_id) for r in dartmin.near_duplicates(df).collect()) == [(1, 1), (2, 2), (3, 1)]


def test_digest_collision(spark):
    """Buckets that hold unlike texts give fingerprints that tell these apart, for stored and edited texts."""
    df = spark.createDataFrame([(1, "a"), (2, "b"), (3, "A")], "doc_id long, text string")
    every = fingerprints.fingerprint(df, lambda docs, x: x.select("digest"))
    got = {r.doc_id: (r.fingerprint, r.edited_fingerprint) for r in every.collect()}
    assert got[1] == got[3] != got[2] and all("-" in f and f == e for f, e in got.values())
    assert fingerprints.collisions(df, fingerprints.edited_digests(df)).count() == 0
    mixed = fingerprints.edited_digests(df).withColumn("digest", F.lit("same"))
    assert [r.digest for r in fingerprints.collisions(df, mixed).collect()] == ["same"]


def test_span_of_ids(spark, odd):
    path = new_path(spark, "bits")
    idpacking.write(odd.where("doc_id is not null"), path, block_ids=50)
    every = [i for r in sorted((r for r in ROWS if r[0]), key=lambda r: r[0]) for i in [*tokenizer().encode(r[1] or "", add_special_tokens=False).ids, 2]]
    for start, count in ((0, 5), (40_010, 60), (len(every) - 9, 30)):
        got = idpacking.read_span(spark, path, start, count).orderBy("position").collect()
        assert [(r.position, r.id) for r in got] == list(enumerate(every))[start : start + count]


def test_ids_word_by_word():
    rng = random.Random(0)
    odd = list("abAB éÉ'’,.-_19²İſß क़中́ ​\x1c\x85sStTllre\n\t<|>") + ["don't ", "<|endoftext|>", "ΑΣ ", " word"]
    texts = ["".join(rng.choices(odd, k=rng.randint(0, 14))) for _ in range(4000)]
    for name in ("word_bpe_49k.json", "byte_bpe_50k.json"):
        assert [x.tolist() for x in encode(texts, name)] == [tokenizer(name).encode(t, add_special_tokens=False).ids for t in texts]


def test_filter_lets_all_keys_through(spark):
    keys, rows = (spark.range(0, 20_000, s).select(F.col("id").alias("key")) for s in (7, 1))
    for bits in (1 << 26, 1 << 15):
        assert maybe_in(rows, keys, bits).where("key % 7 = 0 and not maybe").count() == 0
    assert maybe_in(rows, keys).where("maybe").count() < 2900 and maybe_in(rows, keys).count() == 20_000


def test_topk_in_small_blocks(spark):
    rng = np.random.default_rng(5)
    x = rng.normal(size=(300, 8))
    rows = [(i, [float(v) for v in r], 1, 2) for i, r in enumerate(x)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, score int, b int")
    q = np.floor(x.astype(np.float32).astype(float) * 256).astype(int)
    want = set()
    for i in range(0, 300, 50):
        s = q @ q[i]
        want |= {(i, r + 1, j, int(s[j])) for r, j in enumerate(sorted((j for j in range(300) if j != i), key=lambda j: (-s[j], j))[:5])}
    for options in ({}, {"block_rows": 40, "block_queries": 2}, {"block_rows": 400, "block_queries": 1, "lanes": 3}):
        assert {tuple(r) for r in bitsliced.search(df, **options).collect()} == want


def test_license_headers_and_files(spark):
    head = "# Licensed under the Apache License, Version 2.0 (the License);\n# you may not use this file except in compliance with the License.\n# You may obtain a copy of the License at\n#\n#     http://www.apache.org/licenses/LICENSE-2.0\n\nimport x\n"
    mit = "The MIT Text\n\nCopyright 2020 Some One\n\n" + licenses.LONG["MIT"].replace(", ", ",\n") + "\n\nTHE SOFTWARE IS PROVIDED AS IS."
    rows = [("p/LICENSE", mit, 1), ("p/q/a.c", "int main;", 1), ("p/q/a.c", "int main;", 1), ("p/b.py", head, 1), ("p/long.txt", "some words " * 50_000, 1), (None, None, 1), ("x", None, 1), ("", "", 1)]
    df = spark.createDataFrame(rows, "path string, text string, license int").withColumn("term", F.lit(1)).withColumn("folder", F.lit(2))
    got = sorted((str(r.path), r.license, r.origin, r.license_folder) for r in licenses.scan(df).collect())
    assert got == sorted([("p/LICENSE", "MIT", "header", None), ("p/q/a.c", "MIT", "folder", "p"), ("p/q/a.c", "MIT", "folder", "p"), ("p/b.py", "Apache-2.0", "header", None), ("p/long.txt", "MIT", "folder", "p"), ("None", None, "none", None), ("x", None, "none", None), ("", None, "none", None)])
    assert licenses.scan(df.limit(0)).count() == 0


def test_pages_edges(spark):
    page = "<body><article><header><h1>Title</h1></header><p class='ad'>buy<p>Text one<li class='share'>tell<li>item two</li><footer>by me</footer></article></body>"
    assert [t for t, _ in hostsuffix.blocks(page)] == ["Title", "Text one", "item two"]
    long = "<p>" + "word " * 100_000 + "</p>"
    rows = [(BIG, "http://h/a", page), (None, "http://h/b", long), (1, None, None), (1, None, None)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("host", F.lit(1)).withColumn("text", F.lit("x")).coalesce(1)
    got = {(r.page_id, r.n_chars) for r in hostsuffix.extract(df).collect()}
    assert got == {(BIG, 23), (None, 499_999), (1, 0)} and hostsuffix.extract(df).count() == 4


def test_suffix_order():
    rng = np.random.default_rng(2)
    x = rng.integers(0, 3, 200)
    for depth in (1, 3, 4, 7, 16):
        keys = [tuple(x[i : i + depth].tolist()) for i in range(200)]
        rank = hostsuffix.suffix_ranks(x, depth)
        names = {k: i for i, k in enumerate(sorted(set(keys)))}
        assert rank.tolist() == [names[k] for k in keys]


def test_pages_against_all_runs(spark):
    """Pages without articles: what goes is what a plain count of every run in its host covers, by broadcast and by joins."""
    rng = random.Random(4)
    notes = [" ".join(rng.choices([f"n{i}" for i in range(30)], k=rng.randint(17, 30))) for _ in range(6)]
    rows = []
    for i in range(60):
        blocks = [" ".join(f"w{rng.randrange(10**6)}" for _ in range(rng.randint(1, 40))) for _ in range(rng.randint(1, 4))] + rng.sample(notes, rng.randint(0, 2))
        rng.shuffle(blocks)
        rows.append((i, f"http://h{i % 4}/x", "".join(f"<p>{b}</p>" for b in blocks), blocks))
    seen = {}
    for i, url, _, blocks in rows:
        t = " ".join(blocks).split()
        for key in {tuple(t[j : j + 16]) for j in range(len(t) - 15)} | {b for b in blocks if len(b.split()) < 16}:
            seen.setdefault((url, key), set()).add(i)
    want = {}
    for i, url, _, blocks in rows:
        t, out, at = " ".join(blocks).split(), [], 0
        cover = [any(len(seen[url, tuple(t[j : j + 16])]) >= 3 for j in range(max(0, p - 15), min(p, len(t) - 16) + 1)) for p in range(len(t))]
        for b in blocks:
            n = len(b.split())
            if not (len(seen[url, b]) >= 3 if n < 16 else all(cover[at : at + n])):
                out.append(b)
            at += n
        want[i] = "\n".join(out)
    df = spark.createDataFrame([r[:3] for r in rows], "page_id long, url string, html string").repartition(5)
    for most in (1_000_000, -1):
        assert {r.page_id: r.text for r in hostsuffix.extract(df, most_keys=most).collect()} == want


def test_crc_of_ids(spark, odd):
    got = {(r.doc_id, r.start, r.ids_crc32) for r in packing.pack(odd).collect()}
    x = np.array([*tokenizer().encode(ROWS[0][1], add_special_tokens=False).ids, 1], "<u4")
    assert (BIG, 0, zlib.crc32(x.tobytes())) in got
