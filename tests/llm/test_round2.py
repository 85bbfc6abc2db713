"""Costs and rules found wanting in the second round."""

import numpy as np
import pandas as pd

from cohesion.llm import common, hostsuffix, idpacking, langid, licenses, packing
from cohesion.llm.common import map_frames


def test_licenses_looks_at_each_text_once(spark):
    units = spark.createDataFrame([("a", "Licensed under CC BY 4.0"), ("a", "Licensed under CC BY 4.0"), ("b", "nothing of the kind")], "path string, s string")
    got = licenses.scored(units, licenses.TEMPLATES, 0.6)
    # terms and norms are joined: before, each side searched all texts with the regular expression
    assert "rlike" not in got._jdf.queryExecution().optimizedPlan().toString().lower()
    assert [r.path for r in got.where("license = 'CC-BY-4.0'").collect()] == ["a", "a"]


def test_frames_of_long_texts_are_cut(spark):
    x = spark.createDataFrame([(i, "word " * 2_000) for i in range(300)], "id long, text string").coalesce(1)

    def run(frames):
        for f in frames:
            yield pd.DataFrame({"rows": [len(f)]})

    got = [r.rows for r in map_frames(x, run, "rows long", 1 << 20).collect()]
    # 3 MB in one batch: before, one frame of 300 rows
    assert sum(got) == 300 and max(got) <= 110
    assert [r.rows for r in map_frames(x, run, "rows long").collect()] == [300]


def test_page_words_are_hashed_all_at_once():
    blocks = ["Déjà vu, 日本 word", "one two three four five six seven eight", "word"]
    s = hostsuffix.Stream(blocks, 7, 6)
    words = [w for b in blocks for w in b.split()]
    assert s.sizes.tolist() == [4, 8, 1] and len(s.x) == len(words) and s.x[3] == s.x[12] and len(set(s.x.tolist())) == len(set(words))
    # only blocks below a run are hashed as wholes: before, all were
    assert [bool(h) for h in s.whole] == [True, False, True]
    for size in (1, 2, 3, 6, 8, 13, 14):
        plain = [sum(int(h) * int(hostsuffix.GOLD) ** (size - 1 - i) for i, h in enumerate(s.x[at : at + size])) % 2**64 for at in range(len(words) - size + 1)]
        with np.errstate(over="ignore"):
            host = hostsuffix.mix64(np.array([7], np.uint64))
            assert hostsuffix.window_hashes(s.x, size, 7).tolist() == hostsuffix.mix64(np.array(plain, np.uint64) ^ host).tolist()
    halves = hostsuffix.window_hashes(s.x, 3, 7)
    assert s.least_halves(6).tolist() == [min(halves[i : i + 4].tolist()) for i in range(8)]


def test_plain_words_are_remembered_once():
    w = common.WordIds(common.VOCABULARY, 50)
    got = w(["reading reading"])
    # before, a word stood in one memory of words and in another of cores
    assert sum(len(m.young) for m in vars(w).values() if isinstance(m, common.Memory)) == 1
    texts = ["reading", "Reading, Reading. (reading) ÉLÈVE", "ΣΑΣ ﬁn e\u0301t 日本語!! a1b2 $$$ ...", "x" * 60 + " X" + "x" * 60 + "."] + [f"w{i} Vo{'ab'[i % 2]}{chr(97 + i % 26)}q, " * 3 for i in range(200)]
    plain = [e.ids for e in w.tok.encode_batch([*texts, *texts], add_special_tokens=False)]
    assert [x.tolist() for t in (*texts, *texts) for x in w([t])] == plain and got[0].tolist() == w.tok.encode("reading reading", add_special_tokens=False).ids
    assert [x.tolist() for x in w(texts)] == plain[: len(texts)] and max(map(len, w.words.young)) <= 48
    odd = common.WordIds(common.VOCABULARY, 50)
    odd.by_model = False
    assert [x.tolist() for x in odd(texts)] == plain[: len(texts)]


def test_table_of_n_grams_does_not_grow_by_copies():
    p = langid.Profiles(dims=16, cache=300)
    table = p.table
    text = "".join(chr(0x4E00 + i * 7 % 9000) for i in range(5000))
    first = p.vector(text)
    # before, the table was copied into one of twice its size while both were held
    assert p.table is table and (p.vector("un texte"), p.vector(text))[1].tolist() == first.tolist()


def test_pipeline_sends_short_batches(spark):
    import corpus_pipeline

    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    try:
        docs = spark.createDataFrame([(1, "ein Wort"), (2, None)], "doc_id long, text string")
        got = corpus_pipeline.packed(spark, docs, "")
        assert int(spark.conf.get(name)) <= 1000
        assert sorted(got.select("doc_id", "ids_crc32").collect()) == sorted(packing.pack(docs).select("doc_id", "ids_crc32").collect())
    finally:
        spark.conf.set(name, before)


def test_block_is_unpacked_once(monkeypatch):
    parts = [np.array(x, np.uint32) for x in ([1, 2, 3], [], [7, 0, 5, 6], [4])]
    block, calls, plain = idpacking.make_block([5, None, -2, 9], parts, 3), [], idpacking.unpack_bits
    monkeypatch.setattr(idpacking, "unpack_bits", lambda *a: calls.append(a) or plain(*a))
    got = [(d, at, x.tolist()) for d, at, x in idpacking.open_block(block)]
    # before, once for each document
    assert got == [(5, 0, [1, 2, 3]), (None, 3, []), (-2, 3, [7, 0, 5, 6]), (9, 7, [4])] and len(calls) == 1
