import math
import os
import re
import zlib
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from driftindex.llm import mixing, quality, registry, simhash, suffix_dedup, warc

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def connect(sf):
    con = duckdb.connect()
    for t in ("documents", "pages"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_queries_equal_their_sql(spark, sf, name):
    relation = connect(sf).execute(registry.ORACLES[name])
    columns = [d[0] for d in relation.description]
    got = registry.QUERIES[name](spark, sf).select(*columns).collect()
    assert sorted(map(tuple, got), key=str) == sorted(relation.fetchall(), key=str)


# -- quality ---------------------------------------------------------------------------------------
def brute_features(text):
    words = WORD.findall(text or "")
    windows = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    often = Counter(windows)
    hit = {j for i, w in enumerate(windows) if often[w] > 1 for j in range(i, i + 3)}
    lines = [x for x in (text or "").split("\n") if WORD.search(x)]
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text or "")), len(lines) - len(set(lines)), len(hit)


def test_features_equal_brute_force(frame):
    texts = [None, "", " \n\t", "a", "a b", "a b c", "a b c a b c", "x x x x", "l\nl\nm l\n\nl", "é # ü|<>\x0bz\x85q", "w " * 5000, "a b c d a b c e b c d " * 3]
    got = quality.with_features(frame(list(enumerate(texts)))).collect()
    for r in got:
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == brute_features(texts[r.doc_id])


def test_hash_ties_take_the_exact_path(frame, monkeypatch):
    monkeypatch.setattr(quality, "_POSITION_BITS", 60)  # four hash bits: unequal windows look alike
    text = " ".join(f"w{i % 37} v{i % 11}" for i in range(60))
    row = quality.with_features(frame([(1, text)])).first()
    assert row.n_repeat_words == brute_features(text)[4]


def test_bad_hosts_go_and_clean_ones_stay(frame):
    good = " ".join(f"word{i}" for i in range(80))
    lines = "\n".join(["one\ntwo"] * 12 + [f"unlike{i} and{i} more{i} words{i} in{i} here{i} so{i} on{i}" for i in range(9)])
    rows = [(i, f"{good} {i}", "good", "x") for i in range(60)] + [(100 + i, lines + f" {i}", "bad", "x") for i in range(60)] + [(300, None, None, "x"), (301, good, None, "x")]
    docs = frame(rows, "doc_id long, text string, source string, kept string")
    kept = {r.doc_id for r in quality.keep_good(docs).collect()}
    assert kept == set(range(60)) | {301}
    assert quality.keep_good(docs).columns == docs.columns
    assert quality.judge(frame([], "doc_id long, text string, source string")).count() == 0


# -- mixing ----------------------------------------------------------------------------------------
def test_filling_respects_limits():
    got = mixing.fill(np.array([10.0, 100.0, 100.0]), np.array([5.0, 2.0, 1.0]), 210.0)
    assert got.tolist() == [30.0, 120.0, 60.0]
    assert mixing.fill(np.array([10.0, 0.0]), np.array([1.0, 1.0]), 10.0).tolist() == [10.0, 0.0]


def test_flight_keeps_sums_and_means():
    rng = np.random.default_rng(0)
    size = rng.integers(1, 500, 300).astype(float)
    p = np.full(300, 0.3)
    out = mixing.flight(p, size, rng, False)
    assert ((out > 0) & (out < 1)).sum() <= 2
    assert math.isclose(out.sum(), p.sum(), abs_tol=1e-6) and math.isclose(out @ size, p @ size, rel_tol=1e-6)
    small = np.array([1.0, 2.0, 3.0, 4.0])
    draws = np.mean([mixing.flight(np.full(4, 0.4), small, np.random.default_rng(s), True) for s in range(3000)], axis=0)
    assert np.allclose(draws, 0.4, atol=0.04)


def test_mix_comes_near_its_targets(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    source = {r.doc_id: r.source for r in docs.collect()}
    rows = mixing.mix(docs).collect()
    taken, target, longest = defaultdict(int), {}, defaultdict(int)
    for r in rows:
        s = source[r.doc_id]
        taken[s] += r.taken
        target[s] = r.target
        longest[s] = max(longest[s], r.size)
        assert r.taken <= 3 * r.size and (r.size == 0 or r.taken % r.size == 0)
    assert len(rows) == len(source)
    assert math.isclose(sum(target.values()), sum(r.size for r in rows), rel_tol=1e-9)
    assert all(abs(taken[s] - target[s]) <= longest[s] for s in target)
    again = mixing.mix(docs.repartition(3)).collect()
    assert sorted((r.doc_id, r.taken) for r in again) == sorted((r.doc_id, r.taken) for r in rows)


def test_levels_of_blocks(spark, monkeypatch):
    monkeypatch.setattr(mixing, "BLOCK", 16)
    rows = [(i, "w " * (1 + i % 50), "s" if i % 3 else "t", "z") for i in range(600)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, p string")
    got = mixing.mix(docs).collect()
    by = defaultdict(float)
    for r in got:
        by[r.target] += r.taken
    assert all(abs(v - t) <= 50 for t, v in by.items())


def test_mixture_edge_rows(frame):
    rows = [(1, None, None, 1), (2, "", "a", 1), (3, "x y", "a", 1), (3, "x y", "a", 1), (None, "z", "b", 1)]
    docs = frame(rows, "doc_id long, text string, source string, row int")
    got = mixing.mix(docs).collect()
    assert len(got) == 5 and {r.size for r in got} == {0, 1, 2}
    assert mixing.mixture(docs).columns == docs.columns
    assert mixing.mix(frame([], "doc_id long, text string, source string")).count() == 0


# -- language --------------------------------------------------------------------------------------
def test_language_on_held_out_rows(spark, sf):
    lang = {r.doc_id: r.lang for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    rows = language.op10_language(spark, sf).collect()
    held = [r for r in rows if r.held_out]
    assert {r.doc_id for r in held} == {d for d in lang if zlib.crc32(str(d).encode()) % 3 == 1}
    assert sum(r.lang_pred == lang[r.doc_id] for r in held) / len(held) > 0.9
    assert all(0 <= r.score <= 1 for r in rows)


# -- warc ------------------------------------------------------------------------------------------
def test_repeated_responses_are_found_once(frame):
    page = "<p>" + "same " * 40
    rows = [(1, "http://a.b/1", page), (1, "http://a.b/1", page), (2, "http://a.b/2", page), (3, None, page), (3, None, page), (4, "x", "short"), (5, "y", "short")]
    for lines in (1, 2, 3000):
        got = warc.read_back(warc.write_archives(frame(rows, "page_id long, url string, html string"), lines=lines)).collect()
        assert sorted((r.page_id, r.record_type, r.refers_to, r.payload_bytes) for r in got if r.page_id < 4) == [(1, "response", None, 203)] * 2 + [(2, "revisit", 1, 203)] + [(3, "revisit", 1, 203)] * 2
        assert len({r.payload_digest for r in got if r.page_id < 4}) == 1 and len(got) == len(rows)


def test_archives_are_read_by_many_tasks(spark, sf, monkeypatch):
    monkeypatch.setattr(warc, "RANGE", 20_000)
    pages = spark.read.parquet(f"{sf}/pages.parquet").repartition(1)
    archive = warc.write_archives(pages)
    records = archive.read()
    assert archive.manifest.select("file").distinct().count() == 1 and records.rdd.getNumPartitions() > 1
    assert records.count() == pages.count()


def test_judge_replaces_clashing_columns(frame):
    docs = frame([(1, "a b c", "h", 7, "x", True), (2, None, None, 8, "y", None)], "doc_id long, text string, source string, n_words int, host_rejected string, KEPT boolean")
    got = {r.doc_id: r for r in quality.judge(docs).collect()}
    assert got[1].n_words == 3 and got[2].n_words == 0 and got[1].host_rejected in (True, False) and not got[1].kept
    assert [c.lower() for c in quality.judge(docs).columns].count("kept") == 1


def test_a_rejected_host_equals_the_sql(spark, tmp_path):
    good = " ".join(f"word{i}" for i in range(80))
    lines = "\n".join(["one\ntwo"] * 12 + [f"unlike{i} and{i} more{i} words{i} in{i} here{i} so{i} on{i}" for i in range(9)])
    rows = [(i, f"{good} {i}", f"good{i % 3}") for i in range(60)] + [(100 + i, lines + f" {i}", "bad") for i in range(60)] + [(300, None, None), (301, good, None)]
    spark.createDataFrame(rows, "doc_id long, text string, source string").write.parquet(f"{tmp_path}/documents.parquet")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    relation = con.execute(registry.ORACLES["op5_quality"])
    names = [d[0] for d in relation.description]
    got = quality.op5_quality(spark, str(tmp_path)).select(*names).collect()
    assert sorted(map(tuple, got), key=str) == sorted(relation.fetchall(), key=str)
    assert not any(r.kept for r in got if 100 <= r.doc_id < 200) and not any(r.base_failed for r in got if 100 <= r.doc_id < 200)


def test_warc_edge_rows(frame):
    long, url = "x" * 200, "http://www.Example.org:8080/a b?q=1#f"
    rows = [(3, url, long, "k"), (1, None, long, "k"), (1, None, long, "k"), (2, "::bad", None, "k"), (None, url, long, "k"), (5, url, "é", "k"), (6, url, "é", "k")]
    got = warc.read_back(warc.write_archives(frame(rows, "page_id long, url string, html string, digest string"), lines=2)).collect()
    assert sorted((str(r.page_id), r.record_type, str(r.refers_to), r.payload_bytes) for r in got) == [
        ("1", "response", "None", 200), ("1", "response", "None", 200), ("2", "response", "None", 0), ("3", "revisit", "1", 200),
        ("5", "response", "None", 2), ("6", "response", "None", 2), ("None", "revisit", "1", 200),
    ]
    assert warc.read_back(warc.write_archives(frame([], "page_id long, url string, html string"))).count() == 0


def test_index_finds_every_key_and_no_other(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    archive = warc.write_archives(pages, lines=7)
    keys = [warc.url_key(r.url, r.page_id) for r in pages.collect()]
    asked = spark.createDataFrame([(k,) for k in keys] + [("none",), ("zzz",), ("",)], "key string")
    assert sorted(r.key for r in archive.lookup(asked).collect()) == sorted(keys)
    assert archive.lookup(asked.select(F.concat("key", F.lit("?")).alias("key"))).count() == 0
    assert archive.fetch(archive.lookup(asked)).count() == len(keys)


def test_url_keys():
    assert warc.url_key("https://blog.Site.example.com/en/7?x=1#top", 4) == "com,example,site,blog)/en/7?x=1 00000000000000000004"
    assert warc.url_key(None, 4).startswith("urn:x-page:4 ")


# -- pipeline --------------------------------------------------------------------------------------
def test_stages_take_effect(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    stages = dict(corpus_pipeline.STAGES)
    good = stages["quality_rules"](spark, docs, sf)
    judged = {r.doc_id for r in quality.op5_quality(spark, sf).where("kept").collect()}
    assert good.columns == columns and {r.doc_id for r in good.collect()} == judged
    single = stages["near_dedup"](spark, good, sf)
    groups = simhash.near_duplicates(good).collect()
    assert {r.doc_id for r in single.collect()} == {r.component_id for r in groups}
    stripped = stages["substring_dedup"](spark, single, sf)
    assert stripped.columns == columns and stripped.count() == single.count()
    removed = {r.doc_id: r.n_removed for r in suffix_dedup.substring_dedup(single).collect()}
    texts = {r.doc_id: r.text for r in single.collect()}
    assert all((r.text == texts[r.doc_id]) == (removed[r.doc_id] == 0) for r in stripped.collect())
    mixed = stages["mix_sources"](spark, stripped, sf)
    copies = Counter(r.doc_id for r in mixed.collect())
    sizes = {r.doc_id: r for r in mixing.mix(stripped).collect()}
    assert mixed.columns == columns and all(copies[d] * r.size == r.taken for d, r in sizes.items())
    encoded = stages["encode"](spark, mixed, sf)
    assert encoded.count() == mixed.count() and os.path.isdir(sf)


def test_stages_on_an_empty_table(spark):
    docs = spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, "")
    assert docs.count() == 0
