import hashlib
import random
from collections import Counter

import numpy as np
import pytest
import xxhash

from driftindex.llm import components, merkle, simhash, suffix_dedup


# -- suffix dedup ----------------------------------------------------------------------------------
def brute_strip(texts, window):
    seen = Counter(t[i : i + window] for t in texts for i in range(len(t) - window + 1))
    out = []
    for t in texts:
        gone = np.zeros(len(t) + 1, bool)
        for i in range(len(t) - window + 1):
            if seen[t[i : i + window]] > 1:
                gone[i : i + window] = True
        gone = gone[: len(t)]
        kept = bytes(np.frombuffer(t, np.uint8)[~gone])
        out.append((len(t), int(gone.sum()), int((np.diff(np.r_[0, gone.astype(int)]) == 1).sum()), hashlib.sha256(kept).hexdigest()))
    return out


def some_texts(n, seed, alphabet):
    rnd = random.Random(seed)
    pool = ["".join(rnd.choice(alphabet) for _ in range(rnd.randint(5, 80))) for _ in range(12)]
    out = ["", "a" * 300, "ab" * 150, None]
    for _ in range(n):
        text = "".join(rnd.choice(pool) if rnd.random() < 0.6 else "".join(rnd.choice(alphabet) for _ in range(rnd.randint(1, 30))) for _ in range(rnd.randint(0, 8)))
        if text and rnd.random() < 0.3:
            i = rnd.randrange(len(text))
            text = text[:i] + rnd.choice(alphabet) + text[i + 1 :]
        out.append(text)
    return out + out[5:8]


@pytest.mark.parametrize(("seed", "alphabet", "window", "gram"), [(1, "abcdef ghé", 20, 8), (2, "ab", 24, 8), (3, "abcdefghijklmnop", 40, 16)])
def test_strip_equals_brute_force(frame, seed, alphabet, window, gram):
    texts = some_texts(80, seed, alphabet)
    got = suffix_dedup.substring_dedup(frame(list(enumerate(texts))), window=window, gram=gram).collect()
    assert [tuple(r)[1:] for r in sorted(got)] == brute_strip([(t or "").encode() for t in texts], window)


def test_strip_on_a_table(spark, sf):
    rows = sorted((r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect())
    got = sorted(suffix_dedup.op8_suffix_dedup(spark, sf).collect())
    assert [tuple(r)[1:] for r in got] == brute_strip([t.encode() for _, t in rows], 200)


def test_texts_longer_than_a_segment(frame, monkeypatch):
    rnd = random.Random(8)
    body = "".join(rnd.choice("abcdefgh") for _ in range(600_000))
    texts = [body, "x" + body[100:400] + "y", "".join(rnd.choice("ijkl") for _ in range(500))]
    got = sorted(suffix_dedup.substring_dedup(frame(list(enumerate(texts)))).collect())
    assert [r.n_removed for r in got] == [300, 300, 0] and got[0].n_bytes == 600_000


def test_orders_are_suffix_orders():
    rnd = random.Random(5)
    for _ in range(100):
        strings = list({bytes(rnd.choice(b"ab\0") for _ in range(rnd.randint(0, 30))) for _ in range(rnd.randint(1, 40))})
        assert [strings[i] for i in suffix_dedup.blind_trie_order(strings)] == sorted(strings)
        deep = list(dict.fromkeys(b"x" * rnd.choice([0, 47, 48, 49, 60]) + s for s in strings))
        assert [deep[i] for i in suffix_dedup.deep_shallow_order(deep)] == sorted(deep)


def test_strip_keeps_columns_and_characters(frame):
    part = "é" * 150
    rows = [(1, "a" + part + "b", 3, 152, None), (2, part + "ü", 3, 151, None), (3, None, 3, None, None)]
    got = {r.doc_id: r for r in suffix_dedup.strip_repeats(frame(rows, "doc_id long, text string, k int, n_chars long, spans string")).collect()}
    assert got[1].asDict() == {"doc_id": 1, "text": "ab", "k": 3, "n_chars": 2, "spans": None}
    assert got[2].text == "ü" and got[3].text is None


def test_strip_empty(frame):
    assert suffix_dedup.substring_dedup(frame([])).count() == 0


# -- simhash ---------------------------------------------------------------------------------------
def brute_print(text):
    words = text.encode().lower().split()
    grams = [b" ".join(words[i : i + 3]) for i in range(len(words) - 2)] if len(words) >= 3 else [b" ".join(words)] if words else []
    hashes = [xxhash.xxh64_intdigest(g, seed=42) for g in grams]
    return sum(1 << b for b in range(64) if sum(h >> b & 1 for h in hashes) * 2 > len(hashes))


def brute_groups(prints):
    root = {p: p for p in prints.values()}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    values = sorted(root)
    for i, a in enumerate(values):
        for b in values[i + 1 :]:
            if (a ^ b).bit_count() <= 2:
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    least = {}
    for d, p in prints.items():
        least[find(p)] = min(least.get(find(p), d), d)
    return {d: least[find(p)] for d, p in prints.items()}


def test_simhash_on_a_table(spark, sf):
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    got = simhash.op6_simhash(spark, sf).collect()
    prints = {d: brute_print(t) for d, t in texts.items()}
    assert {r.doc_id: int(r.fingerprint, 16) for r in got} == prints
    assert {r.doc_id: r.component_id for r in got} == brute_groups(prints)


@pytest.mark.parametrize(("short", "long"), [(64, 1 << 20), (8, 100), (2, 4)])
def test_long_posting_lists_lose_no_link(spark, short, long):
    rng = np.random.default_rng(0)
    prints = {}
    for base in rng.integers(0, 2**62, 3).tolist():
        for _ in range(150):
            prints[len(prints)] = base ^ sum(1 << int(b) for b in rng.choice(63, rng.integers(0, 4), replace=False))
    df = spark.createDataFrame(list(prints.items()), "doc_id long, fp long")
    got = {r.fp: r.component_id for r in simhash.group(df, short, long).collect()}
    assert {d: got[p] for d, p in prints.items()} == brute_groups(prints)


def test_simhash_edge_rows(frame):
    rows = [(5, None, 1), (4, "", 1), (3, "a b c d", 1), (2, "A b C d", 1), (2, "A b C d", 1), (None, "q", 1)]
    got = simhash.near_duplicates(frame(rows, "doc_id long, text string, fp int")).collect()
    assert sorted((str(r.doc_id), str(r.component_id)) for r in got) == [("2", "2"), ("2", "2"), ("3", "2"), ("4", "4"), ("5", "4"), ("None", "None")]
    assert {r.fingerprint for r in got if r.doc_id in (4, 5)} == {"0" * 16}
    kept = simhash.keep_one(frame(rows, "doc_id long, text string, fp int")).collect()
    assert sorted((str(r.doc_id), r.fp) for r in kept) == [("2", 1), ("4", 1), ("None", 1)]
    assert simhash.near_duplicates(frame([])).count() == 0


def test_components_of_a_chain(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 200), (200, 300)], "a long, b long")
    got = {r.node: r.root for r in components.components(links).collect()}
    assert got == {**dict.fromkeys(range(41), 0), 100: 100, 200: 100, 300: 100}


# -- merkle ----------------------------------------------------------------------------------------
@pytest.mark.parametrize("ranges", [1, 7, 300])
def test_merkle_neighbours(spark, sf, ranges):
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(120)
    rows = sorted(((r.doc_id, r.text) for r in docs.collect()), reverse=True)
    got = {r.doc_id: r for r in merkle.compare_neighbours(docs, ranges=ranges).collect()}
    assert len(got) == len(rows)
    for (i, text), (_, following) in zip(rows, rows[1:] + rows[:1], strict=True):
        half = len(text) // 2
        edited = text[: len(text) - half] + following[:half]
        a, b, c = (merkle.Tree(t.encode()) for t in (text, edited, following))
        r = got[i]
        assert r.n_chars == len(text) and r.edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
        assert (r.fingerprint, r.edited_fingerprint) == (a.fingerprint, b.fingerprint)
        assert (r.near_edited, r.near_next) == (a.likeness(b), a.likeness(c))


def brute_leaves(text):
    return Counter(p for line in text.split(b"\n") for p in merkle.passages(line))


def test_the_walk_finds_all_common_leaves():
    rnd = random.Random(8)
    for _ in range(300):
        a, b = ("".join(rnd.choice(["a ", "b ", "c. ", "\n", "\n\n"]) for _ in range(rnd.randint(0, 60))).encode() for _ in range(2))
        x, y = merkle.Tree(a), merkle.Tree(b)
        p, q = brute_leaves(a), brute_leaves(b)
        both = sum((p & q).values())
        assert x.size == sum(p.values()) and (x.root == y.root or len(x.differing(y)) == x.size - both)
        most = max(x.size, y.size)
        assert x.likeness(y) == y.likeness(x) == (1.0 if a == b or not most else both / most)
    c, d = merkle.Tree(b"One two three.\nFour five six.\n\nSeven eight nine."), merkle.Tree(b"One two three.\nFour five ten.\n\nSeven eight nine.")
    assert c.differing(d) == [(0, 1, 0)]


def test_one_id_for_many_rows(frame):
    rows = [(5, f"text {i}") for i in range(40)] + [(None, "none")] * 30
    got = merkle.compare_neighbours(frame(rows), ranges=8).collect()
    assert sorted(r.fingerprint for r in got) == sorted(merkle.Tree(t.encode()).fingerprint for _, t in rows)
    assert sum(r.doc_id is None and r.near_next == 1.0 for r in got) == 29


def test_merkle_roots_and_edits():
    text = b"One two. Three four five six seven.\nSecond line here.\n\nNew section starts. It ends."
    a, b = merkle.Tree(text), merkle.Tree(text.replace(b"ends", b"stops"))
    assert a.root != b.root and a.first_edit(b) == [1, 0, 1] and a.first_edit(a) is None
    assert 0 < a.likeness(b) < 1 and a.likeness(a) == 1 and merkle.Tree(b"").likeness(a) == 0
    assert merkle.Tree(b"a  b").root != merkle.Tree(b"a b").root


def test_merkle_edge_rows(frame):
    rows = [(3, None, "s"), (2, "alpha beta", "s"), (2, "alpha beta", "s"), (None, "gamma", "s")]
    got = merkle.compare_neighbours(frame(rows, "doc_id long, text string, part string")).collect()
    assert sorted((str(r.doc_id), r.n_chars) for r in got) == [("2", 10), ("2", 10), ("3", 0), ("None", 5)]
    assert merkle.compare_neighbours(frame([])).count() == 0
    alone = merkle.compare_neighbours(frame([(7, "ab")])).collect()[0]
    assert (alone.near_next, alone.edited_sha256) == (1.0, hashlib.sha256(b"aa").hexdigest())
