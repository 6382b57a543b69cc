import math
import zlib
from collections import Counter

import numpy as np
import pytest

from driftindex.llm import lm


def test_lm_base_is_exact_and_beaten(spark, sf):
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    counts = Counter(w for d, t in texts.items() if zlib.crc32(str(d).encode()) % 7 != 2 for w in lm.tokens(t.encode()))
    n, v = sum(counts.values()), len(counts)
    held = [0.0, 0.0]
    for r in lm.op1_lm(spark, sf).collect():
        tokens = lm.tokens(texts[r.doc_id].encode())
        assert math.isclose(r.base_score, sum(math.log10((counts[w] + 1) / (n + v + 1)) for w in tokens), rel_tol=1e-9)
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(tokens), sum(w in counts for w in tokens), n)
        if r.held_out:
            held[0] += r.base_score
            held[1] += r.score
    assert held[1] > held[0]


def test_most_frequent_words(spark):
    rows = [(f"w{i}".encode(), 1 + i * i % 97) for i in range(400)]
    got = lm.most_frequent(spark.createDataFrame(rows, "w binary, n long"), 50).collect()
    assert [(bytes(r.w), r.n) for r in got] == sorted(rows, key=lambda x: (-x[1], x[0]))[:50]
    assert lm.most_frequent(spark.createDataFrame([], "w binary, n long"), 5).count() == 0


def small_lexicon(classes=3, endings=8):
    counts = Counter({b"a": 9, b"b": 8, b"": 7})
    counts.update({f"{x}{y}".encode(): 1 + (i % 5) for i, (x, y) in enumerate((x, y) for x in "klmnop" for y in ("ed", "ing", "s"))})
    by_ending = np.zeros((endings, 2))
    for w, n in counts.items():
        by_ending[lm.ending(w, endings)] += n, 1
    return counts, lm.Lexicon(counts.most_common(15), by_ending, classes=classes, group=2)


def trained(lexicon, steps=30):
    model = lm.LogBilinear.begin(lexicon, 4)
    trainer = lm.Trainer(model, lexicon, 1, noise=8)
    words = [b"a", b"ked", b"", b"b", b"king", b"zzz"] * 40
    place, classes = lexicon.classes_of(words)
    before, last = np.r_[lexicon.start, lexicon.start, classes[:-2]], np.r_[lexicon.start, classes[:-1]]
    for _ in range(steps):
        trainer.step(before, last, classes, np.maximum(place - lexicon.classes, -1))
    return model


def probabilities(counts, lexicon, model, before, last):
    """Of every word of the vocabulary, and of all that was never seen, by class."""
    words = list(counts)
    place, classes = lexicon.classes_of(words)
    one, two, norm = model.tables()
    b, c = np.full(len(words), before), np.full(len(words), last)
    p = one[last, classes] + two[before, classes] - norm[last, before] + model.inside(lexicon, place, classes, b, c)
    p = np.exp(p) * [counts[w] + 1 if at < 0 else 1 for w, at in zip(words, place.tolist(), strict=True)]
    ends = np.exp(one[last, lexicon.classes :] + two[before, lexicon.classes :] - norm[last, before])
    return dict(zip(words, p.tolist(), strict=True)), float((ends / lexicon.others).sum())


@pytest.mark.parametrize("classes", [0, 3, 15])
def test_lm_is_normalised(classes):
    counts, lexicon = small_lexicon(classes)
    model = trained(lexicon)
    for before, last in ((0, 0), (lexicon.start, 1), (2, lexicon.start)):
        words, unseen = probabilities(counts, lexicon, model, before, last)
        assert math.isclose(sum(words.values()) + unseen, 1, rel_tol=1e-4)


def test_training_learns_words_within_their_classes():
    counts, lexicon = small_lexicon(3)
    often = probabilities(counts, lexicon, trained(lexicon, 150), *lexicon.classes_of([b"", b"b"])[1])[0]
    assert often[b"king"] > 3 * max(p for w, p in often.items() if w.endswith(b"ing") and w != b"king")


def test_lexicon_lies_group_by_group():
    counts, lexicon = small_lexicon(3)
    for w, at in lexicon.place.items():
        assert lexicon.counts[at] == counts[w]
        if at >= 3:
            g = lexicon.group[at - 3]
            assert lexicon.starts[g] <= at - 3 < lexicon.starts[g + 1] and lexicon.ending[at - 3] == lm.ending(w, lexicon.endings)
    assert len(lexicon.held) > len(set(lexicon.ending.tolist()))
    for e in range(lexicon.endings):
        own = [n + 1 for w, n in counts.items() if lexicon.place.get(w, 9) >= 3 and lm.ending(w, lexicon.endings) == e]
        assert math.isclose(sum(own) + 1, lexicon.others[e])
        assert lexicon.held[np.unique(lexicon.group[lexicon.ending == e])].sum() < lexicon.others[e]


def test_the_lexicon_grows_with_the_corpus():
    sizes = [lm.lexicon_size(n) for n in (0, 10**6, 10**9, 10**12)]
    assert sizes == sorted(sizes) and sizes[3] > 50 * sizes[1] and lm.ending_classes(sizes[3]) > lm.ending_classes(sizes[1])


def test_scores_equal_a_plain_walk(spark, sf, monkeypatch):
    """Every document's score again, token by token, from the fitted parameters."""
    monkeypatch.setattr(lm, "PER_ROOT", 20)  # words within and beyond the lexicon
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    fitted = lm.fit(docs.where(~lm.held_out("doc_id", 7, 2)))
    counts = Counter({bytes(r.w): r.n for r in fitted.counts.collect()})
    words, model = fitted.lexicon, fitted.model
    assert len(words.place) < len(counts)
    one, two, norm = model.tables()
    texts = {r.doc_id: r.text for r in docs.collect()}
    rows = sorted(lm.scored_by(docs, fitted).collect(), key=lambda r: r.n_tokens)[:60]
    for r in rows:
        total, before, last = 0.0, words.start, words.start
        for w in lm.tokens(texts[r.doc_id].encode()):
            at = words.place.get(w, -1)
            c = at if 0 <= at < words.classes else words.classes + lm.ending(w, words.endings)
            total += float(one[last, c] + two[before, c] - norm[last, before])
            if c >= words.classes:
                e = c - words.classes
                if at < 0:
                    total += math.log((counts[w] + 1) / words.others[e])
                else:
                    h = model.context[last] * model.scale[0] + model.context[before] * model.scale[1]
                    g = words.group[at - words.classes]
                    s = model.inner[words.starts[g] : words.starts[g + 1]] @ np.r_[h, 1.0]
                    total += s[at - words.classes - words.starts[g]] - np.log(np.exp(s).sum()) + math.log(words.held[g] / words.others[e])
            before, last = last, c
        assert math.isclose(r.score, total / math.log(10), rel_tol=1e-4), r


def test_the_model_does_not_depend_on_partitions(spark, sf, monkeypatch):
    monkeypatch.setattr(lm, "SHARD", 20_000)
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    a, b = ({r.doc_id: r.score for r in lm.score(docs.repartition(n)).collect()} for n in (2, 7))
    assert all(math.isclose(a[i], b[i], rel_tol=1e-6) for i in a)


def test_lm_edge_rows(frame):
    docs = frame([(1, None, 1.0), (2, "Some words", 1.0), (2, "Some words", 1.0), (None, "", 1.0)], "doc_id long, text string, score double")
    got = lm.score(docs).collect()
    assert sorted(r.n_tokens for r in got) == [1, 1, 3, 3]
    assert lm.score(frame([])).count() == 0
    alone = lm.score(frame([(i, "x y") for i in range(50) if zlib.crc32(str(i).encode()) % 7 == 2])).collect()
    assert all(r.train_tokens == 0 and r.n_known == 0 and r.base_score == 0.0 for r in alone)
