import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from driftindex.llm import language


class Brute:
    """The method in plain Python: word counts, n-gram counts over all words, backoff word by word."""

    def __init__(self, rows, grams=language.GRAMS):
        self.counts = [defaultdict(Counter) for _ in range(grams + 1)]
        for text, lang in rows:
            for w in language.words_of(text or ""):
                self.counts[0][lang][w] += 1
                for k in range(1, grams + 1):
                    self.counts[k][lang].update(language.grams_of(w, k))
        self.langs = sorted(lang for lang, c in self.counts[0].items() if c)

    def log(self, k, x):
        return np.array([np.log((self.counts[k][lang][x] + 0.5) / (self.counts[k][lang].total() + 1)) for lang in self.langs])

    def known(self, k, x):
        return any(x in self.counts[k][lang] for lang in self.langs)

    def word(self, w):
        if self.known(0, w):
            return self.log(0, w)
        for k in range(len(self.counts) - 1, 0, -1):
            grams = language.grams_of(w, k)
            good = [g for g in grams if self.known(k, g)]
            if good and 2 * len(good) >= len(grams):
                return np.mean([self.log(k, g) for g in good], axis=0)
        return np.zeros(len(self.langs))

    def text(self, text):
        words = language.words_of(text or "")
        if not self.langs or not any(c.isalpha() for w in words for c in w):
            return "und", 0.0
        cache = {w: self.word(w) for w in set(words)}
        mean = np.round(sum(cache[w] for w in words) / len(words), 9)
        return self.langs[int(mean.argmax())], 1 / np.exp(mean - mean.max()).sum()


def test_predictions_equal_brute_force_on_a_table(spark, sf):
    docs = {r.doc_id: r for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    brute = Brute([(r.text, r.lang) for d, r in docs.items() if zlib.crc32(str(d).encode()) % 3 != 1 and r.lang is not None])
    rows = language.op10_language(spark, sf).collect()
    assert len(rows) == len(docs)
    for r in rows:
        lang, share = brute.text(docs[r.doc_id].text)
        assert r.lang_pred == lang and r.score == pytest.approx(share, abs=1e-7)


TEXTS = [
    ("one word two words", "x"), ("ein wort zwei wörter", "y"), ("one ein", "x"), (None, "x"), ("", "y"), ("12 !?", "y"), ("漢字 かな", "z"), ("no language", None),
    ("abcabcabd worter wordz", "y"), ("a", "z"), ("l" * 3000, "z"),
]
ASKED = ["unseen wort", "漢", "字", "qqq", "xyzzy plugh", "l" * 5000, "wordsword", "½ ² ٣", "b", "Σίσυφος", None, "", "one one one ein", "wörterbuch zweites"]


@pytest.mark.parametrize("cells", [0, 6, 400_000])
def test_no_result_depends_on_the_words_that_travel(frame, cells):
    model = language.train(frame(TEXTS, "text string, lang string"))
    brute = Brute([t for t in TEXTS if t[1] is not None])
    assert model.langs == brute.langs
    asked = frame(list(enumerate(ASKED)))
    got = {r.doc_id: r for r in language.identify(asked, model, cells=cells).collect()}
    for i, text in enumerate(ASKED):
        lang, share = brute.text(text)
        assert got[i].lang_pred == lang and got[i].score == pytest.approx(share, abs=1e-7), text


def test_backoff_goes_to_shorter_grams(frame):
    model = language.train(frame([("abcd " * 5, "x"), ("wxyz " * 5, "y")], "text string, lang string"))
    known, near, far = (language.identify(frame([(0, t)]), model).first() for t in ("abcd", "abce", "qq"))
    assert known.lang_pred == near.lang_pred == far.lang_pred == "x" and known.score > 0.5 and near.score > 0.5 and far.score == 0.5


def test_language_edge_rows(frame):
    schema = "doc_id long, text string, lang string, words int, rid string"
    docs = frame([(1, None, "a", 1, "r"), (2, "123 !?", "a", 1, "r"), (3, "some words", "a", 1, "r"), (3, "some words", "a", 1, "r"), (4, "andere wörter", "b", 1, None), (None, "some", None, 1, "r"), (6, "½ ² ٣", None, 1, "r")], schema)
    model = language.train(docs)
    rows = language.identify(docs, model).collect()
    got = {r.doc_id: r for r in rows}
    assert len(rows) == 7
    assert (got[1].lang_pred, got[2].lang_pred, got[6].lang_pred, got[1].score) == ("und", "und", "und", 0.0)
    assert (got[3].lang_pred, got[4].lang_pred, got[None].lang_pred) == ("a", "b", "a")
    assert language.identify(docs, language.train(docs.where("false"))).first().lang_pred == "und"
    assert language.identify(docs.where("false"), model).count() == 0


def test_ties_go_to_the_first_language(frame):
    model = language.train(frame([("same words", "b"), ("same words", "a")], "text string, lang string"))
    got = language.identify(frame([(1, "same"), (2, "other")]), model).collect()
    assert {(r.lang_pred, r.score) for r in got} == {("a", 0.5)}
