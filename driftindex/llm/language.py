"""Language identification with word-first backoff (operator 10).

Training counts words by language over all training documents, and character n-grams of 1 to ``GRAMS`` letters over
all those words by frequency, word borders marked. A known word scores its smoothed log frequency in every language.
An unseen word backs off: it is scored by its n-grams of the greatest length of which at least half are known (the mean
of the known ones), then the next shorter, down to single characters. A document's score for a language is the
mean over its words; the result's score is the softmax share of the best language over the mean scores.

No count is left out and no table of the vocabulary is held in memory: with c counted of T, a smoothed log frequency
is log(0.5 / (T + 1)) + log(2c + 1), so a language that lacks a word adds nothing but a constant, and the counts
themselves are the sparse table of scores. The most frequent words travel with the tasks (``CELLS`` bounds them); a
document's other words meet their counts by a join, and those that no training document has meet the
n-grams', length by length. Which words travel changes no result.

Defined cases. Null text or no letter: ``und`` with score 0. Null languages are no training rows. Nothing to
learn from: ``und`` with score 0. A word without any known character scores 0 in all languages. Means are compared to
nine places; ties go to the language that sorts first. Repeated rows are returned each. Extra columns are ignored.
Every task holds a number for each language, so labels are taken to be thousands at most.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, functions as F

from .common import held_out, materialize, small_batches, text_bytes, trimmed, word_lists
from .lm import most_frequent

GRAMS = 4
#: Words times languages that travel with the tasks.
CELLS = 400_000
FLUSH = 300_000
_LETTERS = re.compile(r"[^\W\d_]+")


def words_of(text: str) -> list[str]:
    """Runs of letters, lower case."""
    return _LETTERS.findall(text.lower())


# -- counts ----------------------------------------------------------------------------------------
def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Partial (lang, word, n); the tally is emptied into the output when it is long."""
    tally: dict[str, Counter] = {}
    for batch in small_batches(batches, "body"):
        for lang, body in zip(batch.column("lang").to_pylist(), batch.column("body").to_pylist(), strict=True):
            tally.setdefault(lang, Counter()).update(words_of(body.decode("utf-8", "replace")))
        if sum(map(len, tally.values())) > FLUSH:
            yield from _flushed(tally, "word")
    yield from _flushed(tally, "word")


def _flushed(tally: dict[str, Counter], name: str) -> Iterator[pa.RecordBatch]:
    for lang, counts in tally.items():
        yield pa.RecordBatch.from_pydict({"lang": pa.array([lang] * len(counts), pa.string()), name: pa.array(list(counts), pa.string()), "n": pa.array(list(counts.values()), pa.int64())})
    tally.clear()


def grams_of(word: str, k: int) -> list[str]:
    marked = f" {word} "
    return [marked[i : i + k] for i in range(len(marked) - k + 1)]


def _gram_counted(batches: Iterator[pa.RecordBatch], grams: int) -> Iterator[pa.RecordBatch]:
    tally: dict[str, Counter] = {}
    for batch in batches:
        held = 0
        for lang, word, n in zip(*(batch.column(c).to_pylist() for c in ("lang", "word", "n")), strict=True):
            counts = tally.setdefault(lang, Counter())
            for k in range(1, grams + 1):
                for g in grams_of(word, k):
                    counts[g] += n
            held += len(word)
            if held > 500_000:
                held = 0
                if sum(map(len, tally.values())) > FLUSH:
                    yield from _flushed(tally, "gram")
    yield from _flushed(tally, "gram")


def word_counts(docs: DataFrame, text: str, lang: str) -> DataFrame:
    rows = docs.where(F.col(lang).isNotNull()).select(F.col(lang).alias("lang"), text_bytes(text).alias("body"))
    return rows.mapInArrow(_counted, "lang string, word string, n long").groupBy("lang", "word").agg(F.sum("n").alias("n"))


@dataclass
class Model:
    """``words`` (lang, word, n), ``grams`` (gram, lang, n), and what each language has in all: of words (row 0) and of k-grams (row k)."""

    langs: list[str]
    totals: np.ndarray
    words: DataFrame
    grams: DataFrame

    @property
    def base(self) -> np.ndarray:
        """Log frequency of what a language has never seen, by row of ``totals``."""
        return np.log(0.5 / (self.totals + 1))


def train(docs: DataFrame, *, text: str = "text", lang: str = "lang", grams: int = GRAMS) -> Model:
    """Counts over all rows; the driver gets a few sums a language."""
    words = materialize(word_counts(docs, text, lang), "words")
    size = F.char_length("word").cast("long")
    each = [F.sum(F.col("n") * F.greatest(size + 3 - k, F.lit(0))) for k in range(1, grams + 1)]
    rows = sorted(words.groupBy("lang").agg(F.sum("n"), *each).collect(), key=lambda r: r.lang)
    counted = words.mapInArrow(lambda b: _gram_counted(b, grams), "lang string, gram string, n long").groupBy("gram", "lang").agg(F.sum("n").alias("n"))
    totals = np.array([r[1:] for r in rows], float).reshape(len(rows), grams + 1).T
    return Model([r.lang for r in rows], totals, words, materialize(counted, "grams"))


# -- scores ----------------------------------------------------------------------------------------
def _met(batches: Iterator[pa.RecordBatch], shared, size: int) -> Iterator[pa.RecordBatch]:
    """What the words that travel add to each document, and its other words with their counts."""
    place, gains = shared.value
    rid = TaskContext.get().partitionId() << 40
    for batch in small_batches(batches, "body"):
        numbers, letters, known, sums, rare = [], [], [], [], []
        for body in batch.column("body").to_pylist():
            words = words_of(body.decode("utf-8", "replace"))
            at = np.fromiter((place.get(w, -1) for w in words), np.int64, len(words))
            gone = np.flatnonzero(at < 0).tolist()
            numbers.append(len(words))
            # runs may hold number signs that are no letters
            letters.append(any(map(str.isalpha, words)) or any(map(str.isalpha, "".join(words))))
            known.append(len(words) - len(gone))
            sums.append(gains[at[at >= 0]].sum(0) if size else [])
            rare.append(Counter([words[i] for i in gone]))
        rids = np.arange(rid, rid + len(numbers))
        rid += len(numbers)
        yield pa.RecordBatch.from_arrays(
            [pa.array(rids), batch.column("doc_id"), batch.column("held_out"), pa.array(numbers, pa.int64()), pa.array(letters, pa.bool_()), pa.array(known, pa.int64()), pa.array(sums, pa.list_(pa.float64())), word_lists(rare, pa.string())],
            names=["rid", "doc_id", "held_out", "words", "letter", "known", "sums", "rare"],
        )


def _spelled(batches: Iterator[pa.RecordBatch], k: int) -> Iterator[pa.RecordBatch]:
    """(wid, gram) of all k-grams of each word; words go by number, so that a very long one is not repeated."""
    for batch in small_batches(batches, "word", 200_000):
        found = [grams_of(word, k) for word in batch.column("word").to_pylist()]
        wids = np.repeat(batch.column("wid").to_numpy(), [len(f) for f in found])
        yield pa.RecordBatch.from_arrays([pa.array(wids), pa.array([g for f in found for g in f], pa.string())], names=["wid", "gram"])


_GAIN = "array<struct<i:int,d:double>>"


def _backed_off(open_: DataFrame, model: Model, place: Column) -> DataFrame:
    """(word, gains) of unseen words (wid, word): by each length of n-grams in turn; a gain of place -1 - k counts the length."""
    words, out = open_.select("wid", "word"), None
    for k in range(len(model.totals) - 1, 0, -1):
        gains = model.grams.where(F.char_length("gram") == k).groupBy("gram").agg(F.collect_list(F.struct(place.alias("i"), F.log(2.0 * F.col("n") + 1).alias("d"))).alias("gains"))
        hits = open_.mapInArrow(lambda b, k=k: _spelled(b, k), "wid long, gram string").join(gains, "gram")
        one = F.array(F.struct(F.lit(-1).alias("i"), F.lit(1.0).alias("d")))
        sums = hits.select("wid", F.explode(F.concat("gains", one)).alias("g")).groupBy("wid", "g.i").agg(F.sum("g.d").alias("d"))
        whole = sums.groupBy("wid").agg(F.collect_list(F.struct("i", "d")).alias("all"), F.max(F.when(F.col("i") == -1, F.col("d"))).alias("hits"))
        good = whole.join(open_.select("wid", F.char_length("word").alias("size")), "wid").where(2 * F.col("hits") >= F.col("size") + 3 - k)
        mean = F.transform(F.filter("all", lambda g: g["i"] >= 0), lambda g: F.struct(g["i"].alias("i"), (g["d"] / F.col("hits")).alias("d")))
        solved = materialize(good.select("wid", F.concat(mean, F.array(F.struct(F.lit(-1 - k).alias("i"), F.lit(1.0).alias("d")))).cast(_GAIN).alias("gains")), f"solved{k}")
        out = solved if out is None else out.unionByName(solved)
        open_ = materialize(open_.join(solved.select("wid"), "wid", "left_anti"), "open")
        if open_.isEmpty():
            break
    return words.join(out, "wid").select("word", "gains")


def _judged(batches: Iterator[pa.RecordBatch], langs: list[str], base: np.ndarray) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        names, shares = [], []
        for words, letter, known, sums, more in zip(*(batch.column(c).to_pylist() for c in ("words", "letter", "known", "sums", "more")), strict=True):
            if not langs or not letter:
                names.append("und")
                shares.append(0.0)
                continue
            total = np.array(sums) + known * base[0]
            for g in more or ():
                if g["i"] >= 0:
                    total[g["i"]] += g["d"]
                else:
                    total += g["d"] * base[-1 - g["i"]]
            mean = np.round(total / words, 9)
            best = int(mean.argmax())
            names.append(langs[best])
            shares.append(1.0 / float(np.exp(mean - mean[best]).sum()))
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), pa.array(names, pa.string()), pa.array(shares, pa.float64())], names=["doc_id", "held_out", "lang_pred", "score"])


def identify(docs: DataFrame, model: Model, *, doc_id: str = "doc_id", text: str = "text", cells: int = CELLS) -> DataFrame:
    """(doc_id, held_out, lang_pred, score), a row per row of ``docs``; only the text is looked at."""
    spark, langs = docs.sparkSession, model.langs
    at = {lang: i for i, lang in enumerate(langs)}
    most = cells // max(len(langs), 1)
    lexicon: dict[str, int] = {}
    gains = np.zeros((0, len(langs)))
    if langs and most:
        top = most_frequent(materialize(model.words.groupBy(F.col("word").alias("w")).agg(F.sum("n").alias("n")), "by_word"), most)
        rows = model.words.join(F.broadcast(top.select(F.col("w").alias("word"))), "word", "left_semi").collect()
        for r in rows:
            lexicon.setdefault(r.word, len(lexicon))
        gains = np.zeros((len(lexicon), len(langs)))
        for r in rows:
            gains[lexicon[r.word], at[r.lang]] = np.log(2.0 * r.n + 1)
    shared = spark.sparkContext.broadcast((lexicon, gains))
    place = F.array_position(F.array(*map(F.lit, langs)), F.col("lang")).cast("int") - 1 if langs else None
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), held_out(doc_id, 3, 1).alias("held_out"), text_bytes(text).alias("body"))
    schema = "rid long, doc_id long, held_out boolean, words long, letter boolean, known long, sums array<double>, rare array<struct<w:string,n:int>>"
    size, base = len(langs), model.base
    met = rows.mapInArrow(lambda b: trimmed(_met(b, shared, size)), schema)
    if langs:
        met = materialize(met, "met")
        rare = met.select("rid", F.explode("rare").alias("r")).select("rid", F.col("r.w").alias("word"), F.col("r.n").alias("times"))
        asked = rare.select("word").distinct()
        # a known word's gains, and one that counts it as known (place -1)
        own = F.struct(place.alias("i"), F.log(2.0 * F.col("n") + 1).alias("d"))
        counted = model.words.join(asked, "word").groupBy("word").agg(F.collect_list(own).alias("gains"))
        seen = materialize(counted.select("word", F.concat("gains", F.array(F.struct(F.lit(-1).alias("i"), F.lit(1.0).alias("d")))).cast(_GAIN).alias("gains")), "seen")
        unseen = materialize(asked.join(seen.select("word"), "word", "left_anti").withColumn("wid", F.monotonically_increasing_id()), "unseen")
        scores = seen if unseen.isEmpty() else seen.unionByName(_backed_off(unseen, model, place))
        added = rare.join(scores, "word").select("rid", "times", F.explode("gains").alias("g")).groupBy("rid", "g.i").agg(F.sum(F.col("times") * F.col("g.d")).alias("d"))
        more = added.groupBy(F.col("rid").alias("of")).agg(F.sort_array(F.collect_list(F.struct("i", "d"))).alias("more"))
        met = met.drop("rare").join(more, met["rid"] == more["of"], "left")
    else:
        met = met.withColumn("more", F.lit(None).cast(_GAIN))
    return met.select("doc_id", "held_out", "words", "letter", "known", "sums", "more").mapInArrow(lambda b: _judged(b, langs, base), "doc_id long, held_out boolean, lang_pred string, score double")


def op10_language(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return identify(docs, train(docs.where(~held_out("doc_id", 3, 1))))
