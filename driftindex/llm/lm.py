"""Log-bilinear language model with noise-contrastive training (operator 1).

Model. The next word's class is predicted from the two words before it: a context vector adds their classes' vectors,
each scaled by a vector of its position, and scores every class by a product with the class's vector plus a bias.
The ``CLASSES`` most frequent words are classes of their own; all other words share classes by a hash of
their last two bytes. The words of such a class that are in the *lexicon* are dealt into groups of about ``GROUP`` by a
hash; a group has its unigram share of the class, and within it the context vector is scored against the words'
vectors, a softmax again. Words beyond the lexicon have their smoothed unigram share of the class, and one share is
that of all words never seen; so the probabilities of all words, seen or not, add up to one.

The model grows with the corpus: the lexicon has ``PER_ROOT`` words for the cube root of the training tokens (40,000 at
5 million tokens, 0.1 million at 70 million, 6 million at 100 TB), the classes for the square root of the lexicon.
That law is also the bound of what travels with the tasks. Counts cover every word of every training document.

Training, in numpy: every training token is one example. Noise words are drawn from the unigram shares once for
a batch and shared by its tokens, so positive and noise scores are matrix products, of classes and of words; the
objective treats the model as normalised, so no sum over classes or words is needed. Documents are dealt by a hash
into shards of about ``SHARD`` tokens, whatever the partitioning of the table; each shard trains from the same start.
The classes' results are averaged by tokens, a word's by how often the shards have it, in a two-step tree. The
first round sees a hashed eighth of the documents and gives the start of the second, which sees all of them.

Scoring. With two context words, all class normalisers are one matrix product: exp of the first word's scores (with
biases) times exp of the second's, transposed. The normalisers of words are a matrix product for each group and batch.

Defined cases. Null text: empty, its only token is the end. Null doc_id: hashed as an empty text. No training rows:
N and V are 0, every token is unknown and counts 1 of 1. Repeated rows are scored each, and train each. Extra columns
are ignored.
"""

from __future__ import annotations

import math
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, functions as F

from .common import held_out, materialize, small_batches, text_bytes, trimmed, word_lists

CLASSES = 1024
PER_ROOT = 230
GROUP = 128
WIDTH = 16
#: Noise words of a batch, among the classes and among the words that share classes.
NOISE, INNER_NOISE = 64, 32
BATCH = 1024
RATE = 0.1
#: Training tokens of a shard, and the number of sums on the way to the driver.
SHARD = 4_000_000
SHARDS = 64
FLUSH = 400_000
#: The end of a text; no word is empty.
END = b""


def lexicon_size(tokens: int) -> int:
    return int(PER_ROOT * tokens ** (1 / 3)) + 1


def ending_classes(words: int) -> int:
    return max(1, int(1.6 * math.sqrt(words)))


def tokens(text: bytes) -> list[bytes]:
    words = text.lower().split()
    words.append(END)
    return words


# -- counts ----------------------------------------------------------------------------------------
def _tally(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    tally: Counter[bytes] = Counter()

    def flush():
        out = pa.RecordBatch.from_arrays([pa.array(list(tally), pa.binary()), pa.array(list(tally.values()), pa.int64())], names=["w", "n"])
        tally.clear()
        return out

    for batch in small_batches(batches, "body"):
        for body in batch.column("body").to_pylist():
            tally.update(tokens(body))
        if len(tally) > FLUSH:
            yield flush()
    if tally:
        yield flush()


def token_counts(docs: DataFrame, text: str = "text") -> DataFrame:
    """(w, n) over all rows; each task sends its own sums."""
    return docs.select(text_bytes(text).alias("body")).mapInArrow(_tally, "w binary, n long").groupBy("w").agg(F.sum("n").alias("n"))


def ending(word: bytes, endings: int) -> int:
    return zlib.crc32(word[-2:]) % endings


def ending_column(word: str, endings: int) -> Column:
    return (F.crc32(F.substring(word, -2, 2)) % endings).cast("int")


def most_frequent(counts: DataFrame, most: int) -> DataFrame:
    """The ``most`` most frequent words, ties by word.

    A histogram of the counts' logarithms gives a threshold first, so that few rows more than wanted are sorted.
    """
    step = F.floor(F.log2("n") * 8).cast("int")
    have, least = 0, 0
    for r in sorted(counts.groupBy(step.alias("s")).agg(F.count(F.lit(1)).alias("v")).collect(), reverse=True):
        have, least = have + r.v, r.s
        if have >= most:
            break
    return counts.where(step >= least).orderBy(F.desc("n"), "w").limit(most)


class Lexicon:
    """The most frequent words with counts; the first ``classes`` of them are classes of their own, the others lie group by group.

    ``by_ending``: (tokens, distinct words) of each ending over the whole vocabulary.
    """

    def __init__(self, words: list[tuple[bytes, int]], by_ending: np.ndarray, classes: int = CLASSES, group: int = GROUP):
        self.classes, self.endings = min(classes, len(words)), len(by_ending)
        own = [ending(w, self.endings) for w, _ in words[self.classes :]]
        parts = -(-np.bincount(np.array(own, np.int64), minlength=self.endings) // group)
        shared = sorted((e, zlib.crc32(w) % int(parts[e]), i) for i, (e, (w, _)) in enumerate(zip(own, words[self.classes :], strict=True), self.classes))
        order = [*range(self.classes), *(i for _, _, i in shared)]
        self.place = {words[i][0]: at for at, i in enumerate(order)}
        self.counts = np.array([words[i][1] for i in order], np.int64)
        self.ending = np.array([e for e, _, _ in shared], np.int64)
        new = [i for i, x in enumerate(shared) if not i or x[:2] != shared[i - 1][:2]]
        #: the words of group g among the shared ones: starts[g] to starts[g + 1]
        self.starts = np.array([*new, len(shared)], np.int64)
        self.group = np.repeat(np.arange(len(new)), np.diff(self.starts))
        #: words of each ending beyond the classes, each with one added, and one for all that was never seen
        self.others = by_ending.sum(1).astype(float) + 1
        for i in range(self.classes):
            self.others[ending(words[i][0], self.endings)] -= words[i][1] + 1.0
        #: what of that each group holds
        self.held = np.bincount(self.group, self.counts[self.classes :] + 1.0, len(new))
        self.size = self.classes + self.endings
        self.inner = len(self.ending)
        self.start = self.size

    def shares(self) -> np.ndarray:
        mass = np.concatenate([self.counts[: self.classes] + 1.0, self.others])
        return mass / mass.sum()

    def inner_shares(self) -> np.ndarray:
        mass = self.counts[self.classes :] + 1.0
        return mass / mass.sum()

    def classes_of(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(place in the lexicon or -1, class) of each token."""
        get = self.place.get
        place = np.fromiter((get(w, -1) for w in words), np.int64, len(words))
        classes = place.copy()
        known = place >= self.classes
        classes[known] = self.classes + self.ending[place[known] - self.classes]
        for i in np.flatnonzero(place < 0).tolist():
            classes[i] = self.classes + ending(words[i], self.endings)
        return place, classes


# -- the model -------------------------------------------------------------------------------------
class LogBilinear:
    """Parameters of the classes in one flat array (context vectors, class vectors, position scales, biases), and of
    the words that share classes in another: a vector and a bias a row."""

    def __init__(self, classes: int, width: int, shares: np.ndarray | None = None, flat: np.ndarray | None = None, inner: np.ndarray | None = None, seed: int = 1):
        self.classes, self.width = classes, width
        c, k = classes * width, classes
        size = (classes + 1) * width + c + 2 * width + k
        if flat is None:
            rng = np.random.default_rng(seed)
            flat = rng.normal(0, 0.1, size).astype(np.float32)
        self.flat = np.asarray(flat, np.float32).copy()
        self.inner = np.zeros((0, width + 1), np.float32) if inner is None else np.asarray(inner, np.float32).copy()
        at = (classes + 1) * width
        self.context = self.flat[:at].reshape(classes + 1, width)
        self.word = self.flat[at : at + c].reshape(classes, width)
        self.scale = self.flat[at + c : at + c + 2 * width].reshape(2, width)
        self.bias = self.flat[at + c + 2 * width :]
        self._tables: tuple | None = None
        if shares is not None:
            self.scale[:] = 1.0
            self.bias[:] = np.log(shares)

    @classmethod
    def begin(cls, lexicon: Lexicon, width: int = WIDTH) -> LogBilinear:
        inner = np.zeros((lexicon.inner, width + 1), np.float32)
        if lexicon.inner:
            inner[:, -1] = np.log(lexicon.inner_shares())
        return cls(lexicon.size, width, lexicon.shares(), inner=inner)

    def tables(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(scores by the last word, by the one before it, log normalisers): each indexed [context, class] or [last, before]."""
        if self._tables is None:
            one = (self.context * self.scale[0]) @ self.word.T + self.bias
            two = (self.context * self.scale[1]) @ self.word.T
            top1, top2 = one.max(1, keepdims=True), two.max(1, keepdims=True)
            total = np.exp(one - top1) @ np.exp(two - top2).T
            self._tables = one, two, np.log(total) + top1 + top2.T
        return self._tables

    def contexts(self, before: np.ndarray, last: np.ndarray) -> np.ndarray:
        return self.context[last] * self.scale[0] + self.context[before] * self.scale[1]

    def inside(self, lexicon: Lexicon, place: np.ndarray, classes: np.ndarray, before: np.ndarray, last: np.ndarray) -> np.ndarray:
        """Log probability of each token within its class; for tokens beyond the lexicon less the log of their count."""
        out = np.zeros(len(place))
        shared = classes >= lexicon.classes
        gone = shared & (place < 0)
        out[gone] = -np.log(lexicon.others[classes[gone] - lexicon.classes])
        rows = np.flatnonzero(shared & ~gone)
        rows = rows[np.argsort(place[rows], kind="stable")]
        vectors = self.contexts(before[rows], last[rows])
        groups = lexicon.group[place[rows] - lexicon.classes]
        cuts = np.flatnonzero(np.r_[True, groups[1:] != groups[:-1], True]) if len(rows) else np.zeros(1, int)
        for begin, stop in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
            g = groups[begin]
            share = math.log(lexicon.held[g] / lexicon.others[classes[rows[begin]] - lexicon.classes])
            words = self.inner[lexicon.starts[g] : lexicon.starts[g + 1]]
            for a in range(begin, stop, 2048):
                b = min(a + 2048, stop)
                score = vectors[a:b] @ words[:, :-1].T + words[:, -1]
                own = score[np.arange(b - a), place[rows[a:b]] - lexicon.classes - lexicon.starts[g]]
                top = score.max(1, keepdims=True)
                out[rows[a:b]] = own - (np.log(np.exp(score - top).sum(1)) + top[:, 0]) + share
        return out


def _row_sums(index: np.ndarray, change: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(rows, summed changes): changes of equal rows are added. Narrow numbers sort by radix."""
    narrow = index.astype(np.int16) if index.max() < 32768 else index
    order = np.argsort(narrow, kind="stable")
    ordered = narrow[order]
    first = np.flatnonzero(np.concatenate([[True], ordered[1:] != ordered[:-1]]))
    return ordered[first].astype(np.int64), np.add.reduceat(change[order], first, axis=0)


def _adagrad(target: np.ndarray, rows: np.ndarray, total: np.ndarray, memory: np.ndarray, rate: float) -> None:
    seen = memory[rows] + total * total
    memory[rows] = seen
    target[rows] += rate * total / np.sqrt(seen + 1e-6)


def _pulls(vector: np.ndarray, own: np.ndarray, own_bias: np.ndarray, noise: np.ndarray, noise_bias: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(changes of own rows and then of noise rows, each a vector and a bias; change of the contexts) of one contrast."""
    score = np.einsum("ij,ij->i", vector, own) + own_bias
    pull = 1 / (1 + np.exp(score))  # 1 - sigmoid; where the exponential overflows, 0
    push = 1 / (1 + np.exp(-(vector @ noise.T + noise_bias)))
    n = len(vector)
    rows = np.empty((n + len(noise), vector.shape[1] + 1), np.float32)
    rows[:n, :-1], rows[:n, -1] = pull[:, None] * vector, pull
    rows[n:, :-1], rows[n:, -1] = -(push.T @ vector), -push.sum(0)
    return rows, pull[:, None] * own - push @ noise


class Trainer:
    def __init__(self, model: LogBilinear, lexicon: Lexicon, seed: int, noise: int = NOISE, rate: float = RATE):
        self.model, self.rate, self.noise = model, rate, noise
        shares = lexicon.shares()
        self.log_noise = np.log(noise * shares).astype(np.float32)
        self.cumulative = np.cumsum(shares)
        self.rng = np.random.default_rng(seed)
        self.memory = LogBilinear(model.classes, model.width, flat=np.full(len(model.flat), 0.1, np.float32))
        self.seen = 0
        if lexicon.inner:
            shares = lexicon.inner_shares()
            self.inner_log_noise = np.log(INNER_NOISE * shares).astype(np.float32)
            self.inner_cumulative = np.cumsum(shares)
            self.inner_memory = np.full_like(model.inner, 0.1)
        self.times = np.zeros(lexicon.inner)

    def _drawn(self, cumulative: np.ndarray, noise: int) -> np.ndarray:
        return np.minimum(np.searchsorted(cumulative, self.rng.random(noise)), len(cumulative) - 1)

    def step(self, before: np.ndarray, last: np.ndarray, target: np.ndarray, inner: np.ndarray) -> None:
        """One batch; ``inner``: row of the token among the words that share classes, or -1."""
        m, memory, rate = self.model, self.memory, self.rate
        a, b = m.context[last], m.context[before]
        vector = a * m.scale[0] + b * m.scale[1]
        drawn = self._drawn(self.cumulative, self.noise)
        own, change = _pulls(vector, m.word[target], m.bias[target] - self.log_noise[target], m.word[drawn], m.bias[drawn] - self.log_noise[drawn])
        rows, total = _row_sums(np.concatenate([target, drawn]), own)
        at = np.flatnonzero(inner >= 0)
        if len(at):
            words, noise = inner[at], self._drawn(self.inner_cumulative, INNER_NOISE)
            x, y = m.inner[words], m.inner[noise]
            own, more = _pulls(vector[at], x[:, :-1], x[:, -1] - self.inner_log_noise[words], y[:, :-1], y[:, -1] - self.inner_log_noise[noise])
            change[at] += more
            inner_rows, inner_total = _row_sums(np.concatenate([words, noise]), own)
            _adagrad(m.inner, inner_rows, inner_total, self.inner_memory, rate)
        _adagrad(m.word, rows, total[:, :-1], memory.word, rate)
        _adagrad(m.bias, rows, total[:, -1], memory.bias, rate)
        scale = np.stack([(change * a).sum(0), (change * b).sum(0)])
        rows, total = _row_sums(np.concatenate([last, before]), np.concatenate([change * m.scale[0], change * m.scale[1]]))
        _adagrad(m.context, rows, total, memory.context, rate)
        memory.scale += scale * scale
        m.scale += rate * scale / np.sqrt(memory.scale + 1e-6)
        self.seen += len(target)


def _contexts(classes: np.ndarray, ends: np.ndarray, start: int) -> tuple[np.ndarray, np.ndarray]:
    """(class before the last, last class) of each token of texts laid end to end; ``ends``: past-the-end places."""
    last = np.empty_like(classes)
    before = np.empty_like(classes)
    last[1:], before[2:] = classes[:-1], classes[:-2]
    begins = np.r_[0, ends[:-1]]
    last[begins] = start
    before[begins] = start
    second = begins + 1
    before[second[second < ends]] = start
    return before, last


def _encoded(batch: pa.RecordBatch, lexicon: Lexicon) -> tuple[list[list[bytes]], np.ndarray, np.ndarray, np.ndarray]:
    docs = [tokens(b) for b in batch.column("body").to_pylist()]
    place, classes = lexicon.classes_of([w for d in docs for w in d])
    return docs, place, classes, np.cumsum([len(d) for d in docs])


_SUMS = "grp int, part long, tokens double, flat binary, times binary, inner binary"


def _sums_batch(rows: list[tuple]) -> pa.RecordBatch:
    types = (pa.int32(), pa.int64(), pa.float64(), pa.binary(), pa.binary(), pa.binary())
    return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=[f.split()[0] for f in _SUMS.split(", ")])


def _trained(batches: Iterator[pa.RecordBatch], lexicon, start) -> Iterator[pa.RecordBatch]:
    """One shard: the classes' parameters, and by group the changes of the words it has (others are at the start)."""
    words: Lexicon = lexicon.value
    part = TaskContext.get().partitionId()
    begin: LogBilinear = start.value
    model = LogBilinear(words.size, begin.width, flat=begin.flat, inner=begin.inner)
    trainer = Trainer(model, words, part)
    for batch in small_batches(batches, "body"):
        _, place, classes, ends = _encoded(batch, words)
        before, last = _contexts(classes, ends, words.start)  # the start is a context of its own, after the classes
        inner = np.maximum(place - words.classes, -1)
        trainer.times += np.bincount(inner[inner >= 0], minlength=words.inner)
        with np.errstate(over="ignore"):
            for i in range(0, len(classes), BATCH):
                trainer.step(before[i : i + BATCH], last[i : i + BATCH], classes[i : i + BATCH], inner[i : i + BATCH])
    if trainer.seen:
        yield _sums_batch([(part % SHARDS, part, float(trainer.seen), model.flat.tobytes(), None, None)])
        for grp in range(SHARDS):
            rows = np.flatnonzero(trainer.times[grp::SHARDS]) * SHARDS + grp
            if len(rows):
                times = np.zeros(len(rows), [("row", np.int32), ("n", np.float32)])
                times["row"], times["n"] = rows, trainer.times[rows]
                yield _sums_batch([(grp, part, 0.0, None, times.tobytes(), (model.inner[rows] - begin.inner[rows]).astype(np.float16).tobytes())])


def _summed(batches: Iterator[pa.RecordBatch], inner: int, width: int) -> Iterator[pa.RecordBatch]:
    """Weighted sums of a group's shards, which come in order; a group's word r is row r // SHARDS."""
    seen, flat = 0.0, None
    words: dict[int, tuple[np.ndarray, np.ndarray]] = {}
    for batch in batches:
        for r in batch.to_pylist():
            if r["flat"] is not None:
                own = np.frombuffer(r["flat"], np.float32) * r["tokens"]
                seen, flat = seen + r["tokens"], own.astype(float) if flat is None else flat + own
                continue
            rows = -(-inner // SHARDS)
            n, total = words.setdefault(r["grp"], (np.zeros(rows), np.zeros((rows, width + 1))))
            times = np.frombuffer(r["times"], [("row", np.int32), ("n", np.float32)])
            at = times["row"] // SHARDS
            n[at] += times["n"]
            total[at] += np.frombuffer(r["inner"], np.float16).reshape(-1, width + 1) * times["n"][:, None]
    if flat is not None:
        yield _sums_batch([(0, 0, seen, flat.tobytes(), None, None)])
    for grp, (n, total) in words.items():
        mean = (total / np.maximum(n, 1)[:, None]).astype(np.float32)
        yield _sums_batch([(grp, 0, 0.0, None, None, mean.tobytes())])


def train(docs: DataFrame, lexicon: Lexicon, tokens: int, *, doc_id: str = "doc_id", text: str = "text", width: int = WIDTH, warm: int = 8) -> LogBilinear:
    """Two rounds over the rows of ``docs``, which have so many ``tokens``; the driver gets one sum a group."""
    spark = docs.sparkSession
    model = LogBilinear.begin(lexicon, width)
    shared = spark.sparkContext.broadcast(lexicon)
    body, inner_rows = text_bytes(text), lexicon.inner
    rows = docs.select(F.xxhash64(F.col(doc_id).cast("string"), body).alias("deal"), body.alias("body"))
    for share in (warm, 1):
        part = rows.where(F.pmod("deal", F.lit(share)) == 0) if share > 1 else rows
        shards = max(1, -(-tokens // (share * SHARD)))
        dealt = part.repartition(shards, "deal").sortWithinPartitions("deal", "body").select("body")
        start = spark.sparkContext.broadcast(model)
        trained = dealt.mapInArrow(lambda b, start=start: trimmed(_trained(b, shared, start)), _SUMS)
        sums = trained.repartition(SHARDS, "grp").sortWithinPartitions("part").mapInArrow(lambda b: _summed(b, inner_rows, width), _SUMS).collect()
        flats = sorted(((r.tokens, bytes(r.flat)) for r in sums if r.flat is not None))
        if flats:
            inner = model.inner
            for r in sums:
                if r.inner is not None:
                    own = inner[r.grp :: SHARDS]
                    own += np.frombuffer(r.inner, np.float32).reshape(-1, width + 1)[: len(own)]
            model = LogBilinear(lexicon.size, width, flat=np.sum([np.frombuffer(f) for _, f in flats], axis=0) / sum(n for n, _ in flats), inner=inner)
    return model


# -- scoring ---------------------------------------------------------------------------------------
_PART = "rid long, doc_id long, held_out boolean, n_tokens long, n_known long, base double, score double, n_rare long, rare array<struct<w:binary,n:int>>"


def _scored(batches: Iterator[pa.RecordBatch], lexicon, model) -> Iterator[pa.RecordBatch]:
    words: Lexicon = lexicon.value
    net: LogBilinear = model.value
    one, two, norm = net.tables()
    logs = np.log10(words.counts + 1.0)
    rid = TaskContext.get().partitionId() << 40
    for batch in small_batches(batches, "body"):
        docs, place, classes, ends = _encoded(batch, words)
        before, last = _contexts(classes, ends, words.start)
        begins = np.r_[0, ends[:-1]]
        value = (one[last, classes] + two[before, classes] - norm[last, before]).astype(np.float64)
        value = (value + net.inside(words, place, classes, before, last)) / math.log(10)
        known = place >= 0
        own = np.zeros(len(place))
        own[known] = logs[place[known]]
        sums = [np.add.reduceat(x, begins) for x in (own, value, known.astype(np.int64))]
        rare = []
        for d, b, e in zip(docs, begins.tolist(), ends.tolist(), strict=True):
            gone = np.flatnonzero(~known[b:e])
            rare.append(Counter([d[i] for i in gone.tolist()]))
        n = ends - begins
        yield pa.RecordBatch.from_arrays(
            [pa.array(np.arange(rid, rid + len(n))), batch.column("doc_id"), batch.column("held_out"), pa.array(n), pa.array(sums[2]), pa.array(sums[0]), pa.array(sums[1]), pa.array(n - sums[2]), word_lists(rare, pa.binary())],
            names=["rid", "doc_id", "held_out", "n_tokens", "n_known", "base", "score", "n_rare", "rare"],
        )
        rid += len(n)


@dataclass
class Fitted:
    """Counts of all training words (w, n), their sum and number, the lexicon and the trained model."""

    counts: DataFrame
    tokens: int
    distinct: int
    lexicon: Lexicon
    model: LogBilinear


def fit(training: DataFrame, *, doc_id: str = "doc_id", text: str = "text") -> Fitted:
    counts = materialize(token_counts(training, text), "counts")
    total = counts.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.count(F.lit(1)).alias("v")).first()
    top = most_frequent(counts, lexicon_size(total.n)).collect()
    endings = ending_classes(len(top))
    by_ending = np.zeros((endings, 2))
    for r in counts.groupBy(ending_column("w", endings).alias("e")).agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("v")).collect():
        by_ending[r.e] = r.n, r.v
    lexicon = Lexicon([(bytes(r.w), r.n) for r in top], by_ending)
    return Fitted(counts, total.n, total.v, lexicon, train(training, lexicon, total.n, doc_id=doc_id, text=text))


def score(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", modulus: int = 7, remainder: int = 2) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score), a row per row of ``docs``."""
    return scored_by(docs, fit(docs.where(~held_out(doc_id, modulus, remainder)), doc_id=doc_id, text=text), doc_id=doc_id, text=text, modulus=modulus, remainder=remainder)


def scored_by(docs: DataFrame, fitted: Fitted, *, doc_id: str = "doc_id", text: str = "text", modulus: int = 7, remainder: int = 2) -> DataFrame:
    """As ``score``, by what was fitted before."""
    spark, counts = docs.sparkSession, fitted.counts
    shared, trained = spark.sparkContext.broadcast(fitted.lexicon), spark.sparkContext.broadcast(fitted.model)
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), held_out(doc_id, modulus, remainder).alias("held_out"), text_bytes(text).alias("body"))
    parts = materialize(rows.mapInArrow(lambda b: trimmed(_scored(b, shared, trained)), _PART), "scored")
    rare = parts.select("rid", F.explode("rare").alias("r")).select("rid", "r.w", F.col("r.n").alias("times"))
    found = rare.join(counts, "w").groupBy(F.col("rid").alias("found")).agg(F.sum("times").alias("more"), F.sum(F.col("times") * F.log10(F.col("n") + 1.0)).alias("logs"))
    joined = parts.drop("rare").join(found, parts["rid"] == found["found"], "left")
    logs = F.coalesce("logs", F.lit(0.0))
    unit = math.log10(fitted.tokens + fitted.distinct + 1)
    return joined.select(
        "doc_id", "held_out", "n_tokens", (F.col("n_known") + F.coalesce("more", F.lit(0))).alias("n_known"), F.lit(fitted.tokens).cast("long").alias("train_tokens"),
        (F.col("base") + logs - F.col("n_tokens") * unit).alias("base_score"), (F.col("score") + logs).alias("score"),
    )


def op1_lm(spark, sf_dir: str) -> DataFrame:
    return score(spark.read.parquet(f"{sf_dir}/documents.parquet"))
