"""Count-only Viterbi over a unigram vocabulary (operator 4).

The pieces and scores of a public vocabulary file are read as a unigram model. An Aho-Corasick automaton
enumerates every piece that ends at a position; dynamic programming over the positions carries only the
best score and the number of tokens on its path, so no lattice and no back pointers are kept.

Ties follow the tokenizer library: of equal scores the path whose last piece starts first (the longest) stays;
a character that is no piece itself costs the least score less ten and counts a token for each of its bytes.
No piece spans a word start or a newline (checked when the file is loaded), so texts fall into units there,
and a task works out each distinct unit once.

Defined cases. Null or empty text: no tokens, score 0. Repeated rows are returned each. Extra columns are
ignored. Very long texts: memory follows one text at a time.
"""

from __future__ import annotations

import re
import struct
from collections.abc import Iterator

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from .common import small_batches, text_bytes

#: The mark that stands for a blank and leads every text.
BLANK = "▁"
UNKNOWN_PENALTY = 10.0
CACHE = 800_000


def default_vocabulary_path() -> str:
    from driftindex import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def _fields(data: bytes) -> Iterator[tuple[int, bytes | int]]:
    """(number, value) of a protocol buffer message's fields, fixed ones as bytes."""
    at = 0

    def varint() -> int:
        nonlocal at
        value = shift = 0
        while True:
            b = data[at]
            at += 1
            value |= (b & 127) << shift
            shift += 7
            if b < 128:
                return value

    while at < len(data):
        tag = varint()
        kind = tag & 7
        if kind == 0:
            yield tag >> 3, varint()
            continue
        size = varint() if kind == 2 else {1: 8, 5: 4}[kind]
        yield tag >> 3, data[at : at + size]
        at += size


def read_pieces(file: bytes) -> list[tuple[str, float]]:
    """(piece, score) of a sentence piece model file, in id order."""
    out = []
    for number, value in _fields(file):
        if number == 1:
            piece = dict(_fields(value))
            out.append((piece[1].decode(), struct.unpack("<f", piece[2])[0] if 2 in piece else 0.0))
    return out


class UnigramCounter:
    def __init__(self, pieces: list[tuple[str, float]], unknown: int = 0):
        self.unknown = pieces[unknown][0]
        self.cost = min(s for _, s in pieces) - UNKNOWN_PENALTY
        if any(BLANK in p.lstrip(BLANK) or "\n" in p for p, _ in pieces):
            raise ValueError("a piece spans a word start or a newline")
        self.single = {p for p, _ in pieces if len(p) == 1}
        self.automaton = ahocorasick.Automaton()
        for p, s in pieces:
            if p:
                self.automaton.add_word(p, (len(p), s))
        self.automaton.make_automaton()
        self._units = re.compile(f"{BLANK}+[^{BLANK}]*|[^{BLANK}]+")
        self.led: dict[str, tuple[int, float]] = {}
        self.bare: dict[str, tuple[int, float]] = {}

    def unit(self, text: str) -> tuple[int, float]:
        """(tokens, score) of the best path of one unit."""
        n = len(text)
        best = [0.0] + [None] * n
        count = [0] * (n + 1)
        done = 0  # positions up to here have met the unknown rule

        for end, (size, score) in self.automaton.iter(text):
            while done < end:  # no piece has this single character: close the positions before
                self._unknown(text, best, count, done)
                done += 1
            start = end + 1 - size
            value = best[start] + score
            if best[end + 1] is None or value > best[end + 1]:
                best[end + 1], count[end + 1] = value, count[start] + 1
        while done < n:
            self._unknown(text, best, count, done)
            done += 1
        return count[n], best[n]

    def _unknown(self, text: str, best: list, count: list, at: int) -> None:
        c = text[at]
        if c not in self.single:
            value = best[at] + self.cost
            if best[at + 1] is None or value > best[at + 1]:
                best[at + 1], count[at + 1] = value, count[at] + len(c.encode())

    def _fused(self, text: str) -> tuple[int, float]:
        """The same with the path kept: the unknown piece spelled out merges with unknown characters beside it."""
        n = len(text)
        best: list = [(0.0, None, False)] + [None] * n
        ends: list[list[tuple[int, float]]] = [[] for _ in range(n + 1)]
        for end, (size, score) in self.automaton.iter(text):
            ends[end + 1].append((end + 1 - size, score))
        for end in range(1, n + 1):
            for start, score in ends[end]:
                value = best[start][0] + score
                if best[end] is None or value > best[end][0]:
                    best[end] = (value, start, text[start:end] == self.unknown)
            if text[end - 1] not in self.single:
                value = best[end - 1][0] + self.cost
                if best[end] is None or value > best[end][0]:
                    best[end] = (value, end - 1, True)
        tokens, at, run = 0, n, n
        while at:
            _, start, unknown = best[at]
            if not unknown:
                tokens += self._run(text[at:run]) + 1
                run = start
            at = start
        return tokens + self._run(text[:run]), best[n][0]

    def _run(self, text: str) -> int:
        return 0 if not text else 1 if text == self.unknown else len(text.encode())

    def text(self, text: str) -> tuple[int, float]:
        """(tokens, score) of a whole text."""
        if not text:
            return 0, 0.0
        if self.unknown in text:  # it may merge across units
            return self._fused(BLANK + text.replace(" ", BLANK))
        if len(self.led) + len(self.bare) > CACHE:
            self.led.clear()
            self.bare.clear()
        tokens, score = 0, 0.0
        led, bare = self.led, self.bare
        first = True
        for line in text.split("\n"):
            if not first:
                tokens += 1
                score += self.cost
            if "  " in line or BLANK in line or line[-1:] == " " or (line[:1] == " "):
                units = self._units.findall((BLANK if first else "") + line.replace(" ", BLANK))
                for u in units:
                    if u not in bare:
                        bare[u] = self.unit(u)
                    tokens += bare[u][0]
                    score += bare[u][1]
            else:
                words = line.split(" ")
                if not first:
                    head = words.pop(0)
                    if head:
                        if head not in bare:
                            bare[head] = self.unit(head)
                        tokens += bare[head][0]
                        score += bare[head][1]
                for w in set(words).difference(led):
                    led[w] = self.unit(BLANK + w)
                for n, s in map(led.__getitem__, words):
                    tokens += n
                    score += s
            first = False
        return tokens, score


_loaded: dict[int, UnigramCounter] = {}


def _counted(batches: Iterator[pa.RecordBatch], file: bytes) -> Iterator[pa.RecordBatch]:
    key = hash(file)
    if key not in _loaded:
        _loaded.clear()
        _loaded[key] = UnigramCounter(read_pieces(file))
    counter = _loaded[key]
    for batch in small_batches(batches, "body"):
        found = [counter.text(b.decode("utf-8", "replace")) for b in batch.column("body").to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([n for n, _ in found], pa.int64()), pa.array([s for _, s in found], pa.float64())], names=["doc_id", "n_tokens", "score"])
    counter.led.clear()
    counter.bare.clear()


def count_tokens(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", vocabulary: str | None = None) -> DataFrame:
    """(doc_id, n_tokens, score), a row per row of ``docs``. No shuffle; the vocabulary file is broadcast (bounded)."""
    with open(vocabulary or default_vocabulary_path(), "rb") as f:
        shared = docs.sparkSession.sparkContext.broadcast(f.read())
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), text_bytes(text).alias("body"))
    return rows.mapInArrow(lambda b: _counted(b, shared.value), "doc_id long, n_tokens long, score double")


def op4_token_counts(spark, sf_dir: str) -> DataFrame:
    return count_tokens(spark.read.parquet(f"{sf_dir}/documents.parquet"))
