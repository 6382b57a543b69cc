"""BPE encoding and decoding by a prefix-sharing trie traversal (operator 2).

The tokenizer is the public word-ending BPE: NFC, lower case, a split into contractions, letter runs,
single digits and symbol runs, bytes as symbols, the last symbol of each piece marked as an ending.

Method. All distinct pieces of a batch form a trie, laid out as their sorted order. A depth-first walk
keeps, for every node on the path, the *last token* of the encoding of the node's prefix. That token
is enough: the encoding of a prefix is the encoding of a shorter prefix plus one token, and the one
token that fits is the one whose cut against the shorter prefix's last token no merge would cross.
A prefix shared by many pieces is therefore encoded once. Whole encodings follow by stepping back.

Defined cases. Null text: the empty text (no tokens). A text with the two special strings yields their
ids. Repeated rows give repeated rows. Extra columns are ignored by the digest form.
Memory is bounded by one batch of text and ``CACHE`` distinct words per task.
"""

from __future__ import annotations

import hashlib
import json
import os
import re
import unicodedata
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, functions as F

from .common import small_batches, text_bytes, trim

#: Distinct words whose encodings a task keeps; beyond it the store is emptied, never the work.
CACHE = 800_000
#: Pairs of tokens whose cut is remembered.
CUTS = 300_000
DIGEST_SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def default_tokenizer_path() -> str:
    from driftindex import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def byte_alphabet() -> dict[str, int]:
    """The printable stand-in of each byte, as byte-level vocabularies write it."""
    shown = [*range(ord("!"), ord("~") + 1), *range(ord("¡"), ord("¬") + 1), *range(ord("®"), ord("ÿ") + 1)]
    table = {chr(b): b for b in shown}
    hidden = (b for b in range(256) if b not in set(shown))
    return table | {chr(256 + i): b for i, b in enumerate(hidden)}


class WordBPE:
    """Vocabulary and merge tables; ``encode``/``decode`` of texts and batches of pieces."""

    ENDING = "</w>"

    def __init__(self, file: bytes | str):
        spec = json.loads(file)
        vocab, merges = spec["model"]["vocab"], spec["model"]["merges"]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.token = {i: t for t, i in vocab.items()} | {i: t for t, i in self.special.items()}
        to_byte = byte_alphabet()
        self.inner: dict[bytes, int] = {}
        self.final: dict[bytes, int] = {}
        self.size: dict[int, int] = {}
        for text, i in vocab.items():
            ending = text.endswith(self.ENDING) and len(text) > len(self.ENDING)
            raw = bytes(to_byte[c] for c in (text[: -len(self.ENDING)] if ending else text))
            (self.final if ending else self.inner)[raw] = i
            self.size[i] = len(raw)
        self.atoms = len(vocab) - len(merges)
        self.parts: list[tuple[int, int]] = [(-1, -1)] * self.atoms
        self.merged: dict[int, int] = {}
        for rank, pair in enumerate(merges):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            made = vocab[a + b]
            if made != self.atoms + rank:
                raise ValueError("merged tokens must be numbered by rank")
            self.parts.append((vocab[a], vocab[b]))
            self.merged[vocab[a] << 20 | vocab[b]] = made
        self._drop_unreachable()
        self.longest = max(self.size.values())
        self._cuts: dict[int, bool] = {}
        self._specials = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self._pieces = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|\p{L}+|\p{N}|[^\s\p{L}\p{N}]+")

    # -- the cut test -----------------------------------------------------------------------------
    def _holds(self, a: int, b: int, until: int) -> bool:
        """Whether no merge joins a and b across their border before the merge numbered ``until``.

        Undoes the latest merge on either side of the border and looks at the pair that faced each
        other then. Of two merges by one rule the left one comes first.
        """
        merged, parts, atoms = self.merged, self.parts, self.atoms
        while True:
            joined = merged.get(a << 20 | b)
            if joined is not None and joined < until:
                return False
            if a > b:
                if a < atoms:
                    return True
                until, a = a, parts[a][1]
            else:
                if b < atoms:
                    return True
                until, b = b + 1, parts[b][0]

    def cut(self, a: int, b: int) -> bool:
        """Whether the tokens a, b stay neighbours when their joined bytes are encoded."""
        key = a << 20 | b
        found = self._cuts.get(key)
        if found is None:
            if len(self._cuts) > CUTS:
                self._cuts.clear()
            found = self._cuts[key] = self._holds(a, b, 1 << 40)
        return found

    def _drop_unreachable(self) -> None:
        """Tokens whose own bytes are encoded otherwise never occur in an encoding."""
        whole = [True] * self.atoms
        for t in range(self.atoms, len(self.parts)):
            a, b = self.parts[t]
            whole.append(whole[a] and whole[b] and self._holds(a, b, t))
        self.inner = {k: v for k, v in self.inner.items() if whole[v]}
        self.final = {k: v for k, v in self.final.items() if whole[v]}

    # -- the traversal ----------------------------------------------------------------------------
    def encode_pieces(self, pieces: Iterable[bytes]) -> dict[bytes, list[int]]:
        """Token ids of each distinct non-empty piece, by one depth-first walk of their trie."""
        inner, final, cut, size, longest = self.inner, self.final, self.cut, self.size, self.longest
        last: list[int] = [0]  # last[i]: last token of the path's prefix of length i
        known, before = 0, b""
        out: dict[bytes, list[int]] = {}
        for piece in sorted(set(pieces)):
            n = len(piece)
            shared, most = 0, min(known, n - 1)
            while shared < most and piece[shared] == before[shared]:
                shared += 1
            del last[shared + 1 :]
            for i in range(shared + 1, n):
                for start in range(max(0, i - longest), i):
                    t = inner.get(piece[start:i])
                    if t is not None and (not start or cut(last[start], t)):
                        last.append(t)
                        break
            known, before = n - 1, piece
            for start in range(max(0, n - longest), n):
                t = final.get(piece[start:])
                if t is not None and (not start or cut(last[start], t)):
                    break
            ids, at = [t], start
            while at:
                ids.append(last[at])
                at -= size[last[at]]
            ids.reverse()
            out[piece] = ids
        return out

    # -- texts ------------------------------------------------------------------------------------
    def split(self, text: str) -> list[str | int]:
        """The text's normalised words (white space never lies inside a piece); a special string stands as its id.

        Special strings are found in the text as it is: a word that looks like one after lower-casing is a word.
        """
        if "<|" in text and self._specials:
            out: list[str | int] = []
            for i, part in enumerate(self._specials.split(text)):
                out += [self.special[part]] if i % 2 else self._words(part)
            return out
        return self._words(text)

    @staticmethod
    def _words(text: str) -> list[str]:
        if not text.isascii():
            text = unicodedata.normalize("NFC", text)
            text = "".join(map(str.lower, text)) if "Σ" in text else text.lower()
        else:
            text = text.lower()
        if re.search("[\x1c-\x1f]", text):  # white space for str.split, but not for the tokenizer
            return regex.findall(r"[^\p{White_Space}]+", text)
        return text.split()

    def pieces(self, word: str) -> list[bytes]:
        return [word.encode()] if word.isalpha() else [p.encode() for p in self._pieces.findall(word)]

    def encode_words(self, words: Iterable[str | int]) -> dict[str | int, list[int]]:
        """Token ids of each word or special id as ``split`` gives them."""
        parts = {w: self.pieces(w) for w in words if isinstance(w, str)}
        ids = self.encode_pieces(p for ps in parts.values() for p in ps)
        out: dict[str | int, list[int]] = {w: ids[ps[0]] if len(ps) == 1 else [t for p in ps for t in ids[p]] for w, ps in parts.items()}
        out |= {w: [w] for w in words if isinstance(w, int)}
        return out

    def encode(self, text: str) -> list[int]:
        words = self.split(text)
        ids = self.encode_words(set(words))
        return [t for w in words for t in ids[w]]

    def decode(self, ids: Iterable[int]) -> str:
        """The tokens' strings with a blank between: this tokenizer has no decoder of its own."""
        return " ".join([self.token[i] for i in ids])


_loaded: dict[bytes, WordBPE] = {}


def _tokenizer(file: bytes) -> WordBPE:
    """One instance for each worker process and file."""
    key = hashlib.sha256(file).digest()
    if key not in _loaded:
        _loaded.clear()
        _loaded[key] = WordBPE(file)
    return _loaded[key]


def _encoded(batches: Iterator[pa.RecordBatch], file: bytes, keep: bool, cache: int = CACHE) -> Iterator[pa.RecordBatch]:
    bpe = _tokenizer(file)
    ids_of: dict[str | int, bytes] = {}
    text_of: dict[str | int, bytes] = {}
    for batch in small_batches(batches, "body"):
        docs = [bpe.split(b.decode("utf-8", "replace")) for b in batch.column("body").to_pylist()]
        fresh = set().union(*docs).difference(ids_of)
        if len(ids_of) + len(fresh) > cache:
            ids_of.clear()
            text_of.clear()
            fresh = set().union(*docs)
        for w, ids in bpe.encode_words(fresh).items():
            ids_of[w] = np.asarray(ids, dtype="<u4").tobytes()
            text_of[w] = bpe.decode(ids).encode()
        coded = [b"".join(map(ids_of.__getitem__, words)) for words in docs]
        shown = [b" ".join(map(text_of.__getitem__, words)) for words in docs]
        columns = {
            "doc_id": batch.column("doc_id"),
            "n_tokens": pa.array([len(c) // 4 for c in coded], pa.int64()),
            "ids_sha256": pa.array([hashlib.sha256(c).hexdigest() for c in coded]),
            "decoded_sha256": pa.array([hashlib.sha256(s).hexdigest() for s in shown]),
        }
        if keep:
            columns["ids"] = pa.array([np.frombuffer(c, "<u4").astype(np.int32) for c in coded], pa.list_(pa.int32()))
            columns["decoded"] = pa.array([s.decode() for s in shown])
        yield pa.RecordBatch.from_pydict(columns)
    del ids_of, text_of
    docs = coded = shown = columns = None
    trim()


def encode_documents(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", tokenizer: str | None = None, keep: bool = False, cache: int = CACHE) -> DataFrame:
    """One row per row of ``docs``: token count, digests of ids and decoded text; with ``keep`` also both themselves.

    No shuffle: each task encodes the distinct words it meets, and remembers ``cache`` of them (memory against time). The vocabulary file (bounded, under 2 MB)
    travels with the task.
    """
    with open(tokenizer or default_tokenizer_path(), "rb") as f:
        file = f.read()
    shared = docs.sparkSession.sparkContext.broadcast(file)
    schema = DIGEST_SCHEMA + (", ids array<int>, decoded string" if keep else "")
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), text_bytes(text).alias("body"))
    return rows.mapInArrow(lambda batches: _encoded(batches, shared.value, keep, cache), schema)


def decode_ids(df: DataFrame, *, ids: str = "ids", out: str = "decoded", tokenizer: str | None = None) -> DataFrame:
    """Adds the decoded text of an id array; null ids give null."""
    with open(tokenizer or default_tokenizer_path(), "rb") as f:
        shared = df.sparkSession.sparkContext.broadcast(f.read())

    @F.pandas_udf("string")
    def decoded(column):
        bpe = _tokenizer(shared.value)
        return column.map(lambda row: None if row is None else bpe.decode(row))

    return df.withColumn(out, decoded(F.col(ids)))


def op2_bpe(spark, sf_dir: str) -> DataFrame:
    return encode_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))
