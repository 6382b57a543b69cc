"""Document fingerprints as Merkle trees over sections, paragraphs and passages (operator 3).

A text splits into sections at blank lines, a section into paragraphs at line ends, a paragraph into passages of
at most ``PASSAGE`` words, which end early after a full stop, question or exclamation mark (a single word joins what follows). Passages are
the leaves; a node's digest covers its kind and its children's digests in order. Equal roots mean equal
texts (the root also covers the exact bytes). Differing branches locate an edit: trees are compared top down,
and only below nodes that differ.

The likeness of two trees is the share of leaf digests they have in common, counted as often as both have
them, over the leaves of the larger one: 1 for equal texts, and robust to text that moves. It comes from a walk from
the roots: branches with an equal digest on the other side count whole, and only the others are opened; what is left
open at the leaves are the places of the edits.

Documents are range-sorted by id, so a task streams through its range and compares each document with the one before;
the first and last document of each range meet in a second, small pass. What the driver holds is one number a range.

Defined cases. Null text: the empty text; two empty texts are alike (1), an empty and another one are not (0).
Next document: descending doc_id, of equal ids by a hash of the text; null ids come last. After the last comes the first,
so a lone document is its own next one. Repeated rows count as documents. Extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, functions as F

from .common import materialize, small_batches, trimmed

PASSAGE = 4
#: Bytes of paragraphs whose digests a task keeps: an edited text shares most of its own with its parents. Digests take about
#: thrice as much again; a paragraph of more than an eighth of this is not kept.
MEMO = 4_000_000
DIGEST = 16

SCHEMA = (
    "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, "
    "n_leaves long, n_differing long, first_edit array<int>"
)


def _digest(kind: bytes, children: list[bytes]) -> bytes:
    return hashlib.blake2b(b"".join(children), digest_size=DIGEST, person=kind).digest()


def passages(paragraph: bytes) -> list[bytes]:
    words = paragraph.split()
    ends = [i for i, w in enumerate(words, 1) if w.endswith((b".", b"?", b"!"))]
    out: list[bytes] = []
    start = 0
    for end in [*ends, len(words)]:
        if end - start == 1 and end < len(words):
            continue  # a single word joins what follows
        out += [b" ".join(words[i : min(i + PASSAGE, end)]) for i in range(start, end, PASSAGE)]
        start = end
    return out


def _paragraph(line: bytes) -> tuple[bytes, list[bytes]] | None:
    digest = hashlib.blake2b
    found = [digest(p, digest_size=DIGEST).digest() for p in passages(line)]
    return (_digest(b"paragraph", found), found) if found else None


def _unmatched(own: list[tuple], far: list[tuple]) -> tuple[list[tuple], list]:
    """What a level leaves open: (place, children) of own branches and children of far ones without an equal digest."""
    waiting = Counter(d for d, _ in far)
    left = []
    for at, d, kids in own:
        if waiting[d]:
            waiting[d] -= 1
        else:
            left.append((at, kids))
    open_ = []
    for d, kids in far:
        if waiting[d]:
            waiting[d] -= 1
            open_.append(kids)
    return left, open_


class Memo(dict):
    """Digests of paragraphs by their text, at most about ``MEMO`` bytes of it."""

    held = 0

    def paragraph(self, line: bytes) -> tuple[bytes, list[bytes]] | None:
        if line in self:
            return self[line]
        found = _paragraph(line)
        if len(line) <= MEMO // 8:
            if self.held > MEMO:
                self.clear()
                self.held = 0
            self[line] = found
            self.held += len(line) + 100
        return found


class Tree:
    """root, sections [(digest, [(digest, [leaf digests])])] and the leaves of one text."""

    __slots__ = ("root", "sections", "size")

    def __init__(self, text: bytes, memo: Memo | None = None):
        memo = Memo() if memo is None else memo
        self.sections: list[tuple[bytes, list[tuple[bytes, list[bytes]]]]] = []
        self.size = 0
        section: list[tuple[bytes, list[bytes]]] = []

        def close() -> None:
            if section:
                self.sections.append((_digest(b"section", [d for d, _ in section]), section.copy()))
                section.clear()

        for line in text.split(b"\n"):
            if (paragraph := memo.paragraph(line)) is None:
                close()
                continue
            section.append(paragraph)
            self.size += len(paragraph[1])
        close()
        # blanks inside a passage are not in its words, so the root also covers the bytes themselves
        self.root = _digest(b"document", [d for d, _ in self.sections] + [hashlib.blake2b(text, digest_size=DIGEST).digest()])

    @property
    def fingerprint(self) -> str:
        return self.root.hex()

    def differing(self, other: Tree) -> list[tuple[int, int, int]]:
        """(section, paragraph, passage) of each leaf that has no equal one, of its own, in the other tree."""
        if self.root == other.root:
            return []
        own, far = _unmatched([((i,), d, kids) for i, (d, kids) in enumerate(self.sections)], [(d, kids) for d, kids in other.sections])
        own, far = _unmatched([((*at, i), d, kids) for at, kids in own for i, (d, kids) in enumerate(kids)], [x for kids in far for x in kids])
        own, _ = _unmatched([((*at, i), d, None) for at, kids in own for i, d in enumerate(kids)], [(d, None) for kids in far for d in kids])
        return [at for at, _ in own]

    def likeness(self, other: Tree, differing: int | None = None) -> float:
        """Share of common leaves; ``differing``: how many of this tree's leaves the other lacks, if known."""
        if self.root == other.root:
            return 1.0
        most = max(self.size, other.size)
        if not most:
            return 1.0
        return (self.size - (len(self.differing(other)) if differing is None else differing)) / most

    def first_edit(self, other: Tree) -> list[int] | None:
        """Section, paragraph and passage (from 0) where two trees first differ; None if they are equal."""
        if self.root == other.root:
            return None
        way: list[int] = []
        a, b = self.sections, other.sections
        for _ in range(2):
            i = next((i for i, (x, y) in enumerate(zip(a, b, strict=False)) if x[0] != y[0]), min(len(a), len(b)))
            way.append(i)
            if i >= len(a) or i >= len(b):
                return way
            a, b = a[i][1], b[i][1]
        return [*way, next((i for i, (x, y) in enumerate(zip(a, b, strict=False)) if x != y), min(len(a), len(b)))]


_NAMES = [f.split()[0] for f in SCHEMA.split(", ")]
_TYPES = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64(), pa.int64(), pa.int64(), pa.list_(pa.int32()))
#: kind 0: a compared document; 1 and 2: the first and the last document of a range.
_RANGED = SCHEMA + ", kind int, part int, body binary"


def _compare(doc_id: int | None, text: bytes, tree: Tree, following: bytes, next_tree: Tree, memo: Memo) -> tuple:
    chars, coming = text.decode("utf-8", "replace"), following.decode("utf-8", "replace")
    half = len(chars) // 2
    edited = (chars[: len(chars) - half] + coming[:half]).encode()
    changed = Tree(edited, memo)
    n = len(tree.differing(changed))
    return (doc_id, len(chars), hashlib.sha256(edited).hexdigest(), tree.fingerprint, changed.fingerprint, tree.likeness(changed, n), tree.likeness(next_tree), tree.size, n, tree.first_edit(changed))


def _batch(rows: list[tuple], more: tuple = (), more_names: tuple = ()) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True)) or [()] * (len(_NAMES) + len(more))
    return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(columns, (*_TYPES, *more), strict=True)], names=[*_NAMES, *more_names])


def _compared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A range in order: each document against the one that follows it; first and last are passed on."""
    part = TaskContext.get().partitionId()
    memo = Memo()
    before: tuple | None = None
    none = (None,) * (len(_NAMES) - 1)

    def emit(rows: list[tuple]) -> pa.RecordBatch:
        return _batch(rows, (pa.int32(), pa.int32(), pa.binary()), ("kind", "part", "body"))

    for batch in small_batches(batches, "body"):
        rows = []
        for doc_id, text in zip(batch.column("doc_id").to_pylist(), batch.column("body").to_pylist(), strict=True):
            tree = Tree(text, memo)
            rows.append((doc_id, *none, 1, part, text) if before is None else (*_compare(*before, text, tree, memo), 0, part, None))
            before = (doc_id, text, tree)
        yield emit(rows)
    if before is not None:
        yield emit([(before[0], *none, 2, part, before[1])])


def _bridged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The last documents of ranges against the first ones of the next."""
    for batch in small_batches(batches, "body"):
        rows = []
        for doc_id, text, following in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "body", "following")), strict=True):
            memo = Memo()
            rows.append(_compare(doc_id, text, Tree(text, memo), following, Tree(following, memo), memo))
        yield _batch(rows)


def compare_neighbours(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", ranges: int | None = None) -> DataFrame:
    """Fingerprints of every text and of its edited form, with likenesses; a row per row of ``docs``.

    Texts are shuffled once, into ``ranges`` ranges of ids (the session's number unless given); equal ids, null ones too,
    are cut by a hash of the text and the row's number, so no id makes a range of its own.
    """
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.coalesce(F.col(text), F.lit("")).cast("binary").alias("body"), F.monotonically_increasing_id().alias("row"))
    order = [F.col("doc_id").desc_nulls_last(), F.xxhash64("body"), F.col("row")]
    ranged = rows.repartitionByRange(*([ranges] if ranges else []), *order).sortWithinPartitions(*order).select("doc_id", "body")
    found = materialize(ranged.mapInArrow(lambda batches: trimmed(_compared(batches)), _RANGED), "compared")
    heads, tails = found.where("kind = 1"), found.where("kind = 2")
    parts = sorted(r.part for r in heads.select("part").collect())
    follows = docs.sparkSession.createDataFrame(list(zip(parts, parts[1:] + parts[:1], strict=True)), "part int, after int")
    first = heads.select(F.col("part").alias("after"), F.col("body").alias("following"))
    edges = tails.select("doc_id", "body", "part").join(F.broadcast(follows), "part").join(first, "after").select("doc_id", "body", "following")
    return found.where("kind = 0").select(*_NAMES).unionByName(edges.mapInArrow(lambda batches: trimmed(_bridged(batches)), SCHEMA))


def op3_merkle(spark, sf_dir: str) -> DataFrame:
    return compare_neighbours(spark.read.parquet(f"{sf_dir}/documents.parquet"))
