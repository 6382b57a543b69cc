"""SimHash near-duplicates through an inverted index on positional bytes (operator 6).

A document's fingerprint has 64 bits, one for each bit that is set in over half of the XXH64 hashes of its
word shingles. Two fingerprints within ``DISTANCE`` bits differ in at most that many of their 8 bytes, so
they share at least ``8 - DISTANCE`` positional bytes: the guaranteed minimum. With two bits, two of the four
byte pairs are free of differences, so the index posts each distinct fingerprint under the six combinations
of two byte pairs (four positional bytes each). Postings of one key are tallied pair by pair on shared
positional bytes, pairs below the minimum go, and the others are verified by the Hamming distance.

Long posting lists are never paired off. Up to ``LONG`` fingerprints they are linked in one task by sorting
them once for each two free bits (fingerprints that agree elsewhere are neighbours then); beyond that the
same sort is spread over the cluster by exploding the masks. Both are exact, and both keep only links that
span the groups. Equal texts share one fingerprint and enter the index once.

Defined cases. Null or empty text: fingerprint zero, linked like any other. Fewer words than a shingle: the
whole sequence is the shingle. Null doc_id: takes part, never the smallest unless it is alone (then null).
Repeated rows are returned each. Extra columns are ignored (``keep_one`` and ``keep_first`` carry them).
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, functions as F

from . import near_copies
from .common import free_name, made, materialize, release, small_batches, text_bytes, trimmed
from .components import components

DISTANCE = 2
SHORT = 64
LONG = 1 << 20
_BITS = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1).astype(np.int64)
_BLOCKS = list(combinations(range(4), 2))


def fingerprint(text: bytes, shingle: int = 3) -> int:
    """The unsigned fingerprint of a text's UTF-8 bytes."""
    words = text.lower().split()
    if not words:
        return 0
    grams = list(zip(*(words[i:] for i in range(shingle)), strict=False)) if len(words) >= shingle else [words]
    digest = xxhash.xxh64_digest
    raw = np.frombuffer(b"".join([digest(b" ".join(g), 42) for g in grams]), np.uint8).reshape(-1, 8)
    seen = np.bincount((raw + np.arange(0, 2048, 256)).ravel(), minlength=2048).reshape(8, 256)
    bits = (seen @ _BITS).ravel() * 2 > len(grams)
    return int.from_bytes(np.packbits(bits).tobytes(), "big")


def _fingerprints(batches: Iterator[pa.RecordBatch], shingle: int) -> Iterator[pa.RecordBatch]:
    for batch in small_batches(batches, "body"):
        fps = np.array([fingerprint(b, shingle) for b in batch.column("body").to_pylist()], dtype=np.uint64)
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(fps.view(np.int64))], names=["doc_id", "fp"])


def fingerprints(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", shingle: int = 3) -> DataFrame:
    """(doc_id, fp): fp is the fingerprint as a signed long. No shuffle."""
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), text_bytes(text).alias("body"))
    return rows.mapInArrow(lambda batches: trimmed(_fingerprints(batches, shingle)), "doc_id long, fp long")


def _near(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Count filter on shared positional bytes, then the verification."""
    diff = a ^ b
    shared = (diff.view(np.uint8).reshape(-1, 8) == 0).sum(1)
    return (shared >= 8 - DISTANCE) & (np.bitwise_count(diff) <= DISTANCE)


def _span(values: np.ndarray, free: int) -> tuple[np.ndarray, np.ndarray]:
    """(member, root) links that span the groups of a long posting list; ``free``: bits that may differ."""
    parent = np.arange(len(values))

    def find(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    bits = [np.uint64(1 << i) for i in range(64) if free >> i & 1]
    for p, q in combinations(bits, 2):
        masked = values & ~(p | q)
        order = np.argsort(masked, kind="stable")
        same = np.flatnonzero(masked[order[1:]] == masked[order[:-1]])
        x, y = order[same], order[same + 1]
        apart = parent[x] != parent[y]
        for i, j in zip(x[apart].tolist(), y[apart].tolist(), strict=True):
            i, j = find(i), find(j)
            if i != j:
                parent[max(i, j)] = min(i, j)
        while not np.array_equal(parent, up := parent[parent]):
            parent = up
    member = np.flatnonzero(parent != np.arange(len(values)))
    return values[member], values[parent[member]]


def _free_bits(key: int) -> int:
    kept = _BLOCKS[key >> 32]
    return sum(0xFFFF << 16 * b for b in range(4) if b not in kept)


def _linked(batches: Iterator[pa.RecordBatch], short: int, long: int) -> Iterator[pa.RecordBatch]:
    """Links from postings sorted by key; lists above ``long`` are passed on (kind 1: a key, b fingerprint)."""

    def emit(kind: int, a: np.ndarray, b: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(a), kind, np.int32)), pa.array(a.view(np.int64)), pa.array(b.view(np.int64))], names=["kind", "a", "b"])

    def lists(keys: np.ndarray, values: np.ndarray) -> Iterator[pa.RecordBatch]:
        starts = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
        sizes = np.diff(np.r_[starts, len(keys)])
        size = np.repeat(sizes, sizes)
        for step in range(1, min(short, int(sizes.max(initial=1)))):
            i = np.flatnonzero((keys[step:] == keys[:-step]) & (size[step:] <= short))
            if len(i):
                hit = i[_near(values[i], values[i + step])]
                if len(hit):
                    yield emit(0, values[hit + step], values[hit])
        for s, n in zip(starts[sizes > short].tolist(), sizes[sizes > short].tolist(), strict=True):
            part = values[s : s + n]
            yield emit(1, np.full(n, keys[s]), part) if n > long else emit(0, *_span(part, _free_bits(int(keys[s]))))

    held_k, held_v, spilling = [], [], None
    for batch in batches:
        keys, values = batch.column("key").to_numpy(), batch.column("fp").to_numpy().view(np.uint64)
        if not len(keys):
            continue
        if spilling is not None:  # the rest of a list that is passed on
            end = int(np.searchsorted(keys, spilling, "right"))
            if end:
                yield emit(1, keys[:end], values[:end])
            keys, values = keys[end:], values[end:]
            if not len(keys):
                continue
            spilling = None
        cut = int(np.searchsorted(keys, keys[-1], "left"))  # the last list may go on
        if cut or (held_k and held_k[-1][-1] != keys[0]):
            k, v = np.concatenate([*held_k, keys[:cut]]), np.concatenate([*held_v, values[:cut]])
            yield from lists(k, v)
            held_k, held_v = [], []
        held_k.append(keys[cut:])
        held_v.append(values[cut:])
        if sum(map(len, held_k)) > long:
            k, v = np.concatenate(held_k), np.concatenate(held_v)
            yield emit(1, k, v)
            held_k, held_v, spilling = [], [], k[-1]
    if held_k:
        yield from lists(np.concatenate(held_k), np.concatenate(held_v))


def _spread(postings: DataFrame) -> DataFrame:
    """Links of the longest lists: a group agrees on all but two free bits, so it has four members at most."""
    masks = F.array(*(F.lit(-1 - sum(1 << b if b < 63 else -(1 << 63) for b in pair)).cast("long") for pair in combinations(range(64), 2)))
    rows = postings.select(F.col("b").alias("fp")).distinct().select("fp", F.explode(masks).alias("mask"))
    rows = rows.withColumn("rest", F.col("fp").bitwiseAND(F.col("mask")))
    lowest = rows.groupBy("mask", "rest").agg(F.min("fp").alias("b"), F.collect_set("fp").alias("all")).where(F.size("all") > 1)
    return lowest.select(F.explode("all").alias("a"), "b").where("a <> b")


def links(fps: DataFrame, short: int = SHORT, long: int = LONG) -> DataFrame:
    """(a, b) links between distinct fingerprints that keep every group connected; ``fps``: a long column fp."""
    piece = lambda i: F.shiftrightunsigned("fp", 16 * i).bitwiseAND(F.lit(0xFFFF))
    keys = F.array(*(F.lit(n << 32).cast("long") + F.shiftleft(piece(i), 16) + piece(j) for n, (i, j) in enumerate(_BLOCKS)))
    postings = fps.select("fp", F.explode(keys).alias("key")).repartition("key").sortWithinPartitions("key", "fp")
    found = materialize(postings.select("key", "fp").mapInArrow(lambda batches: _linked(batches, short, long), "kind int, a long, b long"), "links")
    near = found.where("kind = 0").select("a", "b")
    long = found.where("kind = 1")
    return near if long.isEmpty() else near.unionByName(_spread(long))


def group(prints: DataFrame, short: int = SHORT, long: int = LONG) -> DataFrame:
    """(fp, component_id): for each distinct fingerprint the smallest doc_id reachable."""
    first = materialize(prints.groupBy("fp").agg(F.min("doc_id").alias("first")), "distinct")
    roots = components(links(first.select("fp"), short, long))
    joined = first.join(roots, first["fp"] == roots["node"], "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))
    lowest = joined.groupBy("root").agg(F.min("first").alias("component_id"))
    return joined.join(lowest, "root").select("fp", "component_id")


def groups(rows: DataFrame, *, row: str, text: str = "text", shingle: int = 3, least: float = near_copies.SIMILARITY) -> DataFrame:
    """(row, fp, component) for each row of ``rows``, a stored table whose numbers ``row`` are unique.

    Fingerprints are linked through the index on positional bytes, its count filter and the Hamming distance. Near
    copies that differ in more bits are linked besides, by the similarity ``least`` of their five-word shingles: what
    either finds is one group.
    """
    spark = rows.sparkSession
    begun = len(made(spark))
    prints = materialize(fingerprints(rows, doc_id=row, text=text, shingle=shingle), "fingerprints")
    near = materialize(prints.join(group(prints).withColumnRenamed("component_id", "near"), "fp").select(F.col("doc_id").alias("row"), "fp", "near"), "near")
    release(spark, begun, near)
    begun = len(made(spark))
    alike = near_copies.members(rows, row=row, text=text, least=least)
    found = materialize(near.join(alike, "row"), "alike")
    release(spark, begun, found)
    begun = len(made(spark))
    both = materialize(found.select("near", "component").distinct(), "both")
    first = both.groupBy("near").agg(F.min("component").alias("b"))
    roots = components(both.join(first, "near").select(F.col("component").alias("a"), "b"))
    joined = found.join(roots, found["component"] == roots["node"], "left")
    out = materialize(joined.select("row", "fp", F.coalesce("root", "component").alias("component")), "groups")
    release(spark, begun, out)
    return out


def near_duplicates(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", shingle: int = 3, least: float | None = near_copies.SIMILARITY) -> DataFrame:
    """(doc_id, fingerprint, component_id), a row per row of ``docs``. With ``least`` None fingerprints alone link."""
    hexed = F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint")
    if least is None:
        prints = materialize(fingerprints(docs, doc_id=doc_id, text=text, shingle=shingle), "fingerprints")
        return prints.join(group(prints), "fp").select("doc_id", hexed, "component_id")
    rows = docs.select(F.monotonically_increasing_id().alias("row"), F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    rows = materialize(rows, "rows")
    found = groups(rows, row="row", shingle=shingle, least=least).join(rows.select("row", "doc_id"), "row")
    lowest = found.groupBy("component").agg(F.min("doc_id").alias("component_id"))
    return found.join(lowest, "component").select("doc_id", hexed, "component_id")


def _first_rows(docs: DataFrame, doc_id: str, members: Callable[[DataFrame, str], DataFrame]) -> DataFrame:
    """One row of each group: the smallest doc_id (null last), of equal ids any one. ``members``: (row, component) of numbered rows."""
    row = free_name(docs, "row_number_of_table")
    rows = materialize(docs.withColumn(row, F.monotonically_increasing_id()), "rows")
    begun = len(made(docs.sparkSession))
    ids = rows.select(F.col(row).alias("row"), F.col(doc_id).cast("long").alias("doc_id"))
    found = materialize(members(rows, row).select("row", "component").join(ids, "row"), "members")
    release(docs.sparkSession, begun, found)
    best = found.groupBy("component").agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "row")).alias("best"))
    gone = materialize(found.join(best.select(F.col("best.row").alias("row")), "row", "left_anti").select("row"), "gone")
    release(docs.sparkSession, begun, gone)
    return near_copies.pick(rows, row, gone, "left_anti").drop(row)


def keep_one(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", shingle: int = near_copies.SHINGLE, least: float = near_copies.SIMILARITY) -> DataFrame:
    """The rows of ``docs`` with one row of each group that the similarity of word shingles alone links (``near_copies``)."""
    return _first_rows(docs, doc_id, lambda rows, row: near_copies.members(rows, row=row, text=text, shingle=shingle, least=least))


def keep_first(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", shingle: int = 3, least: float = near_copies.SIMILARITY) -> DataFrame:
    """The rows of ``docs`` with one row of each of ``near_duplicates``' groups."""
    return _first_rows(docs, doc_id, lambda rows, row: groups(rows, row=row, text=text, shingle=shingle, least=least))


def op6_simhash(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"), least=None)
