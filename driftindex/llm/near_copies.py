"""Near copies by word shingles: MinHash bands find candidates, the Jaccard similarity decides.

A document is the set of its word shingles. ``BANDS`` keys of ``ROWS`` minima each put documents into lists; two
documents of similarity s share a list with probability 1 - (1 - s^ROWS)^BANDS, 0.99997 at s = 0.8 and more above.
Equal sets enter the lists once. In each of ``TURNS`` turns one member of every list is compared with those of other
groups; what that links is one group from then on. What lists of more than two members leave open is compared
through the rarest shingles: sets of the wanted similarity share one among the first n - ceil(similarity * n) + 1 of
their shingles, rare ones first. That is exact for all documents left open, and neither a large group of near copies
nor a very common passage makes pairs by the square.

Sets are compared by 64-bit hashes of their shingles. Fewer words than a shingle: the whole sequence is the
shingle. No word: all such documents are equal.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window, functions as F

from .common import materialize, small_batches, text_bytes, trimmed
from .components import components

SHINGLE = 5
SIMILARITY = 0.8
BANDS, ROWS = 20, 4
TURNS = 3
#: So many row numbers are broadcast to pick rows; more are joined by shuffle.
BROADCAST_IDS = 2_000_000
_RNG = np.random.default_rng(6)
_TIMES = _RNG.integers(0, 2**64, BANDS * ROWS, np.uint64) | np.uint64(1)
_PLUS = _RNG.integers(0, 2**64, BANDS * ROWS, np.uint64)
_ODD = np.uint64(0x9E3779B97F4A7C15)


def shingle_set(text: bytes, shingle: int = SHINGLE) -> np.ndarray:
    """The sorted distinct hashes of a text's shingles."""
    words = text.lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    grams = zip(*(words[i:] for i in range(shingle)), strict=False) if len(words) >= shingle else [words]
    digest = xxhash.xxh64_digest
    return np.unique(np.frombuffer(b"".join([digest(b" ".join(g), 42) for g in grams]), np.uint64))


def similarity(a: np.ndarray, b: np.ndarray) -> float:
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both / (len(a) + len(b) - both) if len(a) or len(b) else 1.0


def band_keys(shingles: np.ndarray) -> np.ndarray:
    """A key a band, none for the empty set."""
    if not len(shingles):
        return np.zeros(0, np.uint64)
    least = np.full(BANDS * ROWS, 2**64 - 1, np.uint64)
    for i in range(0, len(shingles), 1024):
        np.minimum(least, (shingles[i : i + 1024, None] * _TIMES + _PLUS).min(0), out=least)
    keys = np.arange(1, BANDS + 1, dtype=np.uint64) * _ODD
    for column in least.reshape(BANDS, ROWS).T:
        keys = (keys ^ column) * _ODD
        keys ^= keys >> np.uint64(32)
    return keys


def _sketched(batches: Iterator[pa.RecordBatch], shingle: int) -> Iterator[pa.RecordBatch]:
    for batch in small_batches(batches, "body"):
        sets = [shingle_set(b, shingle) for b in batch.column("body").to_pylist()]
        bands = [band_keys(s) for s in sets]
        ends = np.cumsum([0, *map(len, bands)]).astype(np.int32)
        digests = np.array([xxhash.xxh64_intdigest(s.tobytes()) for s in sets], np.uint64)
        keys = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([np.zeros(0, np.uint64), *bands]).view(np.int64)))
        yield pa.RecordBatch.from_arrays([batch.column("row"), pa.array([len(s) for s in sets], pa.int64()), pa.array(digests.view(np.int64)), keys], names=["row", "n", "digest", "bands"])


def _alike(batches: Iterator[pa.RecordBatch], shingle: int, least: float) -> Iterator[pa.RecordBatch]:
    for batch in small_batches(batches, "a_body"):
        sets: dict[int, np.ndarray] = {}
        a, b = batch.column("a").to_pylist(), batch.column("b").to_pylist()
        for side, ids in (("a_body", a), ("b_body", b)):
            for i, body in zip(ids, batch.column(side), strict=True):
                if i not in sets:
                    sets[i] = shingle_set(body.as_py(), shingle)
        yield batch.select(["a", "b"]).filter(pa.array([similarity(sets[x], sets[y]) >= least for x, y in zip(a, b, strict=True)], pa.bool_()))


def pick(rows: DataFrame, row: str, ids: DataFrame, how: str = "left_semi") -> DataFrame:
    """The rows whose number is (``left_semi``) or is not (``left_anti``) in ``ids`` (a column ``row``)."""
    ids = ids.select(F.col("row").alias(row))
    return rows.join(F.broadcast(ids) if ids.count() <= BROADCAST_IDS else ids, row, how)


def _shingled(batches: Iterator[pa.RecordBatch], shingle: int) -> Iterator[pa.RecordBatch]:
    for batch in small_batches(batches, "body", 500_000):
        sets = [shingle_set(b, shingle).view(np.int64) for b in batch.column("body").to_pylist()]
        yield pa.RecordBatch.from_arrays([pa.array(np.repeat(batch.column("node").to_numpy(), [len(s) for s in sets])), pa.array(np.concatenate(sets))], names=["node", "h"])


def _by_rare_shingles(grouped: DataFrame, texts: DataFrame, shingle: int, least: float) -> DataFrame:
    """Pairs among the nodes of lists that are still open, by a shared shingle of both prefixes."""
    mixed = grouped.groupBy("key").agg(F.count(F.lit(1)).alias("c"), F.min("root").alias("low"), F.max("root").alias("high")).where("c > 2 AND low < high").select("key")
    nodes = materialize(grouped.join(mixed, "key", "left_semi").select("node", "n", "root").distinct(), "open")
    bodies = nodes.join(texts, nodes["node"] == texts["row"]).select("node", "body")
    shingles = materialize(bodies.mapInArrow(lambda b: trimmed(_shingled(b, shingle)), "node long, h long"), "shingles")
    place = F.row_number().over(Window.partitionBy("node").orderBy("df", "h"))
    ranked = shingles.join(shingles.groupBy("h").agg(F.count(F.lit(1)).alias("df")), "h").withColumn("place", place).join(nodes, "node")
    first = ranked.where((F.col("place") <= F.col("n") - F.ceil(F.col("n") * least - 1e-9) + 1) & (F.col("df") > 1))
    first = materialize(first.select("h", "node", "n", "root", (F.col("n") - F.col("place") + 1).alias("rest")), "prefixes")
    pairs = first.join(first.select("h", *(F.col(c).alias(f"{c}_b") for c in ("node", "n", "root", "rest"))), "h").where("node < node_b")
    # from the first shared shingle on, both sets must still hold as many as the similarity takes
    return pairs.where(F.least("rest", "rest_b") >= (F.col("n") + F.col("n_b")) * (least / (1 + least)) - 1e-9)


def members(rows: DataFrame, *, row: str, text: str = "text", shingle: int = SHINGLE, least: float = SIMILARITY) -> DataFrame:
    """(row, component) for each row of ``rows``, a stored table whose numbers ``row`` are unique."""
    bodies = rows.select(F.col(row).alias("row"), text_bytes(text).alias("body"))
    sketches = materialize(bodies.mapInArrow(lambda b: trimmed(_sketched(b, shingle)), "row long, n long, digest long, bands array<long>"), "sketches")
    nodes = sketches.groupBy("digest", "n").agg(F.min("row").alias("node"), F.first("bands").alias("bands"))
    one_list = Window.partitionBy("key")
    postings = nodes.select("node", "n", F.explode("bands").alias("key")).withColumn("c", F.count(F.lit(1)).over(one_list))
    lists = materialize(postings.where("c > 1").select("key", "node", "n"), "lists")
    texts = materialize(pick(bodies, "row", materialize(lists.select(F.col("node").alias("row")).distinct(), "listed")), "texts")

    def verified(pairs: DataFrame) -> DataFrame:
        first = texts.select(F.col("row").alias("a"), F.col("body").alias("a_body"))
        second = texts.select(F.col("row").alias("b"), F.col("body").alias("b_body"))
        both = pairs.join(first, "a").join(second, "b").select("a", "b", "a_body", "b_body")
        return materialize(both.mapInArrow(lambda batches: trimmed(_alike(batches, shingle, least)), "a long, b long"), "alike")

    grouped, links, compared, roots = lists.withColumn("root", F.col("node")), None, None, None
    for turn in range(TURNS + 1):
        if turn < TURNS:
            chosen = F.min(F.struct(F.xxhash64("node", "key", F.lit(turn)), *(F.col(c).alias(f"{c}_b") for c in ("node", "n", "root")))).over(one_list)
            both = grouped.withColumn("p", chosen).select("node", "n", "root", "p.node_b", "p.n_b", "p.root_b")
        else:
            both = _by_rare_shingles(grouped, texts, shingle, least)
        both = both.where((F.col("root") != F.col("root_b")) & (F.least("n", "n_b") / F.greatest("n", "n_b") >= least))
        pairs = both.select(F.least("node", "node_b").alias("a"), F.greatest("node", "node_b").alias("b")).distinct()
        pairs = materialize(pairs if compared is None else pairs.join(compared, ["a", "b"], "left_anti"), "pairs")
        if turn and pairs.isEmpty():
            continue
        found = verified(pairs)
        links, compared = (found, pairs) if compared is None else (links.unionByName(found), compared.unionByName(pairs))
        roots = components(links)
        grouped = materialize(lists.join(roots, "node", "left").select("key", "node", "n", F.coalesce("root", "node").alias("root")), "grouped")
    of_set = sketches.groupBy("digest", "n").agg(F.min("row").alias("node")).join(roots, "node", "left")
    return sketches.select("row", "digest", "n").join(of_set, ["digest", "n"]).select("row", F.coalesce("root", "node").alias("component"))
