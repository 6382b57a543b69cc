"""Exact substring dedup by deep-shallow suffix sorting (operator 8).

Every byte goes that lies in a ``WINDOW``-byte string which starts at another place of the corpus too.

1. *Anchors.* The anchor of a window is its ``GRAM``-byte string of least hash (the leftmost of equals), so
   equal windows have equal anchors at equal offsets, and about one position in 85 is an anchor of some window.
   An anchor occurs with the run of windows that it stands for.
2. *Candidates.* Anchors are counted by hash; those seen once cannot lie in a repeated window. Each task sends
   at most two occurrences of an anchor to the count: further ones are known to repeat.
3. *Suffix sort.* The candidates of one anchor meet in one task with their surroundings. Their suffixes (from the
   anchor to the right) and their reversed prefixes (to the left) are put in order by deep-shallow sorting:
   a multikey quicksort over 8-byte characters down to ``SHALLOW`` bytes, then blind tries for the groups that
   still agree. Neighbours' common prefixes split the order into classes at every depth; a window with d bytes
   left of its anchor repeats exactly when another candidate has the same left class at depth d and the same
   right class at depth WINDOW - d. Bytes are compared, not hashes. Of equal surroundings a task sends two.
4. *Removal.* The spans go back to the texts by a join on the text's hash.

Defined cases. Null text: empty, nothing removed. Texts under WINDOW bytes stay. Repeated rows and equal texts:
each is a repeat of the other, so both lose what is covered. Overlaps count; strings are judged on the input.
Very long texts are scanned in segments. Extra columns are ignored by the query and carried by ``strip_repeats``.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
import zstandard
from pyspark.sql import Column, DataFrame, functions as F

from .common import free_name, small_batches, text_bytes, trimmed

WINDOW = 200
GRAM = 32
SHALLOW = 48
SEGMENT = 1 << 18
#: Candidates that are sorted at once in a task; a larger partition is dealt into parts by the anchor's hash.
AT_ONCE = 25_000
_SEEN = 1_000_000


# -- anchors ---------------------------------------------------------------------------------------
@lru_cache(maxsize=1)
def _tables(n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Byte codes, and the powers of an odd base and of its inverse modulo 2**64."""
    base = 0x9E3779B97F4A7C15
    inverse = pow(base, -1, 1 << 64)
    with np.errstate(over="ignore"):
        up = np.cumprod(np.r_[np.uint64(1), np.full(n - 1, base, np.uint64)], dtype=np.uint64)
        down = np.cumprod(np.r_[np.uint64(1), np.full(n - 1, inverse, np.uint64)], dtype=np.uint64)
    codes = np.frombuffer(b"".join(hashlib.blake2b(bytes([i]), digest_size=8).digest() for i in range(256)), np.uint64)
    return codes, up, down


def _gram_hashes(buf: np.ndarray, gram: int) -> np.ndarray:
    codes, up, down = _tables(2 * SEGMENT + 4 * WINDOW)
    with np.errstate(over="ignore"):
        total = np.cumsum(codes[buf] * up[: len(buf)], dtype=np.uint64)
        x = total[gram - 1 :].copy()
        x[1:] -= total[:-gram]
        x *= down[: len(x)]
        x ^= x >> np.uint64(32)
        x *= np.uint64(0xD6E8FEB86659FD93)
        x ^= x >> np.uint64(29)
    return x


def _least(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each run of ``width`` elements, by block prefix and suffix minima."""
    n = len(x)
    blocks = np.full(-(-n // width) * width, np.uint64(0xFFFFFFFFFFFFFFFF))
    blocks[:n] = x
    blocks = blocks.reshape(-1, width)
    before = np.minimum.accumulate(blocks, axis=1).ravel()
    after = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(after[: n - width + 1], before[width - 1 : n])


def anchors(buf: np.ndarray, valid: np.ndarray, window: int = WINDOW, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(hash, position, most, least) of the anchors of the windows that start where ``valid``.

    most and least: the bytes left of the anchor in the first and the last window it stands for.
    ``buf`` has under 2**24 bytes.
    """
    none = np.zeros(0, np.int64)
    if len(buf) < window or not valid.any():
        return none.view(np.uint64), none, none, none
    hashes = _gram_hashes(buf, gram)
    low = np.uint64(0xFFFFFF)
    ranked = (hashes & ~low) | np.arange(len(hashes), dtype=np.uint64)
    at = (_least(ranked, window - gram + 1) & low).astype(np.int64)
    start = np.flatnonzero(valid[: len(at)])
    at = at[start]
    new = np.r_[True, (at[1:] != at[:-1]) | (start[1:] != start[:-1] + 1)]
    first = np.flatnonzero(new)
    last = np.r_[first[1:], len(at)] - 1
    pos = at[first]
    return hashes[pos], pos, pos - start[first], pos - start[last]


def _segments(texts: list[bytes], window: int) -> Iterator[tuple[np.ndarray, np.ndarray, list[tuple[int, int, int]]]]:
    """Buffers of about SEGMENT bytes with the valid window starts, and (offset, text number, offset in the text)."""
    parts, where, size = [], [], 0

    def flush():
        buf = np.frombuffer(b"".join(parts), np.uint8)
        valid = np.zeros(len(buf), bool)
        for (at, _, _), part in zip(where, parts, strict=True):
            valid[at : at + max(0, len(part) - window + 1)] = True
        return buf, valid, where

    for i, text in enumerate(texts):
        for begin in range(0, max(1, len(text) - window + 1), SEGMENT):
            part = text[begin : begin + SEGMENT + window - 1]
            if len(part) < window:
                continue
            if size and size + len(part) > SEGMENT:
                yield flush()
                parts, where, size = [], [], 0
            where.append((size, i, begin))
            parts.append(part)
            size += len(part)
    if parts:
        yield flush()


def _pack(check: np.ndarray, pos: np.ndarray, most: np.ndarray, least: np.ndarray) -> np.ndarray:
    """16 check bits of the text, 32 of the position, 8 and 8 of the window run."""
    return (check.astype(np.int64) << 48) | (pos << 16) | (most << 8) | least


def _anchor_rows(batches: Iterator[pa.RecordBatch], window: int, gram: int) -> Iterator[pa.RecordBatch]:
    once: set[int] = set()
    twice: set[int] = set()
    for batch in small_batches(batches, "body"):
        texts = batch.column("body").to_pylist()
        keys, checks = batch.column("k").to_numpy(), batch.column("k2").to_numpy()
        for buf, valid, where in _segments(texts, window):
            hashes, pos, most, least = anchors(buf, valid, window, gram)
            if not len(pos):
                continue
            at, row, base = (np.array(x) for x in zip(*where, strict=True))
            part = np.searchsorted(at, pos, "right") - 1
            k = keys[row[part]]
            loc = _pack(checks[row[part]], pos - at[part] + base[part], most, least)
            done = np.zeros(len(pos), bool)
            if len(once) > _SEEN:
                once.clear()
                twice.clear()
            for i, h in enumerate(hashes.tolist()):
                if h in twice:
                    done[i] = True
                elif h in once:
                    twice.add(h)
                else:
                    once.add(h)
            with np.errstate(over="ignore"):
                spread = (loc.view(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)) ^ k.view(np.uint64)
            route = np.where(done, spread, hashes)
            yield pa.RecordBatch.from_arrays([pa.array(route.view(np.int64)), pa.array(k), pa.array(loc), pa.array(done)], names=["route", "k", "loc", "done"])


def _repeated(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of one partition's anchors those that are seen twice or known to be."""
    got = [b for b in batches if b.num_rows]
    if not got:
        return
    table = pa.Table.from_batches(got)
    route, k, loc = (table.column(c).to_numpy() for c in ("route", "k", "loc"))
    done = table.column("done").to_numpy()
    open_ = np.flatnonzero(~done)
    _, inverse, counts = np.unique(route[open_], return_inverse=True, return_counts=True)
    keep = done.copy()
    keep[open_] = counts[inverse] > 1
    for i in range(0, int(keep.sum()), 100_000):
        part = np.flatnonzero(keep)[i : i + 100_000]
        yield pa.RecordBatch.from_arrays([pa.array(k[part]), pa.array(loc[part])], names=["k", "loc"])


# -- surroundings ----------------------------------------------------------------------------------
_SURROUND = "route long, k long, k2 int, a long, b int, c int, around binary"


def _surround(batches: Iterator[pa.RecordBatch], window: int, gram: int) -> Iterator[pa.RecordBatch]:
    """Rows (route, k, k2, anchor, most, least, bytes) of candidates; with null bytes a settled span a..a+b."""
    open_ = zstandard.ZstdDecompressor()
    seen: dict[bytes, int] = {}
    rows: list[list] = [[] for _ in range(7)]
    held = 0

    def flush():
        types = (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int32(), pa.binary())
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(rows, types, strict=True)], names=["route", "k", "k2", "a", "b", "c", "around"])

    for batch in batches:
        for k, k2, z, locs in zip(*(batch.column(c).to_pylist() for c in ("k", "k2", "z")), batch.column("locs"), strict=True):
            text = open_.decompress(z)
            loc = locs.values.to_numpy()
            loc = np.unique(loc[(loc >> 48) & 0xFFFF == k2])
            for pos, most, least in zip(((loc >> 16) & 0xFFFFFFFF).tolist(), ((loc >> 8) & 255).tolist(), (loc & 255).tolist(), strict=True):
                around = text[pos - most : pos - least + window]
                name = xxhash.xxh3_128_digest(around, most)
                known = seen.get(name, 0)
                if known < 2:
                    seen[name] = known + 1
                    route = xxhash.xxh3_64_intdigest(text[pos : pos + gram])
                    row = (route - (1 << 64) if route >> 63 else route, k, k2, pos, most, least, around)
                    held += len(around)
                else:
                    row = ((k ^ pos * 0x9E3779B1) & 0x7FFFFFFFFFFFFFFF, k, k2, pos - most, most - least + window, 0, None)
                for column, value in zip(rows, row, strict=True):
                    column.append(value)
            if held > 4_000_000 or len(rows[0]) > 50_000:
                yield flush()
                rows, held = [[] for _ in range(7)], 0
            if len(seen) > _SEEN:
                seen.clear()
    if rows[0]:
        yield flush()


# -- deep-shallow sorting --------------------------------------------------------------------------
def _common(x: int, y: int, size: int) -> int:
    """Common prefix, in bytes, of two strings of ``size`` bytes given as big-endian numbers."""
    return size - (((x ^ y).bit_length() + 7) >> 3)


def blind_trie_order(strings: list[bytes]) -> list[int]:
    """Order of distinct strings through a trie that keeps only branching depths and characters.

    A string descends by single characters without checking the skipped ones, is compared once with the leaf
    it reaches, and is hung in at the depth of their first difference. The end of a string sorts first.
    """
    size = max(map(len, strings)) + 1
    numbers = [int.from_bytes(s + bytes(size - len(s)), "big") for s in strings]
    root: list | int = 0

    def char(i: int, depth: int) -> int:
        s = strings[i]
        return s[depth] if depth < len(s) else -1

    for new in range(1, len(strings)):
        node = root
        while not isinstance(node, int):
            branch = node[1]
            c = char(new, node[0])
            node = branch[c] if c in branch else next(iter(branch.values()))
        depth = min(_common(numbers[new], numbers[node], size), len(strings[new]), len(strings[node]))
        leaf, above, edge, node = node, None, None, root
        while not isinstance(node, int) and node[0] < depth:
            above, edge = node, char(new, node[0])
            node = node[1][edge]
        if not isinstance(node, int) and node[0] == depth:
            node[1][char(new, depth)] = new
        else:
            made = [depth, {char(leaf, depth): node, char(new, depth): new}]
            if above is None:
                root = made
            else:
                above[1][edge] = made
    out, stack = [], [root]
    while stack:
        node = stack.pop()
        if isinstance(node, int):
            out.append(node)
        else:
            stack.extend(node[1][c] for c in sorted(node[1], reverse=True))
    return out


def deep_shallow_order(strings: list[bytes], shallow: int = SHALLOW) -> np.ndarray:
    """Ascending order of distinct strings: multikey rounds to ``shallow`` bytes, then blind tries."""
    n = len(strings)
    width = -(-shallow // 8)
    sizes = np.minimum(np.fromiter(map(len, strings), np.int64, n), width * 8)
    words = np.frombuffer(b"".join([s[: width * 8].ljust(width * 8, b"\0") for s in strings]), ">u8").reshape(n, width)
    order = np.arange(n)
    group = np.zeros(n, np.int64)  # of the places in order
    for step in range(width + 1):
        size = np.bincount(group)
        unsettled = np.flatnonzero(size[group] > 1)
        if not len(unsettled):
            break
        members = order[unsettled]
        # strings that agree up to here, ends padded, differ by their length
        char = words[members, step].astype(np.uint64) if step < width else sizes[members].astype(np.uint64)
        by = np.lexsort((char, group[unsettled]))
        order[unsettled] = members[by]
        new = np.zeros(n, bool)
        new[1:] = group[1:] != group[:-1]
        sorted_char = char[by]
        edge = np.flatnonzero(sorted_char[1:] != sorted_char[:-1]) + 1
        new[unsettled[edge]] = True
        group = np.cumsum(new)
    size = np.bincount(group)
    starts = np.cumsum(size) - size
    for s, m in zip(starts[size > 1].tolist(), size[size > 1].tolist(), strict=True):
        members = order[s : s + m]
        order[s : s + m] = members[blind_trie_order([strings[i] for i in members.tolist()])]
    return order


def _ranked(strings: list[bytes], width: int) -> tuple[np.ndarray, np.ndarray]:
    """(place of each string in the order of the distinct ones, common prefix of each place with the one before)."""
    distinct: dict[bytes, int] = {}
    inverse = np.fromiter((distinct.setdefault(s, len(distinct)) for s in strings), np.int64, len(strings))
    unique = list(distinct)
    order = deep_shallow_order(unique)
    place = np.empty(len(unique), np.int64)
    place[order] = np.arange(len(unique))
    common = np.zeros(len(unique), np.int64)
    for i in range(1, len(unique), 20_000):
        part = [unique[j] for j in order[i - 1 : i + 20_000].tolist()]
        sizes = np.fromiter(map(len, part), np.int64, len(part))
        rows = np.frombuffer(b"".join(s.ljust(width + 1, b"\0") for s in part), np.uint8).reshape(len(part), width + 1)
        unlike = rows[1:] != rows[:-1]
        first = np.where(unlike.any(1), unlike.argmax(1), width)
        common[i : i + len(part) - 1] = np.minimum(first, np.minimum(sizes[1:], sizes[:-1]))
    return place[inverse], common


def repeated_spans(anchor: np.ndarray, most: np.ndarray, least: np.ndarray, around: list[bytes], window: int = WINDOW) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, start, end): the bytes of each candidate that repeated windows cover; one span at most, as they overlap."""
    right, right_common = _ranked([s[m:] for s, m in zip(around, most.tolist(), strict=True)], window)
    left, left_common = _ranked([s[:m][::-1] for s, m in zip(around, most.tolist(), strict=True)], window)
    low, high = np.full(len(anchor), -1), np.full(len(anchor), -1)
    for d in range(int(least.min()), int(most.max()) + 1):
        rows = np.flatnonzero((least <= d) & (most >= d))
        if len(rows) < 2:
            continue
        r = np.cumsum(right_common < window - d)[right[rows]]
        c = np.cumsum(left_common < d)[left[rows]]
        both = r * (len(left_common) + 1) + c
        by = np.argsort(both, kind="stable")
        same = both[by[1:]] == both[by[:-1]]
        hit = rows[by[np.r_[same, False] | np.r_[False, same]]]
        high[hit] = d
        low[hit[low[hit] < 0]] = d
    found = np.flatnonzero(low >= 0)
    return found, anchor[found] - high[found], anchor[found] - low[found] + window


def _spans(batches: Iterator[pa.RecordBatch], window: int) -> Iterator[pa.RecordBatch]:
    got = [b for b in batches if b.num_rows]
    if not got:
        return
    table = pa.Table.from_batches(got)
    settled = table.filter(pc.is_null(table.column("around")))
    table = table.filter(pc.is_valid(table.column("around")))

    def emit(k, k2, start, end):
        return pa.RecordBatch.from_arrays([pa.array(k), pa.array(k2), pa.array(start), pa.array(end)], names=["k", "k2", "s", "e"])

    if settled.num_rows:
        a = settled.column("a").to_numpy()
        yield emit(settled.column("k").to_numpy(), settled.column("k2").to_numpy(), a, a + settled.column("b").to_numpy())
    route = table.column("route").to_numpy().view(np.uint64)
    parts = -(-len(route) // AT_ONCE)
    part = (route >> np.uint64(7)) % np.uint64(max(parts, 1))
    for i in range(parts):
        own = table.take(np.flatnonzero(part == i))
        if own.num_rows:
            a, b, c = (own.column(x).to_numpy().astype(np.int64) for x in "abc")
            rows, start, end = repeated_spans(a, b, c, own.column("around").to_pylist(), window)
            yield emit(own.column("k").to_numpy()[rows], own.column("k2").to_numpy()[rows], start, end)


# -- removal ---------------------------------------------------------------------------------------
def _merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for s, e in sorted(spans):
        if out and s <= out[-1][1]:
            out[-1][1] = max(out[-1][1], e)
        else:
            out.append([s, e])
    return [(s, e) for s, e in out]


def _whole_characters(text: bytes, s: int, e: int) -> tuple[int, int]:
    """The span less the parts of characters at its ends that lie half outside."""
    while s < e and text[s] & 0xC0 == 0x80:
        s += 1
    while s < e < len(text) and text[e] & 0xC0 == 0x80:
        e -= 1
    return s, e


def _strip(batches: Iterator[pa.RecordBatch], keep: bool) -> Iterator[pa.RecordBatch]:
    open_ = zstandard.ZstdDecompressor()
    for batch in small_batches(batches, "z", 200_000):
        out: list[list] = [[] for _ in range(5)]
        for k2, z, spans in zip(*(batch.column(c).to_pylist() for c in ("k2", "z", "spans")), strict=True):
            text = open_.decompress(z)
            cut = _merged([(x["s"], x["e"]) for x in spans or () if x["k2"] == k2])
            left, at = [], 0
            for s, e in cut:
                left.append(text[at:s])
                at = e
            left.append(text[at:])
            values = [len(text), sum(e - s for s, e in cut), len(cut), hashlib.sha256(b"".join(left)).hexdigest(), None]
            if keep:
                left, at = [], 0
                for s, e in (_whole_characters(text, s, e) for s, e in cut):
                    left.append(text[at:s])
                    at = e
                values[4] = (b"".join(left) + text[at:]).decode("utf-8", "replace")
            for column, value in zip(out, values, strict=True):
                column.append(value)
        yield pa.RecordBatch.from_arrays([batch.column("row"), *(pa.array(c, t) for c, t in zip(out, (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string()), strict=True))], names=["row", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])


def _squeezed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    pack = zstandard.ZstdCompressor(level=1)
    for batch in small_batches(batches, "body"):
        z = pa.array([pack.compress(t) for t in batch.column("body").to_pylist()], pa.binary())
        yield pa.RecordBatch.from_arrays([batch.column("k"), batch.column("k2"), z, batch.column("row")], names=["k", "k2", "z", "row"])


def _stripped(docs: DataFrame, text: str, row: Column, keep: bool, window: int, gram: int) -> DataFrame:
    if not 8 <= gram < window <= 255:
        raise ValueError("8 <= gram < window <= 255")
    body = text_bytes(text)
    rows = docs.select(F.xxhash64(body).alias("k"), F.xxhash64(body, F.lit(1)).bitwiseAND(F.lit(0x7FFF)).cast("int").alias("k2"), body.alias("body"), row.alias("row"))
    row_type = rows.schema["row"].dataType.simpleString()
    found = rows.select("k", "k2", "body").mapInArrow(lambda b: trimmed(_anchor_rows(b, window, gram)), "route long, k long, loc long, done boolean")
    candidates = found.repartition("route").mapInArrow(_repeated, "k long, loc long").groupBy(F.col("k").alias("ck")).agg(F.collect_set("loc").alias("locs"))
    # sets, not lists: each copy of a text brings the same places
    # one exchange of compressed texts serves both joins: same columns, same filter
    texts = rows.mapInArrow(_squeezed, f"k long, k2 int, z binary, row {row_type}").where("k is not null")
    surroundings = texts.join(candidates, texts["k"] == candidates["ck"]).select("k", "k2", "z", "row", "locs").mapInArrow(lambda b: trimmed(_surround(b, window, gram)), _SURROUND)
    spans = surroundings.repartition("route").mapInArrow(lambda b: trimmed(_spans(b, window)), "k long, k2 int, s long, e long")
    spans = spans.groupBy(F.col("k").alias("sk")).agg(F.collect_set(F.struct("k2", "s", "e")).alias("spans"))
    joined = texts.join(spans, texts["k"] == spans["sk"], "left").select("k2", "z", "row", "spans")
    return joined.mapInArrow(lambda b: trimmed(_strip(b, keep)), f"row {row_type}, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept string")


def substring_dedup(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", window: int = WINDOW, gram: int = GRAM) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256), a row per row of ``docs``."""
    out = _stripped(docs, text, F.col(doc_id).cast("long"), False, window, gram)
    return out.select(F.col("row").alias("doc_id"), "n_bytes", "n_removed", "n_spans", "kept_sha256")


def strip_repeats(docs: DataFrame, *, text: str = "text", chars: str | None = "n_chars", window: int = WINDOW, gram: int = GRAM) -> DataFrame:
    """The rows of ``docs`` with what is left of their texts; whole characters only, null stays null.

    ``chars``: a column that holds the text's length and is set anew where the text changed.
    """
    others = [c for c in docs.columns if c != text]
    flag = free_name(docs, "was_null")
    row = F.struct(*(F.col(f"`{c}`") for c in others), F.col(f"`{text}`").isNull().alias(flag))
    out = _stripped(docs, text, row, True, window, gram)
    body = F.when(~F.col("row")[flag], F.col("kept"))

    def column(c: str) -> Column:
        if c == text:
            return body.alias(c)
        value = F.col("row")[c]
        return (F.when(F.col("n_removed") > 0, F.length(F.col("kept")).cast(docs.schema[c].dataType)).otherwise(value) if c == chars else value).alias(c)

    return out.select(*(column(c) for c in docs.columns))


def op8_suffix_dedup(spark, sf_dir: str) -> DataFrame:
    return substring_dedup(spark.read.parquet(f"{sf_dir}/documents.parquet"))
