"""WARC archives with a two-level capture index (operator 7).

Writing. Pages with equal payloads of at least ``LEAST`` bytes share one response record, that of the smallest
page_id; the others are revisits that name it. Each task writes one archive: gzip members of one record each,
so that a record can be read by its range alone.

Index. Entries (reversed-host URL key, page, file, offset, length) are range-sorted; each task packs runs of
``LINES`` entries into compressed blocks of one shard file, ends the file with the shard's sparse directory (a row
a block), and returns one row: the shard's first key and where its directory lies. A lookup searches the shards, reads
the shard's directory, searches it for the block, reads the block's range, searches the block for the entry, and
the record's range can be read. What travels with the tasks is a row a shard, so at most as many rows as the
shuffle that sorted the entries has partitions, whatever the number of records.

Reading back. Archives are read whole, in ranges of whole records of about ``RANGE`` bytes, record by record, payloads
hashed anew; tasks are numbered by bytes, not by archives. What a revisit leaves out is fetched from its response
through the index, once a response however many revisit it.

Files are written through the file system of the shared folder's URI under a name of the attempt; only files
named by the written manifest are read, so lost and repeated tasks do no harm.

Defined cases. Null html: empty payload. Null or unparsable url: the key is the page's own urn. Null page_id: sorts
after all others. Rows that repeat a response's page_id and payload are responses too, as a revisit would refer to its
own record; a revisit's response is then any of them (their payloads are equal). Extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import io
import uuid
import zlib
from bisect import bisect_left, bisect_right
from collections.abc import Iterator
from urllib.parse import quote, urlsplit

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import Column, DataFrame, functions as F

from .common import materialize, new_path

LEAST = 100
LINES = 3000
#: Compressed bytes of a range of records, and those that one task reads (fewer where there are idle cores).
RANGE, TASK_BYTES = 4_000_000, 128_000_000
#: Keys that one task looks up.
TASK_KEYS = 100_000
DATE = "2024-01-01T00:00:00Z"
_END = b"\r\n\r\n"
_MANIFEST = "key string, file string, at long, size long"


# -- keys ------------------------------------------------------------------------------------------
def url_key(url: str | None, page: int | None) -> str:
    """Reversed-host key of a URL: host parts from the top, then port, path and query; the page makes it unique."""
    own = f"urn:x-page:{'' if page is None else page}"
    try:
        parts = urlsplit(url or "")
        host, port = (parts.hostname or "").lower(), parts.port
    except ValueError:
        host, port = "", None
    if not host:
        key = own
    else:
        key = ",".join(reversed(host.removeprefix("www.").split("."))) + (f":{port}" if port and port not in (80, 443) else "") + ")" + (parts.path or "/") + (f"?{parts.query}" if parts.query else "")
    return f"{quote(key, safe=':/?,)=&;@+$!*~.-_%')} {'~' if page is None else f'{page:020d}'}"


# -- records ---------------------------------------------------------------------------------------
def _urn(page: int | None) -> str:
    return f"<urn:x-page:{'' if page is None else page}>"


def record(kind: str, page: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None = None, refers_url: str | None = None) -> bytes:
    """One uncompressed record: WARC head, HTTP head, and the payload of a response."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d" % len(payload) + _END
    block = http + (payload if kind == "response" else b"")
    head = {"WARC-Type": kind, "WARC-Record-ID": _urn(page), "WARC-Date": DATE, "WARC-Target-URI": quote(url or _urn(page)[1:-1], safe=":/?#[]@!$&'()*+,;=%~")}
    if kind == "revisit":
        head |= {"WARC-Profile": "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", "WARC-Refers-To": _urn(refers_to), "X-Refers-To-Key": url_key(refers_url, refers_to)}
    head |= {"WARC-Payload-Digest": f"sha256:{digest}", "Content-Type": "application/http; msgtype=response", "Content-Length": str(len(block))}
    return b"WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in head.items()).encode() + b"\r\n" + block + _END


def _gzip(data: bytes) -> bytes:
    packer = zlib.compressobj(6, zlib.DEFLATED, 31)
    return packer.compress(data) + packer.flush()


def parse(data: bytes) -> tuple[dict[str, str], bytes]:
    """(head, payload) of an uncompressed record."""
    head_end = data.index(_END)
    lines = data[:head_end].decode().split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    head = dict(line.split(": ", 1) for line in lines[1:])
    block = data[head_end + 4 : head_end + 4 + int(head["Content-Length"])]
    return head, block[block.index(_END) + 4 :]


def _page(urn: str) -> int | None:
    text = urn[len("<urn:x-page:") : -1]
    return int(text) if text else None


def members(stream, chunk: int = 1 << 20) -> Iterator[bytes]:
    """The uncompressed gzip members of a stream, one at a time."""
    rest = b""
    while True:
        opener = zlib.decompressobj(31)
        out = []
        while not opener.eof:
            data = rest or stream.read(chunk)
            rest = b""
            if not data:
                if out:
                    raise ValueError("the archive ends inside a record")
                return
            out.append(opener.decompress(data))
        rest = opener.unused_data
        yield b"".join(out)


# -- tasks -----------------------------------------------------------------------------------------
def _open(uri: str) -> tuple[pafs.FileSystem, str]:
    return pafs.FileSystem.from_uri(uri)


def _write(batches: Iterator[pa.RecordBatch], uri: str) -> Iterator[pa.RecordBatch]:
    store, folder = _open(uri)
    name = f"{uuid.uuid4().hex}.warc.gz"
    at, out = 0, None
    try:
        for batch in batches:
            keys, places, sizes = [], [], []
            for row in batch.to_pylist():
                if out is None:
                    store.create_dir(folder, recursive=True)
                    out = store.open_output_stream(f"{folder}/{name}", compression=None)
                revisit = row["first"] is not None and row["first"]["page_id"] != row["page_id"]
                first = row["first"] if revisit else None
                data = _gzip(record("revisit" if revisit else "response", row["page_id"], row["url"], row["payload"], row["digest"], first and first["page_id"], first and first["url"]))
                out.write(data)
                keys.append(url_key(row["url"], row["page_id"]))
                places.append(at)
                sizes.append(len(data))
                at += len(data)
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.string()), pa.array([name] * len(keys), pa.string()), pa.array(places, pa.int64()), pa.array(sizes, pa.int64())], names=["key", "file", "at", "size"])
    finally:
        if out is not None:
            out.close()


def _table(lines: Iterator[tuple]) -> bytes:
    return zlib.compress("\n".join("\t".join(map(str, r)) for r in lines).encode())


def _rows(data: bytes) -> list[list[str]]:
    return [line.split("\t") for line in zlib.decompress(data).decode().split("\n")]


def _pack_index(batches: Iterator[pa.RecordBatch], uri: str, lines: int) -> Iterator[pa.RecordBatch]:
    store, folder = _open(uri)
    name = f"{uuid.uuid4().hex}.idx"
    held: list[tuple] = []
    blocks: list[tuple[str, int, int]] = []
    out, at = None, 0

    def flush() -> None:
        nonlocal out, at
        if out is None:
            store.create_dir(folder, recursive=True)
            out = store.open_output_stream(f"{folder}/{name}", compression=None)
        data = _table(held)
        out.write(data)
        blocks.append((held[0][0], at, len(data)))
        at += len(data)
        held.clear()

    try:
        for batch in batches:
            for r in zip(*(batch.column(c).to_pylist() for c in ("key", "file", "at", "size")), strict=True):
                held.append(r)
                if len(held) == lines:
                    flush()
        if held:
            flush()
        data = _table(blocks) if blocks else b""
        if blocks:
            out.write(data)
    finally:
        if out is not None:
            out.close()
    shards = [(blocks[0][0], name, at, len(data), len(blocks))] if blocks else []
    columns = list(zip(*shards, strict=True)) or [[]] * 5
    yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(columns, (pa.string(), pa.string(), pa.int64(), pa.int64(), pa.int64()), strict=True)], names=["first", "shard", "at", "size", "n"])


class Directory:
    """The sparse levels: first key of each shard in memory, a shard's directory and its blocks by range reads."""

    def __init__(self, rows: list[tuple[str, str, int, int]], uri: str):
        self.rows = sorted(rows)
        self.firsts = [r[0] for r in self.rows]
        self.uri = uri
        self._shard: tuple[int, list[str], list[list[str]]] = (-1, [], [])
        self._block: tuple[tuple[int, int], list[str], list[list[str]]] = ((-1, -1), [], [])

    def _read(self, shard: str, at: int, size: int) -> list[list[str]]:
        store, folder = _open(self.uri)
        with store.open_input_file(f"{folder}/{shard}") as f:
            f.seek(at)
            return _rows(f.read(size))

    def entry(self, key: str) -> list[str] | None:
        """(key, file, at, size) of ``key``; for sorted keys each directory and block is read once."""
        s = bisect_right(self.firsts, key) - 1
        if s < 0:
            return None
        _, shard, at, size = self.rows[s]
        if self._shard[0] != s:
            rows = self._read(shard, at, size)
            self._shard = (s, [r[0] for r in rows], rows)
        b = bisect_right(self._shard[1], key) - 1
        if self._block[0] != (s, b):
            rows = self._read(shard, int(self._shard[2][b][1]), int(self._shard[2][b][2]))
            self._block = ((s, b), [r[0] for r in rows], rows)
        _, names, rows = self._block
        i = bisect_left(names, key)
        return rows[i] if i < len(names) and names[i] == key else None


def _find(batches: Iterator[pa.RecordBatch], directory: Directory) -> Iterator[pa.RecordBatch]:
    """(key, file, at, size) of the asked keys that are there; keys come sorted, so a block is read once."""
    for batch in batches:
        found = ((key, directory.entry(key)) for key in batch.column("key").to_pylist())
        got = [(key, e[1], int(e[2]), int(e[3])) for key, e in found if e is not None]
        columns = list(zip(*got, strict=True)) or [[]] * 4
        yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(columns, (pa.string(), pa.string(), pa.int64(), pa.int64()), strict=True)], names=["key", "file", "at", "size"])


def _fetch(batches: Iterator[pa.RecordBatch], uri: str) -> Iterator[pa.RecordBatch]:
    """Payload length and digest of records by range reads; rows come sorted by file."""
    store, folder = _open(uri)
    name, stream = None, None
    for batch in batches:
        keys, sizes, digests = [], [], []
        for row in batch.to_pylist():
            if row["file"] != name:
                if stream is not None:
                    stream.close()
                name, stream = row["file"], store.open_input_file(f"{folder}/{row['file']}")
            stream.seek(row["at"])
            _, payload = parse(zlib.decompress(stream.read(row["size"]), 31))
            keys.append(row["key"])
            sizes.append(len(payload))
            digests.append(hashlib.sha256(payload).hexdigest())
        yield pa.RecordBatch.from_arrays([pa.array(keys, pa.string()), pa.array(sizes, pa.int64()), pa.array(digests, pa.string())], names=["got_key", "got_bytes", "got_digest"])
    if stream is not None:
        stream.close()


class _Part(io.RawIOBase):
    """The bytes begin..end of an open file as a stream."""

    def __init__(self, file, begin: int, end: int):
        self.file, self.left = file, end - begin
        file.seek(begin)

    def read(self, size: int = -1) -> bytes:
        data = self.file.read(self.left if size < 0 else min(size, self.left))
        self.left -= len(data)
        return data


_READ = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, target_key string, url string"


def _read(batches: Iterator[pa.RecordBatch], uri: str) -> Iterator[pa.RecordBatch]:
    store, folder = _open(uri)
    types = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.string())
    names = [f.split()[0] for f in _READ.split(", ")]

    def emit(rows):
        return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)

    for batch in batches:
        for name, begin, end in zip(*(batch.column(c).to_pylist() for c in ("file", "begin", "end")), strict=True):
            rows = []
            with store.open_input_file(f"{folder}/{name}") as f:
                for data in members(_Part(f, begin, end)):
                    head, payload = parse(data)
                    digest = head["WARC-Payload-Digest"].removeprefix("sha256:")
                    if head["WARC-Type"] == "response":
                        if hashlib.sha256(payload).hexdigest() != digest:
                            raise ValueError(f"{name}: a payload does not match its digest")
                        rows.append((_page(head["WARC-Record-ID"]), len(payload), digest, "response", None, None, head["WARC-Target-URI"]))
                    else:
                        rows.append((_page(head["WARC-Record-ID"]), None, digest, "revisit", _page(head["WARC-Refers-To"]), head["X-Refers-To-Key"], head["WARC-Target-URI"]))
                    if len(rows) == 5000:
                        yield emit(rows)
                        rows = []
            if rows:
                yield emit(rows)


# -- operator --------------------------------------------------------------------------------------
class Archive:
    """Written archives and their index: ``manifest``, ``directory`` (DataFrames) and the folders' URIs."""

    def __init__(self, manifest: DataFrame, directory: DataFrame, archives: str, index: str):
        self.manifest, self.directory, self.archives, self.index = manifest, directory, archives, index

    def lookup(self, keys: DataFrame) -> DataFrame:
        """(key, file, at, size) of the keys (column key) that the index holds; one row a key, however often it is held."""
        asked = materialize(keys.select("key").where("key IS NOT NULL").distinct(), "asked")
        rows = [(r.first, r.shard, r.at, r.size) for r in self.directory.select("first", "shard", "at", "size").collect()]
        shared = asked.sparkSession.sparkContext.broadcast(Directory(rows, self.index))
        tasks = max(1, -(-asked.count() // TASK_KEYS))
        return asked.repartitionByRange(tasks, "key").sortWithinPartitions("key").mapInArrow(lambda b: _find(b, shared.value), _MANIFEST)

    def fetch(self, places: DataFrame) -> DataFrame:
        """(got_key, got_bytes, got_digest) of the records at the given places, by range reads."""
        archives = self.archives
        places = materialize(places.select("key", "file", "at", "size"), "places")
        return places.repartitionByRange(_tasks(places, F.col("size")), "file", "at").sortWithinPartitions("file", "at").mapInArrow(lambda b: _fetch(b, archives), "got_key string, got_bytes long, got_digest string")

    def read(self) -> DataFrame:
        """Every record as a row of _READ; a task reads ranges of whole records, numbered by their bytes."""
        archives = self.archives
        ranges = self.manifest.groupBy("file", F.floor(F.col("at") / RANGE).alias("range")).agg(F.min("at").alias("begin"), F.max(F.col("at") + F.col("size")).alias("end"))
        ranges = materialize(ranges.select("file", "begin", "end"), "ranges")
        return ranges.repartition(_tasks(ranges, F.col("end") - F.col("begin"))).mapInArrow(lambda b: _read(b, archives), _READ)


def _tasks(rows: DataFrame, size: Column) -> int:
    """How many tasks read rows of so many bytes: by bytes, but two a core while there are rows enough."""
    found = rows.agg(F.sum(size).alias("size"), F.count(F.lit(1)).alias("n")).first()
    return max(1, min(found.n, max(2 * rows.sparkSession.sparkContext.defaultParallelism, -(-(found.size or 0) // TASK_BYTES))))


def write_archives(pages: DataFrame, *, page_id: str = "page_id", url: str = "url", html: str = "html", least: int = LEAST, lines: int = LINES) -> Archive:
    spark = pages.sparkSession
    payload = F.coalesce(F.col(html), F.lit("")).cast("binary")
    rows = pages.select(F.col(page_id).cast("long").alias("page_id"), F.col(url).cast("string").alias("url"), payload.alias("payload")).withColumn("digest", F.sha2("payload", 256))
    known = rows.where(F.octet_length("payload") >= least).select("page_id", "url", "digest")
    first = known.groupBy("digest").agg(F.min(F.struct(F.col("page_id").isNull().alias("none"), "page_id", "url")).alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1").drop("n")
    # verdicts are small rows; the payloads are joined to them by page, which spreads any hot payload
    verdicts = known.select("page_id", "digest").distinct().join(first, "digest").select(F.col("page_id").alias("v_page"), F.col("digest").alias("v_digest"), "first")
    judged = rows.join(verdicts, F.col("page_id").eqNullSafe(F.col("v_page")) & (F.col("digest") == F.col("v_digest")), "left").select("page_id", "url", "payload", "digest", "first")
    archives, index = new_path(spark, "warc"), new_path(spark, "index")
    manifest = materialize(judged.mapInArrow(lambda b: _write(b, archives), _MANIFEST), "manifest")
    packed = manifest.repartitionByRange("key").sortWithinPartitions("key").mapInArrow(lambda b: _pack_index(b, index, lines), "first string, shard string, at long, size long, n long")
    return Archive(manifest, materialize(packed, "directory"), archives, index)


def read_back(archive: Archive) -> DataFrame:
    """(page_id, payload_bytes, payload_digest, record_type, refers_to) of every record."""
    found = materialize(archive.read(), "records")
    revisits = found.where("record_type = 'revisit'")
    places = archive.lookup(revisits.select(F.col("target_key").alias("key")))
    got = archive.fetch(places)
    whole = revisits.join(got, revisits["target_key"] == got["got_key"], "left").select("page_id", F.col("got_bytes").alias("payload_bytes"), F.col("got_digest").alias("payload_digest"), "record_type", "refers_to")
    return found.where("record_type = 'response'").select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to").unionByName(whole)


def op7_warc(spark, sf_dir: str) -> DataFrame:
    return read_back(write_archives(spark.read.parquet(f"{sf_dir}/pages.parquet")))


ORACLE_SQL = f"""WITH p AS (SELECT page_id, strlen(coalesce(html, ''))::BIGINT AS payload_bytes, sha256(coalesce(html, '')) AS payload_digest FROM pages),
f AS (SELECT payload_digest, min(page_id) AS first FROM p WHERE payload_bytes >= {LEAST} GROUP BY payload_digest)
SELECT page_id, payload_bytes, payload_digest,
  CASE WHEN first IS NOT NULL AND first <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN first IS NOT NULL AND first <> page_id THEN first END AS refers_to
FROM p LEFT JOIN f USING (payload_digest)"""
