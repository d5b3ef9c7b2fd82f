"""WARC archives with a two-level capture index.

Writing: each task streams its pages into archive files of one gzip member per record and reports
where each record lies. Of equal payloads of at least ``LEAST_REVISIT`` bytes the one of the largest
page id is the response, the others are revisits that carry its id and the payload's digest.

Index: capture lines sorted by reversed-host URL key (then page id) are range-partitioned into
shards; a shard is a file of compressed blocks of ``BLOCK`` lines, and its directory holds the first
key, offset and length of each block. A lookup searches the shards' first keys, then the shard's
directory, then the block it has read by range, and so knows the file, offset and length of the
record; the record itself is one more range read. Nothing is read through but what is asked for.

Files go through ``pyarrow.fs`` to the shared folder (a local, HDFS or object store URI). A task that
runs again writes files of another name, and only the files that the index names are ever read.

Defined cases: null html is an empty payload, null urls get the empty key, a null page id is written as
``null``; repeated rows are records of their own (those that share the largest id are all responses); an
empty table gives no files and an empty result. Only the named columns are read.
"""

from __future__ import annotations

import base64
import bisect
import gzip
import hashlib
import uuid
import zlib
from collections import OrderedDict
from collections.abc import Iterator

import pyarrow as pa
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stackline.llm.joins import spread_join
from stackline.runtime import fresh_path, materialize, require_columns

LEAST_REVISIT = 1000
BLOCK = 512
ARCHIVE_BYTES = 1 << 30
READ_AHEAD = 4 << 20  # records that lie close together come in one read of about this size
CAPTURED = "1970-01-01T00:00:00Z"

_ENTRY = "skey string, file string, at bigint, length bigint"


def url_key(url: Column) -> Column:
    """Reversed host, then the rest of the URL: ``com,example,www)/path?query``; without white space."""
    clean = F.regexp_replace(F.coalesce(url, F.lit("")), r"[\x00-\x20]", "%20")
    parts = r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#]*)(.*)$"
    host = F.lower(F.regexp_extract(clean, parts, 1))
    keyed = F.concat(F.concat_ws(",", F.reverse(F.split(host, r"\."))), F.lit(")"), F.regexp_extract(clean, parts, 2))
    return F.when(clean.rlike(parts), keyed).otherwise(clean)


def sort_key(url: Column, page_id: Column) -> Column:
    """URL key and padded page id; the blank between them sorts before any character of a key."""
    padded = F.lpad(F.coalesce(page_id.cast("string"), F.lit("null")), 20, "0")
    return F.concat(url_key(url), F.lit(" "), padded)


def member(record: bytes) -> bytes:
    squeeze = zlib.compressobj(6, zlib.DEFLATED, 31)
    return squeeze.compress(record) + squeeze.flush()


def record_bytes(page_id: int | None, url: str | None, payload: bytes, digest: str, length: int, refers_to: int | None, revisit: bool) -> bytes:
    """One WARC record. A revisit has the HTTP headers of its payload, but not the payload."""
    name = "null" if page_id is None else page_id
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {length}\r\n\r\n".encode()
    block = http if revisit else http + payload
    lines = ["WARC/1.1", f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: <urn:page:{name}>", f"WARC-Date: {CAPTURED}"]
    if url is not None:
        lines.append("WARC-Target-URI: " + "".join(c if c > " " else "%20" for c in url))
    if revisit:
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers_to}>"]
    lines += [
        "WARC-Payload-Digest: sha1:" + base64.b32encode(bytes.fromhex(digest)).decode(),
        "Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}",
    ]
    return "\r\n".join(lines).encode("utf-8", "surrogatepass") + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse_record(raw: bytes) -> dict:
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode("utf-8", "surrogatepass").split("\r\n")
    named = dict(x.split(": ", 1) for x in lines[1:])
    block = rest[: int(named["Content-Length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    said = dict(x.split(": ", 1) for x in http.decode().split("\r\n")[1:])
    number = lambda x: None if x in (None, "null") else int(x)
    page = lambda key: number(named[key][len("<urn:page:") : -1]) if key in named else None
    revisit = named["WARC-Type"] == "revisit"
    return {
        "page_id": page("WARC-Record-ID"), "url": named.get("WARC-Target-URI"), "payload": None if revisit else payload,
        "payload_bytes": int(said["Content-Length"]) if revisit else len(payload),
        "payload_digest": base64.b32decode(named["WARC-Payload-Digest"].removeprefix("sha1:")).hex() if revisit else hashlib.sha1(payload).hexdigest(),
        "record_type": named["WARC-Type"], "refers_to": page("WARC-Refers-To"),
    }


def open_store(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri)


class _Writer:
    """Archive files of bounded size in one folder, named after the attempt that writes them."""

    def __init__(self, uri: str, stem: str, suffix: str) -> None:
        self.store, self.dir = open_store(uri)
        self.stem, self.suffix, self.count, self.out, self.at = stem, suffix, 0, None, 0

    def put(self, data: bytes) -> tuple[str, int]:
        if self.out is None or self.at >= ARCHIVE_BYTES:
            self.close()
            self.name = f"{self.stem}-{self.count:05d}{self.suffix}"
            self.count += 1
            self.out, self.at = self.store.open_output_stream(f"{self.dir}/{self.name}", compression=None), 0
        at = self.at
        self.out.write(data)
        self.at += len(data)
        return self.name, at

    def close(self) -> None:
        if self.out is not None:
            self.out.close()
            self.out = None


def _attempt() -> str:
    task = TaskContext.get()
    return f"{task.partitionId() if task else 0:06d}-{task.taskAttemptId() if task else 0}-{uuid.uuid4().hex[:8]}"


def _make(uri: str) -> None:
    store, path = open_store(uri)
    store.create_dir(path, recursive=True)


def write_archives(pages: DataFrame, uri: str, least_revisit: int = LEAST_REVISIT) -> DataFrame:
    """Write every page; one entry per record: sort key, file, offset, length."""
    require_columns(pages, ["page_id", "url", "html"])
    payload = F.coalesce(F.col("html"), F.lit("")).cast("binary")
    facts = pages.select("page_id", "url", payload.alias("payload")).withColumns(
        {"n": F.octet_length("payload").cast("long"), "digest": F.sha1("payload")}
    )
    again = materialize(
        facts.filter(F.col("n") >= least_revisit).groupBy("digest")
        .agg(F.max("page_id").alias("first"), F.count(F.lit(1)).alias("rows")).filter("rows > 1").select(F.col("digest").alias("k"), "first", "rows"),
        "payloads",
    )
    # Payloads too short to be shared get a key of their own, so that none is hot.
    key = F.when(F.col("n") >= least_revisit, F.col("digest")).otherwise(F.concat(F.lit("-"), F.xxhash64("page_id", "url").cast("string")))
    joined = spread_join(facts.withColumn("k", key), again, "k", "rows", by="page_id", how="left")
    rows = joined.select(
        "page_id", "url", "payload", "digest", "n", "first", sort_key(F.col("url"), F.col("page_id")).alias("skey"),
        (F.col("first").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first"))).alias("revisit"),
    )
    _make(uri)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        writer = _Writer(uri, "archive-" + _attempt(), ".warc.gz")
        for batch in batches:
            keys, files, ats, lengths = [], [], [], []
            for page_id, url, raw, digest, n, first, skey, revisit in zip(*(batch.column(i) for i in range(8)), strict=True):
                data = member(record_bytes(page_id.as_py(), url.as_py(), raw.as_py(), digest.as_py(), n.as_py(), first.as_py(), revisit.as_py()))
                name, at = writer.put(data)
                keys.append(skey.as_py())
                files.append(name)
                ats.append(at)
                lengths.append(len(data))
            yield pa.RecordBatch.from_arrays(
                [pa.array(keys, pa.string()), pa.array(files, pa.string()), pa.array(ats, pa.int64()), pa.array(lengths, pa.int64())],
                names=["skey", "file", "at", "length"],
            )
        writer.close()

    return materialize(rows.mapInArrow(run, _ENTRY), "entries")


def write_index(entries: DataFrame, uri: str, shards: int | None = None, block: int = BLOCK) -> list[tuple[str, str, int, int]]:
    """Write shards of compressed blocks; returns (first key, file, directory offset, directory length) per shard, sorted."""
    spark = entries.sparkSession
    shards = shards or int(spark.conf.get("spark.sql.shuffle.partitions"))
    placed = entries.repartitionByRange(shards, "skey", "file", "at").sortWithinPartitions("skey", "file", "at")
    _make(uri)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        writer = _Writer(uri, "index-" + _attempt(), ".idx")
        directory: list[str] = []
        lines: list[str] = []
        first = None

        def flush() -> None:
            data = gzip.compress("\n".join(lines).encode("utf-8", "surrogatepass"), 6, mtime=0)
            name, at = writer.put(data)
            directory.append(f"{lines[0].split(chr(9))[0]}\t{name}\t{at}\t{len(data)}")
            lines.clear()

        for batch in batches:
            for skey, file, at, length in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                first = skey if first is None else first
                lines.append(f"{skey}\t{file}\t{at}\t{length}")
                if len(lines) == block:
                    flush()
        if lines:
            flush()
        writer.close()
        if first is not None:
            closing = _Writer(uri, "directory-" + _attempt(), ".idx")
            data = gzip.compress("\n".join(directory).encode("utf-8", "surrogatepass"), 6, mtime=0)
            name, at = closing.put(data)
            closing.close()
            yield pa.RecordBatch.from_arrays([pa.array([first]), pa.array([name]), pa.array([at], pa.int64()), pa.array([len(data)], pa.int64())], names=["first", "file", "at", "length"])

    # One row per shard comes to the driver: as many as the index has partitions.
    rows = materialize(placed.mapInArrow(run, "first string, file string, at bigint, length bigint"), "shards").collect()
    return sorted((r["first"], r["file"], r["at"], r["length"]) for r in rows)


class _Recent(OrderedDict):
    """The last few things read."""

    def __init__(self, most: int) -> None:
        super().__init__()
        self.most = most

    def get_or(self, key, make):
        if key in self:
            self.move_to_end(key)
        else:
            self[key] = make()
            if len(self) > self.most:
                self.popitem(last=False)
        return self[key]


class Index:
    """Search in the two levels; keeps the last few directories and blocks."""

    def __init__(self, uri: str, shards: list[tuple[str, str, int, int]]) -> None:
        self.store, self.dir = open_store(uri)
        self.shards, self.firsts = shards, [s[0] for s in shards]
        self.directories, self.blocks, self.reads = _Recent(4), _Recent(8), 0

    def _range(self, file: str, at: int, length: int) -> list[list[str]]:
        self.reads += 1
        with self.store.open_input_file(f"{self.dir}/{file}") as f:
            raw = f.read_at(length, at)
        return [x.split("\t") for x in gzip.decompress(raw).decode("utf-8", "surrogatepass").split("\n")]

    def _directory(self, s: int) -> tuple[list[str], list[list[str]]]:
        rows = self.directories.get_or(s, lambda: (lambda r: ([x[0] for x in r], r))(self._range(*self.shards[s][1:])))
        return rows

    def _block(self, file: str, at: str, length: str) -> tuple[list[str], list[list[str]]]:
        return self.blocks.get_or((file, at), lambda: (lambda r: ([x[0] for x in r], r))(self._range(file, int(at), int(length))))

    def find(self, low: str, high: str) -> Iterator[tuple[str, str, int, int]]:
        """Entries with low <= sort key <= high, in order."""
        s = max(0, bisect.bisect_left(self.firsts, low) - 1)
        while s < len(self.shards) and self.firsts[s] <= high:
            firsts, rows = self._directory(s)
            b = max(0, bisect.bisect_left(firsts, low) - 1)
            while b < len(rows) and firsts[b] <= high:
                keys, lines = self._block(*rows[b][1:])
                for i in range(bisect.bisect_left(keys, low), bisect.bisect_right(keys, high)):
                    yield lines[i][0], lines[i][1], int(lines[i][2]), int(lines[i][3])
                b += 1
            s += 1


def locate(queries: DataFrame, uri: str, shards: list[tuple[str, str, int, int]]) -> DataFrame:
    """From distinct ``low, high`` key ranges: the entries in them. Sorted queries meet blocks in order."""
    spark = queries.sparkSession
    held = spark.sparkContext.broadcast(shards)  # one row per index partition

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = Index(uri, held.value) if held.value else None
        for batch in batches:
            found = [e for low, high in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for e in (index.find(low, high) if index else ())]
            cols = list(zip(*found, strict=True)) or [(), (), (), ()]
            yield pa.RecordBatch.from_arrays(
                [pa.array(cols[0], pa.string()), pa.array(cols[1], pa.string()), pa.array(cols[2], pa.int64()), pa.array(cols[3], pa.int64())],
                names=["skey", "file", "at", "length"],
            )

    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    asked = queries.repartitionByRange(parts, "low", "high").sortWithinPartitions("low", "high")
    return asked.mapInArrow(run, _ENTRY)


_READ = "page_id bigint, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint"


def read_records(located: DataFrame, uri: str, with_payload: bool = False) -> DataFrame:
    """Records at the given places by range reads; neighbours in a file come in one read."""
    spark = located.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    near = located.repartitionByRange(parts, "file", "at").sortWithinPartitions("file", "at").select("file", "at", "length")
    schema = _READ + (", url string, payload binary" if with_payload else "")
    names = [c.split()[0] for c in schema.split(", ")]
    kinds = {"bigint": pa.int64(), "string": pa.string(), "binary": pa.binary()}
    types = [kinds[c.split()[1]] for c in schema.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, folder = open_store(uri)
        source, opened = None, None
        for batch in batches:
            wanted = list(zip(*(c.to_pylist() for c in batch.columns), strict=True))
            i = 0
            while i < len(wanted):
                file, start, _ = wanted[i]
                j, end = i, start
                while j < len(wanted) and wanted[j][0] == file and wanted[j][1] - end < (1 << 16) and (j == i or wanted[j][1] + wanted[j][2] - start <= READ_AHEAD):
                    end = max(end, wanted[j][1] + wanted[j][2])
                    j += 1
                if opened != file:
                    if source is not None:
                        source.close()
                    source, opened = store.open_input_file(f"{folder}/{file}"), file
                raw = source.read_at(end - start, start)
                got = [parse_record(zlib.decompress(raw[at - start : at - start + n], 31)) for _, at, n in wanted[i:j]]
                yield pa.RecordBatch.from_arrays([pa.array([g[n] for g in got], t) for n, t in zip(names, types, strict=True)], names=names)
                i = j
        if source is not None:
            source.close()

    return near.mapInArrow(run, schema)


class CaptureStore:
    """Archives and index of one set of pages below one folder."""

    def __init__(self, spark, uri: str, shards: list[tuple[str, str, int, int]]) -> None:
        self.spark, self.uri, self.shards = spark, uri, shards

    @classmethod
    def build(cls, pages: DataFrame, uri: str | None = None, block: int = BLOCK) -> CaptureStore:
        spark = pages.sparkSession
        uri = uri or fresh_path(spark, "captures")
        entries = write_archives(pages, uri + "/archive")
        return cls(spark, uri, write_index(entries, uri + "/index", block=block))

    def lookup(self, urls: DataFrame, with_payload: bool = True) -> DataFrame:
        """All captures of the given ``url`` values."""
        key = url_key(F.col("url"))
        ranges = urls.select(F.concat(key, F.lit(" ")).alias("low"), F.concat(key, F.lit(" ~")).alias("high")).distinct()
        return read_records(locate(ranges, self.uri + "/index", self.shards), self.uri + "/archive", with_payload)

    def captures(self, pages: DataFrame) -> DataFrame:
        """Records of the given ``url, page_id`` rows, each key looked up in the index."""
        key = sort_key(F.col("url"), F.col("page_id"))
        ranges = pages.select(key.alias("low")).distinct().withColumn("high", F.col("low"))
        return read_records(locate(ranges, self.uri + "/index", self.shards), self.uri + "/archive")


def round_trip(pages: DataFrame) -> DataFrame:
    """Write all pages, then read each back through the index."""
    return CaptureStore.build(pages).captures(pages)
