"""WARC archives of pages and a two-level index of their captures.

Archives hold one gzip member per record. The index has two levels: lines sorted by reversed-host
URL key, packed into compressed blocks of a bounded number of lines, and a sparse directory with the
first and last key of every block. A lookup searches the directory, range-reads the blocks that can
hold the key, searches within them, and range-reads the records.

Archive and block files are written by tasks under names that carry the task attempt, and only
what a finished task reported is ever read, so retried and lost tasks leave no wrong rows.

Defined cases: null or empty html is an empty payload; a null URL has the empty key; rows that
repeat a page_id are each a record; a null page_id is the smallest. The files are reached through
pyarrow.fs, so the shared folder may be local, hdfs://, s3:// or gs://.
"""

from __future__ import annotations

import base64
import hashlib
import re
import zlib
from bisect import bisect_left, bisect_right
from collections import OrderedDict, defaultdict
from dataclasses import dataclass

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

CAPTURE = "url_key string, page_id string, record_type string, digest string, refers_to string, file string, offset long, length long"
BLOCK = "block string, first_key string, last_key string, n_lines int, file string, offset long, length long"
NAMES = [x.split()[0] for x in CAPTURE.split(", ")]
DATE = "1970-01-01T00:00:00Z"  # the pages table has no time of capture
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


@dataclass
class Archive:
    """Where a set of archives and its index are."""

    path: str
    captures: DataFrame
    directory: DataFrame


def url_key(url: str | None) -> str:
    """Host labels in reverse order, then the path; without scheme, user, fragment and a leading www."""
    m = re.match(r"(?:[a-zA-Z][\w+.-]*:)?(?://)?(?:[^/?#@]*@)?([^/?#]*)([^#]*)", url or "", re.S)
    host, rest = m[1].lower(), m[2]
    host, _, port = host.partition(":")
    labels = [x for x in host.split(".") if x]
    if labels[:1] == ["www"] and len(labels) > 2:
        labels = labels[1:]
    key = ",".join(labels[::-1]) + (f":{port}" if port not in ("", "80", "443") else "") + (")" if url else "") + rest
    return re.sub(r"[\x00-\x20\x7f]", lambda x: f"%{ord(x[0]):02X}", key)


def base32_digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def _one_line(s: str) -> str:
    return re.sub(r"[\r\n]", lambda x: f"%{ord(x[0]):02X}", s)


def record(page_id, url: str | None, payload: bytes, digest: str, refers_to) -> bytes:
    """One WARC/1.1 record; a revisit keeps the HTTP head and leaves the payload out."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    body = http + payload if refers_to is None else http
    head = ["WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: <urn:page:{page_id}>", f"WARC-Date: {DATE}", f"WARC-Target-URI: {_one_line(url or '')}", f"WARC-Payload-Digest: sha1:{digest}", "Content-Type: application/http; msgtype=response"]
    if refers_to is not None:
        head += [f"WARC-Refers-To: <urn:page:{refers_to}>", f"WARC-Profile: {PROFILE}"]
    return "\r\n".join([*head, f"Content-Length: {len(body)}", "", ""]).encode() + body + b"\r\n\r\n"


def parse(raw: bytes) -> dict:
    """A record's named fields, its HTTP content length and its payload; broken lengths raise ValueError."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if lines[0] != "WARC/1.1":
        raise ValueError("not a WARC/1.1 record")
    out = dict(x.split(": ", 1) if ": " in x else (x.rstrip(":"), "") for x in lines[1:])
    n = int(out["Content-Length"])
    if len(rest) != n + 4:
        raise ValueError("record of a wrong length")
    http, _, payload = rest[:n].partition(b"\r\n\r\n")
    out["payload"], out["size"] = payload, int(re.search(rb"Content-Length: (\d+)", http)[1])
    return out


def _gz(data: bytes, level: int = 2) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(data) + z.flush()


class _Appender:
    """Files of one task, rolled at `most` bytes, opened on the first write."""

    def __init__(self, folder: str, stem: str, ending: str, most: int):
        from pyarrow import fs

        self.fs, self.folder = fs.FileSystem.from_uri(folder)
        c = TaskContext.get()
        self.stem, self.ending, self.most, self.n, self.out, self.at = f"{stem}-{c.partitionId():06d}-{c.taskAttemptId()}", ending, most, 0, None, 0

    def add(self, data: bytes) -> tuple[str, int, int]:
        if self.out is None or self.at >= self.most:
            self.close()
            self.n += 1
            self.fs.create_dir(self.folder, recursive=True)
            self.name, self.at = f"{self.stem}-{self.n:04d}{self.ending}", 0
            self.out = self.fs.open_output_stream(f"{self.folder}/{self.name}", compression=None)
        self.out.write(data)
        self.at += len(data)
        return self.name, self.at - len(data), len(data)

    def close(self):
        if self.out is not None:
            self.out.close()
            self.out = None


class _Reader:
    """Range reads, with at most 32 files open."""

    def __init__(self, folder: str):
        from pyarrow import fs

        self.fs, self.folder = fs.FileSystem.from_uri(folder)
        self.open: OrderedDict = OrderedDict()

    def __call__(self, name: str, offset: int, length: int) -> bytes:
        f = self.open.pop(name, None) or self.fs.open_input_file(f"{self.folder}/{name}")
        self.open[name] = f
        if len(self.open) > 32:
            self.open.popitem(last=False)[1].close()
        data = f.read_at(length, offset)
        if len(data) != length:
            raise OSError(f"{name}: {len(data)} of {length} bytes at {offset}")
        return zlib.decompress(data, 31)


def write(pages: DataFrame, path: str, min_revisit_bytes: int = 0, block_lines: int = 3000, file_mb: int = 256, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> Archive:
    """Archives and index of every row. Of equal payloads of min_revisit_bytes or more, the record with
    the largest id is the response and the others are revisits of it."""
    spark = pages.sparkSession
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.coalesce(F.col(html_col).cast("string"), F.lit("")).alias("html"))
    rows = rows.withColumn("sha", F.sha1(F.encode("html", "UTF-8")))
    # equal payloads often hold one group of a third of all rows: the maximum is pre-aggregated, and only
    # digests that occur twice and are long enough go into the join, whose skewed side Spark splits
    last = rows.where(F.octet_length("html") >= min_revisit_bytes).groupBy("sha").agg(F.max("page_id").alias("holder"), F.count("*").alias("n")).where("n > 1").drop("n")
    rows = rows.join(last, "sha", "left").select("page_id", "url", "html", F.when(~F.col("holder").eqNullSafe(F.col("page_id")), F.col("holder")).alias("refers"))

    def archive(batches):
        out = _Appender(path, "records", ".warc.gz", file_mb << 20)
        for b in common.slices(batches, 512, 16):
            got = []
            for page, url, payload, refers in zip(b.column("page_id").to_pylist(), b.column("url").to_pylist(), common.texts(b, "html"), b.column("refers").to_pylist()):
                digest = base32_digest(payload)
                where = out.add(_gz(record(page, url, payload, digest, refers)))
                got.append((url_key(url), str(page), "response" if refers is None else "revisit", digest, None if refers is None else str(refers), *where))
            yield _batch(got)
        out.close()

    def _batch(got):
        types = [pa.string()] * 6 + [pa.int64()] * 2
        return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*got), types)], NAMES)

    captures = common.saved(rows.mapInArrow(archive, CAPTURE), "captures")

    def pack(batches):
        out = _Appender(path, "index", ".cdx.gz", file_mb << 20)
        held: list[tuple] = []

        def flush(some):
            data = "".join("\t".join("-" if x is None else str(x) for x in r) + "\n" for r in some).encode()
            name, offset, length = out.add(_gz(data, 6))
            return (f"{name}:{offset}", some[0][0], some[-1][0], len(some), name, offset, length)

        def rows_of(found):
            return pa.RecordBatch.from_pydict(dict(zip(["block", "first_key", "last_key", "n_lines", "file", "offset", "length"], map(list, zip(*found)))), schema=pa.schema([("block", pa.string()), ("first_key", pa.string()), ("last_key", pa.string()), ("n_lines", pa.int32()), ("file", pa.string()), ("offset", pa.int64()), ("length", pa.int64())]))

        for b in common.slices(batches, block_lines, 64):
            held += zip(*(b.column(k).to_pylist() for k in NAMES))
            found = []
            while len(held) >= block_lines:
                found.append(flush(held[:block_lines]))
                held = held[block_lines:]
            if found:
                yield rows_of(found)
        if held:
            yield rows_of([flush(held)])
        out.close()

    # the page id behind the key splits even a key that a third of all captures share
    ordered = captures.repartitionByRange(F.col("url_key"), F.col("page_id")).sortWithinPartitions("url_key", "page_id")
    return Archive(path, captures, common.saved(ordered.mapInArrow(pack, BLOCK), "directory"))


RECORD = "page_id long, url string, url_key string, record_type string, payload_bytes long, payload_digest string, refers_to long, payload binary"


def read(archive: Archive, keys: DataFrame, key_col: str = "url_key", with_payload: bool = False, directory_rows: int = 500_000) -> DataFrame:
    """The records of all captures under the keys, each read from its archive by range.

    The directory is broadcast while it has at most directory_rows rows; beyond that the keys meet
    the blocks' lines in a shuffle join. A record whose payload doesn't have its digest raises ValueError."""
    path, spark = archive.path, keys.sparkSession
    wanted = keys.select(F.col(key_col).alias("url_key")).where("url_key is not null").distinct()

    def fetch(lines, get):
        """lines: of the index, in any order; records are read file by file in order of their offsets."""
        out = defaultdict(list)
        for r in sorted(lines, key=lambda x: (x[5], int(x[6]))):
            x = parse(get(r[5], int(r[6]), int(r[7])))
            digest = x["WARC-Payload-Digest"].removeprefix("sha1:")
            kind, refers = x["WARC-Type"], re.search(r"urn:page:(-?\d+)", x.get("WARC-Refers-To", ""))
            if kind == "response" and base32_digest(x["payload"]) != digest:
                raise ValueError(f"{r[5]}: payload at {r[6]} doesn't have its digest")
            page = re.search(r"urn:page:(-?\d+)", x["WARC-Record-ID"])
            for k, v in zip(("page_id", "url", "url_key", "record_type", "payload_bytes", "payload_digest", "refers_to", "payload"), (page and int(page[1]), x["WARC-Target-URI"], r[0], kind, x["size"], digest, refers and int(refers[1]), x["payload"] if with_payload and kind == "response" else None)):
                out[k].append(v)
        return pa.RecordBatch.from_pydict(dict(out), schema=pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("url_key", pa.string()), ("record_type", pa.string()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("refers_to", pa.int64()), ("payload", pa.binary())]))

    if archive.directory.count() > directory_rows:
        def direct(batches):
            get = _Reader(path)
            for b in common.slices(batches, 512):
                yield fetch(list(zip(*(b.column(k).to_pylist() for k in NAMES))), get)

        lines = archive.directory.mapInArrow(_lines(path), CAPTURE)
        return lines.join(wanted, "url_key", "left_semi").select(*NAMES).mapInArrow(direct, RECORD)

    blocks = sorted((r.first_key, r.last_key, r.file, r.offset, r.length) for r in archive.directory.collect())
    sent = spark.sparkContext.broadcast(blocks)

    def locate(batches):
        found = sent.value
        firsts, lasts = [x[0] for x in found], [x[1] for x in found]
        for b in common.slices(batches, 4096):
            out = [(i, k) for k in b.column(0).to_pylist() for i in range(bisect_left(lasts, k), bisect_right(firsts, k))]
            yield pa.RecordBatch.from_pydict({"block": [x[0] for x in out], "url_key": [x[1] for x in out]}, schema=pa.schema([("block", pa.int32()), ("url_key", pa.string())]))

    def load(batches):
        get, found, last, lines, firsts = _Reader(path), sent.value, None, [], []
        for b in common.slices(batches, 1024):
            hits = []
            for i, k in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                if i != last:
                    last, lines = i, [x.split("\t") for x in get(*found[i][2:]).decode().split("\n")[:-1]]
                    firsts = [x[0] for x in lines]
                hits += lines[bisect_left(firsts, k) : bisect_right(firsts, k)]
            for at in range(0, len(hits), 512):
                yield fetch(hits[at : at + 512], get)

    parts = max(1, min(len(blocks), int(spark.conf.get("spark.sql.shuffle.partitions"))))
    return wanted.mapInArrow(locate, "block int, url_key string").repartition(parts, "block").sortWithinPartitions("block", "url_key").mapInArrow(load, RECORD)


def _lines(path: str):
    def run(batches):
        get = _Reader(path)
        for b in batches:
            for name, offset, length in zip(*(b.column(k).to_pylist() for k in ("file", "offset", "length"))):
                rows = [[None if v == "-" else v for v in x.split("\t")] for x in get(name, offset, length).decode().split("\n")[:-1]]
                cols = list(zip(*rows))
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.string()) if i < 6 else pa.array([int(v) for v in c], pa.int64()) for i, c in enumerate(cols)], NAMES)

    return run


def keys_of(pages: DataFrame, url_col: str = "url") -> DataFrame:
    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_pydict({"url_key": [url_key(x) for x in b.column(0).to_pylist()]}, schema=pa.schema([("url_key", pa.string())]))

    return pages.select(F.col(url_col).cast("string").alias("url")).mapInArrow(run, "url_key string")


def op10_warc_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = common.table(spark, sf_dir, "pages")
    archive = write(pages, common.new_path(spark, "warc"))
    return read(archive, keys_of(pages)).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


OP10_SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS h, sha1(coalesce(html, '')) AS x FROM pages),
q AS (SELECT page_id, strlen(h) AS payload_bytes, x, max(page_id) OVER (PARTITION BY x) AS holder FROM p)
SELECT page_id, payload_bytes::BIGINT AS payload_bytes,
  array_to_string([substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + ((('0x' || substr(x, 1 + 10 * (i // 8), 10))::BIGINT >> (35 - 5 * (i % 8))) & 31)::INT, 1) FOR i IN range(32)], '') AS payload_digest,
  CASE WHEN holder = page_id THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN holder <> page_id THEN holder END AS refers_to
FROM q
"""
