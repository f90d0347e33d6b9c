"""Operator 8: WARC archives with revisit records, and a globally ordered index of captures.

Writing.  Payload digests are grouped; of equal payloads, the record with the largest id is
the response and the others become revisit records that refer to it.  Only ids and digests
are shuffled for this.  Each record is a gzip member of its own (several if it is very long), so a reader can start at
any record.  A task puts records together to files of about ``file_bytes``, and each file is
one row of Spark's text writer, whose commit protocol lets a lost executor leave no half file.

Reading.  Files are parsed as streams by the lengths in the headers, whatever bytes payloads
hold; each response's digest is computed again and compared with its header.

Index merge.  A file's captures, sorted by URL key and time, form a run.  Runs are cut by key
ranges of about ``range_rows`` captures, which bounds what a task holds however large the archive is; each range is merged by a loser tree
over its stretches of the runs, and a capture's position is its place in the range after the counts of all
ranges before.  A url with very many captures is split between ranges by time, id and run.

Edges: a null payload is empty; a null url has no target header; line breaks in urls are
percent-encoded; ids may be negative or of any size, and rows without one are responses; records with equal ids and payloads
are all responses; an empty table gives an archive without records and no rows.
"""

from __future__ import annotations

import base64
import hashlib
import re
import zlib

import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

from .scratch import Scratch

CRLF = "\r\n"
#: Fixed value: the profile of revisits by equal payload (WARC 1.1).
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
RECORD = "urn:page:"
#: Seconds after which times made from ids start again, so that years keep four digits.
CYCLE = 4_000_000_000


def captures(pages: DataFrame, key: str = "page_id", payload: str = "html", least_bytes: int = 0, time=None) -> DataFrame:
    """id, url, at, body, bytes, digest (20 bytes), and refers_to for those that revisit an equal payload.

    ``time`` is a timestamp column; without one, captures are a second apart in order of ids (modulo CYCLE).
    """
    made = F.timestamp_seconds(F.pmod(F.coalesce(F.col(key).cast("long"), F.lit(0)), F.lit(CYCLE)))
    at = F.coalesce(time, F.timestamp_seconds(F.lit(0))) if time is not None else made
    base = pages.select(F.col(key).cast("long").alias("id"), F.col("url").cast("string").alias("url"), F.date_format(at, "yyyy-MM-dd'T'HH:mm:ss'Z'").alias("at"), F.coalesce(F.col(payload), F.lit("")).cast("binary").alias("body"))
    base = base.select("id", "url", "at", "body", F.octet_length("body").cast("long").alias("bytes"), F.unhex(F.sha1("body")).alias("digest"))
    light = base.select("id", "digest").where(F.col("bytes") >= least_bytes) if least_bytes else base.select("id", "digest")
    last = light.groupBy("digest").agg(F.max("id").alias("refers_to"))
    again = light.join(last, "digest").where("id < refers_to").select("id", "digest", "refers_to").distinct()
    return base.join(again, ["id", "digest"], "left")


def record(id_, url, at: str, body: bytes, digest: bytes, refers_to) -> bytes:
    """One record; the payload of a revisit is left out."""
    again = refers_to is not None
    http = f"HTTP/1.1 200 OK{CRLF}Content-Type: text/html; charset=utf-8{CRLF}Content-Length: {len(body)}{CRLF * 2}".encode()
    block = http if again else http + body
    head = ["WARC/1.1", f"WARC-Type: {'revisit' if again else 'response'}", f"WARC-Record-ID: <{RECORD}{'' if id_ is None else id_}>", f"WARC-Date: {at}"]
    if url is not None:
        head.append("WARC-Target-URI: " + url.replace("\r", "%0D").replace("\n", "%0A"))
    head.append("WARC-Payload-Digest: sha1:" + base64.b32encode(digest).decode())
    if again:
        head += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: <{RECORD}{refers_to}>"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return (CRLF.join(head) + CRLF * 2).encode("utf-8", "surrogatepass") + block + b"\r\n\r\n"


def _packed(raw: bytes, piece: int = 8 << 20) -> bytes:
    """A record as a gzip member, a very long one as several."""
    out = []
    for i in range(0, len(raw), piece):
        z = zlib.compressobj(6, zlib.DEFLATED, 31)
        out += [z.compress(raw[i : i + piece]), z.flush()]
    return b"".join(out)


def _files(batches, gz: bool, file_bytes: int):
    """Whole files without their last byte, which the text writer puts there as its line end.

    The last byte of a gzip member of less than 16 MB is 0 (the high byte of its length), that of a plain record a line feed.
    """
    held, size = [], 0
    for batch in batches:
        for row in zip(*(batch.column(c).to_pylist() for c in ("id", "url", "at", "body", "digest", "refers_to")), strict=True):
            data = record(*row)
            held.append(_packed(data) if gz else data)
            size += len(held[-1])
            if size >= file_bytes:
                yield pa.RecordBatch.from_arrays([pa.array([b"".join(held)[:-1]], pa.binary())], names=["value"])
                held, size = [], 0
    if held:
        yield pa.RecordBatch.from_arrays([pa.array([b"".join(held)[:-1]], pa.binary())], names=["value"])


def write(found: DataFrame, path: str, compression: str = "gzip", file_bytes: int = 32 << 20) -> None:
    """WARC files of about file_bytes, larger only where one record is."""
    gz = compression == "gzip"
    rows = found.select("id", "url", "at", "body", "digest", "refers_to").mapInArrow(lambda it: _files(it, gz, file_bytes), "value binary")
    out = rows.select(F.col("value").cast("string").alias("value")).write.mode("overwrite")
    out.option("lineSep", "\0" if gz else "\n").option("maxRecordsPerFile", 1).text(path, compression="none")


class _Stream:
    """Bytes of a plain or gzip file that is in memory as it lies on disk, unpacked a piece at a time."""

    def __init__(self, raw, piece: int = 1 << 18):
        self.raw, self.at, self.piece, self.buf = memoryview(raw), 0, piece, bytearray()
        self.unzip = zlib.decompressobj(31) if bytes(self.raw[:2]) == b"\x1f\x8b" else None

    def more(self) -> bool:
        if self.at >= len(self.raw):
            return False
        part = self.raw[self.at : self.at + self.piece]
        self.at += len(part)
        while True:
            self.buf += self.unzip.decompress(part) if self.unzip else part
            if not (self.unzip and self.unzip.eof and self.unzip.unused_data):
                break
            part, self.unzip = self.unzip.unused_data, zlib.decompressobj(31)
        return True

    def line_block(self) -> bytes | None:
        """Up to the next empty line."""
        start = 0
        while (i := self.buf.find(b"\r\n\r\n", start)) < 0:
            start = max(0, len(self.buf) - 3)
            if not self.more():
                return None
        out = bytes(self.buf[:i])
        del self.buf[: i + 4]
        return out

    def take(self, n: int) -> bytes:
        while len(self.buf) < n and self.more():
            pass
        if len(self.buf) < n:
            raise ValueError("record is cut off")
        out = bytes(self.buf[:n])
        del self.buf[:n]
        return out


def records(raw):
    """(headers, payload or None, payload length) of each record of one file."""
    s = _Stream(raw)
    while (head := s.line_block()) is not None:
        lines = head.lstrip(b"\r\n").decode("utf-8").split("\r\n")
        if not lines[0].startswith("WARC/"):
            raise ValueError("not a WARC record")
        fields = {k.lower(): v for k, _, v in (x.partition(": ") for x in lines[1:])}
        block = s.take(int(fields["content-length"]))
        s.take(4)
        http, _, payload = block.partition(b"\r\n\r\n")
        said = int(re.search(rb"Content-Length: (\d+)", http)[1])
        again = fields["warc-type"] == "revisit"
        if not again and len(payload) != said:
            raise ValueError("payload is cut off")
        yield fields, None if again else payload, said


def url_key(url: str | None) -> str:
    """Sort-friendly form: host labels from the top down, then path and query, in lower case, without www and port."""
    if not url:
        return ""
    rest = url.partition("://")[2] or url
    host, slash, path = re.match(r"(?s)([^/?#]*)(/?)([^#]*)", rest).groups()
    host = re.sub(r"^www\d*\.", "", host.rpartition("@")[2].partition(":")[0].lower())
    return ",".join(reversed(host.split("."))) + ")" + (slash or "/") + path.lower()


_INDEX = "url_key string, captured_at string, page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, run long, seq long"
_NAMES = [x.split()[0] for x in _INDEX.split(", ")]


def _read_runs(batches):
    for batch in batches:
        for path, raw in zip(batch.column("path").to_pylist(), batch.column("content"), strict=True):
            rows = []
            for fields, payload, said in records(raw.as_buffer()):
                digest = fields["warc-payload-digest"].removeprefix("sha1:")
                if payload is not None and base64.b32encode(hashlib.sha1(payload).digest()).decode() != digest:
                    raise ValueError(f"payload digest differs in {path}")
                own, other = (re.search(r"(-?\d+)>$", fields.get(k, "")) for k in ("warc-record-id", "warc-refers-to"))
                rows.append((url_key(fields.get("warc-target-uri")), fields["warc-date"], int(own[1]) if own else None, said, digest, fields["warc-type"], int(other[1]) if other else None))
            rows.sort(key=lambda r: (r[0], r[1], -1 if r[2] is None else r[2]))
            run = int.from_bytes(hashlib.blake2b(path.rpartition("/")[2].encode(), digest_size=7).digest(), "big")
            for a in range(0, len(rows), 5000):
                part = rows[a : a + 5000]
                cols = list(zip(*part, strict=True))
                yield pa.RecordBatch.from_arrays([pa.array(cols[0]), pa.array(cols[1]), pa.array(cols[2], pa.int64()), pa.array(cols[3], pa.int64()), pa.array(cols[4]), pa.array(cols[5]), pa.array(cols[6], pa.int64()), pa.array([run] * len(part), pa.int64()), pa.array(range(a, a + len(part)), pa.int64())], names=_NAMES)


class LoserTree:
    """Merges k sorted sequences of (key, value): each pull replays one path from a leaf to the root."""

    def __init__(self, sources: list):
        self.sources = [iter(s) for s in sources]
        self.heads = [next(s, None) for s in self.sources]
        self.k = max(1, len(self.heads))
        self.losers = [-1] * self.k
        self.winner = -1
        for leaf in range(len(self.heads)):
            self._play(leaf, building=True)

    def _beats(self, a: int, b: int) -> bool:
        x, y = self.heads[a], self.heads[b]
        return x is not None and (y is None or (x[0], a) < (y[0], b))

    def _play(self, leaf: int, building: bool = False) -> None:
        node, now = (leaf + self.k) // 2, leaf
        while node > 0:
            other = self.losers[node]
            if other < 0 and building:
                self.losers[node] = now
                return
            if other >= 0 and self._beats(other, now):
                self.losers[node], now = now, other
            node //= 2
        self.winner = now

    def __iter__(self):
        while self.winner >= 0 and (head := self.heads[self.winner]) is not None:
            yield head[1]
            self.heads[self.winner] = next(self.sources[self.winner], None)
            self._play(self.winner)


def _merge(batches):
    """Merges the runs of one key range; the rows of a run come in order of seq whatever way the shuffle brought them."""
    tables = [b for b in batches if b.num_rows]
    if not tables:
        return
    table = pa.Table.from_batches(tables)
    table = table.take(pa.compute.sort_indices(table, sort_keys=[("run", "ascending"), ("seq", "ascending")]))
    keys = list(zip(table.column("url_key").to_pylist(), table.column("captured_at").to_pylist(), [-1 if x is None else x for x in table.column("page_id").to_pylist()], strict=True))
    runs: dict[int, list[int]] = {}
    for i, run in enumerate(table.column("run").to_pylist()):
        runs.setdefault(run, []).append(i)
    order = list(LoserTree([((keys[i], i) for i in rows) for _, rows in sorted(runs.items())]))
    out = table.take(pa.array(order, pa.int64())).drop_columns(["run", "seq"])
    yield from out.append_column("place", pa.array(range(len(order)), pa.int64())).combine_chunks().to_batches(max_chunksize=5000)


def index(spark: SparkSession, path: str, scratch: Scratch, range_rows: int = 100_000) -> DataFrame:
    """All captures of the archives under path, with position: their global order from 0."""
    seen = Observation()
    read = spark.read.format("binaryFile").load(path).select("path", "content").mapInArrow(_read_runs, _INDEX)
    runs = scratch.keep("runs", read.observe(seen, F.count(F.lit(1)).alias("n")))
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-seen.get["n"] // range_rows))
    ranged = runs.repartitionByRange(parts, "url_key", "captured_at", "page_id", "run", "seq")
    schema = ", ".join(_INDEX.split(", ")[:-2]) + ", place long"
    merged = scratch.keep("merged", ranged.mapInArrow(_merge, schema).withColumn("range_id", F.spark_partition_id()))
    scratch.drop("runs")
    sizes = merged.groupBy("range_id").agg(F.count("*").alias("n"))
    # one row for each range
    before = F.coalesce(F.sum("n").over(Window.orderBy("range_id").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return merged.join(sizes.select("range_id", before.alias("before")), "range_id").withColumn("position", F.col("before") + F.col("place")).drop("range_id", "place", "before")


def archive_and_index(pages: DataFrame, least_bytes: int = 0) -> DataFrame:
    """Writes the archives of pages, reads them back and returns the merged index."""
    scratch = Scratch(pages.sparkSession, "warc")
    path = f"{scratch.home}/archive"
    scratch.paths["archive"] = path
    write(captures(pages, least_bytes=least_bytes), path)
    found = index(pages.sparkSession, path, scratch)
    return found.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "url_key", "captured_at", "position")
