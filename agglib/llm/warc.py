"""WARC archives: a writer with revisit records, and a reader that salvages damaged files.

Every record is a gzip member of its own. The reader checks each member and record (version
line, headers, length, block digest); after a failed check it searches for the next valid member or
version line, goes on there, and logs the bytes in between as a quarantined gap.

Defined results: a null payload is an empty one; a null page_id is kept as null and never named by
others unless its whole group has none; rows that share the largest page_id of a payload are all
responses; repeated rows write a record each. Addresses and payloads of any length are written and read
whole. Extra columns are ignored. Empty tables write no archive and read back no row.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import deal, materialise, open_filesystem, shared_dir

VERSION = b"WARC/1.1\r\n"
GZIP = b"\x1f\x8b\x08"
HTTP = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n"
DATE = "2024-01-01T00:00:00Z"


def digest32(data: bytes) -> str:
    """Bare upper-case base32 SHA-1."""
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def _clean(value: str) -> str:
    return "".join(c if 32 < ord(c) < 127 else "".join(f"%{b:02X}" for b in c.encode("utf-8", "replace")) for c in value)


def record_bytes(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None = None, revisit: bool = False, digest: str | None = None) -> bytes:
    """One uncompressed record. A revisit has the HTTP head and no payload; its headers carry the payload's digest and length."""
    block = HTTP % len(payload) + (b"" if revisit else payload)
    head = {
        "WARC-Type": "revisit" if revisit else "response",
        "WARC-Record-ID": f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}:{url}')}>",
        "WARC-Date": DATE,
        "WARC-Target-URI": _clean(url or "about:blank"),
        "Content-Type": "application/http;msgtype=response",
        "WARC-Payload-Digest": f"sha1:{digest or digest32(payload)}",
        "WARC-Block-Digest": f"sha1:{digest32(block)}",
        "X-Payload-Length": str(len(payload)),
    }
    if page_id is not None:
        head["X-Page-ID"] = str(page_id)
    if revisit:
        head["WARC-Profile"] = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
        if refers_to is not None:
            head["X-Refers-To-Page"] = str(refers_to)
    head["Content-Length"] = str(len(block))
    return VERSION + "".join(f"{k}: {v}\r\n" for k, v in head.items()).encode() + b"\r\n" + block + b"\r\n\r\n"


def gzip_member(data: bytes, level: int = 6) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(data) + z.flush()


@dataclass
class Record:
    offset: int
    headers: dict[str, str]
    block: bytes

    def get(self, name: str) -> str | None:
        return self.headers.get(name.lower())


@dataclass
class Salvage:
    """Iterate over the sound records of an archive's bytes; `gaps` then lists (start, end, reason)."""

    data: bytes  # or a memory map
    gaps: list[tuple[int, int, str]] = field(default_factory=list)
    ahead: dict[bytes, int] = field(default_factory=dict)

    def __iter__(self) -> Iterator[Record]:
        pos, bad, why = 0, -1, ""
        while pos < len(self.data):
            try:
                records, end = self._member(pos) if self.data[pos : pos + 3] == GZIP else self._plain(pos)
            except ValueError as e:
                if bad < 0:
                    bad, why = pos, str(e)
                pos = self._next(pos + 1)
                continue
            if bad >= 0:
                self.gaps.append((bad, pos, why))
                bad = -1
            yield from records
            pos = end
        if bad >= 0:
            self.gaps.append((bad, len(self.data), why))

    def _next(self, pos: int) -> int:
        """Where the next member or version line may begin."""
        for mark in (GZIP, b"WARC/1."):
            if self.ahead.get(mark, -1) < pos:  # the bytes up to a place found before are not searched again
                at = self.data.find(mark, pos)
                self.ahead[mark] = at if at >= 0 else len(self.data)
        return min(self.ahead.values())

    def _member(self, pos: int) -> tuple[list[Record], int]:
        z, out, at = zlib.decompressobj(31), [], pos
        try:
            while not z.eof:
                piece = self.data[at : at + 65536]
                if not piece:
                    raise ValueError("member ends early")
                out.append(z.decompress(piece))
                at += len(piece)
        except zlib.error as e:
            raise ValueError(f"bad member: {e}") from None
        end, inner, records, p = at - len(z.unused_data), b"".join(out), [], 0
        while p < len(inner):
            record, p = parse_record(inner, p)
            record.offset = pos
            records.append(record)
        return records, end

    def _plain(self, pos: int) -> tuple[list[Record], int]:
        record, end = parse_record(self.data, pos)
        return [record], end


def parse_record(data: bytes, pos: int) -> tuple[Record, int]:
    """The record at pos and where it ends; ValueError if any check fails. Headers are read line by line up to the first bad one."""
    if data[pos : pos + 7] != b"WARC/1.":
        raise ValueError("no version line")
    headers: dict[str, str] = {}
    at = data.find(b"\r\n", pos, pos + 64) + 2
    if at < 2:
        raise ValueError("no version line")
    while True:
        end = data.find(b"\r\n", at)
        if end < 0:
            raise ValueError("headers do not end")
        if end == at:
            break
        name, colon, value = bytes(data[at:end]).partition(b":")
        if not colon or not name.strip() or any(c <= 32 or c >= 127 for c in name.strip()):
            raise ValueError("bad header")
        headers[name.strip().lower().decode("latin-1")] = value.strip().decode("utf-8", "replace")
        at = end + 2
    end = at - 2
    length = headers.get("content-length", "")
    if not length.isdigit():
        raise ValueError("no length")
    start = end + 4
    block = bytes(data[start : start + int(length)])
    after = start + int(length)
    if len(block) < int(length) or data[after : after + 4] != b"\r\n\r\n":
        raise ValueError("wrong length")
    told = headers.get("warc-block-digest", "")
    if told.startswith("sha1:") and told[5:] != digest32(block):
        raise ValueError("wrong digest")
    return Record(pos, headers, block), after + 4


def _write(folder: str, max_bytes: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, base = open_filesystem(folder)
        fs.create_dir(base, recursive=True)
        out, done, size = None, [], 0
        name = lambda: f"{base}/part-{TaskContext.get().partitionId():06d}-{uuid.uuid4().hex}.warc.gz"
        for batch in batches:
            for row in batch.to_pylist():
                if out is None:
                    path, size = name(), 0
                    out = fs.open_output_stream(path, compression=None)
                data = gzip_member(record_bytes(row["page_id"], row["url"], row["payload"], row["refers_to"], row["revisit"], row["digest"]))
                out.write(data)
                size += len(data)
                if size >= max_bytes:
                    out.close()
                    done.append((path, size))
                    out = None
        if out is not None:
            out.close()
            done.append((path, size))
        yield pa.RecordBatch.from_pydict({"path": pa.array([p for p, _ in done], pa.string()), "size": pa.array([n for _, n in done], pa.int64())})

    return run


def with_revisits(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", min_bytes: int = 0, salts: int = 32) -> DataFrame:
    """page_id, url, payload, digest, revisit, refers_to: of equal payloads of min_bytes or more the row with the largest id is the response."""
    payload = F.coalesce(F.encode(F.col(payload_col), "UTF-8"), F.lit(b""))
    x = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).alias("url"), payload.alias("payload"))
    # A payload that many pages share is spread over `salts` keys: counted by key and salt, then by key, and
    # each salt that occurs gets the group's largest id, so no task holds all rows of a payload.
    x = x.withColumn("sha", F.unhex(F.sha1("payload"))).withColumn("salt", F.pmod(F.xxhash64("page_id", "url"), F.lit(salts)))
    parts = x.where(F.length("payload") >= min_bytes).groupBy("sha", "salt").agg(F.max("page_id").alias("top"), F.count("*").alias("n"))
    parts = materialise(parts, "payload-counts")
    tops = parts.groupBy("sha").agg(F.max("top").alias("top"), F.sum("n").alias("n")).where("n > 1").select(F.col("sha").alias("sha1"), "top")
    first = parts.select(F.col("sha").alias("sha2"), F.col("salt").alias("salt2")).join(tops, F.col("sha2") == F.col("sha1")).select("sha2", "salt2", "top")
    x = x.join(first, (F.col("sha") == F.col("sha2")) & (F.col("salt") == F.col("salt2")), "left")
    long_enough = F.length("payload") >= min_bytes
    again = long_enough & F.col("top").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("top"))
    return x.select("page_id", "url", "payload", F.lit(None).cast("string").alias("digest"), again.alias("revisit"), F.when(again, F.col("top")).alias("refers_to"))


def write_archives(rows: DataFrame, max_bytes: int = 128 << 20) -> list[tuple[str, int]]:
    """Write the rows of with_revisits as archives in the shared folder; the files written, with their sizes."""
    folder = shared_dir(rows.sparkSession, "warc")
    return [(r.path, r.size) for r in rows.mapInArrow(_write(folder, max_bytes), "path string, size long").collect()]


RECORD = "path string, offset long, page_id long, url string, record_type string, refers_to long, payload_bytes long, payload_digest string, payload binary"
GAP = "path string, start long, end long, reason string"


def _load(path: str):
    """The bytes of an archive: a memory map where the shared folder is a file system, otherwise read whole, at most an archive's size."""
    fs, p = open_filesystem(path)
    if path.startswith(("/", "file:")):
        import mmap

        with open(p, "rb") as f:
            return mmap.mmap(f.fileno(), 0, access=mmap.ACCESS_READ) if f.seek(0, 2) else b""
    with fs.open_input_stream(p, compression=None) as f:
        return f.read()


def _number(value: str | None) -> int | None:
    return int(value) if value is not None and value.lstrip("-").isdigit() else None


def _read(with_payload: bool, gaps: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[tuple] = []
        schema = pa.schema([(c.split()[0], {"string": pa.string(), "long": pa.int64(), "binary": pa.binary()}[c.split()[1]]) for c in (GAP if gaps else RECORD).split(", ")])

        def out() -> pa.RecordBatch:
            cols = list(zip(*rows, strict=True)) or [()] * len(schema)
            rows.clear()
            return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, schema, strict=True)], schema=schema)

        for batch in batches:
            for path in batch.column(0).to_pylist():
                salvage, held = Salvage(_load(path)), 0
                for r in salvage:
                    if gaps:
                        continue
                    payload = r.block.partition(b"\r\n\r\n")[2]
                    kind = r.get("WARC-Type")
                    told = (r.get("WARC-Payload-Digest") or "").removeprefix("sha1:")
                    if kind == "revisit":
                        n, digest = _number(r.get("X-Payload-Length")), told
                    else:
                        n, digest = len(payload), digest32(payload)
                    rows.append((path, r.offset, _number(r.get("X-Page-ID")), r.get("WARC-Target-URI"), kind, _number(r.get("X-Refers-To-Page")), n, digest, payload if with_payload else None))
                    held += len(payload) * with_payload + 200
                    if held > 4 << 20:
                        held = 0
                        yield out()
                if gaps:
                    rows += [(path, a, b, why) for a, b, why in salvage.gaps]
        yield out()

    return run


def read_archives(spark: SparkSession, files: list[str], with_payload: bool = True) -> DataFrame:
    """The sound records of the archives, one task a file."""
    return deal(spark, [(f,) for f in files], "path string").mapInArrow(_read(with_payload, False), RECORD)


def quarantine_log(spark: SparkSession, files: list[str]) -> DataFrame:
    """The byte ranges that the salvage reader passed over, with the reason."""
    return deal(spark, [(f,) for f in files], "path string").mapInArrow(_read(False, True), GAP)


def round_trip(pages: DataFrame, **options) -> DataFrame:
    """Write all pages, read the archives back: page_id, payload_bytes, payload_digest, record_type, refers_to."""
    files = write_archives(with_revisits(pages, **options))
    return read_archives(pages.sparkSession, [f for f, _ in files], with_payload=False).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
