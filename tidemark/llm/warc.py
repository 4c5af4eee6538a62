"""WARC records in ZIP-packaged archives: written by tasks, read back by byte ranges.

An archive is a ZIP (ZIP64 where it must be) of stored members: archive/data.warc.gz, in
which each record is a gzip member of its own, and indexes/index.cdx, with a JSON line per record:
where it starts in the WARC member and how long it is. The reader fetches the end of the file, parses the central
directory (and ZIP64 records), finds where stored members start from their local headers, reads
the index and then each record by its range; nothing is unpacked to disk.

Payloads of at least REVISIT_BYTES bytes that are equal share one response (the largest
page_id's); the others are revisit records that name it. Smaller ones are all responses.

Archives go below the shared folder (spark.checkpoint.dir), each under a name that only its task's attempt
has; only archives that a finished task has listed are read. Paths are opened through
pyarrow's file systems, so the folder may be any store that they know.

Defined cases: a null html is an empty payload, a null url an empty target; page_id may be null
(with other ids for the same payload it is a revisit, alone with itself a response); repeated rows of one
page_id are records each, all alike; an empty table gives no archive and an empty result; other columns are ignored.
"""

from __future__ import annotations

import gzip
import hashlib
import json
import re
import struct
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidemark.llm.base import cut, shared_dir, table

REVISIT_BYTES = 1000
ROLL_BYTES = 128 << 20
WARC_MEMBER, INDEX_MEMBER = "archive/data.warc.gz", "indexes/index.cdx"
#: Signatures and layouts of the ZIP format.
LOCAL, CENTRAL, END, END64, LOCATOR64 = b"PK\x03\x04", b"PK\x01\x02", b"PK\x05\x06", b"PK\x06\x06", b"PK\x06\x07"
_LOCAL, _CENTRAL, _END, _END64, _LOCATOR64 = "<4s5H3L2H", "<4s6H3L5H2L", "<4s4H2LH", "<4sQ2H2L4Q", "<4sLQL"
_FULL, _FULL16 = 0xFFFFFFFF, 0xFFFF


def opened(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else "file://" + uri)


class ZipWriter:
    """Stored members, written front to back. force64 writes ZIP64 records for small archives too."""

    def __init__(self, out, force64: bool = False):
        self.out, self.at, self.entries, self.force64 = out, 0, [], force64

    def put(self, data: bytes) -> None:
        self.out.write(data)
        self.at += len(data)

    def add(self, name: str, chunks: list[bytes]) -> None:
        raw, size, crc = name.encode(), sum(map(len, chunks)), 0
        for c in chunks:
            crc = zlib.crc32(c, crc)
        start, large = self.at, self.force64 or size >= _FULL
        extra = struct.pack("<2H2Q", 1, 16, size, size) if large else b""
        shown = _FULL if large else size
        self.put(struct.pack(_LOCAL, LOCAL, 45, 0x800, 0, 0, 33, crc, shown, shown, len(raw), len(extra)) + raw + extra)
        for c in chunks:
            self.put(c)
        self.entries.append((raw, crc, size, start))

    def close(self) -> None:
        start = self.at
        for raw, crc, size, at in self.entries:
            large = self.force64 or size >= _FULL or at >= _FULL
            extra = struct.pack("<2H3Q", 1, 24, size, size, at) if large else b""
            shown, place = (_FULL, _FULL) if large else (size, at)
            self.put(struct.pack(_CENTRAL, CENTRAL, 45, 45, 0x800, 0, 0, 33, crc, shown, shown, len(raw), len(extra), 0, 0, 0, 0, place) + raw + extra)
        size, n = self.at - start, len(self.entries)
        if self.force64 or start >= _FULL or size >= _FULL or n >= _FULL16:
            at = self.at
            self.put(struct.pack(_END64, END64, 44, 45, 45, 0, 0, n, n, size, start) + struct.pack(_LOCATOR64, LOCATOR64, 0, at, 1))
            self.put(struct.pack(_END, END, 0, 0, _FULL16, _FULL16, _FULL, _FULL, 0))
        else:
            self.put(struct.pack(_END, END, 0, 0, n, n, size, start, 0))


class ZipReader:
    """Members of a ZIP through read_at(length, offset) alone."""

    def __init__(self, read_at, size: int):
        self.read_at = read_at
        tail_at = max(0, size - 22 - 0xFFFF)
        tail = read_at(size - tail_at, tail_at)
        i = tail.rfind(END)
        if i < 0:
            raise ValueError("no end of central directory: not a ZIP")
        _, _, _, _, n, length, start, _ = struct.unpack_from(_END, tail, i)
        if i >= 20 and tail[i - 20 : i - 16] == LOCATOR64:
            at = struct.unpack_from(_LOCATOR64, tail, i - 20)[2]
            found = struct.unpack(_END64, read_at(56, at))
            if found[0] != END64:
                raise ValueError("ZIP64 locator points nowhere")
            n, length, start = found[7:10]
        directory, p, self.members = read_at(length, start), 0, {}
        for _ in range(n):
            f = struct.unpack_from(_CENTRAL, directory, p)
            if f[0] != CENTRAL:
                raise ValueError("damaged central directory")
            name, extra = directory[p + 46 : p + 46 + f[10]].decode(), directory[p + 46 + f[10] : p + 46 + f[10] + f[11]]
            packed, whole, at = f[8], f[9], f[16]
            while len(extra) >= 4:
                kind, k = struct.unpack_from("<2H", extra)
                if kind == 1:
                    wide = list(struct.unpack_from(f"<{k // 8}Q", extra, 4))
                    whole = wide.pop(0) if whole == _FULL else whole
                    packed = wide.pop(0) if packed == _FULL else packed
                    at = wide.pop(0) if at == _FULL else at
                extra = extra[4 + k :]
            self.members[name] = (f[4], at, packed)
            p += 46 + f[10] + f[11] + f[12]

    def place(self, name: str) -> tuple[int, int]:
        """(offset, length) of a stored member's bytes in the file."""
        method, at, size = self.members[name]
        if method != 0:
            raise ValueError(f"{name} is compressed in the ZIP; only stored members can be read by ranges")
        f = struct.unpack(_LOCAL, self.read_at(30, at))
        if f[0] != LOCAL:
            raise ValueError("damaged local header")
        return at + 30 + f[9] + f[10], size


def _clean(value: str) -> str:
    return re.sub(r"[\r\n]", "", value)


def record(page_id, url, payload: bytes, digest: str, kind: str, refers_to) -> bytes:
    """One WARC/1.1 record."""
    shown = lambda x: "null" if x is None else str(x)
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http + payload if kind == "response" else http
    head = [
        "WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:page:{shown(page_id)}>", "WARC-Date: 2024-01-01T00:00:00Z",
        f"WARC-Target-URI: {_clean(url or '')}", f"WARC-Payload-Digest: sha1:{digest}", "Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}",
    ]
    if kind == "revisit":
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{shown(refers_to)}>"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parsed(raw: bytes) -> dict:
    """Headers and payload of a record; payload None in a revisit."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    fields = {k.lower(): v for k, _, v in (x.partition(": ") for x in lines[1:])}
    block = rest[: int(fields["content-length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    length = next(int(x.split(b":")[1]) for x in http.split(b"\r\n") if x.lower().startswith(b"content-length"))
    return {"fields": fields, "length": length, "payload": payload if fields["warc-type"] == "response" else None}


def with_roles(pages: DataFrame) -> DataFrame:
    """page_id, url, html, sha, kind and refers_to."""
    raw = F.coalesce("html", F.lit(""))
    keyed = pages.select("page_id", "url", raw.alias("html"), F.sha1(raw.cast("binary")).alias("sha"), F.octet_length(raw).cast("long").alias("n"))
    # pre-aggregated, so a payload that many pages share is one row a task
    first = keyed.where(F.col("n") >= REVISIT_BYTES).groupBy("sha", "n").agg(F.max("page_id").alias("first"), F.count("*").alias("copies")).where("copies > 1")
    joined = keyed.join(first, ["sha", "n"], "left")
    again = F.col("copies").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first"))
    return joined.select("page_id", "url", "html", "sha", F.when(again, "revisit").otherwise("response").alias("kind"), F.when(again, F.col("first")).alias("refers_to"))


def write_archives(pages: DataFrame, folder: str, roll: int = ROLL_BYTES) -> DataFrame:
    """Write archives below folder and list them: path, records. pages: as with_roles() gives it."""

    def written(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = opened(folder)
        store.create_dir(base, recursive=True)
        chunks, lines, size = [], [], 0

        def closed():
            path = f"{base}/{uuid.uuid4().hex}.wacz"
            with store.open_output_stream(path) as out:
                z = ZipWriter(out)
                z.add(WARC_MEMBER, chunks)
                z.add(INDEX_MEMBER, ["".join(lines).encode()])
                z.close()
            return pa.RecordBatch.from_arrays([pa.array([path]), pa.array([len(lines)], pa.int64())], ["path", "records"])

        for b in batches:
            for row in b.to_pylist():
                payload = row["html"].encode("utf-8", "surrogatepass")
                raw = gzip.compress(record(row["page_id"], row["url"], payload, row["sha"], row["kind"], row["refers_to"]), 4, mtime=0)
                lines.append(json.dumps({"id": row["page_id"], "offset": size, "length": len(raw)}) + "\n")
                chunks.append(raw)
                size += len(raw)
                if size >= roll:
                    yield closed()
                    chunks, lines, size = [], [], 0
        if chunks:
            yield closed()

    return pages.select("page_id", "url", "html", "sha", "kind", "refers_to").mapInArrow(written, "path string, records long")


def read_archives(listed: DataFrame, folder: str) -> DataFrame:
    """One row per record of the listed archives."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, _ = opened(folder)
        names = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "url", "payload"]
        types = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.binary()]
        number = lambda x: None if (v := re.search(r"urn:page:([^>]*)", x)[1]) == "null" else int(v)
        for b in batches:
            for path in b.column("path").to_pylist():
                with store.open_input_file(path) as f:
                    z = ZipReader(f.read_at, f.size())
                    start, _ = z.place(WARC_MEMBER)
                    at, n = z.place(INDEX_MEMBER)
                    rows, held = [], 0
                    for line in f.read_at(n, at).decode().splitlines():
                        e = json.loads(line)
                        r = parsed(gzip.decompress(f.read_at(e["length"], start + e["offset"])))
                        fields, digest = r["fields"], r["fields"]["warc-payload-digest"].removeprefix("sha1:")
                        if r["payload"] is not None and (hashlib.sha1(r["payload"]).hexdigest() != digest or len(r["payload"]) != r["length"]):
                            raise ValueError(f"record {e['id']} of {path} is damaged")
                        other = fields.get("warc-refers-to")
                        rows.append((number(fields["warc-record-id"]), r["length"], digest, fields["warc-type"], number(other) if other else None, fields["warc-target-uri"], r["payload"]))
                        held += r["length"]
                        if held > 8 << 20:
                            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names)
                            rows, held = [], 0
                    if rows:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names)

    return listed.select("path").mapInArrow(read, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string, payload binary")


def archive_round_trip(pages: DataFrame) -> DataFrame:
    """Write all pages to archives in the shared folder, and what the archives hold."""
    spark = pages.sparkSession
    folder = f"{shared_dir(spark)}/archives-{uuid.uuid4().hex}"
    listed = cut(write_archives(with_roles(pages), folder))
    return read_archives(listed.repartition(max(1, listed.rdd.getNumPartitions())), folder)


def op8_warc(spark, sf_dir):
    return archive_round_trip(table(spark, sf_dir, "pages")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


OP8_SQL = f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
k AS (SELECT page_id, CAST(octet_length(encode(h)) AS BIGINT) AS payload_bytes, sha1(h) AS payload_digest FROM p),
m AS (SELECT payload_digest, payload_bytes, max(page_id) AS first, count(*) AS n FROM k WHERE payload_bytes >= {REVISIT_BYTES} GROUP BY 1, 2)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN n > 1 AND page_id <> first THEN 'revisit' ELSE 'response' END AS record_type, CASE WHEN n > 1 AND page_id <> first THEN first END AS refers_to
FROM k LEFT JOIN m USING (payload_digest, payload_bytes)
"""
