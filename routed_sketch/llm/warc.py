"""WARC archives with an index first.

Each task writes one archive of its pages, every record a gzip member of its own, and returns the index rows:
file, offset, length, URL, digest. Reading takes index rows, sorts them by file and offset, joins ranges that lie
close together into one read, and parses the records out of it. Equal payloads are stored once: the record of the
largest page id is the response, the others are revisits that name it.

Archives are written under a fresh name for each attempt; only files that the index names are ever read, so a lost
executor leaves at most an orphan. Paths go through pyarrow's file systems, so any shared store works.

Defined cases: a null html is the empty payload; null URLs are written as empty; rows that share the largest page
id and the payload are all responses; a null page id is smaller than all others.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import new_path, pieces, skew_join, written

GAP = 64 << 10  # ranges at most this far apart are one read
READ = 4 << 20  # bytes of one read at most, unless a record is longer
MIN_PAYLOAD = 0  # payloads shorter than this are never revisits
INDEX = "page_id long, url string, digest string, payload_bytes long, record_type string, refers_to long, file string, offset long, length long"


def digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def file_system(path: str) -> tuple[pyarrow.fs.FileSystem, str]:
    return pyarrow.fs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (pyarrow.fs.LocalFileSystem(), path)


def record(page_id, url: str, payload: bytes, key: str, size: int, refers_to) -> bytes:
    """One WARC/1.1 record as a gzip member."""
    revisit = refers_to is not None
    head = [
        "WARC/1.1",
        f"WARC-Type: {'revisit' if revisit else 'response'}",
        f"WARC-Record-ID: <urn:page:{page_id}>",
        "WARC-Date: 2024-01-01T00:00:00Z",
        f"WARC-Target-URI: {' '.join((url or '').split())}",
        f"WARC-Payload-Digest: sha1:{key}",
        f"X-Payload-Length: {size}",
    ]
    if revisit:
        head += [f"WARC-Refers-To: <urn:page:{refers_to}>", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
    body = b"" if revisit else payload
    head += ["Content-Type: text/html; charset=utf-8", f"Content-Length: {len(body)}"]
    z = zlib.compressobj(3, wbits=31)
    return z.compress("\r\n".join(head).encode() + b"\r\n\r\n" + body + b"\r\n\r\n") + z.flush()


def parse(member: bytes) -> dict:
    """Headers and payload of one record; the payload is checked against its digest."""
    plain = zlib.decompress(member, wbits=31)
    head, rest = plain.split(b"\r\n\r\n", 1)
    fields = dict(line.split(": ", 1) if ": " in line else (line.rstrip(":"), "") for line in head.decode().split("\r\n")[1:])
    payload = rest[: int(fields["Content-Length"])]
    key = fields["WARC-Payload-Digest"].removeprefix("sha1:")
    if fields["WARC-Type"] == "response" and digest(payload) != key:
        raise ValueError(f"record {fields['WARC-Record-ID']}: the payload doesn't have its digest")
    number = lambda x: None if x == "None" else int(x)
    uri = lambda x: x.removeprefix("<urn:page:").removesuffix(">")
    return {
        "page_id": number(uri(fields["WARC-Record-ID"])),
        "url": fields["WARC-Target-URI"],
        "payload_bytes": len(payload) if fields["WARC-Type"] == "response" else int(fields["X-Payload-Length"]),
        "payload_digest": key,
        "record_type": fields["WARC-Type"],
        "refers_to": number(uri(fields["WARC-Refers-To"])) if "WARC-Refers-To" in fields else None,
        "payload": payload,
    }


def write(pages: DataFrame, min_payload: int = MIN_PAYLOAD) -> DataFrame:
    """Write the archives; the index as a written table (schema INDEX)."""
    spark = pages.sparkSession
    folder = new_path(spark, "warc")
    fs, local = file_system(folder)
    fs.create_dir(local, recursive=True)
    rows = pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("html")).withColumn("sha", F.sha1(F.encode("html", "utf-8"))).withColumn("size", F.octet_length("html").cast("long"))
    first = written(rows.groupBy("sha").agg(F.max("page_id").alias("kept")), "payloads")
    rows = skew_join(rows, first, ["sha"])
    refers = F.when((F.col("size") >= min_payload) & ~F.col("page_id").eqNullSafe(F.col("kept")), F.col("kept"))
    rows = rows.select("page_id", "url", F.when(refers.isNull(), F.col("html")).alias("html"), "sha", "size", refers.alias("refers_to"))

    def store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name = f"{folder}/{uuid.uuid4().hex}.warc.gz"
        fs, local = file_system(name)
        at, out = 0, None
        for part in pieces(batches, "html"):
            if out is None:
                out = fs.open_output_stream(local, compression=None)
            found = []
            for r in part.to_pylist():
                payload = (r["html"] or "").encode()
                key = base64.b32encode(bytes.fromhex(r["sha"])).decode()
                data = record(r["page_id"], r["url"], payload, key, r["size"], r["refers_to"])
                out.write(data)
                kind = "response" if r["refers_to"] is None else "revisit"
                found.append((r["page_id"], r["url"], key, r["size"], kind, r["refers_to"], name, at, len(data)))
                at += len(data)
            yield _rows(found, INDEX)
        if out is not None:
            out.close()

    return written(rows.mapInArrow(store, INDEX), "warc-index")


_TYPES = {"long": pa.int64(), "string": pa.string(), "binary": pa.binary()}


def _rows(found: list[tuple], schema: str) -> pa.RecordBatch:
    fields = [x.split(" ") for x in schema.split(", ")]
    columns = list(zip(*found, strict=True)) or [[]] * len(fields)
    return pa.RecordBatch.from_arrays([pa.array(c, _TYPES[t]) for c, (_, t) in zip(columns, fields, strict=True)], names=[n for n, _ in fields])


def ranges(rows: list[tuple[int, int]], gap: int = GAP, most: int = READ) -> list[list[int]]:
    """Indices of sorted (offset, length) rows, grouped into reads."""
    out: list[list[int]] = []
    begin = end = 0
    for i, (offset, length) in enumerate(rows):
        if out and offset - end <= gap and offset + length - begin <= most:
            out[-1].append(i)
        else:
            out.append([i])
            begin = offset
        end = offset + length
    return out


def read(selected: DataFrame, payloads: bool = True) -> DataFrame:
    """Records of the selected index rows, by coalesced range reads."""
    spark: SparkSession = selected.sparkSession
    schema = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long" + ", payload binary" * payloads
    names = [x.split(" ")[0] for x in schema.split(", ")]
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    # parts of a file by offset, so that one long archive is read by several tasks
    rows = selected.select("file", "offset", "length", F.floor(F.col("offset") / (8 * READ)).alias("part")).repartition(tasks, "file", "part").sortWithinPartitions("file", "offset")

    def fetch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name, source = None, None
        for b in batches:
            files, offsets, lengths = (b.column(i).to_pylist() for i in range(3))
            start = 0
            while start < len(files):
                end = start
                while end < len(files) and files[end] == files[start]:
                    end += 1
                if files[start] != name:
                    name = files[start]
                    fs, local = file_system(name)
                    source = fs.open_input_file(local)
                own = list(zip(offsets[start:end], lengths[start:end], strict=True))
                for group in ranges(own):
                    begin = own[group[0]][0]
                    source.seek(begin)
                    data = source.read(own[group[-1]][0] + own[group[-1]][1] - begin)
                    got = [parse(data[own[i][0] - begin : own[i][0] - begin + own[i][1]]) for i in group]
                    yield _rows([tuple(g[n] for n in names) for g in got], schema)
                start = end

    return rows.mapInArrow(fetch, schema)


def archive(pages: DataFrame) -> DataFrame:
    """The op5 contract: page_id, payload_bytes, payload_digest, record_type, refers_to, out of the archives read back."""
    return read(write(pages), payloads=False).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def archive_sql() -> str:
    """DuckDB SQL for archive()."""
    return """
WITH p AS (SELECT page_id, coalesce(html, '') AS html, sha1(coalesce(html, '')) AS sha FROM pages),
g AS (SELECT sha, max(page_id) AS kept FROM p GROUP BY sha),
bits AS (SELECT sha, string_agg(substr('0000000100100011010001010110011110001001101010111100110111101111', 4 * (instr('0123456789abcdef', substr(sha, i, 1)) - 1) + 1, 4), '' ORDER BY i) AS b
  FROM g, range(1, 41) AS r(i) GROUP BY sha),
keys AS (SELECT sha, string_agg(substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + 16 * CAST(substr(b, 5*i+1, 1) AS INT) + 8 * CAST(substr(b, 5*i+2, 1) AS INT)
  + 4 * CAST(substr(b, 5*i+3, 1) AS INT) + 2 * CAST(substr(b, 5*i+4, 1) AS INT) + CAST(substr(b, 5*i+5, 1) AS INT), 1), '' ORDER BY i) AS k
  FROM bits, range(0, 32) AS r(i) GROUP BY sha)
SELECT page_id, CAST(strlen(html) AS BIGINT) AS payload_bytes, k AS payload_digest, CASE WHEN page_id = kept THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN page_id <> kept THEN kept END AS refers_to
FROM p JOIN g USING (sha) JOIN keys USING (sha)"""
