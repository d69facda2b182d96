"""WARC archives: a writer, a normaliser of monolithic gzip files, and a reader by offset.

Some archives are one gzip stream around all records, so no record can be read
alone. The normaliser inflates such a stream once, rewrites every record as a
gzip member of its own and writes a sidecar index of (offset, length) lines.
Files live in a folder that all executors share. Names are new for every task
attempt, and only committed attempts are in the manifests, so lost executors and
repeated tasks leave at worst files that nobody reads.
"""

from __future__ import annotations

import base64
import hashlib
import json
import os
import re
import uuid
import zlib
from collections.abc import Iterator
from urllib.parse import urlsplit

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, new_folder, partitions

#: Payload bytes after which a writer begins another archive.
ARCHIVE_BYTES = 32 << 20
#: Payloads of fewer bytes are never revisits.
LEAST_REVISIT = 1000
_CHUNK = 1 << 18


def open_file(uri: str, mode: str):
    """A binary stream of a file: by the operating system for file: and plain paths, else by the Arrow file system of the scheme."""
    parts = urlsplit(uri)
    if parts.scheme in ("", "file"):
        if mode == "wb":
            os.makedirs(os.path.dirname(parts.path), exist_ok=True)
        return open(parts.path, mode)
    from pyarrow import fs

    system, path = fs.FileSystem.from_uri(uri)
    if mode == "wb":
        system.create_dir(os.path.dirname(path), recursive=True)
        return system.open_output_stream(path, compression=None)
    return system.open_input_file(path)


def record(page_id, url: str | None, payload: bytes, digest: str, kind: str, refers_to) -> bytes:
    """One WARC record; a revisit has the response's head only."""
    head = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
    block = head + (payload if kind == "response" else b"")
    uri = re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url or "")
    lines = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:x-page:{'' if page_id is None else page_id}>", "WARC-Date: 1970-01-01T00:00:00Z"]
    lines += [f"WARC-Target-URI: {uri}"] if uri else []
    lines += [f"WARC-Payload-Digest: sha1:{base64.b32encode(bytes.fromhex(digest)).decode()}", f"X-Payload-Length: {len(payload)}"]
    if kind == "revisit":
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:x-page:{refers_to}>"]
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(lines).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def inflate(stream) -> Iterator[bytes]:
    """The bytes of a gzip file of one or many members, in pieces."""
    inflater = zlib.decompressobj(31)
    while data := stream.read(_CHUNK):
        while data:
            yield inflater.decompress(data)
            data = inflater.unused_data
            if inflater.eof:
                inflater = zlib.decompressobj(31)
            else:
                break


def records(pieces: Iterator[bytes]) -> Iterator[tuple[dict[str, str], bytes]]:
    """Header fields in lower case and whole bytes of each record; holds one record at a time."""
    buffer = bytearray()
    ended = False

    def more() -> bool:
        nonlocal ended
        if (piece := next(pieces, None)) is None:
            ended = True
        else:
            buffer.extend(piece)
        return not ended

    while True:
        searched = 0
        while (end := buffer.find(b"\r\n\r\n", searched)) < 0:
            searched = max(0, len(buffer) - 3)
            if not more():
                if buffer.strip():
                    raise ValueError("an archive ends within a record's header")
                return
        fields = dict(line.split(": ", 1) for line in buffer[:end].decode("utf-8").split("\r\n")[1:])
        fields = {k.lower(): v for k, v in fields.items()}
        size = end + 4 + int(fields["content-length"]) + 4
        while len(buffer) < size:
            if not more():
                raise ValueError("an archive ends within a record's block")
        yield fields, bytes(buffer[:size])
        del buffer[:size]


def member(data: bytes, level: int = 6) -> bytes:
    packer = zlib.compressobj(level, zlib.DEFLATED, 31)
    return packer.compress(data) + packer.flush()


def typed_pages(pages: DataFrame) -> DataFrame:
    """page_id, url, html, digest, kind, refers_to. Digests are grouped first, so pages meet one row for each repeated payload."""
    rows = pages.select(pages.page_id.cast("long").alias("page_id"), pages.url.cast("string").alias("url"), F.coalesce(pages.html, F.lit("")).alias("html"))
    rows = rows.withColumn("digest", F.sha1(F.col("html").cast("binary")))
    kept = rows.where(F.octet_length("html") >= LEAST_REVISIT).groupBy("digest").agg(F.max("page_id").alias("keeper"), F.count(F.lit(1)).alias("n")).where("n > 1").select("digest", "keeper")
    other = F.col("keeper").isNotNull() & (F.coalesce(F.col("page_id"), F.col("keeper") - 1) != F.col("keeper"))
    return rows.join(kept, "digest", "left").select("page_id", "url", "html", "digest", F.when(other, "revisit").otherwise("response").alias("kind"), F.when(other, F.col("keeper")).alias("refers_to"))


def write_monolithic(pages: DataFrame, folder: str, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """Write typed pages as gzip streams of many records; a manifest row (archive) for each file."""

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        stream = packer = None
        done, held = [], 0
        for batch in batches:
            for page_id, url, html, digest, kind, refers_to in zip(*(batch.column(i) for i in range(6))):
                if stream is None:
                    done.append(f"{folder}/{uuid.uuid4().hex}.warc.gz")
                    stream, packer, held = open_file(done[-1], "wb"), zlib.compressobj(1, zlib.DEFLATED, 31), 0
                payload = html.as_buffer().to_pybytes()
                stream.write(packer.compress(record(page_id.as_py(), url.as_py(), payload, digest.as_py(), kind.as_py(), refers_to.as_py())))
                held += len(payload)
                if held >= archive_bytes:
                    stream.write(packer.flush())
                    stream.close()
                    stream = None
        if stream is not None:
            stream.write(packer.flush())
            stream.close()
        yield pa.RecordBatch.from_pydict({"archive": pa.array(done, pa.string())})

    return pages.select("page_id", "url", "html", "digest", "kind", "refers_to").mapInArrow(write, "archive string")


def normalise(manifest: DataFrame, folder: str) -> DataFrame:
    """Rewrite each archive with a member for each record and a sidecar index; a row (archive, sidecar, n_records) for each."""

    def rewrite(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: dict[str, list] = {"archive": [], "sidecar": [], "n_records": []}
            for archive in batch.column(0).to_pylist():
                target = f"{folder}/{uuid.uuid4().hex}.warc.gz"
                at = n = 0
                with open_file(archive, "rb") as source, open_file(target, "wb") as packed, open_file(target + ".idx", "wb") as index:
                    for fields, data in records(inflate(source)):
                        size = packed.write(one := member(data)) or len(one)
                        index.write(json.dumps({"offset": at, "length": size, "id": fields["warc-record-id"], "type": fields["warc-type"]}).encode() + b"\n")
                        at, n = at + size, n + 1
                out["archive"].append(target)
                out["sidecar"].append(target + ".idx")
                out["n_records"].append(n)
            yield pa.RecordBatch.from_pydict({"archive": pa.array(out["archive"], pa.string()), "sidecar": pa.array(out["sidecar"], pa.string()), "n_records": pa.array(out["n_records"], pa.int64())})

    return manifest.select("archive").mapInArrow(rewrite, "archive string, sidecar string, n_records long")


_ROWS = pa.schema([("page_id", pa.int64()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("payload", pa.binary())])


def read_records(archives: DataFrame, payloads: bool = False, batch_bytes: int = 8 << 20) -> DataFrame:
    """Read normalised archives record by record, each at its indexed offset; payloads of responses are digested anew."""

    def number(urn: str | None):
        return int(urn[len("<urn:x-page:") : -1]) if urn and urn[len("<urn:x-page:") : -1] else None

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for archive, sidecar in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                rows, held = [], 0
                with open_file(archive, "rb") as packed, open_file(sidecar, "rb") as index:
                    text = index.read().decode()
                    for entry in map(json.loads, text.splitlines()):
                        packed.seek(entry["offset"])
                        fields, data = next(records(iter([zlib.decompress(packed.read(entry["length"]), 31)])))
                        digest = base64.b32decode(fields["warc-payload-digest"].removeprefix("sha1:")).hex()
                        size, payload = int(fields["x-payload-length"]), None
                        if fields["warc-type"] == "response":
                            block = data[-int(fields["content-length"]) - 4 : -4]
                            payload = block[block.index(b"\r\n\r\n") + 4 :]
                            if hashlib.sha1(payload).hexdigest() != digest or len(payload) != size:
                                raise ValueError(f"{fields['warc-record-id']} in {archive}: the payload is not what its header says")
                        rows.append((number(fields["warc-record-id"]), size, digest, fields["warc-type"], number(fields.get("warc-refers-to")), payload if payloads else None))
                        held += len(data)
                        if held >= batch_bytes:
                            yield pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(zip(*rows), _ROWS)], schema=_ROWS)
                            rows, held = [], 0
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(zip(*rows), _ROWS)], schema=_ROWS)

    return archives.select("archive", "sidecar").mapInArrow(read, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary")


def archive_round_trip(pages: DataFrame) -> DataFrame:
    """Write pages to monolithic archives, normalise them, read them back; a row for each page row.

    Equal payloads (by SHA-1) of at least 1000 bytes have one response, the one
    with the largest page_id; the others revisit it. A null html is an empty
    payload; a null page_id has no number and a null url no target; rows that
    repeat the largest page_id are responses both. An empty table gives no rows.
    """
    spark = pages.sparkSession
    folder = new_folder(spark, "warc")
    raw = materialise(write_monolithic(typed_pages(pages), f"{folder}/raw"), "warc-manifest")
    spread = raw.repartition(max(1, 4 * partitions(spark)), "archive")
    ready = materialise(normalise(spread, f"{folder}/members"), "warc-index")
    return read_records(ready.repartition(max(1, 4 * partitions(spark)), "archive")).drop("payload")


ORACLE = """
WITH p AS (
  SELECT page_id, coalesce(html, '') AS html, octet_length(encode(coalesce(html, ''))) AS n, sha1(coalesce(html, '')) AS digest FROM pages
), k AS (
  SELECT digest, max(page_id) AS keeper FROM p WHERE n >= 1000 GROUP BY digest HAVING count(*) > 1
)
SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, p.digest AS payload_digest,
       CASE WHEN keeper IS NOT NULL AND page_id <> keeper THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN keeper IS NOT NULL AND page_id <> keeper THEN keeper END AS refers_to
FROM p LEFT JOIN k ON p.digest = k.digest
"""
