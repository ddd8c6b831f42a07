"""WARC archives compressed record by record with a Zstandard dictionary that the archive itself carries.

Each file begins with a skippable frame (magic 0x184D2A5D) holding the dictionary, then one frame per record, so any
record can be read by its offset. Payloads already archived elsewhere become revisit records without a body.
"""

from __future__ import annotations

import base64
import hashlib
import struct
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from joinery.llm.common import open_fs, partitions, settled, workspace, write_file

FRAME = struct.Struct("<II")
DICTIONARY_MAGIC = 0x184D2A5D
DICTIONARY_BYTES, SAMPLE_BYTES, LEVEL = 64 << 10, 4 << 20, 3
_NAMESPACE = uuid.UUID("6ba7b811-9dad-11d1-80b4-00c04fd430c8")
_DATE = "2000-01-01T00:00:00Z"


def _head(fields: list[tuple[str, str]]) -> bytes:
    return ("WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in fields) + "\r\n").encode()


def _uri(url: str | None) -> str:
    return "".join(c if c.isprintable() and c != " " else "%" + c.encode().hex().upper() for c in (url or ""))


def record(page_id: int | None, url: str | None, payload: bytes, digest: str, first: int | None, revisit: bool) -> bytes:
    """A response record with its payload, or a revisit that names the response's page."""
    name = "null" if page_id is None else str(page_id)
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if revisit else http + payload
    fields = [("WARC-Type", "revisit" if revisit else "response"), ("WARC-Record-ID", f"<urn:uuid:{uuid.uuid5(_NAMESPACE, 'page:' + name)}>"), ("WARC-Date", _DATE)]
    if url is not None:
        fields.append(("WARC-Target-URI", _uri(url)))
    fields += [("WARC-Payload-Digest", "sha1:" + digest), ("X-Page-ID", name), ("X-Payload-Length", str(len(payload)))]
    if revisit:
        fields += [("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"), ("WARC-Refers-To", f"<urn:uuid:{uuid.uuid5(_NAMESPACE, f'page:{first}')}>"), ("X-Refers-To-Page", str(first))]
    fields += [("Content-Type", "application/http; msgtype=response"), ("Content-Length", str(len(block)))]
    return _head(fields) + block + b"\r\n\r\n"


def _dictionary(samples: list[bytes]):
    """A trained dictionary; where there is too little to train on, the samples' own bytes serve as one."""
    import zstandard

    try:
        return zstandard.train_dictionary(DICTIONARY_BYTES, samples, level=LEVEL, threads=0, k=512, d=8, steps=1) if len(samples) >= 64 else _raw(samples)
    except zstandard.ZstdError:
        return _raw(samples)


def _raw(samples: list[bytes]):
    import zstandard

    return zstandard.ZstdCompressionDict(b"".join(s[:4096] for s in samples[:16])[:DICTIONARY_BYTES] or b"WARC/1.1", dict_type=zstandard.DICT_TYPE_RAWCONTENT)


def archive(records: Iterator[bytes]) -> Iterator[bytes]:
    """The bytes of one archive; the dictionary comes from its first SAMPLE_BYTES of records."""
    import zstandard

    first, size = [], 0
    for r in records:
        first.append(r)
        size += len(r)
        if size >= SAMPLE_BYTES:
            break
    if not first:
        return
    trained = _dictionary([r[: 64 << 10] for r in first])
    blob = trained.as_bytes()
    yield FRAME.pack(DICTIONARY_MAGIC, len(blob)) + blob
    pack = zstandard.ZstdCompressor(level=LEVEL, dict_data=trained, write_content_size=True, write_checksum=True)
    for r in first:
        yield pack.compress(r)
    first.clear()
    for r in records:
        yield pack.compress(r)


def write_archives(pages: DataFrame, folder: str | None = None, html: str = "html", url: str = "url", key: str = "page_id", least_bytes: int = 0) -> DataFrame:
    """Archives every page once and returns the manifest, one row per file: uri, n_records, n_bytes.

    Of records with equal payloads of at least least_bytes, that with the smallest page_id is the response and the
    others revisit it; a repeated row of that smallest id is the response again. A null html is an empty payload. A
    null page_id is never the smallest where the group has an id; without any id in the group all are responses.
    An empty table gives an empty manifest. Only digests meet by key to find the smallest id; the copies of one
    payload are joined to that single row, which Spark can split when they are many.
    """
    spark = pages.sparkSession
    folder = folder or workspace(spark, "warc")
    rows = pages.select(pages[key].cast("long").alias("page_id"), pages[url].cast("string").alias("url"), F.encode(F.coalesce(pages[html].cast("string"), F.lit("")), "UTF-8").alias("payload"))
    rows = rows.withColumn("digest", F.unhex(F.sha1("payload")))
    heads = rows.where(F.octet_length("payload") >= least_bytes).groupBy("digest").agg(F.min("page_id").alias("first_id"))
    rows = rows.join(heads, "digest", "left")

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = 0

        def records() -> Iterator[bytes]:
            nonlocal count
            for batch in batches:
                for p, u, body, digest, first in zip(*(batch.column(c).to_pylist() for c in ("page_id", "url", "payload", "digest", "first_id")), strict=True):
                    count += 1
                    yield record(p, u, body, base64.b32encode(digest).decode(), first, first is not None and p != first)

        parts = archive(records())
        head = next(parts, None)
        if head is not None:
            uri, size = write_file(folder, f"part-{TaskContext.get().partitionId():06d}.warc.zst", _chain(head, parts))
            yield pa.RecordBatch.from_pydict({"uri": [uri], "n_records": [count], "n_bytes": [size]})

    return settled(rows.mapInArrow(write, "uri string, n_records long, n_bytes long"), f"{workspace(spark, 'manifest')}/warc")


def _chain(head: bytes, parts: Iterator[bytes]) -> Iterator[bytes]:
    yield head
    yield from parts


def read_records(uri: str, step: int = 1 << 20) -> Iterator[tuple[dict[str, str], bytes]]:
    """(header fields, block) of every record of an archive, reading it once from front to back."""
    import zstandard

    fs, path = open_fs(uri)
    with fs.open_input_stream(path, compression=None) as f:
        magic, size = FRAME.unpack(f.read(FRAME.size))
        if magic != DICTIONARY_MAGIC:
            raise ValueError(f"{uri} does not begin with a dictionary")
        blob = f.read(size)
        kind = zstandard.DICT_TYPE_FULLDICT if blob[:4] == b"\x37\xa4\x30\xec" else zstandard.DICT_TYPE_RAWCONTENT
        unpack = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(blob, dict_type=kind))
        held = b""
        while True:
            if not held:
                held = f.read(step)
                if not held:
                    return
            one = unpack.decompressobj()
            out = [one.decompress(held)]
            while not one.eof:
                more = f.read(step)
                if not more:
                    raise ValueError(f"{uri} ends inside a record")
                out.append(one.decompress(more))
            held = one.unused_data
            head, _, block = b"".join(out).partition(b"\r\n\r\n")
            fields = dict(line.split(": ", 1) for line in head.decode().split("\r\n")[1:])
            yield fields, block[: int(fields["Content-Length"])]


def read_archives(manifest: DataFrame) -> DataFrame:
    """One row per record from the files: page_id, payload_bytes, payload_digest, record_type, refers_to, url, payload.

    A response's length and digest are computed from the payload read and must agree with its header; a revisit has
    no payload (null) and states those of the response.
    """

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for uri in batch.column("uri").to_pylist():
                rows, held = [], 0
                for fields, block in read_records(uri):
                    revisit = fields["WARC-Type"] == "revisit"
                    size, digest, body = int(fields["X-Payload-Length"]), fields["WARC-Payload-Digest"][5:], None
                    if not revisit:
                        body = block.partition(b"\r\n\r\n")[2]
                        if len(body) != size or base64.b32encode(hashlib.sha1(body).digest()).decode() != digest:
                            raise ValueError(f"{uri}: a payload differs from its digest")
                    page = fields["X-Page-ID"]
                    rows.append((None if page == "null" else int(page), size, digest, fields["WARC-Type"], int(fields["X-Refers-To-Page"]) if revisit else None, fields.get("WARC-Target-URI"), body))
                    held += size
                    if held > 8 << 20 or len(rows) >= 5_000:
                        yield _rows(rows)
                        rows, held = [], 0
                if rows:
                    yield _rows(rows)

    spread = manifest.select("uri").repartition(partitions(manifest.sparkSession))
    return spread.mapInArrow(read, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string, payload binary")


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    names = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "url", "payload"]
    kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.binary())
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)
