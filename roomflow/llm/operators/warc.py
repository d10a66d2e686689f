"""WARC archives compressed with a Zstandard dictionary of their own."""

from __future__ import annotations

import base64
import hashlib
import re
import struct
import uuid
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.fs as pafs
import zstandard as zs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..common import at_hand, new_folder, shuffle_parts, small_batches, staged, text_slices

# Fixed values of the formats.
DICT_MAGIC, FRAME_MAGIC = 0x184D2A5D, b"\x28\xb5\x2f\xfd"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"

MANIFEST = "path string, records long, raw_bytes long, stored_bytes long"
RECORD = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload string"


def open_store(uri: str) -> tuple[pafs.FileSystem, str]:
    """File system and path of a URI (Hadoop writes file:/x for file:///x)."""
    return pafs.FileSystem.from_uri(re.sub(r"^file:/+", "file:///", uri))


def record_types(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """`pages` (page_id, url, html) with payload_bytes, sha1, record_type and refers_to.

    Of equal payloads of at least `min_bytes` bytes the row with the smallest page_id is the
    response. Digests are counted with map-side combining, and only those that occur twice or more
    are joined back: staged, measured, and copied to every executor while they are few, so that
    payloads stay where they are; beyond, the adaptive planner splits the join's hot digests.
    """
    payload = F.coalesce(F.col("html"), F.lit("")).cast("binary")
    out = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html", F.sha1(payload).alias("sha1"), F.octet_length(payload).cast("long").alias("payload_bytes"))
    firsts = out.where(F.col("payload_bytes") >= min_bytes).groupBy("sha1").agg(F.min("page_id").alias("first_id"), F.count("*").alias("n"))
    firsts = staged(firsts.where("n > 1 AND first_id IS NOT NULL").drop("n"), "first-pages")
    revisit = F.col("first_id").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first_id"))
    out = out.join(at_hand(firsts), "sha1", "left")
    return out.withColumns({"record_type": F.when(revisit, "revisit").otherwise("response"), "refers_to": F.when(revisit, F.col("first_id"))}).drop("first_id")


def _record(kind: str, headers: list[tuple[str, str]], block: bytes) -> bytes:
    lines = [f"WARC-Type: {kind}", *(f"{k}: {v}" for k, v in headers), f"Content-Length: {len(block)}"]
    return ("WARC/1.1\r\n" + "\r\n".join(lines) + "\r\n\r\n").encode() + block + b"\r\n\r\n"


def _urn(page_id: int | None) -> str:
    return f"<urn:page:{'null' if page_id is None else page_id}>"


def _page_record(page_id, url, html, sha1, size, kind, refers_to) -> bytes:
    payload = b"" if kind == "revisit" or html is None else html.encode()
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
    uri = "" if url is None else re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url)
    head = [("WARC-Record-ID", _urn(page_id)), ("WARC-Date", "1970-01-01T00:00:00Z")]
    head += [("WARC-Target-URI", uri)] if url is not None else []
    head += [("WARC-Payload-Digest", "sha1:" + base64.b32encode(bytes.fromhex(sha1)).decode()), ("WARC-Payload-Length", str(size))]
    head += [("WARC-Refers-To", _urn(refers_to)), ("WARC-Profile", REVISIT_PROFILE)] if kind == "revisit" else []
    return _record(kind, [*head, ("Content-Type", "application/http; msgtype=response")], http + payload)


def trained_dictionary(records: list[bytes], dict_bytes: int) -> zs.ZstdCompressionDict:
    """A dictionary trained on records spread evenly over the archive, 64 times its own size at
    most (more teaches it nothing). Where they are too few or too alike to train on, the
    dictionary is their content: the first bytes of the longest of them."""
    total = sum(map(len, records))
    step = max(1, -(-total // (64 * dict_bytes)))
    size = min(dict_bytes, max(1024, total // 16))
    try:
        return zs.train_dictionary(size, [r[: 8 * dict_bytes] for r in records[::step]], k=512, d=8)
    except zs.ZstdError:
        return zs.ZstdCompressionDict(max(records, key=len)[:size], dict_type=zs.DICT_TYPE_RAWCONTENT)


def pack_archive(records: list[bytes], dict_bytes: int = 1 << 16, level: int = 3) -> bytes:
    """The bytes of one archive: a skippable frame with the archive's own dictionary, then one
    frame a record."""
    dictionary = trained_dictionary(records, dict_bytes)
    stored = zs.ZstdCompressor(level=level).compress(dictionary.as_bytes())
    c = zs.ZstdCompressor(level=level, dict_data=dictionary, write_checksum=True)
    return b"".join([struct.pack("<II", DICT_MAGIC, len(stored)), stored, *map(c.compress, records)])


def unpack_archive(stream, chunk: int = 1 << 20) -> Iterator[bytes]:
    """Records of an archive, read piece by piece."""
    head, dictionary = stream.read(8), None
    if len(head) == 8 and struct.unpack("<I", head[:4])[0] == DICT_MAGIC:
        body, head = stream.read(struct.unpack("<I", head[4:])[0]), b""
        if body[:4] == FRAME_MAGIC:
            body = zs.ZstdDecompressor().decompress(body)
        dictionary = zs.ZstdCompressionDict(body)
    d = zs.ZstdDecompressor(dict_data=dictionary) if dictionary else zs.ZstdDecompressor()
    data, frame, got = head, d.decompressobj(), []
    while data or (data := stream.read(chunk)):
        got.append(frame.decompress(data))
        data = frame.unused_data if frame.eof else b""
        if frame.eof:
            yield b"".join(got)
            frame, got = d.decompressobj(), []
    if any(got):
        raise ValueError("the archive ends within a record")


def _write(folder: str, archive_bytes: int, dict_bytes: int):
    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, root = open_store(folder)

        def flush(records: list[bytes]) -> pa.RecordBatch:
            info = _record("warcinfo", [("WARC-Record-ID", f"<urn:uuid:{uuid.uuid4()}>"), ("Content-Type", "application/warc-fields")], b"format: WARC File Format 1.1\r\n")
            data, path = pack_archive([info, *records], dict_bytes), f"{root}/{uuid.uuid4().hex}.warc.zst"
            with fs.open_output_stream(path, compression=None) as f:
                f.write(data)
            return pa.RecordBatch.from_pydict({"path": [path], "records": [len(records)], "raw_bytes": [sum(map(len, records))], "stored_bytes": [len(data)]})

        held, size = [], 0
        for b in text_slices(batches):
            for row in zip(*(b.column(i).to_pylist() for i in range(7)), strict=True):
                held.append(_page_record(*row))
                size += len(held[-1])
                if size >= archive_bytes:
                    yield flush(held)
                    held, size = [], 0
        if held:
            yield flush(held)

    return write


def write_archives(pages: DataFrame, folder: str, min_bytes: int = 0, archive_bytes: int = 32 << 20, dict_bytes: int = 1 << 16) -> DataFrame:
    """Writes every row of `pages` as a WARC record to archives under `folder`; the staged
    manifest (path, records, raw_bytes, stored_bytes) lists those that count.

    A task that is run again writes files of new names, and Spark's commit keeps the manifest rows
    of one attempt: files of lost attempts are never read. Null html is an empty payload; a null
    url leaves out the target URI; a null page_id loses to any other and never is referred to.
    Rows repeated whole are responses alike when theirs is the smallest page_id. Extra columns
    are ignored; an empty table gives an empty manifest.
    """
    typed = record_types(pages, min_bytes).select("page_id", "url", "html", "sha1", "payload_bytes", "record_type", "refers_to")
    fs, root = open_store(folder)
    fs.create_dir(root, recursive=True)
    return staged(small_batches(typed).mapInArrow(_write(folder, archive_bytes, dict_bytes), MANIFEST), "warc-manifest")


def _read(folder: str, payloads: bool):
    def parse(record: bytes) -> tuple | None:
        head, _, rest = record.partition(b"\r\n\r\n")
        fields = dict(x.split(": ", 1) for x in head.decode().split("\r\n")[1:])
        kind = fields["WARC-Type"]
        if kind not in ("response", "revisit"):
            return None
        ids = [None if x is None or x == "<urn:page:null>" else int(x[10:-1]) for x in (fields["WARC-Record-ID"], fields.get("WARC-Refers-To"))]
        payload = rest[: int(fields["Content-Length"])].partition(b"\r\n\r\n")[2]
        digest, size = fields["WARC-Payload-Digest"].removeprefix("sha1:"), int(fields["WARC-Payload-Length"])
        if kind == "response" and (len(payload) != size or base64.b32encode(hashlib.sha1(payload).digest()).decode() != digest):
            raise ValueError(f"{fields['WARC-Record-ID']}: the payload differs from its digest")
        return ids[0], fields.get("WARC-Target-URI"), size, digest, kind, ids[1], payload.decode() if payloads and kind == "response" else None

    names = [x.split()[0] for x in RECORD.split(", ")]
    types = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string()]

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, _ = open_store(folder)
        for b in batches:
            for path in b.column(0).to_pylist():
                rows, size = [], 0
                with fs.open_input_stream(path, compression=None) as f:
                    for record in unpack_archive(f):
                        if row := parse(record):
                            rows.append(row)
                            size += len(record)
                        if size > 8 << 20:
                            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)
                            rows, size = [], 0
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)

    return read


def read_archives(manifest: DataFrame, folder: str, payloads: bool = True) -> DataFrame:
    """The records of the archives in `manifest`: page_id, url, payload_bytes, payload_digest,
    record_type, refers_to, payload (null for revisits). Payloads are checked against their
    digests. Archives are streamed one record at a time."""
    paths = manifest.select("path").repartition(shuffle_parts(manifest.sparkSession), "path")
    return paths.mapInArrow(_read(folder, payloads), RECORD)


def round_trip(spark: SparkSession, pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    folder = new_folder(spark, "warc")
    return read_archives(write_archives(pages, folder, min_bytes), folder, payloads=False).drop("payload")
