"""WARC archives as seekable Zstandard bundles.

A bundle is a sequence of independent Zstandard frames, each holding whole WARC
records, closed by a seek table in a skippable frame (the public seekable format:
magic 0x184D2A5E, an 8-byte entry a frame, footer magic 0x8F92EAB1). The record index
maps a record to (bundle, frame, offset in the frame's decompressed bytes, length), so
one record costs one frame.

Records of equal payload are written once: the smallest id is the response, others
revisit it. Every bundle opens with a warcinfo record in a frame of its own. Record ids
are unique; the page's own id is a header besides, and a revisit names its response by
URI, date and page. Bundles go to the folder all executors share, under names no two attempts
of a task have in common; the index lists only bundles of attempts that finished.
"""

from __future__ import annotations

import hashlib
import struct
import uuid
from collections.abc import Iterator
from datetime import UTC, datetime

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from framewise.llm.common import materialize, scratch_path

#: Decompressed bytes after which a frame is closed, and compressed bytes of a bundle.
FRAME_BYTES, BUNDLE_BYTES = 1 << 18, 1 << 28
LEVEL = 3
#: Payloads below this many bytes are always written.
MIN_REVISIT = 100

SKIPPABLE, SEEKABLE = 0x184D2A5E, 0x8F92EAB1
_ENTRY, _FOOTER = struct.Struct("<II"), struct.Struct("<IBI")

INDEX = "page_id long, bundle string, frame int, frame_start long, frame_bytes int, offset int, length int"
SENT = ("page_id", "url", "html", "payload_digest", "refers_to", "refers_uri")
RECORDS = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long"


def _uri(url: str | None) -> str:
    return (url or "").encode("unicode_escape").decode("ascii")


def _record(kind: str, date: str, lines: list[str], body: bytes) -> bytes:
    head = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:uuid:{uuid.uuid4()}>", f"WARC-Date: {date}", *lines, f"Content-Length: {len(body)}", "", ""]
    return "\r\n".join(head).encode() + body + b"\r\n\r\n"


def record_bytes(page_id: int | None, url: str | None, payload: bytes, digest: str, date: str, refers_to: int | None = None, refers_uri: str | None = None) -> bytes:
    """One WARC/1.1 record: a response, or a revisit of ``refers_to``, which carries no payload but its length and digest."""
    kind = "response" if refers_to is None else "revisit"
    lines = [
        f"X-Page-ID: {'' if page_id is None else page_id}",
        f"WARC-Target-URI: {_uri(url)}",
        f"WARC-Payload-Digest: sha256:{digest}",
        f"X-Payload-Length: {len(payload)}",
        "Content-Type: text/html; charset=utf-8",
    ]
    if kind == "revisit":
        lines += [
            "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest",
            f"WARC-Refers-To-Target-URI: {_uri(refers_uri)}", f"WARC-Refers-To-Date: {date}", f"X-Refers-To-Page: {refers_to}",
        ]
    return _record(kind, date, lines, payload if kind == "response" else b"")


def info_record(bundle: str, date: str) -> bytes:
    """The warcinfo record that opens a bundle."""
    fields = "format: WARC File Format 1.1\r\nconformsTo: http://iipc.github.io/warc-specifications/specifications/warc-format/warc-1.1/\r\n"
    return _record("warcinfo", date, [f"WARC-Filename: {bundle}", "Content-Type: application/warc-fields"], fields.encode())


def parse_record(data: bytes) -> tuple[dict[str, str], bytes]:
    head, _, rest = data.partition(b"\r\n\r\n")
    first, *fields = head.decode().split("\r\n")
    if first != "WARC/1.1":
        raise ValueError(f"no WARC record: {first[:40]!r}")
    headers = dict(x.split(": ", 1) for x in fields)
    body = rest[: int(headers["Content-Length"])]
    if rest[len(body) :] != b"\r\n\r\n":
        raise ValueError("record does not end where it should")
    return headers, body


def seek_table(frames: list[tuple[int, int]]) -> bytes:
    """frames: (compressed, decompressed) bytes of each."""
    body = b"".join(_ENTRY.pack(c, d) for c, d in frames) + _FOOTER.pack(len(frames), 0, SEEKABLE)
    return struct.pack("<II", SKIPPABLE, len(body)) + body


def read_seek_table(source) -> list[tuple[int, int, int]]:
    """(start, compressed, decompressed) of each frame of a seekable file object."""
    size = source.seek(0, 2)
    source.seek(size - _FOOTER.size)
    n, flags, magic = _FOOTER.unpack(source.read(_FOOTER.size))
    if magic != SEEKABLE or flags & 0x80:
        raise ValueError("not a seekable bundle of this kind")
    source.seek(size - _FOOTER.size - n * _ENTRY.size)
    table, start = [], 0
    for c, d in _ENTRY.iter_unpack(source.read(n * _ENTRY.size)):
        table.append((start, c, d))
        start += c
    return table


def _filesystem(folder: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(folder)


def typed_pages(pages: DataFrame, min_revisit: int = MIN_REVISIT) -> DataFrame:
    """pages with payload_digest, payload_bytes, refers_to and refers_uri (null for responses).

    Digests are aggregated to their smallest page_id before anything is joined; only
    digests that occur twice come back, with the rows that need them. They are written
    first, so that the rows of a common payload can be split over tasks.
    """
    marked = pages.select(
        F.col("page_id").cast("long").alias("page_id"),
        F.col("url").cast("string").alias("url"),
        F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html"),
    ).withColumn("payload_digest", F.sha2("html", 256)).withColumn("payload_bytes", F.octet_length("html").cast("long"))
    twice = marked.where(F.col("payload_bytes") >= min_revisit).groupBy("payload_digest").agg(
        F.min("page_id").alias("_first"), F.min(F.when(F.col("page_id").isNotNull(), F.struct("page_id", "url"))).alias("_origin"), F.count("*").alias("_n")
    ).where("_n > 1").select("payload_digest", "_first", F.col("_origin.url").alias("_uri"))
    joined = marked.join(materialize(twice, "payloads").hint("merge"), "payload_digest", "left")
    later = F.col("_first") < F.col("page_id")
    return joined.withColumns({"refers_to": F.when(later, F.col("_first")), "refers_uri": F.when(later, F.col("_uri"))}).drop("_first", "_uri")


def write_bundles(typed: DataFrame, folder: str, frame_bytes: int = FRAME_BYTES, bundle_bytes: int = BUNDLE_BYTES, level: int = LEVEL, date: str | None = None) -> DataFrame:
    """Writes bundles into ``folder`` and returns the record index, itself written there.

    ``date`` is the WARC-Date of all records, the time of this call if not given.
    """
    date = date or datetime.now(UTC).strftime("%Y-%m-%dT%H:%M:%SZ")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        store, base = _filesystem(folder)
        store.create_dir(base, recursive=True)
        packer = zstandard.ZstdCompressor(level=level)
        names = [x.split()[0] for x in INDEX.split(", ")]
        kinds = [pa.int64(), pa.string(), pa.int32(), pa.int64(), pa.int32(), pa.int32(), pa.int32()]
        bundle, sink, frames, start = "", None, [], 0
        records, held, waiting = [], 0, []  # of the open frame

        def close_frame() -> list:
            nonlocal sink, bundle, start, records, held, waiting, frames
            if sink is None:
                bundle, start, frames = f"bundle-{uuid.uuid4().hex}.warc.zst", 0, []
                sink = store.open_output_stream(f"{base}/{bundle}", compression=None)
                opening = info_record(bundle, date)
                data = packer.compress(opening)
                sink.write(data)
                frames.append((len(data), len(opening)))
                start = len(data)
            data = packer.compress(b"".join(records))
            sink.write(data)
            done = [(page, bundle, len(frames), start, len(data), offset, length) for page, offset, length in waiting]
            frames.append((len(data), held))
            start += len(data)
            records, held, waiting = [], 0, []
            return done

        def close_bundle() -> None:
            nonlocal sink
            if sink is not None:
                sink.write(seek_table(frames))
                sink.close()
                sink = None

        rows: list = []
        for batch in batches:
            for page, url, html, digest, refers, uri in zip(*(batch.column(c).to_pylist() for c in SENT), strict=True):
                data = record_bytes(page, url, html.encode("utf-8", "surrogatepass"), digest, date, refers, uri)
                waiting.append((page, held, len(data)))
                records.append(data)
                held += len(data)
                if held >= frame_bytes:
                    rows += close_frame()
                    if start >= bundle_bytes:
                        close_bundle()
        if records:
            rows += close_frame()
        close_bundle()
        # only now, when every bundle of this attempt is complete
        for k in range(0, len(rows), 10_000):
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows[k : k + 10_000], strict=True), kinds, strict=True)], names)

    index = typed.select(*SENT).mapInArrow(run, INDEX)
    path = f"{folder}/index"
    index.write.parquet(path)
    return typed.sparkSession.read.schema(INDEX).parquet(path)


def read_records(index: DataFrame, folder: str, payloads: bool = False) -> DataFrame:
    """Reads the records that ``index`` lists: seek to the frame, decompress it once, cut the records out.

    payload_bytes and payload_digest are those of the full payload; a response's are
    computed from what was read and must equal its header.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        store, base = _filesystem(folder)
        unpacker = zstandard.ZstdDecompressor()
        opened, source, table, frame, data = None, None, [], None, b""
        for batch in batches:
            out: list[list] = [[], [], [], [], [], []]
            for page, bundle, number, offset, length in zip(*(batch.column(c).to_pylist() for c in ("page_id", "bundle", "frame", "offset", "length")), strict=True):
                if bundle != opened:
                    if source is not None:
                        source.close()
                    source, opened, frame = store.open_input_file(f"{base}/{bundle}"), bundle, None
                    table = read_seek_table(source)
                if number != frame:
                    start, packed, size = table[number]
                    source.seek(start)
                    data, frame = unpacker.decompress(source.read(packed), max_output_size=size), number
                headers, body = parse_record(data[offset : offset + length])
                kind, digest = headers["WARC-Type"], headers["WARC-Payload-Digest"].removeprefix("sha256:")
                refers = headers.get("X-Refers-To-Page")
                if headers["X-Page-ID"] != ("" if page is None else str(page)):
                    raise ValueError(f"index and bundle disagree on page {page}")
                if kind == "response":
                    if hashlib.sha256(body).hexdigest() != digest or len(body) != int(headers["X-Payload-Length"]):
                        raise ValueError(f"payload of page {page} is damaged")
                values = (page, int(headers["X-Payload-Length"]), digest, kind, None if refers is None else int(refers), body if payloads else None)
                for column, value in zip(out, values, strict=True):
                    column.append(value)
            kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary())
            arrays = [pa.array(c, t) for c, t in zip(out, kinds, strict=True)]
            names = [*(x.split()[0] for x in RECORDS.split(", ")), "payload"]
            yield pa.RecordBatch.from_arrays(arrays[: 5 + payloads], names[: 5 + payloads])
        if source is not None:
            source.close()

    return index.select("page_id", "bundle", "frame", "offset", "length").mapInArrow(run, RECORDS + (", payload binary" if payloads else ""))


def archive_pages(pages: DataFrame, folder: str | None = None, **options) -> tuple[DataFrame, str]:
    """Writes all of ``pages`` (page_id, url, html) and returns (index, folder).

    Null html is an empty payload; a null page_id is kept and never revisits. Rows that
    share page_id and payload are all responses: neither is smaller.
    """
    folder = folder or scratch_path(pages.sparkSession, "warc")
    return write_bundles(typed_pages(pages), folder, **options), folder


def op4_warc(spark, sf_dir):
    from framewise.llm.common import read_table

    index, folder = archive_pages(read_table(spark, sf_dir, "pages"))
    # rows of a bundle stay together and in order: the index is written by the tasks that wrote the bundles
    return read_records(index, folder)


ORACLE = """
WITH p AS (
  SELECT page_id, coalesce(html, '') AS html FROM pages
), d AS (
  SELECT page_id, octet_length(encode(html))::BIGINT AS payload_bytes, sha256(html) AS payload_digest FROM p
), f AS (
  SELECT *, min(page_id) OVER (PARTITION BY payload_digest) AS first FROM d
)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN payload_bytes >= 100 AND first < page_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN payload_bytes >= 100 AND first < page_id THEN first END AS refers_to
FROM f
"""

