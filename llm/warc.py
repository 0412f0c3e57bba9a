"""WARC archives with an index first: written, indexed, read back by ranges.

Every task writes one archive of records that are gzip members of their own,
and returns an index row for each: archive, offset, length, URL, digest. A
selection of index rows is read by merging their sorted byte ranges where the
gaps are small, so a read touches only what it needs in few requests.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib
from collections.abc import Iterator
from datetime import UTC, datetime

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from llm.common import cut, fresh_dir, slices

#: Payloads below this are never stored as revisits.
LEAST_SHARED = 100
#: Ranges no farther apart than this are read at once, up to so many bytes.
GAP, MOST_READ = 64 * 1024, 16 * 1024 * 1024
#: Date of records that come without one; fixed so that archives are the same on every run.
DATE = datetime(2000, 1, 1, tzinfo=UTC).strftime("%Y-%m-%dT%H:%M:%SZ")
_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


#: Bytes of stored records that a reading task is meant to have.
TASK_BYTES = 32 << 20
#: Names that Spark's connectors give to stores, and those of the same stores here.
SCHEMES = {"s3a": "s3", "s3n": "s3", "wasb": "abfs", "wasbs": "abfss"}


def filesystem(path: str):
    """(file system, path in it) of a local path or a store that Arrow knows:
    file, hdfs, viewfs, s3 (s3a), gs, abfs (abfss). Others are an error."""
    from pyarrow import fs

    scheme, mark, rest = path.partition("://")
    if mark and scheme in SCHEMES:
        path = f"{SCHEMES[scheme]}://{rest}"
    if path.startswith("file:"):
        path = "/" + path.removeprefix("file:").lstrip("/")
    return (fs.LocalFileSystem(), path) if path.startswith("/") else fs.FileSystem.from_uri(path)


def record_id(page_id: int | None) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_OID, str(page_id))}>"


def build_record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None) -> bytes:
    """One record, not compressed. A line break in a URL is percent-encoded."""
    target = "".join(f"%{ord(c):02X}" if c in "\r\n" else c for c in url or "")
    fields = {
        "WARC-Type": "response" if refers_to is None else "revisit",
        "WARC-Record-ID": record_id(page_id),
        "WARC-Date": DATE,
        "WARC-Target-URI": target,
        "WARC-Payload-Digest": f"sha256:{digest}",
        "Content-Type": "application/http; msgtype=response",
        "X-Page-ID": "" if page_id is None else str(page_id),
        "X-Payload-Length": str(len(payload)),
    }
    if refers_to is not None:
        fields |= {"WARC-Profile": _PROFILE, "WARC-Refers-To": record_id(refers_to), "X-Refers-To-Page": str(refers_to)}
        payload = b""
    block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n" + payload
    fields["Content-Length"] = str(len(block))
    head = "WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in fields.items()) + "\r\n"
    return head.encode() + block + b"\r\n\r\n"


def parse_record(data: bytes) -> tuple[dict[str, str], bytes]:
    """(named fields, payload) of one record."""
    head, _, rest = data.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("no WARC record here")
    fields = dict(line.split(": ", 1) for line in lines[1:])
    block = rest[: int(fields["Content-Length"])]
    return fields, block.partition(b"\r\n\r\n")[2]


def _gzip(data: bytes, level: int) -> bytes:
    packer = zlib.compressobj(level, zlib.DEFLATED, 31)
    return packer.compress(data) + packer.flush()


INDEX = "page_id long, url string, digest string, archive string, offset long, length long"


def _write(folder: str, level: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, root = filesystem(folder)
        store.create_dir(root, recursive=True)
        name = f"{uuid.uuid4().hex}.warc.gz"  # a task that runs again writes an archive of its own
        offset = 0
        with store.open_output_stream(f"{root}/{name}", compression=None) as out:
            for part in slices(batches, 128):
                rows = []
                for page_id, url, html, digest, refers_to in zip(*(part.column(i).to_pylist() for i in range(5)), strict=True):
                    data = _gzip(build_record(page_id, url, (html or "").encode(), digest, refers_to), level)
                    out.write(data)
                    rows.append((page_id, url, digest, name, offset, len(data)))
                    offset += len(data)
                if rows:
                    kinds = (pa.int64(), pa.string(), pa.string(), pa.string(), pa.int64(), pa.int64())
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], [x.split()[0] for x in INDEX.split(", ")])

    return run


def write_archives(pages: DataFrame, folder: str, level: int = 1) -> DataFrame:
    """Write a record for every page and return the index of what was written.

    Of pages with equal payloads of at least ``LEAST_SHARED`` bytes the one
    with the smallest page_id is a response and the others revisit it; a null
    page_id is always a response. The index is cut at once: it names the
    archives of exactly one successful run of every task."""
    payload = F.coalesce(F.col("html"), F.lit(""))
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").alias("url"), F.col("html").alias("html"), F.sha2(payload, 256).alias("digest"))
    small = F.octet_length(F.coalesce(F.col("html"), F.lit(""))) < LEAST_SHARED
    shared = cut(
        rows.filter(~small & F.col("page_id").isNotNull())
        .groupBy("digest")
        .agg(F.min("page_id").alias("first"), F.count(F.lit(1)).alias("n"))
        .filter("n > 1")
        .select(F.col("digest").alias("of"), "first")
    )
    joined = rows.join(shared, (F.col("digest") == F.col("of")) & ~small & (F.col("page_id") != F.col("first")), "left")
    return cut(joined.select("page_id", "url", "html", "digest", F.col("first").alias("refers_to")).mapInArrow(_write(folder, level), INDEX))


def merge_ranges(frame: pd.DataFrame, gap: int = GAP, most: int = MOST_READ) -> Iterator[tuple[int, int, pd.DataFrame]]:
    """(offset, length, rows) of reads that cover the sorted rows of one archive."""
    frame = frame.sort_values("offset")
    begin, end, first = None, 0, 0
    for i, (offset, length) in enumerate(zip(frame["offset"], frame["length"], strict=True)):
        if begin is not None and (offset > end + gap or offset + length > begin + most):
            yield begin, end - begin, frame.iloc[first:i]
            begin, first = None, i
        if begin is None:
            begin, end = offset, offset
        end = max(end, offset + length)
    if begin is not None:
        yield begin, end - begin, frame.iloc[first:]


READ = "page_id long, url string, payload binary, payload_bytes long, payload_digest string, record_type string, refers_to long"


def _read(folder: str, payloads: bool):
    names = [x.split()[0] for x in READ.split(", ") if payloads or not x.startswith("payload ")]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        store, root = filesystem(folder)
        for wanted in batches:
            for archive, own in wanted.groupby("archive"):
                with store.open_input_file(f"{root}/{archive}") as source:
                    for offset, length, rows in merge_ranges(own):
                        source.seek(offset)
                        data = source.read(length)
                        found = []
                        for row in rows.itertuples(index=False):
                            fields, payload = parse_record(zlib.decompress(data[row.offset - offset : row.offset - offset + row.length], 31))
                            revisit = fields["WARC-Type"] == "revisit"
                            digest = fields["WARC-Payload-Digest"].removeprefix("sha256:")
                            if not revisit and hashlib.sha256(payload).hexdigest() != digest:
                                raise ValueError(f"payload of page {fields['X-Page-ID']} does not have its digest")
                            page_id, refers = fields["X-Page-ID"], fields.get("X-Refers-To-Page")
                            size = int(fields["X-Payload-Length"]) if revisit else len(payload)
                            found.append((int(page_id) if page_id else None, fields["WARC-Target-URI"], *([payload] if payloads else []), size, digest, fields["WARC-Type"], int(refers) if refers else None))
                        out = pd.DataFrame(found, columns=names)
                        yield out.astype({"page_id": "Int64", "refers_to": "Int64"})

    return run


def read_records(index: DataFrame, folder: str, payloads: bool = True, task_bytes: int = TASK_BYTES) -> DataFrame:
    """The records of some index rows, with or without their payloads. Rows
    are dealt by archive and offset range, sorted, so that neighbours in an
    archive are read together; their stored bytes say to how many tasks."""
    stored = index.agg(F.sum("length").alias("n")).first()["n"] or 0
    order = index.select("archive", "offset", "length").repartitionByRange(max(1, -(-stored // task_bytes)), "archive", "offset").sortWithinPartitions("archive", "offset")
    return order.mapInPandas(_read(folder, payloads), READ if payloads else READ.replace("payload binary, ", ""))


def archive_and_read(pages: DataFrame, folder: str | None = None) -> DataFrame:
    """Write every page, read every record back: page_id, payload_bytes,
    payload_digest, record_type, refers_to.

    A null html is an empty payload, a null url an empty target. Repeated rows
    of the smallest page_id are all responses; a null page_id is a response
    that nothing refers to. A very long page is held whole by its task, few at
    a time. Columns of other names are ignored. An empty table gives no
    rows."""
    folder = folder or fresh_dir(pages.sparkSession, "warc")
    index = write_archives(pages, folder)
    return read_records(index, folder, payloads=False).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
