"""WARC archives as seekable Zstandard bundles.

A bundle is a run of independent Zstandard frames, each holding whole records, then a skippable frame with the seek
table of the public seekable format: compressed and plain size of every frame, the number of frames, a magic number.
The index maps a record identifier to a bundle, a frame and an offset inside the plain frame, so one record costs one
ranged read. Equal payloads of ``least_revisit`` bytes or more are stored once; the others revisit it.

Bundles go to the folder that all executors share, under names of their own for each attempt of a task. The index,
written by Spark's committer, names only bundles of attempts that succeeded: a lost executor leaves at most an orphan
file that nothing refers to. Files are opened through Arrow's file systems, by URI.
"""

from __future__ import annotations

import hashlib
import struct
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netcorr.llm.text import pieces
from netcorr.plans.runtime import shared_dir, stored

# Fixed values of the seekable format: skippable-frame magic, seek-table magic.
SKIPPABLE_MAGIC = 0x184D2A5E
SEEKABLE_MAGIC = 0x8F92EAB1

FRAME_BYTES = 256 << 10
BUNDLE_BYTES = 128 << 20
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
DATE = "2024-01-01T00:00:00Z"


def record_name(page_id: int | None) -> str:
    return f"<urn:page:{'none' if page_id is None else page_id}>"


def page_of(name: str | None) -> int | None:
    last = (name or "<none>").strip("<>").rpartition(":")[2]
    return None if last == "none" else int(last)


def make_record(kind: str, page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None) -> bytes:
    """A response or a revisit; a revisit keeps the HTTP head, with the length of the payload it leaves out."""
    target = (url or f"urn:page:{page_id}").replace("\r", "%0D").replace("\n", "%0A")
    head = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = head + (payload if kind == "response" else b"")
    lines = [
        "WARC/1.1",
        f"WARC-Type: {kind}",
        f"WARC-Record-ID: {record_name(page_id)}",
        f"WARC-Date: {DATE}",
        f"WARC-Target-URI: {target}",
        f"WARC-Payload-Digest: sha256:{digest}",
        "Content-Type: application/http; msgtype=response",
        f"Content-Length: {len(block)}",
    ]
    if kind == "revisit":
        lines += [f"WARC-Profile: {REVISIT_PROFILE}", f"WARC-Refers-To: {record_name(refers_to)}"]
    return "\r\n".join(lines).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse_record(data: bytes) -> dict:
    """Headers of a record, its HTTP head's length of the payload, and the payload."""
    head, _, rest = data.partition(b"\r\n\r\n")
    first, *lines = head.decode().split("\r\n")
    if not first.startswith("WARC/"):
        raise ValueError("not at the start of a record")
    fields = {k.lower(): v for k, _, v in (x.partition(": ") for x in lines)}
    block = rest[: int(fields["content-length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    told = {k.lower(): v for k, _, v in (x.partition(": ") for x in http.decode().split("\r\n")[1:])}
    return fields | {"payload": payload, "payload_bytes": int(told["content-length"])}


class BundleWriter:
    """Frames of records, then the seek table."""

    def __init__(self, fs: pa.fs.FileSystem, path: str, level: int = 3):
        import zstandard

        self.out, self.path, self.squeeze = fs.open_output_stream(path, compression=None), path, zstandard.ZstdCompressor(level=level, write_checksum=True)
        self.frame, self.sizes, self.plain = bytearray(), [], 0
        self.add(f"WARC/1.1\r\nWARC-Type: warcinfo\r\nWARC-Record-ID: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, path)}>\r\nWARC-Date: {DATE}\r\nContent-Type: application/warc-fields\r\nContent-Length: 23\r\n\r\nformat: WARC File 1.1\r\n\r\n\r\n".encode())

    def add(self, record: bytes) -> tuple[int, int]:
        """(frame, offset inside the plain frame) of the record."""
        if self.frame and len(self.frame) + len(record) > FRAME_BYTES:
            self._end_frame()
        at = (len(self.sizes), len(self.frame))
        self.frame += record
        self.plain += len(record)
        return at

    def _end_frame(self) -> None:
        packed = self.squeeze.compress(bytes(self.frame))
        self.out.write(packed)
        self.sizes.append((len(packed), len(self.frame)))
        self.frame = bytearray()

    def close(self) -> None:
        if self.frame:
            self._end_frame()
        table = b"".join(struct.pack("<II", *s) for s in self.sizes) + struct.pack("<IBI", len(self.sizes), 0, SEEKABLE_MAGIC)
        self.out.write(struct.pack("<II", SKIPPABLE_MAGIC, len(table)) + table)
        self.out.close()


class BundleReader:
    """Random access to the frames of a bundle through its footer."""

    def __init__(self, fs: pa.fs.FileSystem, path: str):
        import zstandard

        self.file, self.open_frame = fs.open_input_file(path), zstandard.ZstdDecompressor()
        size = self.file.size()
        count, _, magic = struct.unpack("<IBI", self.file.read_at(9, size - 9))
        if magic != SEEKABLE_MAGIC:
            raise ValueError(f"{path} has no seek table")
        table = self.file.read_at(8 * count, size - 9 - 8 * count)
        self.frames, at = [], 0
        for packed, plain in struct.iter_unpack("<II", table):
            self.frames.append((at, packed, plain))
            at += packed
        self.last = (-1, b"")

    def frame(self, k: int) -> bytes:
        if self.last[0] != k:
            at, packed, plain = self.frames[k]
            self.last = (k, self.open_frame.decompress(self.file.read_at(packed, at), max_output_size=plain))
        return self.last[1]

    def close(self) -> None:
        self.file.close()


def _typed(pages: DataFrame, least_revisit: int) -> DataFrame:
    """pages with digest, size and, for revisits, the page they refer to."""
    html = F.coalesce(F.col("html").cast("string"), F.lit(""))
    told = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), html.alias("html")).withColumns(
        {"digest": F.sha2("html", 256), "bytes": F.octet_length("html")}
    )
    groups = told.where(F.col("bytes") >= least_revisit).groupBy("digest").agg(F.min("page_id").alias("first"), F.count("*").alias("n"))
    firsts = stored(groups.where("n > 1").select(F.col("digest").alias("of"), "first"), "warc-firsts")
    # Joined by digest; the file size of the table decides between a broadcast and a shuffle.
    return told.join(firsts, F.col("digest") == F.col("of"), "left").drop("of")


INDEX = "page_id long, record_type string, bundle string, frame long, at long, length long"


def write_bundles(pages: DataFrame, folder: str, least_revisit: int = 100) -> DataFrame:
    """Write a record for every row of pages(page_id, url, html) under ``folder``; returns the index, not yet run.

    Null html is an empty payload; null urls get a name made from the id; the rows of the smallest id of a payload are
    responses even if repeated; null ids revisit; an empty table writes nothing; other columns are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]):
        fs, root = pa.fs.FileSystem.from_uri(folder)
        fs.create_dir(root, recursive=True)
        writer = None
        for b in pieces(batches, "html"):
            rows = {k: [] for k in ("page_id", "record_type", "bundle", "frame", "at", "length")}
            for page, url, html, digest, first in zip(*(b.column(b.schema.get_field_index(c)).to_pylist() for c in ("page_id", "url", "html", "digest", "first"))):
                if writer is None or writer.plain > BUNDLE_BYTES:
                    if writer:
                        writer.close()
                    writer = BundleWriter(fs, f"{root}/{uuid.uuid4().hex}.warc.zst")
                kind = "response" if first is None or first == page else "revisit"
                record = make_record(kind, page, url, html.encode(), digest, first)
                frame, at = writer.add(record)
                for k, v in zip(rows, (page, kind, writer.path, frame, at, len(record))):
                    rows[k].append(v)
            yield pa.RecordBatch.from_arrays([pa.array(v, pa.string() if k in ("record_type", "bundle") else pa.int64()) for k, v in rows.items()], names=list(rows))
        if writer:
            writer.close()

    return _typed(pages, least_revisit).select("page_id", "url", "html", "digest", "first").mapInArrow(run, INDEX)


def read_records(index: DataFrame, folder: str, payloads: bool = False) -> DataFrame:
    """Read the indexed records back: (page_id, payload_bytes, payload_digest, record_type, refers_to[, payload]).

    Everything comes from the archives; the digest of a response is computed anew and held against its header.
    """
    schema = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long" + ", payload binary" * payloads

    def run(batches: Iterator[pa.RecordBatch]):
        fs, _ = pa.fs.FileSystem.from_uri(folder)
        reader, name = None, None
        for b in batches:
            out: list[list] = [[] for _ in range(5 + payloads)]
            for bundle, frame, at, length in zip(*(b.column(b.schema.get_field_index(c)).to_pylist() for c in ("bundle", "frame", "at", "length"))):
                if bundle != name:
                    if reader:
                        reader.close()
                    reader, name = BundleReader(fs, bundle), bundle
                r = parse_record(reader.frame(frame)[at : at + length])
                digest = r["warc-payload-digest"].removeprefix("sha256:")
                if r["warc-type"] == "response" and hashlib.sha256(r["payload"]).hexdigest() != digest:
                    raise ValueError(f"payload of {r['warc-record-id']} in {bundle} does not match its digest")
                row = (page_of(r["warc-record-id"]), r["payload_bytes"], digest, r["warc-type"], page_of(r.get("warc-refers-to")))
                for col, v in zip(out, (*row, r["payload"])):
                    col.append(v)
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary()]
            names = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload"]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds)], names=names[: len(out)])
        if reader:
            reader.close()

    return index.repartition("bundle").sortWithinPartitions("bundle", "frame", "at").mapInArrow(run, schema)


def archive(pages: DataFrame, folder: str | None = None, least_revisit: int = 100) -> tuple[DataFrame, str]:
    """Write the bundles and their index now; (index, folder)."""
    folder = folder or f"{shared_dir(pages.sparkSession).rstrip('/')}/warc-{uuid.uuid4().hex}"
    return stored(write_bundles(pages, folder, least_revisit), "warc-index"), folder


def op5_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    index, folder = archive(spark.read.parquet(f"{sf_dir}/pages.parquet"))
    return read_records(index, folder)


QUERIES: dict[str, Callable] = {"op5_warc": op5_warc}

ORACLES = {
    "op5_warc": """
WITH p AS (
  SELECT page_id, coalesce(html, '') AS html FROM pages
), d AS (
  SELECT page_id, octet_length(encode(html)) AS payload_bytes, sha256(html) AS payload_digest FROM p
), g AS (
  SELECT payload_digest, min(page_id) AS first_id FROM d WHERE payload_bytes >= 100 GROUP BY payload_digest
)
SELECT d.page_id, CAST(d.payload_bytes AS BIGINT) AS payload_bytes, d.payload_digest,
       CASE WHEN g.first_id IS NULL OR g.first_id = d.page_id THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN g.first_id <> d.page_id THEN g.first_id END AS refers_to
FROM d LEFT JOIN g USING (payload_digest)
""",
}
