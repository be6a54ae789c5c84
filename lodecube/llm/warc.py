"""WARC archives in seekable Zstandard bundles, with an index from record identifiers to frame-relative offsets.

A bundle is a file of independent Zstandard frames, each holding whole records up to about ``frame_bytes``, and a seek
table in a skippable frame at its end (the public seekable format), so one record costs one frame's decompression.
Executors write bundles straight into the shared folder, under the name of their task attempt until they are complete;
then they are renamed. A lost executor's half-written file is never listed in the index, which is the only way in.

Equal payloads are stored once: the record with the largest id is the response, the others are revisits that refer to
it. Digests are SHA-1 of the whole payload in bare upper-case base32; equal digests and lengths count as equal payloads.
"""

from __future__ import annotations

import base64
import hashlib
import struct
import uuid
from collections.abc import Iterator
from itertools import accumulate

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .workspace import materialize, new_path, text_batches

#: Fixed values of the seekable format.
SKIPPABLE_MAGIC, SEEK_MAGIC = 0x184D2A5E, 0x8F92EAB1
DATE = "1970-01-01T00:00:00Z"  # the tables hold no fetch time
INDEX = "page_id long, record_id string, bundle string, frame long, frame_at long, frame_bytes long, offset long, length long"
_SPACE = uuid.UUID("6ba7b811-9dad-11d1-80b4-00c04fd430c8")  # the public namespace for URLs


def record_id(page_id: int | None, digest: str, alone: bool = True) -> str:
    """Made from page and payload, so that revisits know it; a new one for null page_ids and rows that repeat both."""
    return f"<urn:uuid:{uuid.uuid5(_SPACE, f'page:{page_id}:{digest}') if alone and page_id is not None else uuid.uuid4()}>"


def digest32(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def _head(fields: list[tuple[str, str]]) -> bytes:
    clean = [(k, v.replace("\r", "%0D").replace("\n", "%0A")) for k, v in fields]
    return ("WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in clean) + "\r\n").encode("utf-8", "surrogatepass")


def build_record(name: str, page_id: int | None, url: str | None, payload: bytes, digest: str, length: int, refers_to: int | None, refers_alone: bool = True) -> bytes:
    """One record: a response with its payload, or a revisit without. Of several equal responses none is referred to by name."""
    revisit = refers_to is not None
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: " + str(length).encode() + b"\r\n\r\n"
    block = http if revisit else http + payload
    fields = [("WARC-Type", "revisit" if revisit else "response"), ("WARC-Record-ID", name), ("WARC-Date", DATE)]
    fields += [("WARC-Target-URI", url)] if url is not None else []
    fields += [("WARC-Payload-Digest", f"sha1:{digest}"), ("X-Page-ID", "" if page_id is None else str(page_id)), ("X-Payload-Length", str(length))]
    if revisit:
        fields += [("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"), ("X-Refers-To-Page", str(refers_to))]
        fields += [("WARC-Refers-To", record_id(refers_to, digest))] if refers_alone else []
    fields += [("Content-Type", "application/http; msgtype=response"), ("Content-Length", str(len(block)))]
    return _head(fields) + block + b"\r\n\r\n"


def parse_records(data: bytes, at: int = 0) -> Iterator[tuple[dict[str, str], bytes, int, int]]:
    """Headers, payload, offset and length of each record of a decompressed frame."""
    while at < len(data):
        end = data.index(b"\r\n\r\n", at)
        lines = data[at:end].decode("utf-8", "surrogatepass").split("\r\n")
        if not lines[0].startswith("WARC/"):
            raise ValueError(f"no record at {at}")
        head = dict(x.split(": ", 1) for x in lines[1:])
        body = data[end + 4 : end + 4 + int(head["Content-Length"])]
        stop = end + 4 + len(body)
        if data[stop : stop + 4] != b"\r\n\r\n":
            raise ValueError(f"the record at {at} is cut short")
        yield head, body[body.index(b"\r\n\r\n") + 4 :], at, stop + 4 - at
        at = stop + 4


class BundleWriter:
    """Collects records in frames; ``close`` appends the seek table and publishes the file."""

    def __init__(self, folder: str, frame_bytes: int, level: int = 3):
        import zstandard

        self.fs, path = pafs.FileSystem.from_uri(folder)
        name = uuid.uuid4().hex
        self.final, self.path, self.uri = f"{path}/{name}.warc.zst", f"{path}/_{name}.part", f"{folder}/{name}.warc.zst"
        self.fs.create_dir(path, recursive=True)
        self.out = self.fs.open_output_stream(self.path)
        self.compress = zstandard.ZstdCompressor(level=level, write_checksum=True).compress
        self.frame_bytes, self.at, self.buffer, self.size = frame_bytes, 0, [], 0
        self.table: list[tuple[int, int]] = []
        self.waiting: list[tuple] = []
        self.rows: list[tuple] = []

    def add(self, page_id: int | None, name: str, record: bytes) -> None:
        self.waiting.append((page_id, name, self.uri, len(self.table), self.size, len(record)))
        self.buffer.append(record)
        self.size += len(record)
        if self.size >= self.frame_bytes:
            self.flush()

    def flush(self) -> None:
        if self.size:
            frame = self.compress(b"".join(self.buffer))
            self.out.write(frame)
            self.rows += [(p, r, u, n, self.at, len(frame), o, k) for p, r, u, n, o, k in self.waiting]
            self.table.append((len(frame), self.size))
            self.at += len(frame)
            self.buffer, self.size, self.waiting = [], 0, []

    def close(self) -> list[tuple]:
        self.flush()
        entries = b"".join(struct.pack("<II", *e) for e in self.table) + struct.pack("<IBI", len(self.table), 0, SEEK_MAGIC)
        self.out.write(struct.pack("<II", SKIPPABLE_MAGIC, len(entries)) + entries)
        self.out.close()
        self.fs.move(self.path, self.final)
        return self.rows


def seek_table(uri: str) -> list[tuple[int, int]]:
    """(compressed, decompressed) sizes of a bundle's frames, from the footer alone."""
    fs, path = pafs.FileSystem.from_uri(uri)
    with fs.open_input_file(path) as f:
        end = f.size()
        f.seek(end - 9)
        frames, flags, magic = struct.unpack("<IBI", f.read(9))
        if magic != SEEK_MAGIC or flags:
            raise ValueError(f"{uri} has no plain seek table")
        f.seek(end - 9 - 8 * frames)
        raw = f.read(8 * frames)
    return [struct.unpack_from("<II", raw, 8 * i) for i in range(frames)]


def read_frame(uri: str, at: int, size: int) -> bytes:
    import zstandard

    fs, path = pafs.FileSystem.from_uri(uri)
    with fs.open_input_file(path) as f:
        f.seek(at)
        return zstandard.ZstdDecompressor().decompress(f.read(size))


def read_record(uri: str, frame_at: int, frame_bytes: int, offset: int) -> tuple[dict[str, str], bytes]:
    """One record by its index row: one frame is read, nothing before or after it."""
    head, payload, _, _ = next(parse_records(read_frame(uri, frame_at, frame_bytes), offset))
    return head, payload


def _sha1(html: str) -> F.Column:
    return F.sha1(F.encode(F.coalesce(html, F.lit("")), "UTF-8"))


def plan_records(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """Of ``pages(page_id, url, html)`` those that aren't plain responses: page_id, sha1, alone, refers_to, refers_alone.

    ``alone``: no other row has its page_id and payload. Payloads that stand once never leave the first aggregate's task.
    """
    payload = F.encode(F.coalesce("html", F.lit("")), "UTF-8")
    rows = pages.select("page_id", _sha1("html").alias("sha1"), F.octet_length(payload).cast("long").alias("n")).groupBy("sha1", "n", "page_id").agg(F.count("*").alias("rows"))
    rows = materialize(rows, "payloads")
    last = rows.groupBy("sha1", "n").agg(F.max("page_id").alias("last"), F.max_by("rows", "page_id").alias("last_rows"), F.sum("rows").alias("all")).filter("all > 1")
    met = rows.join(last, ["sha1", "n"])
    revisit = (F.col("n") >= min_bytes) & (F.col("page_id") < F.col("last"))
    return met.select("page_id", "sha1", (F.col("rows") == 1).alias("alone"), F.when(revisit, F.col("last")).alias("refers_to"), (F.col("last_rows") == 1).alias("refers_alone"))


def write_warc(pages: DataFrame, folder: str | None = None, *, min_bytes: int = 0, frame_bytes: int = 1 << 18, bundle_bytes: int = 1 << 28) -> DataFrame:
    """Write all of ``pages(page_id, url, html)`` as WARC bundles; returns the index, itself a written table.

    A null html is an empty payload; a null url leaves its header out; line breaks in a url are percent-encoded. Payloads
    of fewer than ``min_bytes`` bytes are always responses. Rows that repeat a page_id are records of their own. A null
    page_id is never referred to.
    """
    spark = pages.sparkSession
    text_batches(spark, 256)
    folder = folder or new_path(spark, "warc")
    rows = pages.select("page_id", "url", "html")
    plan = plan_records(rows, min_bytes).withColumnsRenamed({"page_id": "_page", "sha1": "_sha1"})
    keyed = rows.withColumn("sha1", _sha1("html")).withColumn("payload_bytes", F.octet_length(F.encode(F.coalesce("html", F.lit("")), "UTF-8")).cast("long"))
    ready = keyed.join(plan, F.col("page_id").eqNullSafe(F.col("_page")) & (F.col("sha1") == F.col("_sha1")), "left").select(
        "page_id", "url", "sha1", "payload_bytes", F.coalesce("alone", F.lit(True)).alias("alone"), "refers_to", F.coalesce("refers_alone", F.lit(True)).alias("refers_alone"), F.when(F.col("refers_to").isNull(), F.col("html")).alias("html")
    )

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bundle = None

        def index(done: BundleWriter) -> pa.RecordBatch:
            cols = list(zip(*done.close(), strict=True))
            kinds = (pa.int64(), pa.string(), pa.string(), *[pa.int64()] * 5)
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=[x.split()[0] for x in INDEX.split(", ")])

        for batch in batches:
            for row in batch.to_pylist():
                bundle = bundle or BundleWriter(folder, frame_bytes)
                digest = base64.b32encode(bytes.fromhex(row["sha1"])).decode()
                payload = (row["html"] or "").encode("utf-8", "surrogatepass")
                name = record_id(row["page_id"], digest, row["alone"])
                bundle.add(row["page_id"], name, build_record(name, row["page_id"], row["url"], payload, digest, row["payload_bytes"], row["refers_to"], row["refers_alone"]))
                if bundle.at >= bundle_bytes:
                    yield index(bundle)
                    bundle = None
        if bundle:
            yield index(bundle)

    return materialize(ready.mapInArrow(write, INDEX), "warc-index")


def read_warc(index: DataFrame) -> DataFrame:
    """Every record of the index's bundles, read from the files: page_id, record_type, digest, bytes, refers_to, payload.

    A bundle is read by one task, its seek table once and one frame at a time. Responses' payloads are digested again; a
    difference is an error.
    """
    # a bundle has as many frames as ``bundle_bytes`` and ``frame_bytes`` allow
    frames = index.select("bundle", "frame", "frame_at", "frame_bytes").distinct().groupBy("bundle").agg(F.sort_array(F.collect_list(F.struct("frame", "frame_at", "frame_bytes"))).alias("frames"))
    frames = frames.repartition(max(1, index.select("bundle").distinct().count()))  # a short row stands for a whole bundle
    schema = "page_id long, record_type string, payload_digest string, payload_bytes long, refers_to long, payload binary"

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for uri, frames in ((row["bundle"], row["frames"]) for batch in batches for row in batch.to_pylist()):
            sizes = [c for c, _ in seek_table(uri)]
            starts = [0, *accumulate(sizes)]
            for row in frames:
                n = row["frame"]
                if sizes[n] != row["frame_bytes"] or starts[n] != row["frame_at"]:
                    raise ValueError(f"index and seek table of {uri} disagree at frame {n}")
                out = []
                for head, payload, _, _ in parse_records(read_frame(uri, row["frame_at"], row["frame_bytes"])):
                    kind, digest = head["WARC-Type"], head["WARC-Payload-Digest"].removeprefix("sha1:")
                    if kind == "response" and (digest32(payload) != digest or len(payload) != int(head["X-Payload-Length"])):
                        raise ValueError(f"{uri}: the payload of {head['WARC-Record-ID']} doesn't fit its digest")
                    page, to = head["X-Page-ID"], head.get("X-Refers-To-Page")
                    out.append((int(page) if page else None, kind, digest, int(head["X-Payload-Length"]), int(to) if to else None, payload if kind == "response" else None))
                kinds = (pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names=[x.split()[0] for x in schema.split(", ")])

    return frames.mapInArrow(read, schema)


def archive_round_trip(spark: SparkSession, pages: DataFrame, **parameters) -> DataFrame:
    """Write ``pages`` and read all archives back, without the payloads."""
    return read_warc(write_warc(pages, **parameters)).drop("payload")
