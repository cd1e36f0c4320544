"""WARC archives in seekable Zstandard bundles.

A bundle is a run of records cut into frames that decompress on their own, and ends with
a seek table in a skippable frame (the published seekable format). The index maps a
record id to frame number, offset inside the decompressed frame and length, so one record
costs the footer, one frame and a slice.

Bundles are rows of a Parquet table (one binary each) in the shared folder, so any store
that Spark reaches can hold them; ``save_bundles`` writes them as files where the
executors see a common file system. Records with equal payloads of ``min_revisit`` bytes
or more: the largest page id is the response, the others are revisits without a payload.

Special inputs: null payloads are empty; repeated page ids are written once a row, and
rows that repeat id and payload are all responses if they hold the largest id; null page
ids are written with an empty id and read back as null; an empty table gives no bundles.
"""

from __future__ import annotations

import hashlib
import struct
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hdvec.llm.common import join_hot, materialise

SKIPPABLE, SEEKABLE = 0x184D2A5E, 0x8F92EAB1  # fixed values of the seekable format
FRAME_BYTES, BUNDLE_BYTES = 256 << 10, 8 << 20
DATE = "2024-01-01T00:00:00Z"


def record(page_id, url: str | None, payload: bytes, n_bytes: int, digest: str, refers_to) -> bytes:
    """One WARC/1.1 record; a revisit has an empty block and names its response."""
    name = "" if page_id is None else page_id
    head = [
        "WARC/1.1",
        f"WARC-Type: {'response' if refers_to is None else 'revisit'}",
        f"WARC-Record-ID: <urn:page:{name}>",
        f"WARC-Date: {DATE}",
        f"WARC-Target-URI: {' '.join((url or '').split())}",
        f"WARC-Payload-Digest: sha1:{digest}",
        f"WARC-Payload-Length: {n_bytes}",
    ]
    if refers_to is not None:
        head += [f"WARC-Refers-To: <urn:page:{refers_to}>", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
        payload = b""
    head += ["Content-Type: text/html", f"Content-Length: {len(payload)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + payload + b"\r\n\r\n"


class BundleWriter:
    """Collects records; ``close`` gives (bytes of the bundle, index rows)."""

    def __init__(self, frame_bytes: int = FRAME_BYTES, level: int = 3):
        self.frame_bytes, self.press = frame_bytes, zstandard.ZstdCompressor(level=level)
        self.frames, self.sizes, self.index, self.open, self.open_bytes, self.size = [], [], [], [], 0, 0

    def add(self, record_id, data: bytes) -> None:
        if self.open_bytes and self.open_bytes + len(data) > self.frame_bytes:
            self._end_frame()
        self.index.append((record_id, len(self.frames), self.open_bytes, len(data)))
        self.open.append(data)
        self.open_bytes += len(data)
        self.size += len(data)

    def _end_frame(self) -> None:
        if self.open:
            self.frames.append(self.press.compress(b"".join(self.open)))
            self.sizes.append((len(self.frames[-1]), self.open_bytes))
            self.open, self.open_bytes = [], 0

    def close(self) -> tuple[bytes, list[tuple]]:
        self._end_frame()
        table = b"".join(struct.pack("<II", *s) for s in self.sizes) + struct.pack("<IBI", len(self.sizes), 0, SEEKABLE)
        return b"".join(self.frames) + struct.pack("<II", SKIPPABLE, len(table)) + table, self.index


def seek_table(data: bytes) -> list[tuple[int, int, int]]:
    """(offset, compressed size, decompressed size) of each frame, from the footer."""
    n, _, magic = struct.unpack("<IBI", data[-9:])
    if magic != SEEKABLE:
        raise ValueError("no seek table")
    out, at = [], 0
    for packed, plain in struct.iter_unpack("<II", data[-9 - 8 * n : -9]):
        out.append((at, packed, plain))
        at += packed
    return out


def read_at(data: bytes, frame: int, offset: int, length: int) -> bytes:
    """One record by its index entry; decompresses one frame."""
    at, packed, plain = seek_table(data)[frame]
    return zstandard.ZstdDecompressor().decompress(data[at : at + packed], max_output_size=plain)[offset : offset + length]


def parse(data: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    """Headers and block of each record."""
    at = 0
    while at < len(data):
        end = data.index(b"\r\n\r\n", at)
        head = dict(line.split(": ", 1) for line in data[at:end].decode().split("\r\n")[1:])
        n = int(head["Content-Length"])
        yield head, data[end + 4 : end + 4 + n]
        at = end + 4 + n + 4


def read_bundle(data: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    for at, packed, plain in seek_table(data):
        yield from parse(zstandard.ZstdDecompressor().decompress(data[at : at + packed], max_output_size=plain))


BUNDLE = pa.schema([("bundle_id", pa.string()), ("data", pa.binary()), ("index", pa.list_(pa.struct([("record_id", pa.int64()), ("frame", pa.int32()), ("offset", pa.int32()), ("length", pa.int32())])))])
BUNDLE_DDL = "bundle_id string, data binary, index array<struct<record_id:long,frame:int,offset:int,length:int>>"


def _write(batches, bundle_bytes: int) -> Iterator[pa.RecordBatch]:
    from pyspark import TaskContext

    part, seq, out = TaskContext.get().partitionId(), 0, BundleWriter()
    plain = zstandard.ZstdDecompressor()

    def done():
        data, index = out.close()
        rows = [{"record_id": r, "frame": f, "offset": o, "length": n} for r, f, o, n in index]
        return pa.RecordBatch.from_arrays([pa.array([f"{part:06d}-{seq:06d}"]), pa.array([data], pa.binary()), pa.array([rows], BUNDLE.types[2])], schema=BUNDLE)

    for batch in batches:
        cols = [batch.column(i) for i in range(6)]
        for i in range(batch.num_rows):
            page_id, url, packed, n_bytes, digest, refers_to = (c[i].as_py() for c in cols)
            if out.size and out.size + n_bytes > bundle_bytes:
                yield done()
                out, seq = BundleWriter(), seq + 1
            out.add(page_id, record(page_id, url, plain.decompress(packed) if refers_to is None else b"", n_bytes, digest, refers_to))
    if out.index:
        yield done()


def _pressed(batches) -> Iterator[pa.RecordBatch]:
    """Payloads are compressed before they move."""
    press = zstandard.ZstdCompressor(level=1).compress
    for batch in batches:
        body = [x.as_py() or b"" for x in batch.column(2)]
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), batch.column(1), pa.array([press(b) for b in body], pa.binary()), pa.array([len(b) for b in body], pa.int64()), pa.array([hashlib.sha1(b).hexdigest() for b in body], pa.string()), pa.array([hashlib.sha256(b).hexdigest() for b in body], pa.string())],
            ["page_id", "url", "packed", "n_bytes", "digest", "sha256"],
        )


def revisits(pages: DataFrame, id_col: str, payload_col: str, min_revisit: int) -> DataFrame:
    """(page_id, digest, sha256, n_bytes, refers_to) of the records that repeat another's payload.

    SHA-256 decides, as payloads with equal SHA-1 can be forged.
    """
    body = F.coalesce(F.col(payload_col).cast("binary"), F.lit(b""))
    rows = materialise(
        pages.select(F.col(id_col).cast("long").alias("page_id"), F.sha1(body).alias("digest"), F.sha2(body, 256).alias("sha256"), F.octet_length(body).cast("long").alias("n_bytes")).where(F.col("n_bytes") >= min_revisit), "payloads"
    )
    groups = rows.groupBy("sha256", "n_bytes").agg(F.max("page_id").alias("refers_to"), F.count(F.lit(1)).alias("n")).where("n > 1")
    return join_hot(rows, materialise(groups, "repeats"), ["sha256", "n_bytes"], "n").where("page_id < refers_to").select("page_id", "digest", "sha256", "n_bytes", "refers_to").distinct()


def write_bundles(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", min_revisit: int = 1000, bundle_bytes: int = BUNDLE_BYTES) -> DataFrame:
    """The stored table of bundles: bundle_id, data, index."""
    url = F.col(url_col) if url_col in pages.columns else F.lit(None).cast("string")
    packed = pages.select(F.col(id_col).cast("long").alias("page_id"), url.cast("string").alias("url"), F.col(payload_col).cast("binary").alias("body")).mapInArrow(
        _pressed, "page_id long, url string, packed binary, n_bytes long, digest string, sha256 string"
    )
    again = revisits(pages, id_col, payload_col, min_revisit)
    marked = packed.join(again.hint("merge"), ["page_id", "digest", "sha256", "n_bytes"], "left")
    return materialise(marked.select("page_id", "url", "packed", "n_bytes", "digest", "refers_to").mapInArrow(lambda it: _write(it, bundle_bytes), BUNDLE_DDL), "bundles")


def _number(uri: str | None) -> int | None:
    text = (uri or "")[len("<urn:page:") : -1]
    return int(text) if text else None


def _read(batches) -> Iterator[pa.RecordBatch]:
    names = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "url"]
    types = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string()]
    for batch in batches:
        for data in batch.column(0):
            rows = []
            for head, block in read_bundle(data.as_py()):
                kind, digest, n = head["WARC-Type"], head["WARC-Payload-Digest"].removeprefix("sha1:"), int(head["WARC-Payload-Length"])
                if kind == "response" and (len(block) != n or hashlib.sha1(block).hexdigest() != digest):
                    raise ValueError(f"damaged record {head['WARC-Record-ID']}")
                rows.append((_number(head["WARC-Record-ID"]), n, digest, kind, _number(head.get("WARC-Refers-To")), head["WARC-Target-URI"]))
            yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*rows), types)], names)


def read_bundles(bundles: DataFrame) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to, url of every record; digests are checked."""
    return bundles.select("data").mapInArrow(_read, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string")


def lookup(bundles: DataFrame, record_ids: DataFrame, id_col: str = "record_id") -> DataFrame:
    """(record_id, record as bytes) by random access: only named records' frames are decompressed."""
    want = bundles.select("bundle_id", F.explode("index").alias("i")).select("bundle_id", "i.*").join(record_ids.select(F.col(id_col).alias("record_id")).distinct(), "record_id")
    named = want.groupBy("bundle_id").agg(F.collect_list(F.struct("record_id", "frame", "offset", "length")).alias("wanted"))

    def fetch(batches):
        for batch in batches:
            rows = [(w["record_id"], read_at(data, w["frame"], w["offset"], w["length"])) for data, ws in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()) for w in ws]
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.binary())], ["record_id", "record"])

    return bundles.join(named, "bundle_id").select("data", "wanted").mapInArrow(fetch, "record_id long, record binary")


def save_bundles(bundles: DataFrame, folder: str) -> DataFrame:
    """Write each bundle as ``folder``/bundle_id.warc.zst (a folder that all executors mount); returns path and bytes."""

    def save(batches):
        import os

        os.makedirs(folder, exist_ok=True)
        for batch in batches:
            paths, sizes = [], []
            for name, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                path = f"{folder}/{name}.warc.zst"
                with open(path + ".part", "wb") as f:
                    f.write(data)
                os.replace(path + ".part", path)
                paths.append(path)
                sizes.append(len(data))
            yield pa.RecordBatch.from_arrays([pa.array(paths), pa.array(sizes, pa.int64())], ["path", "bytes"])

    return bundles.select("bundle_id", "data").mapInArrow(save, "path string, bytes long")
