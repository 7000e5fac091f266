"""Media columns: content-addressed payloads in tar shards.

Each task writes its payloads into tar shards of its own in the shared folder;
a payload that the shard already holds (same SHA-256) is not stored again. A row
carries digest, shard, offset and length. Metadata columns come from range
reads of the fixed-size header only; payloads are read when they are asked for.
The stored form is a PNG of 8-bit grey samples, 64 wide, which is lossless and
smaller than the text.

Shards are named by random ids and rows refer only to shards of the attempt
that returned them, so a lost executor or a repeated task leaves at most files
that nothing refers to. ``catalogue`` gives one place per digest over all shards.

Null and empty texts become one row of 64 zero bytes. Repeated texts give equal
values. An empty table gives an empty manifest. Other columns are not looked at.
"""

from __future__ import annotations

import hashlib
import struct
import tarfile
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldom.llm.rows import id_text, map_arrow
from coldom.plans.durable import shared_dir, stored

WIDTH = 64
SHARD_BYTES = 64 << 20
HEADER = 33  # signature and image header of a PNG
_SIGNATURE = b"\x89PNG\r\n\x1a\n"
_BLOCK = 512


def padded(raw: bytes) -> bytes:
    """Zero bytes up to a positive multiple of the width."""
    return raw + bytes(-len(raw) % WIDTH if raw else WIDTH)


def _chunk(kind: bytes, data: bytes) -> bytes:
    return struct.pack(">I", len(data)) + kind + data + struct.pack(">I", zlib.crc32(kind + data))


def to_png(payload: bytes) -> bytes:
    """Grey 8-bit samples, no filter, no interlace."""
    rows = np.frombuffer(payload, np.uint8).reshape(-1, WIDTH)
    lines = np.concatenate([np.zeros((len(rows), 1), np.uint8), rows], axis=1).tobytes()
    size = struct.pack(">IIBBBBB", WIDTH, len(rows), 8, 0, 0, 0, 0)
    return _SIGNATURE + _chunk(b"IHDR", size) + _chunk(b"IDAT", zlib.compress(lines, 6)) + _chunk(b"IEND", b"")


def png_header(head: bytes) -> tuple[int, int, int]:
    """Width, height and bit depth from the first bytes."""
    if head[:8] != _SIGNATURE or head[12:16] != b"IHDR":
        raise ValueError("not a PNG")
    return struct.unpack(">IIB", head[16:25])


def from_png(data: bytes) -> bytes:
    """The samples of a PNG that :func:`to_png` wrote; checks every chunk."""
    width, height, _ = png_header(data)
    at, packed = 8, []
    while at < len(data):
        (n,) = struct.unpack(">I", data[at : at + 4])
        kind, body = data[at + 4 : at + 8], data[at + 8 : at + 8 + n]
        if struct.unpack(">I", data[at + 8 + n : at + 12 + n])[0] != zlib.crc32(kind + body):
            raise ValueError("damaged chunk")
        if kind == b"IDAT":
            packed.append(body)
        at += 12 + n
    lines = np.frombuffer(zlib.decompress(b"".join(packed)), np.uint8).reshape(height, width + 1)
    return lines[:, 1:].tobytes()


class ShardWriter:
    """Tar shards of one task."""

    def __init__(self, root: str):
        self.fs, self.root = fs.FileSystem.from_uri(root)
        self.fs.create_dir(self.root)
        self.out, self.at, self.held = None, 0, {}

    def put(self, payload: bytes) -> tuple[str, str, int, int]:
        """Digest, shard, offset and length of a payload, stored unless this shard has it."""
        digest = hashlib.sha256(payload).hexdigest()
        if self.out is not None and digest in self.held:
            return digest, self.name, *self.held[digest]
        if self.out is None or self.at >= SHARD_BYTES:
            self.close()
            self.name = f"shard-{uuid.uuid4().hex}.tar"
            self.out, self.at, self.held = self.fs.open_output_stream(f"{self.root}/{self.name}"), 0, {}
        media = to_png(payload)
        info = tarfile.TarInfo(f"{digest}.png")
        info.size = len(media)
        head = info.tobuf(tarfile.USTAR_FORMAT)
        self.out.write(head + media + bytes(-len(media) % _BLOCK))
        place = self.held[digest] = self.at + len(head), len(media)
        self.at += len(head) + len(media) + -len(media) % _BLOCK
        return digest, self.name, *place

    def close(self) -> None:
        if self.out is not None:
            self.out.write(bytes(2 * _BLOCK))
            self.out.close()
            self.out = None


class ShardReader:
    """Range reads; one shard stays open at a time."""

    def __init__(self, root: str):
        self.fs, self.root = fs.FileSystem.from_uri(root)
        self.name, self.file = None, None

    def read(self, shard: str, offset: int, length: int) -> bytes:
        if shard != self.name:
            if self.file is not None:
                self.file.close()
            self.name, self.file = shard, self.fs.open_input_file(f"{self.root}/{shard}")
        return self.file.read_at(length, offset)


def write_media(docs: DataFrame, root: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Store every text; the manifest ``doc_id, n_bytes, digest, shard, offset, length`` as a table."""
    rows = id_text(docs, id_col, text_col)
    kind = rows.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        writer = ShardWriter(root)
        for b in batches:
            raw = [t.encode() for t in b.column("text").to_pylist()]
            places = [writer.put(padded(r)) for r in raw]
            digest, shard, offset, length = zip(*places) if places else ((), (), (), ())
            columns = [b.column("doc_id"), pa.array(map(len, raw), pa.int64()), pa.array(digest, pa.string()), pa.array(shard, pa.string()), pa.array(offset, pa.int64()), pa.array(length, pa.int64())]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", "n_bytes", "digest", "shard", "offset", "length"])
        writer.close()

    return stored(rows.mapInArrow(run, f"doc_id {kind}, n_bytes bigint, digest string, shard string, offset bigint, length bigint"), "media-manifest")


def catalogue(manifest: DataFrame) -> DataFrame:
    """One place for each digest: the smallest."""
    best = manifest.groupBy("digest").agg(F.min(F.struct("shard", "offset", "length")).alias("place"), F.count("*").alias("n_rows"))
    return best.select("digest", "place.*", "n_rows")


def dealt(manifest: DataFrame, near: int = 32 << 20) -> DataFrame:
    """Rows of neighbouring payloads together, about ``near`` stored bytes a partition."""
    total = manifest.agg(F.sum("length")).first()[0] or 0
    least = int(manifest.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return manifest.repartition(max(least, total // near + 1), "shard", F.floor(F.col("offset") / (1 << 20)), F.pmod(F.xxhash64("doc_id"), F.lit(16)))


def header_columns(manifest: DataFrame, root: str) -> DataFrame:
    """Metadata from header-only range reads: ``doc_id, digest, width, height, bit_depth``."""

    def make():
        reader = ShardReader(root)

        def batch(b: pa.RecordBatch) -> dict:
            heads = [png_header(reader.read(s, o, HEADER)) for s, o in zip(b.column("shard").to_pylist(), b.column("offset").to_pylist())]
            columns = np.array(heads, np.int32).reshape(-1, 3)
            return {"doc_id": b.column("doc_id"), "digest": b.column("digest")} | {k: columns[:, i] for i, k in enumerate(("width", "height", "bit_depth"))}

        return batch

    kind = manifest.schema["doc_id"].dataType.simpleString()
    return map_arrow(dealt(manifest), f"doc_id {kind}, digest string, width int, height int, bit_depth int", make)


def feature(payload: bytes, width: int, height: int) -> str:
    """Size, mean, spread, share of zero samples and entropy."""
    counts = np.bincount(np.frombuffer(payload, np.uint8), minlength=256)
    p, v = counts / counts.sum(), np.arange(256)
    mean = float(p @ v)
    spread = float(np.sqrt(p @ (v - mean) ** 2))
    q = p[p > 0]
    return f"{width}x{height} mean={mean:.4f} sd={spread:.4f} zero={p[0]:.6f} bits={-(q * np.log2(q)).sum():.4f}"


def read_features(manifest: DataFrame, root: str) -> DataFrame:
    """Read every stored form back: sizes, digests, the tail's CRC-32 and the feature."""
    names = ("payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature")

    def make():
        reader = ShardReader(root)

        def one(digest: str, shard: str, offset: int, length: int) -> tuple:
            width, height, _ = png_header(reader.read(shard, offset, HEADER))
            media = reader.read(shard, offset, length)
            payload = from_png(media)
            got = hashlib.sha256(payload).hexdigest()
            if got != digest or len(payload) != width * height:
                raise ValueError(f"{shard} at {offset}: the payload is not what its digest names")
            return len(payload), got, zlib.crc32(payload[-WIDTH:]), length, hashlib.sha256(media).hexdigest(), feature(payload, width, height)

        def batch(b: pa.RecordBatch) -> dict:
            places = list(zip(*(b.column(c).to_pylist() for c in ("digest", "shard", "offset", "length"))))
            known: dict[str, tuple] = {}
            for p in sorted(set(places), key=lambda p: p[1:3]):
                if p[0] not in known:
                    known[p[0]] = one(*p)
            columns = list(zip(*(known[p[0]] for p in places)))
            return {"doc_id": b.column("doc_id"), "n_bytes": b.column("n_bytes")} | {k: pa.array(c, pa.string() if isinstance(c[0], str) else pa.int64()) for k, c in zip(names, columns)}

        return batch

    kind = manifest.schema["doc_id"].dataType.simpleString()
    schema = f"doc_id {kind}, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string"
    return map_arrow(dealt(manifest), schema, make)


def media_columns(docs: DataFrame) -> DataFrame:
    """Write all texts below the shared folder and describe what is read back."""
    root = f"{shared_dir(docs.sparkSession)}/media-{uuid.uuid4().hex}"
    if "://" not in root and root.startswith("file:"):
        root = "file://" + root.removeprefix("file:")
    return read_features(write_media(docs, root), root)
