"""Operator 1, media columns: content-addressed payloads in tar shards.

Every text's bytes become the samples of an 8-bit greyscale PNG of 576 columns. Images are members of tar shards, named by the SHA-256 of their bytes, once a shard. Rows carry digest, shard, offset and length; a ranged read of an image's first 33 bytes fills the metadata columns, and a read of the whole range gives back the payload."""

from __future__ import annotations

import hashlib
import struct
import tarfile
import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame

from rulediv.llm.shared import shared_folder, text_buffers, written

WIDTH = 576
HEADER = 33  # signature and IHDR
_SIGNATURE = b"\x89PNG\r\n\x1a\n"


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))


def padded(raw: bytes) -> bytes:
    """The payload: bytes 255 up to a positive multiple of the width."""
    return raw + b"\xff" * (-len(raw) % WIDTH if raw else WIDTH)


def encode(payload: bytes, level: int = 1) -> bytes:
    """A greyscale PNG, one payload byte a pixel, rows unfiltered."""
    rows = np.frombuffer(payload, np.uint8).reshape(-1, WIDTH)
    lines = np.zeros((len(rows), WIDTH + 1), np.uint8)
    lines[:, 1:] = rows
    return _SIGNATURE + _chunk(b"IHDR", struct.pack(">IIBBBBB", WIDTH, len(rows), 8, 0, 0, 0, 0)) + _chunk(b"IDAT", zlib.compress(lines.tobytes(), level)) + _chunk(b"IEND", b"")


def read_header(head: bytes) -> tuple[int, int, int]:
    """Width, height and bit depth from an image's first 33 bytes."""
    if head[:8] != _SIGNATURE or head[12:16] != b"IHDR":
        raise ValueError("not a PNG header")
    width, height, depth = struct.unpack(">IIB", head[16:25])
    return width, height, depth


def decode(image: bytes) -> bytes:
    """The payload of an image that `encode` has made; checks every chunk's CRC."""
    width, height, depth = read_header(image)
    at, data = 8, []
    while at < len(image):
        (n,) = struct.unpack(">I", image[at : at + 4])
        kind, body = image[at + 4 : at + 8], image[at + 8 : at + 8 + n]
        if struct.unpack(">I", image[at + 8 + n : at + 12 + n])[0] != zlib.crc32(kind + body):
            raise ValueError("damaged chunk")
        if kind == b"IDAT":
            data.append(body)
        at += 12 + n
    lines = np.frombuffer(zlib.decompress(b"".join(data)), np.uint8).reshape(height, width + 1)
    if depth != 8 or lines[:, 0].any():
        raise ValueError("not an unfiltered 8-bit image")
    return lines[:, 1:].tobytes()


def feature_of(payload: bytes) -> str:
    """Mean, deviation and a 64-bit average hash of the samples, taken over 64 runs of equal length."""
    samples = np.frombuffer(payload, np.uint8)
    mean, spread = samples.mean(), samples.std()
    blocks = samples.reshape(64, -1).mean(axis=1)
    bits = np.packbits(blocks > mean).tobytes().hex()
    return f"{mean:.4f}:{spread:.4f}:{bits}"


def write_shards(docs: DataFrame, folder: str) -> DataFrame:
    """Write one tar shard a task and return a manifest row a document: doc_id, n_bytes, digest, shard, offset, length.

    A task attempt has a shard name of its own, so a retried or speculative attempt cannot damage another's file; only rows of the attempt that Spark committed name a shard. Equal texts of a shard share one member."""

    def run(batches):
        where, path = fs.FileSystem.from_uri(folder)
        where.create_dir(path, recursive=True)
        shard = f"shard-{uuid.uuid4().hex}.tar"
        out, at, seen = None, 0, {}
        try:
            for batch in batches:
                raw, offsets = text_buffers(batch.column("text"))
                raw, rows = raw.tobytes(), []
                for i in range(len(batch)):
                    text = raw[offsets[i] : offsets[i + 1]]
                    key = hashlib.sha256(text).digest()
                    if key not in seen:
                        image = encode(padded(text))
                        digest = hashlib.sha256(image).hexdigest()
                        member = tarfile.TarInfo(f"{digest}.png")
                        member.size = len(image)
                        head = member.tobuf(tarfile.USTAR_FORMAT)
                        if out is None:
                            out = where.open_output_stream(f"{path}/{shard}")
                        out.write(head)
                        out.write(image)
                        out.write(b"\0" * (-len(image) % 512))
                        seen[key] = (digest, at + len(head), len(image))
                        at += len(head) + len(image) + -len(image) % 512
                    rows.append((len(text), *seen[key]))
                sizes, digests, starts, lengths = zip(*rows) if rows else ((), (), (), ())
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(sizes, pa.int64()), pa.array(digests, pa.string()), pa.array([shard] * len(rows), pa.string()), pa.array(starts, pa.int64()), pa.array(lengths, pa.int64())], ["doc_id", "n_bytes", "digest", "shard", "offset", "length"])
            if out is not None:
                out.write(b"\0" * 1024)
        finally:
            if out is not None:
                out.close()

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_bytes long, digest string, shard string, offset long, length long")


def _ranges(batch: pa.RecordBatch, folder: str, length):
    """Bytes of each row's range, `length` of them at most; a shard is opened once for a run of rows."""
    where, path = fs.FileSystem.from_uri(folder)
    name, source = None, None
    try:
        for shard, offset, n in zip(batch.column("shard").to_pylist(), batch.column("offset").to_pylist(), batch.column("length").to_pylist()):
            if shard != name:
                if source is not None:
                    source.close()
                source, name = where.open_input_file(f"{path}/{shard}"), shard
            yield source.read_at(min(n, length) if length else n, offset)
    finally:
        if source is not None:
            source.close()


def read_metadata(manifest: DataFrame, folder: str) -> DataFrame:
    """The manifest with width, height and bit_depth, from ranged reads of the image headers alone."""
    names = [f"{f.name} {f.dataType.simpleString()}" for f in manifest.schema.fields]

    def run(batches):
        for batch in batches:
            found = [read_header(x) for x in _ranges(batch, folder, HEADER)]
            more = [pa.array([x[i] for x in found], pa.int32()) for i in range(3)]
            yield pa.RecordBatch.from_arrays([*batch.columns, *more], [*batch.schema.names, "width", "height", "bit_depth"])

    return manifest.mapInArrow(run, ", ".join([*names, "width int", "height int", "bit_depth int"]))


def read_payloads(manifest: DataFrame, folder: str) -> DataFrame:
    """Read every stored image back, hold it against the manifest's digest, decode it and compute digests and features of what was read."""

    def run(batches):
        for batch in batches:
            rows, last = [], (None, None)
            digests = batch.column("digest").to_pylist()
            for digest, image in zip(digests, _ranges(batch, folder, None)):
                if digest != last[0]:
                    found = hashlib.sha256(image).hexdigest()
                    if found != digest:
                        raise ValueError(f"the stored bytes of {digest} have the digest {found}")
                    payload = decode(image)
                    last = (digest, (len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(image), found, feature_of(payload)))
                rows.append(last[1])
            cols = list(zip(*rows)) if rows else [()] * 6
            kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
            keep = ["doc_id", "n_bytes", "width", "height", "bit_depth", "shard", "offset"]
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in keep), *(pa.array(c, k) for c, k in zip(cols, kinds))], [*keep, "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"])

    return manifest.mapInArrow(run, "doc_id long, n_bytes long, width int, height int, bit_depth int, shard string, offset long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")


def media_columns(docs: DataFrame, folder: str | None = None) -> DataFrame:
    """Store every text as a media payload and return what the stored bytes say.

    Nulls: a null text is an empty one (a payload of 576 bytes 255); a null doc_id stays null. Repeated rows give repeated results and share a member of their shard. An empty table writes no shard. Other columns of `docs` are not read.
    The manifest is written before anything is read back, so shards of attempts that failed are never named."""
    folder = folder or f"{shared_folder(docs.sparkSession)}/media-{uuid.uuid4().hex}"
    manifest = written(write_shards(docs, folder), "media-manifest")
    return read_payloads(read_metadata(manifest, folder), folder)
