"""Media columns: content-addressed payloads in tar shards.

A payload is stored under its digest, as a member of a tar file; tables carry digest, shard, offset and length
only. Each task writes what it reads to a shard of its own, every payload once, so payloads never cross the
network; where tasks have met the same payload, the index keeps the first shard's member and the others are never
read. Shards are written to a temporary name, renamed when whole, and their content depends on nothing but the
task's rows, so a repeated task writes the same bytes. Metadata columns come from range reads of a member's
first bytes; payloads from a range read of the member.

The stored form is an 8-bit grey PNG: samples are the payload's bytes, in rows of 192. Files are reached
through Arrow's file systems, so a shared folder can be a mounted disk, HDFS or an object store.

Defined results: a null or empty text is a payload of one row of padding; equal texts have equal values;
repeated rows are rows of their own and share one stored payload.
"""

from __future__ import annotations

import hashlib
import io
import struct
import tarfile
import zlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvewright.llm.columns import narrowed, utf8
from curvewright.session import materialize, scratch_path, ship

WIDTH = 192
SIGNATURE = b"\x89PNG\r\n\x1a\n"
HEADER_BYTES = 33


def padded(text: bytes) -> bytes:
    return text.ljust(max(WIDTH, -(-len(text) // WIDTH) * WIDTH), b" ")


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))


def to_png(payload: bytes) -> bytes:
    """A grey image whose samples are the payload; every row has filter 0."""
    rows = np.frombuffer(payload, np.uint8).reshape(-1, WIDTH)
    lines = np.zeros((len(rows), WIDTH + 1), np.uint8)
    lines[:, 1:] = rows
    head = struct.pack(">IIBBBBB", WIDTH, len(rows), 8, 0, 0, 0, 0)
    return SIGNATURE + _chunk(b"IHDR", head) + _chunk(b"IDAT", zlib.compress(lines, 4)) + _chunk(b"IEND", b"")


def png_header(start: bytes) -> dict:
    """Width, height, bit depth and colour kind from a file's first bytes."""
    if start[:8] != SIGNATURE or start[12:16] != b"IHDR":
        raise ValueError("not a PNG")
    width, height, depth, colour = struct.unpack(">IIBB", start[16:26])
    return {"width": width, "height": height, "depth": depth, "colour": colour}


def from_png(data: bytes) -> np.ndarray:
    """Samples of an image that :func:`to_png` has made; checksums are verified."""
    head, at, packed = png_header(data), 8, b""
    while at < len(data):
        n, kind = struct.unpack(">I4s", data[at : at + 8])
        body = data[at + 8 : at + 8 + n]
        if zlib.crc32(kind + body) != struct.unpack(">I", data[at + 8 + n : at + 12 + n])[0]:
            raise ValueError("damaged PNG")
        if kind == b"IDAT":
            packed += body
        at += 12 + n
    return np.frombuffer(zlib.decompress(packed), np.uint8).reshape(head["height"], head["width"] + 1)[:, 1:]


def features(image: np.ndarray) -> str:
    """Size, mean, spread and a 64-bit average hash over an 8 x 8 grid of block means."""
    down = np.linspace(0, len(image), 9).astype(int)
    across = np.linspace(0, image.shape[1], 9).astype(int)
    grid = np.array([[image[a : max(b, a + 1), c:d].mean() if a < len(image) else 0.0 for c, d in zip(across, across[1:])] for a, b in zip(down, down[1:])])
    bits = int("".join("01"[int(v)] for v in (grid > grid.mean()).ravel()), 2)
    return f"{image.shape[1]}x{image.shape[0]};mean={image.mean():.4f};std={image.std():.4f};ahash={bits:016x}"


@lru_cache(maxsize=64)
def opened(uri: str):
    """A file that range reads come from."""
    from pyarrow import fs

    system, path = fs.FileSystem.from_uri(uri)
    return system.open_input_file(path)


def store(docs: DataFrame, folder: str, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """Writes payloads into tar shards under ``folder``: ``digest``, ``shard``, ``offset``, ``length`` of each distinct one.

    The returned plan writes when it runs; materialize it once and use what it returned.
    """
    ship(docs.sparkSession)

    def write(batches):
        from pyarrow import fs
        from pyspark import TaskContext

        system, base = fs.FileSystem.from_uri(folder)
        task = TaskContext.get()
        name = f"shard-{task.partitionId():06d}.tar"
        part = f"{base}/.{name}.{task.taskAttemptId()}"
        out, at, seen = None, 0, set()
        for batch in batches:
            rows = []
            for text in utf8(batch.column(0)):
                payload = padded(text)
                digest = hashlib.sha256(payload).digest()
                if digest in seen:
                    continue
                seen.add(digest)
                media = to_png(payload)
                if out is None:
                    system.create_dir(base)
                    out = system.open_output_stream(part)
                member = tarfile.TarInfo(f"{digest.hex()}.png")
                member.size = len(media)
                head = member.tobuf(tarfile.USTAR_FORMAT)
                rows.append((digest.hex(), name, at + len(head), len(media)))
                out.write(head + media + b"\0" * (-len(media) % 512))
                at += len(head) + len(media) + -len(media) % 512
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(list(zip(*rows)) or [()] * 4, (pa.string(), pa.string(), pa.int64(), pa.int64()))], ["digest", "shard", "offset", "length"])
        if out is not None:
            out.write(b"\0" * 1024)
            out.close()
            system.move(part, f"{base}/{name}")

    members = narrowed(docs, id_col, text_col).select("text").mapInArrow(write, "digest string, shard string, offset bigint, length bigint")
    first = members.groupBy("digest").agg(F.min(F.struct("shard", "offset", "length")).alias("m"))
    return first.select("digest", "m.shard", "m.offset", "m.length")


def read_headers(index: DataFrame, folder: str) -> DataFrame:
    """Adds ``width``, ``height``, ``depth`` and ``colour``, reading each member's first bytes alone."""
    ship(index.sparkSession)
    fields = ("width", "height", "depth", "colour")

    def work(batches):
        for batch in batches:
            heads = [png_header(opened(f"{folder}/{s}").read_at(HEADER_BYTES, o)) for s, o in zip(batch.column("shard").to_pylist(), batch.column("offset").to_pylist())]
            yield pa.RecordBatch.from_arrays([*batch.columns, *(pa.array([h[f] for h in heads], pa.int32()) for f in fields)], [*batch.schema.names, *fields])

    kinds = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in index.schema)
    return index.mapInArrow(work, f"{kinds}, {', '.join(f'{f} int' for f in fields)}")


def dealt(index: DataFrame, task_bytes: int = 8 << 20) -> DataFrame:
    """The index in tasks of about so many stored bytes, each a stretch of the shards, so that tasks stay as they are while the store grows."""
    stored = index.agg(F.sum("length")).first()[0] or 0
    return index.repartitionByRange(max(1, -(-stored // task_bytes)), "shard", "offset")


def read_features(index: DataFrame, folder: str) -> DataFrame:
    """Adds, from the stored bytes: sizes, digests, checksum of the tail and the feature string."""
    ship(index.sparkSession)
    fields = {"payload_bytes": pa.int64(), "payload_sha256": pa.string(), "tail_crc32": pa.int64(), "media_bytes": pa.int64(), "media_sha256": pa.string(), "feature": pa.string()}

    def work(batches):
        for batch in batches:
            rows = []
            for shard, at, n in zip(*(batch.column(c).to_pylist() for c in ("shard", "offset", "length"))):
                media = opened(f"{folder}/{shard}").read_at(n, at)
                image = from_png(media)
                payload = image.tobytes()
                rows.append((len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(media), hashlib.sha256(media).hexdigest(), features(image)))
            yield pa.RecordBatch.from_arrays([*batch.columns, *(pa.array(c, t) for c, t in zip(list(zip(*rows)) or [()] * 6, fields.values()))], [*batch.schema.names, *fields])

    kinds = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in index.schema)
    return index.mapInArrow(work, f"{kinds}, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string")


def digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id``, ``n_bytes`` and the ``digest`` of the padded payload, all in the JVM."""
    raw = narrowed(docs, id_col, text_col).select("doc_id", F.encode(F.coalesce("text", F.lit("")), "UTF-8").alias("raw"))
    whole = f"cast(greatest({WIDTH}, ceil(octet_length(raw) / {WIDTH}) * {WIDTH}) as int)"
    return raw.select("doc_id", F.octet_length("raw").cast("long").alias("n_bytes"), F.expr(f"sha2(rpad(raw, {whole}, X'20'), 256)").alias("digest"))


def op8_media(spark, sf_dir):
    """Every document as a stored image: sizes, digests and features read back from the shards."""
    from curvewright.session import load

    docs = load(spark, sf_dir, "documents", "doc_id", "text")
    folder = scratch_path(spark, "media")
    index = materialize(store(docs, folder), "media-index")
    found = read_features(read_headers(dealt(index), folder), folder)
    return digests(docs).join(found, "digest").select(
        "doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "width", "height",
    )
