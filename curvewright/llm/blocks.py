"""Blocks of documents, and packed messages between blocks and hash buckets.

Statistics over all n-grams or all windows of a corpus have about as many keys as the corpus has
bytes; one row for each would cost many times the input. So documents are grouped by a hash of their key into
blocks of a bounded number of bytes, each block reduces its keys to a sorted array of 64-bit hashes, and what
moves is one compressed slice of that array for each block and bucket of hash space that it has keys in: as many rows as
blocks times buckets, and never more than keys. A key's copies within
a block count once, so a key that a third of all documents hold sends a bucket one entry for each block at most.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

U64 = np.uint64
MASK = (1 << 64) - 1


def text_bytes(docs: DataFrame, text_col: str = "text") -> int:
    """The bytes of all texts."""
    return docs.agg(F.sum(F.octet_length(docs[text_col]).cast("long")).alias("n")).first().n or 0


def count_of(size: int, each: int) -> int:
    """How many parts of about ``each`` bytes make ``size``; one at least."""
    return max(1, -(-size // each))


def blocked(docs: DataFrame, blocks: int, id_col: str = "doc_id", text_col: str = "text", carry: tuple[str, ...] = ()) -> DataFrame:
    """``block``, ``r`` (a hash of key and text), ``doc_id``, ``text`` and the columns ``carry`` as ``x0``, ``x1`` ...; rows of one key
    spread by their texts, so no key makes a block of its own."""
    rows = docs.select(docs[id_col].alias("doc_id"), docs[text_col].alias("text"), *(docs[c].alias(f"x{i}") for i, c in enumerate(carry)))
    r = F.xxhash64("doc_id", "text")
    return rows.select(F.pmod(r, F.lit(blocks)).cast("int").alias("block"), r.alias("r"), "*")


def pack(values: np.ndarray) -> bytes:
    """An integer array with its bytes grouped by significance, compressed."""
    values = np.ascontiguousarray(values)
    planes = values.view(np.uint8).reshape(-1, values.itemsize).T
    return len(values).to_bytes(8, "little") + pa.compress(np.ascontiguousarray(planes), codec="zstd", asbytes=True)


def unpack(data: bytes, dtype) -> np.ndarray:
    n, size = int.from_bytes(data[:8], "little"), np.dtype(dtype).itemsize
    if n == 0:
        return np.zeros(0, dtype)
    planes = np.frombuffer(pa.decompress(data[8:], n * size, codec="zstd"), np.uint8).reshape(size, n)
    return np.ascontiguousarray(planes.T).reshape(-1).view(dtype)


def pack_sorted(values: np.ndarray) -> bytes:
    return pack(np.diff(values, prepend=values.dtype.type(0)))


def unpack_sorted(data: bytes) -> np.ndarray:
    return np.cumsum(unpack(data, U64), dtype=U64)


def bucket_edges(values: np.ndarray, buckets: int, bits: int = 64) -> np.ndarray:
    """Where each bucket's slice of a sorted array of ``bits``-bit hashes begins; hash space is cut evenly."""
    cuts = np.array([(k << bits) // buckets for k in range(1, buckets)], dtype=U64)
    return np.concatenate([[0], np.searchsorted(values, cuts), [len(values)]]).astype(np.int64)


def relax() -> None:
    """Gives freed memory back to the system; workers live on between groups and would hold it."""
    import ctypes

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # other C libraries have no such call
        pass


def mixed(h: np.ndarray) -> np.ndarray:
    """A finalizer under which every bit of the result depends on every bit of the input."""
    h = h ^ (h >> U64(30))
    h = h * U64(0xBF58476D1CE4E5B9)
    h = h ^ (h >> U64(27))
    h = h * U64(0x94D049BB133111EB)
    return h ^ (h >> U64(31))


_rng = np.random.default_rng(20240229)
BYTE_VALUE = _rng.integers(0, MASK, 256, dtype=U64, endpoint=True) | U64(1)
BASE = U64(0x9E3779B97F4A7C15)
INVERSE = U64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))


def powers(base: np.uint64, n: int) -> np.ndarray:
    out = np.full(n, base, dtype=U64)
    if n:
        out[0] = 1
    return np.multiply.accumulate(out, dtype=U64)


def span_hashes(data: np.ndarray, starts: np.ndarray, stops: np.ndarray) -> np.ndarray:
    """Hashes of the byte runs ``data[start:stop]``, all from one prefix sum; equal runs have equal hashes."""
    n = len(data)
    prefix = np.zeros(n + 1, dtype=U64)
    np.cumsum(BYTE_VALUE[data] * powers(BASE, n), out=prefix[1:], dtype=U64)
    return mixed((prefix[stops] - prefix[starts]) * powers(INVERSE, n + 1)[starts] + (stops - starts).astype(U64) * U64(0xD6E8FEB86659FD93))
