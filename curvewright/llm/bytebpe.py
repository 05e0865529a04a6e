"""Byte-level BPE encoding over overlapping chunks, and decoding.

A text of up to ``chunk_bytes`` is one chunk. A longer one is cut into chunks that overlap by
``2 * margin`` bytes; each chunk is a row of its own, so one huge text is pre-tokenised by many tasks.
A pre-token's end depends only on where matching started and on what follows, so as soon as the
boundaries of two neighbouring chunks share one position they agree from there on. Each chunk's
pre-tokens are taken from the position where it falls in step with its predecessor. Where two
chunks never share a boundary (one pre-token longer than the overlap) the text is put together
again from the chunks' ids and encoded whole. So it is where a chunk has characters that this process's splitter and the
tokenizer's own may class differently, and the two give that chunk different ids.

Defined results: null and empty texts have no ids and decode to no bytes; repeated rows and repeated
or null keys are encoded row by row; every row of the input gives one row.
"""

from __future__ import annotations

import base64
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvewright.llm.columns import narrowed, parts
from curvewright.session import ship

#: White space as Unicode defines it, spelled out so that no regex library's version of it matters.
SPACE = "\\t\\n\\x0b\\x0c\\r\\x20\\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000"
#: Texts of these characters alone are split here; others by the tokenizer's own splitter, or checked against it.
PLAIN = "\\t\\n\\r\\x20-\\x7e\\xa1-\\u024f\\u2010-\\u2027\\u20ac"
CACHE_ENTRIES, CACHE_CHARS = 120_000, 64


class Codec:
    """Ranks, splitter and a bounded memory of pre-tokens already encoded."""

    def __init__(self, ranks_path: str, pattern: str):
        import regex
        import tiktoken

        with open(ranks_path, "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        self.whole = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={}).encode_ordinary
        self.token = [b""] * (max(ranks.values()) + 1)
        for raw, rank in ranks.items():
            self.token[rank] = raw
        explicit = pattern.replace("[^\\s", f"[^{SPACE}").replace("\\S", f"[^{SPACE}]").replace("\\s", f"[{SPACE}]")
        self.split = regex.compile(explicit).findall
        self.odd = regex.compile(f"[^{PLAIN}]").search
        self.known: dict[str, tuple] = {}

    def pretoken_ids(self, pieces: list[str]) -> list[tuple]:
        known, whole = self.known, self.whole
        if len(known) > CACHE_ENTRIES:
            known.clear()
        out = []
        for piece in pieces:
            ids = known.get(piece)
            if ids is None:
                ids = tuple(whole(piece))
                if len(piece) <= CACHE_CHARS:
                    known[piece] = ids
            out.append(ids)
        return out

    def encode(self, text: str) -> np.ndarray:
        if self.odd(text):
            return np.array(self.whole(text), dtype="<u4")
        return np.fromiter(chain.from_iterable(self.pretoken_ids(self.split(text))), dtype="<u4")

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.token.__getitem__, np.frombuffer(ids, dtype="<u4").tolist()))


@lru_cache(maxsize=2)
def codec(ranks_path: str, pattern: str) -> Codec:
    return Codec(ranks_path, pattern)


def trimmed(chunk: bytes, first: bool, last: bool) -> tuple[int, str]:
    """The chunk without the parts of characters at its cut ends, and how many bytes went at the front."""
    skip = 0
    if not first:
        while skip < min(4, len(chunk)) and chunk[skip] & 0xC0 == 0x80:
            skip += 1
    return skip, chunk[skip:].decode("utf-8", "strict" if last else "ignore")


def joined(chunks: list[dict], book: Codec) -> np.ndarray:
    """One text's ids from its chunks, in order; ``chunks`` have start, ends, counts and ids."""
    kept = [chunks[0]["ids"]]
    head = chunks[0]
    head_from = 0
    for part in chunks[1:]:
        inner = head["ends"][head_from:-1]
        common = np.intersect1d(inner, part["ends"][:-1], assume_unique=True)
        if not len(common):
            raw = bytearray()
            for p in chunks:
                piece = book.decode(p["ids"].astype("<u4").tobytes())
                raw[p["start"] :] = piece
            return np.array(book.whole(raw.decode("utf-8")), dtype="<u4")
        at = common[-1]
        stop = int(np.searchsorted(head["ends"], at, side="right"))
        total = int(head["counts"][head_from:stop].sum())
        kept[-1] = kept[-1][:total]
        head_from = int(np.searchsorted(part["ends"], at, side="right"))
        kept.append(part["ids"][int(part["counts"][:head_from].sum()) :])
        head = part
    return np.concatenate(kept).astype("<u4")


def encode(
    docs: DataFrame, ranks_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text",
    chunk_bytes: int = 32768, margin: int = 512,
) -> DataFrame:
    """``doc_id`` and ``ids`` (binary: little-endian unsigned 32-bit) of every text."""
    ship(docs.sparkSession)
    rows = narrowed(docs, id_col, text_col)
    key = rows.schema["doc_id"].dataType.simpleString()

    def short(batches):
        book = codec(ranks_path, pattern)
        for batch in parts(batches):
            ids = [book.encode(t or "").tobytes() for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.binary())], ["doc_id", "ids"])

    def chunks(batches):
        book = codec(ranks_path, pattern)
        for batch in parts(batches):
            out = {k: [] for k in ("start", "ends", "counts", "ids")}
            for at, last, chunk in zip(*(batch.column(k).to_pylist() for k in ("at", "last", "chunk"))):
                skip, text = trimmed(chunk, at == 0, last)
                pieces = book.split(text)
                ids = book.pretoken_ids(pieces)
                ends = at + skip + np.cumsum([len(p.encode()) for p in pieces], dtype="<i8")
                if book.odd(text):
                    own = book.whole(text)
                    if own != list(chain.from_iterable(ids)):
                        ids, ends = [own], ends[:0]  # no boundary to share: the text is encoded whole
                out["start"].append(at + skip)
                out["ends"].append(ends.tobytes())
                out["counts"].append(np.array([len(x) for x in ids], dtype="<u4").tobytes())
                out["ids"].append(np.fromiter(chain.from_iterable(ids), dtype="<u4").tobytes())
            yield pa.RecordBatch.from_arrays(
                [batch.column("row"), batch.column("doc_id"), batch.column("at"), pa.array(out["start"], pa.int64()), *(pa.array(out[k], pa.binary()) for k in ("ends", "counts", "ids"))],
                ["row", "doc_id", "at", "start", "ends", "counts", "ids"],
            )

    def stitch(table):
        book = codec(ranks_path, pattern)
        chunks_of = [
            {"start": p["start"], "ends": np.frombuffer(p["ends"], "<i8"), "counts": np.frombuffer(p["counts"], "<u4"), "ids": np.frombuffer(p["ids"], "<u4")}
            for p in sorted(table.select(["at", "start", "ends", "counts", "ids"]).to_pylist(), key=lambda p: p["at"])
        ]
        return pa.Table.from_arrays([table.column("doc_id").slice(0, 1), pa.array([joined(chunks_of, book).tobytes()], pa.binary())], ["doc_id", "ids"])

    size = F.coalesce(F.octet_length("text"), F.lit(0))
    chunked = size > chunk_bytes
    ones = rows.where(~chunked).mapInArrow(short, f"doc_id {key}, ids binary")
    spread = (
        rows.where(chunked)
        .select(F.monotonically_increasing_id().alias("row"), "doc_id", F.encode("text", "UTF-8").alias("raw"))
        .withColumn("at", F.explode(F.expr(f"sequence(0L, octet_length(raw) - 1L, {chunk_bytes}L)")))
        .select(
            "row", "doc_id", F.greatest(F.col("at") - margin, F.lit(0)).alias("at"),
            (F.col("at") + chunk_bytes + margin >= F.octet_length("raw")).alias("last"),
            F.expr(f"substring(raw, cast(greatest(at - {margin}, 0) + 1 as int), cast(at + {chunk_bytes + margin} - greatest(at - {margin}, 0) as int))").alias("chunk"),
        )
    )
    many = (
        spread.mapInArrow(chunks, f"row bigint, doc_id {key}, at bigint, start bigint, ends binary, counts binary, ids binary")
        .groupBy("row")
        .applyInArrow(stitch, f"doc_id {key}, ids binary")
    )
    return ones.unionByName(many)


def decode(encoded: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """Adds ``decoded``, the raw bytes of every row's ids; null ids stay null."""
    ship(encoded.sparkSession)
    key = encoded.schema["doc_id"].dataType.simpleString()

    def work(batches):
        book = codec(ranks_path, pattern)
        for batch in parts(batches):
            raw = [None if v is None else book.decode(v) for v in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(raw, pa.binary())], ["doc_id", "ids", "decoded"])

    return encoded.select("doc_id", "ids").mapInArrow(work, f"doc_id {key}, ids binary, decoded binary")


def op2_byte_bpe(spark, sf_dir):
    """Ids and round trip of every document: digests of the ids and of the bytes they decode to."""
    from curvewright import _tokenizer_assets

    from curvewright.session import load

    path, pattern = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN
    both = decode(encode(load(spark, sf_dir, "documents", "doc_id", "text"), path, pattern), path, pattern)
    return both.select(
        "doc_id", (F.octet_length("ids") / 4).cast("long").alias("n_tokens"),
        F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"),
    )
