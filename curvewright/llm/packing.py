"""Packing documents into training sequences by non-negative least squares.

Each task packs the documents it reads, in windows of about ``window_tokens`` tokens, so nothing is
shuffled and memory is bounded by one window and one document. Within a window:

1. whole multiples of the sequence length are cut off into sequences of their own;
2. what is left of each document falls into a histogram of length classes;
3. every way to fill a sequence with up to ``depth`` classes is a column of a matrix; non-negative
   least squares finds how often to repeat each so that the histogram is used up; counts are rounded;
4. documents are dealt to the repeated combinations. Classes round lengths up, so a combination
   leaves a little room; residual documents (and, if they are too few, those of the combinations with
   most room) are cut to fill exactly that room, and what is left then is packed end to end;
5. a sequence that is not full is carried to the next window. At the end of a task the rest
   is cut into sequences whose lengths are powers of two, which need no padding.

Defined results: a null or empty text is a document of the end token alone; repeated rows are packed
as documents of their own; every token is in exactly one piece.
"""

from __future__ import annotations

import re
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvewright.llm.columns import narrowed
from curvewright.session import ship

#: Texts of these characters alone are in composed form and lower-case one to one.
PLAIN = "\\t\\n\\r\\x20-\\x7e\\xa1-\\xff"
CACHE_ENTRIES = 400_000


class Chunks(dict):
    """Ids of runs without white space, encoded when first met; the least recent half goes when it is full."""

    def __init__(self, encode, entries: int):
        super().__init__()
        self.encode, self.entries = encode, entries

    def __missing__(self, chunk: str) -> tuple:
        if chunk[-1] in ".,!?" and chunk[-2:-1].isalpha():  # one mark after a letter is a pre-token of its own
            return self[chunk[:-1]] + self[chunk[-1]]
        if len(self) >= self.entries:
            for old in list(self)[: self.entries // 2]:
                del self[old]
        ids = self[chunk] = self.encode(chunk)
        return ids


class Words:
    """The word-level BPE of a tokenizer file.

    No pre-token of its pattern reaches over white space, so each run without white space is encoded on its
    own, once, through a bounded memory. Its merges are the vocabulary's ranks if the mark of a word's end is
    one more byte (0xff, which no text has): that merge comes first, as all its results have the lowest ranks.
    Texts with other than plain characters, and texts that spell out an added token, go through the tokenizer itself.
    """

    def __init__(self, path: str):
        import json

        import regex
        import tiktoken
        from tokenizers import Tokenizer

        self.full = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        split = regex.compile(spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"]).findall
        unusual = re.compile(f"[^{PLAIN}]").search
        # a text that spells out a token such as the end mark has that token there, before any splitting
        marks = [re.escape(t["content"]) for t in spec.get("added_tokens", ())]
        marked = re.compile("|".join(marks) or r"(?!)", re.IGNORECASE).search
        unlike = lambda text: any(c in text for c in "\x1c\x1d\x1e\x1f") if text.isascii() else unusual(text)
        self.odd = lambda text: unlike(text) or marked(text)
        suffix = spec["model"]["end_of_word_suffix"]
        byte = byte_of_letter()
        ranks = {}
        for token, rank in spec["model"]["vocab"].items():
            ends = token.endswith(suffix) and token != suffix
            ranks[bytes(map(byte.__getitem__, token.removesuffix(suffix) if ends else token)) + b"\xff" * ends] = rank
        piece = tiktoken.Encoding("words", pat_str=r"[\s\S]+", mergeable_ranks=ranks, special_tokens={})._core_bpe.encode_single_piece
        self.known = Chunks(lambda chunk: tuple(chain.from_iterable(piece(w.encode() + b"\xff") for w in split(chunk))), CACHE_ENTRIES)

    def ids(self, text: str) -> np.ndarray:
        if self.odd(text):
            return np.array(self.full.encode(text, add_special_tokens=False).ids, dtype="<u4")
        return np.fromiter(chain.from_iterable(map(self.known.__getitem__, text.lower().split())), dtype="<u4")


def byte_of_letter() -> dict[str, int]:
    """Byte-level vocabularies write each byte as one printable letter; those without one follow from U+0100."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in shown]
    return {chr(b): b for b in shown} | {chr(256 + n): b for n, b in enumerate(hidden)}


@lru_cache(maxsize=2)
def words(path: str) -> Words:
    return Words(path)


@lru_cache(maxsize=8)
def combinations(classes: int, depth: int) -> list[tuple[int, ...]]:
    """Every non-increasing choice of up to ``depth`` classes that adds up to ``classes``."""
    found = []

    def extend(chosen, left, top):
        if left == 0:
            found.append(chosen)
        elif len(chosen) < depth:
            for c in range(min(left, top), 0, -1):
                if c * (depth - len(chosen)) < left:
                    break
                extend((*chosen, c), left - c, c)

    extend((), classes, classes)
    return found


@lru_cache(maxsize=8)
def usage(classes: int, depth: int) -> np.ndarray:
    """Rows: classes; columns: combinations; entries: how often one uses the class."""
    ways = combinations(classes, depth)
    out = np.zeros((classes, len(ways)))
    for j, way in enumerate(ways):
        for c in way:
            out[c - 1, j] += 1
    return out


def nnls(a: np.ndarray, b: np.ndarray, rounds: int | None = None) -> np.ndarray:
    """min |a x - b| with x >= 0, by an active set: columns enter by steepest gradient, leave at zero."""
    gram, moment = a.T @ a, a.T @ b
    x, free = np.zeros(a.shape[1]), np.zeros(a.shape[1], dtype=bool)
    for _ in range(rounds or 3 * a.shape[0]):
        slope = moment - gram @ x
        slope[free] = -np.inf
        enter = int(np.argmax(slope))
        if slope[enter] <= 1e-9 * max(1.0, float(np.abs(moment).max(initial=0))):
            break
        free[enter] = True
        while True:
            held = np.flatnonzero(free)
            z = np.linalg.lstsq(gram[np.ix_(held, held)], moment[held], rcond=None)[0]
            if (z > 1e-12).all():
                x[:] = 0
                x[held] = z
                break
            low = z <= 1e-12
            step = np.min(x[held][low] / np.maximum(x[held][low] - z[low], 1e-300))
            x[held] += step * (z - x[held])
            out = held[(x[held] <= 1e-12) & low]
            x[out], free[out] = 0, False
            if not free.any():
                break
    return x


class Piece:
    """A run of one document's ids that has not been placed yet."""

    __slots__ = ("doc", "ids", "start", "total")

    def __init__(self, doc, ids, start, total):
        self.doc, self.ids, self.start, self.total = doc, ids, start, total

    def __len__(self):
        return len(self.ids)

    def cut(self, n: int) -> tuple["Piece", "Piece | None"]:
        """The first ``n`` ids, and the rest if there is any."""
        if n >= len(self.ids):
            return self, None
        return Piece(self.doc, self.ids[:n], self.start, self.total), Piece(self.doc, self.ids[n:], self.start + n, self.total)


class Packer:
    """Packs windows of pieces; ``place`` gets each finished sequence as a list of pieces."""

    def __init__(self, place, length: int, classes: int, depth: int):
        self.place, self.length, self.classes, self.depth = place, length, classes, depth
        self.width = length // classes
        self.open: list[Piece] = []
        self.open_len = 0

    def append(self, piece: Piece | None) -> None:
        """End to end into the open sequence, cutting at its end."""
        while piece is not None:
            head, piece = piece.cut(self.length - self.open_len)
            self.open.append(head)
            self.open_len += len(head)
            if self.open_len == self.length:
                self.place(self.open)
                self.open, self.open_len = [], 0

    def window(self, docs: list[Piece]) -> None:
        items: list[Piece] = []
        for rest in docs:
            while rest is not None and len(rest) >= self.length:
                head, rest = rest.cut(self.length)
                self.place([head])
            if rest is not None and len(rest):
                items.append(rest)
        shelves: list[list[Piece]] = [[] for _ in range(self.classes)]
        for item in sorted(items, key=len):
            shelves[-(-len(item) // self.width) - 1].append(item)
        count = np.array([len(s) for s in shelves], dtype=float)
        repeats = np.rint(nnls(usage(self.classes, self.depth), count)).astype(int)
        filled: list[tuple[int, list[Piece]]] = []
        ways = combinations(self.classes, self.depth)
        for j in sorted(np.flatnonzero(repeats), key=lambda j: (len(ways[j]), j)):
            need: dict[int, int] = {}
            for c in ways[j]:
                need[c] = need.get(c, 0) + 1
            for _ in range(min(int(repeats[j]), *(len(shelves[c - 1]) // n for c, n in need.items()))):
                row = [shelves[c - 1].pop() for c in ways[j]]
                filled.append((self.length - sum(map(len, row)), row))
        residual = [item for shelf in shelves for item in shelf]
        spare, room = sum(map(len, residual)), sum(r for r, _ in filled)
        filled.sort(key=lambda f: f[0])
        while filled and spare < room:
            r, row = filled.pop()
            residual += row
            room -= r
            spare += self.length - r
        residual.sort(key=len)
        filler = None
        for r, row in filled:
            while r:
                filler = filler or residual.pop()
                head, filler = filler.cut(r)
                row.append(head)
                r -= len(head)
            self.place(row)
        self.append(filler)
        for item in reversed(residual):
            self.append(item)

    def close(self) -> None:
        """The rest in sequences whose lengths are powers of two."""
        left, pieces = self.open_len, self.open
        self.open, self.open_len = [], 0
        bit = self.length
        queue = list(reversed(pieces))
        while left:
            while bit > left:
                bit //= 2
            row, need = [], bit
            while need:
                head, rest = queue.pop().cut(need)
                row.append(head)
                need -= len(head)
                if rest is not None:
                    queue.append(rest)
            self.place(row)
            left -= bit


def pack(
    docs: DataFrame, tokenizer_path: str, end_id: int, id_col: str = "doc_id", text_col: str = "text",
    length: int = 4096, classes: int = 64, depth: int = 3, window_tokens: int = 3_000_000,
) -> DataFrame:
    """One row for each piece: its document, place in it, sequence, offset there and ids (binary, u32)."""
    ship(docs.sparkSession)
    rows = narrowed(docs, id_col, text_col)
    key = rows.schema["doc_id"].dataType.simpleString()
    fields = f"doc_id {key}, start bigint, length bigint, doc_tokens bigint, sequence_id bigint, offset bigint, ids binary"

    def work(batches):
        from pyspark import TaskContext

        book = words(tokenizer_path)
        first = (TaskContext.get().partitionId() if TaskContext.get() else 0) << 36
        key_type = None
        out: list[tuple] = []
        placed = 0

        def place(row):
            nonlocal placed
            at = 0
            for p in row:
                out.append((p.doc, p.start, len(p), p.total, first + placed, at, p.ids.tobytes()))
                at += len(p)
            placed += 1

        def drain():
            cols = list(zip(*out)) or [()] * 7
            types = [key_type, *[pa.int64()] * 5, pa.binary()]
            out.clear()
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types)], [f.split()[0] for f in fields.split(", ")])

        packer = Packer(place, length, classes, depth)
        held, tokens = [], 0
        end = np.array([end_id], dtype="<u4")
        for batch in batches:
            key_type = batch.column(0).type
            keys, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for doc, text in zip(keys, texts):
                ids = np.concatenate([book.ids(text or ""), end])
                held.append(Piece(doc, ids, 0, len(ids)))
                tokens += len(ids)
                if tokens >= window_tokens:
                    packer.window(held)
                    held, tokens = [], 0
                    yield drain()
        if key_type is not None:
            if held:
                packer.window(held)
            packer.close()
            yield drain()

    return rows.mapInArrow(work, fields)


def op5_packing(spark, sf_dir):
    """Every document in sequences of 4096 tokens: one row for each piece."""
    from curvewright import _tokenizer_assets

    from curvewright.session import load

    pieces = pack(load(spark, sf_dir, "documents", "doc_id", "text"), _tokenizer_assets.path("word_bpe_49k.json"), 2)
    return pieces.select(
        "doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset",
    )
