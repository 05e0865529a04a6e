"""Removal of near-repeated paragraphs by MinHash banding, and of repeated passages within paragraphs.

*Paragraphs.* A paragraph is a line of at least ``least`` words; shorter lines join the next short ones of their run until
they have that many. What stays shorter is never compared: a few shingles say nothing. Paragraphs of equal
words are one from the start. A paragraph's signature is bands of minima over its ``width``-word shingles, as many as ``recall``
at the threshold needs; those that agree on a whole band are candidates, and each candidate pair is verified by the
exact Jaccard similarity of its shingles (:mod:`setjoin`, which compares no group with itself).
Verified pairs are clustered by components; of each class the earliest occurrence stays, all others go.

*Passages.* A repeated passage may begin and end within a paragraph whose rest is new. So, of each ``span`` neighbouring
words, the one whose three words from there hash least begins a passage of ``span`` words. Which ones begin one depends on
the words alone, so two texts that share ``2 * span - 1`` words share a passage at least, and the passages of longer
stretches leave no gap. Equal passages are one class, of which the document of least key keeps its own.

Defined results: a null or empty text has no paragraphs; of paragraphs or passages that one text has twice, the
first stays; ties go to the smaller key; rows of equal key remove nothing from each other, but for one class of paragraphs
that are alike and not equal the row of the smaller text hash; repeated rows are judged once and share the
result; rows with a null key are never removed from and remove nothing.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvewright.llm import setjoin
from curvewright.llm.blocks import BASE, INVERSE, U64, mixed, powers, span_hashes
from curvewright.llm.columns import narrowed, utf8
from curvewright.llm.graph import components
from curvewright.llm.ngramlm import SPACE
from curvewright.llm.suffixdedup import before, sliding_least, spread
from curvewright.session import materialize, settled, ship

LEAST, SPAN = 20, 25
SLAB = 1 << 19
PLACE = (1 << 24) - 1
STEP = U64(0x9E3779B97F4A7C15)


class Units:
    """The paragraphs and passages of some texts: who has them, where, and hashes of their words."""

    def __init__(self, texts: list[bytes], width: int, least: int, span: int):
        data = np.frombuffer(b"\n".join(texts).lower(), np.uint8)
        self.begins = before(np.array([len(t) + 1 for t in texts], np.int64))
        solid = np.concatenate([[False], ~SPACE[data], [False]])
        flips = np.flatnonzero(solid[1:] != solid[:-1])
        self.begin, self.end = flips[::2], flips[1::2]
        n = len(self.begin)
        self.words = span_hashes(data, self.begin, self.end) if n else np.zeros(0, U64)
        self.doc = np.searchsorted(self.begins, self.begin, side="right") - 1
        self.width = width
        start, stop = self.paragraphs(data, least)
        at = self.passages(span)
        self.n_paragraphs = len(start)
        self.start, self.stop = np.concatenate([start, at]), np.concatenate([stop, at + span])
        summed = np.zeros(n + 1, U64)
        np.cumsum(mixed(self.words) * powers(BASE, n), dtype=U64, out=summed[1:])
        size = self.stop - self.start
        self.hash = mixed((summed[self.stop] - summed[self.start]) * powers(INVERSE, n + 1)[self.start] + size.astype(U64) * STEP)
        self.of = self.doc[self.start] if len(self.start) else self.start
        self.at = (self.begin[self.start] - self.begins[self.of]) if len(self.start) else self.start
        self.size = (self.end[self.stop - 1] - self.begin[self.start]) if len(self.start) else self.start

    def paragraphs(self, data: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray]:
        """First word and end of each paragraph."""
        n = len(self.begin)
        if not n:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        breaks = np.cumsum(data == 10)
        line = breaks[self.begin]
        heads = np.flatnonzero(np.concatenate([[True], line[1:] != line[:-1]]))
        sizes = np.diff(np.append(heads, n))
        whole = sizes >= least
        starts, stops = [heads[whole]], [(heads + sizes)[whole]]
        joined: list[tuple[int, int]] = []
        at, upto, of = 0, -1, -1
        for head, size, doc in zip(heads[~whole].tolist(), sizes[~whole].tolist(), self.doc[heads[~whole]].tolist()):
            if head != upto or doc != of:
                at = head
            upto, of = head + size, doc
            if upto - at >= least:
                joined.append((at, upto))
                at = upto
        if joined:
            a, b = np.array(joined, np.int64).T
            starts.append(a)
            stops.append(b)
        start, stop = np.concatenate(starts).astype(np.int64), np.concatenate(stops).astype(np.int64)
        order = np.argsort(start, kind="stable")
        return start[order], stop[order]

    def passages(self, span: int) -> np.ndarray:
        """First words of the passages: in each ``span`` places where one could begin, that of the least hash."""
        n = len(self.begin)
        if n < span:
            return np.zeros(0, np.int64)
        last = np.searchsorted(self.doc, self.doc, side="right") - span  # the last place of its text where one could begin
        place = np.arange(n)
        able = place <= last
        ahead = np.concatenate([self.words, np.zeros(2, U64)])
        key = mixed(mixed(ahead[:n] * STEP + ahead[1 : n + 1]) * STEP + ahead[2:])
        key = (key & ~U64(PLACE)) | (place & PLACE).astype(U64)
        key[~able] = U64((1 << 64) - 1)
        least = sliding_least(np.concatenate([key, np.full(span - 1, (1 << 64) - 1, U64)]), span)
        first = np.concatenate([[True], self.doc[1:] != self.doc[:-1]])
        whole = (place + span - 1 <= last) | (first & able)
        chosen = (least[whole] & U64(PLACE)).astype(np.int64)
        around = place[whole]
        return np.unique(around + ((chosen - around) & PLACE))

    def shingles(self, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The shingles of some units, end to end, and the units' offsets; fewer than ``width`` words are one shingle."""
        counts = np.maximum(self.stop[which] - self.start[which] - self.width + 1, 1)
        offsets = np.concatenate([[0], np.cumsum(counts)]).astype(np.int64)
        if not len(which):
            return np.zeros(0, U64), offsets
        n = len(self.words)
        rolled = np.zeros(n, U64)
        for j in range(self.width):
            rolled[: n - j] = mixed(rolled[: n - j] * STEP + self.words[j:])
        out = rolled[spread(self.start[which], counts)]
        few = np.flatnonzero(self.stop[which] - self.start[which] < self.width)
        out[offsets[few]] = self.hash[which[few]]
        return out, offsets


def groups(texts: list[bytes]):
    """Texts some at a time, as first and end; the last texts of a group may make it longer than a slab."""
    at, size = 0, 0
    for i, text in enumerate(texts):
        if size and size + len(text) > SLAB:
            yield at, i
            at, size = i, 0
        size += len(text)
    if at < len(texts):
        yield at, len(texts)


def keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``doc_id``, ``text`` and ``r``, a hash of both, of the rows that have a key."""
    rows = narrowed(docs, id_col, text_col).withColumn("doc_id", F.col("doc_id").cast("bigint"))
    return rows.select("doc_id", "text", F.xxhash64("doc_id", "text").alias("r")).where("doc_id IS NOT NULL")


def occurrences(rows: DataFrame, width: int, least: int, span: int, n_bands: int) -> DataFrame:
    """Every unit: ``paragraph`` or not, ``doc_id``, ``r``, ``at``, ``size`` (bytes), ``u`` (hash of its words), ``again`` (the
    text had it before) and, of paragraphs, band values ``b0``, ``b1`` ..."""
    names = [f"b{i}" for i in range(n_bands)]

    def work(batches):
        for batch in batches:
            ids, rs, texts = batch.column(0).to_numpy(), batch.column(2).to_numpy(), utf8(batch.column(1))
            for a, b in groups(texts):
                found = Units(texts[a:b], width, least, span)
                n = len(found.hash)
                passage = np.arange(n) >= found.n_paragraphs  # one may be a whole paragraph; they are classes of their own
                order = np.lexsort((found.at, found.hash, found.of, passage))
                same = np.zeros(n, bool)
                same[1:] = np.all([x[order][1:] == x[order][:-1] for x in (passage, found.hash, found.of)], axis=0)
                again = np.empty(n, bool)
                again[order] = same
                values = setjoin.band_values(*found.shingles(np.arange(found.n_paragraphs)), n_bands).view(np.int64)
                rest = pa.nulls(n - found.n_paragraphs, pa.int64())
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(~passage), pa.array(ids[a:b][found.of], pa.int64()), pa.array(rs[a:b][found.of], pa.int64()), pa.array(found.at, pa.int64()),
                        pa.array(found.size, pa.int64()), pa.array(found.hash.view(np.int64)), pa.array(again),
                        *(pa.concat_arrays([pa.array(np.ascontiguousarray(values[:, i])), rest]) for i in range(n_bands)),
                    ],
                    ["paragraph", "doc_id", "r", "at", "size", "u", "again", *names],
                )

    fields = "paragraph boolean, doc_id bigint, r bigint, at bigint, size bigint, u bigint, again boolean, " + ", ".join(f"{b} bigint" for b in names)
    return rows.mapInArrow(work, fields)


def shingle_sets(rows: DataFrame, wanted: DataFrame, width: int, least: int, span: int) -> DataFrame:
    """``u`` and its distinct shingles ``s`` for the paragraphs ``wanted`` (``u``, and ``r`` of a text that has it)."""
    asked = wanted.groupBy("r").agg(F.collect_list("u").alias("us"))  # as many as one text has, at most

    def work(batches):
        for batch in batches:
            us, sets = [], []
            for text, asked_of in zip(utf8(batch.column(0)), batch.column(1).to_pylist()):
                found = Units([text], width, least, span)
                hashes = found.hash[: found.n_paragraphs].view(np.int64)
                _, which = np.unique(hashes, return_index=True)
                which = which[np.isin(hashes[which], np.array(asked_of, np.int64))]
                members, offsets = setjoin.distinct_sets(*found.shingles(which))
                us.extend(hashes[which].tolist())
                sets.extend(members[a:b].view(np.int64) for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist()))
            yield pa.RecordBatch.from_arrays([pa.array(us, pa.int64()), pa.array(sets, pa.list_(pa.int64()))], ["u", "s"])

    return rows.select("r", "text").join(asked, "r").select("text", "us").mapInArrow(work, "u bigint, s array<bigint>").dropDuplicates(["u"])


def near_roots(rows: DataFrame, units: DataFrame, width: int, least: int, span: int, similarity: float, n_bands: int) -> DataFrame:
    """``node`` and ``root``, the component of every distinct paragraph that is like another one."""
    names = [f"b{i}" for i in range(n_bands)]
    # equal paragraphs have equal bands, so any row's will do
    firsts = materialize(units.where("paragraph").groupBy("u").agg(F.min("r").alias("r"), *(F.min(b).alias(b) for b in names)), "distinct-paragraphs")
    members = setjoin.candidates(firsts.select("u", F.lit(0).alias("m"), F.explode(F.array(*names)).alias("key")))
    sets = lambda us: shingle_sets(rows, us.join(firsts.select("u", "r"), "u"), width, least, span)
    return components(setjoin.links(members, sets, similarity), "a", "b")


def repeated(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, similarity: float = 0.8, recall: float = 0.99,
    least: int = LEAST, span: int = SPAN,
) -> DataFrame:
    """Paragraphs and passages to remove: ``doc_id``, ``r`` (hash of key and text), ``at``, ``size`` (bytes) and ``first_doc``, where the class stays."""
    ship(docs.sparkSession)
    rows = keyed(docs, id_col, text_col)
    n_bands = setjoin.bands_for(similarity, recall)
    units = materialize(occurrences(rows, width, least, span, n_bands), "paragraphs")
    roots = settled(docs.sparkSession, lambda: near_roots(rows, units, width, least, span, similarity, n_bands), "paragraph-roots")
    place = ["doc_id", "r", "at", "size"]
    firsts = units.groupBy("paragraph", "u").agg(F.min("doc_id").alias("first_doc"), F.max("doc_id").alias("last_doc"), F.max("again").alias("twice"))
    open_ = firsts.where("first_doc < last_doc OR twice").select("paragraph", "u", "first_doc")
    equal = units.select("paragraph", "u", "again", *place).join(open_, ["paragraph", "u"]).where("again OR doc_id > first_doc").select(*place, "first_doc")
    near = units.where("paragraph").select("u", "again", *place).join(roots, F.col("u") == F.col("node"))
    stays = near.groupBy("root").agg(F.min(F.struct("doc_id", "r", "at")).alias("stays"))
    alike = near.join(stays, "root").where("again OR doc_id > stays.doc_id OR (r = stays.r AND at > stays.at)")
    return equal.unionByName(alike.select(*place, F.col("stays.doc_id").alias("first_doc"))).distinct()


def covered(gone: DataFrame) -> DataFrame:
    """``r``, the maximal removed ``spans`` (start and length) of its text, and ``first_docs``."""
    held = gone.groupBy("r").agg(F.collect_list("at").alias("at"), F.collect_list("size").alias("size"), F.sort_array(F.collect_set("first_doc")).alias("first_docs"))

    def work(batches):
        span = pa.struct([("start", pa.int64()), ("length", pa.int64())])
        for batch in batches:
            spans = []
            for at, size in zip(batch.column(1), batch.column(2)):
                at, size = (x.values.to_numpy().astype(np.int64) for x in (at, size))
                order = np.argsort(at, kind="stable")
                begin, end = at[order], np.maximum.accumulate((at + size)[order])
                fresh = np.concatenate([[True], begin[1:] > end[:-1]])
                stop = end[np.append(np.flatnonzero(fresh)[1:] - 1, len(end) - 1)]
                spans.append([{"start": a, "length": b - a} for a, b in zip(begin[fresh].tolist(), stop.tolist())])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(spans, pa.list_(span)), batch.column(3)], ["r", "spans", "first_docs"])

    return held.mapInArrow(work, "r bigint, spans array<struct<start:bigint,length:bigint>>, first_docs array<bigint>")


def op4_paragraph_minhash(spark, sf_dir):
    """What each document loses: removed runs, their bytes and places, and the documents where their classes stay."""
    from curvewright.session import load

    docs = load(spark, sf_dir, "documents", "doc_id", "text")
    gone = covered(repeated(docs))
    every = docs.select("doc_id", F.xxhash64(F.col("doc_id").cast("bigint"), "text").alias("r"), F.octet_length(F.coalesce("text", F.lit(""))).cast("long").alias("n_bytes"))
    size = F.aggregate("spans", F.lit(0).cast("long"), lambda total, s: total + s["length"])
    return every.join(gone, "r", "left").select(
        "doc_id", "n_bytes", F.coalesce(F.size("spans"), F.lit(0)).cast("long").alias("n_removed"), F.coalesce(size, F.lit(0)).cast("long").alias("removed_bytes"),
        F.coalesce(F.get("first_docs", F.lit(0)), "doc_id").alias("class_id"), F.coalesce("first_docs", F.array().cast("array<bigint>")).alias("first_docs"), "spans",
    )
