"""SimHash near-duplicates by multi-index hashing.

A 64-bit fingerprint is cut into segments. Two fingerprints at ``distance`` or fewer differing bits
differ in at most ``distance // segments`` bits of one segment at least. So each distinct
fingerprint is stored once under each segment's value, looks up every value in the small
Hamming ball around its own segments, and each match is verified on all 64 bits. Copies with equal
fingerprints are folded into one representative beforehand, so a group of copies costs one
lookup, however large it is.

Defined results: a null or empty text, or one without words, has fingerprint zero and links like any other;
repeated rows stay rows of their own; rows with a null key get a fingerprint, and the component of their
fingerprint.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvewright.llm import setjoin
from curvewright.llm.blocks import mixed
from curvewright.llm.columns import narrowed, parts, utf8
from curvewright.llm.graph import components
from curvewright.session import materialize, settled, ship

SEED = 42
SLAB = 1 << 16


def shingle_slabs(text: bytes, width: int):
    """XXH64 values of all ``width``-word shingles, in slabs; one of fewer words is one shingle."""
    from xxhash import xxh64_intdigest

    words = text.lower().split()
    if not words:
        return
    line = b" ".join(words)
    n = max(1, len(words) - width + 1)
    ends = np.cumsum([len(w) + 1 for w in words])
    starts = [0, *ends[: n - 1].tolist()]
    stops = (ends[min(width, len(words)) - 1 :] - 1).tolist()
    for at in range(0, n, SLAB):
        yield np.array([xxh64_intdigest(line[a:b], SEED) for a, b in zip(starts[at : at + SLAB], stops[at : at + SLAB])], dtype="<u8")


def majority(slabs) -> int:
    """Majority bits of hash values, as a signed 64-bit number; zero where there is none."""
    ones, n = np.zeros(64, dtype=np.int64), 0
    for h in slabs:
        n += len(h)
        ones += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(ones * 2 > n, bitorder="little").view("<i8")[0])


def fingerprint(text: bytes, width: int) -> int:
    """Majority bits of the XXH64 values of all ``width``-word shingles."""
    return majority(shingle_slabs(text, width))


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3) -> DataFrame:
    """``doc_id`` and ``fp`` (signed 64-bit) of every row."""
    ship(docs.sparkSession)
    rows = narrowed(docs, id_col, text_col)
    key = rows.schema["doc_id"].dataType.simpleString()

    def work(batches):
        for batch in parts(batches):
            fps = [fingerprint(t, width) for t in utf8(batch.column(1))]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps, pa.int64())], ["doc_id", "fp"])

    return rows.mapInArrow(work, f"doc_id {key}, fp bigint")


def ball(bits: int, radius: int) -> list[int]:
    """Every mask of ``bits`` bits with at most ``radius`` ones."""
    return [sum(1 << b for b in chosen) for r in range(radius + 1) for chosen in combinations(range(bits), r)]


def links(distinct: DataFrame, distance: int = 3, segments: int = 2) -> DataFrame:
    """Pairs ``a``, ``b`` of representatives whose fingerprints differ in 1 to ``distance`` bits.

    ``distinct`` has one row for each fingerprint: ``fp`` and ``rep``.
    """
    bits = 64 // segments
    if bits * segments != 64:
        raise ValueError("segments must divide 64")
    cut = [F.expr(f"shiftrightunsigned(fp, {s * bits}) & {(1 << bits) - 1}L") for s in range(segments)]
    stored = distinct.select("fp", "rep", F.posexplode(F.array(*cut)).alias("s", "v"))
    masks = F.array(*(F.lit(m).cast("long") for m in ball(bits, distance // segments)))
    sought = stored.select(F.col("fp").alias("fp_b"), F.col("rep").alias("rep_b"), "s", F.explode(F.transform(masks, lambda m: m.bitwiseXOR(F.col("v")))).alias("v"))
    return (
        sought.join(stored, ["s", "v"])
        .where((F.col("fp") < F.col("fp_b")) & (F.bit_count(F.col("fp").bitwiseXOR(F.col("fp_b"))) <= distance))
        .select(F.col("rep").alias("a"), F.col("rep_b").alias("b"))
    )


def near_duplicates(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3, distance: int = 3, segments: int = 2,
) -> DataFrame:
    """``doc_id``, ``fp`` and ``component_id``, the least key reachable over links, for every row."""
    prints = materialize(fingerprints(docs, id_col, text_col, width), "fingerprints")
    distinct = prints.groupBy("fp").agg(F.min("doc_id").alias("rep"))
    roots = settled(docs.sparkSession, lambda: components(links(distinct.where("rep IS NOT NULL"), distance, segments), "a", "b"), "fingerprint-roots")
    named = distinct.join(roots, distinct.rep == roots.node, "left").select("fp", F.coalesce("root", "rep").alias("component_id"))
    return prints.join(named, "fp").select("doc_id", "fp", "component_id")


def shingle_set(text: bytes, width: int) -> tuple[np.ndarray, int, int]:
    """A text's distinct shingles in order of value, a hash of this set, and the fingerprint."""
    slabs = list(shingle_slabs(text, width))
    members = np.unique(np.concatenate(slabs)) if slabs else np.zeros(0, np.uint64)
    # xor keeps set hashes of few members apart only if members are mixed first
    return members, int(np.bitwise_xor.reduce(mixed(members)).view(np.int64)) if len(members) else 0, majority(slabs)


def alike(docs: DataFrame, similarity: float, id_col: str = "doc_id", text_col: str = "text", width: int = 5, recall: float = 0.9995) -> DataFrame:
    """``doc_id``, ``u`` (hash of the shingle set) and ``component_id``, the least key reachable over pairs whose
    shingle sets have a Jaccard similarity of ``similarity`` at least, for every row.

    Pairs of close fingerprints come from multi-index hashing. Most pairs just above ``similarity`` differ in many more bits than
    an index can enumerate, so the others come from bands of minima of the shingle sets (:mod:`setjoin`), by which a pair at the
    threshold is missed with probability ``1 - recall``. All are verified exactly.
    """
    ship(docs.sparkSession)
    rows = narrowed(docs, id_col, text_col)
    key = rows.schema["doc_id"].dataType.simpleString()
    n_bands = setjoin.bands_for(similarity, recall)
    names = [f"b{i}" for i in range(n_bands)]

    def prints(batches):
        for batch in parts(batches):
            found = [shingle_set(t, width) for t in utf8(batch.column(1))]
            sizes = np.array([len(f[0]) for f in found], np.int64)
            some = np.flatnonzero(sizes)
            bands = np.zeros((len(found), n_bands), np.uint64)
            if len(some):
                offsets = np.concatenate([[0], np.cumsum(sizes[some])])
                bands[some] = setjoin.band_values(np.concatenate([found[i][0] for i in some]), offsets, n_bands)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), *(pa.array([f[i] for f in found], pa.int64()) for i in (1, 2)), pa.array(sizes, pa.int32()), *(pa.array(np.ascontiguousarray(b).view(np.int64)) for b in bands.T)],
                ["doc_id", "u", "fp", "m", *names],
            )

    def sets_of(wanted):
        def work(batches):
            for batch in parts(batches):
                found = [(u, *shingle_set(t, width)[:2]) for t, u in zip(utf8(batch.column(0)), batch.column(1).to_pylist())]
                kept = [(u, members.view(np.int64)) for u, members, own in found if u == own]
                yield pa.RecordBatch.from_arrays([pa.array([u for u, _ in kept], pa.int64()), pa.array([s for _, s in kept], pa.list_(pa.int64()))], ["u", "s"])

        asked = wanted.join(firsts, "u").select("u", "doc_id")
        return rows.join(asked, "doc_id").select("text", "u").mapInArrow(work, "u bigint, s array<bigint>").dropDuplicates(["u"])

    fields = f"doc_id {key}, u bigint, fp bigint, m int, " + ", ".join(f"{b} bigint" for b in names)
    seen = materialize(rows.mapInArrow(prints, fields), "shingle-prints")
    # equal sets have equal sizes, fingerprints up to repeats of shingles, and bands
    firsts = materialize(seen.groupBy("u").agg(*(F.min(c).alias(c) for c in ("doc_id", "fp", "m", *names))), "shingle-firsts")
    keyed = firsts.where("doc_id IS NOT NULL AND m > 0")

    def near():
        close = links(keyed.groupBy("fp").agg(F.min("u").alias("rep")))
        same = keyed.join(keyed.groupBy("fp").agg(F.min("u").alias("a")), "fp").where("u <> a").select("a", F.col("u").alias("b"))
        known = materialize(setjoin.verified(close.unionByName(same), sets_of, similarity), "fingerprint-links")
        members = setjoin.candidates(keyed.select("u", "m", F.explode(F.array(*names)).alias("key")))
        return components(setjoin.links(members, sets_of, similarity, known), "a", "b")

    roots = settled(docs.sparkSession, near, "alike-roots")
    named = firsts.join(roots, firsts.u == roots.node, "left").select("u", "doc_id", F.coalesce("root", "u").alias("root"))
    least = named.groupBy("root").agg(F.min("doc_id").alias("component_id"))
    return seen.select("doc_id", "u").join(named.join(least, "root").select("u", "component_id"), "u").select("doc_id", "u", "component_id")


def op7_simhash(spark, sf_dir):
    """Fingerprint and near-duplicate component of every document."""
    from curvewright.session import load

    found = near_duplicates(load(spark, sf_dir, "documents", "doc_id", "text"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
