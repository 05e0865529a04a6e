"""Which sets of shingles are alike: candidates by bands of minima, exact verification, components.

Two sets of Jaccard similarity ``s`` have equal minima under a random order with probability ``s``. A band is ``BAND_ROWS`` minima
under orders of its own; sets that agree on a whole band are candidates. ``bands_for`` tunes the number of bands so that a
pair at the threshold is a candidate with the probability wanted; pairs above it are so more often.

Only components are asked for, so a group that shares a band need not be compared with itself entirely. Its members are
compared with one of them, the one that meets most others in all its groups, as the text that copies were made from does.
Groups that are still in several components are dealt to pieces of bounded size, and two pieces at a time are compared
in one row, as matrices of members; pairs of members are never rows. Every comparison is of whole sets and exact.
"""

from __future__ import annotations

from math import ceil, log

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvewright.llm.blocks import U64, mixed
from curvewright.llm.graph import components
from curvewright.session import materialize

BAND_ROWS, PIECE = 4, 256
STEP = U64(0x9E3779B97F4A7C15)


def bands_for(similarity: float, recall: float) -> int:
    """How many bands make a pair at ``similarity`` a candidate with probability ``recall``."""
    return max(1, ceil(log(1 - recall) / log(1 - similarity**BAND_ROWS)))


def band_values(members: np.ndarray, offsets: np.ndarray, n_bands: int) -> np.ndarray:
    """Band values, one row for each set; sets lie end to end in ``members`` and none is empty."""
    out = np.zeros((len(offsets) - 1, n_bands), U64)
    seeds = mixed(np.arange(1, n_bands * BAND_ROWS + 1, dtype=U64) * STEP)
    for b in range(n_bands if len(out) else 0):
        key = np.full(len(out), b + 1, U64)
        for seed in seeds[b * BAND_ROWS : (b + 1) * BAND_ROWS]:
            # members are well mixed hashes, so one product is enough to order them anew
            key = mixed(key * STEP + np.minimum.reduceat((members ^ seed) * (seed | U64(1)), offsets[:-1]))
        out[:, b] = key
    return out


def distinct_sets(shingles: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each set's distinct members in order of value, and the sets' offsets."""
    n = len(offsets) - 1
    owner = np.repeat(np.arange(n), np.diff(offsets))
    order = np.lexsort((shingles, owner))
    s, o = shingles[order], owner[order]
    fresh = np.ones(len(s), bool)
    fresh[1:] = (s[1:] != s[:-1]) | (o[1:] != o[:-1])
    return s[fresh], np.concatenate([[0], np.cumsum(np.bincount(o[fresh], minlength=n))]).astype(np.int64)


def candidates(bands: DataFrame) -> DataFrame:
    """Of the rows ``key`` (band value), ``u``, ``m`` (a set and its size) those whose key another ``u`` has too, with ``w``, how many
    members all the set's groups have together."""
    # the least and the greatest tell, without collecting a group
    shared = bands.groupBy("key").agg(F.min("u").alias("lo"), F.max("u").alias("hi"), F.count("*").alias("n")).where("lo < hi").select("key", "n")
    members = materialize(bands.join(shared, "key").select("key", "u", "m", "n"), "band-groups")
    return materialize(members.join(members.groupBy("u").agg(F.sum("n").alias("w")), "u").select("key", "u", "m", "w"), "band-members")


def verified(pairs: DataFrame, sets_of, similarity: float) -> DataFrame:
    """Those of the pairs ``a``, ``b`` whose sets are alike; ``sets_of`` gives the sets (``u``, ``s``) of some ``u``."""
    pairs = materialize(pairs, "set-pairs")
    sets = materialize(sets_of(pairs.select(F.col("a").alias("u")).union(pairs.select("b")).distinct()), "shingle-sets")
    left, right = sets.select(F.col("u").alias("a"), F.col("s").alias("sa")), sets.select(F.col("u").alias("b"), F.col("s").alias("sb"))
    common = F.size(F.array_intersect("sa", "sb"))
    return pairs.join(left, "a").join(right, "b").where(common >= similarity * (F.size("sa") + F.size("sb") - common)).select("a", "b")


def links(members: DataFrame, sets_of, similarity: float, known: DataFrame | None = None) -> DataFrame:
    """Verified pairs ``a``, ``b`` that join all alike candidates into their components, with the pairs already ``known``."""
    now = opened(members, known)
    lead = now.groupBy("key").agg(F.min(F.struct((-F.col("w")).alias("first"), F.xxhash64("u").alias("h"), "u", "m", "root")).alias("l"))
    met = now.join(lead, "key").where("root <> l.root AND least(m, l.m) >= {} * greatest(m, l.m)".format(similarity - 1e-9))
    pairs = met.select(F.least("u", "l.u").alias("a"), F.greatest("u", "l.u").alias("b")).distinct()
    more = materialize(verified(pairs, sets_of, similarity), "set-links")
    found = more if known is None else known.unionByName(more)
    rest = opened(members, found)
    sets = sets_of(rest.select("u").distinct())
    return found.unionByName(materialize(across(rest, sets, similarity), "set-links-across"))


def opened(members: DataFrame, found: DataFrame | None) -> DataFrame:
    """The members, with their components' ``root``, of the groups that have several components."""
    now = members.withColumn("root", F.col("u"))
    if found is not None:
        roots = components(found, "a", "b")
        now = members.join(roots, members.u == roots.node, "left").select("key", "u", "m", "w", F.coalesce("root", "u").alias("root"))
    apart = now.groupBy("key").agg(F.min("root").alias("lo"), F.max("root").alias("hi"), F.count("*").alias("n")).where("lo < hi").select("key", "n")
    return materialize(now.join(apart, "key"), "set-members-open")


def across(rest: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """Pairs that join the components of each group: members are dealt to pieces of about ``PIECE``, and two pieces are compared as matrices.

    A row is two pieces, never a pair of members, and of the pairs found only those that join components leave it.
    """
    piece = F.pmod(F.xxhash64("u", F.lit("piece")), F.ceil(F.col("n") / PIECE)).alias("piece")
    pieces = rest.select("key", piece, "u", "root").join(sets, "u").groupBy("key", "piece").agg(F.collect_list("u").alias("u"), F.collect_list("root").alias("r"), F.collect_list("s").alias("s"))
    one, two = (pieces.toDF("key", f"p{i}", f"u{i}", f"r{i}", f"s{i}") for i in "ab")
    alone = F.col("pa") == F.col("pb")
    both = one.join(two, "key").where("pa <= pb").select("ua", "ra", "sa", *(F.when(~alone, F.col(c)).alias(c) for c in ("ub", "rb", "sb")))

    def work(batches):
        for batch in batches:
            out = []
            for i in range(batch.num_rows):
                us, roots, lists = [], [], []
                for at in (0, 3):
                    if batch.column(at)[i].is_valid:
                        us += batch.column(at)[i].as_py()
                        roots += batch.column(at + 1)[i].as_py()
                        lists += [x.values.to_numpy() for x in batch.column(at + 2)[i]]
                if len(set(roots)) > 1:
                    out += joining(us, roots, lists, similarity)
            yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in out], pa.int64()), pa.array([y for _, y in out], pa.int64())], ["a", "b"])

    return both.mapInArrow(work, "a bigint, b bigint")


def joining(us: list[int], roots: list[int], lists: list[np.ndarray], similarity: float, slab: int = 4096) -> list[tuple[int, int]]:
    """Alike pairs of sets, as many as join the components of all that are alike; each list has distinct members."""
    sizes = np.array([len(x) for x in lists], np.float32)
    owner = np.repeat(np.arange(len(lists)), [len(x) for x in lists])
    _, place, count = np.unique(np.concatenate(lists), return_inverse=True, return_counts=True)
    shared = count[place] > 1  # what one set alone has is in no intersection
    owner, place = owner[shared], np.unique(place[shared], return_inverse=True)[1]
    common = np.zeros((len(lists), len(lists)), np.float32)
    for at in range(0, int(place.max()) + 1 if len(place) else 0, slab):
        held = (place >= at) & (place < at + slab)
        has = np.zeros((len(lists), slab), np.float32)
        has[owner[held], place[held] - at] = 1
        common += has @ has.T
    # in whole numbers, as the test on whole sets is made
    alike = common.astype(np.float64) >= similarity * (sizes[:, None].astype(np.float64) + sizes[None, :] - common)
    top: dict[int, int] = {}

    def find(x):
        while top.get(x, x) != x:
            x = top[x]
        return x

    out = []
    for i, j in np.argwhere(np.triu(alike, 1)):
        x, y = find(roots[i]), find(roots[j])
        if x != y:
            top[max(x, y)] = min(x, y)
            out.append((min(us[i], us[j]), max(us[i], us[j])))
    return out
