"""Boxes as intervals of curve values, and plans that use them.

Each aligned sub-cube is a contiguous run of every curve here, so a box is cut top-down, one level of the grid at a time
and all sub-cubes of a level together: those outside are dropped, those inside are emitted whole, others are cut again. What
comes out, with neighbours merged, is exactly the box's clusters.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvewright.functions.curves import CurveSpec, encode_arrays
from curvewright.operators.sizes import ranges_for

#: A filter has at most so many intervals; the smallest gaps between a box's clusters are closed beyond that.
MAX_FILTER_RANGES = 200
#: With a cap, cutting stops when a level has so many times more sub-cubes.
CUT_FACTOR = 8


def _cut(spec: CurveSpec, lo: tuple, hi: tuple, most: int | None) -> tuple[np.ndarray, np.ndarray]:
    """First values and sizes of the sub-cubes that make up the box; the last ones may reach out of it once there are over ``most``."""
    m, k = spec.machine, spec.k
    kind = np.int64 if spec.n * k < 63 else object
    low, high = np.array(lo, np.int64), np.array(hi, np.int64)
    corner, state, value = np.zeros((1, k), np.int64), np.array([m.start]), np.zeros(1, kind)
    shifts = np.arange(k - 1, -1, -1)
    firsts, sizes = [], []
    for level in range(spec.n, -1, -1):
        side = 1 << level
        met = ((corner <= high) & (corner + side - 1 >= low)).all(axis=1)
        corner, state, value = corner[met], state[met], value[met]
        inside = ((corner >= low) & (corner + side - 1 <= high)).all(axis=1)
        whole = np.ones(len(value), bool) if most is not None and len(value) > most else inside
        firsts.append(value[whole])
        sizes.append(np.full(int(whole.sum()), 1 << (level * k), kind))
        corner, state, value = corner[~whole], state[~whole], value[~whole]
        if not len(value):
            break
        places = np.arange(1 << k)
        at = (state[:, None] << k | places).ravel()
        digits = m.back[at]
        corner = np.repeat(corner, 1 << k, axis=0) + (digits[:, None] >> shifts & 1) * (side >> 1)
        value = (value[:, None] + places.astype(kind) * (1 << ((level - 1) * k))).ravel()
        state = m.back_nxt[at]
    return np.concatenate(firsts), np.concatenate(sizes)


def _rows(spec: CurveSpec, lo: tuple, hi: tuple) -> tuple[np.ndarray, np.ndarray]:
    """The same for row-major order: one run for each line along the last axis."""
    axes = np.meshgrid(*(np.arange(a, b + 1) for a, b in zip(lo[:-1], hi[:-1])), indexing="ij")
    heads = [a.ravel() for a in axes]
    count = len(heads[0]) if heads else 1
    firsts = encode_arrays([*heads, np.full(count, lo[-1])], spec)
    return firsts, np.full(count, hi[-1] - lo[-1] + 1)


def decompose_box(spec: CurveSpec, lo: tuple, hi: tuple, max_ranges: int | None = None) -> list[tuple[int, int]]:
    """Sorted disjoint value intervals of the box (both corners inside).

    With ``max_ranges`` the work and the number of intervals are bounded: cutting ends early and the smallest gaps are closed, so
    the intervals may hold more than the box, never less.
    """
    lo = tuple(max(0, int(a)) for a in lo)
    hi = tuple(min(spec.side - 1, int(b)) for b in hi)
    if any(a > b for a, b in zip(lo, hi)):
        return []
    first, size = _rows(spec, lo, hi) if spec.kind == "rowmajor" else _cut(spec, lo, hi, max_ranges and CUT_FACTOR * max_ranges)
    order = np.argsort(first)
    first, last = first[order], (first + size - 1)[order]
    gaps = first[1:] - last[:-1] - 1
    parted = gaps > 0
    if max_ranges and parted.sum() >= max_ranges:
        keep = np.argsort(-gaps, kind="stable")[: max_ranges - 1]
        parted = np.zeros(len(gaps), bool)
        parted[keep] = gaps[keep] > 0
    begin = np.concatenate([[True], parted])
    end = np.concatenate([parted, [True]])
    return [(int(a), int(b)) for a, b in zip(first[begin], last[end])]


def in_box(cols: list[str], lo: tuple, hi: tuple):
    return reduce(lambda a, b: a & b, [F.col(c).between(int(a), int(b)) for c, a, b in zip(cols, lo, hi)])


def with_curve_predicate(df: DataFrame, spec: CurveSpec, value: str, lo: tuple, hi: tuple, max_ranges: int = MAX_FILTER_RANGES):
    """Adds a filter on the stored value that a box on the axes implies; it reaches the scan as intervals."""
    ranges = decompose_box(spec, lo, hi, max_ranges)
    if not ranges:
        return df.where(F.lit(False))
    return df.where(reduce(lambda a, b: a | b, [F.col(value).between(a, b) for a, b in ranges]))


def range_query(df: DataFrame, spec: CurveSpec, cols: list[str], lo: tuple, hi: tuple, value: str = "v", max_ranges: int = MAX_FILTER_RANGES) -> DataFrame:
    """Rows of the box: intervals of the value first, then the box itself, as capped intervals may hold more."""
    return with_curve_predicate(df, spec, value, lo, hi, max_ranges).where(in_box(cols, lo, hi))


def interval_rows(spark, spec: CurveSpec, boxes: list[tuple], max_ranges: int | None = None) -> DataFrame:
    """Every box's intervals: ``qid``, ``lo``, ``hi``."""
    found = [(q, decompose_box(spec, lo, hi, max_ranges)) for q, lo, hi in boxes]
    ends = np.array([r for _, some in found for r in some], np.int64).reshape(-1, 2)
    qids = np.repeat(np.array([q for q, _ in found], np.int32), [len(some) for _, some in found])
    return spark.createDataFrame(pa.table({"qid": pa.array(qids, pa.int32()), "lo": pa.array(np.ascontiguousarray(ends[:, 0])), "hi": pa.array(np.ascontiguousarray(ends[:, 1]))}))


def box_rows(spark, boxes: list[tuple]) -> DataFrame:
    """The boxes themselves: ``qid``, corners ``a0`` ... and ``b0`` ...."""
    k = len(boxes[0][1])
    names = [f"{end}{j} int" for end in "ab" for j in range(k)]
    return spark.createDataFrame([(q, *map(int, lo), *map(int, hi)) for q, lo, hi in boxes], ", ".join(["qid int", *names]))


def interval_join(points: DataFrame, intervals: DataFrame, value: str, width_bits: int) -> DataFrame:
    """Pairs of a point and an interval that holds its value: intervals are cut at bins, bins are joined by equality.

    The value must be stored, or computed in the Arrow form: predicates that a join implies are pushed down to it, and on
    a machine's expression the planner would repeat every level for each use.
    So that the rows of a bin, or of one crowded value, need not meet in one task, points are dealt to as many splits of each bin
    as their bytes call for, and the intervals, which are few beside them, are repeated for each split.
    """
    cut = intervals.withColumn("bin", F.explode(F.sequence(F.shiftright("lo", width_bits), F.shiftright("hi", width_bits))))
    binned, on = points.withColumn("bin", F.shiftright(value, width_bits)), ["bin"]
    splits = 1 if points.isStreaming else ranges_for(points, 1)
    if splits > 1:
        cut = cut.withColumn("split", F.explode(F.sequence(F.lit(0), F.lit(splits - 1))))
        binned, on = binned.withColumn("split", F.pmod(F.xxhash64(*points.columns), F.lit(splits)).cast("int")), ["bin", "split"]
    return binned.join(cut, on).where(F.col(value).between(F.col("lo"), F.col("hi"))).drop(*on)


def range_query_batch(df: DataFrame, spec: CurveSpec, boxes: list[tuple], value: str = "v", cols: list[str] | None = None, max_ranges: int | None = None) -> DataFrame:
    """Rows of many boxes, each with its ``qid``. With ``max_ranges`` for a box, its cells ``cols`` are compared with the box at the end."""
    found = interval_join(df, interval_rows(df.sparkSession, spec, boxes, max_ranges), value, max(0, spec.n * spec.k - 8)).drop("lo", "hi")
    if max_ranges is None:
        return found
    corners = [f"{end}{j}" for end in "ab" for j in range(spec.k)]
    inside = reduce(lambda x, y: x & y, [F.col(c).between(F.col(f"a{j}"), F.col(f"b{j}")) for j, c in enumerate(cols)])
    return found.join(box_rows(df.sparkSession, boxes), "qid").where(inside).drop(*corners)


def partial_match(df: DataFrame, spec: CurveSpec, cols: list[str], fixed: dict[str, int], value: str = "v", max_ranges: int = MAX_FILTER_RANGES) -> DataFrame:
    """Rows with some axes fixed: a box that is whole on the others."""
    lo = tuple(fixed.get(c, 0) for c in cols)
    hi = tuple(fixed.get(c, spec.side - 1) for c in cols)
    return range_query(df, spec, cols, lo, hi, value, max_ranges)


def point_lookup(df: DataFrame, spec: CurveSpec, cell: tuple, value: str = "v") -> DataFrame:
    return df.where(F.col(value) == int(encode_arrays([[c] for c in cell], spec)[0]))


def overlap_join(left: DataFrame, right: DataFrame, width_bits: int) -> DataFrame:
    """Pairs of intervals (``qid``, ``lo``, ``hi`` on both sides) that overlap, each once: in the bin where the later one starts."""
    bins = lambda d: d.withColumn("bin", F.explode(F.sequence(F.shiftright("lo", width_bits), F.shiftright("hi", width_bits))))
    a = bins(left).toDF("qid_a", "lo_a", "hi_a", "bin")
    b = bins(right).toDF("qid_b", "lo_b", "hi_b", "bin")
    met = a.join(b, "bin").where((F.col("lo_a") <= F.col("hi_b")) & (F.col("lo_b") <= F.col("hi_a")))
    return met.where(F.col("bin") == F.shiftright(F.greatest("lo_a", "lo_b"), width_bits)).drop("bin")
