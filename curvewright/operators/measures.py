"""How well a curve preserves distance: clusters per box, and the farthest neighbour along the curve.

A box's clusters are its points less its pairs of consecutive points that are both inside. Summed over all boxes
each term is a product over the axes, so the average over all boxes takes one pass over the cells of the grid,
without joins; only the final sum is exchanged.
"""

from __future__ import annotations

from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from curvewright.functions.columns import decode, encode, successor
from curvewright.functions.curves import CurveSpec
from curvewright.plans.ranges import decompose_box
from curvewright.session import materialize

DECIMAL = "decimal(38,0)"


def cells(spark: SparkSession, spec: CurveSpec, value: str = "v", names: list[str] | None = None) -> DataFrame:
    """Every cell of the grid with its value, never stored."""
    return decode(spark.range(spec.cells).withColumnRenamed("id", value), value, spec, names or [f"c{j}" for j in range(spec.k)])


def num_queries(n: int, k: int, side: int | None = None) -> int:
    """How many boxes a grid has, or how many of a fixed side."""
    size = 1 << n
    return (size - side + 1) ** k if side else (size * (size + 1) // 2) ** k


def _steps(spark, spec):
    """Each cell beside its successor; the last one's is null."""
    here = [f"c{j}" for j in range(spec.k)]
    there = [f"d{j}" for j in range(spec.k)]
    after = cells(spark, spec).withColumn("w", F.when(F.col("v") + 1 < spec.cells, F.col("v") + 1))
    return decode(after, "w", spec, there), here, there


def _occupied_steps(points: DataFrame, spec: CurveSpec):
    """The same over the distinct cells of ``points``: the successor is null where no row is in it."""
    here = [f"c{j}" for j in range(spec.k)]
    there = [f"d{j}" for j in range(spec.k)]
    # stored, as a join on computed values would repeat their expressions down to the rows
    held = materialize(encode(points.select(*here).dropna().distinct(), here, spec, "v"), "occupied-cells")
    after = held.select((F.col("v") - 1).alias("v"), F.col("v").alias("w"), *(F.col(c).alias(d) for c, d in zip(here, there)))
    return held.join(after, "v", "left"), here, there


def _boxes(spark: SparkSession, spec: CurveSpec, side: int | None) -> DataFrame:
    """Every box, or every cube of one side, with corners ``a0`` ... and ``b0`` ...: its number is read as digits, row by row."""
    if side:
        base = spec.side - side + 1
        found = spark.range(base**spec.k)
        at = [F.expr(f"cast(id div {base ** j} % {base} as int)") for j in range(spec.k)]
        return found.select(*(x.alias(f"a{j}") for j, x in enumerate(at)), *((x + side - 1).alias(f"b{j}") for j, x in enumerate(at)))
    found = spark.range(spec.side ** (2 * spec.k))
    at = [F.expr(f"cast(id div {spec.side ** j} % {spec.side} as int)") for j in range(2 * spec.k)]
    found = found.select(*(x.alias(f"a{j}") for j, x in enumerate(at[: spec.k])), *(x.alias(f"b{j}") for j, x in enumerate(at[spec.k :])))
    return found.where(reduce(lambda x, y: x & y, [F.col(f"a{j}") <= F.col(f"b{j}") for j in range(spec.k)]))


def _product(terms):
    return reduce(lambda a, b: a * b, [t.cast(DECIMAL) for t in terms])


def avg_clusters(spark: SparkSession, spec: CurveSpec, side: int | None = None, method: str = "weights", points: DataFrame | None = None) -> DataFrame:
    """``total`` clusters over all boxes (or all cubes of one side), ``queries`` and their ``average``.

    With ``points`` (columns ``c0`` ...) a box's clusters are those of the cells that hold a row, by ``weights`` only;
    where rows fill the grid these are the complete grid's.

    ``weights`` counts as above; ``enumerate`` visits every point of every box and asks where its successor is, each box
    on its own row; ``border`` visits border points only, which is enough where every step has length one, and refuses
    other curves. A total that may not fit 63 bits is a decimal.
    """
    if points is not None and method != "weights":
        raise ValueError("the cells of a table are measured by weights")
    steps, here, there = _steps(spark, spec) if points is None else _occupied_steps(points, spec)
    queries = num_queries(spec.n, spec.k, side)
    if method == "weights":
        size = spec.side

        def weight(lo, hi):
            if side is None:
                return (lo + 1) * (size - hi)
            return F.greatest(F.lit(0), F.least(lo, F.lit(size - side)) - F.greatest(F.lit(0), hi - side + 1) + 1)

        point = _product([weight(F.col(c), F.col(c)) for c in here])
        pair = _product([weight(F.least(c, d), F.greatest(c, d)) for c, d in zip(here, there)])
        total = steps.agg(F.sum((point - F.when(F.col("w").isNotNull(), pair).otherwise(F.lit(0).cast(DECIMAL))).cast(DECIMAL)).alias("total"))
    else:
        if method == "border" and continuity(spark, spec).first().jumps:
            raise ValueError("the border is not enough where the curve jumps")
        points = _boxes(spark, spec, side)
        for j in range(spec.k):
            points = points.withColumn(f"c{j}", F.explode(F.sequence(f"a{j}", f"b{j}")))
        if method == "border":
            points = points.where(reduce(lambda x, y: x | y, [(F.col(f"c{j}") == F.col(f"a{j}")) | (F.col(f"c{j}") == F.col(f"b{j}")) for j in range(spec.k)]))
        after = successor(points, here, spec, there)
        stays = reduce(lambda x, y: x & y, [F.col(f"d{j}").between(F.col(f"a{j}"), F.col(f"b{j}")) for j in range(spec.k)])
        # an aggregate, as a filter on computed cells would repeat their expressions
        total = after.select(F.when(F.coalesce(stays, F.lit(False)), 0).otherwise(1).cast(DECIMAL).alias("ends")).agg(F.sum("ends").cast(DECIMAL).alias("total"))
    fits = queries * spec.cells < 1 << 62
    kind = "long" if fits else DECIMAL
    return total.select(F.coalesce("total", F.lit(0)).cast(kind).alias("total"), F.lit(str(queries)).cast(kind).alias("queries"), F.round(F.coalesce("total", F.lit(0)).cast("double") / F.lit(float(queries)), 6).alias("average"))


# Multipliers and modulus of the draws, which are plain arithmetic so that any engine can repeat them.
DRAW = (48271, 1103515245, 2147483647)


def sampled_boxes(spark: SparkSession, spec: CurveSpec, first: int, count: int, seed: int = 1) -> DataFrame:
    """Seeded boxes with uniform corners: ``id``, ``lo``, ``hi``; each depends on its number and the seed alone."""
    a, b, m = DRAW

    def draw(j, end):
        # two rounds: one alone would leave neighbours' draws in step
        once = f"((id + 1) * {a} + {(2 * j + end + 1) * 7919 + seed}) % {m}"
        return F.expr(f"cast((({once}) * {b} % {m}) div 1024 % {spec.side} as int)")

    pairs = [(draw(j, 0), draw(j, 1)) for j in range(spec.k)]
    return spark.range(first, first + count).select("id", F.array(*(F.least(x, y) for x, y in pairs)).alias("lo"), F.array(*(F.greatest(x, y) for x, y in pairs)).alias("hi"))


def sampled_clusters(spark: SparkSession, spec: CurveSpec, boxes: int, seed: int = 1, first: int = 0) -> DataFrame:
    """Average clusters over seeded uniform boxes with its standard error, for grids too large to go over."""

    @F.pandas_udf("long")
    def clusters(lo: pd.Series, hi: pd.Series) -> pd.Series:
        return pd.Series([len(decompose_box(spec, tuple(a), tuple(b))) for a, b in zip(lo, hi)])

    counted = sampled_boxes(spark, spec, first, boxes, seed).select(clusters("lo", "hi").alias("m"))
    return counted.agg(F.count("*").alias("boxes"), F.round(F.avg("m"), 6).alias("average"), F.round(F.stddev("m") / F.sqrt(F.count("*")), 6).alias("error"))


def sampled_until(spark: SparkSession, spec: CurveSpec, error: float, first: int = 256, most: int = 1 << 22, seed: int = 1) -> DataFrame:
    """The sampled average with as many boxes as bring its standard error to ``error``, doubling them up to ``most``."""
    boxes = first
    while True:
        found = sampled_clusters(spark, spec, boxes, seed)
        row = found.first()
        if row.error <= error or 2 * boxes > most:
            return spark.createDataFrame([(row.boxes, row.average, row.error)], found.schema)
        boxes *= 2


def clusters_in_box(spec: CurveSpec, lo: tuple, hi: tuple) -> int:
    return len(decompose_box(spec, lo, hi))


def continuity(spark: SparkSession, spec: CurveSpec) -> DataFrame:
    """``jumps``: steps between consecutive cells that are longer than one, and the ``longest``."""
    steps, here, there = _steps(spark, spec)
    length = reduce(lambda a, b: a + b, [F.abs(F.col(c) - F.col(d)) for c, d in zip(here, there)])
    return steps.where(F.col("w").isNotNull()).select(length.cast("long").alias("d")).agg(F.count_if(F.col("d") != 1).alias("jumps"), F.max("d").alias("longest"))


def max_neighbor_distance(spark: SparkSession, spec: CurveSpec, reach: int | None = None) -> DataFrame:
    """For each cell ``v`` the greatest Manhattan distance ``d`` to a cell within ``reach`` on the curve (half a side by default).

    The greatest distance is the greatest spread of a signed sum of coordinates, so windowed extremes of
    ``2 ** (k - 1)`` sums are enough. Windows run within blocks of the curve that carry a halo of their neighbours'
    cells, so no partition holds the whole curve.
    """
    reach = reach or spec.side // 2
    block = max(4 * reach, 1024)
    signs = [[1] + [1 - 2 * (s >> j & 1) for j in range(spec.k - 1)] for s in range(1 << (spec.k - 1))]
    sums = [reduce(lambda a, b: a + b, [F.col(f"c{j}") * g for j, g in enumerate(row)]) for row in signs]
    base = cells(spark, spec).select("v", *(x.alias(f"u{i}") for i, x in enumerate(sums)))
    homes = F.array_distinct(F.array(*(F.floor((F.col("v") + F.lit(o)) / block) for o in (-reach, 0, reach))))
    spread = base.withColumn("home", F.explode(homes))
    near = Window.partitionBy("home").orderBy("v").rangeBetween(-reach, reach)
    gaps = [F.greatest(F.max(f"u{i}").over(near) - F.col(f"u{i}"), F.col(f"u{i}") - F.min(f"u{i}").over(near)) for i in range(len(signs))]
    far = spread.select("v", "home", (F.greatest(*gaps) if len(gaps) > 1 else gaps[0]).alias("d"))
    return far.where(F.col("home") == F.floor(F.col("v") / block)).select("v", F.col("d").cast("long").alias("d"))


def max_neighbor_distance_each(spark: SparkSession, spec: CurveSpec, reach: int | None = None) -> DataFrame:
    """The same by visiting each cell's neighbours one by one: ``2 * reach`` points for each cell, decoded on its row."""
    reach = reach or spec.side // 2
    here, there = [f"c{j}" for j in range(spec.k)], [f"d{j}" for j in range(spec.k)]
    met = cells(spark, spec).withColumn("w", F.explode(F.sequence(F.col("v") - reach, F.col("v") + reach)))
    met = decode(met.withColumn("w", F.when(F.col("w").between(0, spec.cells - 1), F.col("w"))), "w", spec, there)
    length = reduce(lambda a, b: a + b, [F.abs(F.col(c) - F.col(d)) for c, d in zip(here, there)])
    return met.select("v", length.cast("long").alias("d")).groupBy("v").agg(F.max("d").alias("d"))


def avg_max_neighbor_distance(spark: SparkSession, spec: CurveSpec, reach: int | None = None, method: str = "windows") -> DataFrame:
    """``total`` and ``average`` over all cells of their farthest neighbour's distance; ``method`` windows, or each for the loop over neighbours."""
    far = (max_neighbor_distance if method == "windows" else max_neighbor_distance_each)(spark, spec, reach)
    return far.agg(F.sum("d").cast("long").alias("total"), F.count("*").alias("cells")).select("total", "cells", F.round(F.col("total") / F.col("cells"), 6).alias("average"))
