"""Table and aggregate functions for SQL users: intervals of a box, and clusters of a group of values."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T

from curvewright.functions.curves import CurveSpec, decode_arrays
from curvewright.plans.ranges import decompose_box


@F.udtf(returnType=T.StructType([T.StructField("lo", T.LongType()), T.StructField("hi", T.LongType())]))
class SfcRanges:
    """``sfc_ranges(kind, n, lo, hi)``: the value intervals of a box."""

    def eval(self, kind: str, n: int, lo: list, hi: list):
        yield from decompose_box(CurveSpec(kind, n, len(lo)), tuple(lo), tuple(hi))


@F.udtf(returnType=T.StructType([T.StructField("v", T.LongType()), T.StructField("cell", T.ArrayType(T.IntegerType()))]))
class SfcGrid:
    """``sfc_grid(kind, n, k, first, last)``: the cells of a stretch of the curve, in its order."""

    def eval(self, kind: str, n: int, k: int, first: int, last: int):
        step = 1 << 14
        for at in range(first, last + 1, step):
            values = np.arange(at, min(at + step, last + 1))
            for v, *cell in zip(values.tolist(), *(c.tolist() for c in decode_arrays(values, CurveSpec(kind, n, k)))):
                yield v, cell


@F.pandas_udf(T.LongType())
def cluster_count(values: pd.Series) -> int:
    """Runs of consecutive integers among a group's distinct values."""
    v = values.dropna().drop_duplicates().sort_values()
    return int((v.diff() != 1).sum())


def register(spark) -> None:
    from curvewright.session import ship

    ship(spark)
    spark.udtf.register("sfc_ranges", SfcRanges)
    spark.udtf.register("sfc_grid", SfcGrid)
    spark.udf.register("cluster_count", cluster_count)
