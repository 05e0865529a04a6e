"""Curve values and their inverses as DataFrame expressions.

Tiers: bit expressions for Peano and reflected-Gray values; for machines, one narrow projection for each level with
value and state in a single accumulator, so that generated code stays linear; a higher-order fold for use inside one
expression; and an Arrow function for large tables and keys beyond 63 bits.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from curvewright.functions.curves import CurveSpec, decode_arrays, encode_arrays, encode_wide


def _long(c) -> Column:
    return (F.col(c) if isinstance(c, str) else c).cast("long")


def interleave(cols: list, n: int) -> Column:
    """Bits of all coordinates in turn, the first coordinate's on top. Null in, null out."""
    k = len(cols)
    if k == 2 and n <= 31:
        return F.shiftleft(_spread(_long(cols[0])), 1).bitwiseOR(_spread(_long(cols[1])))
    out = None
    for j, c in enumerate(cols):
        for bit in range(n):
            term = F.shiftleft(F.shiftright(_long(c), bit).bitwiseAND(F.lit(1).cast("long")), bit * k + k - 1 - j)
            out = term if out is None else out.bitwiseOR(term)
    return out


# Shift and mask of each step that spreads 32 bits to even places.
SPREAD_STEPS = ((16, 0x0000FFFF0000FFFF), (8, 0x00FF00FF00FF00FF), (4, 0x0F0F0F0F0F0F0F0F), (2, 0x3333333333333333), (1, 0x5555555555555555))


def _spread(c: Column) -> Column:
    for shift, mask in SPREAD_STEPS:
        c = c.bitwiseOR(F.shiftleft(c, shift)).bitwiseAND(F.lit(mask))
    return c


def deinterleave(value, n: int, k: int) -> list[Column]:
    """The coordinates of an interleaved value."""
    value = _long(value)
    out = []
    for j in range(k):
        c = None
        for bit in range(n):
            term = F.shiftleft(F.shiftright(value, bit * k + k - 1 - j).bitwiseAND(F.lit(1).cast("long")), bit)
            c = term if c is None else c.bitwiseOR(term)
        out.append(c.cast("int"))
    return out


def to_gray(c) -> Column:
    c = _long(c)
    return c.bitwiseXOR(F.shiftright(c, 1))


def from_gray(c, bits: int) -> Column:
    c, span = _long(c), 1
    while span < bits:
        c, span = c.bitwiseXOR(F.shiftright(c, span)), span * 2
    return c


z_value = interleave
z_inverse = deinterleave


def r_value(cols: list, n: int) -> Column:
    """Each coordinate to Gray code, interleaved, the whole read as Gray code."""
    return from_gray(interleave([to_gray(c) for c in cols], n), n * len(cols))


def r_inverse(value, n: int, k: int) -> list[Column]:
    return [from_gray(c, n).cast("int") for c in deinterleave(to_gray(value), n, k)]


def h1_value(x, y, n: int) -> Column:
    """The two-dimensional Hilbert value as a list of digits whose later members are exchanged: one fold for each digit."""
    digit = lambda b: F.shiftright(_long(x), b).bitwiseAND(F.lit(1).cast("long")) * 2 + F.shiftright(_long(y), b).bitwiseAND(F.lit(1).cast("long"))
    row = [F.element_at(F.array(F.lit(0), F.lit(1), F.lit(3), F.lit(2)), (digit(b) + 1).cast("int")) for b in range(n - 1, -1, -1)]
    arr = F.array(*row)
    for i in range(1, n):
        arr = F.element_at(F.transform(F.array(arr), _exchanged(i)), 1)
    return F.aggregate(arr, F.lit(0).cast("long"), lambda v, d: v * 4 + d)


def h1_inverse(value, n: int) -> list[Column]:
    """The point of a two-dimensional Hilbert value. Exchanges after a 0 and after a 3 touch different digits, so of those that a
    digit has been through only whether they were even or odd in number matters: two bits carried along one fold."""
    value = _long(value)
    digits = F.array(*(F.shiftright(value, 2 * b).bitwiseAND(F.lit(3).cast("long")).cast("int") for b in range(n - 1, -1, -1)))
    start = F.struct(F.lit(0).alias("x"), F.lit(0).alias("y"), F.lit(0).alias("zeros"), F.lit(0).alias("threes"))

    def step(acc, d):
        odd = F.when(d % 2 == 1, acc.zeros).otherwise(acc.threes)  # 1 and 3 are exchanged after zeros, 0 and 2 after threes
        raw = d.bitwiseXOR(odd * 2)
        x = F.when(raw >= 2, 1).otherwise(0)
        return F.struct(
            (acc.x * 2 + x).alias("x"), (acc.y * 2 + F.when(raw.isin(1, 2), 1).otherwise(0)).alias("y"),
            acc.zeros.bitwiseXOR(F.when(d == 0, 1).otherwise(0)).alias("zeros"), acc.threes.bitwiseXOR(F.when(d == 3, 1).otherwise(0)).alias("threes"),
        )

    point = F.aggregate(digits, start, step)
    return [F.when(value.isNotNull(), point[axis]) for axis in ("x", "y")]


def _exchanged(i: int):
    return lambda a: F.transform(a, _exchange(a, i))


def _exchange(a: Column, i: int):
    """Digits after the ``i``-th as it exchanges them: a 0 swaps 1 and 3, a 3 swaps 0 and 2."""
    head = F.element_at(a, F.lit(i))
    return lambda d, j: F.when(j < i, d).when((head == 0) & (d % 2 == 1), 4 - d).when((head == 3) & (d % 2 == 0), 2 - d).otherwise(d)


def _table(values: np.ndarray) -> Column:
    """An array of 64-bit literals, parsed at once: thousands of single literals would take seconds to build."""
    return F.expr(f"array({','.join(f'{int(v)}L' for v in values)})")


def _fold(df: DataFrame, source: str, name: str, spec: CurveSpec, out: np.ndarray, nxt: np.ndarray) -> DataFrame:
    """Runs a machine over the digits of column ``source``: one projection for each level."""
    m = spec.machine
    k, bits = spec.k, m.state_bits
    if k * spec.n + bits > 63:
        raise ValueError("value and state do not fit 63 bits; use the Arrow form")
    both = _table(out.astype(np.int64) << bits | nxt)
    digit_mask, state_mask = F.lit((1 << k) - 1).cast("long"), F.lit((1 << bits) - 1).cast("long")
    df = df.withColumn(name, F.when(F.col(source).isNotNull(), F.lit(m.start).cast("long")))
    for level in range(spec.n - 1, -1, -1):
        digit = F.shiftright(source, level * k).bitwiseAND(digit_mask)
        at = F.shiftleft(F.col(name).bitwiseAND(state_mask), k).bitwiseOR(digit)
        df = df.withColumn(name, F.shiftleft(F.shiftright(name, bits), k + bits).bitwiseOR(F.get(both, at.cast("int"))))
    return df.withColumn(name, F.shiftright(name, bits))


def encode(df: DataFrame, cols: list[str], spec: CurveSpec, name: str = "v") -> DataFrame:
    """Adds the curve value of the integer columns ``cols``; narrow, whatever the curve. A null coordinate gives null."""
    if spec.kind == "z":
        return df.withColumn(name, interleave(cols, spec.n))
    if spec.kind == "r":
        return df.withColumn(name, r_value(cols, spec.n))
    if spec.kind == "rowmajor":
        value = _long(cols[0])
        for c in cols[1:]:
            value = F.shiftleft(value, spec.n).bitwiseOR(_long(c))
        return df.withColumn(name, value)
    m = spec.machine
    return _fold(df.withColumn(f"__{name}", interleave(cols, spec.n)), f"__{name}", name, spec, m.out, m.nxt).drop(f"__{name}")


def decode(df: DataFrame, value: str, spec: CurveSpec, names: list[str]) -> DataFrame:
    """Adds the coordinates of the cell that a curve value stands for."""
    if spec.kind == "rowmajor":
        cells = [F.shiftright(value, spec.n * (spec.k - 1 - j)).bitwiseAND(F.lit(spec.side - 1).cast("long")).cast("int") for j in range(spec.k)]
        return df.withColumns(dict(zip(names, cells)))
    if spec.kind == "r":
        return df.withColumns(dict(zip(names, r_inverse(value, spec.n, spec.k))))
    if spec.kind == "z":
        return df.withColumns(dict(zip(names, deinterleave(value, spec.n, spec.k))))
    m = spec.machine
    walked = _fold(df, value, f"__{value}", spec, m.back, m.back_nxt)
    return walked.withColumns(dict(zip(names, deinterleave(f"__{value}", spec.n, spec.k)))).drop(f"__{value}")


def value_column(cols: list, spec: CurveSpec) -> Column:
    """The curve value as one expression, by a higher-order fold; for SQL and nested use."""
    if spec.kind == "z":
        return interleave(cols, spec.n)
    if spec.kind == "r":
        return r_value(cols, spec.n)
    m = spec.machine
    both = _table(m.out.astype(np.int64) << 16 | m.nxt)
    digits = F.array(*(sum(((F.shiftright(_long(c), b).bitwiseAND(F.lit(1).cast("long"))) * (1 << (spec.k - 1 - j)) for j, c in enumerate(cols)), F.lit(0)) for b in range(spec.n - 1, -1, -1)))
    start = F.struct(F.lit(0).cast("long").alias("v"), F.lit(m.start).cast("long").alias("s"))

    def step(acc, d):
        hit = F.get(both, (acc.s * (1 << spec.k) + d).cast("int"))
        return F.struct((acc.v * (1 << spec.k) + F.shiftright(hit, 16)).alias("v"), hit.bitwiseAND(F.lit(0xFFFF).cast("long")).alias("s"))

    return F.aggregate(digits, start, step, lambda acc: acc.v)


def arrow_value(spec: CurveSpec):
    """A vectorized function of the coordinates; its time hardly depends on the machine's size."""

    @F.pandas_udf("long")
    def value(*cols: pd.Series) -> pd.Series:
        good = ~pd.concat(cols, axis=1).isna().any(axis=1)
        out = pd.Series([None] * len(good), dtype="Int64")
        out[good.to_numpy()] = encode_arrays([c[good].to_numpy(dtype=np.int64) for c in cols], spec)
        return out

    return value


def arrow_cell(spec: CurveSpec):
    """The inverse: an array of coordinates for each value."""

    @F.pandas_udf("array<int>")
    def cell(values: pd.Series) -> pd.Series:
        return pd.Series(list(np.stack(decode_arrays(values.to_numpy(dtype=np.int64), spec), axis=1).astype(np.int32)))

    return cell


def wide_value(spec: CurveSpec):
    """Values of more than 63 bits, as big-endian binary."""

    @F.pandas_udf("binary")
    def value(*cols: pd.Series) -> pd.Series:
        return pd.Series([encode_wide(tuple(int(x) for x in point), spec) if not any(pd.isna(x) for x in point) else None for point in zip(*cols)])

    return value


def bits(value, n: int, k: int) -> Column:
    """The value's bit string, padded, for reading."""
    return F.lpad(F.bin(_long(value)), n * k, "0")


def successor(df: DataFrame, cols: list[str], spec: CurveSpec, names: list[str], step: int = 1) -> DataFrame:
    """Adds the next (or, with ``step`` -1, the previous) cell on the curve; null past its ends."""
    moved = encode(df, cols, spec, "__at").withColumn("__to", F.col("__at") + step)
    inside = F.col("__to").between(0, spec.cells - 1)
    out = decode(moved.withColumn("__to", F.when(inside, F.col("__to"))), "__to", spec, names)
    return out.drop("__at", "__to")


def register_sql(spark) -> None:
    """SQL functions ``sfc_z(a, b)``, ``sfc_r(a, b)`` and ``sfc_h(a, b)`` over 16 bits an axis, and their inverses ``sfc_z_cell(v)`` ..."""
    for kind in "zrh":
        spec = CurveSpec(kind, 16, 2)
        spark.udf.register(f"sfc_{kind}", arrow_value(spec))
        spark.udf.register(f"sfc_{kind}_cell", arrow_cell(spec))
