"""Hilbert values of any number of axes straight from the basic curve's table, and other published routes.

A state here is the signed permutation itself, carried for each point as two small arrays, and multiplied by the
matrix of the sub-cube that the point enters at each level. This takes ``n * k`` steps where the compiled
machine takes ``n`` lookups; it needs no closure of states, so it also serves axes whose machines would be large,
and it checks the machines by a route of its own. Everything is vectorized over points.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from curvewright.functions.curves import CurveSpec, digits_of, first_state


def _table(spec: CurveSpec):
    rows = spec.table
    perm, sign = np.array([r.perm for r in rows]), np.array([r.sign for r in rows])
    place = np.empty(len(rows), np.int64)  # of each corner
    place[[r.inp for r in rows]] = np.arange(len(rows))
    return perm, sign, place, np.array([r.inp for r in rows])


def _begin(spec: CurveSpec, size: int):
    perm, sign = first_state(spec.k, spec.policy, spec.start_row, spec.gray)
    return np.tile(np.array(perm), (size, 1)), np.tile(np.array(sign), (size, 1))


def _entered(perm, sign, basic_perm, basic_sign, out):
    """The product of each point's state with the matrix of the sub-cube it enters: that matrix's row j picks row ``perm[j]`` of the state."""
    p, s = basic_perm[out], basic_sign[out]
    return np.take_along_axis(perm, p, axis=1), s * np.take_along_axis(sign, p, axis=1)


def matrix_encode(coords, spec: CurveSpec) -> np.ndarray:
    """Curve values of points given as integer arrays, one for each axis."""
    coords = [np.asarray(c, np.int64) for c in coords]
    basic_perm, basic_sign, place, _ = _table(spec)
    perm, sign = _begin(spec, len(coords[0]))
    weights = 1 << np.arange(spec.k - 1, -1, -1)
    value = np.zeros(len(coords[0]), np.int64)
    for digit in digits_of(coords, spec.n):
        bits = digit[:, None] >> np.arange(spec.k - 1, -1, -1) & 1
        seen = np.take_along_axis(bits, perm, axis=1) ^ (sign < 0)
        out = place[seen @ weights]
        value = value << spec.k | out
        perm, sign = _entered(perm, sign, basic_perm, basic_sign, out)
    return value


def matrix_decode(values, spec: CurveSpec) -> list[np.ndarray]:
    """Points of curve values: the table's first two columns trade places, and each matrix is undone."""
    values = np.asarray(values, np.int64)
    basic_perm, basic_sign, _, corner = _table(spec)
    perm, sign = _begin(spec, len(values))
    coords = np.zeros((len(values), spec.k), np.int64)
    for level in range(spec.n - 1, -1, -1):
        out = values >> (level * spec.k) & ((1 << spec.k) - 1)
        seen = corner[out][:, None] >> np.arange(spec.k - 1, -1, -1) & 1
        bits = np.empty_like(seen)
        np.put_along_axis(bits, perm, seen ^ (sign < 0), axis=1)
        coords = coords << 1 | bits
        perm, sign = _entered(perm, sign, basic_perm, basic_sign, out)
    return list(coords.T)


def transpose_encode(coords, n: int) -> np.ndarray:
    """Another published Hilbert order of any number of axes: exchanges and inversions of low bits, then Gray decoding.

    It is continuous like the others, but for three axes and more it is not the same curve.
    """
    x = [np.asarray(c, np.int64).copy() for c in coords]
    k = len(x)
    for bit in range(n - 1, 0, -1):
        low = (1 << bit) - 1
        for i in range(k):
            high = x[i] >> bit & 1 == 1
            moved = np.where(high, 0, (x[0] ^ x[i]) & low)
            x[0] ^= np.where(high, low, moved)
            x[i] ^= moved
    for i in range(1, k):
        x[i] ^= x[i - 1]
    turned = np.zeros_like(x[0])
    for bit in range(n - 1, 0, -1):
        turned ^= np.where(x[k - 1] >> bit & 1 == 1, (1 << bit) - 1, 0)
    value = np.zeros_like(x[0])
    for bit in range(n - 1, -1, -1):
        for c in x:
            value = value << 1 | (c ^ turned) >> bit & 1
    return value


def _whole(cols: tuple[pd.Series, ...], make) -> pd.Series:
    good = ~pd.concat(cols, axis=1).isna().any(axis=1)
    out = pd.Series([None] * len(good), dtype="Int64")
    out[good.to_numpy()] = make([c[good].to_numpy(dtype=np.int64) for c in cols])
    return out


def general_value(spec: CurveSpec):
    """The value by the matrix route, as an Arrow function of the coordinates; null where one is."""

    @F.pandas_udf("long")
    def value(*cols: pd.Series) -> pd.Series:
        return _whole(cols, lambda found: matrix_encode(found, spec))

    return value


def general_cell(spec: CurveSpec):
    """Its inverse: an array of coordinates for each value."""

    @F.pandas_udf("array<int>")
    def cell(values: pd.Series) -> pd.Series:
        return pd.Series(list(np.stack(matrix_decode(values.to_numpy(dtype=np.int64), spec), axis=1).astype(np.int32)))

    return cell


def transpose_value(n: int):
    """The other published order's value."""

    @F.pandas_udf("long")
    def value(*cols: pd.Series) -> pd.Series:
        return _whole(cols, lambda found: transpose_encode(found, n))

    return value
