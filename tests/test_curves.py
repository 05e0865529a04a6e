from itertools import product

import numpy as np
import pytest

from curvewright.functions.curves import (
    CurveSpec, compile_machine, decode_arrays, encode_arrays, encode_wide, fundamental_table, h1_inverse_literal, h1_literal, validate_table,
)
from curvewright.functions.general import matrix_decode, matrix_encode, transpose_encode


def one(kind, n, *point, policy="default"):
    return int(encode_arrays([[c] for c in point], CurveSpec(kind, n, len(point), policy))[0])


def test_worked_values():
    assert one("z", 3, 1, 6) == 22
    assert one("h", 3, 1, 2) == 13 == h1_literal(1, 2, 3)
    assert one("h", 3, 1, 2, 0) == 15
    assert one("h", 2, 2, 1, 3, 0, policy="as_printed") == 109
    assert one("h", 2, 2, 1, 3, 0) == 98
    assert (one("r", 3, 1, 6), one("h", 3, 1, 6), one("r", 3, 1, 2), one("z", 3, 1, 2)) == (29, 23, 5, 6)


@pytest.mark.parametrize("kind,k,policy,states", [("h", 2, "default", 4), ("h", 3, "default", 12), ("h", 4, "closed_form", 32), ("h", 4, "corrected", 192), ("h", 4, "as_printed", 384), ("h", 5, "default", 80), ("z", 3, "default", 1), ("r", 3, "default", 8)])
def test_machine_sizes(kind, k, policy, states):
    assert compile_machine(kind, k, policy).states == states


@pytest.mark.parametrize("kind,k,n", [(kind, k, n) for kind in "zrh" for k, n in ((2, 3), (3, 2), (4, 2), (5, 1), (1, 4))])
def test_bijection_and_inverse(kind, k, n):
    spec = CurveSpec(kind, n, k)
    points = np.array(list(product(range(1 << n), repeat=k))).T
    values = encode_arrays(points, spec)
    assert sorted(values) == list(range(spec.cells))
    assert (np.stack(decode_arrays(values, spec)) == points).all()


@pytest.mark.parametrize("k,n,policy", [(2, 4, "default"), (3, 3, "default"), (4, 2, "default"), (5, 2, "default"), (3, 2, "search"), (4, 2, "closed_form")])
def test_hilbert_moves_one_step(k, n, policy):
    spec = CurveSpec("h", n, k, policy)
    path = np.stack(decode_arrays(np.arange(spec.cells), spec))
    assert (np.abs(np.diff(path)).sum(axis=0) == 1).all()


def test_three_routes_in_the_plane():
    for x, y in product(range(16), repeat=2):
        assert h1_literal(x, y, 4) == one("h", 4, x, y) == one("h", 4, x, y, policy="closed_form")


def test_tables():
    for k, policy in ((2, "closed_form"), (3, "default"), (3, "closed_form"), (4, "corrected"), (4, "closed_form"), (5, "closed_form"), (2, "search"), (3, "search")):
        assert validate_table(fundamental_table(k, policy)) == []
    assert validate_table(fundamental_table(4, "as_printed")) == ["row 6 has a sign against its entry corner"]


def test_wide_values_sort_alike():
    spec = CurveSpec("h", 6, 3)
    rng = np.random.default_rng(1)
    points = rng.integers(0, 64, (3, 50))
    narrow = encode_arrays(points, spec)
    wide = [encode_wide(tuple(int(c) for c in p), spec) for p in points.T]
    assert [int.from_bytes(w, "big") for w in wide] == narrow.tolist()
    assert len(encode_wide((1,) * 8, CurveSpec("h", 16, 8))) == 16


def test_bad_specs():
    with pytest.raises(ValueError):
        CurveSpec("q", 1, 2)
    with pytest.raises(ValueError):
        fundamental_table(5, "corrected")


OTHER_GRAY = (0, 1, 5, 7, 3, 2, 6, 4)


@pytest.mark.parametrize("spec", [
    CurveSpec("h", 3, 2), CurveSpec("h", 3, 3), CurveSpec("h", 2, 4), CurveSpec("h", 2, 4, "as_printed"), CurveSpec("h", 2, 5),
    CurveSpec("h", 3, 3, start_row=3), CurveSpec("h", 2, 4, start_row=5), CurveSpec("h", 3, 3, gray=OTHER_GRAY), CurveSpec("h", 3, 2, gray=(0, 2, 3, 1)),
])
def test_matrix_route_and_its_inverse(spec):
    values = np.arange(spec.cells)
    cells = decode_arrays(values, spec)
    assert (np.stack(matrix_decode(values, spec)) == np.stack(cells)).all()
    assert (matrix_encode(cells, spec) == values).all()
    jumps = (np.abs(np.diff(np.stack(cells))).sum(axis=0) != 1).sum()
    assert jumps == (2 if spec.policy == "as_printed" else 0)


def test_matrix_route_on_worked_values():
    assert matrix_encode([[2], [1], [3], [0]], CurveSpec("h", 2, 4, "as_printed")).tolist() == [109]
    assert matrix_encode([[1], [2], [0]], CurveSpec("h", 3, 3)).tolist() == [15]
    assert validate_table(CurveSpec("h", 1, 3, gray=OTHER_GRAY).table) == []
    for wrong in ((0, 1, 2, 3), (1, 0, 2, 3), (0, 1, 3)):
        with pytest.raises(ValueError):
            fundamental_table(2, "default", wrong)


def test_starts_and_orders_differ():
    spec = CurveSpec("h", 2, 3)
    grid = np.array(list(product(range(4), repeat=3))).T
    seen = {tuple(encode_arrays(grid, s)) for s in (spec, CurveSpec("h", 2, 3, start_row=3), CurveSpec("h", 2, 3, gray=OTHER_GRAY), CurveSpec("h", 2, 3, "closed_form"))}
    assert len(seen) >= 3


@pytest.mark.parametrize("k,n", [(2, 4), (3, 3), (4, 2)])
def test_transpose_form_is_continuous(k, n):
    grid = np.array(list(product(range(1 << n), repeat=k))).T
    values = transpose_encode(grid, n)
    assert sorted(values) == list(range(1 << (n * k)))
    assert (np.abs(np.diff(grid[:, np.argsort(values)])).sum(axis=0) == 1).all()


def test_exchanges_are_undone():
    assert all(h1_literal(*h1_inverse_literal(v, 4), 4) == v for v in range(256))
