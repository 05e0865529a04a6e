"""Space-filling curves as finite-state machines.

A point of a grid of side ``2 ** n`` in ``k`` dimensions is a string of ``n`` digits of ``k`` bits, the first
coordinate's bit on top. Every curve here reads such digits from the top and writes digits of the curve value, with
a state that depends on what it has read: bit interleaving has one state, the reflected Gray order one for each
digit, Hilbert orders one for each orientation that is reachable. So one executor serves all of them.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import lru_cache
from itertools import permutations, product

import numpy as np


@dataclass(frozen=True)
class CurveSpec:
    """A curve: ``kind`` z (Peano), r (reflected Gray), h (Hilbert) or rowmajor; bits per axis; axes; table policy.

    A Hilbert curve may start from the matrix of any row of its table (``start_row``), and its table may follow any ``gray``
    order of the corners that begins at 0 and ends one axis away from it.
    """

    kind: str
    n: int
    k: int
    policy: str = "default"
    start_row: int | None = None
    gray: tuple[int, ...] | None = None

    def __post_init__(self):
        if self.kind not in ("z", "r", "h", "rowmajor") or self.n < 1 or self.k < 1:
            raise ValueError(f"no such curve: {self}")

    @property
    def side(self) -> int:
        return 1 << self.n

    @property
    def cells(self) -> int:
        return 1 << (self.n * self.k)

    @property
    def machine(self) -> "Machine":
        return compile_machine(self.kind, self.k, self.policy, self.start_row, self.gray)

    @property
    def table(self) -> tuple["TableRow", ...]:
        return fundamental_table(self.k, self.policy, self.gray)


@dataclass(frozen=True)
class TableRow:
    """One sub-cube of a basic curve: its place, its corner, where the curve enters and leaves it, its orientation."""

    out: int
    inp: int
    enter: int
    leave: int
    perm: tuple[int, ...]
    sign: tuple[int, ...]

    @property
    def axis(self) -> int:
        return self.enter ^ self.leave


def gray(i: int) -> int:
    return i ^ (i >> 1)


def gray_rank(g: int) -> int:
    out = 0
    while g:
        out ^= g
        g >>= 1
    return out


def signs_of(perm: tuple[int, ...], enter: int) -> tuple[int, ...]:
    """A matrix column is negative where the entry corner has a one."""
    k = len(perm)
    return tuple(-1 if enter >> (k - 1 - column) & 1 else 1 for column in perm)


# Orientation (column of each matrix row's entry) by axis mask, and axis masks by place, of the
# four-dimensional table; and the three-dimensional table as (corner entered, axis, columns) by place.
PERM_BY_AXIS_4 = {1: (3, 2, 1, 0), 2: (2, 3, 1, 0), 4: (1, 3, 2, 0), 8: (0, 1, 2, 3)}
AXES_4 = (1, 2, 4, 8, 2, 2, 2, 2, 8, 8, 8, 2, 2, 4, 2, 1)
ROWS_3 = (
    (0b000, 0b001, (2, 0, 1)), (0b000, 0b010, (1, 2, 0)), (0b000, 0b100, (0, 1, 2)), (0b101, 0b001, (2, 0, 1)),
    (0b000, 0b001, (2, 0, 1)), (0b000, 0b100, (0, 1, 2)), (0b110, 0b010, (1, 2, 0)), (0b101, 0b001, (2, 0, 1)),
)


def linked_walks(k: int, words: list[int]):
    """Every choice of axes whose sub-curves join end to end, as tuples of (enter, axis)."""

    def extend(i, enter, row):
        if i == len(words) - 1:
            axis = enter ^ words[-1]
            if axis and axis & (axis - 1) == 0:
                yield (*row, (enter, axis))
            return
        for bit in range(k):
            leave, step = enter ^ (1 << bit), words[i] ^ words[i + 1]
            if leave & step == words[i + 1] & step:  # on the side that faces the next sub-cube
                yield from extend(i + 1, leave ^ step, (*row, (enter, 1 << bit)))

    yield from extend(0, 0, ())


@lru_cache(maxsize=64)
def fundamental_table(k: int, policy: str = "default", order: tuple[int, ...] | None = None) -> tuple[TableRow, ...]:
    """The basic curve's table for ``k`` axes.

    Policies: ``closed_form`` (any ``k``), ``corrected`` and ``as_printed`` (four axes), ``search`` (the
    first table that the joining rules allow, up to three axes), and ``default``. An ``order`` of the corners other than the
    reflected Gray code is searched for, too.
    """
    words = [gray(i) for i in range(1 << k)]
    if order is not None and list(order) != words:
        ends = order[-1] if sorted(order) == list(range(1 << k)) and order[0] == 0 else 0
        if ends & (ends - 1) or not ends or any((a ^ b) & ((a ^ b) - 1) for a, b in zip(order, order[1:])):
            raise ValueError("corners must be in a Gray order that begins at 0 and ends one axis away from it")
        words, policy = list(order), "search"
    if policy == "default":
        policy = {3: "published", 4: "corrected"}.get(k, "closed_form")
    if policy == "published" and k == 3:
        return tuple(TableRow(i, words[i], e, e ^ a, p, signs_of(p, e)) for i, (e, a, p) in enumerate(ROWS_3))
    if policy in ("corrected", "as_printed") and k == 4:
        rows, enter = [], 0
        for i, axis in enumerate(AXES_4):
            perm = PERM_BY_AXIS_4[axis]
            rows.append(TableRow(i, words[i], enter, enter ^ axis, perm, signs_of(perm, enter)))
            if i < 15:
                enter = enter ^ axis ^ words[i] ^ words[i + 1]
        if policy == "as_printed":  # its row 0110 has one sign against its own rule
            odd = rows[6]
            rows[6] = TableRow(odd.out, odd.inp, odd.enter, odd.leave, odd.perm, (1, *odd.sign[1:]))
        return tuple(rows)
    if policy == "closed_form":
        rows = []
        for i in range(1 << k):
            enter = 0 if i == 0 else gray(2 * ((i - 1) // 2))
            turning = i - 1 if i and i % 2 == 0 else i
            d = 0 if i == 0 else (~turning & (turning + 1)).bit_length() - 1
            d %= k
            perm = tuple(k - 1 - ((k - 1 - j + d + 1) % k) for j in range(k))
            rows.append(TableRow(i, words[i], enter, enter ^ (1 << d), perm, signs_of(perm, enter)))
        return tuple(rows)
    if policy == "search" and k <= 3:
        walk = next(linked_walks(k, words))
        rows = []
        for i, (enter, axis) in enumerate(walk):
            column, last = k - axis.bit_length(), k - words[-1].bit_length()
            perm = next(p for p in permutations(range(k)) if p[last] == column)
            rows.append(TableRow(i, words[i], enter, enter ^ axis, perm, signs_of(perm, enter)))
        return tuple(rows)
    raise ValueError(f"no table for {k} axes by {policy!r}")


def validate_table(table: tuple[TableRow, ...]) -> list[str]:
    """What a table has against it: an empty list if its curve is continuous and its matrices fit."""
    k = len(table[0].perm)
    wrong = []
    if sorted(r.inp for r in table) != list(range(1 << k)):
        wrong.append("corners are not a permutation")
    if table[0].enter != 0 or table[-1].leave != table[-1].inp:
        wrong.append("the curve does not start and end at its end corners")
    for r, after in zip(table, table[1:]):
        step = r.inp ^ after.inp
        if step & (step - 1) or r.leave ^ after.enter != step or r.leave & step != after.inp & step:
            wrong.append(f"rows {r.out} and {after.out} do not join")
    for r in table:
        if r.axis == 0 or r.axis & (r.axis - 1):
            wrong.append(f"row {r.out} enters and leaves along no axis")
        if sorted(r.perm) != list(range(k)) or any(s not in (1, -1) for s in r.sign):
            wrong.append(f"row {r.out} has no signed permutation")
        elif sum((r.axis >> (k - 1 - c) & 1) << (k - 1 - j) for j, c in enumerate(r.perm)) != table[-1].inp:
            wrong.append(f"row {r.out} does not carry its axis onto the last corner")
        if r.sign != signs_of(r.perm, r.enter):
            wrong.append(f"row {r.out} has a sign against its entry corner")
    return wrong


def turned(perm, sign, digit: int) -> int:
    """A digit seen through an orientation."""
    k = len(perm)
    out = 0
    for j, column in enumerate(perm):
        bit = digit >> (k - 1 - column) & 1
        out |= (bit ^ (sign[j] < 0)) << (k - 1 - j)
    return out


@dataclass(frozen=True)
class Machine:
    """Flattened transitions: entry ``state << k | digit`` gives the digit to write and the next state."""

    k: int
    out: np.ndarray
    nxt: np.ndarray
    back: np.ndarray
    back_nxt: np.ndarray
    start: int

    @property
    def states(self) -> int:
        return len(self.out) >> self.k

    @property
    def state_bits(self) -> int:
        return max(1, (self.states - 1).bit_length())


def first_state(k: int, policy: str = "default", start_row: int | None = None, order: tuple[int, ...] | None = None):
    """The orientation that a Hilbert curve begins in: a table row's, or that under which its basic curve is the table's own order."""
    table = fundamental_table(k, policy, order)
    if start_row is None and (k != 4 or policy == "closed_form" or order is not None):
        return tuple(range(k)), (1,) * k
    row = table[start_row or 0]
    return row.perm, row.sign


@lru_cache(maxsize=256)
def compile_machine(kind: str, k: int, policy: str = "default", start_row: int | None = None, order: tuple[int, ...] | None = None) -> Machine:
    """Closure of a curve's states under its digits; states are numbered as they are met, the first one is 0."""
    size = 1 << k
    if kind in ("z", "rowmajor"):
        first, step = 0, lambda s, d: (d, 0)
    elif kind == "r":
        def step(s, d):
            bits, odd, out = d ^ s, bin(s).count("1") & 1, 0
            for j in range(k - 1, -1, -1):
                odd ^= bits >> j & 1
                out |= odd << j
            return out, d
        first = 0
    else:
        by_corner = {r.inp: r for r in fundamental_table(k, policy, order)}
        first = first_state(k, policy, start_row, order)

        def step(s, d):
            row = by_corner[turned(*s, d)]
            return row.out, (tuple(s[0][c] for c in row.perm), tuple(g * s[1][c] for g, c in zip(row.sign, row.perm)))
    number, queue, out, nxt = {first: 0}, [first], [], []
    for s in queue:
        for d in range(size):
            o, t = step(s, d)
            if t not in number:
                number[t] = len(queue)
                queue.append(t)
            out.append(o)
            nxt.append(number[t])
    out, nxt = np.array(out), np.array(nxt)
    slot = np.repeat(np.arange(len(queue)), size) * size + out
    back, back_nxt = np.empty_like(out), np.empty_like(nxt)
    back[slot], back_nxt[slot] = np.tile(np.arange(size), len(queue)), nxt
    return Machine(k, out, nxt, back, back_nxt, 0)


def digits_of(coords, n: int):
    """The point's digits from the top, as arrays."""
    k = len(coords)
    for level in range(n - 1, -1, -1):
        digit = 0
        for j, c in enumerate(coords):
            digit = digit | ((c >> level & 1) << (k - 1 - j))
        yield digit


def encode_arrays(coords, spec: CurveSpec) -> np.ndarray:
    """Curve values of points given as integer arrays, one for each axis; up to 63 bits."""
    coords = [np.asarray(c, dtype=np.int64) for c in coords]
    if spec.kind == "rowmajor":
        value = np.zeros(len(coords[0]), np.int64)
        for c in coords:
            value = value << spec.n | c
        return value
    m = spec.machine
    state = np.full(len(coords[0]), m.start)
    value = np.zeros(len(coords[0]), np.int64)
    for digit in digits_of(coords, spec.n):
        at = state << spec.k | digit
        value, state = value << spec.k | m.out[at], m.nxt[at]
    return value


def decode_arrays(values, spec: CurveSpec) -> list[np.ndarray]:
    values = np.asarray(values, dtype=np.int64)
    if spec.kind == "rowmajor":
        return [values >> (spec.n * (spec.k - 1 - j)) & (spec.side - 1) for j in range(spec.k)]
    m = spec.machine
    state = np.full(len(values), m.start)
    coords = [np.zeros(len(values), np.int64) for _ in range(spec.k)]
    for level in range(spec.n - 1, -1, -1):
        at = state << spec.k | (values >> (level * spec.k) & ((1 << spec.k) - 1))
        digit, state = m.back[at], m.back_nxt[at]
        for j in range(spec.k):
            coords[j] = coords[j] << 1 | (digit >> (spec.k - 1 - j) & 1)
    return coords


def encode_wide(coords: tuple[int, ...], spec: CurveSpec) -> bytes:
    """One point's value of any number of bits, as big-endian bytes, which sort as the values do."""
    m, state, value = spec.machine, spec.machine.start, 0
    for digit in digits_of(coords, spec.n):
        at = state << spec.k | digit
        value, state = value << spec.k | int(m.out[at]), int(m.nxt[at])
    return value.to_bytes(-(-spec.n * spec.k // 8), "big")


def h1_literal(x: int, y: int, n: int) -> int:
    """The two-dimensional value by exchanging later digits; quadratic in ``n``, kept as a check."""
    relabel = {0b00: 0, 0b01: 1, 0b10: 3, 0b11: 2}
    row = [relabel[d] for d in digits_of((x, y), n)]
    for i in range(n):
        pair = {0: (1, 3), 3: (0, 2)}.get(row[i])
        if pair:
            swap = {pair[0]: pair[1], pair[1]: pair[0]}
            row[i + 1 :] = [swap.get(d, d) for d in row[i + 1 :]]
    return sum(d << 2 * (n - 1 - i) for i, d in enumerate(row))


def h1_inverse_literal(value: int, n: int) -> tuple[int, int]:
    """The point of a value by undoing the exchanges, the latest first; quadratic in ``n``, kept as a check."""
    row = [value >> 2 * i & 3 for i in range(n - 1, -1, -1)]
    digits = []
    for i, d in enumerate(row):
        for before in reversed(row[:i]):
            pair = {0: (1, 3), 3: (0, 2)}.get(before, ())
            d = pair[1 - pair.index(d)] if d in pair else d
        digits.append((0b00, 0b01, 0b11, 0b10)[d])
    x = y = 0
    for d in digits:
        x, y = x << 1 | d >> 1, y << 1 | d & 1
    return x, y


def all_boxes(spec: CurveSpec):
    """Every axis-aligned box of a grid, as (lo, hi) tuples."""
    sides = [(a, b) for a in range(spec.side) for b in range(a, spec.side)]
    for box in product(sides, repeat=spec.k):
        yield tuple(a for a, _ in box), tuple(b for _, b in box)
