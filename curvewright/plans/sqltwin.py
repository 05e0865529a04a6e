"""DuckDB SQL for curve values, by routes of its own where there is one: unrolled bits, quadrant recursion."""

from __future__ import annotations

from curvewright.functions.curves import CurveSpec, first_state


def z_sql(cols: list[str], n: int) -> str:
    k = len(cols)
    return "(" + " | ".join(f"(((CAST({c} AS BIGINT) >> {b}) & 1) << {b * k + k - 1 - j})" for j, c in enumerate(cols) for b in range(n)) + ")"


def z_inverse_sql(value: str, n: int, k: int) -> list[str]:
    return ["(" + " | ".join(f"((({value} >> {b * k + k - 1 - j}) & 1) << {b})" for b in range(n)) + ")" for j in range(k)]


def _prefix_xor(x: str, bits: int, source: str) -> tuple[str, str]:
    """Column expressions nest badly, so each doubling is a subquery: returns the final column and its source."""
    span, at = 1, 0
    while span < bits:
        source = f"(SELECT *, xor({x}, {x} >> {span}) AS {x}_{at} FROM {source})"
        x, span, at = f"{x}_{at}", span * 2, at + 1
    return x, source


def valued(cells: str, spec: CurveSpec) -> str:
    """A query of ``c0`` ... and ``v`` for the distinct cells of a query that has ``c0`` ...."""
    names = [f"c{j}" for j in range(spec.k)]
    some = f"(SELECT DISTINCT {', '.join(names)} FROM ({cells}) AS base)"
    if spec.kind == "z":
        return f"SELECT {', '.join(names)}, {z_sql(names, spec.n)} AS v FROM {some} AS dc"
    if spec.kind == "rowmajor":
        return f"SELECT {', '.join(names)}, CAST({' + '.join(f'CAST({c} AS BIGINT) * {1 << (spec.n * (spec.k - 1 - j))}' for j, c in enumerate(names))} AS BIGINT) AS v FROM {some} AS dc"
    if spec.kind == "r":
        grays = ", ".join(f"xor({c}, {c} >> 1) AS g{j}" for j, c in enumerate(names))
        inner = f"(SELECT *, {z_sql([f'g{j}' for j in range(spec.k)], spec.n)} AS x FROM (SELECT *, {grays} FROM {some} AS dc) AS grayed)"
        x, source = _prefix_xor("x", spec.n * spec.k, inner)
        return f"SELECT {', '.join(names)}, {x} AS v FROM {source} AS decoded"
    if spec.k == 2 and spec.start_row is None and spec.gray is None:  # quadrants, turned as they are entered
        return f"""
WITH RECURSIVE walk(c0, c1, x, y, s, v) AS (
  SELECT c0, c1, CAST(c0 AS BIGINT), CAST(c1 AS BIGINT), CAST({spec.side // 2} AS BIGINT), CAST(0 AS BIGINT) FROM {some} AS dc
  UNION ALL
  SELECT c0, c1,
    CASE WHEN y & s = 0 THEN CASE WHEN x & s > 0 THEN s - 1 - (y & (s - 1)) ELSE y & (s - 1) END ELSE x & (s - 1) END,
    CASE WHEN y & s = 0 THEN CASE WHEN x & s > 0 THEN s - 1 - (x & (s - 1)) ELSE x & (s - 1) END ELSE y & (s - 1) END,
    s // 2,
    v + s * s * CASE WHEN x & s > 0 THEN CASE WHEN y & s > 0 THEN 2 ELSE 3 END ELSE CASE WHEN y & s > 0 THEN 1 ELSE 0 END END
  FROM walk WHERE s > 0
) SELECT c0, c1, v FROM walk WHERE s = 0"""
    # the matrix walk: a state is a list of columns and a list of signs, multiplied by the matrix of each sub-cube entered
    perm, sign = first_state(spec.k, spec.policy, spec.start_row, spec.gray)
    rows = ", ".join(f"({r.inp}, {r.out}, {list(r.perm)}, {list(r.sign)})" for r in spec.table)
    bits = "[" + ", ".join(f"(w.{c} >> ({spec.n - 1} - w.l)) & 1" for c in names) + "]"
    seen = " | ".join(f"(xor({bits}[w.p[{j + 1}] + 1], CASE WHEN w.g[{j + 1}] < 0 THEN 1 ELSE 0 END) << {spec.k - 1 - j})" for j in range(spec.k))
    turned = ", ".join(f"w.p[b.p[{j + 1}] + 1]" for j in range(spec.k))
    signed = ", ".join(f"b.g[{j + 1}] * w.g[b.p[{j + 1}] + 1]" for j in range(spec.k))
    return f"""
WITH RECURSIVE basic(inp, o, p, g) AS (VALUES {rows}), walk({', '.join(names)}, l, p, g, v) AS (
  SELECT {', '.join(names)}, 0, {list(perm)}, {list(sign)}, CAST(0 AS BIGINT) FROM {some} AS dc
  UNION ALL
  SELECT {', '.join(f'w.{c}' for c in names)}, w.l + 1, [{turned}], [{signed}], w.v * {1 << spec.k} + b.o FROM walk w JOIN basic b ON b.inp = ({seen}) WHERE w.l < {spec.n}
) SELECT {', '.join(names)}, v FROM walk WHERE l = {spec.n}"""


def grid_sql(spec: CurveSpec) -> str:
    """All cells with their values."""
    axes = ", ".join(f"(SELECT CAST(range AS INTEGER) AS c{j} FROM range({spec.side})) AS a{j}" for j in range(spec.k))
    return valued(f"SELECT * FROM {axes}", spec)


def rows_sql(binding_sql: str, spec: CurveSpec) -> str:
    """A binding's rows with their values."""
    names = [f"c{j}" for j in range(spec.k)]
    return f"SELECT b.*, w.v FROM ({binding_sql}) AS b JOIN ({valued(binding_sql, spec)}) AS w USING ({', '.join(names)})"


def clusters_sql(spec: CurveSpec, side: int | None, queries: int, cells: str | None = None) -> str:
    """Total clusters by visiting every point of every box; of the complete grid, or of the cells of a query."""
    where = f" WHERE b.range - a.range = {side - 1}" if side else " WHERE b.range >= a.range"
    boxes = ", ".join(f"(SELECT a.range AS a{j}, b.range AS b{j} FROM range({spec.side}) AS a, range({spec.side}) AS b{where}) AS x{j}" for j in range(spec.k))
    inside = lambda p: " AND ".join(f"{p}.c{j} BETWEEN a{j} AND b{j}" for j in range(spec.k))
    return f"""
WITH curve AS ({valued(cells, spec) if cells else grid_sql(spec)}), t AS (
  SELECT count(*) AS total FROM (SELECT * FROM {boxes}) AS boxes JOIN curve p ON {inside('p')} LEFT JOIN curve q ON q.v = p.v + 1
  WHERE q.v IS NULL OR NOT ({inside('q')})
) SELECT CAST(total AS BIGINT) AS total, CAST({queries} AS BIGINT) AS queries, round(total / {queries}.0::DOUBLE, 6) AS average FROM t"""


def neighbors_sql(spec: CurveSpec, reach: int) -> str:
    far = " + ".join(f"abs(a.c{j} - b.c{j})" for j in range(spec.k))
    return f"""
WITH curve AS ({grid_sql(spec)}), m AS (SELECT a.v, max({far}) AS d FROM curve a JOIN curve b ON b.v BETWEEN a.v - {reach} AND a.v + {reach} GROUP BY a.v)
SELECT CAST(sum(d) AS BIGINT) AS total, count(*) AS cells, round(sum(d)::DOUBLE / count(*), 6) AS average FROM m"""


def box_sql(lo: tuple, hi: tuple, alias: str = "") -> str:
    return " AND ".join(f"{alias}c{j} BETWEEN {a} AND {b}" for j, (a, b) in enumerate(zip(lo, hi)))


def boxes_sql(boxes: list[tuple]) -> str:
    k = len(boxes[0][1])
    names = ", ".join([f"a{j}" for j in range(k)] + [f"b{j}" for j in range(k)])
    return f"(VALUES {', '.join('(' + ', '.join(map(str, (q, *lo, *hi))) + ')' for q, lo, hi in boxes)}) AS boxes(qid, {names})"
