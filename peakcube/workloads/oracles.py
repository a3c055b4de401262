"""SQL for oracles: pyramids by direct group-bys, answers by BETWEEN joins, opened sets by recursion."""

from __future__ import annotations

from peakcube.functions.boxes import random_boxes_sql
from peakcube.workloads.catalog import Cube


def each(d: int, form: str, sep: str = ", ") -> str:
    return sep.join(form.format(i=i) for i in range(1, d + 1))


def folds_of(d: int, folds: int | tuple[int, ...]) -> tuple[int, ...]:
    return folds if isinstance(folds, tuple) else (folds,) * d


def place(d: int) -> str:
    """Row-major offset over relation sz."""
    out = "0"
    for i in range(1, d + 1):
        out = f"({out} * s{i} + x{i})"
    return out


def ranks_cte(d: int, folds: int | tuple[int, ...]) -> str:
    """ranks(k): 0 up to the height."""
    enough = " AND ".join(f"{m}::DOUBLE ** k >= s{i}" for i, m in enumerate(folds_of(d, folds), 1) if m > 1)
    return f"ranks AS (SELECT unnest(range(0, h + 1)) AS k FROM (SELECT min(k) AS h FROM range(0, 63) AS t(k), sz WHERE {enough}))"


def pyramid_cte(d: int, folds: int | tuple[int, ...], cells: str = "cells", name: str = "pyr", least: bool = False) -> str:
    """name(rank, x*, val, peak): best value and the smallest place that holds it."""
    keys = ", ".join(f"x{i} // CAST({m}::DOUBLE ** k AS BIGINT) AS x{i}" for i, m in enumerate(folds_of(d, folds), 1))
    xs = each(d, "x{i}")
    order = "val" if least else "val DESC"
    return f"{name}_all AS (SELECT k, {keys}, val, {place(d)} AS peak FROM {cells}, sz, ranks), {name} AS (SELECT CAST(k AS INTEGER) AS rank, {xs}, val, CAST(peak AS BIGINT) AS peak FROM {name}_all QUALIFY row_number() OVER (PARTITION BY k, {xs} ORDER BY {order}, peak) = 1)"


def pyramid_sql(cube: Cube, folds: int | tuple[int, ...]) -> str:
    d = cube.spec.d
    return f"WITH {cube.cells_sql()}, {ranks_cte(d, folds)}, {pyramid_cte(d, folds)} SELECT * FROM pyr"


def in_box(d: int) -> str:
    return each(d, "x{i} >= lo{i} AND x{i} < hi{i}", " AND ")


def answers_cte(d: int, best: str = "max") -> str:
    return f"ans AS (SELECT qid, {best}(val) AS val FROM boxes LEFT JOIN cells ON {in_box(d)} GROUP BY qid)"


def range_sql(cube: Cube, count: int, seed: int = 1, best: str = "max", select: str = "SELECT qid, val FROM ans") -> str:
    d = cube.spec.d
    return f"WITH {cube.cells_sql()}, boxes AS ({random_boxes_sql(count, d, seed)}), {answers_cte(d, best)} {select}"


def opened_cte(d: int, folds: int | tuple[int, ...]) -> str:
    """opened(qid, r, lo*, hi*, kids): boxes that best-first search opens, and the cells below that it probes."""
    ms = folds_of(d, folds)
    w = lambda i, m: f"CAST({m}::DOUBLE ** (r - 1) AS BIGINT)"
    clip_lo = ", ".join(f"greatest(o.lo{i}, p.x{i} * {w(i, m)}) AS lo{i}" for i, m in enumerate(ms, 1))
    clip_hi = ", ".join(f"least(o.hi{i}, (p.x{i} + 1) * {w(i, m)}, s{i}) AS hi{i}" for i, m in enumerate(ms, 1))
    meet = " AND ".join(f"p.x{i} BETWEEN o.lo{i} // {w(i, m)} AND (o.hi{i} - 1) // {w(i, m)}" for i, m in enumerate(ms, 1))
    full = " AND ".join(f"lo{i} = x{i} * {w(i, m)} AND hi{i} = least((x{i} + 1) * {w(i, m)}, s{i})" for i, m in enumerate(ms, 1))
    coords, left = [], "peak"
    for i in range(d, 0, -1):
        coords.append(f"({left} % s{i}) >= lo{i} AND ({left} % s{i}) < hi{i}")
        left = f"({left} // s{i})"
    kids = " * ".join(f"((hi{i} - 1) // {w(i, m)} - lo{i} // {w(i, m)} + 1)" for i, m in enumerate(ms, 1))
    whole = each(d, "lo{i} = 0 AND hi{i} = s{i}", " AND ")
    b = each(d, "lo{i}") + ", " + each(d, "hi{i}")
    return f"""opened_boxes AS (
        SELECT qid, h AS r, {b} FROM boxes, sz, (SELECT max(k) AS h FROM ranks) WHERE NOT ({whole})
        UNION ALL
        SELECT qid, r - 1, {b} FROM (SELECT o.qid, o.r, {clip_lo}, {clip_hi}, {each(d, "p.x{i} AS x{i}")}, {each(d, "s{i}")}, p.val, p.peak, a.val AS answer
            FROM opened_boxes o JOIN pyr p ON p.rank = o.r - 1 AND {meet} JOIN ans a ON a.qid = o.qid, sz WHERE o.r > 0) c
        WHERE val > answer AND NOT ({full}) AND NOT ({" AND ".join(coords)})),
        opened AS (SELECT *, {kids} AS kids FROM opened_boxes)"""


def probes_sql(cube: Cube, folds: int | tuple[int, ...], count: int, select: str, seed: int = 1) -> str:
    """select over probed(qid, probes), opened, boxes, ans, sz, pyr. A box of the whole cube takes one probe."""
    d = cube.spec.d
    whole = each(d, "lo{i} = 0 AND hi{i} = s{i}", " AND ")
    probed = f"probed AS (SELECT b.qid, CAST(coalesce(n, 0) + CASE WHEN {whole} THEN 1 ELSE 0 END AS BIGINT) AS probes FROM boxes b CROSS JOIN sz LEFT JOIN (SELECT qid, sum(kids) AS n FROM opened GROUP BY qid) USING (qid))"
    return f"WITH RECURSIVE {cube.cells_sql()}, boxes AS ({random_boxes_sql(count, d, seed)}), {ranks_cte(d, folds)}, {pyramid_cte(d, folds)}, {answers_cte(d)}, {opened_cte(d, folds)}, {probed} {select}"
