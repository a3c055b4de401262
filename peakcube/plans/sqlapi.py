"""From a SQL predicate to a box, registered SQL functions, and a look at plans."""

from __future__ import annotations

import re
from itertools import product

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from peakcube.functions import boxes as B
from peakcube.functions.shape import Shape, encode
from peakcube.operators.levelwise import range_max
from peakcube.operators.pyramid import Pyramid, elect

TERM = re.compile(r"^\(*\s*(\w+)\s*(>=|<=|>|<|=)\s*(-?\d+)\s*\)*$", re.I)
LISTED = re.compile(r"^\(*\s*(\w+)\s+in\s*\(([-\d,\s]+)\)\s*\)*$", re.I)
BETWEEN = re.compile(r"(\w+)\s+between\s+(-?\d+)\s+and\s+(-?\d+)", re.I)


class NotABox(ValueError):
    """The predicate is not a conjunction of ranges over the dimensions."""


def box_of(predicate: str, names: list[str], shape: Shape) -> tuple[list[int], list[int]]:
    """Half-open bounds of a conjunction of comparisons and BETWEENs over named dimensions."""
    text = BETWEEN.sub(lambda m: f"{m[1]} >= {m[2]} AND {m[1]} <= {m[3]}", predicate)
    lo, hi = [0] * shape.d, list(shape.sizes)
    for term in re.split(r"\band\b", text, flags=re.I):
        m = TERM.match(term.strip())
        if not m or m[1] not in names:
            raise NotABox(term.strip())
        i, n = names.index(m[1]), int(m[3])
        if m[2] in (">=", ">", "="):
            lo[i] = max(lo[i], n + (m[2] == ">"))
        if m[2] in ("<=", "<", "="):
            hi[i] = min(hi[i], n + (m[2] != "<"))
    return lo, hi


def range_max_one(p: Pyramid, lo: list[int], hi: list[int]) -> DataFrame:
    """val, peak, probes of one half-open box."""
    spark = p.ranks[0].sparkSession
    one = spark.createDataFrame([(0, *lo, *hi)], ["qid", *B.columns(p.shape.d)])
    return range_max(one, p).drop("qid")


def boxes_of(predicate: str, names: list[str], shape: Shape) -> list[tuple[list[int], list[int]]]:
    """Disjoint boxes of a predicate as in box_of that may hold IN lists too: runs of neighbours become ranges."""
    text = BETWEEN.sub(lambda m: f"{m[1]} >= {m[2]} AND {m[1]} <= {m[3]}", predicate)
    listed: dict[str, set[int]] = {}
    ranges = []
    for term in re.split(r"\band\b", text, flags=re.I):
        m = LISTED.match(term.strip())
        if not m:
            ranges.append(term)
            continue
        if m[1] not in names:
            raise NotABox(term.strip())
        values = {int(v) for v in m[2].split(",") if v.strip()}
        listed[m[1]] = listed.get(m[1], values) & values
    lo, hi = box_of(" AND ".join(ranges), names, shape) if ranges else ([0] * shape.d, list(shape.sizes))
    sides = [runs_of([v for v in listed[n] if a <= v < b]) if n in listed else [(a, b)] for n, a, b in zip(names, lo, hi, strict=True)]
    return [([a for a, _ in box], [b for _, b in box]) for box in product(*sides)] or [(lo, lo)]


def range_max_sql(p: Pyramid, predicate: str, names: list[str]) -> DataFrame:
    """val, peak, probes of the cells that the predicate selects; the boxes of IN lists are searched together."""
    boxes = boxes_of(predicate, names, p.shape)
    if len(boxes) == 1:
        return range_max_one(p, *boxes[0])
    rows = [(n, *lo, *hi) for n, (lo, hi) in enumerate(boxes)]
    found = range_max(p.ranks[0].sparkSession.createDataFrame(rows, ["qid", *B.columns(p.shape.d)]), p)
    total = found.agg(F.sum("probes").alias("probes"))
    return found.filter("val IS NOT NULL").agg(*elect(p.peak, p.least)).join(F.broadcast(total), F.lit(True))  # one row each


def range_max_direct(records: DataFrame, spec, lo: list[int], hi: list[int], least: bool = False) -> DataFrame:
    """val of one half-open box, from the records: the box filters the scan and nothing is grouped.

    For a box or a few over a table without a stored pyramid: building one reads every cell, this
    only those of the box. Cells must be maxima (or, with least, minima), of which the best is a record's.
    """
    if spec.agg != ("min" if least else "max"):
        raise ValueError("cells that are sums, counts or averages must be built first")
    rows = encode(records, list(spec.dims)).select(*(f"x{i}" for i in range(1, spec.d + 1)), F.expr(spec.measure).alias("val"))
    inside = B.both([(F.col(f"x{i}") >= a) & (F.col(f"x{i}") < b) for i, (a, b) in enumerate(zip(lo, hi, strict=True), 1)])
    if dict(rows.dtypes)["val"] in ("double", "float") and spec.nan == "drop":
        inside = inside & ~F.isnan("val")
    return rows.filter(inside).agg((F.min if least else F.max)("val").alias("val"))


def runs_of(values: list[int]) -> list[tuple[int, int]]:
    """An IN list as half-open runs of neighbouring indices."""
    out: list[tuple[int, int]] = []
    for v in sorted(set(values)):
        if out and out[-1][1] == v:
            out[-1] = (out[-1][0], v + 1)
        else:
            out.append((v, v + 1))
    return out


def register(spark: SparkSession, p: Pyramid, name: str) -> None:
    """Views cells_<name> and rank_<name>_<k>, and the table functions cover_box(lo, hi, m, rank)
    and canonical_boxes(lo, hi, sizes, m), a box as the fewest whole rank cells."""
    p.ranks[0].createOrReplaceTempView(f"cells_{name}")
    for k, r in enumerate(p.ranks):
        r.createOrReplaceTempView(f"rank_{name}_{k}")

    @F.udtf(returnType="cell array<long>, lo array<long>, hi array<long>")
    class CoverBox:
        def eval(self, lo: list, hi: list, m: int, rank: int):
            from itertools import product

            w = m**rank
            for cell in product(*(range(a // w, (b - 1) // w + 1) for a, b in zip(lo, hi))):  # noqa: B905
                yield list(cell), [max(a, c * w) for a, c in zip(lo, cell)], [min(b, (c + 1) * w) for b, c in zip(hi, cell)]  # noqa: B905

    @F.udtf(returnType="rank int, cell array<long>, lo array<long>, hi array<long>")
    class CanonicalBoxes:
        def eval(self, lo: list, hi: list, sizes: list, m: int):
            from itertools import product

            rank = 0
            while m**rank < max(sizes):
                rank += 1
            todo = [(rank, (0,) * len(sizes))]
            while todo:
                k, cell = todo.pop()
                a = [c * m**k for c in cell]
                b = [min((c + 1) * m**k, s) for c, s in zip(cell, sizes)]  # noqa: B905
                if any(x >= min(h, y) or y <= x or y <= f for x, y, f, h in zip(a, b, lo, hi)):  # noqa: B905
                    continue
                if all(f <= x and y <= h for x, y, f, h in zip(a, b, lo, hi)):  # noqa: B905
                    yield k, list(cell), a, b
                elif k:
                    todo += [(k - 1, kid) for kid in product(*(range(c * m, c * m + m) for c in cell))]

    spark.udtf.register("cover_box", CoverBox)
    spark.udtf.register("canonical_boxes", CanonicalBoxes)


def plan_text(df: DataFrame) -> str:
    """The formatted physical plan."""
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
