"""Boxes: half-open d-dimensional ranges in columns lo1..lod, hi1..hid, and their relations to rank cells."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .shape import Shape

#: Multipliers, offsets and modulus of the box generator; fixed values.
STRIDE, SHIFT, PRIME = 7919, 104729, 1000003


def both(parts: list[Column]) -> Column:
    return reduce(lambda a, b: a & b, parts)


def los(d: int) -> list[str]:
    return [f"lo{i}" for i in range(1, d + 1)]


def his(d: int) -> list[str]:
    return [f"hi{i}" for i in range(1, d + 1)]


def columns(d: int) -> list[str]:
    return los(d) + his(d)


def volume(d: int) -> Column:
    """Cells in a box; 0 if it is empty."""
    return reduce(lambda a, b: a * b, [F.greatest(F.col(f"hi{i}") - F.col(f"lo{i}"), F.lit(0)) for i in range(1, d + 1)]).cast("long")


def is_empty(d: int) -> Column:
    return reduce(lambda a, b: a | b, [F.col(f"hi{i}") <= F.col(f"lo{i}") for i in range(1, d + 1)])


def clip(df: DataFrame, shape: Shape) -> DataFrame:
    """Boxes cut to the cube."""
    return df.withColumns({f"lo{i}": F.greatest(F.col(f"lo{i}"), F.lit(0)).cast("long") for i in range(1, shape.d + 1)} | {f"hi{i}": F.least(F.col(f"hi{i}"), F.lit(s)).cast("long") for i, s in enumerate(shape.sizes, 1)})


def intersect(d: int, other: str = "o_") -> dict[str, Column]:
    """Bounds of the part shared with the box in columns of prefix other."""
    return {f"lo{i}": F.greatest(F.col(f"lo{i}"), F.col(f"{other}lo{i}")) for i in range(1, d + 1)} | {f"hi{i}": F.least(F.col(f"hi{i}"), F.col(f"{other}hi{i}")) for i in range(1, d + 1)}


def contains_point(points: list[Column], d: int) -> Column:
    return both([(p >= F.col(f"lo{i}")) & (p < F.col(f"hi{i}")) for i, p in enumerate(points, 1)])


def is_contained(shape: Shape, rank: int) -> Column:
    """The box lies within the footprint of rank cell x1..xd, cut to the cube."""
    return both([(F.col(f"x{i}") * m <= F.col(f"lo{i}")) & (F.col(f"hi{i}") <= F.least((F.col(f"x{i}") + 1) * m, F.lit(s))) for i, (m, s) in enumerate(zip(shape.span(rank), shape.sizes, strict=True), 1)])


def is_full(shape: Shape, rank: int) -> Column:
    """The box is the whole footprint of rank cell x1..xd, cut to the cube."""
    return both([(F.col(f"x{i}") * m == F.col(f"lo{i}")) & (F.col(f"hi{i}") == F.least((F.col(f"x{i}") + 1) * m, F.lit(s))) for i, (m, s) in enumerate(zip(shape.span(rank), shape.sizes, strict=True), 1)])


def is_partial(shape: Shape, rank: int) -> Column:
    return is_contained(shape, rank) & ~is_full(shape, rank)


def cover(df: DataFrame, shape: Shape, rank: int, answer: Column | None = None) -> DataFrame:
    """Each box as the boxes it shares with the fewest cells of a rank that cover it (x1..xd).

    Rows where answer holds stay one row, with cell -1.
    """
    for i, m in enumerate(shape.span(rank), 1):
        first, last = F.expr(f"lo{i} div {m}"), F.expr(f"(hi{i} - 1) div {m}")
        if answer is not None:
            first, last = (F.when(answer, F.lit(-1).cast("long")).otherwise(c) for c in (first, last))
        df = df.withColumn(f"x{i}", F.explode(F.sequence(first, last)))
    cut = {}
    for i, (m, s) in enumerate(zip(shape.span(rank), shape.sizes, strict=True), 1):
        cut[f"lo{i}"] = F.greatest(F.col(f"lo{i}"), F.col(f"x{i}") * m)
        cut[f"hi{i}"] = F.least(F.col(f"hi{i}"), (F.col(f"x{i}") + 1) * m, F.lit(s))
    return df.withColumns(cut)


def random_boxes(spark: SparkSession, count: int, shape: Shape, seed: int = 1) -> DataFrame:
    """qid and bounds of count boxes by modular arithmetic: the same on any engine, of all sizes."""
    df = spark.range(count).withColumnRenamed("id", "qid")
    cols = {}
    for i, s in enumerate(shape.sizes, 1):
        a = (F.col("qid") * (STRIDE + 2 * i) + (SHIFT * i + seed)) % PRIME % s
        b = (F.col("qid") * (STRIDE * 3 + 2 * i) + (SHIFT * (i + 5) + seed)) % PRIME % s
        cols |= {f"lo{i}": F.least(a, b).cast("long"), f"hi{i}": (F.greatest(a, b) + 1).cast("long")}
    return df.withColumns(cols).select("qid", *columns(shape.d))


def random_boxes_sql(count: int, d: int, seed: int = 1) -> str:
    """random_boxes over relation sz(s1..sd), for oracles."""
    a = lambda i: f"(qid * {STRIDE + 2 * i} + {SHIFT * i + seed}) % {PRIME} % s{i}"
    b = lambda i: f"(qid * {STRIDE * 3 + 2 * i} + {SHIFT * (i + 5) + seed}) % {PRIME} % s{i}"
    lo, hi = (", ".join(f"{f}({a(i)}, {b(i)}){p} AS {n}{i}" for i in range(1, d + 1)) for f, p, n in (("least", "", "lo"), ("greatest", " + 1", "hi")))
    return f"SELECT qid, {lo}, {hi} FROM range({count}) AS t(qid), sz"


def inclusive(spark: SparkSession, ranges: list[tuple[int, int]], qid: int = 0) -> DataFrame:
    """One box from BETWEEN-style ranges."""
    return spark.createDataFrame([(qid, *(a for a, _ in ranges), *(b + 1 for _, b in ranges))], ["qid", *columns(len(ranges))])


def subtract(df: DataFrame, d: int, other: str = "o_") -> DataFrame:
    """Each box less the box in columns of prefix other, as at most 2d disjoint boxes numbered by piece."""
    core = intersect(d, other)
    meet = both([core[f"lo{i}"] < core[f"hi{i}"] for i in range(1, d + 1)])
    whole = {c: F.col(c) for c in columns(d)}
    pieces = []
    for i in range(1, d + 1):
        done = whole | {c: core[c] for j in range(1, i) for c in (f"lo{j}", f"hi{j}")}
        pieces += [done | {f"hi{i}": core[f"lo{i}"]}, done | {f"lo{i}": core[f"hi{i}"]}]
    part = lambda bounds: F.struct(*(bounds[c].cast("long").alias(c) for c in columns(d)))
    rest = [c for c in df.columns if c not in columns(d) and c not in [other + b for b in columns(d)]]
    cut = F.when(meet, F.array(*map(part, pieces))).otherwise(F.array(part(whole)))
    return df.select(*rest, F.posexplode(cut).alias("piece", "_box")).select(*rest, "piece", "_box.*").filter(~is_empty(d))


def canonical(df: DataFrame, shape: Shape) -> DataFrame:
    """The fewest whole rank cells that make up each box: qid, rank, x1..xd, and their bounds.

    At each rank the whole cells of a box form a box; less the whole cells of the next rank, slabs
    remain, and only their cells become rows.
    """
    boxes, out = clip(df.select("qid", *columns(shape.d)), shape).filter(~is_empty(shape.d)), None

    def inner(rank: int, prefix: str, unit: int) -> dict[str, Column]:
        """Whole cells of a rank, in cells of rank unit."""
        cols = {}
        for i, (w, s, n, u, most) in enumerate(zip(shape.span(rank), shape.sizes, shape.rank_sizes(rank), shape.span(rank - unit), shape.rank_sizes(unit), strict=True), 1):
            cols[f"{prefix}lo{i}"] = F.expr(f"(lo{i} + {w - 1}) div {w} * {u}")
            cols[f"{prefix}hi{i}"] = F.expr(f"least(if(hi{i} = {s}, {n}, hi{i} div {w}) * {u}, {most})")
        return cols

    for k in range(shape.height + 1):
        cols = inner(k, "", k)
        if k < shape.height:
            slabs = subtract(boxes.withColumns(cols | inner(k + 1, "o_", k)).filter(~is_empty(shape.d)), shape.d)
        else:
            slabs = boxes.withColumns(cols).filter(~is_empty(shape.d))
        cells = slabs.select("qid", *columns(shape.d))
        for i in range(1, shape.d + 1):
            cells = cells.withColumn(f"x{i}", F.explode(F.sequence(F.col(f"lo{i}"), F.col(f"hi{i}") - 1)))
        bounds = {}
        for i, (w, s) in enumerate(zip(shape.span(k), shape.sizes, strict=True), 1):
            bounds |= {f"lo{i}": F.col(f"x{i}") * w, f"hi{i}": F.least((F.col(f"x{i}") + 1) * w, F.lit(s))}
        part = cells.withColumns(bounds).select("qid", F.lit(k).alias("rank"), *shape.xs, *columns(shape.d))
        out = part if out is None else out.unionByName(part)
    return out
