"""Baselines: naive range aggregates, prefix cubes (plain, relative, hierarchical), prefix maxima, hierarchical sums."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from itertools import product
from math import prod

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from peakcube.functions import boxes as B
from peakcube.functions.shape import Shape
from peakcube.operators.pyramid import Pyramid

#: Cells of a tile of the range join, at most; and tiles that the largest box may meet.
TILE_CELLS, MOST_TILES = 1 << 16, 1 << 12


class UnsupportedBox(ValueError):
    """A prefix maximum answers only boxes that start at 0: a maximum has no inverse."""


def tile_sides(shape: Shape) -> list[int]:
    """Sides of tiles of about TILE_CELLS cells, longer ones where a box could meet over MOST_TILES of them."""
    wanted = max(TILE_CELLS, -(-prod(shape.sizes) // MOST_TILES))
    sides, left = [], list(sorted(shape.sizes))
    for n, s in enumerate(left):  # short dimensions stay whole and leave more room to the long ones
        sides.append(min(s, max(1, round(wanted ** (1 / (len(left) - n))))))
        wanted = max(1, wanted // sides[-1])
    by_size = sorted(range(shape.d), key=lambda i: shape.sizes[i])
    return [side for _, side in sorted(zip(by_size, sides, strict=True))]


def _naive(queries: DataFrame, cells: DataFrame, shape: Shape, agg) -> DataFrame:
    """Range join by tiles: boxes explode to the tiles they meet, an equi-join, then the exact test."""
    d = shape.d
    side = tile_sides(shape)
    boxes = B.clip(queries.select("qid", *B.columns(d)), shape)
    some = boxes.filter(~B.is_empty(d))
    for i, t in enumerate(side, 1):
        some = some.withColumn(f"t{i}", F.explode(F.sequence(F.expr(f"lo{i} div {t}"), F.expr(f"(hi{i} - 1) div {t}"))))
    keyed = cells.select(*shape.xs, "val").withColumns({f"t{i}": F.expr(f"x{i} div {t}") for i, t in enumerate(side, 1)})
    met = some.join(keyed, [f"t{i}" for i in range(1, d + 1)]).filter(B.contains_point([F.col(x) for x in shape.xs], d))
    found = met.groupBy("qid").agg(agg("val").alias("val"))
    return boxes.select("qid", B.volume(d).alias("accesses")).join(found, "qid", "left").select("qid", "val", "accesses")


def naive_range_max(queries: DataFrame, cells: DataFrame, shape: Shape) -> DataFrame:
    """qid, val, accesses: every cell of a box is read, so accesses is its volume."""
    return _naive(queries, cells, shape, F.max)


def naive_range_sum(queries: DataFrame, cells: DataFrame, shape: Shape) -> DataFrame:
    out = _naive(queries, cells, shape, F.sum)
    return out.withColumn("val", F.coalesce("val", F.lit(0).cast(dict(out.dtypes)["val"])))


def grid(spark, sizes: list[int]) -> DataFrame:
    """All coordinates x1..xd of a dense cube."""
    df = spark.range(sizes[0]).withColumnRenamed("id", "x1")
    for i, s in enumerate(sizes[1:], 2):
        df = df.withColumn(f"x{i}", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(s - 1).cast("long"))))
    return df


def dense(cells: DataFrame, sizes: list[int], fill=0) -> DataFrame:
    xs = [f"x{i}" for i in range(1, len(sizes) + 1)]
    kind = dict(cells.dtypes)["val"]
    return grid(cells.sparkSession, sizes).join(cells, xs, "left").select(*xs, F.coalesce("val", F.lit(fill).cast(kind)).alias("val") if fill is not None else F.col("val"))


def build_prefix(cells: DataFrame, shape: Shape) -> DataFrame:
    """Dense prefix-sum cube x1..xd, pre: one window pass a dimension."""
    out = dense(cells, list(shape.sizes)).withColumnRenamed("val", "pre")
    for x in shape.xs:
        w = Window.partitionBy(*(y for y in shape.xs if y != x)).orderBy(x).rowsBetween(Window.unboundedPreceding, 0)
        out = out.withColumn("pre", F.sum("pre").over(w))
    return out


def corners(queries: DataFrame, shape: Shape) -> DataFrame:
    """The signed corners of each box, inclusive coordinates; corners before the cube's start vanish."""
    d = shape.d
    boxes = B.clip(queries.select("qid", *B.columns(d)), shape).filter(~B.is_empty(d))
    options = [F.struct(*[(F.col(f"hi{i}") - 1 if up else F.col(f"lo{i}") - 1).alias(f"x{i}") for i, up in enumerate(c, 1)], F.lit((-1) ** (d - sum(c))).alias("sign")) for c in product((0, 1), repeat=d)]
    return boxes.select("qid", F.inline(F.array(*options))).filter(B.both([F.col(x) >= 0 for x in shape.xs]))


def prefix_range_sum(queries: DataFrame, prefix: DataFrame, shape: Shape) -> DataFrame:
    """qid, val, accesses (at most 2**d) by inclusion and exclusion."""
    met = corners(queries, shape).join(prefix, shape.xs)
    found = met.groupBy("qid").agg(F.sum(F.col("sign") * F.col("pre")).alias("val"), F.count(F.lit(1)).alias("accesses"))
    return queries.select("qid").join(found, "qid", "left").select("qid", F.coalesce("val", F.lit(0)).alias("val"), F.coalesce("accesses", F.lit(0)).alias("accesses"))


def prefix_update(prefix: DataFrame, mods: DataFrame, shape: Shape) -> tuple[DataFrame, DataFrame]:
    """(new prefix cube, audit of changed cells by modification); mods: x1..xd, delta."""
    own = mods.select(*(F.col(x).alias(f"u{i}") for i, x in enumerate(shape.xs, 1)), "delta")
    touched = own
    for i, s in enumerate(shape.sizes, 1):
        touched = touched.withColumn(f"x{i}", F.explode(F.sequence(F.col(f"u{i}"), F.lit(s - 1).cast("long"))))
    added = touched.groupBy(*shape.xs).agg(F.sum("delta").alias("delta"))
    new = prefix.join(added, shape.xs, "left").select(*shape.xs, (F.col("pre") + F.coalesce("delta", F.lit(0))).alias("pre"))
    return new, own.select(*(F.col(f"u{i}").alias(x) for i, x in enumerate(shape.xs, 1)), reduce(lambda a, b: a * b, [F.lit(s) - F.col(f"u{i}") for i, s in enumerate(shape.sizes, 1)]).cast("long").alias("cells"))


@dataclass(frozen=True)
class Digits:
    """Block prefixes in mixed radix: every coordinate is read as digits of the given block sizes.

    One block size is the plain prefix cube, two of about the root of the side the relative
    scheme, more the hierarchical scheme.
    """

    shape: Shape
    blocks: tuple[tuple[int, ...], ...]

    @classmethod
    def uniform(cls, shape: Shape, levels: int) -> Digits:
        """levels block sizes by dimension, each about side ** (1 / levels)."""
        def split(s: int) -> tuple[int, ...]:
            b = max(2, round(s ** (1 / levels) + 0.499))
            return (max(1, -(-s // b ** (levels - 1))), *[b] * (levels - 1))

        return cls(shape, tuple(split(s) for s in shape.sizes))

    @property
    def levels(self) -> int:
        return len(self.blocks[0])

    def weight(self, dim: int, level: int) -> int:
        """Cells of a step of the digit at this level."""
        return reduce(lambda a, b: a * b, self.blocks[dim][level + 1 :], 1)

    def choices(self) -> list[tuple[int, ...]]:
        return list(product(range(self.levels), repeat=self.shape.d))


def build_digits(cells: DataFrame, digits: Digits) -> DataFrame:
    """table_id, x1..xd, pre: one table for each choice of a digit level by dimension."""
    shape, out = digits.shape, None
    for number, levels in enumerate(digits.choices()):
        ws = [digits.weight(i, j) for i, j in enumerate(levels)]
        keys = [F.expr(f"x{i} div {w}").alias(f"x{i}") for i, w in enumerate(ws, 1)]
        part = cells.groupBy(*keys).agg(F.sum("val").alias("val"))
        part = dense(part, [-(-s // w) for s, w in zip(shape.sizes, ws, strict=True)]).withColumnRenamed("val", "pre")
        for i, (x, j) in enumerate(zip(shape.xs, levels, strict=True)):
            block = F.expr(f"{x} div {digits.blocks[i][j]}")
            end = 0 if j == digits.levels - 1 else -1
            w = Window.partitionBy(*(y for y in shape.xs if y != x), block).orderBy(x).rowsBetween(Window.unboundedPreceding, end)
            part = part.withColumn("pre", F.coalesce(F.sum("pre").over(w), F.lit(0)))
        part = part.select(F.lit(number).alias("table_id"), *shape.xs, "pre")
        out = part if out is None else out.unionByName(part)
    return out


def digits_range_sum(queries: DataFrame, tables: DataFrame, digits: Digits) -> DataFrame:
    """qid, val, accesses: levels**d lookups for every corner."""
    shape = digits.shape
    looks = [F.struct(F.lit(n).alias("table_id"), *[F.expr(f"x{i} div {digits.weight(i - 1, j)}").alias(f"k{i}") for i, j in enumerate(levels, 1)]) for n, levels in enumerate(digits.choices())]
    asked = corners(queries, shape).select("qid", "sign", F.inline(F.array(*looks))).withColumnsRenamed({f"k{i}": f"x{i}" for i in range(1, shape.d + 1)})
    found = asked.join(tables, ["table_id", *shape.xs]).groupBy("qid").agg(F.sum(F.col("sign") * F.col("pre")).alias("val"), F.count(F.lit(1)).alias("accesses"))
    return queries.select("qid").join(found, "qid", "left").select("qid", F.coalesce("val", F.lit(0)).alias("val"), F.coalesce("accesses", F.lit(0)).alias("accesses"))


def digits_update(tables: DataFrame, mods: DataFrame, digits: Digits) -> tuple[DataFrame, DataFrame]:
    """(new tables, cells changed by each modification): only the modified cell's own blocks change."""
    shape, touched = digits.shape, None
    for n, levels in enumerate(digits.choices()):
        part = mods.select(*(F.col(x).alias(f"u{i}") for i, x in enumerate(shape.xs, 1)), "delta")
        for i, j in enumerate(levels, 1):
            w, b = digits.weight(i - 1, j), digits.blocks[i - 1][j]
            own = F.expr(f"u{i} div {w}")
            last = F.least((F.expr(f"u{i} div {w * b}") + 1) * b, F.lit(-(-shape.sizes[i - 1] // w))) - 1
            low = own if j == digits.levels - 1 else own + 1
            part = part.withColumn(f"r{i}", F.when(low <= last, F.sequence(low, last))).withColumn(f"x{i}", F.explode(f"r{i}")).drop(f"r{i}")
        part = part.select(F.lit(n).alias("table_id"), *shape.xs, *(f"u{i}" for i in range(1, shape.d + 1)), "delta")
        touched = part if touched is None else touched.unionByName(part)
    added = touched.groupBy("table_id", *shape.xs).agg(F.sum("delta").alias("delta"))
    new = tables.join(added, ["table_id", *shape.xs], "left").select("table_id", *shape.xs, (F.col("pre") + F.coalesce("delta", F.lit(0))).alias("pre"))
    audit = touched.groupBy(*(F.col(f"u{i}").alias(x) for i, x in enumerate(shape.xs, 1))).agg(F.count(F.lit(1)).alias("cells"))
    return new, audit


def build_prefix_max(cells: DataFrame, shape: Shape) -> DataFrame:
    out = dense(cells, list(shape.sizes), None).withColumnRenamed("val", "pre")
    for x in shape.xs:
        w = Window.partitionBy(*(y for y in shape.xs if y != x)).orderBy(x).rowsBetween(Window.unboundedPreceding, 0)
        out = out.withColumn("pre", F.max("pre").over(w))
    return out


def prefix_max_anchored(queries: DataFrame, prefix: DataFrame, shape: Shape) -> DataFrame:
    """qid, val, accesses for boxes that start at 0 in every dimension; others raise UnsupportedBox."""
    boxes = B.clip(queries.select("qid", *B.columns(shape.d)), shape)
    if not boxes.filter(~B.both([F.col(c) == 0 for c in B.los(shape.d)])).isEmpty():
        raise UnsupportedBox("a box does not start at 0")
    keyed = boxes.select("qid", *((F.col(f"hi{i}") - 1).alias(x) for i, x in enumerate(shape.xs, 1)))
    return keyed.join(prefix, shape.xs, "left").select("qid", F.col("pre").alias("val"), F.lit(1).cast("long").alias("accesses"))


def build_sum_pyramid(cells: DataFrame, shape: Shape) -> Pyramid:
    """Ranks of sums: the control that has nothing to prune."""
    ranks = [cells.select(*shape.xs, "val", F.lit(None).cast("long").alias("peak"))]
    for _ in range(shape.height):
        keys = [F.expr(f"x{i} div {m}").alias(f"x{i}") for i, m in enumerate(shape.folds, 1)]
        ranks.append(ranks[-1].groupBy(*keys).agg(F.sum("val").alias("val"), F.lit(None).cast("long").alias("peak")))
    return Pyramid(shape, ranks, "none")


def range_sum_pyramid(queries: DataFrame, p: Pyramid) -> DataFrame:
    """qid, val, accesses: sums of the full cells of each box's decomposition; every border is opened."""
    shape, d = p.shape, p.shape.d
    now = B.clip(queries.select("qid", *B.columns(d)), shape).withColumns({"ans": F.explode(F.array(F.lit(True), F.lit(False))), "sum": F.lit(None).cast("long"), "accesses": F.lit(0).cast("long")}).filter(F.col("ans") | ~B.is_empty(d))
    w = Window.partitionBy("qid")
    for r in range(shape.height, -1, -1):
        kids = B.cover(now, shape, r, F.col("ans")).join(p.rank(r).select(*shape.xs, "val"), shape.xs, "left")
        kids = kids.withColumn("full", ~F.col("ans") & B.is_full(shape, r))
        kids = kids.withColumns({"sum": F.coalesce("sum", F.lit(0)) + F.coalesce(F.sum(F.when(F.col("full"), F.col("val"))).over(w), F.lit(0)), "accesses": F.col("accesses") + F.sum((~F.col("ans")).cast("long")).over(w)})
        now = kids.filter(F.col("ans") | ~F.col("full")).select("qid", "ans", *B.columns(d), F.when(F.col("ans"), F.col("sum")).alias("sum"), F.when(F.col("ans"), F.col("accesses")).alias("accesses"))
    return now.filter("ans").select("qid", F.col("sum").alias("val"), "accesses")
