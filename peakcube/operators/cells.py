"""Building the cell cube from records."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from peakcube.functions.shape import Dim, Shape, encode

AGGREGATES = {"max": F.max, "min": F.min, "sum": F.sum, "count": F.count, "avg": F.avg}


@dataclass(frozen=True)
class CubeSpec:
    """A cube: dimensions, measure and how records of one cell are combined."""

    dims: tuple[Dim, ...]
    measure: str
    agg: str = "max"
    nan: str = "drop"

    @property
    def d(self) -> int:
        return len(self.dims)


def records(df: DataFrame, spec: CubeSpec, shape: Shape | None = None) -> DataFrame:
    """x1..xd, val of each record; records without measure or coordinates count for nothing."""
    xs = [f"x{i}" for i in range(1, spec.d + 1)]
    rows = encode(df, list(spec.dims)).select(*xs, F.expr(spec.measure).alias("val"))
    there: Column = F.col("val").isNotNull()
    if dict(rows.dtypes)["val"] in ("double", "float") and spec.nan == "drop":
        there = there & ~F.isnan("val")
    for i, x in enumerate(xs):
        there = there & (F.col(x) >= 0) & (F.col(x) < shape.sizes[i] if shape else F.lit(True))
    return rows.filter(there)


def combine(rows: DataFrame, spec: CubeSpec) -> DataFrame:
    return rows.groupBy(*(f"x{i}" for i in range(1, spec.d + 1))).agg(AGGREGATES[spec.agg]("val").alias("val"))


def build_cells(df: DataFrame, spec: CubeSpec, shape: Shape | None = None) -> DataFrame:
    """One row for each non-empty cell: x1..xd, val."""
    return combine(records(df, spec, shape), spec)


def infer_shape(cells: DataFrame, folds: int | tuple[int, ...] = 2) -> Shape:
    """Sizes from the largest coordinate of each dimension: one aggregation, one row to the driver."""
    xs = [c for c in cells.columns if c.startswith("x")]
    found = cells.agg(*(F.max(x).alias(x) for x in xs)).first()
    sizes = tuple(int(found[x] if found[x] is not None else 0) + 1 for x in xs)
    return Shape(sizes, folds if isinstance(folds, tuple) else (folds,) * len(xs))


def record_shape(df: DataFrame, spec: CubeSpec, folds: int | tuple[int, ...] = 2) -> Shape:
    """The cells' shape straight from the records: one aggregation without grouping."""
    return infer_shape(records(df, spec).drop("val"), folds)
