"""Cube specifications, dimension encoders, and the sizes of all ranks of a pyramid."""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import accumulate
from math import prod

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from peakcube.sources.scratch import written

#: Category dictionaries are broadcast; a longer one is joined by shuffle.
MOST_BROADCAST = 200_000


@dataclass(frozen=True)
class Dim:
    """A dimension: how an attribute becomes an index 0 .. size - 1.

    kind: key (value - origin), number (floor((value - origin) / step)), day, week, hour (since
    origin, a date string), month (since origin's year), category (rank among the distinct
    values), digit (digit number step of the key in base origin), or index (an integer as it is).
    """

    source: str
    kind: str = "key"
    origin: object = 0
    step: object = 1

    def column(self) -> Column:
        c = F.col(self.source)
        if self.kind == "key":
            out = c - self.origin
        elif self.kind == "number":
            out = F.floor((c.cast("double") - float(self.origin)) / float(self.step) + 1e-9)
        elif self.kind in ("day", "week"):
            days = F.datediff(c.cast("date"), F.lit(self.origin).cast("date"))
            out = days if self.kind == "day" else F.floor(days / 7)
        elif self.kind == "hour":
            out = F.datediff(c.cast("date"), F.lit(self.origin).cast("date")) * 24 + F.hour(c)
        elif self.kind == "month":
            out = (F.year(c) - int(str(self.origin)[:4])) * 12 + F.month(c) - 1
        elif self.kind == "digit":
            out = F.floor(c / int(self.origin) ** int(self.step)) % int(self.origin)
        elif self.kind == "index":
            out = c
        else:
            raise ValueError(f"no index formula for a {self.kind} dimension")
        return out.cast("long")

    def sql(self) -> str:
        """The same index in DuckDB's dialect, for oracles."""
        c = self.source
        forms = {
            "key": f"{c} - {self.origin}",
            "number": f"floor((CAST({c} AS DOUBLE) - {self.origin}) / {self.step} + 1e-9)",
            "day": f"date_diff('day', DATE '{self.origin}', CAST({c} AS DATE))",
            "week": f"floor(date_diff('day', DATE '{self.origin}', CAST({c} AS DATE)) / 7)",
            "hour": f"date_diff('day', DATE '{self.origin}', CAST({c} AS DATE)) * 24 + hour({c})",
            "month": f"(year({c}) - {str(self.origin)[:4]}) * 12 + month({c}) - 1",
            "digit": f"({c} // {self.origin}**{self.step}) % {self.origin}" if self.kind == "digit" else "",
            "category": f"dense_rank() OVER (ORDER BY {c}) - 1",
            "index": c,
        }
        form = forms[self.kind]
        if self.kind == "digit":
            form = f"({c} // {int(self.origin) ** int(self.step)}) % {self.origin}"
        return f"CAST({form} AS BIGINT)"


def numbered(values: DataFrame) -> DataFrame:
    """_v and _k, its rank: values are dealt by range, and each part starts where those before it end.

    Only the parts' sizes, one number a task, reach the driver.
    """
    spark = values.sparkSession
    inner = F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))
    order = F.col("_v").asc_nulls_last()
    dealt = values.repartitionByRange(int(spark.conf.get("spark.sql.shuffle.partitions")), order).sortWithinPartitions(order)
    placed = written(dealt.select("_v", F.spark_partition_id().alias("_part"), inner.alias("_at")))
    sizes = sorted((r["_part"], r["count"]) for r in placed.groupBy("_part").count().collect())
    firsts = zip((part for part, _ in sizes), accumulate((n for _, n in sizes), initial=0), strict=False)
    starts = F.broadcast(spark.createDataFrame(list(firsts), "_part int, _first long"))  # one row a part
    return placed.join(starts, "_part").select("_v", (F.col("_first") + F.col("_at")).alias("_k"))


def encode(df: DataFrame, dims: list[Dim]) -> DataFrame:
    """df with columns x1 .. xd; one join a category dimension, a broadcast one for up to MOST_BROADCAST values."""
    for i, d in enumerate(dims, 1):
        if d.kind == "category":
            values = df.select(F.col(d.source).alias("_v")).distinct()
            few = values.limit(MOST_BROADCAST + 1).count() <= MOST_BROADCAST
            rank = F.row_number().over(Window.orderBy(F.col("_v").asc_nulls_last())).cast("long") - 1
            words = F.broadcast(values.withColumn("_k", rank)) if few else numbered(values)
            df = df.join(words, F.col(d.source).eqNullSafe(F.col("_v")), "left").withColumn(f"x{i}", F.col("_k")).drop("_v", "_k")
        else:
            df = df.withColumn(f"x{i}", d.column())
    return df


@dataclass(frozen=True)
class Shape:
    """Sizes of the cell cube and fold factors by dimension; a factor of 1 leaves one uncompacted."""

    sizes: tuple[int, ...]
    folds: tuple[int, ...]
    height: int = field(init=False)

    def __post_init__(self):
        if len(self.sizes) != len(self.folds) or min(self.sizes) < 1 or min(self.folds) < 1:
            raise ValueError("each dimension needs a size and a fold factor of at least 1")
        height = 0
        while any(m > 1 and s > 1 for s, m in zip(self.rank_sizes(height), self.folds, strict=True)):
            height += 1
        object.__setattr__(self, "height", height)

    @property
    def d(self) -> int:
        return len(self.sizes)

    @property
    def xs(self) -> list[str]:
        return [f"x{i}" for i in range(1, self.d + 1)]

    def span(self, rank: int) -> list[int]:
        """Cells of the cell cube along each side of a cell of this rank."""
        return [m**rank for m in self.folds]

    def rank_sizes(self, rank: int) -> list[int]:
        return [-(-s // m) for s, m in zip(self.sizes, self.span(rank), strict=True)]

    def cells(self, rank: int) -> int:
        return prod(self.rank_sizes(rank))

    @property
    def offset_type(self) -> str:
        return "long" if prod(self.sizes) < 1 << 63 else "decimal(38,0)"

    def offset(self, coords: list[Column]) -> Column:
        """Row-major place in the cell cube."""
        out = F.lit(0).cast(self.offset_type)
        for c, s in zip(coords, self.sizes, strict=True):
            out = out * s + c.cast(self.offset_type)
        return out.cast(self.offset_type)

    def coords(self, offset: Column) -> list[Column]:
        out, left = [], offset
        for s in reversed(self.sizes):
            out.append((left % s).cast("long"))
            left = F.floor((left - left % s) / s).cast(self.offset_type) if self.offset_type != "long" else F.expr("0") + (left - left % s) / s
            left = left.cast(self.offset_type)
        return out[::-1]
