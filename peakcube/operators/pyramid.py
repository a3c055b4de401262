"""The max pyramid: rank tables that keep each block's maximum and where it sits."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from peakcube.functions.shape import Shape
from peakcube.sources.scratch import written

#: Rank tables of at most this many cells may be broadcast; the bound holds whatever the cube.
BROADCAST_CELLS = 100_000


@dataclass
class Pyramid:
    """Rank tables 0..height (x1..xd, val, peak) and their shape. peak: row-major cell, or null.

    folded: each rank is made from the one below when it is asked for, not read from a store; kept: the rank whose
    written table those above it are made from, if any.
    sent: what best-first search has broadcast of it, by lowest rank.
    records: rows like those of rank 0, of which it keeps the best by cell, if there are such: blocks' bests are the same
    over them, so higher ranks can be folded without dealing the records out by cell first.
    """

    shape: Shape
    ranks: list[DataFrame]
    peak: str = "first"
    least: bool = False
    folded: bool = False
    kept: int = 0
    sent: dict = field(default_factory=dict)
    records: DataFrame | None = None

    def rank(self, k: int) -> DataFrame:
        """A rank table, marked for broadcast if its size bound allows."""
        df = self.ranks[k]
        return F.broadcast(df) if self.shape.cells(k) <= BROADCAST_CELLS else df

    def straight(self, k: int) -> DataFrame:
        """A rank table; of a folded pyramid made from rank 0 or a kept rank at once, so that no rank between is dealt out."""
        below = self.kept if self.kept <= k else 0
        rows = self.records if below == 0 and self.records is not None else self.ranks[below]
        return fold(rows, self.shape, self.peak, self.least, k - below) if self.folded and k > below else self.ranks[k]

    def lifted(self) -> Pyramid:
        """The same pyramid for a search from the top: of a large folded one, the ranks that may be broadcast come from one
        written table, which is folded from rank 0 at once."""
        few = [k for k in range(self.shape.height + 1) if self.shape.cells(k) <= BROADCAST_CELLS]
        if not self.folded or self.kept or not few or few[0] == 0:
            return self
        ranks = [*self.ranks[: few[0]], written(self.straight(few[0]))]
        if few[0] < self.shape.height:  # scans of one table, so that the plan of a search does not hold a chain of folds for each rank
            above = written(higher(ranks[-1], self.shape, few[0], self.peak, self.least))
            ranks += [above.filter(F.col("rank") == k).drop("rank") for k in range(few[0] + 1, self.shape.height + 1)]
        return Pyramid(self.shape, ranks, self.peak, self.least, True, few[0], self.sent, self.records)

    def table(self) -> DataFrame:
        """All ranks in one table with a column rank; of a large folded pyramid those above the first small one in one grouping."""
        out, few = None, [k for k in range(self.shape.height) if self.shape.cells(k) <= BROADCAST_CELLS]
        last = few[0] if self.folded and few and few[0] else self.shape.height
        for k, df in enumerate(self.ranks[: last + 1]):
            part = df.select(F.lit(k).alias("rank"), *self.shape.xs, "val", "peak")
            out = part if out is None else out.unionByName(part)
        return out.unionByName(higher(self.ranks[last], self.shape, last, self.peak, self.least)) if last < self.shape.height else out

    def cached(self) -> Pyramid:
        return Pyramid(self.shape, [r.cache() for r in self.ranks], self.peak, self.least)  # each rank is kept

    def drop(self) -> None:
        for r in self.ranks:
            r.unpersist()


def with_peaks(cells: DataFrame, shape: Shape, peak: str = "first") -> DataFrame:
    """Rank 0: every cell is its own peak."""
    place = shape.offset([F.col(x) for x in shape.xs]) if peak != "none" else F.lit(None).cast("long")
    return cells.select(*shape.xs, "val", place.alias("peak"))


def elect(peak: str, least: bool = False) -> list[Column]:
    """Aggregates val and peak of a block. first: smallest place among ties (sort aggregate);
    any: some place (hash aggregate); none: no place."""
    best, best_by = (F.min, F.min_by) if least else (F.max, F.max_by)
    if peak == "any":
        return [best("val").alias("val"), best_by("peak", "val").alias("peak")]
    if peak == "none":
        return [best("val").alias("val"), F.lit(None).cast("long").alias("peak")]
    sign = 1 if least else -1
    top = best(F.struct("val", (F.col("peak") * sign).alias("p")))
    return [top["val"].alias("val"), (top["p"] * sign).alias("peak")]


def fold(rank: DataFrame, shape: Shape, peak: str = "first", least: bool = False, steps: int = 1) -> DataFrame:
    """The rank table so many ranks up: blocks of fold-factor cells by dimension become one cell."""
    keys = [F.expr(f"x{i} div {m}").alias(f"x{i}") if m > 1 else F.col(f"x{i}") for i, m in enumerate(shape.span(steps), 1)]
    return rank.groupBy(*keys).agg(*elect(peak, least))


def higher(rank: DataFrame, shape: Shape, low: int, peak: str = "first", least: bool = False) -> DataFrame:
    """rank, x1..xd, val, peak of all ranks above low, from its table in one grouping: each cell counts for its block of every rank."""
    steps = F.array(*(F.struct(F.lit(k).alias("k"), *(F.lit(w).cast("long").alias(f"w{i}") for i, w in enumerate(shape.span(k - low), 1))) for k in range(low + 1, shape.height + 1)))
    rows = rank.withColumn("step", F.explode(steps))
    keys = [F.expr(f"x{i} div step.w{i}").alias(f"x{i}") for i in range(1, shape.d + 1)]
    return rows.groupBy(F.col("step.k").alias("rank"), *keys).agg(*elect(peak, least))


def build_pyramid(cells: DataFrame, shape: Shape, peak: str = "first", least: bool = False, tile_rank: int | None = None, records: DataFrame | None = None) -> Pyramid:
    """All ranks. With tile_rank t, cells are dealt once by their rank-t tile and ranks 1..t are
    folded inside tiles, so t folds share one exchange; the ranks above repeat that on m**(t*d) times fewer rows."""
    ranks = [with_peaks(cells, shape, peak)]
    for k in range(shape.height):
        below = ranks[-1]
        if tile_rank and k % tile_rank == 0:
            tiles = [F.expr(f"x{i} div {m**tile_rank}") for i, m in enumerate(shape.folds, 1)]
            below = below.withColumns({f"t{i}": t for i, t in enumerate(tiles, 1)}).repartition(*(f"t{i}" for i in range(1, shape.d + 1)))
        if tile_rank:
            tile = [f"t{i}" for i in range(1, shape.d + 1)]
            keys = [F.expr(f"x{i} div {m}").alias(f"x{i}") for i, m in enumerate(shape.folds, 1)]
            ranks.append(below.groupBy(*tile, *keys).agg(*elect(peak, least)))
        else:
            ranks.append(fold(below, shape, peak, least))
    every = with_peaks(records, shape, peak) if records is not None else None
    return Pyramid(shape, [r.select(*shape.xs, "val", "peak") for r in ranks], peak, least, folded=True, records=every)


def rank_shapes(spark, shape: Shape) -> DataFrame:
    """rank, s1..sd, cells of every rank."""
    rows = [(k, *shape.rank_sizes(k), shape.cells(k)) for k in range(shape.height + 1)]
    return spark.createDataFrame(rows, ", ".join(["rank int", *(f"s{i} long" for i in range(1, shape.d + 1)), "cells long"]))
