"""Pyramids stored by tile: searches read, and changes write, only the tiles that they touch.

A tile is a cell of rank t with all cells of the ranks below it. Tiles lie on shelves, at most
MOST_SHELVES of them: a shelf is a partition folder, and within it files are sorted by tile, so a
filter on shelf and tile prunes folders, then row groups. Ranks t and up are one small table.

A search goes best-first over the packed upper ranks in every task. The boxes that are left open
at rank t lie in one tile each; they meet the tile's rows in one exchange by tile and are searched
there, from the best value known so far. A tile that many boxes meet is dealt to several tasks.

A change reads the shelves of the tiles that it touches, folds those tiles anew, writes those
shelves, and folds the upper ranks, which have m**(t*d) times fewer cells than rank 0.
"""

from __future__ import annotations

import json
from dataclasses import dataclass
from functools import reduce
from math import prod

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from peakcube.functions import boxes as B
from peakcube.functions.shape import Shape
from peakcube.operators.bestfirst import Packed, packed_from, range_max_bestfirst, search
from peakcube.operators.maintain import grow, normalise
from peakcube.operators.pyramid import Pyramid, fold, with_peaks
from peakcube.sources.scratch import prepare_workers, written

#: Cells of a tile at most for arrays (it is packed by the task that searches it; a larger one as maps of its cells), shelves, boxes of a tile for one task,
#: and tiles that are named in a filter; more are found by a join.
TILE_CELLS, MOST_SHELVES, BOXES, NAMED = 1 << 16, 1 << 12, 20_000, 5_000


@dataclass
class Stored:
    """Where a pyramid lies and how it is cut."""

    spark: SparkSession
    path: str
    shape: Shape
    peak: str
    least: bool
    tile_rank: int
    value: str
    version: int = 0

    @property
    def grid(self) -> list[int]:
        return self.shape.rank_sizes(self.tile_rank)

    def tile(self, coords: list[Column]) -> Column:
        """Row-major number of a rank-t cell."""
        return reduce(lambda a, b: a * b[1] + b[0], zip(coords, self.grid, strict=True), F.lit(0).cast("long")).cast("long")

    def shelf(self, tile: Column) -> Column:
        return F.floor(tile / (-(-prod(self.grid) // MOST_SHELVES))).cast("long")

    def low(self) -> DataFrame:
        """Ranks 0..t: shelf, tile, rank, x*, val, peak."""
        xs = ", ".join(f"{x} long" for x in self.shape.xs)
        return self.spark.read.schema(f"tile long, rank int, {xs}, val {self.value}, peak {self.shape.offset_type}, shelf long").parquet(f"{self.path}/low")

    def high(self) -> Pyramid:
        """Ranks t..height; the ranks below are left empty."""
        xs = ", ".join(f"{x} long" for x in self.shape.xs)
        table = self.spark.read.schema(f"rank int, {xs}, val {self.value}, peak {self.shape.offset_type}").parquet(f"{self.path}/high-{self.version}")
        ranks = [table.filter(F.col("rank") == (k if k >= self.tile_rank else -1)).drop("rank") for k in range(self.shape.height + 1)]
        return Pyramid(self.shape, ranks, self.peak, self.least)

    def pyramid(self) -> Pyramid:
        """All of it, for other engines."""
        low, high = self.low(), self.high()
        ranks = [low.filter(F.col("rank") == k).select(*self.shape.xs, "val", "peak") if k < self.tile_rank else high.ranks[k] for k in range(self.shape.height + 1)]
        return Pyramid(self.shape, ranks, self.peak, self.least)


def tile_rank_of(shape: Shape) -> int:
    """The highest rank whose cells' footprints are at most TILE_CELLS cells, or the lowest one that can be packed with those above."""
    sides = lambda k: prod(min(m, s) for m, s in zip(shape.span(k), shape.sizes, strict=True))
    return max(packed_from(shape), *(k for k in range(shape.height + 1) if sides(k) <= TILE_CELLS or k == 0))


def _with_tiles(rank: DataFrame, k: int, st: Stored) -> DataFrame:
    tile = st.tile([F.expr(f"x{i} div {m ** (st.tile_rank - k)}") for i, m in enumerate(st.shape.folds, 1)])
    return rank.select(tile.alias("tile"), F.lit(k).alias("rank"), *st.shape.xs, "val", "peak")


def _write_low(rows: DataFrame, st: Stored, mode: str) -> None:
    dealt = rows.withColumn("shelf", st.shelf(F.col("tile"))).repartition("shelf").sortWithinPartitions("shelf", "tile", "rank", *st.shape.xs)
    dealt.write.mode(mode).option("partitionOverwriteMode", "dynamic").partitionBy("shelf").parquet(f"{st.path}/low")


def _write_high(p: Pyramid, st: Stored) -> None:
    part = [p.ranks[k].select(F.lit(k).alias("rank"), *st.shape.xs, "val", "peak") for k in range(st.tile_rank, st.shape.height + 1)]
    reduce(lambda a, b: a.unionByName(b), part).coalesce(8).sortWithinPartitions("rank").write.mode("overwrite").parquet(f"{st.path}/high-{st.version}")
    meta = {"sizes": st.shape.sizes, "folds": st.shape.folds, "peak": st.peak, "least": st.least, "tile_rank": st.tile_rank, "value": st.value, "version": st.version}
    st.spark.createDataFrame([(json.dumps(meta),)], "meta string").coalesce(1).write.mode("overwrite").text(f"{st.path}/meta")


def store(p: Pyramid, path: str, tile_rank: int | None = None) -> Stored:
    """Write a pyramid by tile. A tile rank from which the ranks up cannot be packed is raised to one from which they can."""
    spark = p.ranks[0].sparkSession
    rank = tile_rank_of(p.shape) if tile_rank is None else max(min(tile_rank, p.shape.height), packed_from(p.shape))
    st = Stored(spark, path, p.shape, p.peak, p.least, rank, dict(p.ranks[0].dtypes)["val"])
    _write_low(reduce(lambda a, b: a.unionByName(b), [_with_tiles(p.ranks[k], k, st) for k in range(st.tile_rank + 1)]), st, "overwrite")
    _write_high(p, st)
    return st


def open_stored(spark: SparkSession, path: str) -> Stored:
    meta = json.loads(spark.read.text(f"{path}/meta").first()[0])
    return Stored(spark, path, Shape(tuple(meta["sizes"]), tuple(meta["folds"])), meta["peak"], meta["least"], meta["tile_rank"], meta["value"], meta["version"])


def _read_tiles(st: Stored, tiles: DataFrame) -> DataFrame:
    """Rows of the tiles: folders by shelf (at most MOST_SHELVES names), row groups by tile."""
    shelves = [r[0] for r in tiles.select(st.shelf(F.col("tile"))).distinct().collect()]
    rows = st.low().filter(F.col("shelf").isin(shelves))
    named = tiles.select("tile").limit(NAMED + 1).collect()
    return rows.filter(F.col("tile").isin([r[0] for r in named])) if len(named) <= NAMED else rows.join(tiles.select("tile"), "tile", "left_semi")


class Sparse:
    """A rank of a tile as a map from cells, for tiles with few records in many cells."""

    def __init__(self, at: tuple, values: np.ndarray, none: float, size: int):
        self.kept, self.none, self.size = dict(zip(zip(*(x.tolist() for x in at), strict=True), values.tolist(), strict=True)), none, size

    def __getitem__(self, cell: tuple):
        return self.kept.get(cell, self.none)

    @property
    def flat(self) -> list:
        """The values of a rank of one cell."""
        return list(self.kept.values()) or [self.none]


def _pack_tile(rows: pd.DataFrame, number: int, st_shape: Shape, grid: list[int], rank: int, least: bool) -> tuple[Packed, list[int]]:
    """The tile's ranks as arrays of a small cube, and where that begins."""
    cell = np.unravel_index(number, grid)
    origin = [int(c) * m for c, m in zip(cell, st_shape.span(rank), strict=True)]
    shape = Shape(tuple(min(m, s - o) for m, s, o in zip(st_shape.span(rank), st_shape.sizes, origin, strict=True)), st_shape.folds)
    values, peaks = [], []
    for k in range(shape.height + 1):
        own = rows[rows["rank"] == k]
        at = tuple(own[x].to_numpy(np.int64) - o // m for x, o, m in zip(st_shape.xs, origin, st_shape.span(k), strict=True))
        val = own["val"].astype(float).to_numpy() * (-1 if least else 1)
        place = own["peak"].fillna(-1).to_numpy(np.int64)
        known = place >= 0
        local = np.full(len(place), -1, np.int64)
        if known.any():
            spot = np.unravel_index(place[known], st_shape.sizes)
            local[known] = np.ravel_multi_index([x - o for x, o in zip(spot, origin, strict=True)], shape.sizes)
        if prod(shape.sizes) > TILE_CELLS:
            values.append(Sparse(at, val, float("nan"), shape.cells(k)))
            peaks.append(Sparse(at, local, -1, shape.cells(k)))
            continue
        v, p = np.full(shape.rank_sizes(k), np.nan), np.full(shape.rank_sizes(k), -1, np.int64)
        v[at] = val
        p[at] = local
        values.append(v)
        peaks.append(p)
    return Packed(shape, 0, values, peaks), origin


def open_boxes(queries: DataFrame, st: Stored) -> tuple[DataFrame, DataFrame]:
    """(answers so far, boxes left open with their tile) after the upper ranks."""
    d = st.shape.d
    upper = written(range_max_bestfirst(queries, st.high(), low=st.tile_rank).select("qid", "val", "peak", "probes", "open"))
    each = upper.select("qid", F.col("val").alias("best"), F.explode("open").alias("box"))
    bounds = each.select("qid", "best", *(F.col("box")[i].alias(c) for i, c in enumerate(B.columns(d))))
    return upper.drop("open"), bounds.withColumn("tile", st.tile([F.expr(f"lo{i} div {m}") for i, m in enumerate(st.shape.span(st.tile_rank), 1)]))


def range_max_stored(queries: DataFrame, st: Stored) -> DataFrame:
    """qid, val, peak, probes for every query (qid, lo*, hi*), reading only the tiles left open."""
    shape, d, rank = st.shape, st.shape.d, st.tile_rank
    if rank == 0:
        return range_max_bestfirst(queries, st.high()).select("qid", "val", "peak", "probes")
    prepare_workers(st.spark)
    upper, left = open_boxes(queries, st)
    left = written(left)
    tiles = written(left.groupBy("tile").agg((1 + F.floor(F.count(F.lit(1)) / BOXES)).cast("long").alias("parts")))
    rows = _read_tiles(st, tiles).drop("shelf").join(tiles, "tile")
    rows = rows.withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1))).drop("parts")
    asked = left.join(tiles, "tile").withColumn("part", F.pmod(F.xxhash64("qid"), F.col("parts"))).drop("parts")
    grid, least, sign, names = st.grid, st.least, -1.0 if st.least else 1.0, B.columns(d)

    def answer(key: tuple, boxes: pd.DataFrame, cells: pd.DataFrame) -> pd.DataFrame:
        out = []
        if len(boxes):
            packed, origin = _pack_tile(cells, int(key[0]), shape, grid, rank, least)
            for qid, best, *x in boxes[["qid", "best", *names]].itertuples(index=False):
                known = None if pd.isna(best) else float(best) * sign
                v, at, probes, *_ = search(packed, [a - o for a, o in zip(x[:d], origin)], [b - o for b, o in zip(x[d:], origin)], known=known)  # noqa: B905
                place = None
                if at is not None and at >= 0:
                    place = int(np.ravel_multi_index([int(c) + o for c, o in zip(np.unravel_index(at, packed.shape.sizes), origin)], shape.sizes))  # noqa: B905
                better = v is not None and (known is None or v > known)
                out.append((qid, v * sign if better else None, place if better else None, probes))
        return pd.DataFrame({"qid": pd.Series([r[0] for r in out], dtype="int64"), "val": pd.Series([r[1] for r in out], dtype="float64"), "peak": pd.Series([r[2] for r in out], dtype="Int64"), "probes": pd.Series([r[3] for r in out], dtype="int64")})

    found = asked.groupBy("tile", "part").cogroup(rows.groupBy("tile", "part")).applyInPandas(answer, "qid long, val double, peak long, probes long")
    every = upper.unionByName(found.withColumn("val", F.col("val").cast(st.value)))
    way = 1 if st.least else -1
    best = (F.min if st.least else F.max)(F.when(F.col("val").isNotNull(), F.struct("val", (F.col("peak") * way).alias("p")))).alias("b")
    return every.groupBy("qid").agg(best, F.sum("probes").alias("probes")).select("qid", F.col("b.val").alias("val"), (F.col("b.p") * way).alias("peak"), "probes")


def _remove(st: Stored, shelf: int) -> None:
    jvm = st.spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(f"{st.path}/low/shelf={shelf}")
    target.getFileSystem(st.spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def change_stored(st: Stored, mods: DataFrame, raises: bool = False) -> tuple[Stored, DataFrame]:
    """The store with cells raised, lowered, inserted or deleted (x*, new_val, optionally seq), and its touched tiles.

    With raises, a cell keeps the better of its value and the new one, so a batch may run twice.
    The upper ranks are a new version; shelves are replaced one by one, so readers wait for the call.
    """
    shape, xs, t = st.shape, st.shape.xs, st.tile_rank
    tile = st.tile([F.expr(f"x{i} div {m}") for i, m in enumerate(shape.span(t), 1)]).alias("tile")
    new = written(normalise(mods, shape).select(tile, *xs, F.col("new_val").cast(st.value).alias("new_val")))
    tiles = written(new.select("tile").distinct())
    if tiles.isEmpty():
        return st, tiles
    shelves = [r[0] for r in tiles.select(st.shelf(F.col("tile"))).distinct().collect()]
    there = st.low().filter(F.col("shelf").isin(shelves)).drop("shelf")
    mine = there.join(tiles, "tile", "left_semi").filter("rank = 0")
    both = mine.select("tile", *xs, "val").join(new.withColumn("hit", F.lit(True)), ["tile", *xs], "full")
    better = (F.least if st.least else F.greatest)("val", "new_val")
    cells = both.select(*xs, (better if raises else F.when(F.col("hit"), F.col("new_val")).otherwise(F.col("val"))).alias("val")).filter("val is not null")
    ranks = [with_peaks(cells, shape, st.peak)]
    for _ in range(t):
        ranks.append(fold(ranks[-1], shape, st.peak, st.least))
    fresh = written(reduce(lambda a, b: a.unionByName(b), [_with_tiles(r, k, st) for k, r in enumerate(ranks)]))
    kept = written(there.join(tiles, "tile", "left_anti").select(fresh.columns).unionByName(fresh))
    _write_low(kept, st, "overwrite")
    left = {r[0] for r in kept.select(st.shelf(F.col("tile"))).distinct().collect()}
    for shelf in set(shelves) - left:
        _remove(st, shelf)
    roots = st.high().ranks[t].withColumn("tile", st.tile([F.col(x) for x in xs])).join(tiles, "tile", "left_anti").drop("tile")
    upper = [roots.unionByName(fresh.filter(F.col("rank") == t).select(*xs, "val", "peak"))]
    for _ in range(t, shape.height):
        upper.append(fold(upper[-1], shape, st.peak, st.least))
    after = Stored(st.spark, st.path, shape, st.peak, st.least, t, st.value, st.version + 1)
    _write_high(Pyramid(shape, [upper[0]] * t + upper, st.peak, st.least), after)
    return after, tiles


def grow_stored(st: Stored, sizes: tuple[int, ...], path: str) -> Stored:
    """The store in a larger cube, written anew, as every peak's place and every tile's number moves."""
    return store(grow(st.pyramid(), sizes), path, st.tile_rank)
