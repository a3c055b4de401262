"""Keeping a pyramid up to date: raised, lowered, inserted and deleted cells, and growing dimensions.

mods: x1..xd, new_val (null deletes), and optionally seq (the last one of a cell counts). All cell
changes are made first; then each rank is swept once, upwards, and only cells whose value or peak
really changed go on. The changes of each rank are a written table, as the next rank's plan uses
them several times. Each rank is still scanned once to put its changes in place: these functions
give whole new rank tables and the counts of cells touched. stored.change_stored is the one whose
reads and writes follow the change.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from peakcube.functions.shape import Shape
from peakcube.operators.pyramid import Pyramid, build_pyramid, elect, fold, with_peaks
from peakcube.sources.scratch import written

AUDIT = "rank int, parents_read long, parents_changed long, siblings_read long"


def normalise(mods: DataFrame, shape: Shape) -> DataFrame:
    """One row a cell: its last modification by seq."""
    if "seq" not in mods.columns:
        return mods.select(*shape.xs, "new_val").dropDuplicates(shape.xs)
    last = F.max_by(F.struct("new_val"), "seq").alias("last")
    return mods.groupBy(*shape.xs).agg(last).select(*shape.xs, F.col("last.new_val").alias("new_val"))


def _parents(df: DataFrame, shape: Shape) -> list[Column]:
    return [F.expr(f"x{i} div {m}").alias(f"x{i}") for i, m in enumerate(shape.folds, 1)]


def _replace(old: DataFrame, changed: DataFrame, xs: list[str]) -> DataFrame:
    """old with changed cells (val null: gone) put in their places."""
    new = changed.filter("val is not null").select(*xs, "val", "peak")
    return old.join(changed.select(*xs), xs, "left_anti").unionByName(new)


def _differs() -> Column:
    return ~(F.col("val").eqNullSafe(F.col("old_val")) & F.col("peak").eqNullSafe(F.col("old_peak")))


def _cells(p: Pyramid, mods: DataFrame) -> DataFrame:
    """Changed cells of rank 0 with old and new values."""
    shape, kind = p.shape, dict(p.ranks[0].dtypes)["val"]
    new = normalise(mods, shape).withColumn("val", F.col("new_val").cast(kind)).drop("new_val")
    old = p.ranks[0].select(*shape.xs, F.col("val").alias("old_val"), F.col("peak").alias("old_peak"))
    place = shape.offset([F.col(x) for x in shape.xs])
    both = new.join(old, shape.xs, "left").withColumn("peak", F.when(F.col("val").isNotNull(), place))
    return written(both.filter(~F.col("val").eqNullSafe(F.col("old_val"))).select(*shape.xs, "val", "peak", "old_val", "old_peak"))


def _audit(rows: list[DataFrame], spark) -> DataFrame:
    return reduce(lambda a, b: a.unionByName(b), rows) if rows else spark.createDataFrame([], AUDIT)


def apply_raises(p: Pyramid, mods: DataFrame) -> tuple[Pyramid, DataFrame]:
    """Cells that rise (or are new): each parent on the way up is compared once, no sibling is read.

    Returns the new pyramid and, for each rank, parents read and changed. Modifications that do
    not raise their cell are left out.
    """
    shape, xs = p.shape, p.shape.xs
    up = (F.col("val") < F.col("old_val")) if p.least else (F.col("val") > F.col("old_val"))
    changed = _cells(p, mods).filter("val is not null").filter(F.col("old_val").isNull() | up)
    ranks, audit = [_replace(p.ranks[0], changed, xs)], []
    for k in range(shape.height):
        risen = changed.select(*_parents(changed, shape), "val", "peak").groupBy(*xs).agg(*elect(p.peak, p.least))
        old = p.ranks[k + 1].select(*xs, F.col("val").alias("old_val"), F.col("peak").alias("old_peak"))
        met = risen.join(old, xs, "left")
        better = (F.col("val") < F.col("old_val")) if p.least else (F.col("val") > F.col("old_val"))
        wins = F.col("old_val").isNull() | better
        if p.peak == "first":
            wins = wins | ((F.col("val") == F.col("old_val")) & (F.col("peak") < F.col("old_peak")))
        met = written(met.withColumn("wins", wins))
        audit.append(met.agg(F.lit(k + 1).cast("int").alias("rank"), F.count(F.lit(1)).alias("parents_read"), F.coalesce(F.sum(F.col("wins").cast("long")), F.lit(0)).alias("parents_changed"), F.lit(0).cast("long").alias("siblings_read")))
        changed = met.filter("wins").drop("wins")
        ranks.append(_replace(p.ranks[k + 1], changed, xs))
    return Pyramid(shape, ranks, p.peak, p.least), _audit(audit, mods.sparkSession)


def apply_lowers(p: Pyramid, mods: DataFrame) -> tuple[Pyramid, DataFrame]:
    """Cells that fall or go: a parent is elected anew among its children only if its peak was a fallen one's."""
    shape, xs = p.shape, p.shape.xs
    down = (F.col("val") > F.col("old_val")) if p.least else (F.col("val") < F.col("old_val"))
    changed = _cells(p, mods).filter(F.col("old_val").isNotNull() & (F.col("val").isNull() | down))
    ranks, audit = [_replace(p.ranks[0], changed, xs)], []
    for k in range(shape.height):
        fallen = changed.select(*_parents(changed, shape), F.col("old_peak").alias("was"))
        old = p.ranks[k + 1].select(*xs, F.col("val").alias("old_val"), F.col("peak").alias("old_peak"))
        met = fallen.groupBy(*xs).agg(F.collect_list("was").alias("was")).join(old, xs)  # at most m**d entries
        hit = F.array_contains("was", F.col("old_peak")) if p.peak != "none" else F.lit(True)
        met = written(met.withColumn("hit", hit).drop("was"))
        dirty = met.filter("hit").select(*xs, "old_val", "old_peak")
        kids = ranks[k].select(*_parents(ranks[k], shape), "val", "peak").join(dirty.select(*xs), xs, "left_semi")
        fresh = written(dirty.join(kids.groupBy(*xs).agg(*elect(p.peak, p.least), F.count(F.lit(1)).alias("kids")), xs, "left"))
        counts = met.agg(F.count(F.lit(1)).alias("parents_read"))
        done = fresh.agg(F.coalesce(F.sum(_differs().cast("long")), F.lit(0)).alias("parents_changed"), F.coalesce(F.sum("kids"), F.lit(0)).alias("siblings_read"))
        audit.append(counts.join(done).select(F.lit(k + 1).cast("int").alias("rank"), "parents_read", "parents_changed", "siblings_read"))  # one row each
        changed = fresh.filter(_differs()).select(*xs, "val", "peak", "old_val", "old_peak")
        ranks.append(_replace(p.ranks[k + 1], changed, xs))
    return Pyramid(shape, ranks, p.peak, p.least), _audit(audit, mods.sparkSession)


def apply_changes(p: Pyramid, mods: DataFrame) -> tuple[Pyramid, DataFrame]:
    """Any mixture of raised, lowered, new and deleted cells in one upward sweep."""
    shape, xs = p.shape, p.shape.xs
    changed = _cells(p, mods)
    ranks, audit = [_replace(p.ranks[0], changed, xs)], []
    for k in range(shape.height):
        dirty = changed.select(*_parents(changed, shape)).distinct()
        kids = ranks[k].select(*_parents(ranks[k], shape), "val", "peak").join(dirty, xs, "left_semi")
        fresh = kids.groupBy(*xs).agg(*elect(p.peak, p.least), F.count(F.lit(1)).alias("kids"))
        old = p.ranks[k + 1].select(*xs, F.col("val").alias("old_val"), F.col("peak").alias("old_peak"))
        met = written(dirty.join(fresh, xs, "left").join(old, xs, "left"))
        audit.append(met.agg(F.lit(k + 1).cast("int").alias("rank"), F.count(F.lit(1)).alias("parents_read"), F.coalesce(F.sum(_differs().cast("long")), F.lit(0)).alias("parents_changed"), F.coalesce(F.sum("kids"), F.lit(0)).alias("siblings_read")))
        changed = met.filter(_differs()).select(*xs, "val", "peak", "old_val", "old_peak")
        ranks.append(_replace(p.ranks[k + 1], changed, xs))
    return Pyramid(shape, ranks, p.peak, p.least), _audit(audit, mods.sparkSession)


def grow(p: Pyramid, sizes: tuple[int, ...]) -> Pyramid:
    """The pyramid in a larger cube. Peaks move to the new row-major places; new top ranks are folded."""
    new = Shape(tuple(max(a, b) for a, b in zip(p.shape.sizes, sizes, strict=True)), p.shape.folds)
    place = new.offset(p.shape.coords(F.col("peak"))) if p.peak != "none" else F.col("peak")
    ranks = [with_peaks(p.ranks[0], new, p.peak)] + [r.withColumn("peak", place) for r in p.ranks[1:]]
    while len(ranks) <= new.height:
        ranks.append(fold(ranks[-1], new, p.peak, p.least))
    return Pyramid(new, ranks, p.peak, p.least)


def rebuild(p: Pyramid, mods: DataFrame) -> Pyramid:
    """The pyramid of the modified cells from scratch, to check maintenance against."""
    cells = _replace(p.ranks[0], _cells(p, mods), p.shape.xs).select(*p.shape.xs, "val")
    return build_pyramid(cells, p.shape, p.peak, p.least)
