"""Experiment workloads: size, fold-factor and dimension sweeps, ablations, doubling boxes."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from peakcube.functions import boxes as B
from peakcube.functions.shape import Shape
from peakcube.operators import bestfirst, cost, levelwise
from peakcube.operators.pyramid import Pyramid, build_pyramid
from peakcube.workloads.catalog import orders_cube, pyramid

#: Names of the ablations and the search options that switch each idea off.
ABLATIONS = {
    "all": {},
    "no_peak": {"use_peak": False},
    "no_prune": {"prune": False},
    "no_peak_no_prune": {"use_peak": False, "prune": False},
    "fifo": {"order": "fifo"},
    "lifo": {"order": "lifo"},
    "random": {"order": "random", "seed": 7},
    "sorted": {"order": "sorted"},
    "partial_first": {"order": "partial_first"},
}


def _union(parts: list[DataFrame]) -> DataFrame:
    return reduce(lambda a, b: a.unionByName(b), parts)


def whole_side(keys: int, d: int) -> int:
    """The largest side whose d-dimensional cube the keys fill."""
    side = round(max(keys, 1) ** (1 / d))
    while side**d > max(keys, 1):
        side -= 1
    while (side + 1) ** d <= keys:
        side += 1
    return side


def whole_sides(keys: int, d: int, least: int) -> list[int]:
    """Sides doubling from least, and last the largest one that the keys fill."""
    last, sides = whole_side(keys, d), []
    while least < last:
        sides.append(least)
        least *= 2
    return [*sides, last]


def whole_dims(keys: int, side: int) -> list[int]:
    """Dimensions from 1 to the largest number whose cube of this side the keys fill."""
    dims = [1]
    while side ** (dims[-1] + 1) <= keys:
        dims.append(dims[-1] + 1)
    return dims


def sweep_point(spark: SparkSession, p: Pyramid, n: int, count: int) -> DataFrame:
    """d, n, m and the distribution of best-first probes over random boxes of one dense cube."""
    q = B.random_boxes(spark, count, p.shape)
    found = bestfirst.range_max_hybrid(q, p)  # best-first as far as the ranks can be packed
    return cost.probe_report(found, d=p.shape.d, n=n, m=p.shape.folds[0])


def fold_sweep(spark: SparkSession, sf_dir: str, d: int, sides: list[int], folds: list[int], count: int = 200) -> DataFrame:
    """Mean probes by cube size and fold factor; the fold factors of a side share its cells, and the broadcast of them."""
    parts = []
    for n in sides:
        p = pyramid(spark, sf_dir, orders_cube(d, n), folds[0])
        sent: dict = {}
        for m in folds:
            same = build_pyramid(p.ranks[0].select(*p.shape.xs, "val"), Shape(p.shape.sizes, (m,) * d))
            same.sent = sent if bestfirst.packed_from(same.shape) == 0 else {}
            parts.append(sweep_point(spark, same, n, count))
    return _union(parts)


def dim_sweep(spark: SparkSession, sf_dir: str, side: int, dims: list[int], m: int = 2, count: int = 200) -> DataFrame:
    """Mean probes by number of dimensions."""
    return _union([sweep_point(spark, pyramid(spark, sf_dir, orders_cube(d, side), m), side, count) for d in dims])


def ablation(p: Pyramid, queries: DataFrame) -> DataFrame:
    """method, qid, val, probes: the same answers with each idea switched off."""
    parts = []
    for name, options in ABLATIONS.items():
        rest = {k: v for k, v in options.items() if k != "prune"}
        found = bestfirst.range_max_bestfirst(queries, p, **options) if options.get("prune", True) else bestfirst.range_max_unpruned(queries, p, **rest)
        parts.append(found.select(F.lit(name).alias("method"), "qid", "val", "probes"))
    return _union(parts)


def doubling(boxes: DataFrame) -> DataFrame:
    """Cells of cubic boxes (d, side) and of those of twice the side, and their ratio, by number of dimensions."""
    sizes = boxes.select("d", F.expr("cast(power(side, d) as long)").alias("one"), F.expr("cast(power(2 * side, d) as long)").alias("two"))
    return sizes.groupBy("d").agg(F.count(F.lit(1)).alias("boxes"), F.sum("one").alias("cells"), F.sum("two").alias("doubled")).withColumn("ratio", F.expr("doubled div cells"))


def peak_boxes(p: Pyramid, count: int) -> DataFrame:
    """Boxes around the largest cell, growing with qid."""
    at = p.ranks[-1].select("peak")
    spark = at.sparkSession
    shape = p.shape
    rows = spark.range(count).withColumnRenamed("id", "qid").join(F.broadcast(at), F.lit(True))  # one row
    cols = {}
    for i, (c, s) in enumerate(zip(shape.coords(F.col("peak")), shape.sizes, strict=True), 1):
        cols |= {f"lo{i}": F.greatest(c - F.col("qid") % s, F.lit(0)), f"hi{i}": F.least(c + 1 + F.col("qid") % s, F.lit(s))}
    return rows.withColumns(cols).select("qid", *B.columns(shape.d))


def level_ratio(p: Pyramid, queries: DataFrame) -> DataFrame:
    """Probes of the level-wise engine and of best-first search, in total."""
    a = levelwise.range_max(queries, p).agg(F.sum("probes").alias("levelwise"))
    b = bestfirst.range_max_bestfirst(queries, p).agg(F.sum("probes").alias("bestfirst"))
    return a.join(b).withColumn("ratio", F.round(F.col("levelwise") / F.col("bestfirst"), 6))  # one row each


def real_cubes(spark: SparkSession, sf_dir: str, names: list[str], count: int) -> DataFrame:
    """cube, qid, val, probes of level-wise search on cubes of real tables."""
    from peakcube.workloads.catalog import CUBES

    parts = []
    for name in names:
        p = pyramid(spark, sf_dir, CUBES[name])
        parts.append(levelwise.range_max(B.random_boxes(spark, count, p.shape), p).select(F.lit(name).alias("cube"), "qid", "val", "probes"))
    return _union(parts)
