"""Extensions: the k largest cells of a box, maxima by group, moving boxes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from peakcube.functions import boxes as B
from peakcube.operators.pyramid import Pyramid


def topk_box(queries: DataFrame, p: Pyramid, k: int) -> DataFrame:
    """qid, n (1..k), val, peak: the k largest cells of each box, ties by place.

    A block that holds one of the k is opened further, as its second value is not known; a block
    whose bound is below the k-th best lower bound so far goes. Each covered block holds at least
    one cell of its bound's value only if its peak is inside, so those values are lower bounds.
    """
    shape, d = p.shape, p.shape.d
    now = B.clip(queries.select("qid", *B.columns(d)), shape).filter(~B.is_empty(d))
    w = Window.partitionBy("qid").orderBy(F.col("sure").desc_nulls_last(), "peak")
    for r in range(shape.height, -1, -1):
        kids = B.cover(now.select("qid", *B.columns(d)), shape, r).join(p.rank(r), shape.xs)
        sure = F.when(B.is_full(shape, r) | B.contains_point(shape.coords(F.col("peak")), d), F.col("val"))
        kids = kids.withColumn("sure", sure).withColumn("n", F.row_number().over(w))
        limit = F.max(F.when(F.col("n") == k, F.col("sure"))).over(Window.partitionBy("qid"))
        kids = kids.withColumn("limit", limit).filter(F.col("limit").isNull() | (F.col("val") >= F.col("limit")))
        now = kids.select("qid", *B.columns(d), "val", "peak")
    best = Window.partitionBy("qid").orderBy(F.col("val").desc(), "peak")
    return now.withColumn("n", F.row_number().over(best).cast("long")).filter(F.col("n") <= k).select("qid", "n", "val", "peak")


def moving_boxes(spark, shape, dim: int, width: int) -> DataFrame:
    """A box for each position of one dimension: the last width positions, all of the others."""
    df = spark.range(shape.sizes[dim - 1]).withColumnRenamed("id", "qid")
    cols = {}
    for i, s in enumerate(shape.sizes, 1):
        cols[f"lo{i}"] = F.greatest(F.col("qid") - (width - 1), F.lit(0)) if i == dim else F.lit(0).cast("long")
        cols[f"hi{i}"] = F.col("qid") + 1 if i == dim else F.lit(s).cast("long")
    return df.withColumns(cols)
