"""Measures over answers, traces, audits and pyramids, each a DataFrame."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from peakcube.functions import boxes as B
from peakcube.functions.model import partial_bound, storage_asymptote
from peakcube.functions.shape import Shape
from peakcube.operators.pyramid import Pyramid


def probe_report(results: DataFrame, **labels) -> DataFrame:
    """queries, mean, p50, p95 and max of the probes, with labels as leading columns."""
    c = F.col("probes")
    return results.agg(F.count(F.lit(1)).alias("queries"), F.round(F.avg(c), 6).alias("mean"), F.expr("percentile(probes, 0.5)").alias("p50"), F.expr("percentile(probes, 0.95)").alias("p95"), F.max(c).alias("max")).select(*(F.lit(v).alias(k) for k, v in labels.items()), "queries", "mean", "p50", "p95", "max")


def steps(traced: DataFrame) -> DataFrame:
    """The traces as rows: qid, rank, expanded, probes, full, inside, pruned, open."""
    return traced.select("qid", F.inline("steps"))


def probe_breakdown(traced: DataFrame) -> DataFrame:
    """Probes by rank and kind of outcome, with subtotals (rank or kind null)."""
    kinds = steps(traced).select("rank", F.expr("stack(4, 'full', full, 'inside', inside, 'pruned', pruned, 'open', open) as (kind, n)"))
    return kinds.rollup("rank", "kind").agg(F.sum("n").alias("probes"))


def fanout_report(traced: DataFrame, shape: Shape) -> DataFrame:
    """Children by opened box, against m**d and (m/2)**d, by rank."""
    m, d = shape.folds[0], shape.d
    by = steps(traced).filter("expanded > 0").groupBy("rank").agg(F.sum("expanded").alias("expanded"), F.sum("probes").alias("probes"))
    return by.select("rank", "expanded", "probes", F.round(F.col("probes") / F.col("expanded"), 6).alias("mean_children"), F.lit(m**d).cast("long").alias("most"), F.lit((m / 2) ** d).alias("typical"))


def survivor_report(traced: DataFrame) -> DataFrame:
    """Children left open for each opened box, by rank."""
    by = steps(traced).filter("expanded > 0").groupBy("rank").agg(F.sum("expanded").alias("expanded"), F.sum("open").alias("open"))
    return by.select("rank", "expanded", "open", F.round(F.col("open") / F.col("expanded"), 6).alias("k"))


def partial_counts(queries: DataFrame, shape: Shape, rank: int) -> DataFrame:
    """Children and partial children of each box at a rank, and the bound on them."""
    d = shape.d
    clipped = B.clip(queries.select("qid", *B.columns(d)), shape).filter(~B.is_empty(d))
    w = [F.expr(f"(hi{i} - 1) div {m} - lo{i} div {m} + 1") for i, m in enumerate(shape.span(rank), 1)]
    bound = clipped.select("qid", partial_bound(w).cast("long").alias("bound"))
    kids = B.cover(clipped, shape, rank)
    seen = kids.groupBy("qid").agg(F.count(F.lit(1)).alias("children"), F.sum((~B.is_full(shape, rank)).cast("long")).alias("partial"))
    return seen.join(bound, "qid")


def inside_report(queries: DataFrame, p: Pyramid) -> DataFrame:
    """Measured chance that a partial child's peak is inside its part: rank, partial children with cells, those inside, share."""
    shape, d, out = p.shape, p.shape.d, None
    boxes = B.clip(queries.select("qid", *B.columns(d)), shape).filter(~B.is_empty(d))
    for r in range(1, shape.height):
        kids = B.cover(boxes, shape, r).filter(~B.is_full(shape, r)).join(p.rank(r).select(*shape.xs, "peak"), shape.xs)
        part = kids.agg(F.lit(r).cast("int").alias("rank"), F.count(F.lit(1)).alias("partial"), F.count_if(B.contains_point(shape.coords(F.col("peak")), d)).alias("inside"))
        out = part if out is None else out.unionByName(part)
    return out.withColumn("share", F.round(F.col("inside") / F.col("partial"), 9))


def timing_report(runs: dict[str, DataFrame]) -> DataFrame:
    """Wall time, stages, rows and bytes read, and shuffle bytes written of running each DataFrame once."""
    import time

    spark = next(iter(runs.values())).sparkSession
    sc, jvm = spark.sparkContext, spark.sparkContext._jvm
    none, rows = jvm.java.util.ArrayList(), []
    for name, df in runs.items():
        group = f"timing-{name}-{time.time_ns()}"
        sc.setJobGroup(group, name)
        began = time.time()
        df.write.format("noop").mode("overwrite").save()
        took = time.time() - began
        sc._jsc.sc().listenerBus().waitUntilEmpty(30_000)
        stages = {s for j in sc.statusTracker().getJobIdsForGroup(group) for s in sc.statusTracker().getJobInfo(j).stageIds}
        found = [0] * 4
        every = sc._jsc.sc().statusStore().stageList(none, False, False, sc._gateway.new_array(jvm.double, 0), none)
        for i in range(every.size()):
            x = every.apply(i)
            if x.stageId() in stages:
                found = [a + b for a, b in zip(found, (1, x.inputRecords(), x.inputBytes(), x.shuffleWriteBytes()), strict=True)]
        rows.append((name, round(took, 3), *found))
    return spark.createDataFrame(rows, "name string, seconds double, stages long, rows_read long, bytes_read long, shuffle_bytes long")


def storage_report(p: Pyramid) -> DataFrame:
    """rank, cells stored, and in total the extra cells by cell of rank 0, exact and as for endless sides."""
    rows = p.table().groupBy("rank").agg(F.count(F.lit(1)).alias("stored"))
    m, d = p.shape.folds[0], p.shape.d
    total = rows.agg(F.sum(F.when(F.col("rank") > 0, F.col("stored"))).alias("extra"), F.sum(F.when(F.col("rank") == 0, F.col("stored"))).alias("cells"))
    return total.select(F.lit(d).cast("long").alias("d"), F.lit(m).cast("long").alias("m"), "cells", "extra", F.round(F.col("extra") / F.col("cells"), 9).alias("ratio"), F.round(F.lit(storage_asymptote(m, d)), 9).alias("asymptote"))


def convergence_report(report: DataFrame) -> DataFrame:
    """Growth of the mean probes from one cube size n to the next, by d and m."""
    w = Window.partitionBy("d", "m").orderBy("n")
    return report.withColumn("growth", F.round(F.col("mean") / F.lag("mean").over(w) - 1, 6))


def best_fold_report(report: DataFrame) -> DataFrame:
    """The fold factor with the fewest mean probes, by d and n."""
    w = Window.partitionBy("d", "n").orderBy("mean", "m")
    return report.withColumn("place", F.row_number().over(w)).filter("place = 1").select("d", "n", F.col("m").alias("best_m"), "mean")


def dimension_report(report: DataFrame) -> DataFrame:
    """Log of the growth of mean probes from one number of dimensions to the next."""
    w = Window.partitionBy("m").orderBy("d")
    return report.withColumn("log_growth", F.round(F.ln(F.col("mean") / F.lag("mean").over(w)), 6))


def verify(answers: DataFrame, naive: DataFrame) -> DataFrame:
    """Queries whose answers differ from brute force: empty if all is right."""
    both = answers.select("qid", F.col("val").alias("got")).join(naive.select("qid", F.col("val").alias("want")), "qid", "full")
    return both.filter(~F.col("got").eqNullSafe(F.col("want")))


def verify_sets(answers: DataFrame, naive: DataFrame) -> DataFrame:
    """Answers (qid, val) as multisets: missing, extra, and shared distinct ones."""
    got, want = answers.select("qid", "val"), naive.select("qid", "val")
    count = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    counts = count(want.exceptAll(got), "missing"), count(got.exceptAll(want), "extra"), count(got.intersect(want), "shared")
    return counts[0].join(F.broadcast(counts[1]), F.lit(True)).join(F.broadcast(counts[2]), F.lit(True))  # one row each


def rank_matrix(p: Pyramid, rank: int, across: int) -> DataFrame:
    """A 2-D rank table for display: a row for each x1, columns c0, c1, .. for the first values of x2."""
    wide = p.ranks[rank].groupBy("x1").pivot("x2", list(range(across))).agg(F.max("val"))
    return wide.select("x1", *(F.col(str(n)).alias(f"c{n}") for n in range(across)))
