"""Level-synchronous range-maximum search: all queries go down the pyramid together, a join a rank.

The frontier holds, for each query, its open boxes and one answer row. At each rank every open box
is covered by cells (one probe each). A cell settles its part if the part is the whole footprint
or holds the cell's peak; the query's best value rises; parts whose bound cannot beat it go. At
rank 0 every part is one cell, so nothing is left open after height joins: no driver loop depends
on data. A window over qid carries best values and counts, so no frontier is read twice.

Rank tables that may not be broadcast are not dealt out: the frontier above them is written, the
cells below the parts that are still open are picked from rank 0, and the ranks on the way down
are folded from those alone. Open parts meet no other cells, so answers and probes are the same.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from peakcube.functions import boxes as B
from peakcube.functions.shape import Shape
from peakcube.operators import pyramid
from peakcube.operators.pyramid import Pyramid, fold
from peakcube.sources.scratch import written

#: Rows of a query's trace: what happened below one rank.
TRACE = "array<struct<rank:int,expanded:long,probes:long,full:long,inside:long,pruned:long,open:long>>"


def _beats(a: Column, b: Column, least: bool) -> Column:
    """a is better than b; anything is better than null."""
    return b.isNull() | ((a < b) if least else (a > b))


def start(queries: DataFrame, shape: Shape) -> DataFrame:
    """The first frontier: an answer row (ans) and, unless empty, the clipped box, for each query."""
    d = shape.d
    rows = B.clip(queries.select("qid", *B.columns(d)), shape).withColumn("ans", F.explode(F.array(F.lit(True), F.lit(False))))
    return rows.filter(F.col("ans") | ~B.is_empty(d)).select("qid", "ans", *B.columns(d))


def below_open(cells: DataFrame, frontier: DataFrame, p: Pyramid, rank: int, records: bool = False) -> tuple[DataFrame, int]:
    """Cells below the rank cells that the frontier's boxes meet, written, and their number. records: cells are still to be made."""
    shape = p.shape
    names = [f"t{i}" for i in range(1, shape.d + 1)]
    met = B.cover(frontier.filter(~F.col("ans")).select(*B.columns(shape.d)), shape, rank)
    tiles = written(met.select(*(F.col(x).alias(t) for x, t in zip(shape.xs, names, strict=True))).distinct())
    few = tiles.count() <= pyramid.BROADCAST_CELLS
    placed = cells.withColumns({t: F.expr(f"{x} div {m}") for t, x, m in zip(names, shape.xs, shape.span(rank), strict=True)})
    found = placed.join(F.broadcast(tiles) if few else tiles, names, "left_semi").select(*shape.xs, "val", "peak")
    out = written(fold(found, shape, p.peak, p.least, 0) if records else found)
    return out, out.count()


def descend(frontier: DataFrame, p: Pyramid, top: int, *, prune: bool = True, use_peak: bool = True, known: bool = False, ties: bool = False, trace: bool = False, waits: bool = False) -> DataFrame:
    """From a frontier with best, spot, probes (on answer rows) down from rank top to 0.

    waits: a column begin tells at which rank each box is covered first; until then it is kept.

    known: best holds the final answers, so a part stays open just if its bound beats the answer
    (or, with ties, equals it): the set that best-first search opens.
    """
    shape, d, xs = p.shape, p.shape.d, p.shape.xs
    w = Window.partitionBy("qid")
    sign = 1 if p.least else -1
    best_of = F.min if p.least else F.max
    now, low, left, at = frontier, p.ranks[0], None, None
    for r in range(top, -1, -1):
        small = shape.cells(r) <= pyramid.BROADCAST_CELLS
        if not small and r < shape.height and (left is None or left > pyramid.BROADCAST_CELLS and at >= r + 2):
            now, at = written(now), r
            fresh = left is None and p.records is not None
            low, left = below_open(p.records if fresh else low, now, p, r + 1, fresh)
        if small or left is None:
            table = F.broadcast(p.ranks[r]) if small else p.straight(r)
        else:
            table = fold(low, shape, p.peak, p.least, r) if r else low
            table = F.broadcast(table) if left <= pyramid.BROADCAST_CELLS else table
        held = F.col("ans") | (F.col("begin") < r) if waits else F.col("ans")
        now = now.withColumn("held", held)
        kids = B.cover(now.withColumns({f"k_{c}": F.col(c) for c in B.columns(d)}) if waits else now, shape, r, F.col("held"))
        kids = kids.join(table.withColumnRenamed("val", "bound").withColumnRenamed("peak", "at"), xs, "left")
        child = ~F.col("held")
        full = child & B.is_full(shape, r)
        if r == 0:  # a part of rank 0 is one cell
            inside = F.lit(False)
        else:
            inside = child & ~full & F.col("bound").isNotNull() & B.contains_point(shape.coords(F.col("at")), d) if use_peak and p.peak != "none" else F.lit(False)
        settled = full | inside
        value = F.when(settled & F.col("bound").isNotNull(), F.struct(F.col("bound").alias("v"), (F.col("at") * sign).alias("s")))
        carried = F.when(F.col("ans") & F.col("best").isNotNull(), F.struct(F.col("best").alias("v"), (F.col("spot") * sign).alias("s")))
        kids = kids.withColumns({"full": full, "inside": inside, "top": best_of(F.coalesce(value, carried)).over(w)})
        last = F.max(F.when(F.col("ans"), F.col("best"))).over(w) if known else F.col("top.v")
        kids = kids.withColumn("limit", last)
        open_ = child & ~settled & F.col("bound").isNotNull()
        if prune or known:
            better = _beats(F.col("bound"), F.col("limit"), p.least)
            open_ = open_ & (better | (F.col("bound") == F.col("limit")) if known and ties else better)
        kids = kids.withColumn("open", open_)
        count = lambda c: F.sum(c.cast("long")).over(w)
        kids = kids.withColumn("probes", F.when(F.col("ans"), F.coalesce("probes", F.lit(0)) + count(child)))
        if trace:
            step = F.struct(F.lit(r).alias("rank"), F.size(F.collect_set(F.when(child, F.col("parent"))).over(w)).cast("long").alias("expanded"), count(child).alias("probes"), count(full).alias("full"), count(F.col("inside")).alias("inside"), count(child & ~F.col("full") & ~F.col("inside") & ~F.col("open")).alias("pruned"), count(F.col("open")).alias("open"))
            kids = kids.withColumn("steps", F.when(F.col("ans"), F.concat(F.col("steps"), F.array(step).cast(TRACE))))
        keep = {"best": F.col("best") if known else F.col("top.v"), "spot": F.col("spot") if known else F.col("top.s") * sign}
        kids = kids.filter(F.col("held") | F.col("open")).withColumns(keep)
        if waits:  # a box that waits keeps its bounds
            kids = kids.withColumns({c: F.when(F.col("held"), F.col(f"k_{c}")).otherwise(F.col(c)) for c in B.columns(d)})
        if trace:
            kids = kids.withColumn("parent", F.monotonically_increasing_id())
        now = kids.select("qid", "ans", *B.columns(d), "best", "spot", "probes", *(["parent", "steps"] if trace else []), *(["begin"] if waits else []))
    return now.filter("ans")


def _value_type(p: Pyramid) -> str:
    return dict(p.ranks[0].dtypes)["val"]


def range_max(queries: DataFrame, p: Pyramid, *, prune: bool = True, use_peak: bool = True, top_probe: bool = False, exact_peak: bool = False, trace: bool = False, begin: str = "top") -> DataFrame:
    """qid, val, peak, probes for every query (qid, lo*, hi*); null for boxes without cells.

    begin="tight" starts each box at the lowest rank that covers it with two cells a side.

    peak is where some maximum in the box sits; with exact_peak the smallest place of all.
    """
    p = p.lifted()
    shape, t = p.shape, _value_type(p)
    first = start(queries, shape).withColumns({"best": F.lit(None).cast(t), "spot": F.lit(None).cast(shape.offset_type), "probes": F.when(F.col("ans"), F.lit(0).cast("long"))})
    whole = B.both([(F.col(f"lo{i}") == 0) & (F.col(f"hi{i}") == s) for i, s in enumerate(shape.sizes, 1)])
    if all(s == 1 for s in shape.rank_sizes(shape.height)):
        top = F.broadcast(p.ranks[-1].select(F.col("val").alias("tv"), F.col("peak").alias("tp")))  # one row
        first = first.join(top, F.lit(True), "left")
        some = ~B.is_empty(shape.d)
        done = some & whole
        if top_probe:
            if use_peak and p.peak != "none":
                done = done | (some & B.contains_point(shape.coords(F.col("tp")), shape.d))
            probe = some
        else:
            probe = done
        first = first.withColumns({"best": F.when(F.col("ans") & done, F.col("tv")), "spot": F.when(F.col("ans") & done, F.col("tp")), "probes": F.when(F.col("ans"), F.col("probes") + F.coalesce(probe, F.lit(False)).cast("long"))})
        first = first.filter(F.col("ans") | ~F.coalesce(done, F.lit(False))).drop("tv", "tp")
        top_rank = shape.height - 1
    else:
        top_rank = shape.height
    if trace:
        first = first.withColumns({"parent": F.monotonically_increasing_id(), "steps": F.when(F.col("ans"), F.array().cast(TRACE))})
    if begin == "tight":
        fits = [B.both([F.expr(f"(hi{i} - 1) div {m} - lo{i} div {m}") <= 1 for i, m in enumerate(shape.span(r), 1)]) for r in range(top_rank)]
        first = first.withColumn("begin", F.coalesce(*(F.when(c, r) for r, c in enumerate(fits)), F.lit(top_rank)))
    out = descend(first, p, top_rank, prune=prune, use_peak=use_peak, trace=trace, waits=begin == "tight")
    out = out.select("qid", F.col("best").alias("val"), F.col("spot").alias("peak"), "probes", *(["steps"] if trace else []))
    return exact_peaks(queries, out, p) if exact_peak else out


def exact_peaks(queries: DataFrame, answers: DataFrame, p: Pyramid) -> DataFrame:
    """Answers with the smallest place in the box that holds the maximum: cells equal to an answer, in tiles that the box meets."""
    from peakcube.operators.baselines import tile_sides

    shape, d = p.shape, p.shape.d
    tiles = [f"t{i}" for i in range(1, d + 1)]
    cells = p.ranks[0].select("val", *shape.xs, F.col("peak").alias("place"))
    boxes = B.clip(queries.join(answers.select("qid", "val"), "qid"), shape).filter(~B.is_empty(d) & F.col("val").isNotNull())
    for i, t in enumerate(tile_sides(shape), 1):
        cells = cells.withColumn(f"t{i}", F.expr(f"x{i} div {t}"))
        boxes = boxes.withColumn(f"t{i}", F.explode(F.sequence(F.expr(f"lo{i} div {t}"), F.expr(f"(hi{i} - 1) div {t}"))))
    hits = boxes.join(cells, [*tiles, "val"]).filter(B.contains_point([F.col(x) for x in shape.xs], d))
    return answers.drop("peak").join(hits.groupBy("qid").agg(F.min("place").alias("peak")), "qid", "left").select("qid", "val", "peak", "probes")


def opened_set(queries: DataFrame, answers: DataFrame, p: Pyramid, ties: bool = False) -> DataFrame:
    """Probes and the trace by rank of best-first search, from the answers alone.

    For distinct values best-first opens exactly the parts whose bound beats the answer; with
    equal values that is the lower count and ties=True the upper.
    """
    p = p.lifted()
    shape = p.shape
    first = start(queries, shape).join(answers.select("qid", F.col("val").alias("best")), "qid", "left")
    whole = B.both([(F.col(f"lo{i}") == 0) & (F.col(f"hi{i}") == s) for i, s in enumerate(shape.sizes, 1)])
    one = all(s == 1 for s in shape.rank_sizes(shape.height))
    done = whole if one else F.lit(False)
    first = first.filter(F.col("ans") | ~done)
    first = first.withColumns({"spot": F.lit(None).cast(shape.offset_type), "probes": F.when(F.col("ans"), (done & ~B.is_empty(shape.d)).cast("long")), "parent": F.monotonically_increasing_id(), "steps": F.when(F.col("ans"), F.array().cast(TRACE))})
    out = descend(first, p, shape.height - (1 if one else 0), known=True, ties=ties, trace=True)
    return out.select("qid", F.col("best").alias("val"), "probes", "steps")


def range_min(queries: DataFrame, p: Pyramid, **options) -> DataFrame:
    """Range minimum over a pyramid built with least=True."""
    if not p.least:
        raise ValueError("range_min needs a pyramid of minima")
    return range_max(queries, p, **options)
