"""Every query of the engine by name, with its DuckDB oracle where SQL can express it."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from peakcube.functions import boxes as B
from peakcube.functions import model
from peakcube.operators import baselines, bestfirst, cost, levelwise, maintain, stored, timejoin, topk
from peakcube.operators.cells import build_cells, infer_shape, record_shape
from peakcube.operators.pyramid import build_pyramid, rank_shapes
from peakcube.plans import sqlapi
from peakcube.sources.scratch import folder
from peakcube.sources.tables import load_table
from peakcube.streaming.maintain import Maintained, session_max, timed, window_max
from peakcube.workloads import oracles as O
from peakcube.workloads import sweeps
from peakcube.workloads.catalog import CUBES, orders_cube, pyramid

Query = Callable[[SparkSession, str], DataFrame]
_QUERIES: dict[str, Query] = {}
_ORACLES: dict[str, str] = {}
#: Boxes in a registered search, and the seed of their generator.
COUNT = 200
#: Boxes of a point in the experiments over the whole table.
WHOLE = 100_000


def add(name: str, run: Query, sql: str | None = None) -> None:
    _QUERIES[name] = run
    if sql:
        _ORACLES[name] = sql


def boxes_of(spark: SparkSession, p, count: int = COUNT, seed: int = 1) -> DataFrame:
    return B.random_boxes(spark, count, p.shape, seed)


# Cells, shapes, pyramids

for _name, _c in CUBES.items():
    add(f"cells_{_name}", lambda s, d, c=_c: c.cells(s, d), f"WITH {_c.cells_sql()} SELECT * FROM cells")

for _agg in ("sum", "count", "avg", "min"):
    _m = "cast(round(value * 100) as bigint)"
    _spec = CUBES["user_day"]
    _cells = f"WITH base AS (SELECT {_spec.spec.dims[0].sql()} AS x1, {_spec.spec.dims[1].sql()} AS x2, {_m} AS val FROM events) SELECT x1, x2, CAST({_agg}(val) AS {'DOUBLE' if _agg == 'avg' else 'BIGINT'}) AS val FROM base WHERE val IS NOT NULL GROUP BY x1, x2"

    def _aggregated(s, d, agg=_agg):
        from dataclasses import replace

        c = CUBES["user_day"]
        return replace(c, spec=replace(c.spec, measure="cast(round(value * 100) as bigint)", agg=agg)).cells(s, d)

    add(f"cells_agg_{_agg}", _aggregated, _cells)

add("shapes", lambda s, d: rank_shapes(s, pyramid(s, d, CUBES["supp_month"]).shape).drop("cells"), f"WITH {CUBES['supp_month'].cells_sql()}, {O.ranks_cte(2, 2)} SELECT CAST(k AS INTEGER) AS rank, CAST(ceil(s1 / 2::DOUBLE ** k) AS BIGINT) AS s1, CAST(ceil(s2 / 2::DOUBLE ** k) AS BIGINT) AS s2 FROM ranks, sz")

for _name, _m in (("user_day", 2), ("supp_month", 3), ("parts", 2), ("segments", 2), ("emb", 4), ("sales", 4), ("docs", 2), ("conv", 2)):
    add(f"pyramid_{_name}_m{_m}", lambda s, d, n=_name, m=_m: pyramid(s, d, CUBES[n], m).table(), O.pyramid_sql(CUBES[_name], _m))
add("pyramid_tiled", lambda s, d: pyramid(s, d, CUBES["supp_month"], 2, tile_rank=3).table(), O.pyramid_sql(CUBES["supp_month"], 2))
add("pyramid_any_peak", lambda s, d: pyramid(s, d, CUBES["user_day"], 2, peak="any").table().drop("peak"), O.pyramid_sql(CUBES["user_day"], 2).replace("SELECT * FROM pyr", "SELECT * EXCLUDE (peak) FROM pyr"))
add("pyramid_values", lambda s, d: pyramid(s, d, CUBES["user_day"], 2, peak="none").table().drop("peak"), _ORACLES["pyramid_any_peak"])
add("fold_aniso", lambda s, d: pyramid(s, d, CUBES["supp_month"], (4, 2)).table(), O.pyramid_sql(CUBES["supp_month"], (4, 2)))
add("fold_partial", lambda s, d: pyramid(s, d, CUBES["supp_month_size"], (2, 1, 2)).table(), O.pyramid_sql(CUBES["supp_month_size"], (2, 1, 2)))


# Boxes against rank cells

def _cover(s, d):
    p = pyramid(s, d, CUBES["supp_month"])
    return B.cover(boxes_of(s, p), p.shape, 2)


_CLIPS = ", ".join(f"greatest(lo{i}, x{i} * 4) AS lo{i}, least(hi{i}, (x{i} + 1) * 4, s{i}) AS hi{i}" for i in (1, 2))
_COVER = f"WITH {CUBES['supp_month'].cells_sql()}, boxes AS ({O.random_boxes_sql(COUNT, 2)}), a AS (SELECT *, unnest(range(lo1 // 4, (hi1 - 1) // 4 + 1)) AS x1 FROM boxes), b AS (SELECT *, unnest(range(lo2 // 4, (hi2 - 1) // 4 + 1)) AS x2 FROM a), kids AS (SELECT qid, x1, x2, {_CLIPS}, s1, s2 FROM b, sz)"
_FULL = "(lo1 = x1 * 4 AND lo2 = x2 * 4 AND hi1 = least((x1 + 1) * 4, s1) AND hi2 = least((x2 + 1) * 4, s2))"
add("cover", _cover, f"{_COVER} SELECT * EXCLUDE (s1, s2) FROM kids")


def _classify(s, d):
    p = pyramid(s, d, CUBES["supp_month"])
    kids = B.cover(boxes_of(s, p), p.shape, 2)
    up = kids.withColumns({"x1": F.expr("x1 div 2"), "x2": F.expr("x2 div 2")})
    same = kids.select("qid", "x1", "x2", B.is_contained(p.shape, 2).alias("contained"), B.is_full(p.shape, 2).alias("full"), B.is_partial(p.shape, 2).alias("partial"))
    return same.unionByName(up.select("qid", "x1", "x2", B.is_contained(p.shape, 3).alias("contained"), B.is_full(p.shape, 3).alias("full"), B.is_partial(p.shape, 3).alias("partial")))


_FULL3 = _FULL.replace("x1", "(x1 // 2)").replace("x2", "(x2 // 2)").replace("* 4", "* 8")
add("classify", _classify, f"{_COVER} SELECT qid, x1, x2, true AS contained, {_FULL} AS \"full\", NOT {_FULL} AS partial FROM kids UNION ALL SELECT qid, x1 // 2, x2 // 2, true, {_FULL3}, NOT {_FULL3} FROM kids")


# Search engines

for _name in ("user_day", "supp_month", "supp_day", "sales", "supp_month_size", "emb", "docs", "conv", "segments", "parts", "supp_nation", "cust_day", "event_props", "pages_len", "terms4"):
    _sql = O.range_sql(CUBES[_name], COUNT)

    def _level(s, d, n=_name):
        p = pyramid(s, d, CUBES[n])
        return levelwise.range_max(boxes_of(s, p), p).select("qid", "val")

    add(f"rmax_level_{_name}", _level, _sql)

for _name in ("user_day", "supp_month", "emb"):

    def _best(s, d, n=_name):
        p = pyramid(s, d, CUBES[n])
        return bestfirst.range_max_hybrid(boxes_of(s, p), p).select("qid", "val")  # best-first as far as ranks can be packed

    def _hybrid(s, d, n=_name):
        p = pyramid(s, d, CUBES[n])
        return bestfirst.range_max_hybrid(boxes_of(s, p), p, cut=2).select("qid", "val")

    add(f"rmax_best_{_name}", _best, O.range_sql(CUBES[_name], COUNT))
    add(f"rmax_hybrid_{_name}", _hybrid, O.range_sql(CUBES[_name], COUNT))


def _searched(name: str, folds=2, **options) -> Query:
    def run(s, d):
        p = pyramid(s, d, CUBES[name], folds)
        return levelwise.range_max(boxes_of(s, p), p, **options).select("qid", "val")

    return run


def _stored(s, d, name: str, tile_rank: int):
    p = pyramid(s, d, CUBES[name])
    return stored.store(p, f"{folder(s)}/stored-{uuid.uuid4().hex}", tile_rank)


for _name, _t in (("user_day", 3), ("supp_month", 3), ("sales", 3)):

    def _tiled_search(s, d, n=_name, t=_t):
        st = _stored(s, d, n, t)
        return stored.range_max_stored(boxes_of(s, st), st).select("qid", "val")

    add(f"rmax_stored_{_name}", _tiled_search, O.range_sql(CUBES[_name], COUNT))

add("nopeak", _searched("supp_month", use_peak=False), O.range_sql(CUBES["supp_month"], COUNT))
add("noprune", _searched("supp_month", use_peak=False, prune=False), O.range_sql(CUBES["supp_month"], COUNT))
add("rmax_top_probe", _searched("user_day", top_probe=True), O.range_sql(CUBES["user_day"], COUNT))
add("rmax_tight", _searched("supp_month", begin="tight"), O.range_sql(CUBES["supp_month"], COUNT))
add("rmax_partial_folds", _searched("supp_month_size", (2, 1, 2)), O.range_sql(CUBES["supp_month_size"], COUNT))


def _exact(s, d):
    p = pyramid(s, d, CUBES["user_day"])
    return levelwise.range_max(boxes_of(s, p), p, exact_peak=True).select("qid", "val", "peak")


_SPOT = f"SELECT ans.qid, ans.val, CAST(min({O.place(2)}) AS BIGINT) AS peak FROM ans JOIN boxes USING (qid) CROSS JOIN sz LEFT JOIN cells ON cells.val = ans.val AND {O.in_box(2)} GROUP BY ans.qid, ans.val"
add("rmax_exactpeak", _exact, O.range_sql(CUBES["user_day"], COUNT, select=_SPOT))


def _least(s, d):
    p = pyramid(s, d, CUBES["emb"], least=True)
    return levelwise.range_min(boxes_of(s, p), p).select("qid", "val")


add("rmin_level", _least, O.range_sql(CUBES["emb"], COUNT, best="min"))


def _peak_boxes(s, d):
    p = pyramid(s, d, CUBES["supp_month"])
    return levelwise.range_max(sweeps.peak_boxes(p, 50), p, top_probe=True).select("qid", "val", "probes")


add("peak_boxes", _peak_boxes, f"WITH {CUBES['supp_month'].cells_sql()} SELECT qid, (SELECT max(val) FROM cells) AS val, CAST(1 AS BIGINT) AS probes FROM range(50) AS t(qid)")


# The flagship: the largest sale in a part range, a year and a supplier range

def _flagship(s: SparkSession, d: str) -> DataFrame:
    """One box over a table without a stored pyramid, which choose_engine gives to the scan."""
    cube = CUBES["sales"]
    rows = cube.load(s, d)
    shape = record_shape(rows, cube.spec)
    parts, days, supps = shape.sizes
    names = ["part", "day", "branch"]
    text = f"part BETWEEN {parts * 6 // 10} AND {parts * 63 // 100} AND day >= {days // 5} AND day <= {days * 35 // 100} AND (branch >= {supps * 45 // 100}) AND (branch <= {supps * 89 // 100})"
    if bestfirst.choose_engine(shape, 1, stored=False) == "direct":
        return sqlapi.range_max_direct(rows, cube.spec, *sqlapi.box_of(text, names, shape)).select(F.col("val").alias("top_sale"))
    return sqlapi.range_max_sql(pyramid(s, d, cube, 8), text, names).select(F.col("val").alias("top_sale"))


def _flagship_pyramid(s: SparkSession, d: str) -> DataFrame:
    """The same box by the pyramid; for one box the number of ranks, not of probes, sets the time: hence a fold factor of 8."""
    p = pyramid(s, d, CUBES["sales"], 8)
    parts, days, supps = p.shape.sizes
    text = f"part BETWEEN {parts * 6 // 10} AND {parts * 63 // 100} AND day BETWEEN {days // 5} AND {days * 35 // 100} AND branch BETWEEN {supps * 45 // 100} AND {supps * 89 // 100}"
    return sqlapi.range_max_sql(p, text, ["part", "day", "branch"]).select(F.col("val").alias("top_sale"))


add("sales_flagship", _flagship, f"WITH {CUBES['sales'].cells_sql()} SELECT max(val) AS top_sale FROM sz LEFT JOIN cells ON x1 BETWEEN s1 * 6 // 10 AND s1 * 63 // 100 AND x2 BETWEEN s2 // 5 AND s2 * 35 // 100 AND x3 BETWEEN s3 * 45 // 100 AND s3 * 89 // 100")

add("sales_flagship_pyramid", _flagship_pyramid, _ORACLES["sales_flagship"])


# Baselines

def _cents(s, d):
    cells = CUBES["supp_cents"].cells(s, d)
    return cells, infer_shape(cells)


_VOLUME = "CAST((hi1 - lo1) * (hi2 - lo2) AS BIGINT)"
_CENTS = CUBES["supp_cents"]


def _naive_max(s, d):
    cells = CUBES["user_day"].cells(s, d)
    shape = infer_shape(cells)
    return baselines.naive_range_max(B.random_boxes(s, COUNT, shape), cells, shape)


add("naive_max", _naive_max, O.range_sql(CUBES["user_day"], COUNT, select=f"SELECT qid, val, {_VOLUME} AS accesses FROM ans JOIN boxes USING (qid)"))


def _naive_sum(s, d):
    cells, shape = _cents(s, d)
    return baselines.naive_range_sum(B.random_boxes(s, COUNT, shape), cells, shape).withColumn("val", F.col("val").cast("long"))


_SUMS = O.range_sql(_CENTS, COUNT, best="sum", select="SELECT qid, CAST(coalesce(val, 0) AS BIGINT) AS val")
add("naive_sum", _naive_sum, f"{_SUMS}, {_VOLUME} AS accesses FROM ans JOIN boxes USING (qid)")

_PREFIX = f"WITH {_CENTS.cells_sql()}, g AS (SELECT a.x1, b.x2 FROM (SELECT unnest(range(0, s1)) AS x1 FROM sz) a, (SELECT unnest(range(0, s2)) AS x2 FROM sz) b), f AS (SELECT g.x1, g.x2, coalesce(val, 0) AS val FROM g LEFT JOIN cells USING (x1, x2)), r AS (SELECT x1, x2, sum(val) OVER (PARTITION BY x2 ORDER BY x1) AS val FROM f), p AS (SELECT x1, x2, CAST(sum(val) OVER (PARTITION BY x1 ORDER BY x2) AS BIGINT) AS pre FROM r)"
add("prefix_build", lambda s, d: baselines.build_prefix(*_cents(s, d)), f"{_PREFIX} SELECT * FROM p")


def _prefix_sum(s, d):
    cells, shape = _cents(s, d)
    return baselines.prefix_range_sum(B.random_boxes(s, COUNT, shape), baselines.build_prefix(cells, shape), shape)


_CORNERS = "CAST((1 + CAST(lo1 > 0 AS INTEGER)) * (1 + CAST(lo2 > 0 AS INTEGER)) AS BIGINT)"
add("prefix_sum", _prefix_sum, f"{_SUMS}, {_CORNERS} AS accesses FROM ans JOIN boxes USING (qid)")


def _deltas(s, shape):
    """40 modifications of sums by formula."""
    return s.range(40).select(*((F.col("id") * (17 + 2 * i) % n).alias(f"x{i}") for i, n in enumerate(shape.sizes, 1)), (F.col("id") * 1000 - 7000).alias("delta"))


_DELTAS = ", ".join(f"id * {17 + 2 * i} % s{i} AS x{i}" for i in (1, 2))
_CHANGED = f"mods AS (SELECT {_DELTAS}, id * 1000 - 7000 AS delta FROM range(40) AS t(id), sz)"
_PREFIX_NEW = _PREFIX.replace("coalesce(val, 0) AS val FROM g LEFT JOIN cells USING (x1, x2)", "coalesce(val, 0) + coalesce(delta, 0) AS val FROM g LEFT JOIN cells USING (x1, x2) LEFT JOIN (SELECT x1, x2, sum(delta) AS delta FROM mods GROUP BY x1, x2) USING (x1, x2)").replace(", g AS", f", {_CHANGED}, g AS", 1)


def _prefix_update(s, d):
    cells, shape = _cents(s, d)
    return baselines.prefix_update(baselines.build_prefix(cells, shape), _deltas(s, shape), shape)[0].withColumn("pre", F.col("pre").cast("long"))


add("prefix_update", _prefix_update, f"{_PREFIX_NEW} SELECT * FROM p")


def _prefix_cost(s, d):
    cells, shape = _cents(s, d)
    return baselines.prefix_update(baselines.build_prefix(cells, shape), _deltas(s, shape), shape)[1]


add("prefix_update_cells", _prefix_cost, f"WITH {_CENTS.cells_sql()}, {_CHANGED} SELECT x1, x2, CAST((s1 - x1) * (s2 - x2) AS BIGINT) AS cells FROM mods, sz")


def _origin(s, d):
    cells, shape = _cents(s, d)
    one = s.createDataFrame([(0, 0, 5)], "x1 long, x2 long, delta long")
    return baselines.prefix_update(baselines.build_prefix(cells, shape), one, shape)[1]


add("origin_update", _origin, f"WITH {_CENTS.cells_sql()} SELECT CAST(0 AS BIGINT) AS x1, CAST(0 AS BIGINT) AS x2, CAST(s1 * s2 AS BIGINT) AS cells FROM sz")


def _four(s, d):
    cells, shape = _cents(s, d)
    return baselines.prefix_range_sum(B.inclusive(s, [(2, 6), (4, 9)]), baselines.build_prefix(cells, shape), shape).drop("qid")


add("four_corner", _four, f"WITH {_CENTS.cells_sql()} SELECT CAST(coalesce(sum(val), 0) AS BIGINT) AS val, CAST(4 AS BIGINT) AS accesses FROM cells WHERE x1 BETWEEN 2 AND 6 AND x2 BETWEEN 4 AND 9")

for _name, _levels in (("relprefix", 2), ("hierprefix", 3)):

    def _digit_sum(s, d, levels=_levels):
        cells, shape = _cents(s, d)
        g = baselines.Digits.uniform(shape, levels)
        return baselines.digits_range_sum(B.random_boxes(s, COUNT, shape), baselines.build_digits(cells, g), g)

    def _digit_update(s, d, levels=_levels):
        cells, shape = _cents(s, d)
        g = baselines.Digits.uniform(shape, levels)
        new = baselines.digits_update(baselines.build_digits(cells, g), _deltas(s, shape), g)[0]
        return baselines.digits_range_sum(B.random_boxes(s, COUNT, shape), new, g).withColumn("val", F.col("val").cast("long"))

    _looks = f"CAST({_CORNERS} * {_levels**2} AS BIGINT)"
    add(f"{_name}_sum", _digit_sum, f"{_SUMS}, {_looks} AS accesses FROM ans JOIN boxes USING (qid)")
    _new = _CENTS.cells_sql().replace("cells AS (", "cells0 AS (").replace("FROM cells)", "FROM cells0)")
    add(f"{_name}_update", _digit_update, f"WITH {_new}, {_CHANGED}, cells AS (SELECT x1, x2, sum(val) AS val FROM (SELECT x1, x2, val FROM cells0 UNION ALL SELECT x1, x2, delta FROM mods) GROUP BY x1, x2), boxes AS ({O.random_boxes_sql(COUNT, 2)}), {O.answers_cte(2, 'sum')} SELECT qid, CAST(coalesce(val, 0) AS BIGINT) AS val, {_looks} AS accesses FROM ans JOIN boxes USING (qid)")


def _anchored(s, d):
    cells = CUBES["user_day"].cells(s, d)
    shape = infer_shape(cells)
    q = B.random_boxes(s, COUNT, shape).withColumns({c: F.lit(0).cast("long") for c in B.los(2)})
    return baselines.prefix_max_anchored(q, baselines.build_prefix_max(cells, shape), shape)


add("prefixmax_anchored", _anchored, f"WITH {CUBES['user_day'].cells_sql()}, boxes AS (SELECT qid, 0 AS lo1, 0 AS lo2, hi1, hi2 FROM ({O.random_boxes_sql(COUNT, 2)})), {O.answers_cte(2)} SELECT qid, val, CAST(1 AS BIGINT) AS accesses FROM ans")


def _sum_pyramid(s, d):
    cells, shape = _cents(s, d)
    return baselines.range_sum_pyramid(B.random_boxes(s, COUNT, shape), baselines.build_sum_pyramid(cells, shape)).select("qid", "val")


add("pyr_sum", _sum_pyramid, f"{_SUMS} FROM ans")


# Maintenance

def _mods(cells: DataFrame, every: int, factor: float, drop: int = 0) -> DataFrame:
    """Every so many-th cell times factor, and with drop some deleted, by a formula on the coordinates."""
    h = (F.col("x1") * 31 + F.col("x2") * 17) % every
    val = F.when((F.col("x1") + F.col("x2")) % drop == 0, None).otherwise(F.col("val") * factor) if drop else F.col("val") * factor
    return cells.filter(h == 0).select("x1", "x2", val.alias("new_val"))


def _maintained(apply, every: int, factor: float, drop: int = 0) -> Query:
    def run(s, d):
        p = pyramid(s, d, CUBES["user_day"])
        return apply(p, _mods(p.ranks[0], every, factor, drop))[0].table()

    return run


def _rebuilt_sql(every: int, factor: float, drop: int = 0) -> str:
    c = CUBES["user_day"].cells_sql().replace("cells AS (", "cells0 AS (").replace("FROM cells)", "FROM cells0)")
    hit = f"(x1 * 31 + x2 * 17) % {every} = 0"
    gone = f"WHERE NOT ({hit} AND (x1 + x2) % {drop} = 0)" if drop else ""
    return f"WITH {c}, cells AS (SELECT x1, x2, CASE WHEN {hit} THEN val * {factor}::DOUBLE ELSE val END AS val FROM cells0 {gone}), {O.ranks_cte(2, 2)}, {O.pyramid_cte(2, 2)} SELECT * FROM pyr"


add("raise", _maintained(maintain.apply_raises, 7, 3.0), _rebuilt_sql(7, 3.0))
add("lower", _maintained(maintain.apply_lowers, 5, 0.25), _rebuilt_sql(5, 0.25))
add("lower_delete", _maintained(maintain.apply_lowers, 5, 0.25, 2), _rebuilt_sql(5, 0.25, 2))
add("mixed", _maintained(maintain.apply_changes, 6, 1.5, 3), _rebuilt_sql(6, 1.5, 3))


def _mixed_stored(s, d):
    st = _stored(s, d, "user_day", 3)
    mods = _mods(pyramid(s, d, CUBES["user_day"]).ranks[0], 6, 1.5, 3)
    return stored.change_stored(st, mods)[0].pyramid().table()


add("mixed_stored", _mixed_stored, _ORACLES["mixed"])


def _audit(apply, every: int, factor: float) -> Query:
    def run(s, d):
        p = pyramid(s, d, CUBES["user_day"])
        return apply(p, _mods(p.ranks[0], every, factor))[1]

    return run


def _audit_sql(every: int, factor: float, lowers: bool) -> str:
    """Parents read are those of changed cells; a lowered child's parent elects anew if its peak was the child's."""
    after = _rebuilt_sql(every, factor).removeprefix("WITH ").removesuffix(" SELECT * FROM pyr")
    before = O.pyramid_cte(2, 2, cells="cells0", name="old")
    diff = "diff AS (SELECT n.rank, n.x1, n.x2, o.peak AS was FROM pyr n JOIN old o USING (rank, x1, x2) WHERE n.val <> o.val OR n.peak <> o.peak)"
    reads = "reads AS (SELECT rank + 1 AS k, count(DISTINCT (x1 // 2, x2 // 2)) AS n FROM diff GROUP BY 1), changes AS (SELECT rank AS k, count(*) AS n FROM diff GROUP BY 1)"
    hit = "hit AS (SELECT DISTINCT o.rank, o.x1, o.x2 FROM diff JOIN old o ON o.rank = diff.rank + 1 AND o.x1 = diff.x1 // 2 AND o.x2 = diff.x2 // 2 AND o.peak = diff.was)"
    kids = f"kids AS (SELECT hit.rank AS k, count(*) AS n FROM hit JOIN pyr n ON n.rank = hit.rank - 1 AND n.x1 // 2 = hit.x1 AND n.x2 // 2 = hit.x2 WHERE {str(lowers).lower()} GROUP BY 1)"
    return f"WITH {after}, {before}, {diff}, {reads}, {hit}, {kids} SELECT CAST(ranks.k AS INTEGER) AS rank, coalesce(reads.n, 0) AS parents_read, coalesce(changes.n, 0) AS parents_changed, coalesce(kids.n, 0) AS siblings_read FROM ranks LEFT JOIN reads USING (k) LEFT JOIN changes USING (k) LEFT JOIN kids USING (k) WHERE ranks.k > 0"


add("raise_audit", _audit(maintain.apply_raises, 7, 3.0), _audit_sql(7, 3.0, False))
add("lower_audit", _audit(maintain.apply_lowers, 5, 0.25), _audit_sql(5, 0.25, True))


def _raise_chain(s, d):
    """Three raises of ordinary cells, each above the largest of all: the worst case, every rank changes each time."""
    p, audits = pyramid(s, d, CUBES["supp_month"]), []
    for step in range(3):
        top = p.ranks[-1].select((F.col("val") + 1).alias("new_val"))  # one row
        spot = p.ranks[0].orderBy(*(F.col(x) * (-1) ** step for x in p.shape.xs)).limit(1).select(*p.shape.xs)
        p, audit = maintain.apply_raises(p, spot.join(F.broadcast(top), F.lit(True)))
        audits.append(audit.select(F.lit(step).alias("step"), "rank", "parents_read", "parents_changed"))
    return sweeps._union(audits)


add("raise_chain", _raise_chain, f"WITH {CUBES['supp_month'].cells_sql()}, {O.ranks_cte(2, 2)} SELECT CAST(step AS INTEGER) AS step, CAST(k AS INTEGER) AS rank, CAST(1 AS BIGINT) AS parents_read, CAST(1 AS BIGINT) AS parents_changed FROM ranks, range(3) AS t(step) WHERE k > 0")


def _replay(s, d):
    """Events in the order of time, in three batches: the pyramid of the first one follows the others."""
    cube = CUBES["user_day"]
    rows = timed(cube.load(s, d))
    cut = rows.select(F.unix_timestamp("ts").alias("t")).agg(F.expr("percentile_approx(t, array(0.4, 0.7))").alias("c")).first()["c"]
    part = F.when(F.unix_timestamp("ts") < cut[0], 0).when(F.unix_timestamp("ts") < cut[1], 1).otherwise(2)
    batches = [rows.filter(part == i) for i in range(3)]
    cells = build_cells(batches[0], cube.spec)
    kept = Maintained(build_pyramid(cells, infer_shape(cells, 2)), cube.spec, f"{folder(s)}/replay-{uuid.uuid4().hex}")
    for epoch, batch in enumerate(batches[1:]):
        kept.apply(batch, epoch)
    return kept.pyramid.table()


add("stream_replay", _replay, O.pyramid_sql(CUBES["user_day"], 2))


def _changed_sql(every: int, factor: float) -> str:
    """Ranks' cells that differ between the pyramids before and after."""
    after = _rebuilt_sql(every, factor).removeprefix("WITH ").removesuffix(" SELECT * FROM pyr")
    before = O.pyramid_cte(2, 2, cells="cells0", name="old")
    return f"WITH {after}, {before} SELECT n.rank, count(*) FILTER (n.val <> o.val OR n.peak <> o.peak) AS parents_changed FROM pyr n JOIN old o USING (rank, x1, x2) WHERE n.rank > 0 GROUP BY n.rank"


add("mixed_audit", lambda s, d: _audit(maintain.apply_changes, 6, 1.5)(s, d).select("rank", "parents_changed"), _changed_sql(6, 1.5))


def _peak_removal(s, d):
    """The largest cell falls to 0: the worst case, every rank elects anew."""
    p = pyramid(s, d, CUBES["supp_month"])
    top = p.ranks[-1].select(*(c.alias(x) for c, x in zip(p.shape.coords(F.col("peak")), p.shape.xs, strict=True)), F.lit(0.0).alias("new_val"))
    return maintain.apply_lowers(p, top)[1].select("rank", "parents_changed")


add("peak_removal", _peak_removal, f"WITH {CUBES['supp_month'].cells_sql()}, {O.ranks_cte(2, 2)} SELECT CAST(k AS INTEGER) AS rank, CAST(1 AS BIGINT) AS parents_changed FROM ranks WHERE k > 0")


def _grow(s, d):
    p = pyramid(s, d, CUBES["user_day"])
    return maintain.grow(p, (p.shape.sizes[0], 300)).table()


_GROWN = O.pyramid_sql(CUBES["user_day"], 2).replace("max(x2) + 1 AS s2", "300 AS s2")
add("grow", _grow, _GROWN)


# Costs

def _opened(s, d):
    p = pyramid(s, d, CUBES["supp_month"])
    q = boxes_of(s, p)
    return p, levelwise.opened_set(q, levelwise.range_max(q, p), p)


_SM = CUBES["supp_month"]
add("probes_set", lambda s, d: _opened(s, d)[1].select("qid", "probes"), O.probes_sql(_SM, 2, COUNT, "SELECT qid, probes FROM probed"))
_REPORT = "SELECT {labels} count(*) AS queries, round(avg(probes), 6) AS mean, quantile_cont(probes, 0.5) AS p50, quantile_cont(probes, 0.95) AS p95, max(probes) AS max FROM probed"
add("probe_report", lambda s, d: cost.probe_report(_opened(s, d)[1]), O.probes_sql(_SM, 2, COUNT, _REPORT.format(labels="")))


def _best_probes(s, d):
    p = pyramid(s, d, CUBES["supp_month"])
    return bestfirst.range_max_bestfirst(boxes_of(s, p), p, ties=False).select("qid", "probes")  # SQL leaves out boxes that equal the answer


add("probes_best", _best_probes, _ORACLES["probes_set"])
_BY_RANK = "SELECT CAST(r - 1 AS INTEGER) AS rank, count(*) AS expanded, CAST(sum(kids) AS BIGINT) AS probes, round(sum(kids) / count(*), 6) AS mean_children, CAST(4 AS BIGINT) AS most, 1.0::DOUBLE AS typical FROM opened GROUP BY r"


def _fanout(s, d):
    p, traced = _opened(s, d)
    return cost.fanout_report(traced, p.shape)


add("fanout", _fanout, O.probes_sql(_SM, 2, COUNT, _BY_RANK))
add("survivors", lambda s, d: cost.survivor_report(_opened(s, d)[1]), O.probes_sql(_SM, 2, COUNT, "SELECT CAST(a.r - 1 AS INTEGER) AS rank, a.n AS expanded, coalesce(b.n, 0) AS open, round(coalesce(b.n, 0) / a.n, 6) AS k FROM (SELECT r, count(*) AS n FROM opened GROUP BY r) a LEFT JOIN (SELECT r, count(*) AS n FROM opened GROUP BY r) b ON b.r = a.r - 1"))


def _breakdown_sql() -> str:
    """Children of opened boxes by rank and outcome, absent cells among them, with subtotals."""
    cells = "a AS (SELECT qid, r - 1 AS k, lo1, lo2, hi1, hi2, CAST(2::DOUBLE ** (r - 1) AS BIGINT) AS w FROM opened), b AS (SELECT *, unnest(range(lo1 // w, (hi1 - 1) // w + 1)) AS x1 FROM a), c AS (SELECT *, unnest(range(lo2 // w, (hi2 - 1) // w + 1)) AS x2 FROM b)"
    cut = "e AS (SELECT qid, k, x1, x2, greatest(lo1, x1 * w) AS lo1, greatest(lo2, x2 * w) AS lo2, least(hi1, (x1 + 1) * w, s1) AS hi1, least(hi2, (x2 + 1) * w, s2) AS hi2, w, s1, s2 FROM c, sz)"
    full = "(e.lo1 = e.x1 * w AND e.lo2 = e.x2 * w AND e.hi1 = least((e.x1 + 1) * w, s1) AND e.hi2 = least((e.x2 + 1) * w, s2))"
    inside = "(peak // s2 >= e.lo1 AND peak // s2 < e.hi1 AND peak % s2 >= e.lo2 AND peak % s2 < e.hi2)"
    kind = f"f AS (SELECT e.k, CASE WHEN {full} THEN 'full' WHEN pyr.val IS NOT NULL AND {inside} THEN 'inside' WHEN pyr.val > ans.val THEN 'open' ELSE 'pruned' END AS kind FROM e JOIN ans USING (qid) LEFT JOIN pyr ON pyr.rank = e.k AND pyr.x1 = e.x1 AND pyr.x2 = e.x2)"
    every = "g AS (SELECT CAST(ranks.k AS INTEGER) AS rank, t.kind, count(f.k) AS n FROM ranks CROSS JOIN (VALUES ('full'), ('inside'), ('pruned'), ('open')) t(kind) LEFT JOIN f ON f.k = ranks.k AND f.kind = t.kind WHERE ranks.k < (SELECT max(k) FROM ranks) GROUP BY 1, 2)"
    return O.probes_sql(_SM, 2, COUNT, "").rstrip() + f", {cells}, {cut}, {kind}, {every} SELECT rank, kind, CAST(sum(n) AS BIGINT) AS probes FROM g GROUP BY ROLLUP (rank, kind)"


add("probe_breakdown", lambda s, d: cost.probe_breakdown(_opened(s, d)[1]), _breakdown_sql())


def _inside_measured(s, d):
    p = pyramid(s, d, CUBES["supp_month"])
    return cost.inside_report(boxes_of(s, p), p)


def _inside_measured_sql() -> str:
    kids = "a AS (SELECT qid, k, lo1, lo2, hi1, hi2, CAST(2::DOUBLE ** k AS BIGINT) AS w FROM boxes, ranks WHERE k > 0 AND k < (SELECT max(k) FROM ranks)), b AS (SELECT *, unnest(range(lo1 // w, (hi1 - 1) // w + 1)) AS x1 FROM a), c AS (SELECT *, unnest(range(lo2 // w, (hi2 - 1) // w + 1)) AS x2 FROM b)"
    cut = "e AS (SELECT k, x1, x2, greatest(lo1, x1 * w) AS lo1, greatest(lo2, x2 * w) AS lo2, least(hi1, (x1 + 1) * w, s1) AS hi1, least(hi2, (x2 + 1) * w, s2) AS hi2, w, s1, s2 FROM c, sz)"
    whole = "(e.lo1 = e.x1 * w AND e.lo2 = e.x2 * w AND e.hi1 = least((e.x1 + 1) * w, s1) AND e.hi2 = least((e.x2 + 1) * w, s2))"
    found = f"SELECT CAST(e.k AS INTEGER) AS rank, count(*) AS partial, count(*) FILTER (peak // s2 >= e.lo1 AND peak // s2 < e.hi1 AND peak % s2 >= e.lo2 AND peak % s2 < e.hi2) AS inside FROM e JOIN pyr ON pyr.rank = e.k AND pyr.x1 = e.x1 AND pyr.x2 = e.x2 WHERE NOT {whole} GROUP BY 1"
    return f"WITH {_SM.cells_sql()}, boxes AS ({O.random_boxes_sql(COUNT, 2)}), {O.ranks_cte(2, 2)}, {O.pyramid_cte(2, 2)}, {kids}, {cut} SELECT *, round(inside / partial, 9) AS share FROM ({found})"


add("inside_measured", _inside_measured, _inside_measured_sql())


def _timing(s, d):
    p = pyramid(s, d, CUBES["supp_month"])
    q = boxes_of(s, p)
    return cost.timing_report({"build": p.table(), "levelwise": levelwise.range_max(q, p), "bestfirst": bestfirst.range_max_bestfirst(q, p), "naive": baselines.naive_range_max(q, p.ranks[0], p.shape)})


add("timing", _timing)


def _partials(s, d):
    p = pyramid(s, d, CUBES["supp_month"])
    return cost.partial_counts(boxes_of(s, p), p.shape, 2)


_W = "((hi1 - 1) // 4 - lo1 // 4 + 1)", "((hi2 - 1) // 4 - lo2 // 4 + 1)"
add("partial_bound", _partials, f"{_COVER} SELECT qid, count(*) AS children, CAST(sum(CAST(NOT {_FULL} AS INTEGER)) AS BIGINT) AS partial, any_value(bound) AS bound FROM kids JOIN (SELECT qid, CAST({_W[0]} * {_W[1]} - greatest({_W[0]} - 2, 0) * greatest({_W[1]} - 2, 0) AS BIGINT) AS bound FROM boxes) USING (qid) GROUP BY qid")


# Models at the parameters that lines have: the fold factor is 1 + the line number, dimensions and ranks follow from the quantity.

_LINES = {"m": "l_linenumber + 1", "d": "CAST(floor(l_quantity) AS BIGINT) % 4 + 1", "r": "CAST(floor(l_quantity) AS BIGINT) % 3 + 1"}


def _parameters(s, d, *names: str) -> DataFrame:
    """Each combination of parameters and its number of lines."""
    rows = load_table(s, d, "lineitem").select(*(F.expr(_LINES[n]).cast("long").alias(n) for n in names))
    return rows.filter(" AND ".join(f"{n} IS NOT NULL" for n in names)).groupBy(*names).agg(F.count(F.lit(1)).alias("n"))


def _parameters_sql(*names: str) -> str:
    columns = ", ".join(f"CAST({_LINES[n]} AS BIGINT) AS {n}" for n in names)
    return f"par AS (SELECT {', '.join(names)}, count(*) AS n FROM (SELECT {columns} FROM lineitem) WHERE {' AND '.join(f'{n} IS NOT NULL' for n in names)} GROUP BY ALL)"


def _inside(s, d):
    p = "(power(m - 1, d) - power(m - 2, d)) / (power(m, d) - power(m - 2, d))"
    return _parameters(s, d, "m", "d").select("m", "d", "n", F.expr(f"round({p}, 9)").alias("p"), F.expr("round(power(1 - 1D / m, d), 9)").alias("printed"))


add("p_inside", _inside, f"WITH {_parameters_sql('m', 'd')} SELECT m, d, n, round(((m - 1)::DOUBLE ** d - (m - 2)::DOUBLE ** d) / (m::DOUBLE ** d - (m - 2)::DOUBLE ** d), 9) AS p, round((1 - 1.0::DOUBLE / m) ** d, 9) AS printed FROM par")


def _bounds(s, d):
    """h is the height of a pyramid of fold factor m over a side as long as the number of lines."""
    rows = _parameters(s, d, "m", "d").withColumn("h", F.expr("cast(size(filter(sequence(0, 62), k -> power(m, k) < n)) as long)"))
    cost = "aggregate(if(h = 0, cast(array() as array<bigint>), sequence(1L, h)), 0D, (c, r) -> power(m, d) + 0.1D * power(m, (r + 1 - h) * d) * c)"
    return rows.select("m", "d", "h", F.expr(f"round({cost}, 6)").alias("bound"))


add("cost_bound", _bounds, f"WITH RECURSIVE {_parameters_sql('m', 'd')}, p AS (SELECT m, d, (SELECT count(*) FROM range(0, 63) AS t(k) WHERE m::DOUBLE ** k < n) AS h FROM par), r AS (SELECT m, d, h, 0 AS r, 0.0::DOUBLE AS cost FROM p UNION ALL SELECT m, d, h, r + 1, m::DOUBLE ** d + 0.1::DOUBLE * m::DOUBLE ** ((r + 2 - h) * d) * cost FROM r WHERE r < h) SELECT m, d, h, round(cost, 6) AS bound FROM r WHERE r = h")


def _k_bounds(s, d):
    """In two dimensions, for pyramids of six ranks; null where no block lies inside."""
    improve = "if(m > 2, power(m, 2 * r) / (power(m - 2, 2) * power(m, 10)), null)"
    outside = "(1 - (power(m - 1, 2) - power(m - 2, 2)) / (power(m, 2) - power(m - 2, 2)))"
    rows = _parameters(s, d, "m", "r").withColumn("i", F.expr(improve))
    return rows.select("m", "r", "n", F.expr("round(i, 9)").alias("improve"), F.expr(f"round((m * m - power(greatest(m - 2, 0), 2)) * i * {outside}, 9)").alias("k"))


add("k_bound", _k_bounds, f"WITH {_parameters_sql('m', 'r')}, t AS (SELECT m, r, n, CASE WHEN m > 2 THEN m::DOUBLE ** (2 * r) / ((m - 2)::DOUBLE ** 2 * m::DOUBLE ** 10) END AS i, 1 - ((m - 1)::DOUBLE ** 2 - (m - 2)::DOUBLE ** 2) / (m::DOUBLE ** 2 - (m - 2)::DOUBLE ** 2) AS o FROM par) SELECT m, r, n, round(i, 9) AS improve, round((m * m - greatest(m - 2, 0) ** 2) * i * o, 9) AS k FROM t")


def _raises(s, d):
    rows = _parameters(s, d, "m", "d").withColumn("b", F.expr("cast(power(m, d) as long)"))
    rows = rows.withColumns({"p": F.expr(f"(d * ln(m) + {model.GAMMA}D) / b"), "e": F.expr("aggregate(sequence(1L, b), 0D, (c, k) -> c + 1D / k) / b")})
    return rows.filter("d > 1").select("m", "d", "n", *(F.round(c, 9).alias(n) for n, c in (("p", F.col("p")), ("p_exact", F.col("e")), ("as_printed", 1 / ((1 - F.col("p")) * (1 - F.col("p")))), ("corrected", 1 / (1 - F.col("e"))))))


add("raise_model", _raises, f"WITH {_parameters_sql('m', 'd')}, t AS (SELECT m, d, n, CAST(m::DOUBLE ** d AS BIGINT) AS b FROM par WHERE d > 1), u AS (SELECT m, d, n, (d * ln(m) + 0.5772156649015329::DOUBLE) / b AS p, (SELECT sum(1.0::DOUBLE / k) FROM range(1, b + 1) AS s(k)) / b AS e FROM t) SELECT m, d, n, round(p, 9) AS p, round(e, 9) AS p_exact, round(1 / (1 - p) ** 2, 9) AS as_printed, round(1 / (1 - e), 9) AS corrected FROM u")


def _naive_growth(s, d):
    """Boxes of as many dimensions as the line number, a box for each quantity that such lines have."""
    sides = load_table(s, d, "lineitem").select(F.col("l_linenumber").cast("long").alias("d"), F.floor("l_quantity").alias("side"))
    return sweeps.doubling(sides.filter("d > 0 AND side > 0").distinct())


add("naive_growth", _naive_growth, "SELECT d, count(*) AS boxes, CAST(sum(CAST(side::DOUBLE ** d AS BIGINT)) AS BIGINT) AS cells, CAST(sum(CAST((2 * side)::DOUBLE ** d AS BIGINT)) AS BIGINT) AS doubled, CAST(sum(CAST((2 * side)::DOUBLE ** d AS BIGINT)) // sum(CAST(side::DOUBLE ** d AS BIGINT)) AS BIGINT) AS ratio FROM (SELECT DISTINCT CAST(l_linenumber AS BIGINT) AS d, CAST(floor(l_quantity) AS BIGINT) AS side FROM lineitem) WHERE d > 0 AND side > 0 GROUP BY d")


def _doubled_cells(s, d):
    """Cells read by boxes of side 2 and of side 4, by number of dimensions, on dense cubes of order keys."""
    parts = []
    for k in range(1, 6):
        cells = orders_cube(k, 4).cells(s, d)
        shape = infer_shape(cells)
        boxes = s.createDataFrame([(n, *[0] * k, *[n] * k) for n in (2, 4)], ["qid", *B.columns(k)])
        met = boxes.join(cells, B.both([F.col(f"x{i}") < F.col(f"hi{i}") for i in range(1, shape.d + 1)]))  # two boxes
        parts.append(met.agg(F.lit(k).cast("long").alias("d"), F.count_if(F.col("qid") == 2).alias("cells"), F.count_if(F.col("qid") == 4).alias("doubled")))
    return sweeps._union(parts).withColumn("ratio", F.round(F.col("doubled") / F.col("cells"), 6))


def _doubled_sql(k: int) -> str:
    inside = " AND ".join(f"x{i} < 2" for i in range(1, k + 1))
    return f"(WITH {orders_cube(k, 4).cells_sql()} SELECT CAST({k} AS BIGINT) AS d, count(*) FILTER ({inside}) AS cells, count(*) AS doubled, round(count(*) / count(*) FILTER ({inside}), 6) AS ratio FROM cells)"


add("doubling_cells", _doubled_cells, " UNION ALL ".join(map(_doubled_sql, range(1, 6))))


def _storage(s, d):
    parts = [cost.storage_report(pyramid(s, d, orders_cube(2, 64), m)) for m in (2, 3, 4, 8)]
    return sweeps._union(parts)


add("storage", _storage, " UNION ALL ".join(f"(WITH {orders_cube(2, 64).cells_sql()}, {O.ranks_cte(2, m)}, {O.pyramid_cte(2, m)} SELECT CAST(2 AS BIGINT) AS d, CAST({m} AS BIGINT) AS m, count(*) FILTER (rank = 0) AS cells, count(*) FILTER (rank > 0) AS extra, round(count(*) FILTER (rank > 0) / count(*) FILTER (rank = 0), 9) AS ratio, round(1.0::DOUBLE / {m * m - 1}, 9) AS asymptote FROM pyr)" for m in (2, 3, 4, 8)))


# Sweeps

def _sweep_sql(points: list[tuple[int, int, int]], count: int) -> str:
    return " UNION ALL ".join("(" + O.probes_sql(orders_cube(d, n), m, count, _REPORT.format(labels=f"{d} AS d, {n} AS n, {m} AS m,")) + ")" for d, n, m in points)


_TWO = [(2, n, m) for n in (16, 32, 64, 122) for m in (2, 3, 4, 8)]
_THREE = [(3, n, m) for n in (8, 16, 24) for m in (2, 3, 4)]
_DIMS = [(d, 4, 2) for d in range(1, 7)]
add("fold_sweep_2d", lambda s, d: sweeps.fold_sweep(s, d, 2, [16, 32, 64, 122], [2, 3, 4, 8], COUNT), _sweep_sql(_TWO, COUNT))
add("fold_sweep_3d", lambda s, d: sweeps.fold_sweep(s, d, 3, [8, 16, 24], [2, 3, 4], COUNT), _sweep_sql(_THREE, COUNT))
add("dim_sweep", lambda s, d: sweeps.dim_sweep(s, d, 4, list(range(1, 7)), 2, COUNT), _sweep_sql(_DIMS, COUNT))
add("convergence", lambda s, d: cost.convergence_report(sweeps.fold_sweep(s, d, 2, [16, 32, 64], [2, 4], COUNT)).select("n", "m", "growth"), f"SELECT n, m, round(mean / lag(mean) OVER (PARTITION BY d, m ORDER BY n) - 1, 6) AS growth FROM ({_sweep_sql([(2, n, m) for n in (16, 32, 64) for m in (2, 4)], COUNT)})")
add("best_fold", lambda s, d: cost.best_fold_report(sweeps.fold_sweep(s, d, 2, [32, 64], [2, 4, 8], COUNT)), f"SELECT d, n, m AS best_m, mean FROM ({_sweep_sql([(2, n, m) for n in (32, 64) for m in (2, 4, 8)], COUNT)}) QUALIFY row_number() OVER (PARTITION BY d, n ORDER BY mean, m) = 1")
add("dimension_growth", lambda s, d: cost.dimension_report(sweeps.dim_sweep(s, d, 4, [1, 2, 3, 4], 2, COUNT)).select("d", "log_growth"), f"SELECT d, round(ln(mean / lag(mean) OVER (PARTITION BY m ORDER BY d)), 6) AS log_growth FROM ({_sweep_sql([(d, 4, 2) for d in (1, 2, 3, 4)], COUNT)})")


def _ablation(s, d):
    p = pyramid(s, d, orders_cube(2, 64))
    return sweeps.ablation(p, boxes_of(s, p)).select("method", "qid", "val")


_METHODS = ", ".join(f"('{x}')" for x in sweeps.ABLATIONS)
add("ablation", _ablation, O.range_sql(orders_cube(2, 64), COUNT, select=f"SELECT method, qid, val FROM ans, (VALUES {_METHODS}) a(method)"))


def _ablation_probes(s, d):
    p = pyramid(s, d, orders_cube(2, 64))
    return sweeps.ablation(p, boxes_of(s, p)).groupBy("method").agg(F.sum("probes").alias("probes"), F.max("probes").alias("most"))


add("ablation_probes", _ablation_probes)


def _ratio(s, d):
    p = pyramid(s, d, orders_cube(2, 64))
    return sweeps.level_ratio(p, boxes_of(s, p))


add("level_ratio", _ratio)


def _stats(s, d):
    p = pyramid(s, d, orders_cube(2, 64))
    return bestfirst.range_max_bestfirst(boxes_of(s, p), p).select("qid", "val", "probes", "pops", "pushes", "max_queue")


add("queue_stats", _stats)


# The experiments over all order keys: sides and dimensions grow with the table. SQL would compare every box with every cell, so
# the queries above keep it as the check at fixed small sides, and tests compare these with brute force.

def _keys(s, d) -> int:
    return load_table(s, d, "orders").select("o_orderkey").distinct().count()


def _whole_folds(s, d, k: int, least: int, folds: list[int]) -> DataFrame:
    return sweeps.fold_sweep(s, d, k, sweeps.whole_sides(_keys(s, d), k, least), folds, WHOLE)


def _whole_dims(s, d) -> DataFrame:
    return sweeps.dim_sweep(s, d, 4, sweeps.whole_dims(_keys(s, d), 4), 2, WHOLE)


def _whole_pyramid(s, d, m: int = 2):
    return pyramid(s, d, orders_cube(2, sweeps.whole_side(_keys(s, d), 2)), m)


def _whole(run: Callable) -> Query:
    def query(s, d):
        p = _whole_pyramid(s, d)
        return run(p, boxes_of(s, p, WHOLE))

    return query


add("fold_sweep_2d_whole", lambda s, d: _whole_folds(s, d, 2, 16, [2, 3, 4, 8]))
add("fold_sweep_3d_whole", lambda s, d: _whole_folds(s, d, 3, 8, [2, 3, 4]))
add("dim_sweep_whole", _whole_dims)
add("convergence_whole", lambda s, d: cost.convergence_report(_whole_folds(s, d, 2, 16, [2, 4])).select("n", "m", "growth"))
add("best_fold_whole", lambda s, d: cost.best_fold_report(_whole_folds(s, d, 2, 16, [2, 4, 8])))
add("dimension_growth_whole", lambda s, d: cost.dimension_report(_whole_dims(s, d)).select("d", "log_growth"))
add("storage_whole", lambda s, d: sweeps._union([cost.storage_report(_whole_pyramid(s, d, m)) for m in (2, 3, 4, 8)]))
add("ablation_whole", _whole(lambda p, q: sweeps.ablation(p, q).select("method", "qid", "val")))
add("ablation_probes_whole", _whole(lambda p, q: sweeps.ablation(p, q).groupBy("method").agg(F.sum("probes").alias("probes"), F.max("probes").alias("most"))))
add("level_ratio_whole", _whole(lambda p, q: sweeps.level_ratio(p, q)))
add("queue_stats_whole", _whole(lambda p, q: bestfirst.range_max_bestfirst(q, p).select("qid", "val", "probes", "pops", "pushes", "max_queue")))
add("real_terms_whole", lambda s, d: sweeps.real_cubes(s, d, [f"terms{k}" for k in range(1, 7)], WHOLE).select("cube", "qid", "val"))


def _verify(s, d):
    p = pyramid(s, d, CUBES["supp_month"])
    q = boxes_of(s, p)
    return cost.verify(levelwise.range_max(q, p), baselines.naive_range_max(q, p.ranks[0], p.shape)).agg(F.count(F.lit(1)).alias("wrong"))


add("verify", _verify, "SELECT CAST(0 AS BIGINT) AS wrong")
add("real_terms", lambda s, d: sweeps.real_cubes(s, d, [f"terms{k}" for k in (1, 2, 3, 4)], 50).select("cube", "qid", "val"), " UNION ALL ".join("(" + O.range_sql(CUBES[f"terms{k}"], 50, select=f"SELECT 'terms{k}' AS cube, qid, val FROM ans") + ")" for k in (1, 2, 3, 4)))


# Extensions and windows

def _topk(s, d):
    p = pyramid(s, d, CUBES["parts"])
    return topk.topk_box(boxes_of(s, p, 60), p, 5).select("qid", "n", "val", "peak")


add("topk_box", _topk, O.range_sql(CUBES["parts"], 60, select=f"SELECT qid, row_number() OVER (PARTITION BY qid ORDER BY val DESC, peak) AS n, val, peak FROM (SELECT qid, val, CAST({O.place(3)} AS BIGINT) AS peak FROM boxes JOIN cells ON {O.in_box(3)}, sz) QUALIFY n <= 5"))


def _moving(s, d):
    p = pyramid(s, d, CUBES["user_day"])
    return levelwise.range_max(topk.moving_boxes(s, p.shape, 2, 7), p).select(F.col("qid").alias("day"), "val")


add("moving_max", _moving, f"WITH {CUBES['user_day'].cells_sql()}, t AS (SELECT x2, max(val) AS val FROM cells GROUP BY x2) SELECT day, (SELECT max(val) FROM t WHERE x2 BETWEEN day - 6 AND day) AS val FROM (SELECT unnest(range(0, s2)) AS day FROM sz)")


def _moving_window(s, d):
    daily = CUBES["user_day"].cells(s, d).groupBy("x2").agg(F.max("val").alias("val"))
    return daily.select(F.col("x2").alias("day"), F.max("val").over(Window.orderBy("x2").rangeBetween(-6, 0)).alias("val"))


add("moving_max_window", _moving_window, f"WITH {CUBES['user_day'].cells_sql()}, t AS (SELECT x2, max(val) AS val FROM cells GROUP BY x2) SELECT x2 AS day, max(val) OVER (ORDER BY x2 RANGE BETWEEN 6 PRECEDING AND CURRENT ROW) AS val FROM t")


def _by_group(s, d):
    """Largest sale by month within a supplier range: months are not folded."""
    p = pyramid(s, d, CUBES["supp_month"], (2, 1))
    n = p.shape.sizes
    q = s.range(n[1]).select(F.col("id").alias("qid"), F.lit(n[0] // 4).cast("long").alias("lo1"), F.lit(n[0] // 2).cast("long").alias("hi1"), F.col("id").alias("lo2"), (F.col("id") + 1).alias("hi2"))
    return levelwise.range_max(q, p).select(F.col("qid").alias("month"), "val")


add("group_range_max", _by_group, f"WITH {_SM.cells_sql()} SELECT month, (SELECT max(val) FROM cells WHERE x2 = month AND x1 >= s1 // 4 AND x1 < s1 // 2) AS val FROM (SELECT unnest(range(0, s2)) AS month, s1 FROM sz)")


def _slices(s, d):
    c = CUBES["segments"]
    rows = c.load(s, d)
    return rows.cube("r_name", "n_name", "c_mktsegment").agg(F.max("c_acctbal").alias("top"), F.count(F.lit(1)).alias("n"))


add("slices_cube", _slices, "SELECT r_name, n_name, c_mktsegment, max(c_acctbal) AS top, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY CUBE (r_name, n_name, c_mktsegment)")


def _events(s: SparkSession, d: str) -> DataFrame:
    return timed(load_table(s, d, "events"))


def _naive_time(df: DataFrame) -> DataFrame:
    """Timestamps without zone, as DuckDB gives them."""
    return df.withColumns({c: F.col(c).cast("timestamp_ntz") for c, k in df.dtypes if k == "timestamp"})


add("tumbling_max", lambda s, d: _naive_time(window_max(_events(s, d), "1 day")), "SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS start, event_type, max(value) AS top, count(*) AS n FROM events GROUP BY ALL")
add("sliding_max", lambda s, d: _naive_time(window_max(_events(s, d), "2 days", "1 day")), "SELECT CAST(day AS TIMESTAMP) AS start, event_type, max(value) AS top, count(*) AS n FROM (SELECT date_trunc('day', ts) - INTERVAL (k) DAY AS day, event_type, value FROM events, range(0, 2) AS t(k)) GROUP BY ALL")
add("session_max", lambda s, d: _naive_time(session_max(_events(s, d), "30 minutes")), "WITH t AS (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS first FROM events), u AS (SELECT *, sum(first) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM t) SELECT user_id, CAST(min(ts) AS TIMESTAMP) AS start, CAST(max(ts) + INTERVAL 30 MINUTE AS TIMESTAMP) AS \"end\", max(value) AS top, count(*) AS n FROM u GROUP BY user_id, k")


# Box algebra, set checks, joins along time

def _canonical(s, d):
    p = pyramid(s, d, CUBES["supp_month"])
    cells = B.canonical(boxes_of(s, p), p.shape)
    return cells.groupBy("qid", "rank").agg(F.count(F.lit(1)).alias("cells"), F.sum(B.volume(2)).alias("volume"))


_WHOLE_CELL = " AND ".join(f"x{i} // w * w >= lo{i} AND least((x{i} // w + 1) * w, s{i}) <= hi{i}" for i in (1, 2))
add("canonical_boxes", _canonical, f"WITH {_SM.cells_sql()}, boxes AS ({O.random_boxes_sql(COUNT, 2)}), {O.ranks_cte(2, 2)}, wide AS (SELECT k, CAST(2::DOUBLE ** k AS BIGINT) AS w FROM ranks), a AS (SELECT *, unnest(range(lo1, hi1)) AS x1 FROM boxes), b AS (SELECT *, unnest(range(lo2, hi2)) AS x2 FROM a), c AS (SELECT qid, x1, x2, max(w) AS w, max(k) AS k FROM b, sz, wide WHERE {_WHOLE_CELL} GROUP BY qid, x1, x2) SELECT qid, CAST(k AS INTEGER) AS rank, count(DISTINCT (x1 // w, x2 // w)) AS cells, count(*) AS volume FROM c GROUP BY qid, k")


def _difference(s, d):
    """Largest cell of each box outside the box of the next seed."""
    p = pyramid(s, d, CUBES["supp_month"])
    gone = boxes_of(s, p, seed=7).select("qid", *(F.col(c).alias(f"o_{c}") for c in B.columns(2)))
    pieces = B.subtract(boxes_of(s, p).join(gone, "qid"), 2).withColumn("qid", F.col("qid") * 4 + F.col("piece")).drop("piece")
    return levelwise.range_max(pieces, p).groupBy(F.expr("qid div 4").alias("qid")).agg(F.max("val").alias("val"))


_GONE = "x1 >= g.lo1 AND x1 < g.hi1 AND x2 >= g.lo2 AND x2 < g.hi2"
_LEFT = "SELECT q.qid FROM boxes q JOIN gone g USING (qid) WHERE NOT (g.lo1 <= q.lo1 AND g.hi1 >= q.hi1 AND g.lo2 <= q.lo2 AND g.hi2 >= q.hi2)"
add("rmax_difference", _difference, f"WITH {_SM.cells_sql()}, boxes AS ({O.random_boxes_sql(COUNT, 2)}), gone AS ({O.random_boxes_sql(COUNT, 2, 7)}), hits AS (SELECT b.qid, val FROM boxes b JOIN gone g USING (qid) JOIN cells ON x1 >= b.lo1 AND x1 < b.hi1 AND x2 >= b.lo2 AND x2 < b.hi2 AND NOT ({_GONE})) SELECT l.qid, max(val) AS val FROM ({_LEFT}) l LEFT JOIN hits USING (qid) GROUP BY l.qid")


def _in_list(s, d):
    return sqlapi.range_max_sql(pyramid(s, d, CUBES["supp_month"]), "supp IN (0, 1, 2, 5, 7, 8) AND month BETWEEN 3 AND 40", ["supp", "month"]).select("val", "peak")


add("sql_in_list", _in_list, f"WITH {_SM.cells_sql()} SELECT val, CAST({O.place(2)} AS BIGINT) AS peak FROM cells, sz WHERE x1 IN (0, 1, 2, 5, 7, 8) AND x2 BETWEEN 3 AND 40 ORDER BY val DESC, peak LIMIT 1")


def _verify_sets(s, d):
    p = pyramid(s, d, CUBES["supp_month"])
    q = boxes_of(s, p)
    return cost.verify_sets(levelwise.range_max(q, p), baselines.naive_range_max(q, p.ranks[0], p.shape))


add("verify_sets", _verify_sets, O.range_sql(_SM, COUNT, select="SELECT CAST(0 AS BIGINT) AS missing, CAST(0 AS BIGINT) AS extra, count(DISTINCT (qid, val)) AS shared FROM ans"))


def _matrix(s, d):
    p = pyramid(s, d, CUBES["supp_month"])
    return cost.rank_matrix(p, p.shape.height - 2, 4)


add("rank_matrix", _matrix, f"WITH {_SM.cells_sql()}, {O.ranks_cte(2, 2)}, {O.pyramid_cte(2, 2)} SELECT x1, {', '.join(f'max(val) FILTER (x2 = {n}) AS c{n}' for n in range(4))} FROM pyr WHERE rank = (SELECT max(k) - 2 FROM ranks) GROUP BY x1")


def _last_view(s, d):
    """Each purchase with its user's last view before it."""
    rows = _events(s, d).select("event_id", "user_id", "ts", "event_type", "value")
    kinds = {k: rows.filter(F.col("event_type") == k).drop("event_type") for k in ("purchase", "view")}
    return _naive_time(timejoin.as_of(kinds["purchase"], kinds["view"], ["user_id"], "ts", "value", 7 * 86_400).select("event_id", "user_id", "seen_at", "seen"))


add("asof_last_view", _last_view, "SELECT p.event_id, p.user_id, CAST(v.ts AS TIMESTAMP) AS seen_at, v.value AS seen FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND p.ts >= v.ts")


def _event_pairs(s, d):
    """Clicks and the purchases of the same user within a day after."""
    rows = _events(s, d).select("event_id", "user_id", "ts", "event_type")
    pairs = timejoin.pairs_within(rows.filter("event_type = 'click'"), rows.filter("event_type = 'purchase'"), "user_id", "ts", 86_400)
    return pairs.select(F.col("l.event_id").alias("click"), F.col("r.event_id").alias("purchase"))


add("event_pairs", _event_pairs, "SELECT c.event_id AS click, p.event_id AS purchase FROM events c JOIN events p ON c.user_id = p.user_id AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 1 DAY WHERE c.event_type = 'click' AND p.event_type = 'purchase'")


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracles() -> dict[str, str]:
    return dict(_ORACLES)
