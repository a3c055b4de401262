"""Worked examples, exactness, invariants, costs, maintenance, baselines, edges and plans of the engine."""

import random
from dataclasses import replace
from itertools import product

import pytest
from pyspark.sql import functions as F

from peakcube.functions import boxes as B
from peakcube.functions import model
from peakcube.functions.shape import Dim, Shape
from peakcube.operators import baselines, bestfirst, cost, levelwise, maintain, topk
from peakcube.operators.cells import CubeSpec, build_cells, infer_shape
from peakcube.operators.pyramid import build_pyramid
from peakcube.plans import sqlapi
from peakcube.workloads import catalog, sweeps

RANKS = {
    1: {(0, 0): (30, (1, 0)), (0, 1): (32, (0, 3)), (0, 2): (25, (1, 4)), (0, 3): (34, (0, 6)), (1, 0): (31, (3, 0)), (1, 1): (29, (3, 2)), (1, 2): (33, (3, 4)), (1, 3): (28, (2, 6)), (2, 0): (23, (4, 0)), (2, 1): (19, (4, 3)), (2, 2): (27, (4, 5)), (2, 3): (35, (4, 6))},
    2: {(0, 0): (32, (0, 3)), (0, 1): (34, (0, 6)), (1, 0): (23, (4, 0)), (1, 1): (35, (4, 6))},
    3: {(0, 0): (35, (4, 6))},
}


@pytest.fixture(scope="module")
def example(spark):
    return catalog.example(spark)


def ranks_of(p):
    return {k: {(r.x1, r.x2): (r.val, divmod(r.peak, p.shape.sizes[1])) for r in p.ranks[k].collect()} for k in range(1, len(p.ranks))}


def asked(spark, *boxes):
    d = len(boxes[0][0])
    return spark.createDataFrame([(i, *lo, *hi) for i, (lo, hi) in enumerate(boxes)], ["qid", *B.columns(d)])


def test_worked_pyramid(example):
    assert example.shape.height == 3
    assert ranks_of(example) == RANKS


@pytest.mark.parametrize("box, val, probes", [(((0, 0), (5, 7)), 35, 1), (((1, 1), (5, 5)), 33, 7), (((1, 1), (4, 5)), 33, None), (((0, 0), (4, 4)), 32, None), (((3, 2), (4, 4)), 29, None), (((2, 0), (2, 7)), None, 0)])
def test_worked_queries(spark, example, box, val, probes):
    q = asked(spark, box)
    for engine in (levelwise.range_max, bestfirst.range_max_bestfirst):
        assert engine(q, example).first().val == val
    got = bestfirst.range_max_bestfirst(q, example).first()
    assert probes is None or got.probes == probes
    assert levelwise.opened_set(q, levelwise.range_max(q, example), example).first().probes == got.probes


def test_worked_trace(example):
    trace = []
    packed = bestfirst.pack(example)
    assert bestfirst.search(packed, [1, 1], [5, 5], trace=trace)[0] == 33
    assert trace == [(2, [35, 34, 32, 23]), (1, [27]), (1, [33, 25])]
    assert bestfirst.search(packed, [1, 1], [5, 5], top_probe=True)[2] == 8


def test_containment(spark, example):
    q = asked(spark, ((0, 0), (4, 4))).withColumns({"x1": F.lit(0), "x2": F.lit(0)})
    row = q.select(*(f(example.shape, r).alias(f"{n}{r}") for r in (1, 2, 3) for n, f in (("c", B.is_contained), ("f", B.is_full), ("p", B.is_partial)))).first()
    assert (row.c1, row.c2, row.f2, row.c3, row.f3, row.p3) == (False, True, True, True, False, True)


def random_cube(spark, rng, sizes, density=1.0, low=0, high=10**6):
    cells = [(*x, rng.randint(low, high)) for x in product(*map(range, sizes)) if rng.random() < density]
    xs = ", ".join(f"x{i} long" for i in range(1, len(sizes) + 1))
    return cells, spark.createDataFrame(cells, f"{xs}, val long")


def brute(cells, lo, hi):
    inside = [c[-1] for c in cells if all(a <= x < b for x, a, b in zip(c, lo, hi))]
    return max(inside, default=None)


@pytest.mark.parametrize("sizes, folds, density, high", [((40,), (3,), 1.0, 10**6), ((9, 13), (2, 2), 0.6, 5), ((6, 5, 7), (2, 3, 2), 0.5, 10**6), ((5, 4), (8, 8), 1.0, 3), ((1, 6), (2, 2), 1.0, 0), ((6, 8), (2, 1), 1.0, 50), ((3, 3, 3, 3), (2, 2, 2, 2), 0.8, 100)])
def test_engines_equal_brute_force(spark, sizes, folds, density, high):
    rng = random.Random(sum(sizes))
    cells, df = random_cube(spark, rng, sizes, density, -high, high)
    p = build_pyramid(df, Shape(sizes, folds)).cached()
    boxes = [tuple(zip(*(sorted(rng.sample(range(s + 1), 2)) for s in sizes))) for _ in range(25)]
    boxes += [(tuple(0 for _ in sizes), tuple(s + 3 for s in sizes)), (tuple(-2 for _ in sizes), tuple(1 for _ in sizes))]
    q = asked(spark, *boxes)
    want = {i: brute(cells, lo, hi) for i, (lo, hi) in enumerate(boxes)}
    engines = [lambda **o: levelwise.range_max(q, p, **o), lambda **o: bestfirst.range_max_bestfirst(q, p, **o)]
    for engine in engines:
        for options in ({}, {"top_probe": True}, {"use_peak": False, "prune": False}):
            assert {r.qid: r.val for r in engine(**options).collect()} == want
    assert {r.qid: r.val for r in levelwise.range_max(q, p, begin="tight").collect()} == want
    assert {r.qid: r.val for r in bestfirst.range_max_hybrid(q, p, cut=1).collect()} == want
    assert {r.qid: r.val for r in baselines.naive_range_max(q, df, p.shape).collect()} == want
    for r in levelwise.range_max(q, p, exact_peak=True).collect():
        if r.val is not None:
            offsets = [sum(x * w for x, w in zip(c, weights(sizes))) for c in cells if c[-1] == r.val and all(a <= x < b for x, a, b in zip(c, *boxes[r.qid]))]
            assert r.peak == min(offsets)
    p.drop()


def weights(sizes):
    out = [1]
    for s in reversed(sizes[1:]):
        out.insert(0, out[0] * s)
    return out


def test_invariants(spark):
    rng = random.Random(3)
    _, df = random_cube(spark, rng, (11, 6), 0.7)
    p = build_pyramid(df, Shape((11, 6), (2, 3)), tile_rank=2)
    cells = {r.peak: r.val for r in p.ranks[0].collect()}
    tops = [max(r.val for r in rank.collect()) for rank in p.ranks]
    assert len(set(tops)) == 1
    for k, rank in enumerate(p.ranks):
        for r in rank.collect():
            assert cells[r.peak] == r.val
            x = divmod(r.peak, 6)
            assert (x[0] // p.shape.span(k)[0], x[1] // p.shape.span(k)[1]) == (r.x1, r.x2)


def test_probes_are_a_set_and_order_matters(spark):
    rng = random.Random(5)
    values = rng.sample(range(10**6), 24 * 24)
    cells = [(i, j, values[i * 24 + j]) for i in range(24) for j in range(24)]
    p = build_pyramid(spark.createDataFrame(cells, "x1 long, x2 long, val long"), Shape((24, 24), (2, 2))).cached()
    q = B.random_boxes(spark, 80, p.shape)
    best = {r.qid: r.probes for r in bestfirst.range_max_bestfirst(q, p).collect()}
    answers = levelwise.range_max(q, p)
    assert best == {r.qid: r.probes for r in levelwise.opened_set(q, answers, p).collect()}
    assert sum(r.probes for r in answers.collect()) >= sum(best.values())
    by = {r.method: r.probes for r in sweeps.ablation(p, q).groupBy("method").agg(F.sum("probes").alias("probes")).collect()}
    assert all(by["all"] <= n for m, n in by.items() if m != "partial_first")
    assert by["no_peak_no_prune"] > by["all"]
    traced = levelwise.opened_set(q, answers, p)
    assert sum(r.probes for r in cost.steps(traced).collect()) <= sum(best.values())
    p.drop()


def test_models():
    for m, d in product((2, 3, 5), (1, 2, 3)):
        assert sum(n for _, n, _ in model.inside_counts(m, d)) == m**d - (m - 2) ** d
    assert model.p_inside(2, 3) == pytest.approx(2**-3)
    assert model.k_bound(2, 2, 5, 1, 2) is None
    r = model.raise_model(4, 3)
    assert r["p"] == pytest.approx(r["p_exact"], rel=0.05) and r["corrected"] <= r["as_printed"]
    assert model.naive_accesses([2] * 10) == 1024


@pytest.mark.parametrize("mods, apply", [([(0, 0, 29), (0, 1, 40)], "apply_raises"), ([(4, 6, 1), (2, 6, 0)], "apply_lowers"), ([(4, 6, None), (0, 0, 99), (3, 4, 2), (2, 2, 2)], "apply_changes"), ([(0, 0, 31)], "apply_raises")])
def test_maintenance_equals_rebuild(spark, example, mods, apply):
    df = spark.createDataFrame(mods, "x1 long, x2 long, new_val int")
    new, audit = getattr(maintain, apply)(example, df)
    want = maintain.rebuild(example, df)
    assert ranks_of(new) == ranks_of(want)
    if apply == "apply_raises":
        assert all(r.siblings_read == 0 for r in audit.collect())


def test_maintenance_worked_values(spark, example):
    def after(apply, *mods):
        new, audit = apply(example, spark.createDataFrame(mods, "x1 long, x2 long, new_val int"))
        return ranks_of(new), {r["rank"]: r.parents_changed for r in audit.collect()}

    assert after(maintain.apply_raises, (0, 0, 29))[1] == {1: 0, 2: 0, 3: 0}
    assert after(maintain.apply_raises, (0, 0, 31))[1] == {1: 1, 2: 0, 3: 0}
    assert after(maintain.apply_raises, (0, 0, 40))[1] == {1: 1, 2: 1, 3: 1}
    ranks, changed = after(maintain.apply_lowers, (4, 6, 1))
    assert (ranks[1][2, 3], ranks[2][1, 1], ranks[3][0, 0]) == ((1, (4, 6)), (27, (4, 5)), (34, (0, 6))) and changed == {1: 1, 2: 1, 3: 1}
    ranks, changed = after(maintain.apply_lowers, (2, 6, 0))
    assert ranks[1][1, 3] == (28, (3, 6)) and changed == {1: 1, 2: 0, 3: 0}


def test_grow_and_last_writer(spark, example):
    grown = maintain.grow(example, (20, 7))
    assert grown.shape.height == 5 and grown.ranks[-1].first().val == 35
    mods = spark.createDataFrame([(0, 0, 50, 2), (0, 0, 7, 1)], "x1 long, x2 long, new_val int, seq long")
    assert maintain.apply_changes(grown, mods)[0].ranks[-1].first().val == 50


def test_sum_baselines(spark):
    rng = random.Random(9)
    cells, df = random_cube(spark, rng, (7, 9), 0.8, 0, 100)
    shape = Shape((7, 9), (2, 2))
    q = B.random_boxes(spark, 40, shape)
    want = {r.qid: r.val for r in baselines.naive_range_sum(q, df, shape).collect()}
    prefix = baselines.build_prefix(df, shape)
    got = baselines.prefix_range_sum(q, prefix, shape).collect()
    assert {r.qid: r.val for r in got} == want and max(r.accesses for r in got) <= 4
    assert {r.qid: r.val for r in baselines.range_sum_pyramid(q, baselines.build_sum_pyramid(df, shape)).collect()} == want
    one = spark.createDataFrame([(0, 0, 5)], "x1 long, x2 long, delta long")
    assert baselines.prefix_update(prefix, one, shape)[1].first().cells == 63
    for levels in (1, 2, 3):
        g = baselines.Digits.uniform(shape, levels)
        tables = baselines.build_digits(df, g)
        assert {r.qid: r.val for r in baselines.digits_range_sum(q, tables, g).collect()} == want
        new, audit = baselines.digits_update(tables, one, g)
        after = {r.qid: r.val for r in baselines.digits_range_sum(q, new, g).collect()}
        lows = {r.qid: (r.lo1, r.lo2) for r in q.collect()}
        assert after == {k: v + 5 * (lows[k] == (0, 0)) for k, v in want.items()}
        assert audit.first().cells <= 63


def test_maximum_has_no_inverse(spark, example):
    prefix = baselines.build_prefix_max(example.ranks[0].select("x1", "x2", "val"), example.shape)
    assert baselines.prefix_max_anchored(asked(spark, ((0, 0), (3, 3))), prefix, example.shape).first().val == 30
    with pytest.raises(baselines.UnsupportedBox):
        baselines.prefix_max_anchored(asked(spark, ((1, 0), (3, 3))), prefix, example.shape)


def test_storage_and_topk(spark, example):
    r = cost.storage_report(example).first()
    assert (r.cells, r.extra) == (35, 17) and r.ratio > r.asymptote
    q = asked(spark, ((1, 1), (5, 5)))
    assert [x.val for x in topk.topk_box(q, example, 4).orderBy("n").collect()] == [33, 29, 26, 25]


def test_cells_edges(spark):
    rows = spark.createDataFrame([(0, 1.0), (0, None), (None, 5.0), (1, float("nan")), (-1, 9.0), (0, 3.0)], "k long, v double")
    spec = CubeSpec((Dim("k"),), "v")
    assert [(r.x1, r.val) for r in build_cells(rows, spec).collect()] == [(0, 3.0)]
    empty = build_cells(rows.limit(0), spec)
    p = build_pyramid(empty, infer_shape(empty))
    assert levelwise.range_max(asked(spark, ((0,), (1,))), p).first().val is None


def test_predicates(example):
    shape = example.shape
    assert sqlapi.box_of("(a >= 1) AND (a <= 3) and b between 2 and 4", ["a", "b"], shape) == ([1, 2], [4, 5])
    assert sqlapi.runs_of([4, 1, 2, 7, 2]) == [(1, 3), (4, 5), (7, 8)]
    with pytest.raises(sqlapi.NotABox):
        sqlapi.box_of("a >= 1 OR b = 2", ["a", "b"], shape)
    assert sqlapi.range_max_sql(example, "r BETWEEN 1 AND 4 AND c BETWEEN 1 AND 4", ["r", "c"]).first().val == 33


def test_packing_bound(spark, monkeypatch, example):
    monkeypatch.setattr(bestfirst, "PACKED_CELLS", 20)
    with pytest.raises(bestfirst.TooLarge):
        bestfirst.pack(example)
    q = asked(spark, ((1, 1), (5, 5)))
    assert bestfirst.range_max_hybrid(q, example).first().val == 33


def test_plans(spark, sf):
    p = catalog.pyramid(spark, sf, catalog.CUBES["user_day"], peak="any")
    text = sqlapi.plan_text(levelwise.range_max(B.random_boxes(spark, 10, p.shape), p))
    assert "CartesianProduct" not in text
    assert "SortAggregate" not in sqlapi.plan_text(p.ranks[2])
    scan = sqlapi.plan_text(catalog.CUBES["supp_month"].cells(spark, sf))
    assert "l_suppkey" in scan and "l_discount" not in scan


def test_store_and_sources(spark, example, tmp_path):
    from peakcube.sources import tables

    tables.write_pyramid(example, str(tmp_path / "p"), tile=2)
    assert ranks_of(tables.read_pyramid(spark, str(tmp_path / "p"))) == RANKS
    spark.dataSource.register(tables.box_source())
    read = spark.read.format("random_boxes").option("count", 30).option("sizes", "5,7").load()
    assert sorted(read.collect()) == sorted(B.random_boxes(spark, 30, example.shape).collect())
    sqlapi.register(spark, example, "ex")
    assert spark.sql("SELECT count(*) FROM cover_box(array(1L, 1L), array(5L, 5L), 2, 2)").first()[0] == 4


def test_stored_search_reads_what_it_touches(spark, tmp_path):
    """Equal to brute force; few boxes read few rows, whatever the cube; a hot tile is dealt to several tasks."""
    from peakcube.operators import cost, stored

    shape = Shape((128, 96), (2, 2))
    cells = spark.range(128 * 96).select(F.expr("id div 96").alias("x1"), (F.col("id") % 96).alias("x2"), F.expr("cast(pmod(xxhash64(id), 100003) as long)").alias("val")).filter("pmod(xxhash64(val), 5) > 0")
    p = build_pyramid(cells, shape).cached()
    st = stored.store(p, str(tmp_path / "st"), 3)
    q = B.random_boxes(spark, 100, shape)
    want = sorted(map(tuple, baselines.naive_range_max(q, p.ranks[0], shape).select("qid", "val").collect()))
    got = stored.range_max_stored(q, stored.open_stored(spark, str(tmp_path / "st")))
    assert sorted((r.qid, r.val) for r in got.collect()) == want
    least = stored.store(build_pyramid(cells, shape, least=True), str(tmp_path / "least"), 3)
    low = sorted(map(tuple, q.join(cells, B.contains_point([F.col("x1"), F.col("x2")], 2)).groupBy("qid").agg(F.min("val")).collect()))
    assert sorted((r.qid, r.val) for r in stored.range_max_stored(q, least).collect() if r.val is not None) == low
    all_rows = st.low().count()
    few = q.limit(5)
    _, left = stored.open_boxes(few, st)
    touched = left.select("tile").distinct()
    assert touched.count() <= 25
    rows = stored._read_tiles(st, touched)
    seen = cost.timing_report({"few": rows}).first()
    assert seen.rows_read <= 26 * 85 + 26 and seen.rows_read < all_rows / 4


def test_stored_hot_tile(spark, tmp_path, monkeypatch):
    from peakcube.operators import stored

    monkeypatch.setattr(stored, "BOXES", 10)
    monkeypatch.setattr(stored, "NAMED", 0)
    shape = Shape((40, 40), (2, 2))
    cells = spark.range(1600).select(F.expr("id div 40").alias("x1"), (F.col("id") % 40).alias("x2"), F.expr("pmod(xxhash64(id), 997)").alias("val"))
    st = stored.store(build_pyramid(cells, shape), str(tmp_path / "st"), 3)
    q = spark.range(60).select(F.col("id").alias("qid"), F.lit(9).cast("long").alias("lo1"), F.lit(9).cast("long").alias("lo2"), (F.col("id") % 6 + 10).alias("hi1"), (F.col("id") % 7 + 9).alias("hi2"))
    want = sorted(map(tuple, baselines.naive_range_max(q, cells, shape).select("qid", "val").collect()))
    assert sorted((r.qid, r.val) for r in stored.range_max_stored(q, st).collect()) == want


def test_stored_changes_write_touched_shelves(spark, tmp_path):
    """Raises, lowers, inserts and deletes equal a rebuild; folders of other shelves keep their files."""
    from peakcube.operators import stored

    shape = Shape((32, 32), (2, 2))
    cells = spark.range(1024).select(F.expr("id div 32").alias("x1"), (F.col("id") % 32).alias("x2"), F.expr("pmod(xxhash64(id), 997)").alias("val")).filter("id % 7 > 0 and not (x1 >= 24 and x2 >= 24 and id % 32 > 24)")
    p = build_pyramid(cells, shape)
    st = stored.store(p, str(tmp_path / "st"), 3)
    files = lambda: {f.parent.name: sorted(x.name for x in f.parent.glob("*.parquet")) for f in (tmp_path / "st" / "low").glob("shelf=*/*.parquet")}
    before = files()
    mods = cells.filter("x1 < 8 and x2 < 8").select("x1", "x2", F.when(F.col("x2") % 3 == 0, None).otherwise(F.col("val") * 2 - 500).alias("new_val"))
    mods = mods.unionByName(spark.createDataFrame([(31, 24, None), (30, 24, 10_000)], "x1 long, x2 long, new_val long"))
    after, tiles = stored.change_stored(st, mods)
    assert tiles.count() == 2 and sum(files()[k] != before[k] for k in before if k in files()) == 2
    want = maintain.rebuild(p, mods)
    for a, b in zip(after.pyramid().ranks, want.ranks, strict=True):
        assert sorted(a.collect()) == sorted(b.collect())
    gone = cells.filter("x1 < 8 and x2 < 8").select("x1", "x2", F.lit(None).cast("long").alias("new_val"))
    empty, _ = stored.change_stored(after, gone)
    assert empty.low().filter("x1 < 8 and x2 < 8 and rank = 0").count() == 0 and len(files()) == len(before) - 1


def test_stream_of_a_store(spark, sf, tmp_path):
    """The stored pyramid follows a stream of new days and users by tile."""
    from peakcube.operators import stored
    from peakcube.operators.cells import build_cells
    from peakcube.streaming.maintain import MaintainedStore, maintain_stream

    cube = catalog.CUBES["user_day"]
    events = cube.load(spark, sf)
    early = F.col("ts") < "2024-01-08"
    cells = build_cells(events.filter(early), cube.spec)
    kept = MaintainedStore(stored.store(build_pyramid(cells, infer_shape(cells)), str(tmp_path / "st"), 2), cube.spec, str(tmp_path / "grown"))
    events.filter(early).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    for part in (~early,):
        events.filter(part).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
        maintain_stream(stream, kept, str(tmp_path / "check")).awaitTermination()
    want = build_pyramid(cube.cells(spark, sf), infer_shape(cube.cells(spark, sf)))
    for a, b in zip(kept.stored.pyramid().ranks, want.ranks, strict=True):
        assert sorted(a.collect()) == sorted(b.collect())


def test_large_dictionaries_and_direct_boxes(spark, sf, monkeypatch):
    """Values numbered by range equal those numbered by a window; a box over records equals the pyramid's."""
    from peakcube.functions import shape as shapes

    cube = catalog.CUBES["segments"]
    want = sorted(cube.cells(spark, sf).collect())
    monkeypatch.setattr(shapes, "MOST_BROADCAST", 2)
    assert sorted(cube.cells(spark, sf).collect()) == want
    p = catalog.pyramid(spark, sf, cube)
    lo, hi = [0, 3, 1], [3, 20, 4]
    direct = sqlapi.range_max_direct(cube.load(spark, sf), cube.spec, lo, hi).first().val
    assert direct == sqlapi.range_max_one(p, lo, hi).first().val
    assert bestfirst.choose_engine(p.shape, 1, stored=False) == "direct" and bestfirst.choose_engine(p.shape, 1) == "bestfirst"


def test_stream_maintains(spark, sf, tmp_path):
    from peakcube.operators.pyramid import Pyramid
    from peakcube.streaming.maintain import Maintained, maintain_stream, timed

    cube = catalog.CUBES["user_day"]
    events = cube.load(spark, sf)
    shape = infer_shape(cube.cells(spark, sf))
    parts = [events.filter("event_id % 3 = 1"), events.filter("event_id % 3 = 0"), events.filter("event_id % 3 = 2 or event_id < 50")]
    start = build_pyramid(cube.cells(spark, sf).limit(0), shape)
    kept = Maintained(start, cube.spec, str(tmp_path / "versions"))
    for i, part in enumerate(parts):  # late and repeated events come in the later files
        part.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
        maintain_stream(stream, kept, str(tmp_path / "check")).awaitTermination()
    want = build_pyramid(cube.cells(spark, sf), shape)
    for a, b in zip(kept.pyramid.ranks, want.ranks):
        assert sorted(a.collect()) == sorted(b.collect())
    assert isinstance(kept.pyramid, Pyramid) and timed(events, "1 day") is not None


def test_whole_table_sweeps(spark, sf, monkeypatch):
    """Sides and dimensions follow the keys, and answers at the largest side are brute force's."""
    from peakcube.workloads import registry

    assert sweeps.whole_sides(150_000, 2, 16) == [16, 32, 64, 128, 256, 387] and sweeps.whole_sides(150_000, 3, 8) == [8, 16, 32, 53]
    assert sweeps.whole_dims(150_000, 4) == list(range(1, 9)) and sweeps.whole_side(64, 3) == 4 and sweeps.whole_sides(4, 2, 16) == [2]
    assert registry.WHOLE == 100_000
    monkeypatch.setattr(registry, "WHOLE", 60)
    n = spark.read.parquet(f"{sf}/orders.parquet").count()
    side = sweeps.whole_side(n, 2)
    assert side**2 <= n < (side + 1) ** 2
    got = registry.queries()["queue_stats_whole"](spark, sf)
    p = catalog.pyramid(spark, sf, catalog.orders_cube(2, side))
    assert p.shape.sizes == (side, side)
    want = baselines.naive_range_max(registry.boxes_of(spark, p, 60), p.ranks[0], p.shape)
    assert sorted(map(tuple, got.select("qid", "val").collect())) == sorted(map(tuple, want.select("qid", "val").collect()))
    assert [r.n for r in registry.queries()["fold_sweep_3d_whole"](spark, sf).select("n").distinct().orderBy("n").collect()] == sweeps.whole_sides(n, 3, 8)


def test_stream_grows(spark, sf, tmp_path):
    """The first file has the shape's users and days; the later ones hold new days, then new users."""
    from peakcube.operators.cells import build_cells
    from peakcube.streaming.maintain import Maintained, maintain_stream

    cube = catalog.CUBES["user_day"]
    events = cube.load(spark, sf)
    half = events.agg(F.max("user_id")).first()[0] // 2
    early, low = F.col("ts") < "2024-01-08", F.col("user_id") <= half
    cells = build_cells(events.filter(early & low), cube.spec)
    kept = Maintained(build_pyramid(cells, infer_shape(cells)), cube.spec, str(tmp_path / "versions"))
    first = kept.pyramid.shape.sizes
    for part in (early & low, ~early & low, ~low):
        events.filter(part).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
        maintain_stream(stream, kept, str(tmp_path / "check")).awaitTermination()
    whole = cube.cells(spark, sf)
    want = build_pyramid(whole, infer_shape(whole))
    assert kept.pyramid.shape == want.shape and all(a < b for a, b in zip(first, want.shape.sizes))
    for a, b in zip(kept.pyramid.ranks, want.ranks, strict=True):
        assert sorted(a.collect()) == sorted(b.collect())


def test_windows_over_a_stream(spark, sf, tmp_path):
    """A watermark closes windows; an event later than that is dropped, one within it counts."""
    from peakcube.streaming.maintain import deduplicated, window_max

    schema = "event_id long, ts timestamp, user_id long, event_type string, value double"
    files = [[(1, "2024-01-01 01:00:00", 5.0), (1, "2024-01-01 01:00:00", 5.0), (2, "2024-01-05 00:00:00", 1.0)], [(7, "2024-01-05 01:00:00", 1.0)], [(3, "2024-01-01 02:00:00", 99.0), (4, "2024-01-04 12:00:00", 7.0)], [(5, "2024-01-20 00:00:00", 1.0)], [(6, "2024-01-21 00:00:00", 1.0)]]
    for i, rows in enumerate(files):
        df = spark.createDataFrame([(e, t, 1, "a", v) for e, t, v in rows], "event_id long, ts string, user_id long, event_type string, value double")
        df.withColumn("ts", F.to_timestamp("ts")).coalesce(1).write.parquet(str(tmp_path / f"f{i}"))
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "f*"))
    out = window_max(deduplicated(stream, "1 day"), "1 day")
    q = out.writeStream.outputMode("append").format("memory").queryName("windows").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    got = {str(r.start)[:10]: (r.top, r.n) for r in spark.table("windows").collect()}
    assert got["2024-01-01"] == (5.0, 1) and got["2024-01-04"] == (7.0, 1)


def test_other_aggregates_cannot_stream(spark, sf):
    from peakcube.streaming.maintain import Maintained

    cube = catalog.CUBES["supp_cents"]
    with pytest.raises(ValueError):
        Maintained(None, replace(cube.spec), "").apply(cube.load(spark, sf), 0)


@pytest.mark.parametrize("folds, peak, least", [((2, 2), "first", False), ((3, 2), "first", True), ((2, 1), "none", False)])
def test_packing_folds_as_spark_does(spark, folds, peak, least):
    """Workers fold the lowest packed rank: ranks above it equal Spark's, ties and absent cells included."""
    shape = Shape((37, 22), folds)
    cells = spark.range(37 * 22).select(F.expr("id div 22").alias("x1"), (F.col("id") % 22).alias("x2"), F.expr("cast(pmod(xxhash64(id), 9) as double)").alias("val")).filter("pmod(xxhash64(id, 1), 3) > 0")
    p = build_pyramid(cells, shape, peak, least)
    for low in (0, 2):
        packed = bestfirst.pack(p, low)
        for k in range(low, shape.height + 1):
            values, peaks = packed.values[k - low], packed.peaks[k - low]
            there = {(r.x1, r.x2): r for r in p.ranks[k].collect()}
            for cell in product(*map(range, shape.rank_sizes(k))):
                if cell not in there:
                    assert values[cell] != values[cell]
                else:
                    assert values[cell] * (-1 if least else 1) == there[cell].val
                    assert peaks[cell] == (-1 if peak == "none" else there[cell].peak)


def test_search_below_the_broadcast_bound(spark, monkeypatch):
    """Rank tables over the bound are not joined whole: only cells below open parts are folded, with the same answers and probes."""
    from peakcube.operators import pyramid

    shape = Shape((24, 15), (2, 2))
    cells = spark.range(360).select(F.expr("id div 15").alias("x1"), (F.col("id") % 15).alias("x2"), F.expr("pmod(xxhash64(id), 500)").alias("val")).filter("pmod(xxhash64(id, 1), 3) > 0")
    q = B.random_boxes(spark, 15, shape)
    rows = lambda df: sorted(map(tuple, df.collect()))
    want = rows(levelwise.range_max(q, build_pyramid(cells, shape)))
    monkeypatch.setattr(pyramid, "BROADCAST_CELLS", 30)
    found = levelwise.range_max(q, build_pyramid(cells, shape))
    assert rows(found) == want
    assert "Range (0, 360" not in sqlapi.plan_text(found)  # the cells are not in the search's plan


def test_shape_is_that_of_the_cells(spark):
    """Sizes from records: records that make no cell do not count."""
    from peakcube.operators.cells import record_shape

    rows = spark.createDataFrame([(2, 3, 1.0), (9, -1, 5.0), (7, 1, None), (8, 2, float("nan"))], "a long, b long, v double")
    spec = CubeSpec((Dim("a"), Dim("b")), "v")
    assert record_shape(rows, spec) == infer_shape(build_cells(rows, spec))


def test_stored_sparse_cube(spark, tmp_path, monkeypatch):
    """A cube with few records in many cells: the tile rank rises until the upper ranks can be packed, tiles are maps."""
    from peakcube.operators import stored

    monkeypatch.setattr(bestfirst, "PACKED_CELLS", 500)
    monkeypatch.setattr(stored, "TILE_CELLS", 64)
    shape = Shape((90, 70, 40), (2, 2, 2))
    cells = spark.range(600).selectExpr("pmod(xxhash64(id), 90) as x1", "pmod(xxhash64(id, 1), 70) as x2", "pmod(xxhash64(id, 2), 40) as x3", "cast(id % 97 as double) as val").groupBy("x1", "x2", "x3").agg(F.max("val").alias("val"))
    q = B.random_boxes(spark, 40, shape)
    st = stored.store(build_pyramid(cells, shape), str(tmp_path / "st"), 1)
    assert st.tile_rank == bestfirst.packed_from(shape) > 1
    want = {r.qid: r.val for r in q.join(cells, B.contains_point([F.col(x) for x in shape.xs], 3)).groupBy("qid").agg(F.max("val").alias("val")).collect()}
    assert {r.qid: r.val for r in stored.range_max_stored(q, st).collect() if r.val is not None} == want


@pytest.mark.parametrize("sizes, folds, hole, values", [((61, 47), (2, 2), 0.0, 10**6), ((40, 33), (3, 2), 0.4, 12), ((90,), (4,), 0.2, 30), ((11, 9, 13), (2, 1, 3), 0.9, 50)])
def test_searches_together_as_singly(sizes, folds, hole, values):
    """Many queries in whole arrays take the steps of one after the other: values, places, counts, queues and open boxes agree."""
    import numpy as np

    rng = np.random.default_rng(3)
    cells = rng.integers(0, values, sizes).astype(float)
    cells[rng.random(sizes) < hole] = np.nan
    whole = bestfirst.Lowest(0, cells, None).packed(Shape(sizes, folds))
    lo = np.stack([rng.integers(-2, s, 40) for s in sizes], axis=1)
    hi = lo + np.stack([rng.integers(0, s + 3, 40) for s in sizes], axis=1)
    lo[0], hi[0] = 0, sizes
    d = len(sizes)
    for low in (0, 1):
        packed = bestfirst.Packed(whole.shape, low, whole.values[low:], whole.peaks[low:])
        for options in ({"use_peak": False}, {"top_probe": True}, *({"order": x} for x in bestfirst.ORDERS)):
            f = bestfirst.search_together(packed, lo, hi, **options)
            left = sorted(r for block in f.open for r in block.tolist())
            want = [bestfirst.search(packed, a, b, **options) for a, b in zip(lo.tolist(), hi.tolist(), strict=True)]
            got = [(v if some else None, at if some else None, *n) for some, v, at, *n in zip(f.some, f.best, f.spot, f.probes, f.pops, f.pushes, f.longest, strict=True)]
            assert got == [w[:6] for w in want]
            assert left == sorted([i, *a, *b] for i, w in enumerate(want) for a, b in w[6]) and all(len(r) == 1 + 2 * d for r in left)
    for use_peak in (True, False):
        f = bestfirst.walk_together(whole, lo, hi, use_peak)
        want = [bestfirst.search(whole, a, b, use_peak=use_peak, prune=False) for a, b in zip(lo.tolist(), hi.tolist(), strict=True)]
        assert [(v if some else None, *n) for some, v, *n in zip(f.some, f.best, f.probes, f.pops, f.pushes, strict=True)] == [(w[0], *w[2:5]) for w in want]


@pytest.mark.parametrize("peak, least", [("first", False), ("first", True), ("none", False)])
def test_small_ranks_share_a_grouping(spark, monkeypatch, peak, least):
    """Ranks above the first small one: the folds' cells, values and peaks, without a chain of folds for each."""
    from peakcube.operators import pyramid

    monkeypatch.setattr(pyramid, "BROADCAST_CELLS", 60)
    rng = random.Random(5)
    cells = spark.createDataFrame([(i, j, rng.randrange(9)) for i in range(37) for j in range(21) if rng.random() < 0.7], "x1 long, x2 long, val int")
    p = build_pyramid(cells, Shape((37, 21), (2, 3)), peak, least)
    rows = lambda df: sorted(map(str, (tuple(r[c] for c in ("x1", "x2", "val", "peak")) for r in df.collect())))
    up, every = p.lifted(), p.table()
    assert 0 < up.kept < p.shape.height - 1
    for k, rank in enumerate(p.ranks):
        assert rows(up.ranks[k]) == rows(rank) == rows(every.filter(F.col("rank") == k)), k
    folds = lambda df: df._jdf.queryExecution().optimizedPlan().toString().count("Aggregate [")
    assert folds(up.ranks[-1]) == 0 and folds(every) < sum(range(p.shape.height + 1))


@pytest.mark.parametrize("least", [False, True])
def test_higher_ranks_come_straight_from_records(spark, monkeypatch, least):
    """Records of one cell need not be brought together first: ranks and answers are the same, with one exchange less."""
    from peakcube.operators import pyramid

    shape = Shape((24, 15), (2, 2))
    rows = spark.range(900).select(F.expr("pmod(xxhash64(id), 24)").alias("x1"), F.expr("pmod(xxhash64(id, 1), 15)").alias("x2"), F.expr("cast(pmod(xxhash64(id, 2), 300) as double)").alias("val"))
    cells = rows.groupBy("x1", "x2").agg((F.min if least else F.max)("val").alias("val"))
    plain, both = build_pyramid(cells, shape, least=least), build_pyramid(cells, shape, least=least, records=rows)
    for k in range(shape.height + 1):
        assert sorted(both.straight(k).collect()) == sorted(plain.ranks[k].collect())
    exchanges = lambda df: df._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning")
    assert exchanges(both.straight(2)) < exchanges(plain.straight(2))
    q = B.random_boxes(spark, 15, shape)
    rows_of = lambda df: sorted(map(tuple, df.collect()))
    want = rows_of(levelwise.range_max(q, plain))
    monkeypatch.setattr(pyramid, "BROADCAST_CELLS", 30)
    monkeypatch.setattr(bestfirst, "PACKED_CELLS", 60)
    assert rows_of(levelwise.range_max(q, both)) == want
    assert [r[:2] for r in rows_of(bestfirst.range_max_hybrid(q, both))] == [r[:2] for r in want]
