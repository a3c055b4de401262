"""Box algebra, joins along time, bucketed tables and late events against brute force."""

import datetime as dt
import random
from itertools import product

from pyspark.sql import functions as F

from peakcube.functions import boxes as B
from peakcube.functions.shape import Shape
from peakcube.operators import cost, timejoin
from peakcube.operators.cells import infer_shape
from peakcube.operators.pyramid import build_pyramid
from peakcube.plans import sqlapi
from peakcube.sources import tables
from peakcube.streaming import maintain

START = dt.datetime(2024, 1, 1)


def cells_of(row, d):
    return set(product(*(range(row[f"lo{i}"], row[f"hi{i}"]) for i in range(1, d + 1))))


def test_subtract(spark):
    rng = random.Random(5)
    rows = []
    for n in range(60):
        sides = [sorted(rng.sample(range(7), 2)) for _ in range(4)]
        rows.append((n, *(s[0] for s in sides[:2]), *(s[1] for s in sides[:2]), *(s[0] for s in sides[2:]), *(s[1] for s in sides[2:])))
    names = ["qid", *B.columns(2), *(f"o_{c}" for c in B.columns(2))]
    df = spark.createDataFrame(rows, names)
    got = {}
    for r in B.subtract(df, 2).collect():
        part = cells_of(r, 2)
        assert part and not part & got.setdefault(r.qid, set())
        got[r.qid] |= part
    for r in df.collect():
        gone = set(product(range(r.o_lo1, r.o_hi1), range(r.o_lo2, r.o_hi2)))
        assert got.get(r.qid, set()) == cells_of(r, 2) - gone


def test_canonical_boxes(spark):
    """Cells of all ranks tile the box, none has a whole parent; the table function gives the same."""
    for sizes, folds in (((11, 6), (2, 2)), ((9, 10), (3, 3)), ((7, 5), (2, 1))):
        shape = Shape(sizes, folds)
        q = B.random_boxes(spark, 25, shape)
        rows = B.canonical(q, shape).collect()
        for box in q.collect():
            mine = [r for r in rows if r.qid == box.qid]
            parts = [cells_of(r, 2) for r in mine]
            assert sum(map(len, parts)) == len(set().union(*parts)) and set().union(*parts) == cells_of(box, 2)
            for r in mine:
                if r["rank"] < shape.height:
                    up = [(x // m * w, min((x // m + 1) * w, s)) for x, m, w, s in zip((r.x1, r.x2), folds, shape.span(r["rank"] + 1), sizes, strict=True)]
                    assert not set(product(*(range(*u) for u in up))) <= cells_of(box, 2)
    shape = Shape((11, 6), (2, 2))
    q = B.random_boxes(spark, 25, shape)
    sqlapi.register(spark, build_pyramid(spark.createDataFrame([(10, 5, 1.0)], "x1 long, x2 long, val double"), shape), "canon")
    q.createOrReplaceTempView("canon_boxes")
    sql = spark.sql("SELECT qid, c.rank, c.cell FROM canon_boxes, LATERAL canonical_boxes(array(lo1, lo2), array(hi1, hi2), array(11L, 6L), 2) c")
    want = {(r.qid, r["rank"], r.x1, r.x2) for r in B.canonical(q, shape).collect()}
    assert {(r.qid, r["rank"], *r.cell) for r in sql.collect()} == want


def test_in_lists(spark):
    rows = [(x, y, float((x * 37 + y * 11) % 101)) for x in range(9) for y in range(6)]
    cells = spark.createDataFrame(rows, "x1 long, x2 long, val double")
    p = build_pyramid(cells, infer_shape(cells, 2))
    for text, keep in (("a IN (0, 1, 5, 7) AND b >= 2", lambda x, y: x in (0, 1, 5, 7) and y >= 2), ("a in (3) and b in (0, 5)", lambda x, y: x == 3 and y in (0, 5)), ("a IN (99)", lambda x, y: False)):
        got = sqlapi.range_max_sql(p, text, ["a", "b"]).first()
        assert got.val == max((v for x, y, v in rows if keep(x, y)), default=None)


def test_as_of(spark):
    rng = random.Random(9)
    at = lambda: rng.choice([None, *(START + dt.timedelta(minutes=rng.randrange(400)) for _ in range(12))])
    key = lambda: rng.choice([None, 1, 1, 1, 2, 3])
    left = [(n, key(), at()) for n in range(150)]
    right = [(key(), at(), rng.choice([None, 1.0, 2.0, 3.0])) for _ in range(150)]
    ls = spark.createDataFrame(left, "n long, k long, ts timestamp_ntz")
    rs = spark.createDataFrame(right, "k long, ts timestamp_ntz, v double")
    got = {r.n: (r.seen_at, r.seen) for r in timejoin.as_of(ls, rs, ["k"], "ts", "v", 3600).collect()}
    assert len(got) == 150
    for n, k, t in left:
        known = [(rt, v is not None, v) for rk, rt, v in right if k is not None and t is not None and rk == k and rt is not None and rt <= t]
        best = max(known, key=lambda x: (x[0], x[1], x[2] or 0), default=(None, None, None))
        assert got[n] == (best[0], best[2])
    assert timejoin.as_of(ls.limit(0), rs, ["k"], "ts", "v", 3600).count() == 0
    assert timejoin.as_of(ls, rs.limit(0), ["k"], "ts", "v", 3600).filter("seen_at is not null").count() == 0


def test_pairs_batch_and_stream(spark, sf, tmp_path):
    rows = maintain.timed(tables.load_table(spark, sf, "events")).select("event_id", "user_id", "ts", "event_type")
    rows.repartition(1).write.parquet(str(tmp_path / "in"))
    ids = lambda df: df.select(F.col("l.event_id").alias("a"), F.col("r.event_id").alias("b"))
    split = lambda df: (df.filter("event_type = 'click'"), df.filter("event_type = 'purchase'"))
    want = {tuple(r) for r in ids(timejoin.pairs_within(*split(rows), "user_id", "ts", 86_400 * 3)).collect()}
    c, p = split(rows)
    naive = c.alias("c").join(p.alias("p"), F.expr("c.user_id = p.user_id AND p.ts BETWEEN c.ts AND c.ts + INTERVAL 3 DAYS"))
    assert want and want == {tuple(r) for r in naive.select("c.event_id", "p.event_id").collect()}
    stream = lambda: spark.readStream.schema(rows.schema).parquet(str(tmp_path / "in")).withWatermark("ts", "400 days")
    joined = ids(timejoin.pairs_within(split(stream())[0], split(stream())[1], "user_id", "ts", 86_400 * 3))
    q = joined.writeStream.format("memory").queryName("paired").outputMode("append").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert {tuple(r) for r in spark.table("paired").collect()} == want


def test_bucketed_join_has_no_exchange(spark, tmp_path):
    cells = spark.range(5000).selectExpr("id % 71 AS x1", "id div 71 AS x2", "id * 1.0D AS val")
    one = tables.save_bucketed(cells, "bucketed_one", ["x1", "x2"], 4, str(tmp_path / "one"))
    two = tables.save_bucketed(cells.withColumnRenamed("val", "other"), "bucketed_two", ["x1", "x2"], 4, str(tmp_path / "two"))
    joined = one.hint("merge").join(two, ["x1", "x2"])
    assert joined.count() == 5000 and "Exchange hashpartitioning" not in sqlapi.plan_text(joined)
    for t in ("bucketed_one", "bucketed_two"):
        spark.sql(f"DROP TABLE {t}")


def test_late_events_and_sets(spark):
    rows = spark.createDataFrame([(1, START), (2, START + dt.timedelta(hours=2)), (3, None)], "id long, ts timestamp")
    fresh, late = maintain.split_late(rows, F.lit(START + dt.timedelta(hours=1)))
    assert [r.id for r in fresh.collect()] == [2] and sorted(r.id for r in late.collect()) == [1, 3]
    a = spark.createDataFrame([(1, 2.0), (2, None), (3, 1.0), (3, 1.0)], "qid long, val double")
    b = spark.createDataFrame([(1, 2.0), (2, None), (3, 1.0), (4, 9.0)], "qid long, val double")
    assert tuple(cost.verify_sets(a, b).first()) == (1, 1, 3)
