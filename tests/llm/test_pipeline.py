"""The pipeline's stages, each on its own input, and the checks of the dealt queries against DuckDB."""

import duckdb
import pytest
from pyspark.sql import functions as F

from peakcube.llm import mixing, near_dedup, queries
from test_operators import corpus, groups

import corpus_pipeline

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
STAGES = dict(corpus_pipeline.STAGES)


@pytest.fixture(scope="module")
def docs(spark):
    rows = corpus(2) + [(None, "no id at all here", "en", "s1", 17)]
    return spark.createDataFrame(rows, SCHEMA).withColumn("row_key", F.lit(1)).withColumn("copies", F.lit("x"))


def test_stages_keep_columns(spark, docs, sf):
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == docs.columns, name
        assert stage(spark, docs.limit(0), sf).count() == 0
    assert STAGES["token files"](spark, docs.limit(0), sf).count() == 0


def test_language_stage(spark, docs, sf):
    out = STAGES["language ID"](spark, docs, sf)
    gone = {r.doc_id for r in docs.select("doc_id").subtract(out.select("doc_id")).collect()}
    assert gone == {r[0] for r in corpus(2) if not (r[1] or "").strip()}


def test_near_duplicate_stage(spark, docs, sf):
    rows = [r for r in corpus(2)]
    kept = sorted(g[0] for g in set(groups(rows)) if g[3])
    out = sorted(r.doc_id for r in STAGES["near duplicates"](spark, docs.filter("doc_id is not null"), sf).collect())
    assert out == kept
    assert STAGES["near duplicates"](spark, docs.filter("doc_id is null"), sf).count() == 1


def test_near_duplicate_stage_links_from_80_per_cent(spark, sf):
    """One changed word of n distinct ones takes 5 of n - 4 shingles: 47/57 = 0.82 is linked here, 39/49 = 0.796 is not, and op2 links neither."""
    rows = []
    for k, n in enumerate((56, 48)):
        base = [f"p{k}w{i}" for i in range(n)]
        rows += [(2 * k, " ".join(base)), (2 * k + 1, " ".join([*base[: n // 2], "other", *base[n // 2 + 1 :]]))]
    pairs = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(r.doc_id for r in STAGES["near duplicates"](spark, pairs, sf).collect()) == [0, 2, 3]
    assert near_dedup.near_duplicates(pairs).filter("kept").count() == 4
    assert near_dedup.bands_of(85) == 28 and all((1 - (p / 100) ** near_dedup.ROWS) ** near_dedup.bands_of(p) <= near_dedup.MISSED for p in (50, 80, 85, 99))


def test_leak_stage(spark, docs, sf):
    item = spark.read.parquet(f"{sf}/benchmark.parquet").orderBy("item_id").first().text
    more = spark.createDataFrame([(900, f"before it {item} after it", "en", "s0", 1, 1, "x"), (901, "clean words", "en", "s0", 1, 1, "x")], docs.schema)
    out = {r.doc_id for r in STAGES["benchmark decontamination"](spark, more, sf).collect()}
    assert out == {901}


def test_mix_stage(spark, docs, sf):
    some = docs.filter("n_chars > 10 and doc_id <> 3")
    want = {r.doc_id: r.copies for r in mixing.mix(some).collect()}
    out = STAGES["source mix"](spark, some, sf).groupBy("doc_id").count().collect()
    assert sum(r["count"] for r in out) == pytest.approx(sum(want.values()), abs=3)


def test_run(spark, sf):
    out = corpus_pipeline.run(spark, sf).orderBy("start").collect()
    assert [r.start for r in out] == [sum(x.n_tokens for x in out[:i]) for i in range(len(out))]
    assert [r.doc_id for r in out] == sorted(r.doc_id for r in out)


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_oracles(spark, sf, name):
    con = duckdb.connect()
    for t in ("documents", "pages", "conversations", "benchmark"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    want = con.sql(queries.ORACLES[name])
    got = queries.QUERIES[name](spark, sf).select(want.columns)
    assert sorted(map(tuple, got.collect()), key=str) == sorted(want.fetchall(), key=str)
