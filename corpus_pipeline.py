"""A training corpus from documents: language, near duplicates, leaks, mix, token files.

Each stage takes (spark, docs, sf_dir) and judges every document it is given; all but the last
return rows with the columns of documents. Rows are told apart by their doc_id and a hash of the
text together, in one column KEY, so null and repeated doc_ids are safe; extra columns travel along,
whatever their names but the two that begin with pipeline_.

Null texts are rejected by the first stage, as they have no letters. An empty table stays empty.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from peakcube.llm import decontaminate, language, mixing, near_dedup, repeats, store, token_files
from peakcube.llm.queries import tokenizer_path

#: Similarity in per cent from which the near-duplicate stage links documents; op2's own is 85.
NEAR = 80
KEY, TIMES = "pipeline_row_key", "pipeline_copies"


def _keyed(docs: DataFrame) -> DataFrame:
    """docs with KEY, the same pair that tells rows apart in the operators: equal for equal rows alone."""
    ord_ = F.coalesce(F.col("doc_id").cast("long"), F.lit(-(2**63)))
    return docs.withColumn(KEY, F.struct(ord_.alias(repeats.ROW[0]), F.xxhash64("text").alias(repeats.ROW[1])))


def _as_id(docs: DataFrame, *columns: str) -> DataFrame:
    """The columns with KEY for doc_id."""
    return _keyed(docs).select(F.col(KEY).alias("doc_id"), *columns)


def _chosen(docs: DataFrame, keys: DataFrame, how: str = "left_semi") -> DataFrame:
    """docs whose key is (not) among keys, a small table; the texts are dealt out once."""
    return _keyed(docs).join(keys.hint("shuffle_hash"), KEY, how).drop(KEY)


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of a language that the model is sure of; all with letters where nothing is labelled."""
    drawn = language.sample(docs.select("doc_id", "text", "lang"))
    if not drawn:
        return docs.filter(language.has_letters(F.col("text")))
    languages, table = language.fit(drawn)
    rows = language.document_rows(_as_id(docs, "text", "source"))
    good = language.identify(rows, languages, table).filter("accepted").select(F.col("id").alias(KEY)).distinct()
    return _chosen(docs, good)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group: the one with the smallest doc_id. Documents without words stay."""
    found = near_dedup.near_duplicates(docs.select("doc_id", "text"), NEAR)
    key = F.struct(*repeats.ROW)
    own = F.when(F.col("group").isNull(), key)
    first = F.min(F.struct(F.col("doc_id").isNull().alias("last"), key.alias("key"))).alias("first")
    kept = found.groupBy("group", own.alias("own")).agg(first).select(F.col("first.key").alias(KEY)).distinct()
    return _keyed(docs).join(kept.hint("shuffle_hash"), KEY, "left_semi").dropDuplicates([KEY]).drop(KEY)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that do not hold a benchmark passage."""
    benchmark = spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", "text")
    found = decontaminate.decontaminate(_as_id(docs, "text"), benchmark)
    return _chosen(docs, found.filter("contaminated").select(F.col("doc_id").alias(KEY)).distinct(), "left_anti")


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it."""
    mixed = mixing.mix(_as_id(docs, "text", "source"))
    copies = mixed.filter("copies > 0").groupBy(F.col("doc_id").alias(KEY)).agg(F.max("copies").alias(TIMES))
    taken = _keyed(docs).join(copies.hint("shuffle_hash"), KEY)
    return taken.withColumn(KEY, F.explode(F.sequence(F.lit(1), F.col(TIMES).cast("int")))).select(docs.columns)


def write_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The corpus as token files, read back: doc_id, start, n_tokens, ids_crc32."""
    return token_files.token_output(docs.select("doc_id", "text"), tokenizer_path())


STAGES = [
    ("language ID", identify_language),
    ("near duplicates", drop_near_duplicates),
    ("benchmark decontamination", drop_leaks),
    ("source mix", mix_sources),
    ("token files", write_tokens),
]

#: The model fit, the sketch and the tokenizer have no SQL form; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each one's result is a written table."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = store.written(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return docs
