"""Language ID by Bayesian evidence fusion.

log posterior(l) = log host prior(l) + text evidence(l) + declared evidence(l) + suffix evidence(l).

Text evidence is the mean log-likelihood of the text's byte trigrams (letters in lower case, all
else blank) under each language, times the number of trigrams up to CREDIT: overlapping trigrams
are not independent, so a long text counts as CREDIT of them. The trigram tables are fitted on at
most SAMPLE labelled texts of at most SAMPLE_BYTES together, whole ones, in equal parts from the
LANGUAGES labels with most texts, drawn by a hash of the text; these bounds are parameters.
A declared markup language and a country suffix are each right with a given reliability; one that
names none of the languages says nothing. Host priors are smoothed from host to registered domain
to all rows, with counts of text-only decisions from grouped aggregations over all rows.

One more hypothesis, none of these, takes part in the normalisation, with prior NONE: its trigrams
are drawn half from the letters' frequencies pooled over the languages (three letters apart from
each other) and half evenly over the table. Text of a language that was not fitted and random
letters are nearer to it than to any fitted language, whose own words are far above it. A declared
or country language speaks against it as against the other languages. It has no part in host priors.

A row is rejected (accepted = false) if it has no letters or no language has a posterior of
FLOOR. Nulls: a null text has no letters; null url, html, host or language give no evidence.
Repeated rows each give a row; other columns are ignored. An empty table gives no rows. Where there
is no labelled text to fit, no language is named and every row with letters is accepted.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import store, textkit

SAMPLE, SAMPLE_BYTES, LANGUAGES = 4000, 64 << 20, 200
CREDIT = 60
FLOOR = 0.5
NONE = 0.01
BITS = 16
STRENGTH = 20.0
DECLARED, SUFFIX = 0.9, 0.8
#: Country suffixes and their languages; fixed values.
SUFFIXES = {"de": "de", "at": "de", "fr": "fr", "es": "es", "mx": "es", "ar": "es", "uk": "en", "us": "en", "au": "en", "ie": "en", "it": "it", "nl": "nl", "pt": "pt", "br": "pt", "pl": "pl"}
PIECE = 1 << 20


def _classes() -> np.ndarray:
    out = np.full(256, 0x20, np.uint8)
    for c in (*range(0x61, 0x7B), *range(0x80, 0x100)):
        out[c] = c
    out[0x41:0x5B] = np.arange(0x61, 0x7B)
    return out


LETTER = _classes()


def trigrams(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Table rows of all byte trigrams (0: blank or across texts), the texts' byte bounds, and which bytes are of letters."""
    body, at = textkit.spans(pc.fill_null(texts, ""))
    wide = LETTER[body].astype(np.uint32)
    if len(wide) < 3:
        return np.zeros(0, np.int64), at, wide != 0x20
    raw = wide[:-2] << np.uint32(16) | wide[1:-1] << np.uint32(8) | wide[2:]
    code = (raw * np.uint32(2654435761) >> np.uint32(32 - BITS)).astype(np.int64)
    code[raw == 0x202020] = 0
    for back in (1, 2):
        cross = at[1:-1] - back
        code[cross[(cross >= 0) & (cross < len(code))]] = 0
    return code, at, wide != 0x20


def _sums(values: np.ndarray, at: np.ndarray) -> np.ndarray:
    total = np.concatenate([[0.0], np.cumsum(values, dtype=np.float64)])
    ends = np.minimum(at, len(values))
    return total[ends[1:]] - total[ends[:-1]]


def background(letters: np.ndarray) -> np.ndarray:
    """Chances of the table's rows when no language is known, from the frequencies of the 256 bytes."""
    classes = np.unique(LETTER)
    share = letters[classes] / max(1.0, letters.sum()) * 0.999 + 0.001 / len(classes)
    x = classes.astype(np.uint32)
    raw = (x[:, None, None] << np.uint32(16) | x[None, :, None] << np.uint32(8) | x).ravel()
    chance = (share[:, None, None] * share[None, :, None] * share).ravel()
    chance[raw == 0x202020] = 0
    pooled = np.bincount((raw * np.uint32(2654435761) >> np.uint32(32 - BITS)).astype(np.int64), chance, 1 << BITS)
    return (pooled / pooled.sum() + 1 / (1 << BITS)) / 2


def fit(rows: list[tuple[str, str]]) -> tuple[list[str], np.ndarray]:
    """Languages and a table of log-likelihoods by trigram, relative to all languages' mean: a row for each and a last one for none of them."""
    languages = sorted({lang for lang, _ in rows})
    counts, letters = np.full((len(languages), 1 << BITS), 0.05), np.zeros(256)
    for i, lang in enumerate(languages):
        texts = pa.array([t for x, t in rows if x == lang], pa.string())
        code, _, _ = trigrams(texts)
        counts[i] += np.bincount(code, minlength=1 << BITS)
        own = np.bincount(LETTER[textkit.spans(texts)[0]], minlength=256)
        letters += own / max(1, own.sum())
    counts[:, 0] = 0.05  # blanks carry no evidence, so they take no share from a language
    logs = np.log(np.vstack([counts / counts.sum(axis=1, keepdims=True), background(letters)]))
    logs -= logs[:-1].mean(axis=0)
    logs[:, 0] = 0
    return languages, logs.astype(np.float32)


def sample(docs: DataFrame, label: str = "lang", most: int = SAMPLE, most_bytes: int = SAMPLE_BYTES) -> list[tuple[str, str]]:
    """(label, text) of different labelled texts, as many of each label as fit, within the bounds; independent of row order."""
    labelled = docs.filter(F.col(label).isNotNull() & F.col("text").isNotNull()).select(F.col(label).alias("label"), "text")
    hashed = labelled.select("label", F.pmod(F.xxhash64("text"), F.lit(1 << 40)).alias("h"), F.octet_length("text").alias("n"))
    kinds = hashed.groupBy("label").agg(F.approx_count_distinct("h").alias("c")).orderBy(F.desc("c"), "label").limit(LANGUAGES).collect()
    if not kinds:
        return []
    quota = max(1, most // len(kinds))
    enough = max(4 * quota, 100)  # of more texts than that, about twice the quota are looked at
    share = {r["label"]: (1 << 40) if r["c"] <= enough else int((1 << 40) * max(2 * quota, 50) / r["c"]) for r in kinds}
    limits = F.broadcast(docs.sparkSession.createDataFrame(list(share.items()), "label string, below long"))
    near = hashed.join(limits, "label").filter("h < below").groupBy("label", "h").agg(F.min("n").alias("n")).orderBy("label", "h").collect()
    chosen, held, taken = [], 0, dict.fromkeys(share, 0)
    for r in sorted(near, key=lambda r: (r["h"], r["label"])):
        if taken[r["label"]] < quota and held + r["n"] <= most_bytes:
            chosen.append((r["label"], r["h"]))
            taken[r["label"]] += 1
            held += r["n"]
    if not chosen:
        return []
    keys = F.broadcast(docs.sparkSession.createDataFrame(chosen, "label string, h long"))
    found = labelled.withColumn("h", F.pmod(F.xxhash64("text"), F.lit(1 << 40))).join(keys, ["label", "h"]).groupBy("label", "h").agg(F.min("text").alias("text"))
    return sorted((r["label"], r["text"]) for r in found.collect())


TAGS = re.compile(r"(?is)<(script|style)\b.*?</\1\s*>|<!--.*?-->|<[^>]*>|&\w+;")
HTML_LANG = r"(?is)<html\b[^>]*?\blang\s*=\s*[\"']?([a-z]{2})"
HOST = r"^[^:]*://([^/?#:]*)"


def _scored(rows: DataFrame, languages: list[str], table: np.ndarray, markup: bool) -> DataFrame:
    """rows (id, host, declared, suffix, text) with letters and the text evidence of each language, and last of none of them."""
    store.prepare(rows.sparkSession)
    sent = rows.sparkSession.sparkContext.broadcast(table)  # 2**BITS numbers a language

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        logs = sent.value
        for batch in batches:
            for first, piece in textkit.pieces(batch.column(4), PIECE):
                if markup:
                    piece = pa.array([TAGS.sub(" ", x or "") for x in piece.to_pylist()], pa.string())
                code, at, letter = trigrams(piece)
                n = _sums(code > 0, at)
                each = np.maximum(n, 1)
                scores = np.stack([_sums(one[code], at) for one in logs], axis=1) / each[:, None] * np.minimum(n, CREDIT)[:, None]
                flat = pa.ListArray.from_arrays(pa.array(np.arange(len(n) + 1) * len(logs), pa.int32()), pa.array(scores.ravel()))
                yield pa.RecordBatch.from_arrays([*(c.slice(first, len(piece)) for c in batch.columns[:4]), pa.array(_sums(letter, at).astype(np.int64)), flat], ["id", "host", "declared", "suffix", "letters", "evidence"])

    return rows.select("id", "host", "declared", "suffix", "text").mapInArrow(task, f"id {rows.schema['id'].dataType.simpleString()}, host string, declared string, suffix string, letters long, evidence array<double>")


def _numbers(values: list[float]) -> Column:
    return F.array(*(F.lit(float(x)) for x in values))


def identify(rows: DataFrame, languages: list[str], table: np.ndarray, markup: bool = False) -> DataFrame:
    """id, language, posterior, accepted for rows (id, host, declared, suffix, text)."""
    spark, k = rows.sparkSession, len(languages)
    scored = store.written(_scored(rows, languages, table, markup), "evidence")
    domain = F.coalesce(F.regexp_extract("host", r"([^.]+\.[^.]+)$", 1), F.lit(""))
    own = scored.withColumn("host", F.coalesce("host", F.lit(""))).withColumn("domain", F.when(domain == "", F.col("host")).otherwise(domain))
    best = F.array_position("evidence", F.array_max("evidence")) - 1  # k: none of the languages, which is no vote
    votes = own.filter("letters > 0").select("host", "domain", best.alias("best"))
    tally = [F.sum((F.col("best") == i).cast("double")).alias(f"c{i}") for i in range(k)]
    by_host = store.written(votes.groupBy("host", "domain").agg(*tally), "hosts")
    total = by_host.agg(*(F.sum(f"c{i}").alias(f"c{i}") for i in range(k))).first()
    all_ = [(total[i] or 0.0) + STRENGTH / k for i in range(k)]
    base = _numbers([x / sum(all_) for x in all_])

    def smoothed(prior: Column) -> Column:
        counts = F.array(*(F.col(f"c{i}") for i in range(k)))
        n = F.aggregate(counts, F.lit(0.0), lambda a, x: a + x)
        return F.zip_with(counts, prior, lambda c, p: (c + STRENGTH * p) / (n + STRENGTH))

    by_domain = by_host.groupBy("domain").agg(*(F.sum(f"c{i}").alias(f"c{i}") for i in range(k))).select("domain", smoothed(base).alias("domain_prior"))
    priors = by_host.join(by_domain, "domain").select("host", smoothed(F.col("domain_prior")).alias("prior"))

    def said(column: str, reliability: float) -> Column:
        right, wrong = np.log(reliability), np.log((1 - reliability) / max(1, k - 1))
        return F.when(F.col(column).isin(languages), F.array(*(F.when(F.col(column) == x, float(right)).otherwise(float(wrong)) for x in languages), F.lit(float(wrong)))).otherwise(_numbers([0.0] * (k + 1)))

    fused = own.join(priors, "host", "left").withColumn("prior", F.coalesce("prior", base))
    add = lambda a, b: F.zip_with(a, b, lambda x, y: x + y)
    logs = add(add(F.col("evidence"), F.concat(F.transform("prior", lambda p: F.log(p * (1 - NONE))), _numbers([np.log(NONE)]))), add(said("declared", DECLARED), said("suffix", SUFFIX)))
    fused = fused.withColumn("logs", logs).withColumn("top", F.array_max(F.slice("logs", 1, k))).withColumn("high", F.array_max("logs"))
    mass = F.aggregate(F.transform("logs", lambda x: F.exp(x - F.col("high"))), F.lit(0.0), lambda a, x: a + x)
    fused = fused.withColumn("posterior", F.round(F.exp(F.col("top") - F.col("high")) / mass, 6))
    named = F.element_at(F.array(*(F.lit(x) for x in languages)), F.array_position("logs", F.col("top")).cast("int"))
    sure = (F.col("letters") > 0) & (F.col("posterior") >= FLOOR)
    return fused.select("id", F.when(F.col("letters") > 0, named).alias("language"), F.when(F.col("letters") > 0, F.col("posterior")).alias("posterior"), F.coalesce(sure, F.lit(False)).alias("accepted"))


def document_rows(docs: DataFrame) -> DataFrame:
    """Documents as rows to identify: the source is the host; no markup, no address."""
    nothing = F.lit(None).cast("string")
    return docs.select(store.identity(docs, "doc_id").alias("id"), F.col("source").alias("host"), nothing.alias("declared"), nothing.alias("suffix"), "text")


def page_rows(pages: DataFrame) -> DataFrame:
    """Pages as rows to identify: host and suffix from the url, declared language from the markup."""
    host = F.lower(F.regexp_extract(F.coalesce("url", F.lit("")), HOST, 1))
    ending = F.element_at(F.split("host", r"\."), -1)
    named = F.create_map(*(F.lit(x) for pair in SUFFIXES.items() for x in pair))
    declared = F.nullif(F.lower(F.regexp_extract(F.coalesce("html", F.lit("")), HTML_LANG, 1)), F.lit(""))
    return pages.select(F.col("page_id").cast("long").alias("id"), host.alias("host"), declared.alias("declared"), F.col("html").alias("text")).withColumn("suffix", F.element_at(named, ending))


def has_letters(text: Column) -> Column:
    """Whether a text has a byte that counts as of a letter."""
    return F.coalesce(text.rlike(r"[A-Za-z\x{80}-\x{10ffff}]"), F.lit(False))


def identify_documents(docs: DataFrame) -> DataFrame:
    """doc_id, language, posterior, accepted for every document; fitted on its labelled rows."""
    drawn = sample(docs.select("doc_id", "text", "lang"))
    if not drawn:
        return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.lit(None).cast("string").alias("language"), F.lit(None).cast("double").alias("posterior"), has_letters(F.col("text")).alias("accepted"))
    languages, table = fit(drawn)
    return identify(document_rows(docs), languages, table).withColumnRenamed("id", "doc_id")
