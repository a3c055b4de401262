"""Joins along time: the last value before a moment, and pairs of events close to each other."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from peakcube.functions.boxes import both


def _slot(at: str, seconds: int) -> Column:
    return F.expr(f"unix_micros(cast({at} as timestamp)) div {seconds * 1_000_000}")


def _known(df: DataFrame, cols: list[str]) -> Column:
    return both([F.col(c).isNotNull() for c in cols])


def as_of(left: DataFrame, right: DataFrame, keys: list[str], at: str, value: str, seconds: int) -> DataFrame:
    """left with seen_at and seen: time and value of the last right row of the same keys, not after left's time.

    Time is cut into slots, so a key's rows are dealt over many tasks; from slot to slot only one row
    a key goes on. Among right rows of one time the largest value counts, null last. Left rows without
    a key or time stay, with nothing seen; such right rows are never seen.
    """
    here = _known(left, [*keys, at])
    hit = F.struct(F.col(at).alias("t"), F.col(value).alias("v"))
    asked = left.filter(here).select(*keys, F.col(at).alias("_at"), F.lit(1).alias("_side"), F.struct(*left.columns).alias("_row"))
    known = right.filter(_known(right, [*keys, at])).select(*keys, F.col(at).alias("_at"), F.lit(0).alias("_side"), hit.alias("_hit"))
    rows = asked.unionByName(known, allowMissingColumns=True).withColumn("_slot", _slot("_at", seconds))
    slots = rows.groupBy(*keys, "_slot").agg(F.max("_hit").alias("_hit"))
    earlier = Window.partitionBy(*keys).orderBy("_slot").rowsBetween(Window.unboundedPreceding, -1)
    carried = slots.select(*keys, "_slot", F.last("_hit", ignorenulls=True).over(earlier).alias("_carried"))
    within = Window.partitionBy(*keys, "_slot").orderBy("_at", "_side", "_hit").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    seen = rows.withColumn("_seen", F.last("_hit", ignorenulls=True).over(within)).filter("_side = 1").join(carried, [*keys, "_slot"])
    found = seen.select("_row.*", F.coalesce("_seen", "_carried").alias("_seen")).select(*left.columns, F.col("_seen.t").alias("seen_at"), F.col("_seen.v").alias("seen"))
    return found.unionByName(left.filter(~here), allowMissingColumns=True)


def pairs_within(left: DataFrame, right: DataFrame, key: str, at: str, seconds: int) -> DataFrame:
    """Pairs (l, r as structs) of one key with r's time from l's time up to so many seconds later; batch or stream.

    Slots of time are part of the join key, so a hot key is dealt over many tasks. On streams both
    sides need watermarks on their time; the bound on times lets old state go.
    """
    ls = left.select(F.col(key).alias("_key"), F.col(at).alias("_from"), _slot(at, seconds).alias("_slot"), F.struct(*left.columns).alias("l"))
    slot = _slot(at, seconds)
    rs = right.select(F.col(key).alias("_rkey"), F.col(at).alias("_to"), F.explode(F.array(slot, slot - 1)).alias("_rslot"), F.struct(*right.columns).alias("r"))
    near = F.expr(f"_key = _rkey AND _slot = _rslot AND _to >= _from AND _to <= _from + INTERVAL {seconds} SECONDS")
    return ls.join(rs, near).select("l", "r")
