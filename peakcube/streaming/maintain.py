"""Streams of events: windowed maxima, and pyramids kept up to date by micro-batches."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from peakcube.functions.shape import encode
from peakcube.operators.cells import AGGREGATES, CubeSpec
from peakcube.operators.maintain import apply_changes, grow
from peakcube.operators.pyramid import Pyramid
from peakcube.operators.stored import Stored, change_stored, grow_stored


def timed(events: DataFrame, late: str | None = None) -> DataFrame:
    """Events with ts as a zoned timestamp; with a watermark if late is given."""
    out = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return out.withWatermark("ts", late) if late else out


def window_max(events: DataFrame, size: str, slide: str | None = None, keys: tuple[str, ...] = ("event_type",)) -> DataFrame:
    """start, keys, top and n by tumbling (or, with slide, sliding) windows of ts; batch or stream."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    out = events.groupBy(w.alias("w"), *keys).agg(F.max("value").alias("top"), F.count(F.lit(1)).alias("n"))
    return out.select(F.col("w.start").alias("start"), *keys, "top", "n")


def session_max(events: DataFrame, gap: str, keys: tuple[str, ...] = ("user_id",)) -> DataFrame:
    """start, end of sessions by key with their largest value; batch or stream."""
    out = events.groupBy(F.session_window("ts", gap).alias("w"), *keys).agg(F.max("value").alias("top"), F.count(F.lit(1)).alias("n"))
    return out.select(*keys, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "top", "n")


@dataclass
class Maintained:
    """A pyramid that follows a stream. Readers take .pyramid; versions are written, then swapped in."""

    pyramid: Pyramid
    spec: CubeSpec
    folder: str
    version: int = 0

    def apply(self, batch: DataFrame, epoch: int) -> None:
        """One micro-batch: its cells' new values, then one upward sweep. Values only rise, so a
        late event is a raise of an old cell, and a batch that runs twice changes nothing more.
        Coordinates past the sizes (new days, new users) grow the pyramid first; as in build_cells,
        events without a measure or with a coordinate missing or below 0 have no cell."""
        if self.spec.agg != "max":
            raise ValueError("a stream keeps maxima; other aggregates need their inputs")
        spark, xs = batch.sparkSession, self.pyramid.shape.xs
        new = encode(batch, list(self.spec.dims)).select(*xs, F.expr(self.spec.measure).alias("v")).groupBy(*xs).agg(AGGREGATES["max"]("v").alias("v"))
        new = new.filter(F.col("v").isNotNull())
        for x in xs:
            new = new.filter(F.col(x) >= 0)
        most = new.agg(*(F.max(x) for x in xs)).first()
        sizes = tuple(s if m is None else max(s, m + 1) for s, m in zip(self.pyramid.shape.sizes, most, strict=True))
        base = self.pyramid if sizes == self.pyramid.shape.sizes else grow(self.pyramid, sizes)
        old = base.ranks[0].select(*xs, "val")
        mods = new.join(old, xs, "left").filter(F.col("val").isNull() | (F.col("v") > F.col("val"))).select(*xs, F.col("v").alias("new_val"))
        after, _ = apply_changes(base, mods)
        ranks = []
        for k, r in enumerate(after.ranks):
            path = f"{self.folder}/v{epoch:06d}/rank={k}"
            r.write.mode("overwrite").parquet(path)
            ranks.append(spark.read.schema(r.schema).parquet(path))
        self.pyramid, self.version = Pyramid(after.shape, ranks, after.peak, after.least), epoch


@dataclass
class MaintainedStore:
    """A pyramid stored by tile that follows a stream: a batch reads and writes only the shelves of its tiles."""

    stored: Stored
    spec: CubeSpec
    folder: str

    def apply(self, batch: DataFrame, epoch: int) -> None:
        """One micro-batch, as in Maintained. New days or users that pass the sizes need a new store."""
        if self.spec.agg != "max":
            raise ValueError("a stream keeps maxima; other aggregates need their inputs")
        xs = self.stored.shape.xs
        new = encode(batch, list(self.spec.dims)).select(*xs, F.expr(self.spec.measure).alias("v")).groupBy(*xs).agg(F.max("v").alias("new_val"))
        new = new.filter(F.col("new_val").isNotNull())
        for x in xs:
            new = new.filter(F.col(x) >= 0)
        most = new.agg(*(F.max(x) for x in xs)).first()
        sizes = tuple(s if m is None else max(s, m + 1) for s, m in zip(self.stored.shape.sizes, most, strict=True))
        if sizes != self.stored.shape.sizes:
            self.stored = grow_stored(self.stored, sizes, f"{self.folder}/grown-{epoch:06d}")
        self.stored, _ = change_stored(self.stored, new, raises=True)


def maintain_stream(stream: DataFrame, kept: Maintained | MaintainedStore, checkpoint: str) -> StreamingQuery:
    """Start the stream that maintains kept, one available batch after another."""
    return stream.writeStream.foreachBatch(kept.apply).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def deduplicated(events: DataFrame, late: str) -> DataFrame:
    """Events once each by event_id, within the watermark."""
    return timed(events, late).dropDuplicatesWithinWatermark(["event_id"])


def split_late(batch: DataFrame, watermark: Column) -> tuple[DataFrame, DataFrame]:
    """Events in time, and those before the watermark, which go to a batch table of changes. Without a time: late."""
    late = F.coalesce(F.col("ts") < watermark, F.lit(True))
    return batch.filter(~late), batch.filter(late)
