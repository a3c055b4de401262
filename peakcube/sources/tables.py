"""Reading tables, and storing pyramids so that searches read only what they touch."""

from __future__ import annotations

import json

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from peakcube.functions.shape import Shape
from peakcube.operators.pyramid import Pyramid


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_boxes(spark: SparkSession, path: str, d: int, kind: str = "csv") -> DataFrame:
    """Boxes from CSV or JSON lines: qid, lo1..lod, hi1..hid."""
    schema = ", ".join(["qid long", *(f"lo{i} long" for i in range(1, d + 1)), *(f"hi{i} long" for i in range(1, d + 1))])
    reader = spark.read.schema(schema)
    return reader.csv(path, header=True) if kind == "csv" else reader.json(path)


def morton(xs: list[str], bits: int = 10) -> Column:
    """Interleaved bits of the coordinates: neighbours lie close in a file."""
    out = F.lit(0).cast("long")
    for b in range(bits):
        for i, x in enumerate(xs):
            out = out.bitwiseOR(F.shiftleft(F.shiftright(F.col(x), b).bitwiseAND(F.lit(1).cast("long")), b * len(xs) + i))
    return out


def write_pyramid(p: Pyramid, path: str, tile: int = 256) -> None:
    """One Parquet table by rank and tile, in Morton order within files, and the shape as JSON."""
    spark = p.ranks[0].sparkSession
    sides = p.table()
    number = F.lit(0).cast("long")
    for i, s in enumerate(p.shape.sizes, 1):
        number = number * (-(-s // tile)) + F.expr(f"x{i} div {tile}")
    bits = 62 // p.shape.d
    rows = sides.withColumn("tile", number)
    rows.repartition("rank", "tile").sortWithinPartitions("rank", "tile", morton(p.shape.xs, min(bits, 10))).write.partitionBy("rank", "tile").parquet(f"{path}/ranks")
    meta = {"sizes": p.shape.sizes, "folds": p.shape.folds, "peak": p.peak, "least": p.least, "tile": tile}
    spark.createDataFrame([(json.dumps(meta),)], "meta string").coalesce(1).write.text(f"{path}/meta")


def read_pyramid(spark: SparkSession, path: str) -> Pyramid:
    meta = json.loads(spark.read.text(f"{path}/meta").first()[0])
    shape = Shape(tuple(meta["sizes"]), tuple(meta["folds"]))
    rows = spark.read.parquet(f"{path}/ranks")
    ranks = [rows.filter(F.col("rank") == k).select(*shape.xs, "val", "peak") for k in range(shape.height + 1)]
    return Pyramid(shape, ranks, meta["peak"], meta["least"])


def save_bucketed(df: DataFrame, table: str, keys: list[str], buckets: int, path: str) -> DataFrame:
    """A table of the catalog in buckets by keys, sorted in them: joins on the keys of two such tables need no exchange."""
    df.repartition(buckets, *keys).write.bucketBy(buckets, *keys).sortBy(*keys).mode("overwrite").option("path", path).saveAsTable(table)
    return df.sparkSession.table(table)


def box_source():
    """A Python data source "random_boxes": options count, sizes (comma-separated), seed."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    from peakcube.functions.boxes import PRIME, SHIFT, STRIDE

    class Reader(DataSourceReader):
        def __init__(self, options):
            self.count, self.seed = int(options.get("count", 100)), int(options.get("seed", 1))
            self.sizes = [int(x) for x in options["sizes"].split(",")]

        def partitions(self):
            step = 10_000
            return [InputPartition((a, min(a + step, self.count))) for a in range(0, self.count, step)]

        def read(self, partition):
            for q in range(*partition.value):
                pairs = []
                for i, s in enumerate(self.sizes, 1):
                    a = (q * (STRIDE + 2 * i) + SHIFT * i + self.seed) % PRIME % s
                    b = (q * (STRIDE * 3 + 2 * i) + SHIFT * (i + 5) + self.seed) % PRIME % s
                    pairs.append((min(a, b), max(a, b) + 1))
                yield (q, *(a for a, _ in pairs), *(b for _, b in pairs))

    class RandomBoxes(DataSource):
        @classmethod
        def name(cls):
            return "random_boxes"

        def schema(self):
            d = len(self.options["sizes"].split(","))
            return ", ".join(["qid long", *(f"lo{i} long" for i in range(1, d + 1)), *(f"hi{i} long" for i in range(1, d + 1))])

        def reader(self, schema):
            return Reader(self.options)

    return RandomBoxes
