"""The cubes over the given tables, for Spark and, as SQL, for oracles."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from peakcube.functions.shape import Dim, Shape
from peakcube.operators.cells import CubeSpec, build_cells, combine, infer_shape, records
from peakcube.operators.pyramid import Pyramid, build_pyramid
from peakcube.sources.tables import load_table


@dataclass(frozen=True)
class Cube:
    """load gives the records; sql is the same relation in DuckDB's dialect."""

    spec: CubeSpec
    load: Callable[[SparkSession, str], DataFrame]
    sql: str
    sql_measure: str = ""

    def cells(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return build_cells(self.load(spark, sf_dir), self.spec)

    def cells_sql(self) -> str:
        """CTEs base, cells, sz: for oracles."""
        d = self.spec.d
        xs = ", ".join(f"x{i}" for i in range(1, d + 1))
        dims = ", ".join(f"{x.sql()} AS x{i}" for i, x in enumerate(self.spec.dims, 1))
        sizes = ", ".join(f"max(x{i}) + 1 AS s{i}" for i in range(1, d + 1))
        return f"base AS (SELECT {dims}, {self.sql_measure or self.spec.measure} AS val FROM {self.sql}), cells AS (SELECT {xs}, {self.spec.agg}(val) AS val FROM base WHERE val IS NOT NULL GROUP BY {xs}), sz AS (SELECT {sizes} FROM cells)"


def _table(name: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: load_table(spark, sf_dir, name)


def _cube(name: str, dims: list[Dim], measure: str, agg: str = "max", sql_measure: str = "") -> Cube:
    return Cube(CubeSpec(tuple(dims), measure, agg), _table(name), name, sql_measure)


def _line_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    part = load_table(spark, sf_dir, "part").select("p_partkey", "p_size")
    line = load_table(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice")
    return line.join(part, line.l_partkey == part.p_partkey)


def _segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    nation = load_table(spark, sf_dir, "nation").join(load_table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return load_table(spark, sf_dir, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey"))


def _embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load_table(spark, sf_dir, "embeddings").select("vec_id", F.posexplode("embedding").alias("pos", "v"))


def _documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = load_table(spark, sf_dir, "labels")
    docs = load_table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars")
    return docs.join(labels, "doc_id", "left").withColumn("grade", F.coalesce("quality", F.lit(2)))


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load_table(spark, sf_dir, "events").withColumn("k", F.get_json_object("props", "$.k").cast("long"))


SHIPPED = "1995-01-01"
TERMS = [Dim("l_quantity", "number", 1, 1), Dim("l_discount", "number", 0, 0.01), Dim("l_tax", "number", 0, 0.01), Dim("l_linenumber", "key", 1), Dim("l_returnflag", "category"), Dim("l_linestatus", "category")]

CUBES = {
    "user_day": _cube("events", [Dim("user_id"), Dim("ts", "day", "2024-01-01")], "value"),
    "user_hour": _cube("events", [Dim("user_id"), Dim("ts", "hour", "2024-01-01")], "value"),
    "event_props": Cube(CubeSpec((Dim("event_type", "category"), Dim("k", "index")), "value"), _events, "(SELECT *, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events)"),
    "supp_month": _cube("lineitem", [Dim("l_suppkey"), Dim("l_shipdate", "month", SHIPPED)], "l_extendedprice"),
    "supp_day": _cube("lineitem", [Dim("l_suppkey"), Dim("l_shipdate", "day", SHIPPED)], "l_extendedprice"),
    "supp_week": _cube("lineitem", [Dim("l_suppkey"), Dim("l_shipdate", "week", SHIPPED)], "l_extendedprice"),
    "supp_cents": _cube("lineitem", [Dim("l_suppkey"), Dim("l_shipdate", "month", SHIPPED)], "cast(round(l_extendedprice * 100) as bigint)", "sum"),
    "sales": _cube("lineitem", [Dim("l_partkey"), Dim("l_shipdate", "day", SHIPPED), Dim("l_suppkey")], "l_extendedprice"),
    "supp_month_size": Cube(CubeSpec((Dim("l_suppkey"), Dim("l_shipdate", "month", SHIPPED), Dim("p_size", "key", 1)), "l_extendedprice"), _line_part, "lineitem JOIN part ON l_partkey = p_partkey"),
    **{f"terms{d}": _cube("lineitem", TERMS[:d], "l_extendedprice") for d in (1, 2, 3, 4, 5, 6)},
    "cust_day": _cube("orders", [Dim("o_custkey"), Dim("o_orderdate", "day", SHIPPED)], "o_totalprice"),
    "segments": Cube(CubeSpec((Dim("r_name", "category"), Dim("n_name", "category"), Dim("c_mktsegment", "category")), "c_acctbal"), _segments, "customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"),
    "supp_nation": _cube("supplier", [Dim("s_nationkey"), Dim("s_suppkey")], "s_acctbal"),
    "parts": _cube("part", [Dim("p_brand", "category"), Dim("p_type", "category"), Dim("p_size", "key", 1)], "p_retailprice"),
    "emb": Cube(CubeSpec((Dim("vec_id"), Dim("pos", "index")), "cast(v as double)"), _embeddings, "(SELECT vec_id, unnest(range(0, len(embedding))) AS pos, unnest(embedding) AS v FROM embeddings)"),
    "docs": Cube(CubeSpec((Dim("lang", "category"), Dim("source", "category"), Dim("n_chars", "number", 0, 1000), Dim("grade", "index")), "n_chars"), _documents, "(SELECT lang, source, n_chars, coalesce(quality, 2) AS grade FROM documents LEFT JOIN labels USING (doc_id))"),
    "pages_len": _cube("pages", [Dim("page_id")], "cast(length(html) as bigint)"),
    "bench_len": _cube("benchmark", [Dim("item_id")], "cast(length(text) as bigint)"),
    "conv": _cube("conversations", [Dim("conv_id"), Dim("turn")], "cast(length(text) as bigint)"),
}

def orders_cube(d: int, n: int) -> Cube:
    """Dense d-dimensional cube of side n over the digits of the order key; values are all but distinct."""
    dims = tuple(Dim("o_orderkey", "digit", n, i) for i in range(d))
    load = lambda spark, sf_dir: load_table(spark, sf_dir, "orders").filter(F.col("o_orderkey") < n**d)
    return Cube(CubeSpec(dims, "o_totalprice"), load, f"(SELECT * FROM orders WHERE o_orderkey < {n**d})")


def pyramid(spark: SparkSession, sf_dir: str, cube: Cube, folds: int | tuple[int, ...] = 2, **options) -> Pyramid:
    """The cube's pyramid, its sizes taken from its records, so that cells are not made twice."""
    rows = records(cube.load(spark, sf_dir), cube.spec)
    same = cube.spec.agg == ("min" if options.get("least") else "max")  # ranks keep the best of cells that keep the best of records
    return build_pyramid(combine(rows, cube.spec), infer_shape(rows, folds), records=rows if same else None, **options)


#: The 5 x 7 worked example: rows of fixed values.
EXAMPLE = (
    (5, 24, 17, 32, 9, 21, 34),
    (30, 11, 2, 20, 25, 8, 14),
    (16, 26, 1, 13, 15, 3, 28),
    (31, 4, 29, 6, 33, 18, 28),
    (23, 22, 12, 19, 10, 27, 35),
)


def example(spark: SparkSession) -> Pyramid:
    rows = [(i, j, v) for i, row in enumerate(EXAMPLE) for j, v in enumerate(row)]
    return build_pyramid(spark.createDataFrame(rows, "x1 long, x2 long, val int"), Shape((5, 7), (2, 2)))
