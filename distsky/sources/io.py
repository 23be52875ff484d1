"""Tables and point views.  Coordinates are integer expressions, equal in Spark and DuckDB."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: view -> (table, SELECT list); valid in Spark SQL and in DuckDB
VIEWS = {
    "pts_part": ("part", "CAST(p_partkey AS BIGINT) AS id, CAST(floor(p_retailprice * 10 + 0.5) - 9000 AS BIGINT) AS x, CAST(p_size * 20 AS BIGINT) AS y, p_brand, p_type"),
    "pts_customer": ("customer", "CAST(c_custkey AS BIGINT) AS id, (CAST(c_custkey AS BIGINT) * 7919 + CAST(c_nationkey AS BIGINT) * 104729) % 10007 AS x, CAST(floor(c_acctbal) + 1000 AS BIGINT) AS y, c_mktsegment, CAST(c_nationkey AS BIGINT) AS c_nationkey"),
    "pts_supplier": ("supplier", "CAST(s_suppkey AS BIGINT) AS id, (CAST(s_suppkey AS BIGINT) * 7919 + CAST(s_nationkey AS BIGINT) * 104729) % 10007 AS x, CAST(floor(s_acctbal) + 1000 AS BIGINT) AS y, CAST(s_nationkey AS BIGINT) AS s_nationkey"),
    "pts_orders": ("orders", "CAST(o_orderkey AS BIGINT) AS id, CAST({days} AS BIGINT) * 4 AS x, CAST(floor(o_totalprice / 50) AS BIGINT) AS y, o_orderpriority"),
    "pts_lineitem": ("lineitem", "CAST(l_orderkey AS BIGINT) * 8 + l_linenumber AS id, CAST(l_quantity * 200 AS BIGINT) AS x, CAST(floor(l_extendedprice / 10) AS BIGINT) AS y, CAST(floor(l_discount * 100 + 0.5) AS BIGINT) AS discount, CAST(floor(l_tax * 100 + 0.5) AS BIGINT) AS tax, l_linenumber"),
    "pts_events": ("events", "CAST(event_id AS BIGINT) AS id, CAST({k} AS BIGINT) * 100 AS x, CAST(floor(value * 20) AS BIGINT) AS y, CAST(user_id AS BIGINT) AS user_id, ts, event_type"),
    "pts_vec2": ("embeddings", "CAST(vec_id AS BIGINT) AS id, CAST(floor({e}[{one}] * CAST(1000000 AS DOUBLE)) AS BIGINT) AS x, CAST(floor({e}[{two}] * CAST(1000000 AS DOUBLE)) AS BIGINT) AS y, label"),
}
_SPARK = {"days": "datediff(o_orderdate, DATE '1995-01-01')", "k": "get_json_object(props, '$.k')", "e": "embedding", "one": "0", "two": "1"}
_DUCK = {"days": "date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE))", "k": "json_extract_string(props, '$.k')", "e": "embedding", "one": "1", "two": "2"}
#: view -> raw column and the range of it that holds all rows with a coordinate in (lo, hi); the scan prunes row groups by it
_RAW = {
    "pts_orders": {
        "y": lambda lo, hi: F.col("o_totalprice").between(lo * 50.0 - 50.0, hi * 50.0 + 100.0),
        "x": lambda lo, hi: F.col("o_orderdate").between(*[F.expr(f"CAST(date_add(DATE '1995-01-01', {int(max(-1e6, min(1e6, v // 4)) + more)}) AS TIMESTAMP)") for v, more in ((lo, -1), (hi, 2))]),
    },
    "pts_lineitem": {"y": lambda lo, hi: F.col("l_extendedprice").between(lo * 10.0 - 10.0, hi * 10.0 + 20.0), "x": lambda lo, hi: F.col("l_quantity").between(lo / 200.0 - 1.0, hi / 200.0 + 1.0)},
    "pts_customer": {"y": lambda lo, hi: F.col("c_acctbal").between(lo - 1001.0, hi - 998.0)},
    "pts_supplier": {"y": lambda lo, hi: F.col("s_acctbal").between(lo - 1001.0, hi - 998.0)},
    "pts_part": {"x": lambda lo, hi: F.col("p_retailprice").between(lo / 10.0 + 899.0, hi / 10.0 + 901.0), "y": lambda lo, hi: F.col("p_size").between(lo / 20.0 - 1.0, hi / 20.0 + 1.0)},
    "pts_events": {"y": lambda lo, hi: F.col("value").between(lo / 20.0 - 1.0, hi / 20.0 + 1.0)},
}


def load(spark: SparkSession, sf_dir: str, table: str, kind: str = "parquet", schema: T.StructType | None = None) -> DataFrame:
    """A table as Parquet, or CSV/JSON with an explicit schema."""
    reader = spark.read if schema is None else spark.read.schema(schema)
    if kind == "parquet":
        return reader.parquet(f"{sf_dir}/{table}.parquet")
    if schema is None:
        raise ValueError("csv and json need a schema")
    return (reader.option("header", True).csv if kind == "csv" else reader.json)(f"{sf_dir}/{table}.{kind}")


def points(spark: SparkSession, sf_dir: str, view: str) -> DataFrame:
    """One of the point views, lazily."""
    table, columns = VIEWS[view]
    return load(spark, sf_dir, table).selectExpr(*_split(columns.format(**_SPARK)))


def points_in(spark: SparkSession, sf_dir: str, view: str, box: tuple[float, float, float, float]) -> DataFrame:
    """The view cut to a box (xlo, xhi, ylo, yhi).  Where a coordinate is a monotone function of a raw column, the range
    on that column is added, and the scan prunes row groups by it."""
    table, columns = VIEWS[view]
    rows = load(spark, sf_dir, table)
    raw = _RAW.get(view, {})
    for axis, (lo, hi) in (("x", box[:2]), ("y", box[2:])):
        if axis in raw:
            rows = rows.where(raw[axis](lo, hi))
    found = rows.selectExpr(*_split(columns.format(**_SPARK)))
    return found.where(F.col("x").between(box[0], box[1]) & F.col("y").between(box[2], box[3]))


def view_sql(view: str) -> str:
    """The view as a DuckDB subquery."""
    table, columns = VIEWS[view]
    return f"(SELECT {columns.format(**_DUCK)} FROM {table})"


def vectors(spark: SparkSession, sf_dir: str, d: int) -> DataFrame:
    """pts_vecd: id and the first ``d`` entries, scaled to integers."""
    return load(spark, sf_dir, "embeddings").selectExpr("CAST(vec_id AS BIGINT) AS id", f"transform(slice(embedding, 1, {d}), v -> CAST(floor(v * CAST(10000 AS DOUBLE)) AS BIGINT)) AS loc", "label")


def checked(df: DataFrame, coords: tuple[str, ...] = ("x", "y")) -> DataFrame:
    """Rows with a null or NaN coordinate are rejected."""
    for c in coords:
        kind = df.schema[c].dataType
        df = df.where(F.col(c).isNotNull() & (~F.isnan(c) if isinstance(kind, T.DoubleType | T.FloatType) else F.lit(True)))
    return df


def location_stream(spark: SparkSession, path: str, schema: T.StructType, files_per_trigger: int = 1) -> DataFrame:
    """Position reports as a file stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def write_result(df: DataFrame, path: str, partition_by: tuple[str, ...] = ()) -> None:
    df.write.mode("overwrite").partitionBy(*partition_by).parquet(path)


def _split(columns: str) -> list[str]:
    """Split a SELECT list at its top-level commas."""
    out, depth, quoted, piece = [], 0, False, ""
    for ch in columns:
        quoted ^= ch == "'"
        depth += 0 if quoted else (ch in "([") - (ch in ")]")
        if ch == "," and not depth and not quoted:
            out.append(piece.strip())
            piece = ""
        else:
            piece += ch
    return [*out, piece.strip()]
