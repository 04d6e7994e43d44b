"""Points, vectors, messages and queries from the given tables, on integer lattices."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privnn.util import table


def _days(column: str):
    return F.datediff(F.to_date(F.col(column)), F.to_date(F.lit("1995-01-01"))).cast("long")


def _cents(column: str):
    return F.round(F.col(column).cast("double") * 100).cast("long")


def points_of_events(t: DataFrame) -> DataFrame:
    """(pid, x, y) of events, a table or a stream."""
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    return t.select(F.col("event_id").cast("long").alias("pid"), F.floor((us - F.lit(1704067200000000)) / 2592).cast("long").alias("x"), (_cents("value") * 20000).alias("y"))


def _spaces(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Spaces of whole texts, counted in place; a copy without them costs more than
    reading them."""
    for batch in batches:
        yield pa.RecordBatch.from_arrays([*batch.columns[:2], pc.count_substring(batch.column(2), " ").cast(pa.int64())], names=["pid", "x", "n"])


def points(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """POINT2 (pid, x, y) of one table; rows with a null coordinate are left out
    (count them with rejects)."""
    t = table(spark, sf_dir, name if name != "embeddings2" else "embeddings")
    if name == "events":
        out = points_of_events(t)
    elif name == "lineitem":
        xy = t.select((_days("l_shipdate") * 400000).alias("x"), (_cents("l_extendedprice") * 95).alias("y"))
        out = xy.select((F.col("x") * F.lit(1 << 30) + F.col("y")).alias("pid"), "x", "y").distinct()
    elif name == "orders":
        out = t.select(F.col("o_orderkey").cast("long").alias("pid"), (_days("o_orderdate") * 400000).alias("x"), (_cents("o_totalprice") * 20).alias("y"))
    elif name == "documents":
        out = t.select(F.col("doc_id").cast("long").alias("pid"), (F.col("n_chars") * 10000).cast("long").alias("x"), "text").mapInArrow(_spaces, "pid long, x long, n long")
        out = out.select("pid", "x", ((F.col("n") + 1) * 50000).alias("y"))
    elif name == "part":
        out = t.select(F.col("p_partkey").cast("long").alias("pid"), (F.col("p_size").cast("long") * 20000000).alias("x"), ((_cents("p_retailprice") - 90000) * 1000).alias("y"))
    elif name == "embeddings2":
        at = lambda i: F.round((F.get("embedding", F.lit(i)).cast("double") + 1) * 5e8).cast("long")
        out = t.select(F.col("vec_id").cast("long").alias("pid"), at(0).alias("x"), at(1).alias("y"))
    else:
        raise ValueError(name)
    return out.where("pid is not null and x is not null and y is not null")


#: POINT1 of a table as SQL over (pid, v); the same text serves Spark and the checks.
ONE_D = {
    "orders": "SELECT CAST(o_orderkey AS BIGINT) AS pid, CAST(round(CAST(o_totalprice AS DOUBLE) * 100) AS BIGINT) AS v FROM orders",
    "customer": "SELECT CAST(c_custkey AS BIGINT) AS pid, CAST(round(CAST(c_acctbal AS DOUBLE) * 100) AS BIGINT) + 100000 AS v FROM customer",
    "part": "SELECT CAST(p_partkey AS BIGINT) AS pid, CAST(round(CAST(p_retailprice AS DOUBLE) * 100) AS BIGINT) AS v FROM part",
}


def points_1d(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    table(spark, sf_dir, name).createOrReplaceTempView(f"_{name}")
    return spark.sql(ONE_D[name].replace(f"FROM {name}", f"FROM _{name}"))


def vectors(spark: SparkSession, sf_dir: str, d: int = 30) -> DataFrame:
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long").alias("pid"), F.transform(F.slice("embedding", 1, d), lambda v: v.cast("double")).alias("vec"))


def messages(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    column = {"nation": "n_nationkey", "part": "p_size", "events": "user_id"}[name]
    return table(spark, sf_dir, name).select(F.col(column).cast("long").alias("msg")).where("msg is not null").distinct()


def queries(spark: SparkSession, box: tuple[int, int, int, int], n: int = 100) -> DataFrame:
    """The same n query points on every run, inside (x_lo, x_hi, y_lo, y_hi)."""
    x_lo, x_hi, y_lo, y_hi = box
    u, w = "(id * 62710561 + 1299709) % 1000003", "(id * 104729 + 15485863) % 1000003"
    return spark.range(n).selectExpr("id AS qid", f"{x_lo} + (({u}) * {x_hi - x_lo}L) div 1000003 AS x", f"{y_lo} + (({w}) * {y_hi - y_lo}L) div 1000003 AS y")


def queries_sql(box: tuple[str, str, str, str], n: int = 100) -> str:
    """The same points as SQL; the box as SQL expressions over table b."""
    u, w = "(id * 62710561 + 1299709) % 1000003", "(id * 104729 + 15485863) % 1000003"
    x_lo, x_hi, y_lo, y_hi = box
    return f"SELECT CAST(id AS BIGINT) AS qid, CAST({x_lo} + (({u}) * ({x_hi} - {x_lo})) // 1000003 AS BIGINT) AS x, CAST({y_lo} + (({w}) * ({y_hi} - {y_lo})) // 1000003 AS BIGINT) AS y FROM range({n}) t(id), b"


def nested_subset(df: DataFrame, thousandths: int, key: str = "pid") -> DataFrame:
    """Smaller subsets lie inside larger ones."""
    return df.where(F.pmod(F.pmod(F.col(key), F.lit(1000003)) * 7919, F.lit(1000)) < thousandths)


def rejects(df: DataFrame) -> DataFrame:
    """How many rows have a null or non-finite coordinate."""
    bad = F.col("x").isNull() | F.col("y").isNull() | F.isnan(F.col("x").cast("double")) | F.isnan(F.col("y").cast("double"))
    return df.agg(F.count(F.when(bad, 1)).alias("rejected"))


#: The points of two tables in the checks' SQL.
POINT_SQL = {
    "events": "SELECT CAST(event_id AS BIGINT) AS pid, CAST((epoch_us(ts) - 1704067200000000) // 2592 AS BIGINT) AS x, CAST(round(CAST(value AS DOUBLE) * 100) AS BIGINT) * 20000 AS y FROM events",
    "orders": "SELECT CAST(o_orderkey AS BIGINT) AS pid, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) * 400000 AS x, CAST(round(CAST(o_totalprice AS DOUBLE) * 100) AS BIGINT) * 20 AS y FROM orders",
    "part": "SELECT CAST(p_partkey AS BIGINT) AS pid, CAST(p_size AS BIGINT) * 20000000 AS x, (CAST(round(CAST(p_retailprice AS DOUBLE) * 100) AS BIGINT) - 90000) * 1000 AS y FROM part",
    "documents": "SELECT CAST(doc_id AS BIGINT) AS pid, CAST(n_chars * 10000 AS BIGINT) AS x, CAST((length(text) - length(replace(text, ' ', '')) + 1) * 50000 AS BIGINT) AS y FROM documents",
    "lineitem": "SELECT DISTINCT x * 1073741824 + y AS pid, x, y FROM (SELECT CAST(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) AS BIGINT) * 400000 AS x, CAST(round(CAST(l_extendedprice AS DOUBLE) * 100) AS BIGINT) * 95 AS y FROM lineitem)",
}
