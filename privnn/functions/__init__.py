"""SQL surface: functions, table functions and views by name."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def register(spark: SparkSession) -> None:
    """privnn_mindist2x4(q, lo, hi), privnn_dot(a, b), privnn_rect_hits_cell(poly, x_lo,
    x_hi, y_lo, y_hi), and the table functions privnn_grid_cells(x_lo, x_hi, y_lo, y_hi,
    width), privnn_records(opened body) and privnn_candidate_cuts(table of lo, hi)."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION privnn_mindist2x4(q BIGINT, lo BIGINT, hi BIGINT) RETURNS DECIMAL(38,0) RETURN CAST(abs(q - lo) + abs(hi - q) - (hi - lo) AS DECIMAL(19,0)) * CAST(abs(q - lo) + abs(hi - q) - (hi - lo) AS DECIMAL(19,0))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION privnn_dot(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE RETURN aggregate(zip_with(a, b, (x, y) -> x * y), CAST(0 AS DOUBLE), (s, v) -> s + v)")
    # the interior of a convex counter-clockwise polygon and a rectangle meet unless an edge has the whole rectangle outside
    apart = "(b.x - a.x) * (IF(b.x > a.x, y_hi, y_lo) - a.y) - (b.y - a.y) * (IF(b.y < a.y, x_hi, x_lo) - a.x) <= 0"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION privnn_rect_hits_cell(poly ARRAY<STRUCT<x: DOUBLE, y: DOUBLE>>, x_lo DOUBLE, x_hi DOUBLE, y_lo DOUBLE, y_hi DOUBLE) RETURNS BOOLEAN RETURN NOT exists(zip_with(poly, concat(slice(poly, 2, size(poly)), slice(poly, 1, 1)), (a, b) -> {apart}), v -> v)")
    spark.udtf.register("privnn_grid_cells", grid_cells())
    spark.udtf.register("privnn_records", records())
    spark.udtf.register("privnn_candidate_cuts", candidate_cuts())


def register_views(spark: SparkSession, prefix: str = "privnn_", **tables: DataFrame) -> None:
    """Views such as points, cells, regions, membership, directory and store."""
    for name, df in tables.items():
        df.createOrReplaceTempView(f"{prefix}{name}")


def grid_cells():
    @F.udtf(returnType="gx: int, gy: int")
    class GridCells:
        def eval(self, x_lo: float, x_hi: float, y_lo: float, y_hi: float, width: float):
            for i in range(int(x_lo // width), int(x_hi // width) + 1):
                for j in range(int(y_lo // width), int(y_hi // width) + 1):
                    yield i, j

    return GridCells


def records():
    @F.udtf(returnType="pid: bigint, x: bigint, y: bigint")
    class Records:
        """The real records of an opened element; what pads it stays out."""

        def eval(self, body: bytes):
            number = lambda at: int.from_bytes(body[at : at + 8], "big", signed=True)
            for i in range(number(0) if body else 0):
                yield tuple(number(8 + 24 * i + 8 * k) for k in range(3))

    return Records


def candidate_cuts():
    @F.udtf(returnType="at: double, starts_before: bigint, ends_behind: bigint")
    class CandidateCuts:
        """Of a table of extents (lo, hi), dealt by region: every position of a cut
        with the cells it leaves on either side."""

        def __init__(self):
            self.lo, self.hi = [], []

        def eval(self, row):
            self.lo.append(float(row["lo"]))
            self.hi.append(float(row["hi"]))

        def terminate(self):
            import numpy as np

            lo, hi = np.sort(self.lo), np.sort(self.hi)
            for at in np.unique(np.r_[lo, hi]):
                yield float(at), int(np.searchsorted(lo, at, "left")), int(len(hi) - np.searchsorted(hi, at, "right"))

    return CandidateCuts
