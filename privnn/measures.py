"""Cost measures: element sizes, bytes, calls and times of phases."""

from __future__ import annotations

import time
from contextlib import contextmanager

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


class Run:
    """Wall time of named phases, and counters."""

    def __init__(self) -> None:
        self.seconds: dict[str, float] = {}
        self.counters: dict[str, int] = {}

    @contextmanager
    def phase(self, name: str):
        began = time.perf_counter()
        try:
            yield
        finally:
            self.seconds[name] = self.seconds.get(name, 0.0) + time.perf_counter() - began


def element_sizes(membership: DataFrame, regions: DataFrame, sites: DataFrame | None = None) -> DataFrame:
    """s_max, s_min, s_avg, variance, total, k; in records if sites are given."""
    rows = membership if sites is None else membership.join(sites.select("site_id", "mult"), "site_id")
    weight = F.lit(1) if sites is None else F.col("mult")
    counts = regions.select("rid").join(rows.groupBy("rid").agg(F.sum(weight).alias("n")), "rid", "left").select(F.coalesce("n", F.lit(0)).cast("long").alias("n"))
    return counts.agg(F.max("n").alias("s_max"), F.min("n").alias("s_min"), F.avg("n").alias("s_avg"), F.var_pop("n").alias("variance"), F.sum("n").alias("total"), F.count("*").alias("k"))


def inflation(sizes: DataFrame) -> DataFrame:
    return sizes.select((F.col("k") * F.col("s_max") - F.col("total")).alias("inflation"))


def duplication(sizes: DataFrame, n: int) -> DataFrame:
    return sizes.select((F.col("total") / n).alias("duplication"), (F.col("s_max") / F.col("s_avg")).alias("balance"))


def sealed_bytes(store: DataFrame) -> DataFrame:
    """What the owner uploads and the server stores, and what one query gets."""
    return store.groupBy("token").agg(F.sum(F.octet_length("body")).cast("long").alias("size")).agg(F.sum("size").alias("stored"), F.max("size").alias("per_query"), F.count("*").alias("k"))


def directory_bytes(directory: DataFrame) -> DataFrame:
    """What the client keeps: four coordinates and a token for each region."""
    return directory.agg((F.count("*") * (4 * 8 + 32)).alias("client_bytes"))


def size_report(rows: DataFrame, sets: list[list[str]]) -> DataFrame:
    """Counts over grouping sets of the columns."""
    columns = list(dict.fromkeys(c for s in sets for c in s))
    return rows.groupingSets([[F.col(c) for c in s] for s in sets], *columns).agg(F.count("*").alias("n"))
