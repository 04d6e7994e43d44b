"""Prepared plans that several queries share."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privnn import fixtures
from privnn.operators import partition, store, voronoi
from privnn.util import settle

_kept: dict = {}


def _once(spark: SparkSession, key: tuple, make):
    key = (spark.sparkContext.applicationId, *key)
    if key not in _kept:
        _kept[key] = make()
    return _kept[key]


def cells(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame, voronoi.Domain, DataFrame]:
    """(points, sites, domain, cells), made once a session."""

    def make():
        p = fixtures.points(spark, sf_dir, name)
        s = settle(voronoi.sites(p), "sites")
        if name in ("documents", "lineitem"):  # texts are read once, and repeated places found once
            p = s.select(F.explode("pids").alias("pid"), "x", "y")
        d = voronoi.domain_of(s)
        return p, s, d, voronoi.voronoi_2d(p, d, made_sites=s)

    return _once(spark, ("cells", sf_dir, name), make)


PARTITIONERS = {"uniform": partition.uniform_grid, "spanning": partition.spanning_cut, "local": partition.local_cut}


def parted(spark: SparkSession, sf_dir: str, name: str, method: str, k: int) -> partition.Partition:
    _, _, d, c = cells(spark, sf_dir, name)
    return _once(spark, ("parted", sf_dir, name, method, k), lambda: PARTITIONERS[method](c, d, k))


def private(spark: SparkSession, sf_dir: str, name: str, method: str, k: int) -> store.PrivateNN:
    _, s, d, _ = cells(spark, sf_dir, name)
    return _once(spark, ("private", sf_dir, name, method, k), lambda: store.PrivateNN(parted(spark, sf_dir, name, method, k), s, domain=d))


def box(domain: voronoi.Domain) -> tuple[int, int, int, int]:
    return tuple(int(v) for v in domain.box)
