"""The published comparisons as sweeps: one row of measures for each setting.

Every function runs whole methods and returns a small table of what they cost;
the loops are over settings, the rows stay distributed. Seconds are wall time of
this session; bytes, sizes and steps do not depend on the machine.
"""

from __future__ import annotations

from functools import partial

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privnn import fixtures, measures, plans
from privnn.operators import partition, shadow, split_dot, store, voronoi
from privnn.util import at_once, settle

METHODS = ("uniform", "spanning", "local")

COSTS = (
    "method string, n long, k long, s_max long, s_avg double, variance double, inflation long, duplication double, stored_bytes long, "
    "query_bytes long, client_bytes long, answered long, diagram_s double, partition_s double, seal_s double, query_s double"
)


def _finish(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def _stored(rows: DataFrame) -> tuple[int, int]:
    r = measures.sealed_bytes(rows).first()
    return r.stored, r.per_query


def sizes(part: partition.Partition, sites: DataFrame):
    """One row of element sizes."""
    return measures.element_sizes(part.membership, part.regions, sites).first()


def sizes_by_size(points: DataFrame, thousandths: tuple[int, ...], k: int) -> DataFrame:
    """(n, covers, local_near_average) over nested subsets: elements of all partitioners
    hold every point, and the local cut's largest one stays within twice its average,
    as halving does when k is no power of two."""
    rows = []
    for t in thousandths:
        some = settle(fixtures.nested_subset(points, t), "subset")
        domain, n = voronoi.domain_of(some), some.count()
        cells, sites = voronoi.voronoi_2d(some, domain), settle(voronoi.sites(some), "sites")
        z = {m: sizes(plans.PARTITIONERS[m](cells, domain, k), sites) for m in METHODS}
        rows.append((n, all(v.total >= n for v in z.values()), z["local"].s_max <= 2 * z["local"].s_avg))
    return points.sparkSession.createDataFrame(rows, "n long, covers boolean, local_near_average boolean")


def by_cipher(points: DataFrame, sites: DataFrame, domain: voronoi.Domain, part: partition.Partition) -> DataFrame:
    """The same partition under three ciphers: bytes of an element against the
    cipher's own formula, and answers."""
    spark = points.sparkSession
    most, rows = sizes(part, sites).s_max, []
    q = fixtures.queries(spark, plans.box(domain))
    for mode in ("GCM", "CBC", "ECB"):
        kept = store.PrivateNN(part, sites, store.Cipher.generate(mode), domain)
        _, each = _stored(kept.store)
        rows.append((mode, each == kept.cipher.sealed_len(8 + 24 * most), kept.query(q).where("status = 'ok'").count()))
    return spark.createDataFrame(rows, "mode string, bytes_as_stated boolean, answered long")


def costs_of(points: DataFrame, k: int, methods: tuple[str, ...] = METHODS, n_queries: int = 100, prepared: tuple | None = None, together: bool = False) -> list[tuple]:
    """Rows of COSTS: each partitioner with k elements over the same cells, and
    the baseline that ships everything. Queries are the mean of n_queries. prepared:
    domain, cells and sites that are there already (their time is not measured then).
    Methods run one by one, so that seconds are their own, or all together if only
    sizes, bytes and answers matter; what is not timed comes last, at once."""
    spark, n = points.sparkSession, points.count()
    domain = prepared[0] if prepared else voronoi.domain_of(points)
    q = fixtures.queries(spark, plans.box(domain), n_queries)
    shared = measures.Run()
    with shared.phase("diagram"):
        cells, sites = prepared[1:] if prepared else (voronoi.voronoi_2d(points, domain), settle(voronoi.sites(points), "sites"))

    def timed(name: str) -> tuple:
        run = measures.Run()
        with run.phase("partition"):
            part = plans.PARTITIONERS[name](cells, domain, k)
            _finish(part.membership)
        with run.phase("seal"):
            kept = store.PrivateNN(part, sites, domain=domain)
        with run.phase("query"):
            answered = kept.query(q).where("status = 'ok'").count()
        return run.seconds, part, kept, answered

    def timed_all() -> tuple:
        run = measures.Run()
        cipher = store.Cipher.generate()
        with run.phase("seal"):
            rows = settle(store.ship_all(points, cipher), "all")
        with run.phase("query"):
            answered = store.ship_all_nn(points, q, cipher).count()
        return run.seconds, rows, answered

    def sizes_of(part: partition.Partition):
        z = measures.element_sizes(part.membership, part.regions, sites)
        return z.join(measures.inflation(z)).join(measures.duplication(z, n)).first()

    *done, (all_s, all_rows, all_answered) = at_once(spark, *[partial(timed, m) for m in methods], timed_all, threads=None if together else 1)
    jobs = [(partial(sizes_of, part), partial(_stored, kept.store), measures.directory_bytes(kept.directory).first) for _, part, kept, _ in done]
    *got, stored_all = at_once(spark, *[j for three in jobs for j in three], partial(_stored, all_rows))
    out = []
    for i, (name, (s, _, _, answered)) in enumerate(zip(methods, done, strict=True)):
        z, stored, client = got[3 * i : 3 * i + 3]
        out.append((name, n, z.k, z.s_max, float(z.s_avg), float(z.variance), z.inflation, float(z.duplication), *stored, client[0], answered, shared.seconds["diagram"], s["partition"], s["seal"], s["query"] / n_queries))
    out.append(("ship_all", n, 1, n, float(n), 0.0, 0, 1.0, *stored_all, 0, all_answered, 0.0, 0.0, all_s["seal"], all_s["query"] / n_queries))
    return out


def by_k(points: DataFrame, ks: tuple[int, ...] = (16, 64), methods: tuple[str, ...] = METHODS) -> DataFrame:
    return points.sparkSession.createDataFrame([r for k in ks for r in costs_of(points, k, methods)], COSTS)


def by_size(points: DataFrame, thousandths: tuple[int, ...] = (250, 500, 1000), k: int = 16, methods: tuple[str, ...] = METHODS) -> DataFrame:
    """Over nested subsets of the points, up to all of them."""
    return points.sparkSession.createDataFrame([r for t in thousandths for r in costs_of(fixtures.nested_subset(points, t), k, methods)], COSTS)


def split_dot_costs(vectors, sizes: tuple[int, ...] = (1000,), ds: tuple[int, ...] = (10, 30, 60), extras: tuple[int, ...] = (30, 80)) -> DataFrame:
    """Attack on the split-dot scheme; vectors: d -> DataFrame (pid, vec).
    recovered counts points that equal the original in every coordinate."""
    rows, spark = [], None
    for d in ds:
        for t in sizes:
            points = fixtures.nested_subset(vectors(d), t)
            spark = points.sparkSession
            for extra in extras:
                key = split_dot.SplitDotKey.generate(d, extra, "distance")
                rng = np.random.default_rng(d)
                q = rng.normal(size=(d + 1, d))
                known = split_dot.encrypt(key, q, True, np.ones(d + 1), rng)
                sealed = settle(split_dot.encrypt_tuples(points, key), "tuples")
                run = measures.Run()
                with run.phase("attack"):
                    got = settle(split_dot.recover_points(sealed, q, *known, form="distance"), "recovered")
                wrong = F.exists(F.zip_with("vec", "was", lambda a, b: F.abs(a - b) > 1e-4), lambda v: v)
                pairs = got.join(points.select("pid", F.col("vec").alias("was")), "pid")
                n, right = pairs.agg(F.count("*"), F.count(F.when(~wrong, 1))).first()
                rows.append((n, d, extra, right, run.seconds["attack"]))
    return spark.createDataFrame(rows, "n long, d int, artificial int, recovered long, seconds double")


def shadow_costs(values: DataFrame, thousandths: tuple[int, ...] = (250, 500, 1000), lo: int = 0, hi: int = 1_000_000_000) -> DataFrame:
    """Attack on the shadow index over nested subsets of (pid, v)."""
    rows = []
    for t in thousandths:
        some = fixtures.nested_subset(values, t)
        run = measures.Run()
        with run.phase("attack"):
            got = settle(shadow.recover_values(some, lo, hi), "recovered")
        n, right, most = got.join(some.withColumnRenamed("v", "was"), "pid").agg(F.count("*"), F.count(F.when(F.col("v") == F.col("was"), 1)), F.max("steps")).first()
        rows.append((n, right, most, run.seconds["attack"]))
    return values.sparkSession.createDataFrame(rows, "n long, recovered long, most_steps long, seconds double")


def partition_1d(cells: DataFrame, lo2: int, hi2: int, ks: tuple[int, ...]) -> DataFrame:
    """Largest element of equal runs and of equal intervals for each k."""
    rows = []
    for k in ks:
        for name, member in (("equal_run", partition.equal_run(cells, k).membership), ("interval", partition.uniform_grid_1d(cells, lo2, hi2, k))):
            n = member.groupBy("rid").count().agg(F.max("count"), F.sum("count")).first()
            rows.append((name, k, n[0], n[1]))
    return cells.sparkSession.createDataFrame(rows, "method string, k int, s_max long, total long")
