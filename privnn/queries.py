"""Registered queries over the given tables, and SQL that must agree with them."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privnn import experiments, fixtures, functions, measures, plans, streaming
from privnn.operators import nn, order, partition, reconstruct, shadow, split_dot, store, voronoi
from privnn.util import table

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            ORACLE_SQL[name] = sql
        return f

    return keep


def _box_sql(p: str) -> str:
    m = lambda c: f"greatest(CAST(1 AS DOUBLE), CAST(max({c}) - min({c}) AS DOUBLE) * CAST(0.1 AS DOUBLE))"
    side = lambda c: f"CAST(floor(min({c}) - {m(c)}) AS BIGINT) AS {c}_lo, CAST(ceil(max({c}) + {m(c)}) AS BIGINT) AS {c}_hi"
    return f"p AS ({p}), b AS (SELECT {side('x')}, {side('y')} FROM p), q AS ({fixtures.queries_sql(('b.x_lo', 'b.x_hi', 'b.y_lo', 'b.y_hi'))})"


def nn_sql(name: str, columns: str = "qid, pid, dist2") -> str:
    return f"WITH {_box_sql(fixtures.POINT_SQL[name])}, r AS (SELECT qid, pid, (p.x-q.x)*(p.x-q.x)+(p.y-q.y)*(p.y-q.y) AS dist2 FROM p, q) SELECT {columns} FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY dist2, pid) AS k FROM r) WHERE k = 1"


def _queries_of(spark, points: DataFrame) -> DataFrame:
    return fixtures.queries(spark, plans.box(voronoi.domain_of(points)))


for _t in ("events", "orders", "part", "documents"):

    @query(f"nn_exact_{_t}", nn_sql(_t))
    def _f(spark, sf_dir, t=_t):
        p = fixtures.points(spark, sf_dir, t)
        return nn.exact_nn(p, _queries_of(spark, p))


@query("nn_tiled_events", nn_sql("events"))
def _f(spark, sf_dir):
    p = fixtures.points(spark, sf_dir, "events")
    return nn.exact_nn_tiled(p, _queries_of(spark, p)).select("qid", "pid", F.col("dist2").cast("long").alias("dist2"))


@query("nn_ship_all_orders", nn_sql("orders"))
def _f(spark, sf_dir):
    p = fixtures.points(spark, sf_dir, "orders")
    return store.ship_all_nn(p, _queries_of(spark, p))


for _m, _t in (("uniform", "events"), ("spanning", "events"), ("local", "events"), ("uniform", "part"), ("local", "part"), ("local", "documents")):

    @query(f"nn_private_{_m}_{_t}", nn_sql(_t))
    def _f(spark, sf_dir, m=_m, t=_t):
        p, _, d, _ = plans.cells(spark, sf_dir, t)
        return plans.private(spark, sf_dir, t, m, 16).query(fixtures.queries(spark, plans.box(d))).select("qid", "pid", "dist2")

    @query(f"coverage_violations_{_m}_{_t}", "SELECT CAST(0 AS BIGINT) AS violations")
    def _f(spark, sf_dir, m=_m, t=_t):
        p, s, d, _ = plans.cells(spark, sf_dir, t)
        part = plans.parted(spark, sf_dir, t, m, 16)
        q = fixtures.queries(spark, plans.box(d))
        return store.coverage_violations(q, part.regions, part.membership, s, nn.exact_nn(p, q), d).agg(F.count("*").alias("violations"))


def flagship(spark, sf_dir: str) -> DataFrame:
    """Private answers from a local-cut partition of the events."""
    return QUERIES["nn_private_local_events"](spark, sf_dir)


@query("nn_private_hidden_all_part", nn_sql("part"))
def _f(spark, sf_dir):
    d = plans.cells(spark, sf_dir, "part")[2]
    return plans.private(spark, sf_dir, "part", "local", 16).query_hidden(fixtures.queries(spark, plans.box(d))).select("qid", "pid", "dist2")


@query("distinct_body_lengths", "SELECT CAST(1 AS BIGINT) AS distinct_lengths")
def _f(spark, sf_dir):
    return store.length_advantage(plans.private(spark, sf_dir, "part", "local", 16).store).select("distinct_lengths")


@query("voronoi_2d_area_check", f"WITH {_box_sql(fixtures.POINT_SQL['part'])} SELECT (SELECT count(*) FROM (SELECT DISTINCT x, y FROM p)) AS sites, CAST(1.0 AS DOUBLE) AS area_ratio")
def _f(spark, sf_dir):
    _, _, d, c = plans.cells(spark, sf_dir, "part")
    return c.agg(F.count("*").alias("sites"), F.round(F.sum(voronoi.area()) / d.area, 6).alias("area_ratio"))


_V1 = "p AS ({p}), s AS (SELECT v, min(pid) AS site_id FROM p GROUP BY v), c AS (SELECT site_id, v, coalesce(v + lag(v) OVER (ORDER BY v), 0) AS lo2, coalesce(v + lead(v) OVER (ORDER BY v), 200000000) AS hi2 FROM s)".format(p=fixtures.ONE_D["orders"])


def _cells_1d(spark, sf_dir: str) -> DataFrame:
    return voronoi.voronoi_1d(fixtures.points_1d(spark, sf_dir, "orders"), 0, 100_000_000)


@query("voronoi_1d_orders", f"WITH {_V1} SELECT site_id, v, CAST(lo2 AS BIGINT) AS lo2, CAST(hi2 AS BIGINT) AS hi2 FROM c")
def _f(spark, sf_dir):
    return _cells_1d(spark, sf_dir)


@query("equal_run_sizes_orders", f"WITH {_V1}, r AS (SELECT CAST((row_number() OVER (ORDER BY v) - 1) * 16 // (SELECT count(*) FROM s) AS INTEGER) AS rid FROM s) SELECT rid, count(*) AS n FROM r GROUP BY rid")
def _f(spark, sf_dir):
    return partition.equal_run(_cells_1d(spark, sf_dir), 16).membership.groupBy("rid").agg(F.count("*").alias("n"))


@query("uniform_grid_1d_membership", f"WITH {_V1}, g AS (SELECT CAST(i AS INTEGER) AS rid, i * 12500000 AS lo, (i + 1) * 12500000 AS hi FROM range(16) t(i)) SELECT rid, count(*) AS n, CAST(sum(site_id) AS BIGINT) AS ids FROM g JOIN c ON c.lo2 < g.hi AND g.lo < c.hi2 GROUP BY rid")
def _f(spark, sf_dir):
    return partition.uniform_grid_1d(_cells_1d(spark, sf_dir), 0, 200_000_000, 16).groupBy("rid").agg(F.count("*").alias("n"), F.sum("site_id").cast("long").alias("ids"))


_Q1 = "q AS (SELECT CAST(id AS BIGINT) AS qid, CAST(((id * 62710561 + 1299709) % 1000003) * 40 AS BIGINT) AS v FROM range(100) t(id))"
_NN1 = f"WITH p AS ({fixtures.ONE_D['orders']}), {_Q1}, r AS (SELECT qid, pid, abs(p.v - q.v) AS dist FROM p, q), k AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY dist, pid) AS k FROM r)"


def _queries_1d(spark) -> DataFrame:
    return spark.range(100).selectExpr("id AS qid", "((id * 62710561 + 1299709) % 1000003) * 40 AS v")


@query("nn_1d_orders", f"{_NN1} SELECT qid, pid, CAST(dist AS BIGINT) AS dist FROM k WHERE k = 1")
def _f(spark, sf_dir):
    return nn.exact_nn_1d(fixtures.points_1d(spark, sf_dir, "orders"), _queries_1d(spark))


def _private_1d(spark, sf_dir: str, k: int = 16):
    p = fixtures.points_1d(spark, sf_dir, "orders")
    part = partition.equal_run(_cells_1d(spark, sf_dir), k)
    s = p.groupBy("v").agg(F.min("pid").alias("site_id"), F.collect_list("pid").alias("pids")).select("site_id", F.col("v").alias("x"), F.lit(0).cast("long").alias("y"), "pids")
    return store.PrivateNN(part, s)


@query("nn_private_1d_orders", f"{_NN1}, n AS (SELECT qid, dist FROM k WHERE k = 1) SELECT r.qid, min(r.pid) AS pid, CAST(r.dist * r.dist AS BIGINT) AS dist2 FROM r JOIN n ON r.qid = n.qid AND r.dist = n.dist GROUP BY r.qid, r.dist")
def _f(spark, sf_dir):
    """A query on the border of two runs has its neighbour in either; ties go to the smallest id."""
    return _private_1d(spark, sf_dir).query(_queries_1d(spark)).select("qid", "pid", "dist2")


@query("sealed_bytes_1d", f"WITH {_V1}, r AS (SELECT (row_number() OVER (ORDER BY v) - 1) * 16 // (SELECT count(*) FROM s) AS rid, v FROM s), e AS (SELECT rid, count(*) AS n FROM r JOIN p USING (v) GROUP BY rid) SELECT CAST(count(*) * (8 + 24 * max(n) + 28) AS BIGINT) AS stored, CAST(8 + 24 * max(n) + 28 AS BIGINT) AS per_query, count(*) AS k FROM e")
def _f(spark, sf_dir):
    return measures.sealed_bytes(_private_1d(spark, sf_dir).store)


# --- the split-dot scheme and its attack
def _known(key: split_dot.SplitDotKey, n: int, r: np.ndarray | None = None):
    rng = np.random.default_rng(99)
    q = rng.normal(size=(n, key.d))
    a, b = split_dot.encrypt(key, q, True, np.ones(n) if r is None else r, rng)
    return q, a, b


_VEC = "SELECT CAST(vec_id AS BIGINT) AS pid, list_transform(embedding[1:30], lambda v: CAST(v AS DOUBLE)) AS vec FROM embeddings"
_VEC_SUM = f"SELECT pid, CAST(round(list_sum(list_transform(vec, lambda v: round(v * 1000000))), 0) AS BIGINT) AS total, CAST(round(vec[1] * 1000000, 0) AS BIGINT) AS first FROM ({_VEC})"


def _vec_sum(df: DataFrame) -> DataFrame:
    """The table's coordinates are 32-bit floats."""
    whole = lambda v: F.round(v * 1000000)
    df = df.select("pid", split_dot.single("vec").alias("vec"))
    return df.select("pid", F.round(F.aggregate(F.transform("vec", whole), F.lit(0.0), lambda s, v: s + v), 0).cast("long").alias("total"), whole(F.get("vec", F.lit(0))).cast("long").alias("first"))


@query("split_dot_attack_dot", _VEC_SUM)
def _f(spark, sf_dir):
    key = split_dot.SplitDotKey.generate(30, 30, "dot")
    return _vec_sum(split_dot.recover_points(split_dot.encrypt_tuples(fixtures.vectors(spark, sf_dir), key), *_known(key, 30)))


@query("split_dot_attack_distance", _VEC_SUM)
def _f(spark, sf_dir):
    key = split_dot.SplitDotKey.generate(30, 30, "distance")
    return _vec_sum(split_dot.recover_points(split_dot.encrypt_tuples(fixtures.vectors(spark, sf_dir), key), *_known(key, 31), form="distance"))


@query("split_dot_attack_unfolded", _VEC_SUM)
def _f(spark, sf_dir):
    key = split_dot.SplitDotKey.generate(30, 30, "distance")
    return _vec_sum(split_dot.recover_points(split_dot.encrypt_tuples(fixtures.vectors(spark, sf_dir), key), *_known(key, 45), form="distance", folded=False))


@query("split_dot_decrypt", _VEC_SUM)
def _f(spark, sf_dir):
    key = split_dot.SplitDotKey.generate(30, 30)
    return _vec_sum(split_dot.decrypt_tuples(split_dot.encrypt_tuples(fixtures.vectors(spark, sf_dir), key), key))


# --- the shadow-index scheme and its attack
@query("mindist_formula_part", "SELECT CAST(p_partkey AS BIGINT) AS pid, CAST(4 * power(CASE WHEN p_size < 10 THEN 10 - p_size WHEN p_size > 30 THEN p_size - 30 ELSE 0 END, 2) AS BIGINT) AS d FROM part")
def _f(spark, sf_dir):
    q = F.col("p_size").cast("long")
    return table(spark, sf_dir, "part").select(F.col("p_partkey").cast("long").alias("pid"), shadow.mindist2_x4(q, F.lit(10).cast("long"), F.lit(30).cast("long")).cast("long").alias("d"))


@query("shadow_nn_events", nn_sql("events"))
def _f(spark, sf_dir):
    p = fixtures.points(spark, sf_dir, "events")
    return shadow.shadow_nn(shadow.r_tree(p), _queries_of(spark, p)).select("qid", "pid", "dist2")


for _pivot in ("midpoint", "random"):

    @query(f"shadow_attack_orders_{_pivot}", fixtures.ONE_D["orders"])
    def _f(spark, sf_dir, pivot=_pivot):
        return shadow.recover_values(fixtures.points_1d(spark, sf_dir, "orders"), 0, 1_000_000_000, pivot).select("pid", "v")


@query("shadow_attack_steps", "SELECT CAST(30 AS BIGINT) AS most")
def _f(spark, sf_dir):
    return shadow.recover_values(fixtures.points_1d(spark, sf_dir, "orders"), 0, 1_000_000_000).agg(F.max("steps").alias("most"))



# --- order-preserving reduction
_ZERO3 = "SELECT CAST(0 AS BIGINT) AS not_positive, CAST(0 AS BIGINT) AS not_shrinking, CAST(0 AS BIGINT) AS not_ordered"


@query("gap_hash_violations", _ZERO3)
def _f(spark, sf_dir):
    return order.gap_violations(order.gap_hash(fixtures.messages(spark, sf_dir, "events")))


@query("successor_nation", "SELECT CAST(0 AS BIGINT) AS violations")
def _f(spark, sf_dir):
    return order.successor_violations(order.gap_hash(fixtures.messages(spark, sf_dir, "nation")))


@query("chain_index_user", "SELECT msg, CAST(dense_rank() OVER (ORDER BY msg) AS BIGINT) AS idx FROM (SELECT DISTINCT CAST(user_id AS BIGINT) AS msg FROM events)")
def _f(spark, sf_dir):
    h = order.gap_hash(fixtures.messages(spark, sf_dir, "events"))
    return order.chain_index(order.black_box(h), h.count() - 1).join(h.where("msg is not null"), "ord").select("msg", "idx")


@query("order_compare_psize", "WITH m AS (SELECT DISTINCT CAST(p_size AS BIGINT) AS msg FROM part) SELECT a.msg AS a, b.msg AS b, CAST(CASE WHEN a.msg < b.msg THEN 1 WHEN a.msg > b.msg THEN -1 ELSE 0 END AS INTEGER) AS op FROM m a, m b")
def _f(spark, sf_dir):
    h = order.gap_hash(fixtures.messages(spark, sf_dir, "part")).where("msg is not null")
    full = order.gap_hash(fixtures.messages(spark, sf_dir, "part"))
    idx = order.chain_index(order.black_box(full), full.count() - 1)
    a, b = h.select(F.col("ord").alias("c"), F.col("msg").alias("a")), h.select(F.col("ord").alias("z"), F.col("msg").alias("b"))
    return order.order_compare(nn.theta_join(a, b, F.lit(True)), idx).join(a, "c").join(b, "z").select("a", "b", "op")


# --- reconstruction
_PART_V = f"SELECT DISTINCT v FROM ({fixtures.ONE_D['part']})"


@query("reconstruct_1d_scan", _PART_V)
def _f(spark, sf_dir):
    return reconstruct.scan_1d(fixtures.points_1d(spark, sf_dir, "part"), 80_000, 220_000)[0]


@query("reconstruct_1d_bisect", f"SELECT DISTINCT v FROM ({fixtures.ONE_D['customer']})")
def _f(spark, sf_dir):
    return reconstruct.bisect_1d(fixtures.points_1d(spark, sf_dir, "customer"), -1_000_000, 2_000_000)[0]


@query("reconstruct_1d_search", _PART_V)
def _f(spark, sf_dir):
    values = sorted(r[0] for r in fixtures.points_1d(spark, sf_dir, "part").select("v").distinct().collect())  # the oracle's side of a small table
    found = reconstruct.search_1d(reconstruct.Oracle1D(values), 80_000, 220_000, values[0])
    return spark.createDataFrame([(v,) for v in found], "v long")


@query("reconstruct_2d_supplier", "SELECT CAST(s_suppkey AS BIGINT) * 7919 % 100003 AS x, CAST(round(CAST(s_acctbal AS DOUBLE) * 100) AS BIGINT) AS y FROM supplier")
def _f(spark, sf_dir):
    p = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").cast("long").alias("pid"), F.pmod(F.col("s_suppkey").cast("long") * 7919, F.lit(100003)).alias("x"), F.round(F.col("s_acctbal").cast("double") * 100).cast("long").alias("y"))
    return reconstruct.reconstruct_2d(spark, p, voronoi.domain_of(p).box)[0]


# --- the published comparisons; times are left out where SQL must agree
_SUBSETS = "(SELECT UNNEST([250, 500, 1000]) AS t)"


@query("shadow_attack_costs", f"WITH p AS ({fixtures.ONE_D['orders']}) SELECT count(*) AS n, count(*) AS recovered, CAST(30 AS BIGINT) AS most_steps FROM p, {_SUBSETS} WHERE (((pid % 1000003) * 7919) % 1000) < t GROUP BY t")
def _f(spark, sf_dir):
    return experiments.shadow_costs(fixtures.points_1d(spark, sf_dir, "orders")).drop("seconds")


@query("split_dot_costs", "SELECT (SELECT count(*) FROM embeddings) AS n, CAST(d AS INTEGER) AS d, CAST(a AS INTEGER) AS artificial, (SELECT count(*) FROM embeddings) AS recovered FROM (SELECT UNNEST([10, 30, 60]) AS d), (SELECT UNNEST([30, 80]) AS a)")
def _f(spark, sf_dir):
    return experiments.split_dot_costs(lambda d: fixtures.vectors(spark, sf_dir, d)).drop("seconds")



# --- operators around the methods
@query("range_join_events", "WITH p AS ({p}) SELECT CAST(x // 100000000 AS INTEGER) AS gx, CAST(y // 200000000 AS INTEGER) AS gy, count(*) AS n FROM p GROUP BY 1, 2".format(p=fixtures.POINT_SQL["events"]))
def _f(spark, sf_dir):
    p = fixtures.points(spark, sf_dir, "events")
    rects = spark.range(100).select((F.col("id") % 10).cast("int").alias("gx"), F.floor(F.col("id") / 10).cast("int").alias("gy")).select("gx", "gy", (F.col("gx") * 1e8).alias("x_lo"), ((F.col("gx") + 1) * 1e8).alias("x_hi"), (F.col("gy") * 2e8).alias("y_lo"), ((F.col("gy") + 1) * 2e8).alias("y_hi"))
    return nn.range_join(p, rects, (0, 1e10, 0, 1e10), 128).groupBy("gx", "gy").agg(F.count("*").alias("n"))


@query("interval_join_orders", f"WITH {_V1}, i AS (SELECT site_id AS id, lo2 AS lo, hi2 AS hi FROM c WHERE lo2 < hi2), g AS (SELECT i AS id, i * 30000000 AS lo, i * 30000000 + 40000000 AS hi FROM range(6) t(i)) SELECT g.id AS right_id, count(*) AS n FROM i JOIN g ON i.lo < g.hi AND g.lo < i.hi GROUP BY g.id")
def _f(spark, sf_dir):
    left = _cells_1d(spark, sf_dir).where("lo2 < hi2").select(F.col("site_id").alias("id"), F.col("lo2").alias("lo"), F.col("hi2").alias("hi"))
    right = spark.range(6).selectExpr("id", "id * 30000000 AS lo", "id * 30000000 + 40000000 AS hi")
    return nn.interval_join(left, right, 10_000_000).groupBy("right_id").agg(F.count("*").alias("n"))


@query("asof_join_events_all", "WITH p AS (SELECT user_id, ts, max(event_id) AS last_id FROM events WHERE event_type = 'purchase' GROUP BY user_id, ts) SELECT e.event_id AS eid, p.last_id FROM events e ASOF LEFT JOIN p ON e.user_id = p.user_id AND e.ts >= p.ts")
def _f(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    right = e.where("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("event_id").alias("last_id"))
    return nn.asof_join(e.select("user_id", "ts", F.col("event_id").alias("eid")), right, "ts", "user_id", "last_id").select("eid", F.col("last_id_asof").alias("last_id"))


@query("global_rank_orders", "SELECT CAST(o_orderkey AS BIGINT) AS k, CAST(row_number() OVER (ORDER BY o_totalprice, o_orderkey) AS BIGINT) AS rank FROM orders")
def _f(spark, sf_dir):
    return nn.global_rank(table(spark, sf_dir, "orders").select(F.col("o_orderkey").cast("long").alias("k"), "o_totalprice"), ["o_totalprice", "k"]).select("k", "rank")


@query("prefix_sum_orders", "SELECT CAST(o_orderkey AS BIGINT) AS k, CAST(sum(o_orderkey) OVER (ORDER BY o_orderkey) AS BIGINT) AS running FROM orders")
def _f(spark, sf_dir):
    return nn.prefix_sum(table(spark, sf_dir, "orders").select(F.col("o_orderkey").cast("long").alias("k")), ["k"], "k").select("k", "running")


@query("nested_subset_lineitem", "WITH p AS ({p}) SELECT t, count(*) AS n FROM p, (SELECT UNNEST([100, 500, 1000]) AS t) WHERE (((pid % 1000003) * 7919) % 1000) < t GROUP BY t".format(p=fixtures.POINT_SQL["lineitem"]))
def _f(spark, sf_dir):
    p = fixtures.points(spark, sf_dir, "lineitem")
    return p.join(F.broadcast(spark.createDataFrame([(100,), (500,), (1000,)], "t int"))).where(F.pmod(F.pmod("pid", F.lit(1000003)) * 7919, F.lit(1000)) < F.col("t")).groupBy("t").agg(F.count("*").alias("n"))


@query("hot_token_link", "WITH {b} SELECT CAST(count(*) AS BIGINT) AS n FROM p GROUP BY CAST(floor((x - b.x_lo) / ((b.x_hi - b.x_lo) / CAST(4 AS DOUBLE))) AS INTEGER), CAST(floor((y - b.y_lo) / ((b.y_hi - b.y_lo) / CAST(4 AS DOUBLE))) AS INTEGER) ORDER BY 1 DESC LIMIT 1".format(b=_box_sql(fixtures.POINT_SQL["part"])).replace("FROM p GROUP", "FROM p, b GROUP"))
def _f(spark, sf_dir):
    p, _, d, _ = plans.cells(spark, sf_dir, "part")
    log = plans.private(spark, sf_dir, "part", "uniform", 16).client.locate(p.select(F.col("pid").alias("qid"), "x", "y"))
    return store.hot_tokens(log).select(F.col("count").alias("n"))


@query("json_props_points", "SELECT CAST(event_id AS BIGINT) AS pid, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")
def _f(spark, sf_dir):
    return table(spark, sf_dir, "events").select(F.col("event_id").cast("long").alias("pid"), F.from_json("props", "k int")["k"].alias("k"))


@query("set_ops_sites", "WITH a AS (SELECT DISTINCT p_size FROM part), b AS (SELECT DISTINCT CAST(l_quantity AS INTEGER) AS p_size FROM lineitem WHERE l_quantity < 20) SELECT CAST(p_size AS INTEGER) AS p_size FROM (SELECT * FROM a EXCEPT SELECT * FROM b)")
def _f(spark, sf_dir):
    a = table(spark, sf_dir, "part").select(F.col("p_size").cast("int").alias("p_size")).distinct()
    return a.exceptAll(table(spark, sf_dir, "lineitem").where("l_quantity < 20").select(F.col("l_quantity").cast("int").alias("p_size")).distinct())


@query("report_cube", "SELECT c_mktsegment AS segment, CAST(c_nationkey AS INTEGER) AS nation, count(*) AS n, CAST(grouping(c_mktsegment) * 2 + grouping(c_nationkey) AS BIGINT) AS gid FROM customer GROUP BY CUBE (c_mktsegment, c_nationkey)")
def _f(spark, sf_dir):
    c = table(spark, sf_dir, "customer").select(F.col("c_mktsegment").alias("segment"), F.col("c_nationkey").cast("int").alias("nation"))
    return c.cube("segment", "nation").agg(F.count("*").alias("n"), F.grouping_id().alias("gid"))


@query("report_rollup", "SELECT CAST(n_regionkey AS INTEGER) AS region, CAST(n_nationkey AS INTEGER) AS nation, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY ROLLUP (n_regionkey, n_nationkey)")
def _f(spark, sf_dir):
    c = table(spark, sf_dir, "customer").join(F.broadcast(table(spark, sf_dir, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))  # 25 nations
    return c.select(F.col("n_regionkey").cast("int").alias("region"), F.col("n_nationkey").cast("int").alias("nation")).rollup("region", "nation").agg(F.count("*").alias("n"))


@query("sizes_window", "SELECT user_id, n, CAST(rank() OVER (ORDER BY n DESC) AS INTEGER) AS r FROM (SELECT CAST(user_id AS BIGINT) AS user_id, count(*) AS n FROM events GROUP BY user_id)")
def _f(spark, sf_dir):
    n = table(spark, sf_dir, "events").groupBy(F.col("user_id").cast("long").alias("user_id")).agg(F.count("*").alias("n"))
    sizes = n.groupBy("n").agg(F.count("*").alias("users")).withColumn("down", -F.col("n"))
    ranks = nn.prefix_sum(sizes, ["down"], "users").select("n", (F.col("running") - F.col("users") + 1).cast("int").alias("r"))
    return n.join(ranks, "n").select("user_id", "n", "r")


# --- streams, run to their end
_STREAM = "CAST(user_id % 16 AS VARCHAR)"


def _requests(spark, sf_dir: str) -> DataFrame:
    return streaming.events_stream(spark, sf_dir).select("ts", "user_id", (F.col("user_id") % 16).cast("string").alias("token"))


@query("stream_token_counts_tumbling", f"SELECT epoch(date_trunc('hour', ts))::BIGINT AS w, {_STREAM} AS token, count(*) AS n FROM events GROUP BY 1, 2")
def _f(spark, sf_dir):
    return streaming.run_once(streaming.token_counts(_requests(spark, sf_dir))).select(F.unix_timestamp("w_start").alias("w"), "token", "n")


@query("stream_token_counts_sliding", f"SELECT (w * 900)::BIGINT AS w, token, count(*) AS n FROM (SELECT epoch(ts)::BIGINT // 900 - k AS w, {_STREAM} AS token FROM (SELECT *, date_trunc('second', ts) FROM events), range(4) t(k)) GROUP BY 1, 2".replace("epoch(ts)::BIGINT", "CAST(floor(epoch(ts)) AS BIGINT)"))
def _f(spark, sf_dir):
    return streaming.run_once(streaming.token_counts(_requests(spark, sf_dir), "1 hour", "15 minutes")).select(F.unix_timestamp("w_start").alias("w"), "token", "n")


@query("stream_session_requests", "WITH e AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS s FROM events), g AS (SELECT user_id, sum(s) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM e) SELECT CAST(user_id AS BIGINT) AS user_id, count(*) AS n FROM g GROUP BY user_id, g")
def _f(spark, sf_dir):
    return streaming.run_once(streaming.sessions(_requests(spark, sf_dir))).select(F.col("user_id").cast("long").alias("user_id"), "n")


@query("stream_budget", "SELECT CAST(user_id AS BIGINT) AS user_id, count(*) AS n, count(*) > 100 AS over FROM events GROUP BY user_id")
def _f(spark, sf_dir):
    return streaming.run_once(streaming.budget(_requests(spark, sf_dir))).select(F.col("user_id").cast("long").alias("user_id"), "n", "over")


@query("sql_functions_part", "SELECT count(*) AS n, CAST(sum(4 * power(CASE WHEN p_size < 10 THEN 10 - p_size WHEN p_size > 30 THEN p_size - 30 ELSE 0 END, 2)) AS BIGINT) AS total FROM part")
def _f(spark, sf_dir):
    functions.register(spark)
    table(spark, sf_dir, "part").createOrReplaceTempView("_part_sizes")
    return spark.sql("SELECT count(*) AS n, CAST(sum(privnn_mindist2x4(CAST(p_size AS BIGINT), 10, 30)) AS BIGINT) AS total FROM _part_sizes")


@query("synthetic_points", "SELECT count(*) AS n, CAST(2 AS INTEGER) AS d, CAST(sum(x) AS BIGINT) AS xs, CAST(sum(y) AS BIGINT) AS ys FROM ({p})".format(p=fixtures.POINT_SQL["events"]))
def _f(spark, sf_dir):
    """Points of a table as vectors, the form the synthetic source has."""
    v = fixtures.points(spark, sf_dir, "events").select("pid", F.array("x", "y").alias("vec"))
    return v.agg(F.count("*").alias("n"), F.max(F.size("vec")).alias("d"), *[F.sum(F.get("vec", F.lit(i))).cast("long").alias(f"{c}s") for i, c in enumerate("xy")])


from privnn import workloads  # noqa: E402, F401  registers its queries here
