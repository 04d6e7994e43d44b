"""Registered queries of the published comparisons, the encrypted earlier schemes,
streams and the operators around the methods, with SQL that must agree."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privnn import experiments, fixtures, functions, measures, plans, streaming
from privnn.operators import nn, order, partition, reconstruct, shadow, split_dot, store, voronoi
from privnn.queries import _V1, _box_sql, _cells_1d, _known, _private_1d, _queries_of, nn_sql, query
from privnn.sources.points import synthetic
from privnn.util import new_path, settle, table

# --- private answers and partitions of further tables
for _m, _t in (("uniform", "orders"), ("local", "lineitem")):

    @query(f"nn_private_{_m}_{_t}", nn_sql(_t))
    def _f(spark, sf_dir, m=_m, t=_t):
        d = plans.cells(spark, sf_dir, t)[2]
        return plans.private(spark, sf_dir, t, m, 16).query(fixtures.queries(spark, plans.box(d))).select("qid", "pid", "dist2")


for _m, _t in (("uniform", "events"), ("spanning", "events"), ("local", "events"), ("uniform", "part"), ("local", "part"), ("local", "documents")):

    @query(f"partition_invariants_{_m}_{_t}", "SELECT true AS covers, true AS adds_up, true AS bounded, true AS balanced")
    def _f(spark, sf_dir, m=_m, t=_t):
        p, s, _, _ = plans.cells(spark, sf_dir, t)
        part = plans.parted(spark, sf_dir, t, m, 16)
        z = measures.element_sizes(part.membership, part.regions, s)
        lost = s.join(part.membership.select("site_id").distinct(), "site_id", "left_anti").count()
        n = p.count()
        z = z.join(measures.inflation(z)).join(measures.duplication(z, n))
        return z.select((F.lit(lost == 0) & (F.col("total") >= n)).alias("covers"), (F.col("inflation") == F.col("k") * F.col("s_max") - F.col("total")).alias("adds_up"), ((F.col("s_min") <= F.col("s_avg")) & (F.col("s_avg") <= F.col("s_max")) & (F.col("k") >= 16)).alias("bounded"), (F.col("balance") >= 1).alias("balanced"))


@query("element_sizes_events")
def _f(spark, sf_dir):
    """The sizes themselves: average, extremes, variance, inflation, duplication and balance of each method."""
    p, s, _, _ = plans.cells(spark, sf_dir, "events")
    n, out = p.count(), None
    for m in ("uniform", "spanning", "local"):
        part = plans.parted(spark, sf_dir, "events", m, 16)
        z = measures.element_sizes(part.membership, part.regions, s)
        row = z.join(measures.inflation(z)).join(measures.duplication(z, n)).select(F.lit(m).alias("method"), F.lit(part.cuts).alias("cuts"), F.lit(part.rounds).alias("rounds"), "*")
        out = row if out is None else out.unionByName(row)
    return out


@query("costs_documents")
def _f(spark, sf_dir):
    """The costs themselves: sizes, bytes and seconds of each method and of shipping everything."""
    p, s, d, c = plans.cells(spark, sf_dir, "documents")
    return spark.createDataFrame(experiments.costs_of(p, 16, prepared=(d, c, s)), experiments.COSTS)


_LATTICE = "SELECT CAST(i * 4 + j AS BIGINT) AS pid, i, j FROM range(4) a(i), range(4) b(j)"


@query("uniform_grid_membership_small", f"WITH c AS ({_LATTICE}), g AS (SELECT CAST(v * 3 + u AS INTEGER) AS rid, u * 40.0 / 3 AS x, v * 40.0 / 3 AS y FROM range(3) a(u), range(3) b(v)) SELECT rid, pid AS site_id FROM c JOIN g ON i * 10 < x + 40.0 / 3 AND x < i * 10 + 10 AND j * 10 < y + 40.0 / 3 AND y < j * 10 + 10")
def _f(spark, sf_dir):
    """Sixteen sites whose cells are squares, under a grid of nine regions."""
    p = spark.range(16).selectExpr("id AS pid", "id div 4 * 10 + 5 AS x", "id % 4 * 10 + 5 AS y")
    d = voronoi.Domain(0.0, 40.0, 0.0, 40.0)
    return partition.uniform_grid(voronoi.voronoi_2d(p, d), d, 9).membership


@query("assigned_regions_events", "SELECT CAST(0 AS BIGINT) AS different")
def _f(spark, sf_dir):
    """Membership of given rectangles by the general join is the partition's own."""
    part = plans.parted(spark, sf_dir, "events", "uniform", 16)
    d, c = plans.cells(spark, sf_dir, "events")[2:]
    return nn.difference(part.membership, partition.assign(c, part.regions, d), ["rid", "site_id"]).agg(F.count("*").alias("different"))


# --- sweeps; measures of time are left out where SQL must agree
def _ks(ks: tuple[int, ...], columns: str) -> str:
    return " UNION ALL ".join(f"SELECT CAST({k} AS BIGINT) AS k, {columns}" for k in ks)


@query("sizes_by_k_events", _ks((25, 100, 225, 625), "true AS all_k, true AS smallest_maximum, true AS smaller_variance, true AS less_stored, true AS less_sent"))
def _f(spark, sf_dir):
    """Largest elements, variance and bytes of the uniform grid and the local cut."""
    p, s, d, c = plans.cells(spark, sf_dir, "events")
    n = p.count()
    rows = []
    for k in (25, 100, 225, 625):
        z = {m: experiments.sizes(plans.parted(spark, sf_dir, "events", m, k), s) for m in ("uniform", "local")}
        cell = {m: 8 + 24 * z[m].s_max + 28 for m in z}  # a padded element under the default cipher
        rows.append((k, all(v.k == k for v in z.values()), z["local"].s_max <= z["uniform"].s_max, z["local"].variance < z["uniform"].variance, k * cell["local"] < k * cell["uniform"], cell["local"] < 8 + 24 * n + 28))
    return spark.createDataFrame(rows, "k long, all_k boolean, smallest_maximum boolean, smaller_variance boolean, less_stored boolean, less_sent boolean")


_NESTED = "(SELECT UNNEST([250, 500, 1000]) AS t)"


@query("sizes_by_size_orders", "WITH p AS ({p}), n AS (SELECT t, count(*) AS n FROM p, {s} WHERE (((pid % 1000003) * 7919) % 1000) < t GROUP BY t) SELECT n, true AS covers, true AS local_near_average FROM n".format(p=fixtures.POINT_SQL["orders"], s=_NESTED))
def _f(spark, sf_dir):
    """Nested subsets of a second table, three partitioners of 25 elements."""
    return experiments.sizes_by_size(fixtures.points(spark, sf_dir, "orders"), (250, 500, 1000), 25)


@query("costs_by_method_documents", "SELECT * FROM (VALUES ('uniform'), ('spanning'), ('local'), ('ship_all')) t(method), (SELECT CAST(100 AS BIGINT) AS answered, true AS stored_adds_up)")
def _f(spark, sf_dir):
    p, s, d, c = plans.cells(spark, sf_dir, "documents")
    costs = settle(spark.createDataFrame(experiments.costs_of(p, 16, prepared=(d, c, s), together=True), experiments.COSTS), "costs")
    return costs.select("method", "answered", (F.col("stored_bytes") == F.col("k") * F.col("query_bytes")).alias("stored_adds_up"))


@query("costs_by_cipher_part", "SELECT * FROM (VALUES ('GCM'), ('CBC'), ('ECB')) t(mode), (SELECT true AS bytes_as_stated, CAST(100 AS BIGINT) AS answered)")
def _f(spark, sf_dir):
    return experiments.by_cipher(*plans.cells(spark, sf_dir, "part")[:3], plans.parted(spark, sf_dir, "part", "local", 16))


@query("attacks_by_distribution", "SELECT * FROM (VALUES ('uniform'), ('cluster')) t(kind), (SELECT CAST(2000 AS BIGINT) AS n, CAST(2000 AS BIGINT) AS split_dot_recovered, CAST(2000 AS BIGINT) AS shadow_recovered, CAST(30 AS BIGINT) AS most_steps)")
def _f(spark, sf_dir):
    """Both attacks do not care how points are distributed."""
    rows = []
    for kind in ("uniform", "cluster"):
        points = settle(synthetic(spark, kind, 2000, 10), "synthetic")
        scaled = points.select("pid", F.transform("vec", lambda v: v / 1e9).alias("vec"))
        key = split_dot.SplitDotKey.generate(10, 30, "distance")
        got = split_dot.recover_points(split_dot.encrypt_tuples(scaled, key), *_known(key, 11), form="distance")
        far = F.exists(F.zip_with("vec", "was", lambda a, b: F.abs(a - b) > 1e-6), lambda v: v)
        right = got.join(scaled.select("pid", F.col("vec").alias("was")), "pid").where(~far).count()
        first = points.select("pid", F.get("vec", F.lit(0)).cast("long").alias("v"))
        found = settle(shadow.recover_values(first, 0, 1_000_000_000), "found")
        signs, most = found.join(first, ["pid", "v"]).agg(F.count("*"), F.max("steps")).first()
        rows.append((kind, points.count(), right, signs, most))
    return spark.createDataFrame(rows, "kind string, n long, split_dot_recovered long, shadow_recovered long, most_steps long")


@query("sizes_1d_by_k_checked", f"WITH {_V1}, n AS (SELECT count(*) AS n FROM s), k AS (SELECT UNNEST([4, 16, 64]) AS k), m AS (SELECT k.k, g.i, count(*) AS n FROM k, c, range(64) g(i) WHERE g.i < k.k AND c.lo2 < c.hi2 AND c.lo2 < (g.i + 1) * ((200000000 + k.k - 1) // k.k) AND g.i * ((200000000 + k.k - 1) // k.k) < c.hi2 GROUP BY k.k, g.i) SELECT 'equal_run' AS method, CAST(k AS INTEGER) AS k, CAST((n + k - 1) // k AS BIGINT) AS s_max, n AS total FROM n, k UNION ALL SELECT 'interval', CAST(k AS INTEGER), max(n), CAST(sum(n) AS BIGINT) FROM m GROUP BY k")
def _f(spark, sf_dir):
    return experiments.partition_1d(settle(_cells_1d(spark, sf_dir), "cells"), 0, 200_000_000, (4, 16, 64))


@query("sealed_bytes_1d_k", f"WITH {_V1}, k AS (SELECT UNNEST([4, 64]) AS k), r AS (SELECT k.k, (row_number() OVER (PARTITION BY k.k ORDER BY v) - 1) * k.k // (SELECT count(*) FROM s) AS rid, v FROM s, k), e AS (SELECT k, rid, count(*) AS n FROM r JOIN p USING (v) GROUP BY k, rid) SELECT k AS k, CAST(k * (8 + 24 * max(n) + 28) AS BIGINT) AS stored, CAST(8 + 24 * max(n) + 28 AS BIGINT) AS per_query FROM e GROUP BY k".replace("SELECT k AS k, CAST(k *", "SELECT CAST(k AS BIGINT) AS k, CAST(k *"))
def _f(spark, sf_dir):
    rows = [measures.sealed_bytes(_private_1d(spark, sf_dir, k).store).select("k", "stored", "per_query") for k in (4, 64)]
    return rows[0].unionByName(rows[1])


# --- the split-dot scheme
@query("split_dot_recovery_exact", "SELECT count(*) AS n, CAST(1 AS DOUBLE) AS exact FROM embeddings")
def _f(spark, sf_dir):
    key = split_dot.SplitDotKey.generate(30, 30, "distance")
    v = fixtures.vectors(spark, sf_dir)
    return split_dot.recovery_report(v, split_dot.recover_points(split_dot.encrypt_tuples(v, key), *_known(key, 31), form="distance")).select("n", "exact")


@query("split_dot_nn_hundred", "WITH p AS (SELECT CAST(vec_id AS BIGINT) AS pid, list_transform(embedding[1:30], lambda v: CAST(v AS DOUBLE)) AS vec FROM embeddings), q AS (SELECT pid AS qid, vec AS qv FROM p ORDER BY (pid * 7919) % 1000003, pid LIMIT 100), r AS (SELECT qid, pid, list_sum(list_transform(list_zip(vec, qv), lambda z: (z[1] - z[2]) * (z[1] - z[2]))) AS d FROM p, q) SELECT qid, pid FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY d, pid) AS k FROM r) WHERE k = 1")
def _f(spark, sf_dir):
    """The published number of queries, a hundred drawn by a rule."""
    key = split_dot.SplitDotKey.generate(30, 30)
    v = fixtures.vectors(spark, sf_dir)
    q = v.orderBy(F.pmod(F.col("pid") * 7919, F.lit(1000003)), "pid").limit(100).select(F.col("pid").alias("qid"), "vec")
    return split_dot.split_dot_nn(split_dot.encrypt_tuples(v, key), split_dot.encrypt_queries(q, key))


@query("split_dot_tuple_products", "SELECT count(*) AS n, true AS not_preserved FROM embeddings")
def _f(spark, sf_dir):
    """Products of two tuples' ciphertexts are not the tuples' products."""
    key = split_dot.SplitDotKey.generate(30, 30)
    return split_dot.tuple_product_gap(fixtures.vectors(spark, sf_dir), key)


@query("split_dot_d_pairs", "SELECT count(*) AS n, count(*) AS recovered FROM embeddings")
def _f(spark, sf_dir):
    """The distance form from only d known pairs and one more score."""
    key = split_dot.SplitDotKey.generate(30, 30, "distance")
    v = fixtures.vectors(spark, sf_dir)
    got = split_dot.recover_points_by_norm(split_dot.encrypt_tuples(v, key), *_known(key, 31))
    far = F.exists(F.zip_with("vec", "was", lambda a, b: F.abs(a - b) > 1e-5), lambda x: x)
    return got.join(v.select("pid", F.col("vec").alias("was")), "pid").agg(F.count("*").alias("n"), F.count(F.when(~far, 1)).alias("recovered"))


@query("bitvector_enumeration_toy", "SELECT true AS found, CAST(256 AS BIGINT) AS tried, count(*) AS pairs FROM embeddings")
def _f(spark, sf_dir):
    """All 2 ** total bit vectors against the pairs of every given vector's first four coordinates."""
    key = split_dot.SplitDotKey.generate(4, 4, seed=3)
    best = split_dot.enumerate_all_bits_of(fixtures.vectors(spark, sf_dir, 4), key)
    truth = sum(int(b) << i for i, b in enumerate(key.bits[: key.d + 1]))
    return best.select((F.col("known_bits") == truth).alias("found"), "tried", "pairs")


# --- the shadow index, on ciphertexts
for _t in ("events", "lineitem"):

    @query(f"shadow_nn_encrypted_{_t}", nn_sql(_t, "qid, pid"))
    def _f(spark, sf_dir, t=_t):
        p, cipher = fixtures.points(spark, sf_dir, t), shadow.RingCipher.generate()
        client = shadow.ShadowClient(shadow.shadow_tree(shadow.r_tree(p), cipher), cipher)
        return shadow.shadow_nn_enc(client, _queries_of(spark, p), cipher).select("qid", "pid")


@query("shadow_nn_lineitem", nn_sql("lineitem"))
def _f(spark, sf_dir):
    p = fixtures.points(spark, sf_dir, "lineitem")
    return shadow.shadow_nn(shadow.r_tree(p), _queries_of(spark, p)).select("qid", "pid", "dist2")


@query("rtree_level_counts", "WITH p AS ({p}), a AS (SELECT count(*) AS n, greatest(1, CAST(round(sqrt(ceil(count(*) / 64.0))) AS BIGINT)) AS strips FROM p), b AS (SELECT n, strips, CAST(ceil(n / CAST(strips AS DOUBLE)) AS BIGINT) AS per FROM a), s AS (SELECT least(per, n - i * per) AS c FROM b, range(1000000) t(i) WHERE i * per < n) SELECT CAST(0 AS INTEGER) AS level, n FROM b UNION ALL SELECT 1, CAST(sum(ceil(c / 64.0)) AS BIGINT) FROM s".format(p=fixtures.POINT_SQL["events"]))
def _f(spark, sf_dir):
    return shadow.r_tree(fixtures.points(spark, sf_dir, "events")).where("level < 2").groupBy("level").agg(F.count("*").alias("n"))


@query("shadow_attack_points_part", fixtures.POINT_SQL["part"])
def _f(spark, sf_dir):
    """All point entries of the encrypted tree, from signs."""
    cipher = shadow.RingCipher.generate()
    sealed = shadow.shadow_tree(shadow.r_tree(fixtures.points(spark, sf_dir, "part")), cipher)
    got = shadow.recover_shadow(sealed, cipher, -(1 << 31), 1 << 31, "leaf")
    at = lambda c: F.max(F.when(F.col("bound") == f"{c}_lo", F.col("v"))).alias(c)
    return got.groupBy(F.col("node_id").alias("pid")).agg(at("x"), at("y"))


@query("shadow_attack_all_entries_part", "SELECT CAST(0 AS BIGINT) AS wrong, true AS within_bound")
def _f(spark, sf_dir):
    """All rectangles of the encrypted tree, at most log2 of the domain steps a bound."""
    cipher = shadow.RingCipher.generate()
    tree = shadow.r_tree(fixtures.points(spark, sf_dir, "part"))
    got = shadow.recover_shadow(shadow.shadow_tree(tree, cipher), cipher, 0, (1 << 31) - 1)
    plain = tree.select("level", "node_id", F.inline(F.array(*[F.struct(F.lit(c).alias("bound"), F.col(c).alias("was")) for c in shadow.SIDES])))
    return plain.join(got, ["level", "node_id", "bound"], "left").agg(F.count(F.when(~F.col("v").eqNullSafe(F.col("was")), 1)).alias("wrong"), (F.max("steps") <= 31).alias("within_bound"))


@query("shadow_attack_queries_events", f"WITH {_box_sql(fixtures.POINT_SQL['events'])} SELECT qid, x, y FROM q")
def _f(spark, sf_dir):
    """Queries recovered from their ciphertexts by the role that answers signs."""
    q = _queries_of(spark, fixtures.points(spark, sf_dir, "events"))
    cipher = shadow.RingCipher.generate()
    return shadow.recover_query(shadow.encrypted(q, ["x", "y"], cipher), cipher, -(1 << 33), 1 << 33).select("qid", "x", "y")


@query("shadow_attack_real_part", "SELECT CAST(p_partkey AS BIGINT) AS pid, CAST(round(p_retailprice * 100) AS DOUBLE) / 100 AS v FROM part")
def _f(spark, sf_dir):
    """Reals of a known precision."""
    cipher = shadow.RingCipher.generate()
    cents = table(spark, sf_dir, "part").select(F.col("p_partkey").cast("long").alias("pid"), F.round(F.col("p_retailprice").cast("double") * 100).cast("long").alias("v"))
    return shadow.recover_sealed(settle(shadow.encrypted(cents, ["v"], cipher), "sealed"), "c_v", ["pid"], cipher, 0, 100_000, precision=100).select("pid", "v")


# --- order-preserving triple
_PSIZE = "SELECT DISTINCT CAST(p_size AS BIGINT) AS msg FROM part"


def _scheme(spark, sf_dir: str, mode: str = "GCM") -> tuple[order.OrderScheme, DataFrame]:
    m = fixtures.messages(spark, sf_dir, "part")
    scheme = order.OrderScheme(m, store.Cipher.generate(mode))
    return scheme, settle(scheme.encrypt(m), "sealed")


@query("order_scheme_compare", f"WITH m AS ({_PSIZE}) SELECT a.msg AS a, b.msg AS b, CAST(CASE WHEN a.msg < b.msg THEN 1 WHEN a.msg > b.msg THEN -1 ELSE 0 END AS INTEGER) AS op FROM m a, m b")
def _f(spark, sf_dir):
    """All pairs of fresh ciphertexts of a randomised cipher, equal messages among them."""
    scheme, sealed = _scheme(spark, sf_dir)
    both = sealed.select(F.col("msg").alias("a"), "c"), sealed.select(F.col("msg").alias("b"), F.col("c").alias("z"))
    pairs = settle(nn.theta_join(*both, F.lit(True)), "pairs")
    return scheme.compare(pairs.select("c", "z")).join(pairs, ["c", "z"]).select("a", "b", "op")


@query("order_scheme_strict", f"SELECT msg, CAST(-1 AS INTEGER) AS op FROM ({_PSIZE})")
def _f(spark, sf_dir):
    """The printed two-way comparison of equal messages."""
    scheme, sealed = _scheme(spark, sf_dir)
    return scheme.compare(sealed.select("c", F.col("c").alias("z")), strict_print=True).join(sealed, "c").select("msg", "op")


@query("order_scheme_round_trip", _PSIZE)
def _f(spark, sf_dir):
    scheme, sealed = _scheme(spark, sf_dir, "CBC")
    return scheme.decrypt(sealed.select("c")).select("msg")


# --- operators around the methods
@query("knn_in_element_part", nn_sql("part"))
def _f(spark, sf_dir):
    """The first of the five nearest records of each element is the answer."""
    d = plans.cells(spark, sf_dir, "part")[2]
    kept = plans.private(spark, sf_dir, "part", "local", 16)
    located = settle(kept.client.locate(fixtures.queries(spark, plans.box(d))), "located")
    five = store.knn_in_element(located, kept.client.open(kept.server.fetch(located.select("token"))), 5)
    return five.where("guaranteed").select("qid", "pid", "dist2")


@query("published_store_part", nn_sql("part"))
def _f(spark, sf_dir):
    """Answers from a store that was written and opened again by its path."""
    d = plans.cells(spark, sf_dir, "part")[2]
    kept = plans.private(spark, sf_dir, "part", "uniform", 16)
    path = new_path(spark, "published")
    store.publish(kept.store, path)
    q = settle(kept.client.locate(fixtures.queries(spark, plans.box(d))), "located")
    return kept.client.resolve(q, kept.client.open(store.open_store(spark, path).fetch(q.select("token")))).select("qid", "pid", "dist2")


@query("server_view_part", "SELECT 'token,chunk,body' AS columns, CAST(1 AS BIGINT) AS distinct_lengths, CAST(0 AS BIGINT) AS repeated_tokens, CAST(16 AS BIGINT) AS k, true AS unlinked")
def _f(spark, sf_dir):
    kept = plans.private(spark, sf_dir, "part", "local", 16)
    return store.server_view(kept.server, kept.directory)


@query("chunks_documents", "SELECT CAST(doc_id AS BIGINT) AS doc_id, md5(coalesce(text, '')) AS digest FROM documents")
def _f(spark, sf_dir):
    rows = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).cast("binary").alias("body"))
    return store.unchunked(store.chunked(rows, "body", 500), ["doc_id"]).select("doc_id", F.md5("body").alias("digest"))


@query("seal_open_documents", "SELECT CAST(doc_id AS BIGINT) AS doc_id, md5(coalesce(text, '')) AS digest, CAST(octet_length(encode(coalesce(text, ''))) + 28 AS BIGINT) AS sealed_bytes FROM documents")
def _f(spark, sf_dir):
    cipher = store.Cipher.generate()
    rows = cipher.with_key(table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).cast("binary").alias("body")))
    sealed = rows.select("doc_id", "_key", cipher.seal(F.col("body"), F.col("doc_id").cast("string")).alias("c"))
    return sealed.select("doc_id", F.md5(cipher.open(F.col("c"), F.col("doc_id").cast("string"))).alias("digest"), F.octet_length("c").cast("long").alias("sealed_bytes"))


@query("theta_join_nation", "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey < r_regionkey")
def _f(spark, sf_dir):
    n, r = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    return nn.theta_join(n, r, F.col("n_regionkey") < F.col("r_regionkey")).select("n_name", "r_name")


@query("difference_sites", "WITH a AS (SELECT DISTINCT CAST(p_size AS BIGINT) AS v FROM part), b AS (SELECT DISTINCT CAST(l_quantity AS BIGINT) AS v FROM lineitem) SELECT coalesce(a.v, b.v) AS v, CASE WHEN b.v IS NULL THEN 'a' ELSE 'b' END AS side FROM a FULL JOIN b ON a.v = b.v WHERE a.v IS NULL OR b.v IS NULL")
def _f(spark, sf_dir):
    a = table(spark, sf_dir, "part").select(F.col("p_size").cast("long").alias("v"))
    return nn.difference(a, table(spark, sf_dir, "lineitem").select(F.col("l_quantity").cast("long").alias("v")), ["v"])


@query("semi_anti_orders", "SELECT (SELECT count(*) FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)) AS covered, (SELECT count(*) FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)) AS uncovered")
def _f(spark, sf_dir):
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("k"))
    o = table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("k"))
    return nn.covered(c, o, ["k"]).agg(F.count("*").alias("covered")).join(nn.uncovered(c, o, ["k"]).agg(F.count("*").alias("uncovered")))


@query("asof_forward_events", "WITH p AS (SELECT user_id, ts, min(event_id) AS next_id FROM events WHERE event_type = 'purchase' GROUP BY user_id, ts) SELECT e.event_id AS eid, p.next_id FROM events e ASOF LEFT JOIN p ON e.user_id = p.user_id AND e.ts <= p.ts")
def _f(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    right = e.where("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.min("event_id").alias("next_id"))
    return nn.asof_join(e.select("user_id", "ts", F.col("event_id").alias("eid")), right, "ts", "user_id", "next_id", "forward").select("eid", F.col("next_id_asof").alias("next_id"))


@query("size_report_sets", "SELECT c_mktsegment AS segment, CAST(c_nationkey AS INTEGER) AS nation, count(*) AS n FROM customer GROUP BY GROUPING SETS ((c_mktsegment), (c_nationkey), ())")
def _f(spark, sf_dir):
    return measures.size_report(table(spark, sf_dir, "customer").select(F.col("c_mktsegment").alias("segment"), F.col("c_nationkey").cast("int").alias("nation")), [["segment"], ["nation"], []])


@query("size_pivot_events", "SELECT CAST(user_id AS BIGINT) AS user_id, count(*) FILTER (event_type = 'purchase') AS purchase, count(*) FILTER (event_type = 'view') AS viewed FROM events GROUP BY user_id")
def _f(spark, sf_dir):
    e = table(spark, sf_dir, "events").select(F.col("user_id").cast("long").alias("user_id"), "event_type")
    wide = e.groupBy("user_id").pivot("event_type", ["purchase", "view"]).agg(F.count(F.lit(1)))
    return wide.select("user_id", F.coalesce("purchase", F.lit(0)).cast("long").alias("purchase"), F.coalesce("view", F.lit(0)).cast("long").alias("viewed"))


@query("formats_round_trip_part", "SELECT f AS format, count(*) AS n, CAST(sum(x) AS BIGINT) AS xs, CAST(sum(y) AS BIGINT) AS ys FROM ({p}), (SELECT UNNEST(['csv', 'json', 'orc', 'parquet', 'text']) AS f) GROUP BY f".format(p=fixtures.POINT_SQL["part"]))
def _f(spark, sf_dir):
    """Points written and read in every file format."""
    p = fixtures.points(spark, sf_dir, "part")
    out = None
    for f in ("csv", "json", "orc", "parquet", "text"):
        path = new_path(spark, f"points-{f}")
        if f == "text":
            p.select(F.to_json(F.struct("pid", "x", "y")).alias("value")).write.text(path)
            back = spark.read.text(path).select(F.from_json("value", p.schema).alias("r")).select("r.*")
        else:
            p.write.format(f).save(path)
            back = spark.read.format(f).schema(p.schema).load(path)
        row = back.agg(F.lit(f).alias("format"), F.count("*").alias("n"), F.sum("x").alias("xs"), F.sum("y").alias("ys"))
        out = row if out is None else out.unionByName(row)
    return out


@query("cells_wkt_part", f"WITH p AS ({fixtures.POINT_SQL['part']}) SELECT count(*) AS n, count(*) AS polygons FROM (SELECT DISTINCT x, y FROM p)")
def _f(spark, sf_dir):
    c = plans.cells(spark, sf_dir, "part")[3]
    return c.select(voronoi.wkt().alias("w")).agg(F.count("*").alias("n"), F.count(F.when(F.col("w").rlike(r"^POLYGON \(\(.*\)\)$"), 1)).alias("polygons"))


@query("sql_surface_part", "SELECT CAST(0 AS BIGINT) AS different, CAST(0 AS BIGINT) AS worse_cuts, true AS same_records")
def _f(spark, sf_dir):
    """Membership, cuts and opened records by SQL alone, against the operators."""
    p, _, d, c = plans.cells(spark, sf_dir, "part")
    part = plans.parted(spark, sf_dir, "part", "uniform", 16)
    kept = plans.private(spark, sf_dir, "part", "uniform", 16)
    functions.register(spark)
    opened = kept.cipher.with_key(kept.store).select(kept.cipher.open(F.col("body"), F.concat_ws(":", "token", "chunk")).alias("body"))
    functions.register_views(spark, cells=c, regions=part.regions, membership=part.membership, points=p, opened=settle(opened, "opened"))
    hits = spark.sql("SELECT r.rid, c.site_id FROM privnn_cells c JOIN privnn_regions r ON c.x_lo < r.x_hi AND r.x_lo < c.x_hi AND c.y_lo < r.y_hi AND r.y_lo < c.y_hi WHERE privnn_rect_hits_cell(c.poly, r.x_lo, r.x_hi, r.y_lo, r.y_hi)")
    different = nn.difference(hits, part.membership, ["rid", "site_id"]).agg(F.count("*").alias("different"))
    best = partition.score_cuts(partition._start(c), {0: d.box}, {0: c.count()})[0]
    axis = best[0]
    cuts = spark.sql(f"SELECT max(greatest(starts_before, ends_behind)) FILTER (WHERE at = {best[1]!r}D) AS mine, min(greatest(starts_before, ends_behind)) AS least FROM privnn_candidate_cuts(TABLE(SELECT {axis}_lo AS lo, {axis}_hi AS hi FROM privnn_cells) WITH SINGLE PARTITION)")
    found = spark.sql("SELECT DISTINCT t.pid, t.x, t.y FROM privnn_opened, LATERAL privnn_records(body) t")
    same = nn.difference(found, p, ["pid", "x", "y"]).agg((F.count("*") == 0).alias("same_records"))
    return different.join(cuts.select((F.col("mine") - F.col("least")).cast("long").alias("worse_cuts"))).join(same)


def _spread_sql(kind: str, t: str) -> str:
    at = lambda c: f"least(9, (({c} - {c}_lo) * 10) // greatest(1, {c}_hi - {c}_lo))"
    return f"SELECT '{kind}' AS kind, max(n) > 3 * avg(n) AS clustered, CAST(sum(n) AS BIGINT) AS n FROM (SELECT count(*) AS n FROM ({fixtures.POINT_SQL[t]}), (SELECT min(x) AS x_lo, max(x) AS x_hi, min(y) AS y_lo, max(y) AS y_hi FROM ({fixtures.POINT_SQL[t]})) GROUP BY {at('x')}, {at('y')})"


_SPREADS = (("uniform", "orders"), ("cluster", "documents"))


@query("synthetic_distributions", " UNION ALL ".join(_spread_sql(k, t) for k, t in _SPREADS))
def _f(spark, sf_dir):
    """Clustered points leave most of a coarse grid emptier than evenly spread ones."""
    out = None
    for kind, t in _SPREADS:
        p = settle(fixtures.points(spark, sf_dir, t), "points")
        box = p.agg(*[f(c).alias(f"{c}_{n}") for c in "xy" for f, n in ((F.min, "lo"), (F.max, "hi"))])
        at = lambda c: F.least(F.lit(9).cast("long"), F.expr(f"(({c} - {c}_lo) * 10) div greatest(1L, {c}_hi - {c}_lo)")).alias(c)
        grid = p.join(F.broadcast(box)).groupBy(at("x"), at("y")).count()  # one row
        row = grid.agg((F.max("count") > 3 * F.avg("count")).alias("clustered"), F.sum("count").alias("n")).select(F.lit(kind).alias("kind"), "clustered", "n")
        out = row if out is None else out.unionByName(row)
    return out


# --- streams
@query("stream_private_nn", "WITH p AS ({p}) SELECT pid AS qid, min(pid) OVER (PARTITION BY x, y) AS pid, CAST(0 AS BIGINT) AS dist2 FROM p".format(p=fixtures.POINT_SQL["events"]))
def _f(spark, sf_dir):
    """Every event asks for its own place."""
    kept = plans.private(spark, sf_dir, "events", "local", 16)
    asked = streaming.events_stream(spark, sf_dir)
    path = new_path(spark, "answers")
    q = fixtures.points_of_events(asked).select(F.col("pid").alias("qid"), "x", "y")
    streaming.answer_stream(kept.client, kept.server, q, path).awaitTermination()
    return spark.read.parquet(path).select("qid", "pid", "dist2")


def _asked(spark, sf_dir: str) -> DataFrame:
    return streaming.events_stream(spark, sf_dir).select("ts", F.col("user_id").cast("long").alias("user_id"), F.col("event_id").cast("long").alias("qid"), (F.col("user_id") % 16).cast("string").alias("token"))


@query("stream_once", "SELECT DISTINCT CAST(user_id AS BIGINT) AS user_id, CAST(user_id % 16 AS VARCHAR) AS token FROM events")
def _f(spark, sf_dir):
    return streaming.run_once(streaming.once(_asked(spark, sf_dir), ["user_id", "token"], "40 days"), "append").select("user_id", "token")


@query("stream_request_response", "SELECT CAST(event_id AS BIGINT) AS qid, CAST(60 AS BIGINT) AS waited FROM events")
def _f(spark, sf_dir):
    replies = _asked(spark, sf_dir).select("qid", (F.col("ts") + F.expr("INTERVAL 1 MINUTE")).alias("ts"))
    pairs = streaming.run_once(streaming.answered(_asked(spark, sf_dir), replies), "append")
    return pairs.select("qid", (F.unix_timestamp("got") - F.unix_timestamp("asked")).alias("waited"))


@query("stream_daily_budget", "SELECT CAST(user_id AS BIGINT) AS user_id, CAST(floor(epoch(ts) / 86400) AS BIGINT) AS day, count(*) AS n, least(count(*), 2) AS allowed FROM events GROUP BY 1, 2")
def _f(spark, sf_dir):
    """Two requests of a user and day are let through, by state and timers."""
    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        got = streaming.run_once(streaming.daily_budget(_asked(spark, sf_dir), 2), "append")
    finally:
        spark.conf.set(key, before)
    return got.groupBy("user_id", F.floor(F.unix_timestamp("ts") / 86400).alias("day")).agg(F.count("*").alias("n"), F.count(F.when(F.col("allowed"), 1)).alias("allowed"))


@query("reconstruct_2d_ids_supplier", "SELECT CAST(s_suppkey AS BIGINT) * 7919 % 100003 AS x, CAST(round(CAST(s_acctbal AS DOUBLE) * 100) AS BIGINT) AS y FROM supplier")
def _f(spark, sf_dir):
    """The same from an oracle that answers with identifiers: places by reflection."""
    p = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").cast("long").alias("pid"), F.pmod(F.col("s_suppkey").cast("long") * 7919, F.lit(100003)).alias("x"), F.round(F.col("s_acctbal").cast("double") * 100).cast("long").alias("y"))
    return reconstruct.reconstruct_2d(spark, p, voronoi.domain_of(p).box, returns="ids")[0]
