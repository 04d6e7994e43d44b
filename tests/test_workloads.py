"""Operators behind the comparisons, on small inputs."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from privnn import fixtures, measures, streaming
from privnn.operators import local, nn, order, partition, reconstruct, shadow, split_dot, store, voronoi
from privnn.util import new_path

SF = "/root/testdata/sf0.001"


def test_other_candidate_lines_do_no_better():
    rng = np.random.default_rng(2)
    for _ in range(20):
        lo = rng.integers(0, 80, 30).astype(float)
        hi = lo + rng.integers(1, 20, 30)
        plain = partition.best_cut(lo, hi, 0, 100)
        more = partition.best_cut(lo, hi, 0, 100, np.linspace(0.5, 99.5, 400))
        assert more[0] == plain[0]


def test_order_scheme_with_fresh_ciphertexts(spark):
    m = spark.range(5, 60, 9).withColumnRenamed("id", "msg")
    scheme = order.OrderScheme(m, store.Cipher.generate())
    a, b = scheme.encrypt(m).collect(), scheme.encrypt(m).collect()
    assert not {bytes(r.c) for r in a} & {bytes(r.c) for r in b}  # randomised: equal messages, other ciphertexts
    pairs = spark.createDataFrame([(bytearray(x.c), bytearray(y.c)) for x in a for y in b], "c binary, z binary")
    message = {bytes(r.c): r.msg for r in a + b}
    for strict in (False, True):
        for r in scheme.compare(pairs, strict).collect():
            x, y = message[bytes(r.c)], message[bytes(r.z)]
            assert r.op == (1 if x < y else -1 if x > y or strict else 0)
    assert {r.msg for r in scheme.decrypt(pairs.select("c").distinct()).collect()} == {r.msg for r in a}
    assert scheme.encrypt(spark.createDataFrame([(6,)], "msg long")).count() == 0
    with pytest.raises(OverflowError):
        order.gap_hash(m, step=1 << 60)


def test_keys_are_not_in_plans(spark):
    cipher = store.Cipher.generate()
    p = spark.createDataFrame([(1, 2, 3), (2, 4, 5)], "pid long, x long, y long")
    sealed = store.ship_all(p, cipher)
    plan = sealed._jdf.queryExecution().toString()
    assert cipher.key.hex() not in plan.lower() and str(list(cipher.key))[1:-1] not in plan
    assert sorted(map(tuple, store.Client(p.limit(0), cipher).open(sealed).select("pid", "x", "y").collect())) == [(1, 2, 3), (2, 4, 5)]


def test_published_store_prunes_and_hides(spark):
    p = fixtures.points(spark, SF, "part")
    d = voronoi.domain_of(p)
    kept = store.PrivateNN(partition.uniform_grid(voronoi.voronoi_2d(p, d), d, 9), voronoi.sites(p), domain=d)
    path = new_path(spark, "published")
    store.publish(kept.store, path)
    server = store.open_store(spark, path)
    one = kept.directory.select("token").limit(1)
    fetched = server.fetch(one)
    assert fetched.count() == 1 and "PushedFilters: [IsNotNull(token), EqualTo" in fetched._jdf.queryExecution().toString() or "In(token" in fetched._jdf.queryExecution().toString()
    view = store.server_view(server, kept.directory).first()
    assert (view.columns, view.distinct_lengths, view.repeated_tokens, view.k) == ("token,chunk,body", 1, 0, 9)
    with pytest.raises(ValueError):
        store.Server(kept.store.withColumn("pid", F.lit(1)))


def test_a_large_element_is_one_sealed_body(spark):
    """Sizes follow the largest element, not a chunk's length; smaller chunks hold the same records."""
    records = spark.range(250_000).selectExpr("cast(id % 5 = 0 as int) AS rid", "id AS pid", "id * 7 % 1000 AS x", "-id AS y")
    directory = spark.createDataFrame([(0, "a"), (1, "b")], "rid int, token string")
    cipher = store.Cipher.generate()
    for chunk, chunks, each in ((store.CHUNK, 1, 0), (60_000, 4, 3 * 36)):
        sealed = store.seal_elements(records, directory, cipher, chunk_records=chunk)
        got = measures.sealed_bytes(sealed).first()
        assert (got.k, got.per_query, got.stored) == (2, 8 + 24 * 200_000 + 28 + each, 2 * (8 + 24 * 200_000 + 28 + each)) and sealed.count() == 2 * chunks
    opened = store.Client(directory, cipher).open(sealed)
    assert opened.select("pid", "x", "y").exceptAll(records.select("pid", "x", "y")).count() == 0 and opened.count() == 250_000


def test_elements_answer_where_they_are_opened(spark):
    """Many queries of one element; ties, equal places and broken bodies as resolve says."""
    rng = np.random.default_rng(5)
    for n in (1, 40, 700):
        x, y, ids = rng.integers(0, 30, n), rng.integers(0, 10**9, n) // 10**8, rng.permutation(n)
        qx, qy = rng.integers(-9, 40, 300), rng.integers(-5, 15, 300)
        want = [min(zip(((x - a) ** 2 + (y - b) ** 2).tolist(), ids.tolist(), strict=True)) for a, b in zip(qx, qy, strict=True)]
        for few in (0, 1000):
            got = local.nearest(x, y, ids, qx, qy, few)
            assert list(zip(got[1].tolist(), got[0].tolist(), strict=True)) == want
    records = spark.range(300).selectExpr("cast(id % 2 as int) AS rid", "id AS pid", "id * 7 % 10 AS x", "id * 3 % 8 AS y")
    directory = spark.createDataFrame([(0, "a"), (1, "b")], "rid int, token string")
    client = store.Client(directory, store.Cipher.generate())
    sealed = store.seal_elements(records, directory, client.cipher, chunk_records=60).withColumn("body", F.when(F.col("token") == "b", F.lit(b"broken")).otherwise(F.col("body")))
    located = spark.range(500).selectExpr("id AS qid", "id % 13 AS x", "id % 11 AS y", "if(id % 9 = 0, 'b', 'a') AS token")
    rows = lambda d: sorted(map(tuple, d.select("qid", "pid", "dist2", "status").collect()))
    got = rows(client.answer(located, sealed, block=50))
    assert got == rows(client.resolve(located, client.open(sealed))) and len(got) == 500 and {r[3] for r in got} == {"ok", "tampered"}


def test_shadow_roles_and_attack(spark):
    p = spark.createDataFrame([(i, int(x), int(y)) for i, (x, y) in enumerate(np.random.default_rng(3).integers(0, 1000, (300, 2)))], "pid long, x long, y long")
    cipher = shadow.RingCipher.generate()
    tree = shadow.r_tree(p, 8)
    sealed = shadow.shadow_tree(tree, cipher)
    client = shadow.ShadowClient(sealed, cipher)
    with pytest.raises(ValueError):
        shadow.ShadowClient(tree, cipher)
    q = spark.createDataFrame([(i, 37 * i % 1000, 91 * i % 1000) for i in range(20)], "qid long, x long, y long")
    got = {r.qid: r for r in shadow.shadow_nn_enc(client, q, cipher).collect()}
    assert {k: r.pid for k, r in got.items()} == {r.qid: r.pid for r in nn.exact_nn(p, q).collect()}
    assert all(0 < r.visited < 300 + 60 and r.calls >= 8 * r.visited for r in got.values())
    for pivot in ("midpoint", "random"):
        rows = shadow.recover_shadow(sealed, cipher, 0, 1023, pivot=pivot).collect()
        plain = {(r.level, r.node_id): r for r in tree.collect()}
        assert all(plain[r.level, r.node_id][r.bound] == r.v for r in rows)
        assert pivot == "random" or max(r.steps for r in rows) == 10


def test_pivots_of_first_steps_are_sealed_once(spark, monkeypatch):
    """The attack of a batch encrypts a pivot that many values meet once; all signs are still asked for."""
    import pyarrow as pa

    cipher, made, asked = shadow.RingCipher.generate(), [], []
    enc, sign = shadow.RingCipher.enc, shadow.SignServer.sign
    monkeypatch.setattr(shadow.RingCipher, "enc", lambda self, v, rng: made.append(v) or enc(self, v, rng))
    monkeypatch.setattr(shadow.SignServer, "sign", lambda self, c: asked.append(1) or sign(self, c))

    class Rows:
        columns, schema = ["pid", "c"], {"pid": spark.range(1).schema["id"]}
        sparkSession = spark  # noqa: N815

        def select(self, *_):
            return self

        def mapInArrow(self, run, schema):  # noqa: N802
            rng, width = __import__("random").Random(1), shadow._width(cipher)
            values = [[v.to_bytes(width, "big") for v in enc(cipher, i * 3, rng)] for i in range(300)]
            return list(run([pa.RecordBatch.from_arrays([pa.array(range(300), pa.int64()), pa.array(values, pa.list_(pa.binary()))], names=["pid", "c"])]))

    (got,) = shadow.recover_sealed(Rows(), "c", ["pid"], cipher, 0, 1023)
    assert got.column("v").to_pylist() == [3 * i for i in range(300)] and set(got.column("steps").to_pylist()) == {10}
    assert len(asked) == 3000 and len(made) == len(set(made)) <= 1023


def test_edges_reflect_to_neighbours(spark):
    assert reconstruct.reflect((10, 10), (30, 0), (30, 50)) == (50, 10)
    xy = np.array([[10.0, 10], [50, 10], [30, 70], [80, 80]])
    o = reconstruct.Oracle2D(xy, 1e-6)
    assert reconstruct.on_cell(o, 0, (30, 5), (30, 15)) == 1 and reconstruct.on_cell(o, 0, (20, 5), (30, 15)) is None
    rng = np.random.default_rng(8)
    p = spark.createDataFrame([(i, int(x), int(y)) for i, (x, y) in enumerate(rng.integers(0, 10_000, (25, 2)))], "pid long, x long, y long")
    want = {(r.x, r.y) for r in p.collect()}
    for returns in ("coords", "ids"):
        found, calls = reconstruct.reconstruct_2d(spark, p, voronoi.domain_of(p).box, returns=returns)
        assert {(r.x, r.y) for r in found.collect()} == want and calls > 0


def test_oracle_tree_is_brute_force():
    rng = np.random.default_rng(9)
    xy = np.r_[rng.integers(0, 1000, (300, 2)), np.c_[np.full(100, 7), np.arange(100)]].astype(float)
    sites = reconstruct.Sites(xy)
    for x, y in np.r_[rng.uniform(-500, 1500, (200, 2)), xy[:20]]:
        d = np.hypot(xy[:, 0] - x, xy[:, 1] - y)
        assert sites.near(x, y, 0.5) == frozenset(np.flatnonzero(d <= d.min() + 0.5).tolist())


def test_reconstruction_of_rows_of_sites(spark):
    """Many sites in rows of equal height, as repeated suppliers are; no limit on sites, and no wrong place from flat edges."""
    import inspect

    assert "max_sites" not in inspect.signature(reconstruct.reconstruct_2d).parameters
    heights = np.random.default_rng(2).integers(-99_999, 999_999, 20)
    p = spark.createDataFrame([(k, k * 7919 % 100_003, int(heights[k % 20])) for k in range(1, 401)], "pid long, x long, y long")
    want = sorted((r.x, r.y) for r in p.collect())
    for returns in ("coords", "ids"):
        found = reconstruct.reconstruct_2d(spark, p, voronoi.domain_of(p).box, returns=returns)[0]
        assert sorted((r.x, r.y) for r in found.collect()) == want


def test_bit_vectors_of_both_shares(spark):
    for seed in (3, 5):
        key = split_dot.SplitDotKey.generate(3, 4, seed=seed)
        rng = np.random.default_rng(seed)
        p = rng.normal(size=(40, 3))
        best = split_dot.enumerate_all_bits(spark, key, p, *split_dot.encrypt(key, p, False, np.ones(40), rng)).first()
        assert best.known_bits == sum(int(b) << i for i, b in enumerate(key.bits[:4])) and best.tried == 2**7


def test_recovered_floats_are_the_given_ones(spark):
    """Coordinates next to a rounding step of the sum: what the ciphertexts' rounding leaves is taken away."""
    from privnn.queries import _known, _vec_sum

    k = np.arange(50, 400_000)
    v = ((k + 0.5) / 1e6).astype(np.float32).astype(float)
    v = v[np.argsort(np.abs(v * 1e6 - k - 0.5))[:600]].reshape(-1, 30)
    points = spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(v)], "pid long, vec array<double>")
    key = split_dot.SplitDotKey.generate(30, 30, "distance")
    got = split_dot.recover_points(split_dot.encrypt_tuples(points, key), *_known(key, 31), form="distance")
    assert {r.pid: r.vec for r in got.select("pid", split_dot.single("vec").alias("vec")).collect()} == {i: r.tolist() for i, r in enumerate(v)}
    assert sorted(map(tuple, _vec_sum(got).collect())) == sorted(map(tuple, _vec_sum(points).collect()))


def test_bit_vectors_against_a_whole_table(spark):
    """Every pair of the table takes part, not the fitted ones alone."""
    key = split_dot.SplitDotKey.generate(3, 4, seed=3)
    p = fixtures.vectors(spark, SF, 3)
    best = split_dot.enumerate_all_bits_of(p, key).first()
    assert (best.known_bits, best.tried, best.pairs) == (sum(int(b) << i for i, b in enumerate(key.bits[:4])), 2**7, p.count())


def test_given_points_in_place_of_made_up_ones(spark):
    from privnn.queries import QUERIES

    assert {r.kind: (r.clustered, r.n) for r in QUERIES["synthetic_distributions"](spark, SF).collect()} == {"uniform": (False, 1500), "cluster": (True, 200)}
    assert [(r.n, r.d) for r in QUERIES["synthetic_points"](spark, SF).collect()] == [(1000, 2)]


def test_late_rows_are_counted(spark, tmp_path):
    schema = "ts timestamp, user_id long"
    for i, rows in enumerate(([("2024-01-02 12:00:00", 1)], [("2024-01-02 12:30:00", 1)], [("2024-01-01 00:00:00", 2), ("2024-01-02 12:40:00", 2)])):
        spark.createDataFrame(rows, "ts string, user_id long").selectExpr("cast(ts as timestamp) ts", "user_id").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in/{i}")
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("latestFirst", "false").parquet(f"{tmp_path}/in/*")
    assert streaming.late_rows(stream) == 1


def test_chunks_and_differences(spark):
    rows = spark.createDataFrame([(1, bytearray(b"")), (2, bytearray(b"abcdefg")), (3, bytearray(b"x" * 10))], "k long, body binary")
    cut = store.chunked(rows, "body", 5)
    assert cut.count() == 5 and {r.k: bytes(r.body) for r in store.unchunked(cut, ["k"]).collect()} == {1: b"", 2: b"abcdefg", 3: b"x" * 10}
    with pytest.raises(ValueError):
        nn.theta_join(rows, spark.range(11), F.lit(True), most=10)
