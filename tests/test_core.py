"""Methods on small inputs, held against definitions."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from privnn import fixtures
from privnn.operators import nn, order, partition, quadtree, reconstruct, shadow, split_dot, store, voronoi

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def part(spark):
    p = fixtures.points(spark, SF, "part")
    d = voronoi.domain_of(p)
    return p, voronoi.sites(p), d, voronoi.voronoi_2d(p, d)


def test_cells_cover_the_domain(part):
    p, s, d, c = part
    assert c.count() == s.count()
    assert abs(c.agg(F.sum(voronoi.area())).first()[0] / d.area - 1) < 1e-9
    assert voronoi.certificate_violations(c, p, 1.0).count() == 0


@pytest.mark.parametrize("method", [partition.uniform_grid, partition.spanning_cut, partition.local_cut])
def test_elements_hold_the_answers(spark, part, method):
    p, s, d, c = part
    z = method(c, d, 9)
    at_sites = p.select((F.col("pid") + 10_000).alias("qid"), "x", "y")
    q = fixtures.queries(spark, tuple(int(v) for v in d.box)).unionByName(at_sites)
    assert store.coverage_violations(q, z.regions, z.membership, s, nn.exact_nn(p, q), d).count() == 0


def test_batched_local_cut_is_the_sequential_one(part):
    _, _, d, c = part
    a, b = partition.local_cut(c, d, 10), partition.local_cut(c, d, 10, batched=False)
    assert sorted(a.rects) == sorted(b.rects) and a.k == 10 and a.rounds < b.rounds


def test_best_cut_against_all_lines():
    rng = np.random.default_rng(1)
    lo = rng.integers(0, 90, 40).astype(float)
    hi = lo + rng.integers(1, 15, 40)
    worst, _, at = partition.best_cut(lo, hi, 0, 100)
    score = lambda x: max((lo < x).sum(), (hi > x).sum())
    assert worst == score(at) == min(score(x) for x in np.arange(1, 100, 0.25))


@pytest.mark.parametrize("bins", [4, 64])
def test_narrowed_cuts_are_the_sorted_ones(spark, part, bins):
    """Scoring without a sort finds the same cut, ties included."""
    _, _, d, c = part
    held = partition._start(c)
    plain = partition.score_cuts(held, {0: d.box}, {0: 200})
    assert plain == partition.score_cuts(held, {0: d.box}, {0: 200}, task_rows=20, bins=bins)
    rng = np.random.default_rng(bins)
    for step in (1, 7, 40):
        lo = rng.integers(0, 90 // step, 300) * float(step)
        hi = lo + rng.integers(1, 15, 300)
        rows = spark.createDataFrame([(3, *map(float, r)) for r in zip(lo, hi, hi - lo, hi, strict=True)], "rid int, x_lo double, x_hi double, y_lo double, y_hi double")
        want = partition._choose({"x": partition.best_cut(lo, hi, 0, 100), "y": partition.best_cut(hi - lo, hi, 0, 100)})
        assert partition.score_cuts(rows, {3: (0.0, 100.0, 0.0, 100.0)}, {3: 300}, task_rows=10, bins=bins)[3] == want


def test_nearest_through_the_tree(spark):
    """Skewed, repeated and far points; queries far outside."""
    rng = np.random.default_rng(4)
    xy = np.r_[rng.integers(0, 10**9, (300, 2)), 5 * 10**8 + rng.integers(0, 50, (600, 2)), np.c_[np.arange(300) * 3, np.full(300, 7)]]
    p = spark.createDataFrame([(i, int(x), int(y)) for i, (x, y) in enumerate(xy)], "pid long, x long, y long")
    qs = np.r_[rng.integers(-(10**9), 2 * 10**9, (100, 2)), xy[rng.integers(0, len(xy), 50)]]
    q = spark.createDataFrame([(i, int(x), int(y)) for i, (x, y) in enumerate(qs)], "qid long, x long, y long")
    got = {r.qid: (r.dist2, r.pid) for r in nn.exact_nn_tiled(p, q, per_tile=8).collect()}
    for i, z in enumerate(qs):
        d = [(int(a), k) for k, a in enumerate(((xy - z) ** 2).sum(1))]
        assert got[i] == min(d)
    assert nn.exact_nn_tiled(p.limit(0), q).count() == 0


def test_one_dimension_runs_from_both_ends(spark):
    """Ties, equal places and both borders; no window looks ahead over a whole range."""
    p = spark.createDataFrame([(9, 10), (4, 10), (7, 20), (1, 40)], "pid long, v long")
    q = spark.createDataFrame([(0, -5), (1, 10), (2, 15), (3, 30), (4, 99)], "qid long, v long")
    got = nn.exact_nn_1d(p, q, 3)
    assert {r.qid: (r.pid, r.dist) for r in got.collect()} == {0: (4, 15), 1: (4, 0), 2: (4, 5), 3: (1, 10), 4: (1, 59)}
    assert "unboundedfollowing" not in got._jdf.queryExecution().toString().lower()


def test_bisection_makes_few_passes(spark):
    """A round is one sorted pass, without a second join with the points."""
    p = spark.createDataFrame([(i, v) for i, v in enumerate([3, 4, 9, 20, 21, 50, 50])], "pid long, v long")
    ties = reconstruct.ties_1d(p, spark.createDataFrame([(0, 29), (1, 7), (2, -9), (3, 300)], "qid long, v2 long"))
    assert {r.qid: (r.lo, r.hi) for r in ties.collect()} == {0: (9, 20), 1: (3, 4), 2: (3, 3), 3: (50, 50)}
    assert "Exchange" not in ties._jdf.queryExecution().optimizedPlan().toString() and "Join Inner, (qid" not in ties._jdf.queryExecution().optimizedPlan().toString()
    found, calls, rounds = reconstruct.bisect_1d(p, 0, 64)
    assert sorted(r.v for r in found.collect()) == [3, 4, 9, 20, 21, 50] and calls > rounds > 0


def test_cells_of_skewed_points(spark):
    rng = np.random.default_rng(6)
    xy = np.r_[rng.integers(0, 10**8, (150, 2)), 5 * 10**7 + rng.integers(0, 60, (500, 2)), np.c_[np.arange(200) * 1000, np.full(200, 9)]]
    for some in (xy, xy[:1], xy[:2], xy[-200:]):
        p = spark.createDataFrame([(i, int(x), int(y)) for i, (x, y) in enumerate(some)], "pid long, x long, y long")
        d = voronoi.domain_of(p)
        c = voronoi.voronoi_2d(p, d, per_tile=40)
        assert c.count() == voronoi.sites(p).count()
        assert abs(c.agg(F.sum(voronoi.area())).first()[0] / d.area - 1) < 1e-6
        assert voronoi.certificate_violations(c, p, 1.0).count() == 0


def test_tampered_elements_are_noticed(spark, part):
    p, s, d, c = part
    e = store.PrivateNN(partition.local_cut(c, d, 4), s, domain=d)
    e.server = store.Server(e.store.select("token", "chunk", F.concat(F.expr("substring(body, 1, octet_length(body) - 1)"), F.lit(b"x")).alias("body")))
    q = fixtures.queries(spark, tuple(int(v) for v in d.box), 5).unionByName(spark.createDataFrame([(99, -(10**12), 0)], "qid long, x long, y long"))
    got = {r.qid: r.status for r in e.query(q).collect()}
    assert got.pop(99) == "out_of_domain" and set(got.values()) <= {"tampered", "ok"} and "tampered" in got.values()
    assert store.length_advantage(e.store).first().advantage == 0


def test_unpadded_elements_can_be_told_apart(spark, part):
    _, s, d, c = part
    e = store.PrivateNN(partition.uniform_grid(c, d, 9), s, domain=d, policy="none")
    assert store.length_advantage(e.store).first().advantage > 0.5


def test_equal_run_is_optimal(spark):
    cells = voronoi.voronoi_1d(fixtures.points_1d(spark, SF, "part"), 0, 10**6)
    n = cells.count()
    sizes = [r[1] for r in partition.equal_run(cells, 7).membership.groupBy("rid").count().collect()]
    assert max(sizes) == -(-n // 7) and sum(sizes) == n


def test_split_dot_attack_variants():
    rng = np.random.default_rng(3)
    p, q = rng.normal(size=(20, 6)), rng.normal(size=(8, 6))
    key = split_dot.SplitDotKey.generate(6, 5)
    one = np.ones(20)
    a, b = split_dot.encrypt(key, p, False, one, rng)
    r = rng.uniform(0.5, 2, 8)
    qa, qb = split_dot.encrypt(key, q, True, r, rng)
    scores = a @ qa.T + b @ qb.T
    assert np.allclose(scores, r * (p @ q.T - 0.5 * (p * p).sum(1, keepdims=True)))
    assert not np.allclose(a @ a.T + b @ b.T, p @ p.T)
    got = split_dot.calibrate(p[0], q, scores[0])
    assert np.allclose(got, r)
    s = scores / r
    assert np.allclose(split_dot.recover_by_norm(s[3, :6], q[:6], q[6], s[3, 6]), p[3], atol=1e-6)
    with pytest.raises(ValueError):
        split_dot.require_rank(np.ones((4, 4)))


def test_ring_cipher_and_mindist():
    import random

    c, rng = shadow.RingCipher.generate(), random.Random(1)
    for x, y in ((5, 7), (-3, 10**9), (0, -1)):
        ex, ey = c.enc(x, rng), c.enc(y, rng)
        assert (c.dec(c.add(ex, ey)), c.dec(c.sub(ex, ey)), c.dec(c.mul(ex, ey))) == (x + y, x - y, x * y)
    server = shadow.SignServer(c)
    enc = lambda *v: [c.enc(i, rng) for i in v]
    for q in ((0, 0), (15, 25), (99, 22)):
        want = sum((2 * max(lo - v, 0, v - hi)) ** 2 for v, lo, hi in zip(q, (10, 20), (20, 30), strict=True))
        assert c.dec(shadow.mindist_enc(c, server, enc(*q), enc(10, 20), enc(20, 30), rng)) == want


def test_order_reduction(spark):
    h = order.gap_hash(spark.range(5, 30, 3).withColumnRenamed("id", "msg"))
    n = h.count() - 1
    edges = order.black_box(h)
    assert order.successor_violations(h).first()[0] == 0
    walk = {r.ord: r.next for r in edges.collect()}
    index = {r.ord: r.idx for r in order.chain_index(edges, n).collect()}
    assert all(index[i] == i for i in range(1, n + 1))
    assert all(order.walk_index(walk, i, n) == i for i in range(1, n + 1))


def test_reconstruction():
    values = [3, 4, 9, 20, 21, 50]
    for start in values:
        o = reconstruct.Oracle1D(values)
        assert reconstruct.search_1d(o, 0, 64, start) == values
    xy = np.array([[10.0, 10], [50, 20], [30, 70], [80, 80], [55, 55], [20, 40]])
    o = reconstruct.Oracle2D(xy, 1e-6)
    assert reconstruct.trace_cell(o, 4, (0, 100, 0, 100)) >= {1, 2, 3, 5}


def test_functions(spark):
    from privnn.functions import register

    register(spark)
    assert spark.sql("SELECT * FROM privnn_grid_cells(0D, 9D, 0D, 4D, 5D)").count() == 2


def test_whole_job_queries(spark):
    """All events get an as-of row, and all queries a private answer."""
    from privnn.queries import QUERIES

    sf = "/root/testdata/sf0.001"
    got = {r.eid: r.last_id for r in QUERIES["asof_join_events_all"](spark, sf).collect()}
    events = spark.read.parquet(f"{sf}/events.parquet").select("event_id", "user_id", "ts", "event_type").collect()
    bought: dict = {}
    for e in events:
        if e.event_type == "purchase":
            bought.setdefault(e.user_id, []).append((e.ts, e.event_id))
    assert got == {e.event_id: max((b for b in bought.get(e.user_id, []) if b[0] <= e.ts), default=(None, None))[1] for e in events}
    hidden = sorted(map(tuple, QUERIES["nn_private_hidden_all_part"](spark, sf).collect()))
    assert len(hidden) == 100 and hidden == sorted(map(tuple, QUERIES["nn_exact_part"](spark, sf).select("qid", "pid", "dist2").collect()))


def _settled(monkeypatch, module):
    """Names of the tables that a module settles from now on."""
    names, real = [], module.settle
    monkeypatch.setattr(module, "settle", lambda df, name: names.append(name) or real(df, name))
    return names


def test_lines_of_few_cells_take_one_task(part, monkeypatch):
    """One settled table, with the lines, merges and members of the rounds."""
    _, _, d, c = part
    names = _settled(monkeypatch, partition)
    once = partition.spanning_cut(c, d, 10)
    assert names == ["membership"]
    rounds = partition.spanning_cut(c, d, 10, task_rows=20)
    assert once.rects == rounds.rects and once.cuts == rounds.cuts
    assert sorted(once.membership.collect()) == sorted(rounds.membership.collect())


def test_cuts_of_few_cells_take_one_task(part, monkeypatch):
    """So do the cuts of regions that rounds have made small enough."""
    _, _, d, c = part
    names = _settled(monkeypatch, partition)
    once = partition.local_cut(c, d, 10)
    assert names == ["parts", "membership"]
    slow = partition.local_cut(c, d, 10, batched=False)
    for some in (once, partition.local_cut(c, d, 10, task_rows=80)):
        members = {(some.rects[r], s) for r, s in some.membership.collect()}
        assert members == {(slow.rects[r], s) for r, s in slow.membership.collect()}


def test_loose_cells_take_no_rounds(part, monkeypatch):
    """Where one tree holds all sites, tasks settle their own cells."""
    p, s, d, c = part
    names = _settled(monkeypatch, voronoi)
    once = voronoi.voronoi_2d(p, d, per_tile=40)
    assert "corners" not in names and names.count("cells") == 1
    rounds = voronoi.voronoi_2d(p, d, per_tile=40, whole_tree=0)
    a, b = ({r.site_id: r.a for r in v.select("site_id", voronoi.area().alias("a")).collect()} for v in (once, rounds))
    assert a.keys() == b.keys() and all(abs(a[k] / b[k] - 1) < 1e-6 for k in a)


def test_elements_are_sealed_in_one_pass(spark, part, monkeypatch):
    """Bodies are not kept beside the store, and empty elements are as long as full ones."""
    p, s, d, c = part
    names = _settled(monkeypatch, store)
    member = partition.uniform_grid(c, d, 4)
    member.membership = member.membership.where("rid <> 2")
    kept = store.PrivateNN(member, s, domain=d)
    assert names == ["directory", "store"]
    assert kept.store.count() == 4 and kept.store.select(F.octet_length("body")).distinct().count() == 1


def test_streams_keep_no_requests(spark, part, tmp_path):
    """Tables of a batch go with it."""
    from privnn import streaming, util

    _, s, d, c = part
    kept = store.PrivateNN(partition.uniform_grid(c, d, 4), s, domain=d)
    schema = "qid long, x long, y long"
    fixtures.queries(spark, tuple(int(v) for v in d.box)).write.parquet(str(tmp_path / "asked"))
    before = len(util._made)
    stream = spark.readStream.schema(schema).parquet(str(tmp_path / "asked"))
    streaming.answer_stream(kept.client, kept.server, stream, str(tmp_path / "answers")).awaitTermination()
    assert spark.read.parquet(str(tmp_path / "answers")).where("status = 'ok'").count() == 100
    assert [m for _, m in util._made[before:] if "asked" in m or "located" in m] == []


def test_leaves_around_a_leaf():
    """All leaves that meet its widened square, also smaller and larger ones."""
    rng = np.random.default_rng(3)
    x, y = np.r_[rng.random(300) * 1e6, 4e5 + rng.random(500) * 90, np.arange(200) * 5e3], np.r_[rng.random(300) * 1e6, 7e5 + rng.random(500) * 90, np.arange(200) * 5e3]
    tree = quadtree.plan_here(x, y, 20)
    z = np.array([tree.rectangle(n) for n in range(tree.count)])  # half as wide again: the squares are their middle halves
    w = (z[:, 1] - z[:, 0]) / 4
    plain = np.stack([z[:, 0] + w, z[:, 1] - w, z[:, 2] + w, z[:, 3] - w], 1)
    assert len([v for v in tree.leaves.values() if len(v)]) > 5
    for n, found in enumerate(tree.touching(np.arange(tree.count))):
        inner = 1e-6 * w[n]
        meets = (plain[:, 0] < z[n, 1] - inner) & (plain[:, 1] > z[n, 0] + inner) & (plain[:, 2] < z[n, 3] - inner) & (plain[:, 3] > z[n, 2] + inner)
        assert set(np.flatnonzero(meets)) == set(found[found >= 0])


def test_cells_of_few_sites_take_one_map(spark, part, monkeypatch):
    """No rounds of counts and no tiles in between; the same tree, and whole cells."""
    p, s, d, c = part
    made = s.localCheckpoint()
    spark_tree, n = quadtree.plan(made, 20)
    rows = made.toPandas()
    here = quadtree.plan_here(rows.x.to_numpy().astype(float), rows.y.to_numpy().astype(float), 20)
    assert n == len(rows) and spark_tree.leaves.keys() == here.leaves.keys() and all((here.leaves[v] == c).all() for v, c in spark_tree.leaves.items())
    names = _settled(monkeypatch, voronoi)
    monkeypatch.setattr(quadtree, "plan", None)
    once = voronoi.voronoi_2d(p, d, per_tile=20, made_sites=made)
    assert names == ["cells"] and once.count() == n
    assert abs(once.agg(F.sum(voronoi.area())).first()[0] / d.area - 1) < 1e-9


def test_elements_are_dealt_to_tasks(spark, part):
    """Full and empty elements alike, so that no task seals or opens most of them."""
    p, s, d, c = part
    member = partition.uniform_grid(c, d, 4)
    member.membership = member.membership.where("rid < 2")
    kept = store.PrivateNN(member, s, domain=d)
    assert kept.store.select(F.input_file_name()).distinct().count() == kept.store.count() == 4
    want = store.elements(member.membership, s).groupBy("pid").count().collect()
    assert sorted(want) == sorted(kept.client.open(kept.store).groupBy("pid").count().collect())
