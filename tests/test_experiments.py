"""The published comparisons hold on a small table."""

import pytest

from privnn import experiments, fixtures, measures, plans
from privnn.operators import store, voronoi

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def costs(spark):
    return {r.method: r for r in experiments.by_k(fixtures.points(spark, SF, "documents"), (16,)).collect()}


def test_answers_and_sizes(costs):
    assert set(costs) == {"uniform", "spanning", "local", "ship_all"}
    for r in costs.values():
        assert r.answered == 100
        assert r.stored_bytes == r.k * r.query_bytes  # every element is padded to the largest
        assert r.inflation == r.k * r.s_max - round(r.s_avg * r.k)
    assert costs["local"].s_max <= costs["spanning"].s_max <= costs["uniform"].s_max
    assert costs["local"].variance < costs["uniform"].variance
    assert costs["local"].query_bytes < costs["uniform"].query_bytes < costs["ship_all"].query_bytes


def test_attacks_recover_everything(spark):
    rows = experiments.shadow_costs(fixtures.points_1d(spark, SF, "orders")).collect()
    assert [r.recovered for r in rows] == [r.n for r in rows] and rows[0].n < rows[-1].n == 1500
    assert all(r.most_steps <= 30 for r in rows)
    rows = experiments.split_dot_costs(lambda d: fixtures.vectors(spark, SF, d), ds=(10, 20), extras=(30,)).collect()
    assert all(r.recovered == r.n > 0 for r in rows)


def test_equal_runs_are_smallest(spark):
    cells = voronoi.voronoi_1d(fixtures.points_1d(spark, SF, "orders"), 0, 100_000_000)
    n = cells.count()
    rows = {(r.method, r.k): r for r in experiments.partition_1d(cells, 0, 200_000_000, (4, 16)).collect()}
    for k in (4, 16):
        assert rows["equal_run", k].s_max == -(-n // k) <= rows["interval", k].s_max


@pytest.mark.parametrize("together", [False, True])
def test_what_is_not_timed_comes_last(spark, costs, monkeypatch, together):
    """One by one or together: the same sizes, bytes and answers; measures follow all methods."""
    seen, real, last = [], store.PrivateNN.query, measures.directory_bytes
    monkeypatch.setattr(store.PrivateNN, "query", lambda self, q: seen.append("query") or real(self, q))
    monkeypatch.setattr(measures, "directory_bytes", lambda d: seen.append("bytes") or last(d))
    rows = experiments.costs_of(fixtures.points(spark, SF, "documents"), 16, together=together)
    assert seen == ["query"] * 3 + ["bytes"] * 3
    assert [r[0] for r in rows] == ["uniform", "spanning", "local", "ship_all"]
    for r in rows:
        assert r[1:12] == tuple(costs[r[0]])[1:12]


def test_points_of_odd_texts(spark, tmp_path):
    """Spaces alone count, of whole texts; rows without a coordinate are left out."""
    texts = ["", " ", "a  b", "\u00a0\u2003 \t\n", "\u00e4 \u4e2d \U0001f600", None, "x " * 70_000]
    t = spark.createDataFrame([(i, v, None if v is None else len(v)) for i, v in enumerate(texts)], "doc_id long, text string, n_chars long")
    t.unionByName(spark.createDataFrame([(9, "a b", None), (8, None, 3)], "doc_id long, text string, n_chars long")).write.parquet(str(tmp_path / "documents.parquet"))
    got = {r.pid: (r.x, r.y) for r in fixtures.points(spark, str(tmp_path), "documents").collect()}
    assert got == {i: (len(v) * 10_000, (v.count(" ") + 1) * 50_000) for i, v in enumerate(texts) if v is not None}


def test_texts_are_read_into_sites_at_once(spark, monkeypatch):
    """Points of texts come from the sites' lists, not from a table of their own."""
    names, real = [], plans.settle
    monkeypatch.setattr(plans, "settle", lambda df, name: names.append(name) or real(df, name))
    monkeypatch.setattr(plans, "_kept", {})
    p, s, _, _ = plans.cells(spark, SF, "documents")
    assert names == ["sites"]
    assert sorted(p.collect()) == sorted(fixtures.points(spark, SF, "documents").collect()) and s.count() < p.count() == 200
