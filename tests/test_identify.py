import math
import time

import numpy as np
import pandas as pd
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from sigmamatch.functions.cost import box_cost
from sigmamatch.functions.density import np_log_match
from sigmamatch.operators import baselines, boxindex, identify, measures, quant
from sigmamatch.operators.tree import build, search
from sigmamatch.operators.tree.local import ParamTree
from sigmamatch.operators.tree.split import RULES, halves, leaves
from sigmamatch.plans import sqlapi
from sigmamatch.sources import io, model
from sigmamatch.sources.workload import picture

PFV = "id long, mu array<double>, sigma array<double>"


def data(n=300, d=5, q=12, seed=0, clustered=True):
    rng = np.random.default_rng(seed)
    centre = rng.uniform(size=(12, d))
    mu = centre[rng.integers(12, size=n)] + 0.03 * rng.normal(size=(n, d)) if clustered else rng.uniform(size=(n, d))
    sigma = np.exp(rng.uniform(np.log(0.01), np.log(0.3), (n, d)))
    truth = rng.choice(n, q, replace=False)
    q_mu = mu[truth] + sigma[truth] * rng.normal(size=(q, d))
    q_sigma = np.exp(rng.uniform(np.log(0.01), np.log(0.3), (q, d)))
    return mu, sigma, q_mu, q_sigma, truth


def frames(spark, mu, sigma, q_mu, q_sigma, truth):
    db = spark.createDataFrame([(i, m.tolist(), s.tolist()) for i, (m, s) in enumerate(zip(mu, sigma))], PFV).repartition(5)
    qs = spark.createDataFrame([(1000 + i, m.tolist(), s.tolist(), int(t)) for i, (m, s, t) in enumerate(zip(q_mu, q_sigma, truth))], "qid long, mu array<double>, sigma array<double>, truth_id long")
    return db, qs


def exact(mu, sigma, q_mu, q_sigma, combine="variance"):
    ld = np_log_match(mu, sigma, q_mu, q_sigma, combine)
    top = ld.max(0)
    return ld, np.exp(ld - (top + np.log(np.exp(ld - top).sum(0))))


def top(ld, k):
    return {(1000 + j, i) for j in range(ld.shape[1]) for i in np.flatnonzero(ld[:, j] >= np.sort(ld[:, j])[-min(k, len(ld))])}


def pairs(df):
    return {(r.qid, r.id) for r in df.select("qid", "id").collect()}


def test_scan_answers(spark):
    raw = data()
    db, qs = frames(spark, *raw)
    for combine in ("variance", "stddev"):
        ld, p = exact(*raw[:4], combine)
        for k in (1, 3, 10, 1000):
            assert pairs(identify.mliq_scan(db, qs, k, combine)) == top(ld, k)
        for t in (0.0, 0.1, 0.2, 0.8, 1.0):
            assert pairs(identify.tiq_scan(db, qs, t, combine)) == {(1000 + j, i) for i, j in zip(*np.nonzero(p >= t))}
    got = identify.posterior(db, qs).groupBy("qid").agg(F.sum("p").alias("p")).collect()
    assert all(abs(r.p - 1) < 1e-9 for r in got)
    a, b = ({(r.qid, r.id): r.log_density for r in identify.scores(db, qs, backend=x).collect()} for x in ("sql", "arrow"))
    assert a.keys() == b.keys() and all(abs(a[k] - b[k]) < 1e-9 for k in a)


def test_ties_and_small_tables(spark):
    mu, sigma, q_mu, q_sigma, truth = data(40, 3, 4)
    db, qs = frames(spark, np.vstack([mu, mu]), np.vstack([sigma, sigma]), q_mu, q_sigma, truth)
    rows = identify.mliq_scan(db, qs, 1, with_probability=True).collect()
    assert len(rows) == 8 and all(r["rank"] == 1 and r.p <= 0.5 + 1e-12 for r in rows)
    one = db.where("id = 0")
    assert [round(r.p, 12) for r in identify.mliq_scan(one, qs, 5, with_probability=True).collect()] == [1.0] * 4
    assert identify.mliq_scan(db.limit(0), qs, 3).count() == 0 and identify.tiq_scan(db.limit(0), qs, 0.1).count() == 0
    with pytest.raises(ValueError):
        identify.mliq_scan(db, qs.withColumn("sigma", F.transform("sigma", lambda s: -s)), 1).collect()


def test_properties_of_the_model():
    mu, sigma, q_mu, q_sigma, _ = data(50, 4, 3, clustered=False)
    _, p = exact(mu, sigma, q_mu, q_sigma)
    assert p.sum(0) == pytest.approx(1)
    _, wide = exact(mu, sigma, q_mu, q_sigma + 1e6)
    assert np.allclose(wide, 1 / 50, atol=1e-6)
    # near match: more uncertainty, less probability; far object: a little more
    m = np.array([[0.0], [1.0], [5.0]])
    p1 = exact(m, np.full((3, 1), 0.2), np.array([[0.05]]), np.array([[0.2]]))[1][:, 0]
    p2 = exact(m, np.full((3, 1), 0.8), np.array([[0.05]]), np.array([[0.2]]))[1][:, 0]
    assert p2[0] < p1[0] and p1[2] < p2[2] < 1 / 3


def test_picture(spark):
    db, q = picture(spark)
    p = {r.id: r.p for r in identify.posterior(db, q).collect()}
    assert [round(p[i], 4) for i in (1, 2, 3)] == [0.0967, 0.1338, 0.7695]
    assert pairs(identify.mliq_scan(db, q, 1)) == {(0, 3)} and pairs(identify.tiq_scan(db, q, 0.12)) == {(0, 2), (0, 3)}
    d = {r.id: round(r.distance, 2) for r in baselines.nn(db, q, 3).collect()}
    assert d == {1: 1.53, 2: 1.97, 3: 1.74} and pairs(baselines.nn(db, q, 1)) == {(0, 1)}


@pytest.mark.parametrize("rule", RULES)
def test_local_tree(rule):
    mu, sigma, q_mu, q_sigma, _ = data(400, 4, 10)
    tree = ParamTree.build(range(400), mu, sigma, capacity=8, rule=rule)
    assert not tree.violations()
    ld, p = exact(mu, sigma, q_mu, q_sigma)
    leaves = sum(1 for n in tree.nodes() if n.level == 0)
    for j in range(10):
        for k in (1, 3):
            got, reads = tree.mliq(q_mu[j], q_sigma[j], k)
            assert {g[0] for g in got} == {i for q, i in top(ld[:, [j]], k)}
            assert reads["leaf_read"] <= leaves
        got, _ = tree.mliq(q_mu[j], q_sigma[j], 2, digits=6)
        assert all(g[2] - 1e-12 <= p[g[0], j] <= g[3] + 1e-12 and g[3] - g[2] < 1e-6 for g in got)
        for t in (0.1, 0.2, 0.8):
            got, _ = tree.tiq(q_mu[j], q_sigma[j], t)
            assert {g[0] for g in got} == set(np.flatnonzero(p[:, j] >= t))
            loose, _ = tree.tiq(q_mu[j], q_sigma[j], t, certify=False)
            assert {g[0] for g in loose} >= set(np.flatnonzero(p[:, j] >= t))


@pytest.mark.parametrize("descend,enlargement", [("children", "volume"), ("exhaustive", "volume"), ("children", "access_cost")])
def test_local_insert(descend, enlargement):
    mu, sigma, q_mu, q_sigma, _ = data(250, 3, 6)
    tree = ParamTree(capacity=6, descend=descend, enlargement=enlargement)
    for i in range(250):
        tree.insert(i, mu[i], sigma[i])
    assert not tree.violations() and tree.root.n == 250
    ld, _ = exact(mu, sigma, q_mu, q_sigma)
    for j in range(6):
        assert {g[0] for g in tree.mliq(q_mu[j], q_sigma[j], 3)[0]} == {i for _, i in top(ld[:, [j]], 3)}


@pytest.mark.parametrize("descend", ["children", "exhaustive"])
@pytest.mark.parametrize("enlargement", ["volume", "access_cost"])
def test_paths_lead_to_the_same_leaves(descend, enlargement):
    mu, sigma, *_ = data(700, 4, 3)
    tree = ParamTree.build(range(500), mu[:500], sigma[:500], capacity=6, descend=descend, enlargement=enlargement)
    assert tree.root.level >= 2
    names, count = {}, {}

    def name(node):  # in the order of the children on every level
        names[id(node)] = (node.level << 56) + count.setdefault(node.level, 0)
        count[node.level] += 1
        for c in node.children:
            name(c)

    name(tree.root)
    rows = [(names[id(n)], n.level, names[id(n.parent)] if n.parent else -1, *n.box) for n in tree.nodes()]
    paths = build.Paths(pd.DataFrame(rows, columns=["page_id", "level", "parent", "mu_lo", "mu_hi", "sg_lo", "sg_hi"]))
    got = paths.leaves_for(mu, sigma, descend, enlargement)
    want = [names[id(tree._leaf_for(tree.root, m, s))] for m, s in zip(mu, sigma)]
    assert got.tolist() == want and len(set(want)) > 20


def test_insertion_into_small_trees(spark):
    db, qs = frames(spark, *data(60, 3, 5))
    for first in (0, 1, 3):  # no leaf, one leaf, few objects
        tree = build.insert(build.build(db.where(F.col("id") < first), 4), db.where(F.col("id") >= first))
        assert tree.members.count() == 60 and build.violations(tree, 3).count() == 0
        assert pairs(search.mliq(tree, qs, 2)) == top(exact(*data(60, 3, 5)[:4])[0], 2)


def test_distributed_tree(spark, tmp_path):
    raw = data(900, 4, 15)
    db, qs = frames(spark, *raw)
    ld, p = exact(*raw[:4])
    tree = build.build(db, 8, group_rows=200)
    assert build.violations(tree, 4).count() == 0 and tree.members.count() == 900
    build.save(tree, str(tmp_path / "t"))
    tree = build.load(spark, str(tmp_path / "t"))
    for k in (1, 3, 10, 2000):
        assert pairs(search.mliq(tree, qs, k)) == top(ld, k)
    rows = search.mliq(tree, qs, 3, digits=6).collect()
    assert all(r.p_low - 1e-12 <= p[r.id, r.qid - 1000] <= r.p_high + 1e-12 and r.p is not None for r in rows)
    for t in (0.0, 0.1, 0.2, 0.8):
        assert pairs(search.tiq(tree, qs, t)) == {(1000 + j, i) for i, j in zip(*np.nonzero(p >= t))}
    leaves = tree.leaf_pages.count()
    assert search.mliq(tree, qs, 1).agg(F.avg("leaf_read")).first()[0] < leaves
    assert pairs(search.static_cut_mliq(tree, qs, 3)) == pairs(search.forest_mliq(db, qs, 3)) == top(ld, 3)
    assert pairs(search.mliq(tree, qs, 3, plan="auto")) == top(ld, 3)
    assert pairs(quant.quantised_mliq(db, qs, 3, 4)) == top(ld, 3)
    half = build.insert(build.build(db.where("id % 2 = 0"), 8), db.where("id % 2 = 1"))
    assert pairs(search.mliq(half, qs, 3)) == top(ld, 3)
    assert search.mliq(build.build(db.limit(0), 8), qs, 3).count() == 0


def test_levels_packed_by_aggregates_are_those_of_the_driver(spark, monkeypatch):
    db, _ = frames(spark, *data(900, 4, 3))
    cols = ["page_id", "level", "parent", "n", "mu_lo", "mu_hi", "sg_lo", "sg_hi"]
    want = build.build(db, 4, group_rows=200)
    monkeypatch.setattr(build, "DRIVER_PAGES", 10)
    tree = build.build(db, 4, group_rows=200)
    assert tree.leaves == want.leaves > 100 and build.violations(tree, 4).count() == 0
    assert sorted(tree.pages.select(cols).collect()) == sorted(want.pages.select(cols).collect())


def test_search_holds_nothing_a_page_on_the_driver(spark, monkeypatch):
    raw = data(900, 4, 15)
    db, qs = frames(spark, *raw)
    ld, p = exact(*raw[:4])
    tree = build.build(db, 4, group_rows=200)
    want = search.page_reads(tree, qs, k=2).collect()
    monkeypatch.setattr(search, "SEARCH_BATCH", 4)
    monkeypatch.setattr(search, "BLOCK", 16)
    monkeypatch.setattr(search, "STEP", 100)
    monkeypatch.setattr(search, "BROADCAST_BYTES", 0)
    for what in ("toPandas", "toLocalIterator"):
        monkeypatch.setattr(type(db), what, None)
    assert pairs(search.mliq(tree, qs, 2)) == pairs(search.static_cut_mliq(tree, qs, 2)) == top(ld, 2)
    assert pairs(search.tiq(tree, qs, 0.2)) == {(1000 + j, i) for i, j in zip(*np.nonzero(p >= 0.2))}
    got = {r.qid: r.leaf_read for r in search.page_reads(tree, qs, k=2).collect()}
    # best-first order: every page whose hull reaches the second best was read, and not all pages
    assert got.keys() == {r.qid for r in want} and all(0 < n <= tree.leaves for n in got.values()) and sum(got.values()) < 15 * tree.leaves


def test_codes_are_bounded_in_small_steps():
    import tracemalloc

    mu, sigma, q_mu, q_sigma, _ = data(5000, 4, 200)
    grid = quant.Grid(mu.min(0), np.ptp(mu, axis=0) / 256, np.log(sigma.min(0)), np.ptp(np.log(sigma), axis=0) / 256)
    m = np.clip((mu - grid.mu_lo) / grid.mu_step, 0, 255).astype(np.uint8)
    s = np.clip((np.log(sigma) - grid.sg_lo) / grid.sg_step, 0, 255).astype(np.uint8)
    batch = pa.RecordBatch.from_arrays([pa.array(range(5000), pa.int64()), pa.array([r.tobytes() for r in np.hstack([m, s])], pa.binary())], names=["id", "code"])
    q = identify.Queries([{"qid": i, "mu": a, "sigma": b} for i, (a, b) in enumerate(zip(q_mu, q_sigma))])
    run = quant._survivors(q, grid, 3, 4, "variance")
    tracemalloc.start()
    found = {i for b in run(iter([batch])) for i in b.column(0).to_pylist()}
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    best = {int(i) for _, i in top(exact(mu, sigma, q_mu, q_sigma)[0], 3)}
    assert best <= found and len(found) < 5000 and peak < 60e6


def test_baselines_and_measures(spark):
    raw = data(200, 4, 10)
    db, qs = frames(spark, *raw)
    mu, sigma, q_mu, q_sigma, truth = raw
    z = baselines.z_of(0.95)
    meet = (np.abs(mu[:, None] - q_mu[None]) <= z * (sigma[:, None] + q_sigma[None])).all(2)
    cand = baselines.box_candidates(db, qs)
    assert pairs(cand) == {(1000 + j, i) for i, j in zip(*np.nonzero(meet))}
    lost = sum(not meet[t, j] for j, t in enumerate(truth))
    assert baselines.dismissed(cand, qs).count() == lost
    assert measures.filter_quality(cand, qs).first().dismissed == lost
    ld = np.where(meet, exact(mu, sigma, q_mu, q_sigma)[0], -np.inf)
    want = {(1000 + j, int(ld[:, j].argmax())) for j in range(10) if meet[:, j].any()}
    assert pairs(baselines.box(db, qs, k=1)) == want
    whole = baselines.box(db, qs, kind="tiq", threshold=0.2, denominator="database").collect()
    p = exact(mu, sigma, q_mu, q_sigma)[1]
    assert {(r.qid, r.id) for r in whole} == {(1000 + j, i) for i, j in zip(*np.nonzero(meet & (p >= 0.2)))}
    best, near = (measures.precision_recall(x, qs).first() for x in (identify.mliq_scan(db, qs, 1), baselines.nn(db, qs, 1)))
    assert best.recall == pytest.approx(np.mean(exact(mu, sigma, q_mu, q_sigma)[0].argmax(0) == truth)) and best.recall >= near.recall
    a = baselines.nn(db, qs, 3, shape=np.eye(4))
    assert pairs(a) == pairs(baselines.nn(db, qs, 3))
    costs = spark.createDataFrame([("m", "scan", 10.0), ("m", "tree", 2.5)], "kind string, method string, cost double")
    assert {r.method: r.speedup for r in measures.relative(costs).collect()} == {"scan": 1.0, "tree": 4.0}
    index = boxindex.build(db, 8)
    assert pairs(boxindex.candidates(index, qs)) == pairs(cand) == pairs(baselines.box_join(db, qs))
    reads = boxindex.page_reads(index, qs).collect()
    assert len(reads) == 10 and all(0 <= r.leaf_read <= index.tree.leaves and r.rows_read <= index.tree.size for r in reads)


def test_subset_scopes(spark):
    raw = data(100, 3, 5)
    db, qs = frames(spark, *raw)
    ld, p = exact(*raw[:4])
    some = db.where("id % 4 = 0")
    inside = {(r.qid, r.id): r.p for r in identify.on_subset(db, some, qs, 2).collect()}
    whole = {(r.qid, r.id): r.p for r in identify.on_subset(db, some, qs, 2, scope="database").collect()}
    part = np.arange(0, 100, 4)
    for (q, i), value in inside.items():
        assert value == pytest.approx(p[i, q - 1000] / p[part, q - 1000].sum())
        assert whole[q, i] == pytest.approx(p[i, q - 1000])


def test_checks_and_formats(spark, tmp_path):
    rows = [(1, [1.0, 2.0], [0.1, 0.2]), (2, [1.0], [0.1, 0.2]), (3, [1.0, float("nan")], [0.1, 0.2]), (4, [1.0, 2.0], [0.0, 0.2]), (5, None, None)]
    df = spark.createDataFrame(rows, PFV)
    assert [r.id for r in model.checked(df, "drop").collect()] == [1]
    assert {r.id for r in model.checked(df, "quarantine").where("bad").collect()} == {2, 3, 4, 5}
    with pytest.raises(ValueError):
        model.checked(df)
    assert {r.id for r in model.checked(df, "drop", sigma_floor=0.01).collect()} == {1, 4}
    good = df.where("id = 1")
    assert model.dimension(good) == 2
    for fmt in ("parquet", "orc", "json", "csv"):
        io.write_pfv(good, str(tmp_path / fmt), fmt)
        assert io.read_pfv(spark, str(tmp_path / fmt), fmt).collect() == good.collect()
    assert model.from_long(model.to_long(good)).collect() == good.collect()
    named = spark.sql("SELECT 7L AS k, map('b', named_struct('mu', 2D, 'sigma', 0.2D), 'a', named_struct('mu', 1D, 'sigma', 0.1D)) AS f")
    assert model.from_map(named, "k", "f", ["a", "b"]).first().mu == [1.0, 2.0]


def test_sql_entry(spark):
    raw = data(80, 3, 3)
    db, qs = frames(spark, *raw)
    db.createOrReplaceTempView("db_pfv")
    qs.createOrReplaceTempView("q_pfv")
    sqlapi.register(spark)
    ld, p = exact(*raw[:4])
    rows = spark.sql("SELECT qid, id, log_match(d.mu, d.sigma, q.mu, q.sigma) AS v FROM db_pfv d CROSS JOIN q_pfv q").collect()
    assert all(abs(r.v - ld[r.id, r.qid - 1000]) < 1e-9 for r in rows)
    sqlapi.register_identify(spark, db)
    text = lambda v: "array(" + ",".join(f"{x!r}D" for x in v.tolist()) + ")"
    got = spark.sql(f"SELECT * FROM identify({text(raw[2][0])}, {text(raw[3][0])}, 2)").collect()
    assert {r.id for r in got} == set(np.argsort(ld[:, 0])[-2:].tolist())
    assert all(math.isclose(r.p, p[r.id, 0], abs_tol=1e-8) for r in got)


def test_low_threshold_passes_rows_on(spark, monkeypatch):
    monkeypatch.setattr(identify, "FLUSH", 50)
    raw = data(200, 3, 4)
    db, qs = frames(spark, *raw)
    assert identify.tiq_scan(db.coalesce(1), qs, 0.0).count() == 800
    p = exact(*raw[:4])[1]
    assert pairs(identify.tiq_scan(db, qs, 0.05)) == {(1000 + j, i) for i, j in zip(*np.nonzero(p >= 0.05))}


def test_ragged_and_null_vectors_raise():
    import pyarrow as pa

    for rows in ([[1.0, 2.0], [3.0], [4.0, 5.0, 6.0]], [[1.0, 2.0], None], [[1.0, None], [2.0, 3.0]]):
        with pytest.raises(ValueError):
            identify.matrix(pa.array(rows, pa.list_(pa.float64())))
    assert identify.matrix(pa.array([[9.0], [1.0, 2.0], [3.0, 4.0]], pa.list_(pa.float64())).slice(1)).tolist() == [[1.0, 2.0], [3.0, 4.0]]


def test_one_scan_for_thresholds_and_probabilities(spark):
    db = spark.createDataFrame([(i, [i / 7, i % 3 / 5], [0.3, 0.2]) for i in range(60)], "id long, mu array<double>, sigma array<double>")
    qs = db.where("id < 4").withColumnRenamed("id", "qid")
    for df in (identify.tiq_scan(db, qs, 0.1), identify.mliq_scan(db, qs, 3, with_probability=True)):
        df.collect()
        plan = df._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[0]
        assert plan.count("MapInArrow") == 1 and plan.count("Exchange hashpartitioning") == 1, plan
    low = {(r.qid, r.id): r.p for r in identify.tiq_scan(db, qs, 0.0).collect()}
    assert len(low) == 240 and abs(sum(low.values()) - 4) < 1e-9


def test_many_equal_vectors_spread_over_groups(spark):
    rows = [(i, [0.5, 0.5], [0.1, 0.1]) for i in range(3000)] + [(3000 + i, [i / 1000, 0.2], [0.1, 0.2]) for i in range(1000)]
    tree = build.build(spark.createDataFrame(rows, "id long, mu array<double>, sigma array<double>"), 16, group_rows=500)
    sizes = [r["count"] for r in tree.members.groupBy("page_group").count().collect()]
    assert sum(sizes) == 4000 and max(sizes) <= 1000 and build.violations(tree, 2).count() == 0


def plain_leaves(mu, sigma, ids, capacity, costs):
    """One node and one axis at a time."""
    out, todo = [], [np.arange(len(ids))]
    both, d = np.hstack([mu, sigma]), mu.shape[1]
    while todo:
        index = todo.pop()
        if len(index) <= 2 * capacity:
            out.append(index)
            continue
        found = []
        for axis in range(2 * d):
            parts = [index[p] for p in halves(both[index, axis], ids[index])]
            cost = np.logaddexp(*[costs(mu[p], sigma[p]) for p in parts])
            found.append((cost if np.ptp(both[index, axis]) else np.inf, axis, parts))
        lo, hi = min(found, key=lambda x: x[:2])[2]
        todo += [hi, lo]
    return out


def test_nodes_of_a_level_are_split_together():
    rng = np.random.default_rng(5)
    for n, digits in ((6_000, 9), (1_003, 1)):  # with and without equal values
        mu, sigma, ids = np.round(rng.random((n, 5)), digits), np.round(rng.random((n, 5)), digits) + 0.01, rng.permutation(n)
        mu[:, 2] = 0.5
        began = time.process_time()
        want = plain_leaves(mu, sigma, ids, 16, box_cost)
        plain, began = time.process_time() - began, time.process_time()
        got = leaves(mu, sigma, ids, 16)
        assert [sorted(x) for x in got] == [sorted(x) for x in want]
        assert digits == 1 or time.process_time() - began < 0.5 * plain


def test_counts_of_most_likely_pages_need_no_floors(spark, monkeypatch):
    mu, sigma, q_mu, q_sigma, truth = data()
    db, q = frames(spark, mu, sigma, q_mu, q_sigma, truth)
    tree = build.build(db, 8)
    want = {r.qid: r.leaf_read for r in search.mliq(tree, q, 1).collect()}
    asked, look = [], search._look
    monkeypatch.setattr(search, "_look", lambda *a: asked.append(a[5]) or look(*a))
    assert {r.qid: r.leaf_read for r in search.page_reads(tree, q, k=1).collect()} == want
    assert asked and not any(asked)
