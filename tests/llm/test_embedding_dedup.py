import numpy as np

from sigmamatch.llm import embedding_dedup
from sigmamatch.llm.embedding_dedup import near_vectors


def brute(rows, threshold=0.9):
    parent, links = {i: i for i, _ in rows}, {i: 0 for i, _ in rows}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ok = lambda v: v and None not in v and np.isfinite(v).all() and np.any(v)
    good = [(i, np.array(v, np.float32).astype(float)) for i, v in rows if ok(v)]
    for k, (i, x) in enumerate(good):
        for j, y in good[k + 1 :]:
            if len(x) == len(y) and x @ y / (np.linalg.norm(x) * np.linalg.norm(y)) >= threshold:
                links[i] += 1
                links[j] += 1
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    return {i: (links[i], find(i), find(i) == i) for i, _ in rows}


def test_agrees_with_all_pairs(spark, monkeypatch):
    monkeypatch.setattr(embedding_dedup, "BLOCK", 40)
    monkeypatch.setattr(embedding_dedup, "LEAF", 8)
    rng = np.random.default_rng(2)
    base = rng.normal(size=(30, 12))
    rows = []
    for i in range(260):
        v = base[rng.integers(30)] + rng.normal(size=12) * rng.choice([0, 0.2, 0.35])
        rows.append((i * 2 + 3, [float(x) for x in (v * rng.choice([1, 2])).astype(np.float32)]))
    rows += [(1, None), (2, []), (4, [0.0] * 12), (6, [None] * 12), (8, [float("nan")] * 12), (10, [1.0, 2.0]), (12, [1.0, 2.1])]
    out = near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).collect()
    assert {r.vec_id: (r.n_links, r.component_id, r.kept) for r in out} == brute(rows)


def test_odd_tables(spark):
    rows = [(5, [1.0, 0.0]), (5, [1.0, 0.0]), (None, [1.0, 0.0]), (7, [1.0, 0.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").selectExpr("*", "1 as key", "2 as links")
    assert sorted((r.vec_id or 0, r.n_links, r.kept) for r in near_vectors(df).collect()) == [(0, 0, True), (5, 2, True), (5, 2, True), (7, 2, False)]
    assert near_vectors(df.limit(0)).count() == 0


def test_doubles_are_compared_as_doubles(spark):
    small, turn = 1e-9, 0.9
    a, b = [1e300, 0.0, 0.0], [turn * 1e-300, (1 - turn**2) ** 0.5 * 1e-300, 0.0]
    c = [0.0, 1.0, 0.0]
    d = [0.0, turn - small, (1 - (turn - small) ** 2) ** 0.5]  # just below the threshold, in doubles only
    e = [0.0, turn + small, (1 - (turn + small) ** 2) ** 0.5]
    rows = list(enumerate([a, b, c, d, e, [5e-324, 0.0, 0.0]]))
    out = {r.vec_id: r for r in near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()}
    assert out[5].component_id == 0 and out[4].component_id == 2 and out[0].n_links >= 1
    assert out[2].n_links == 1 and out[3].n_links == 1 and out[4].n_links == 2  # 3 and 4 are near each other
