import zlib

from pyspark.sql import functions as F

from sigmamatch.llm.mixing import emit, mix_plan
from sigmamatch.llm.sharding import shard


def rows(spark, n=600):
    data = [(i, "w " * (1 + i * 7 % 90), "s%d" % (i % 7) if i % 3 else "hot") for i in range(n)]
    data += [(9001, None, "s1"), (9002, "", None), (9003, "one", None), (9003, "one", None)]
    return spark.createDataFrame(data, "doc_id long, text string, source string").withColumn("size", F.lit("x"))


def test_targets_share_by_weight(spark):
    plan = mix_plan(rows(spark)).collect()
    size, goal = {}, {}
    for r in plan:
        size[r.source] = size.get(r.source, 0) + r["size"]
        goal[r.source] = r.target
    names = sorted((s for s in size if s is not None)) + [None]
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(names)}
    total, capped = sum(size.values()), set()
    while True:
        level = (total - sum(3 * size[s] for s in capped)) / sum(weight[s] for s in names if s not in capped)
        more = {s for s in names if level * weight[s] > 3 * size[s]} | capped
        if more == capped:
            break
        capped = more
    for s in names:
        assert abs(goal[s] - (3 * size[s] if s in capped else level * weight[s])) < 1e-6
    for s in names:
        taken = sum(r.copies * r["size"] for r in plan if r.source == s)
        assert abs(taken - goal[s]) <= 0.25 * goal[s] + 5
    assert all(r.copies <= 3 for r in plan)
    assert {(r.doc_id, r.copies) for r in plan} == {(r.doc_id, r.copies) for r in mix_plan(rows(spark).repartition(3)).collect()}


def test_emit_repeats_rows(spark):
    df = rows(spark)
    want = {}
    for r in mix_plan(df).collect():
        want[r.doc_id] = want.get(r.doc_id, 0) + (r.copies if r["size"] else 0)
    got = {r.doc_id: r["count"] for r in emit(df).groupBy("doc_id").count().collect()}
    assert got == {k: v for k, v in want.items() if v}
    assert emit(df).columns == df.columns
    assert emit(df.limit(0)).count() == 0


def test_shards_are_even_and_slots_gapless(spark):
    data = [(i, ("copied text " * 3) if i % 3 == 0 else f"text {i} " * (i % 23 + 1)) for i in range(5000)] + [(None, None), (7, "")]
    df = spark.createDataFrame(data, "doc_id long, text string").withColumn("shard", F.lit("clash"))
    for c in ("_size", "_k1", "k1", "k2", "n", "run", "nth", "before", "row", "size"):
        df = df.withColumn(c, F.lit("clash"))
    out = shard(df).collect()
    assert len(out) == len(data)
    per = {}
    for r in out:
        per.setdefault(r.shard, []).append(r)
    assert sorted(per) == list(range(16))
    sizes = [sum(r["size"] for r in v) for v in per.values()]
    mean = sum(sizes) / 16
    assert max(abs(x - mean) for x in sizes) <= 0.004 * mean + 400
    for v in per.values():
        assert sorted(r.slot for r in v) == list(range(len(v)))
    assert shard(df.limit(0)).count() == 0


def test_equal_texts_stay_together(spark):
    data = [(i, f"text {i // 3}") for i in range(3000)]
    out = shard(spark.createDataFrame(data, "doc_id long, text string"), shards=4, tolerance=0.01).collect()
    where = {}
    for r in out:
        where.setdefault(r.text, set()).add(r.shard)
    assert all(len(s) == 1 for s in where.values())
    assert zlib.crc32(b"") == 0
