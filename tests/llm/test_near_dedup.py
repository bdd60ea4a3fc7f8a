import random

from pyspark.sql import functions as F

from sigmamatch.llm.near_dedup import keep_one, near_duplicates


def shingles(text):
    import re

    words = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    return {tuple(words[i : i + 5]) for i in range(len(words) - 4)} if len(words) >= 5 else {tuple(words)} if words else set()


def brute(rows):
    sets = {i: shingles(t) for i, t in rows}
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i), find(i) == i) for i in ids}


def corpus():
    rng = random.Random(5)
    vocab = [f"w{i}" for i in range(300)] + ["Über", "ÄÖ", "The"]
    rows, base = [], [[rng.choice(vocab) for _ in range(rng.choice([3, 5, 8, 40, 200]))] for _ in range(40)]
    for i in range(260):
        words = list(rng.choice(base))
        for _ in range(rng.randint(0, max(1, len(words) // 25))):
            words[rng.randrange(len(words))] = rng.choice(vocab)
        text = rng.choice([" ", "\n", "\t "]).join(words)
        rows.append((i * 3 + 1, text.upper() if rng.random() < 0.1 and text.isascii() else text))
    return rows + [(900, None), (901, "  \n"), (902, ""), (903, "one two"), (904, "ONE  two")]


def test_agrees_with_all_pairs(spark):
    rows = corpus()
    out = near_duplicates(spark.createDataFrame(rows, "doc_id long, text string").withColumn("seq", F.lit(1))).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in out} == brute(rows)


def test_keep_one_and_odd_rows(spark):
    rows = [(1, "a b c d e f"), (2, "a b c d e f"), (1, "a b c d e f"), (None, "a b c d e f"), (5, None), (6, "x")]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as _id", "2 as id", "3 as kept", "4 as row")
    assert keep_one(df).columns == df.columns
    assert sorted((r.doc_id or 0) for r in keep_one(df).collect()) == [0, 1, 5, 6]
    assert keep_one(df.limit(0)).count() == 0
    assert near_duplicates(df.limit(0)).count() == 0


def test_blocks_and_settled_members(spark, monkeypatch):
    from sigmamatch.llm import near_dedup

    monkeypatch.setattr(near_dedup, "BLOCK", 5)
    monkeypatch.setattr(near_dedup, "ESTIMATED", 3)
    monkeypatch.setattr(near_dedup, "HEADS", 1)
    monkeypatch.setattr(near_dedup, "LARGE", 12)
    rows = corpus()
    out = near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in out} == brute(rows)


def test_short_texts_do_not_share_buckets():
    from collections import Counter

    from sigmamatch.llm.near_dedup import _WordHash, band_keys, registers, shingle_set

    hashes, seen = _WordHash(), Counter()
    for i in range(100_000):  # 1 to 8 words, all different
        values = shingle_set([b"w%d" % i, *[b"v%d_%d" % (i, j) for j in range(i % 8)]], hashes)
        seen.update(set(band_keys(registers(values), values).tolist()))
    assert max(seen.values()) <= 4 and sum(n > 1 for n in seen.values()) < 1000


def test_chains_are_verified_by_bucket(spark, monkeypatch):
    from sigmamatch.llm import near_dedup

    monkeypatch.setattr(near_dedup, "BLOCK", 4)
    monkeypatch.setattr(near_dedup, "LARGE", 20)
    rng = random.Random(3)
    words, rows = [f"a{i}" for i in range(120)], []
    for i in range(120):  # each differs from the one before in one place, so the ends share nothing
        words[i] = f"b{rng.randrange(10**6)}"
        rows.append((i, " ".join(words)))
    out = near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in out} == brute(rows) and {r.component_id for r in out} == {0}


def test_components_of_few_edges_need_no_rounds(spark):
    from sigmamatch.llm.common import components, stored

    rng = random.Random(4)
    edges = [(i, i + 1) for i in range(60)] + [(1000 - i, 900) for i in range(50)] + [(5, 5), (7, None)]
    edges += [(2000 + rng.randrange(300), 2000 + rng.randrange(300)) for _ in range(200)]
    rng.shuffle(edges)
    df = stored(spark.createDataFrame(edges, "u long, v long").repartition(3), "links")
    tracker, sc = spark.sparkContext.statusTracker(), spark.sparkContext
    found, jobs = {}, {}
    for limit in (None, 0):
        sc.setJobGroup(f"components {limit}", "")
        found[limit] = sorted(map(tuple, components(df, limit).collect()))
        jobs[limit] = len(tracker.getJobIdsForGroup(f"components {limit}"))
    sc.setLocalProperty("spark.jobGroup.id", None)
    assert found[None] == found[0] and len(found[0]) > 250
    assert {v for n, v in found[0] if n <= 60} == {0} and {v for n, v in found[0] if 900 <= n <= 1000} == {900}
    assert jobs[None] <= 4 < jobs[0]
    assert components(df.limit(0)).count() == 0
