import hashlib
import random

import numpy as np
from pyspark.sql import functions as F

from sigmamatch.llm import suffix_dedup
from sigmamatch.llm.suffix_dedup import interleave, remove_repeats, shard_transform


def brute(rows):
    first = {}
    for i, t in sorted(rows):
        for p in range(len(t) - 49):
            first.setdefault(t[p : p + 50], i)
    out = {}
    for i, t in rows:
        gone = np.zeros(len(t), bool)
        for p in range(len(t) - 49):
            if first[t[p : p + 50]] < i:
                gone[p : p + 50] = True
        kept = bytes(b for b, g in zip(t, gone) if not g)
        edges = np.flatnonzero(np.diff(np.r_[0, gone.astype(int), 0]) == 1)
        out[i] = (len(t), int(gone.sum()), len(edges), hashlib.sha256(kept).hexdigest())
    return out


def corpus():
    rng = random.Random(9)
    syl = ["the ", "of ", "and ", "in", "ing ", "é", "ti", "on ", "a", "b", "😀", "\n", "\0"]
    text = lambda n: "".join(rng.choice(syl) for _ in range(n))
    shared = [text(n) for n in (20, 30, 60, 200)] + ["a" * 120, "ab" * 80]
    rows = []
    for i in range(150):
        parts = [text(rng.randint(0, 60))]
        for _ in range(rng.randint(0, 3)):
            s = rng.choice(shared)
            cut = rng.randint(0, len(s) // 3)
            parts += [s[cut:], text(rng.randint(0, 30))]
        rows.append((i * 7 % 1009, "".join(parts)))
    return rows + [(2000, rows[3][1]), (2001, rows[3][1]), (-5, rows[4][1]), (2003, ""), (2004, "x" * 49)]


def test_agrees_with_all_strings(spark, monkeypatch):
    rows = corpus()
    want = brute([(i, t.encode()) for i, t in rows])
    for shard, buckets, hot in ((200_000, 7, suffix_dedup.HOT_BYTES), (900, 2, 20_000), (900, 3, 0)):
        monkeypatch.setattr(suffix_dedup, "SHARD", shard)
        monkeypatch.setattr(suffix_dedup, "LEAST_BUCKETS", buckets)
        df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as dest", "2 as data").repartition(3)
        got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in remove_repeats(df, hot).collect()}
        assert got == want


def test_interleave_orders_all_suffixes():
    rng = random.Random(1)
    shards = [["".join(rng.choice("ab") for _ in range(rng.randint(1, 9))).encode() for _ in range(rng.randint(1, 5))] for _ in range(4)]
    parts = []
    for strings in shards:
        n = np.array([len(s) for s in strings])
        parts.append(shard_transform(np.frombuffer(b"".join(strings), np.uint8), np.cumsum(n) - n, n))
    place, interval = interleave([p[0] for p in parts], [2 * len(s) for s in shards], 3)
    suffixes = [shards[k][s][o:] for k, p in enumerate(parts) for s, o in zip(p[1], p[2])]
    merged = [suffixes[i][:6] for i in np.argsort(place)]
    assert merged == sorted(merged)
    assert {(a, b) for a, b in zip(interval.tolist(), (x[:6] for x in suffixes))} == {(interval[i], suffixes[i][:6]) for i in range(len(suffixes))}
    assert len(set(interval.tolist())) == len({x[:6] for x in suffixes})


def licensed(n):
    """Texts with one line of 40 bytes between different surroundings; every hundredth repeats its predecessor's."""
    rng, line, rows = random.Random(5), "licensed under the terms of this notice;", []
    for i in range(n):
        around = rows[-1][1] if i % 100 == 99 else f"{rng.getrandbits(120):030x} {line} {rng.getrandbits(120):030x}"
        rows.append((i, around if i % 200 != 99 else around[:80]))
    return rows


def test_common_line_in_different_surroundings(spark):
    rows = licensed(30_000)
    want = brute([(i, t.encode()) for i, t in rows])
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(8)
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in remove_repeats(df, 200_000).collect()}
    assert got == want and sum(x[1] > 0 for x in got.values()) == 300


def test_parts_of_a_hot_anchor_go_to_many_buckets():
    texts = [t.encode() for i, t in licensed(100_000) if i % 100 < 98]
    n = np.full(len(texts), 35)
    at = np.full(len(texts), 34 - 2)  # all windows around the 16 bytes that begin 5 bytes into the line
    cols = {"hash": np.zeros(len(texts), np.uint64), "key": np.arange(len(texts)), "at": at - 30, "n": n, "gram": np.full(len(texts), 34)}
    flat = np.frombuffer(b"".join(t[2:86] for t in texts), np.uint8)
    made, begin, size = suffix_dedup.cut_parts(cols, flat, 5)
    assert (size == 54).all() and len(begin) == 7 * len(texts)
    assert made["n"].sum() == n.sum() and flat[begin + made["gram"]].reshape(7, -1).std(1).max() == 0
    load = np.bincount(suffix_dedup._route(made["hash"], 1000))
    assert load.max() < 2 * load.mean()
    again, begin, size = suffix_dedup.cut_parts(made, np.concatenate([flat[b : b + 54] for b in begin]), 1)
    assert (size == 50).all() and again["n"].max() == 1 and again["n"].sum() == n.sum()
    assert np.bincount(suffix_dedup._route(again["hash"], 1000)).max() < 2 * again["n"].sum() / 1000


def test_odd_tables(spark):
    rows = [(1, "q" * 60), (1, "q" * 60), (None, "q" * 60), (2, None), (3, "q" * 55)]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("key", F.lit(1))
    assert sorted((r.doc_id or 0, r.n_removed) for r in remove_repeats(df).collect()) == [(0, 0), (1, 0), (1, 0), (2, 0), (3, 55)]
    assert remove_repeats(df.limit(0)).count() == 0
