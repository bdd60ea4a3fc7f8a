import itertools
import math
import random
import re

from sigmamatch.llm.decontam import MASKS, decontaminate, overlaps, report


def test_exact_and_substituted_passages(spark):
    rng = random.Random(4)
    vocab = [f"word{i}" for i in range(4000)]
    item = lambda n: [rng.choice(vocab) for _ in range(n)]
    items = {0: item(40), 1: item(20), 2: item(12), 3: item(6), 4: item(3)}
    docs, dirty = [], set()
    for i in range(300):
        words = item(rng.choice([0, 8, 60, 400]))
        if i % 5 == 0:
            p = list(items[i // 5 % 4])
            if i // 5 % 4 < 2:  # one word in eight replaced
                for k in range(rng.randrange(8), len(p), 8):
                    p[k] = "other"
            if i // 5 % 4 == 0 and i % 2:
                p = p[10:30]
            at = rng.randrange(len(words) + 1)
            words[at:at] = p
            dirty.add(i)
        text = " ".join(words)
        docs.append((i, text.upper() if i % 7 == 0 else text.replace(" ", ", ")))
    docs += [(1000, None), (1001, ""), (None, " ".join(items[1])), (1002, " ".join(items[4])), (1003, " ".join(items[0][:8]))]
    df = spark.createDataFrame(docs, "doc_id long, text string").selectExpr("*", "1 as key", "2 as q", "3 as _gone", "4 as seed", "5 as row", "6 as item")
    bench = spark.createDataFrame([(k, " ".join(v)) for k, v in items.items()] + [(9, None), (10, "")], "item_id long, text string")
    out = {r.doc_id: r for r in report(df, bench).collect()}
    assert {i for i, r in out.items() if r.contaminated} == dirty | {None, 1002}
    assert len(out) == len(docs)
    assert {r.doc_id for r in decontaminate(df, bench).collect()} == {i for i, _ in docs} - dirty - {None, 1002}
    assert decontaminate(df, bench).columns == df.columns
    assert report(df, bench.limit(0)).where("contaminated").count() == 0
    assert report(df.limit(0), bench).count() == 0
    assert not [x for x in ("Python", "Arrow", "Pandas") if x in report(df, bench)._jdf.queryExecution().toString()]


def test_masks_are_complete():
    """Whichever quarter of a run of 6 to 16 words is replaced, one mask still reads equal words only."""
    for n in range(6, 17):
        for gone in itertools.combinations(range(n), n - math.ceil(0.75 * n)):
            left = set(range(n)) - set(gone)
            assert any({at + i for i in m} <= left for m in MASKS for at in range(n - m[-1])), (n, gone)


def brute(text, item):
    words = lambda t: [w for w in re.split(r"[\W_]+", (t or "").lower()) if w]
    a, b = words(text), words(item)
    run = min(16, len(b))
    least = run if len(b) < 6 else math.ceil(0.75 * run)
    for offset in range(-len(b), len(a) + 1):
        equal = [a[offset + j] == b[j] for j in range(len(b)) if 0 <= offset + j < len(a)]
        width = min(run, len(equal))
        if width and max(sum(equal[i : i + width]) for i in range(len(equal) - width + 1)) >= least:
            return True
    return False


def test_agrees_with_all_alignments(spark):
    rng = random.Random(9)
    vocab = [f"v{i}" for i in range(40)]
    items = [(i, " ".join(rng.choice(vocab) for _ in range(rng.choice([1, 2, 3, 5, 6, 8, 10, 13, 16, 30])))) for i in range(40)]
    docs = []
    for i in range(300):
        words = [rng.choice(vocab) if rng.random() < 0.5 else f"x{rng.randrange(9999)}" for _ in range(rng.choice([0, 1, 4, 9, 30, 60]))]
        if i % 2:
            part = items[rng.randrange(len(items))][1].split()
            for _ in range(rng.randint(0, len(part) // 3)):
                part[rng.randrange(len(part))] = "new"
            at = rng.randrange(len(words) + 1)
            words[at:at] = part[rng.randrange(3) :]
        docs.append((i, " ".join(words)))
    want = {i: sum(brute(t, x) for _, x in items) for i, t in docs}
    out = report(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()
    assert {r.doc_id: r.n_items for r in out} == want


def test_long_items(spark):
    item = " ".join(f"t{i}" for i in range(60_000))
    docs = [(0, item), (1, " ".join(f"t{i}" for i in range(30_000, 30_020))), (2, " ".join(f"t{i}" for i in range(9, 0, -1)))]
    out = report(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame([(0, item)], "item_id long, text string")).collect()
    assert {r.doc_id: r.contaminated for r in out} == {0: True, 1: True, 2: False}


def test_the_bitmap_of_seeds_stands_in_no_plan(spark):
    rng = random.Random(9)
    items = [(i, " ".join("".join(rng.choice("abcdefgh") for _ in range(6)) for _ in range(40))) for i in range(40)]
    docs = [(i, "some other words " + text if i % 2 else "only some other words in here") for i, text in items]
    found = overlaps(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"))
    # 4,400 seeds: over 4,000 longs of up to 20 digits
    assert len(found._jdf.queryExecution().toString()) < 50_000
    assert {r.item_id for r in found.collect()} == set(range(1, 40, 2))
