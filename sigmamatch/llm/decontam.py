"""Benchmark decontamination by spaced seeds, in DataFrame expressions only.

Texts and benchmark items become arrays of word hashes (letters and digits, lower case).  A seed reads
four words of a window of five to seven, by three fixed masks, so words at ignored places may differ.
Seeds of the benchmark and of the texts are joined on their hash; before the join a bitmap of the
benchmark's seed hashes, of bounded size, drops nearly all windows inside the same stage.  Around a
hit, text and item are laid over each other, and the best run of up to 16 words is counted; the
text is contaminated if at least three quarters of that run are equal (items of fewer than 16 words:
three quarters of the item).  The masks are complete for that rule: whichever quarter of a run of 6 to
16 words is replaced, one of them still reads four equal words in a row of places (every pattern is
tried in the tests).  Items of one to five words are found by all their words in a row.

A benchmark's seed rows hold the item's key and the place only; the items' words are joined after the
bitmap.  Both are broadcast only up to a checked number of bytes; beyond it both sides are exchanged by
hash, where hot seeds can be split.

Defined results: null or empty texts and items match nothing; rows with the same id and text share
one verdict; an empty benchmark leaves all documents clean; an empty table gives an empty result;
other columns pass through ``decontaminate``.
"""

from __future__ import annotations

import functools

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import let, near, stored

#: Fixed masks: the places of a window that count.
MASKS = ((0, 1, 2, 4), (0, 3, 4, 5), (0, 1, 3, 6))
#: Shorter items are matched whole.
SPACED = 6
RUN, SHARE = 16, 0.75
REACH = RUN + 7
#: Largest bitmap of seeds, in bits; a benchmark of more seeds fills it further and drops fewer windows.
BITMAP = 1 << 24


def word_hashes(text: Column) -> Column:
    words = F.split(F.lower(F.coalesce(text.cast("string"), F.lit(""))), r"[^\p{L}\p{N}\p{M}]+", -1)
    return F.transform(F.array_remove(words, ""), lambda w: F.xxhash64(w))


def _seed(words: Column, at: Column, mask: tuple[int, ...], number: int) -> Column:
    """Word hashes turned by their place and put together; null beyond the last word."""
    out = F.lit(0x9E3779B97F4A7C1 * (number + 1))
    for i in mask:
        w, bits = F.get(words, at + i), 9 * i + 5
        out = out.bitwiseXOR(F.shiftleft(w, bits).bitwiseOR(F.shiftrightunsigned(w, 64 - bits)))
    return out


def benchmark_seeds(items: DataFrame) -> tuple[DataFrame, DataFrame, list[tuple[int, ...]]]:
    """(seed, item, q), (item, item_id, words), and the masks in use: the fixed ones and one for each short length."""
    texts = items.select("item_id", word_hashes(F.col("text")).alias("words")).where(F.size("words") > 0)
    texts = stored(texts.withColumn("item", F.xxhash64(F.col("item_id").cast("string"), "words")).dropDuplicates(["item"]), "items")
    short = sorted(r[0] for r in texts.select(F.size("words").alias("n")).where(F.col("n") < SPACED).distinct().collect())
    masks, out, n = [*MASKS, *[tuple(range(k)) for k in short]], None, F.size("words")
    for number, mask in enumerate(masks):
        fits = (n >= F.lit(max(SPACED, mask[-1] + 1))) if number < len(MASKS) else (n == len(mask))
        one = texts.where(fits).withColumn("q", F.explode(F.sequence(F.lit(0), n - (mask[-1] + 1))))
        one = one.select(_seed(F.col("words"), F.col("q"), mask, number).alias("seed"), "item", "q")
        out = one if out is None else out.unionByName(one)
    return stored(out, "seeds"), texts, masks


def _bitmap(seeds: DataFrame) -> tuple[Column, int]:
    """An array of longs with one bit set for each seed; between 2^12 and ``BITMAP`` bits.

    It is a stored row that the query reads as a scalar subquery.  As a literal it would stand in every copy
    and every printed form of the plan, which the driver keeps.
    """
    n, bits = seeds.count(), 1 << 12
    while bits < min(128 * n, BITMAP):
        bits *= 2
    at = F.col("seed").bitwiseAND(F.lit(bits - 1))
    found = seeds.select(F.shiftright(at, 6).alias("w"), F.expr("shiftleft(1L, cast(seed & 63 as int))").alias("b"))
    words = found.unionByName(seeds.sparkSession.range(bits // 64).select(F.col("id").alias("w"), F.lit(0).cast("long").alias("b"))).groupBy("w").agg(F.bit_or("b").alias("b"))
    row = words.agg(F.transform(F.array_sort(F.collect_list(F.struct("w", "b"))), lambda x: x["b"]).alias("bits"))
    return stored(row, "bitmap").scalar(), bits


def _marked(bitmap: Column, bits: int, seed: Column) -> Column:
    word = F.get(bitmap, F.shiftright(seed.bitwiseAND(F.lit(bits - 1)), 6).cast("int"))
    return F.call_function("shiftrightunsigned", word, seed.bitwiseAND(F.lit(63)).cast("int")).bitwiseAND(F.lit(1)) == 1


def row_key() -> Column:
    """128 bits that name a row's id and text."""
    return F.unhex(F.md5(F.concat(F.coalesce(F.col("doc_id").cast("string"), F.lit("null")), F.lit("|"), F.coalesce(F.col("text").cast("string"), F.lit("")))))


def overlaps(docs: DataFrame, items: DataFrame) -> DataFrame | None:
    """(key, item_id, equal, run): verified overlaps; key is row_key() of the document."""
    seeds, texts, masks = benchmark_seeds(items)
    if not seeds.limit(1).count():
        return None
    bitmap, bits = _bitmap(seeds)
    words, at = F.col("words"), F.col("p")
    text = docs.select(row_key().alias("key"), word_hashes(F.col("text")).alias("words")).where(F.size("words") > 0)
    windows = text.select("key", "words", F.explode(F.sequence(F.lit(0), F.size("words") - 1)).alias("p"))
    found = [_seed(words, at, mask, i) for i, mask in enumerate(masks)]
    windows = windows.select("key", "words", "p", *[s.alias(f"s{i}") for i, s in enumerate(found)])
    marked = [F.coalesce(_marked(bitmap, bits, F.col(f"s{i}")), F.lit(False)) for i in range(len(found))]
    # words around the window: ``back`` before it, as many after it as a run may need
    back = F.least(at, F.lit(REACH))
    hits = windows.where(functools.reduce(lambda x, y: x | y, marked)).select(
        "key", back.alias("back"), F.slice(words, at - back + 1, F.lit(2 * REACH)).alias("near"),
        F.explode(F.array(*[F.col(f"s{i}") for i in range(len(found))])).alias("seed"),
    ).where(_marked(bitmap, bits, F.col("seed")))
    pairs = near(near(hits, seeds, "seed"), texts.select("item", "item_id", F.col("words").alias("own")), "item")
    lo = F.least("back", "q", F.lit(REACH))
    size = lo + F.least(F.size("near") - F.col("back"), F.size("own") - F.col("q"))
    run = F.least(F.size("own"), F.lit(RUN))
    least = F.when(F.size("own") < SPACED, run).otherwise(F.ceil(run * SHARE)).cast("int")
    # what is laid over each other is cut out in generated code, so whole items and texts go no further
    cut = lambda words, at: F.slice(words, F.col(at) - lo + 1, size)
    laid = pairs.select("key", "item_id", cut("near", "back").alias("x"), cut("own", "q").alias("y"), run.alias("run"), least.alias("least"))
    # at most 2 * REACH places: one bit each
    bits = F.aggregate(
        F.sequence(F.lit(0), F.size("x") - 1), F.lit(0).cast("long"),
        lambda acc, i: acc.bitwiseOR(F.call_function("shiftleft", (F.get("x", i) == F.get("y", i)).cast("long"), i)),
    )
    width = F.least(F.col("run"), F.size("x"), F.size("y"))
    window = F.call_function("shiftleft", F.lit(1).cast("long"), width) - 1
    best = let(bits, lambda x: F.array_max(F.transform(F.sequence(F.lit(0), F.size("x") - width), lambda s: F.bit_count(F.call_function("shiftright", x, s).bitwiseAND(window)))))
    # one computation for the test and the answer: a filter over a column would repeat it
    passed = F.filter(F.array(F.struct(best.alias("equal"), F.col("run").alias("run"))), lambda x: x["equal"] >= F.col("least"))
    return laid.select("key", "item_id", F.explode(passed).alias("v")).select("key", "item_id", "v.equal", "v.run")


def report(docs: DataFrame, items: DataFrame) -> DataFrame:
    """(doc_id, n_items, overlap, contaminated), one row per document."""
    found = overlaps(docs, items)
    keys = docs.select(F.col("doc_id").cast("long").alias("doc_id"), row_key().alias("key"))
    if found is None:
        return keys.select("doc_id", F.lit(0).cast("long").alias("n_items"), F.lit(0).alias("overlap"), F.lit(False).alias("contaminated"))
    per_item = found.groupBy("key", "item_id").agg(F.max("equal").alias("equal"))
    per = stored(per_item.groupBy("key").agg(F.count("*").alias("n_items"), F.max("equal").alias("overlap")), "contaminated")
    return near(keys, per, "key", "left").select(
        "doc_id", F.coalesce("n_items", F.lit(0)).cast("long").alias("n_items"), F.coalesce("overlap", F.lit(0)).alias("overlap"), F.col("n_items").isNotNull().alias("contaminated")
    )


def decontaminate(docs: DataFrame, items: DataFrame) -> DataFrame:
    """The rows of ``docs`` that share no passage with the benchmark."""
    found = overlaps(docs, items)
    if found is None:
        return docs
    return without(docs, stored(found.select("key").distinct(), "contaminated"))


def without(docs: DataFrame, gone: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose row_key() isn't in ``gone`` (key); whatever their columns are called."""
    named = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), row_key().alias("key"))
    return near(named, gone, "key", "left_anti").select(*[F.col(f"row.`{c}`") for c in docs.columns])
