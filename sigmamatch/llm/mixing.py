"""Mixing sources to target weights: repetition rates per source, hash-seeded copies per document.

Sources are put in code point order (null last) and weigh 5, 2, 1, 5, 2, 1, ...  They share all
words of the corpus by weight; a source's target stops at ``max_repeat`` times its own size and the
excess goes to the others by weight, until none is above.  A document is then taken
``floor(rate)`` times, and once more with probability ``rate - floor(rate)``, decided by the MD5 of
its id, so that reruns agree.

Defined results: a null or empty text has size 0 and is taken for 0 words; a null source is a
source of its own; rows with equal ids share one decision; an empty table gives an empty result.
Everything is DataFrame code.  Only the table of sources is shuffled: documents are aggregated
before the exchange, and the join back carries ids and sizes (or the documents, for ``emit``).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .common import WORD, stored, unit_hash

#: Fixed weights, dealt to the sources in turn.
WEIGHTS = (5, 2, 1)
MAX_REPEAT = 3.0
SEED = "mix"


def words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text.cast("string"), F.lit(WORD)), F.lit(0)).cast("long")


def ranked_sources(sizes: DataFrame) -> DataFrame:
    """(source, source_size, pos): positions from 0 in code point order, null last.

    A range exchange sorts; positions inside a partition come from the row counter and the offsets
    from one row per partition, so no task sees all sources.
    """
    sizes = stored(
        sizes.orderBy(F.col("source").asc_nulls_last()).withColumn("_mid", F.monotonically_increasing_id()), "sources"
    )
    sizes = sizes.withColumn("_part", F.shiftright("_mid", 33))
    before = W.orderBy("_part").rowsBetween(W.unboundedPreceding, -1)
    offsets = (
        sizes.groupBy("_part").agg(F.count("*").alias("_n"), F.min("_mid").alias("_first"))
        .withColumn("_offset", F.coalesce(F.sum("_n").over(before), F.lit(0)))
        .select("_part", "_first", "_offset")
    )
    return sizes.join(offsets, "_part").select(
        "source", "source_size", (F.col("_mid") - F.col("_first") + F.col("_offset")).alias("pos")
    )


def targets(sizes: DataFrame, weights=WEIGHTS, max_repeat: float = MAX_REPEAT) -> DataFrame:
    """(source, source_size, target) by repeated resharing; each round is one aggregate over sources."""
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.col("pos") % len(weights) + 1).cast("int"))
    src = stored(ranked_sources(sizes).withColumn("weight", weight), "weights")
    cap = F.lit(max_repeat) * F.col("source_size")
    level, n_capped = -1.0, -1
    while True:
        above = F.lit(level) * F.col("weight") > cap
        row = src.agg(
            F.sum("source_size").alias("total"),
            F.sum(F.when(above, cap)).alias("capped"),
            F.sum(F.when(~above, F.col("weight"))).alias("open"),
            F.count(F.when(above, 1)).alias("n"),
        ).first()
        if row["n"] == n_capped or not row["open"]:
            break
        n_capped = row["n"]
        level = (float(row["total"] or 0) - float(row["capped"] or 0.0)) / float(row["open"])
    return src.select("source", "source_size", F.least(F.lit(level) * F.col("weight"), cap).alias("target"))


def mix_plan(docs: DataFrame, weights=WEIGHTS, max_repeat: float = MAX_REPEAT, seed: str = SEED) -> DataFrame:
    """Columns of ``docs`` without text, plus size, source_size, target and the copies to take."""
    sized = docs.select(F.col("doc_id"), F.col("source"), words(F.col("text")).alias("size"))
    goal = targets(sized.groupBy("source").agg(F.sum("size").alias("source_size")), weights, max_repeat)
    return with_copies(sized, goal, seed)


def with_copies(sized: DataFrame, goal: DataFrame, seed: str) -> DataFrame:
    goal = goal.withColumnRenamed("source", "_source")
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    return (
        sized.join(goal, sized["source"].eqNullSafe(goal["_source"])).drop("_source")
        .withColumn("_rate", rate)
        .withColumn(
            "copies",
            (F.floor("_rate") + (unit_hash(F.col("doc_id"), F.lit(seed)) < F.col("_rate") - F.floor("_rate")).cast("long")).cast("long"),
        )
        .drop("_rate")
    )


def emit(docs: DataFrame, weights=WEIGHTS, max_repeat: float = MAX_REPEAT, seed: str = SEED) -> DataFrame:
    """The mixture itself: each document as many times as it is taken, with the columns of ``docs``.

    Copies of a document are equal rows.  Documents without words are not taken.
    """
    sized = docs.select(F.struct(*docs.columns).alias("_row"), "doc_id", "source", words(F.col("text")).alias("size"))
    goal = targets(sized.groupBy("source").agg(F.sum("size").alias("source_size")), weights, max_repeat)
    return (
        with_copies(sized, goal, seed)
        .where((F.col("copies") > 0) & (F.col("size") > 0))
        .withColumn("_copy", F.explode(F.array_repeat(F.lit(1), F.col("copies").cast("int"))))
        .select("_row.*")
    )
