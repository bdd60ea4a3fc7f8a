"""Sharding by histogram sort: exact byte counts below probes, splitters, one exchange.

The order is (hash of the text, hash of the row's id and text), both the first 60 bits of an MD5, so
equal texts are neighbours.  Each round counts, in one distributed aggregate, the bytes in 256 steps
of every open interval, with the least and the largest key in each; an interval shrinks 256-fold a
round until the step that holds a splitter's place holds one key only.  The splitter then goes to the
nearer side of that key's group, if that is within the tolerance of 0.2 % of a shard; else equal texts
are too many to stay together, and the search goes on among the ids of that text down to single rows.
So splitters depend on the rows alone, not on probes.  Law: ``bytes``.

Defined results: a null text counts no bytes (size 1, CRC 0); rows equal in text and id cannot be
told apart and stay together; an empty table gives an empty result; other columns pass through, an
input column ``shard``, ``slot`` or ``size`` is replaced.  DataFrame code only.  The driver holds
``256 * (shards - 1)`` counts a round; rows get their slot inside sub-buckets of a shard (by the
second hash, so a hot text spreads), and no task holds a shard.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .common import near, stored

SHARDS = 16
#: Largest distance of a splitter from its place, as a share of a shard, for which equal texts stay together.
TOLERANCE = 0.002
STEPS = 256
BITS = 60
TOP = 1 << BITS
ROWS_PER_RUN = 200_000


def _hash(value: Column) -> Column:
    return F.conv(F.substring(F.md5(value), 1, BITS // 4), 16, 10).cast("long")


def keyed(docs: DataFrame) -> DataFrame:
    """(row, n, k1, k2): the row as a struct, its size and its place in the order."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    name = F.concat(F.coalesce(F.col("doc_id").cast("string"), F.lit("null")), F.lit("|"), text)
    return docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), (F.octet_length(text) + 1).cast("long").alias("n"), _hash(text).alias("k1"), _hash(name).alias("k2"))


def _counts(keys: DataFrame, col: str, spans: list[tuple[int, int]]) -> dict[tuple[int, int], tuple[int, int, int]]:
    """(bytes, least key, largest key) in each step of each span [lo, hi): one aggregate."""
    place = F.lit(None).cast("long")
    for i, (lo, hi) in enumerate(spans):
        width = -(-(hi - lo) // STEPS)
        inside = (F.col(col) >= F.lit(lo)) & (F.col(col) <= F.lit(hi - 1))
        place = F.when(inside, F.lit(i * STEPS) + F.floor(F.expr(f"({col} - {lo}L) div {width}L"))).otherwise(place)
    rows = keys.select(place.alias("at"), "n", col).where("at is not null").groupBy("at").agg(F.sum("n").alias("n"), F.min(col).alias("a"), F.max(col).alias("b")).collect()
    return {divmod(int(r["at"]), STEPS): (int(r["n"]), int(r["a"]), int(r["b"])) for r in rows}


def _refine(keys: DataFrame, col: str, goals: dict[int, float], base: int) -> dict[int, tuple[int, int, int]]:
    """For each goal (bytes below): the key whose rows hold that place, bytes before them, and their bytes."""
    open_ = {g: (0, TOP, base) for g in goals}
    done: dict[int, tuple[int, int, int]] = {}
    while open_:
        spans = sorted({(lo, hi) for lo, hi, _ in open_.values()})
        counts = _counts(keys, col, spans)
        for g, (lo, hi, below) in list(open_.items()):
            i, width, at = spans.index((lo, hi)), -(-(hi - lo) // STEPS), below
            filled = [step for step in range(STEPS) if (i, step) in counts]
            for step in filled:
                here, least, most = counts[i, step]
                if at + here >= goals[g] or step == filled[-1]:
                    if least == most:
                        done[g] = (least, at, here)
                        del open_[g]
                    else:
                        open_[g] = (max(lo + step * width, least), min(hi, most + 1), at)
                    break
                at += here
    return done


def splitters(keys: DataFrame, shards: int = SHARDS, tolerance: float = TOLERANCE) -> list[tuple[int, int]]:
    """The ``shards - 1`` places (k1, k2) in the order; a row belongs to the shard after all places <= it."""
    total = keys.agg(F.sum("n")).first()[0] or 0
    if not total:
        return [(TOP, 0)] * (shards - 1)
    tol = tolerance * total / shards
    goals = {i: total * i / shards for i in range(1, shards)}
    found = _refine(keys, "k1", goals, 0)
    out: dict[int, tuple[int, int]] = {}
    cut: dict[int, dict[int, float]] = {}
    for i, (key, below, here) in found.items():
        left, right = goals[i] - below, below + here - goals[i]
        if min(left, right) <= tol:
            out[i] = (key, 0) if left <= right else (key + 1, 0)
        else:
            cut.setdefault(key, {})[i] = goals[i]
    for key, mine in cut.items():
        below = next(b for k, b, _ in found.values() if k == key)
        for i, (k2, before, here) in _refine(keys.where(F.col("k1") == F.lit(key)), "k2", mine, below).items():
            out[i] = (key, k2) if goals[i] - before <= before + here - goals[i] else (key, k2 + 1)
    return sorted(out.values())


def shard_of(places: list[tuple[int, int]]) -> Column:
    n = F.lit(0)
    for k1, k2 in places:
        n = n + ((F.col("k1") > F.lit(k1)) | ((F.col("k1") == F.lit(k1)) & (F.col("k2") >= F.lit(k2)))).cast("int")
    return n


def runs_of(rows: int, shards: int = SHARDS) -> int:
    return max(8, -(-rows // (shards * ROWS_PER_RUN)))


def shard(docs: DataFrame, shards: int = SHARDS, tolerance: float = TOLERANCE) -> DataFrame:
    """Columns of ``docs`` plus shard int, slot long and size long, moved by one exchange."""
    full = keyed(docs)
    keys = stored(full.select("n", "k1", "k2"), "keys")
    places, runs = splitters(keys, shards, tolerance), runs_of(keys.count(), shards)
    at = lambda df: df.withColumn("shard", shard_of(places)).withColumn("run", F.pmod("k2", F.lit(runs)).cast("int"))
    before = W.partitionBy("shard").orderBy("run").rowsBetween(W.unboundedPreceding, -1)
    offsets = at(keys).groupBy("shard", "run").agg(F.count("*").alias("rows"))
    offsets = stored(offsets.select("shard", "run", F.coalesce(F.sum("rows").over(before), F.lit(0)).alias("before")), "offsets")
    inside = W.partitionBy("shard", "run").orderBy("k1", "k2")
    placed = near(at(full).withColumn("nth", F.row_number().over(inside)), offsets, ["shard", "run"])
    cols = [F.col(f"row.`{c}`") for c in docs.columns if c not in ("shard", "slot", "size")]
    return placed.select(*cols, F.col("n").alias("size"), "shard", (F.col("nth") - 1 + F.col("before")).cast("long").alias("slot"))
