"""Near-duplicate documents by HyperMinHash registers, bands, and exact verification.

A document's set holds the 64-bit hashes of its distinct five-word shingles.  384 registers keep,
per bucket of the hash, the leading zeros and ten following bits of the smallest rest.  An empty
register borrows the value and the place of a filled one, chosen by a fixed random order, so small sets
fill their bands with independent draws too.  64 bands of six registers give the buckets of
candidates; a pair at similarity 0.75 misses all bands with probability 4e-6.  A set of one or two
shingles links with equal sets only and has one bucket, named by the whole set, so short texts don't
meet by chance.  Texts with equal word sequences are collapsed first, so copies never pair.

Candidates are compared by the collision-corrected estimate from the registers: every member of a
bucket with one head, what isn't near it with further heads from the head's cluster and from the
rest, and what is then left of a bucket in different clusters with each other.  An estimate within five standard deviations of the threshold
joins two documents into a cluster.  Links are confirmed inside clusters on whole sets,
``100 * intersection >= 75 * union``: a cluster is cut into blocks, block pairs go to different
tasks, and a block pair returns a spanning forest of its links, never the links.  In a cluster of
over 2048 documents, what is confirmed with the head is settled and only the rest meets the others,
either all of the cluster or bucket by bucket (buckets with the same members once), whichever sends
fewer sets: a long chain of documents is never compared all with all.

Defined results: null or white text has no shingles and links with nothing; fewer than five words
make one shingle; rows with a null id have no component and stay; rows with equal ids are taken for
the same document; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import components, near, spanning_forest, stored

WORDS, PERCENT = 5, 75
#: Sets of fewer shingles link with equal sets only: of two and three, two thirds are shared at most.
SMALL = 3
REGISTERS, BAND, MANTISSA = 384, 6, 10
_REST = 44  # bits of the place inside a register's part of the hash range


class _WordHash(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) > 300_000:
            self.clear()
        self[word] = h = xxhash.xxh3_64_intdigest(word)
        return h


_MIX = np.array([  # odd numbers, one for each place in a shingle
    0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0xD6E8FEB86659FD93,
], np.uint64)
#: The order in which the registers ask others, one row each.
_ASK = np.argsort(np.random.RandomState(7).rand(REGISTERS, REGISTERS), axis=1).astype(np.int16)
#: Documents in a block whose sets, or whose registers, are compared; size of a large cluster.
BLOCK, ESTIMATED, LARGE = 128, 1024, 2048
#: Rounds in which documents meet heads of their buckets, before the rest is compared.
HEADS = 4


def _scramble(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(32))
    h = h * np.uint64(0xD6E8FEB86659FD93)
    h = h ^ (h >> np.uint64(29))
    h = h * np.uint64(0x9FB21C651E98DF25)
    return h ^ (h >> np.uint64(32))


def word_list(text: str | None) -> list[bytes]:
    """Lower-cased (A-Z) words; bytes methods touch ASCII only, which is the contract."""
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def shingle_set(words: list[bytes], hashes: _WordHash, size: int = WORDS) -> np.ndarray:
    """Sorted distinct 64-bit shingle hashes."""
    if not words:
        return np.empty(0, np.uint64)
    w = np.fromiter(map(hashes.__getitem__, words), np.uint64, len(words))
    if len(w) < size:
        return np.array([xxhash.xxh3_64_intdigest(b" ".join(words))], np.uint64)
    n = len(w) - size + 1
    h = np.zeros(n, np.uint64)
    for i in range(size):
        h = (h ^ _scramble(w[i : i + n] + _MIX[i % 5])) * _MIX[1]
    return np.unique(_scramble(h))


def registers(values: np.ndarray) -> np.ndarray:
    """One number per bucket: 0 if empty, else leading zeros and mantissa of the smallest place, plus one."""
    out = np.zeros(REGISTERS, np.uint16)
    if len(values):
        at = (values >> np.uint64(11)).astype(np.float64) * (REGISTERS / float(1 << 53))
        bucket = np.minimum(at.astype(np.int64), REGISTERS - 1)  # values are sorted, so buckets are too
        first = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]])
        bucket = bucket[first]
        rest = ((at[first] - bucket) * float(1 << _REST)).astype(np.int64) | 1
        top = np.frexp(rest.astype(np.float64))[1].astype(np.int64)  # bits in use
        shift = top - 1 - MANTISSA
        part = np.where(shift >= 0, rest >> np.maximum(shift, 0), rest << np.maximum(-shift, 0))
        out[bucket] = ((_REST - top) * (1 << MANTISSA) + (part & ((1 << MANTISSA) - 1)) + 1).astype(np.uint16)
    return out


def band_keys(regs: np.ndarray, values: np.ndarray) -> np.ndarray:
    """64 hashes of six registers each, empty registers filled from others; one hash for a set that links with equal sets only."""
    if len(values) < SMALL:
        return np.array([xxhash.xxh3_64_intdigest(values.tobytes())], np.uint64)
    full, filled = regs.astype(np.uint64), np.flatnonzero(regs)
    if len(filled) < REGISTERS:
        empty = np.flatnonzero(regs == 0)
        donor = filled[np.argmin(_ASK[empty][:, filled], axis=1)]
        full[empty] = full[donor] | ((donor + 1).astype(np.uint64) << np.uint64(16))
    full = full.reshape(-1, BAND)
    h = np.arange(len(full), dtype=np.uint64) * _MIX[0]
    for i in range(BAND):
        h = _scramble(h ^ (full[:, i] + np.uint64(i << 32)))
    return h


def estimate(a: np.ndarray, b: np.ndarray, na: float, nb: float) -> tuple[float, int]:
    """Jaccard estimate corrected for accidental equality of registers, and the registers in use."""
    used = int(((a != 0) | (b != 0)).sum())
    if not used:
        return 0.0, 0
    equal = float(((a == b) & (a != 0)).sum()) / used
    chance = 0.7213 / (1 << MANTISSA) * na * nb / (na + nb) ** 2  # cells of relative width 2^-r, minima exponential
    return max(0.0, (equal - chance) / (1 - chance)), used


def signatures(docs: DataFrame) -> DataFrame:
    """(doc_id, n_shingles, seq, regs, bands): seq is a 128-bit hash of the word sequence."""

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = _WordHash()
        for batch in batches:
            n, seq, regs, bands = [], [], [], []
            for text in batch.column(1):
                words = word_list(text.as_py())
                values = shingle_set(words, hashes)
                n.append(len(values))
                seq.append(xxhash.xxh3_128_digest(b" ".join(words)))
                own = registers(values) if len(values) else None
                regs.append(None if own is None else own.tobytes())
                bands.append(None if own is None else band_keys(own, values).view(np.int64).tolist())
            cols = [pa.array(n, pa.int64()), pa.array(seq, pa.binary()), pa.array(regs, pa.binary()), pa.array(bands, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays([batch.column(0), *cols], names=["doc_id", "n_shingles", "seq", "regs", "bands"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string").alias("text")).mapInArrow(sign, "doc_id long, n_shingles long, seq binary, regs binary, bands array<long>")


def _sets(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    def make(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = _WordHash()
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([shingle_set(word_list(t.as_py()), hashes).tobytes() for t in batch.column(1)], pa.binary())], names=["rid", "shingles"])

    texts = near(docs.select(F.col("doc_id").cast("long").alias("rid"), F.col("text").cast("string").alias("text")), wanted, "rid", "left_semi")
    return texts.mapInArrow(make, "rid long, shingles binary").dropDuplicates(["rid"])


def _plausible(pairs: DataFrame, reps: DataFrame) -> DataFrame:
    """Pairs (u, v) whose estimate doesn't rule the threshold out."""

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            take = []
            for nu, nv, a, b in zip(*(batch.column(i).to_pylist() for i in range(2, 6)), strict=True):
                if 100 * min(nu, nv) < PERCENT * max(nu, nv):  # the sizes alone rule it out
                    take.append(False)
                    continue
                j, used = estimate(np.frombuffer(a, np.uint16), np.frombuffer(b, np.uint16), nu, nv)
                p = PERCENT / 100
                take.append(j >= p - 5 * (p * (1 - p) / max(1, used)) ** 0.5)
            yield batch.select(["u", "v"]).filter(pa.array(take, pa.bool_()))

    side = lambda c: reps.select(F.col("rid").alias(c), F.col("n_shingles").alias(f"n{c}"), F.col("regs").alias(f"r{c}"))
    return pairs.join(side("u"), "u").join(side("v"), "v").select("u", "v", "nu", "nv", "ru", "rv").mapInArrow(keep, "u long, v long")


def _confirmed(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            take = []
            for a, b in zip(batch.column(2), batch.column(3), strict=True):
                x, y = np.frombuffer(a.as_buffer(), np.uint64), np.frombuffer(b.as_buffer(), np.uint64)
                both = len(np.intersect1d(x, y, assume_unique=True))
                take.append(100 * both >= PERCENT * (len(x) + len(y) - both))
            yield batch.select(["u", "v"]).filter(pa.array(take, pa.bool_()))

    side = lambda c: sets.select(F.col("rid").alias(c), F.col("shingles").alias(f"s{c}"))
    return pairs.join(side("u"), "u").join(side("v"), "v").select("u", "v", "su", "sv").mapInArrow(check, "u long, v long")


def near_duplicates(docs: DataFrame) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept), one row per row of ``docs``."""
    sig = stored(signatures(docs), "signatures")
    seqs = stored(
        sig.where("doc_id is not null and n_shingles > 0").groupBy("seq").agg(F.min("doc_id").alias("rid"), F.min_by("n_shingles", "doc_id").alias("n_shingles"), F.min_by("regs", "doc_id").alias("regs"), F.min_by("bands", "doc_id").alias("bands")),
        "sequences",
    )
    reps = seqs.select("rid", "n_shingles", "regs")
    bands = seqs.select(F.explode("bands").alias("key"), "rid")
    heads = stored(bands.groupBy("key").agg(F.count("*").alias("n"), F.min("rid").alias("head")).where("n > 1").select("key", "head"), "heads")
    members = stored(near(bands, heads, "key"), "members")
    labels = _link(docs, reps, members)
    rid = seqs.select("seq", "rid")
    if labels is not None:
        rid = stored(rid.join(labels.withColumnRenamed("node", "rid"), "rid", "left").select("seq", F.coalesce("label", "rid").alias("rid")), "classes")
    out = sig.select("doc_id", "n_shingles", "seq").join(rid, "seq", "left")
    component = F.when(F.col("n_shingles") > 0, F.coalesce("rid", "doc_id")).otherwise(F.col("doc_id"))
    component = F.when(F.col("doc_id").isNull(), F.lit(None).cast("long")).otherwise(component)
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))


def _clusters(reps: DataFrame, members: DataFrame) -> DataFrame | None:
    """Components (node, label) of plausible pairs: no link joins two of them.  None without any."""
    nodes = stored(members.select("rid").distinct(), "nodes")
    signs = stored(near(reps, nodes, "rid", "left_semi"), "registers")
    edges = labels = None
    for step in range(HEADS + 1):
        if labels is None:
            # one head a document first, the least of its buckets: that settles most of them
            pairs = members.groupBy("rid").agg(F.min("head").alias("head")).where("rid <> head").select(F.col("head").alias("u"), F.col("rid").alias("v"))
        else:
            named = near(members, labels.withColumnRenamed("node", "rid"), "rid", "left").select("key", "rid", "head", F.coalesce("label", "rid").alias("label"))
            named = stored(named, "named")
            split = stored(named.groupBy("key").agg(F.min("label").alias("low"), F.max("label").alias("high")).where("low < high").select("key", "low"), "split")
            if not split.limit(1).count():  # every bucket lies in one cluster, so nothing is left to compare
                return labels
            rest = near(named, split, "key")
            if step == HEADS:
                rest = rest.select("key", "rid", "label", (F.col("label") == F.col("low")).cast("int").alias("main"))
                full = near(_in_blocks(stored(rest, "rest"), "key", ESTIMATED).drop("main"), signs, "rid").repartition("key", "b1", "b2").sortWithinPartitions("key", "b1", "b2")
                found = full.select("key", "b1", "b2", "own", "rid", "label", "n_shingles", "regs").mapInArrow(_block_estimates, "u long, v long")
                return components(stored(found if edges is None else edges.unionByName(found), "plausible"))
            elif step == 1:
                heads = rest.where("label <> low").groupBy("rid").agg(F.min("head").alias("a"), F.max("head").alias("b"))
                pairs = heads.select(F.explode(F.array("a", "b")).alias("u"), F.col("rid").alias("v")).where("u <> v")
            else:
                # one more head from the bucket's first cluster and one from outside it
                rest = stored(rest.select("key", "rid", (F.col("label") != F.col("low")).alias("open"), F.xxhash64("rid", F.lit(step)).alias("_h")), "rest")
                chosen = stored(rest.groupBy("key", "open").agg(F.min_by("rid", "_h").alias("head")).select("key", "head"), "chosen")
                pairs = near(rest.where("open"), chosen, "key").where("rid <> head").select(F.col("head").alias("u"), F.col("rid").alias("v"))
        pairs = stored(pairs.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct(), "pairs")
        if not pairs.limit(1).count():
            if labels is None:
                return None
            continue
        found = _plausible(pairs, signs)
        edges = stored(found if edges is None else edges.unionByName(found), "plausible")
        labels = components(edges)
    return labels


def _in_blocks(rows: DataFrame, group: str, block: int) -> DataFrame:
    """Deal the rows (group, rid, main) to pairs of blocks of their group: adds b1, b2 and the row's own.

    Open rows (main = 0) meet all rows of the group, the others meet the open ones only.
    """
    counts = rows.groupBy(group).agg((F.count("*") - F.sum("main")).alias("_o"), F.sum("main").alias("_m"))
    counts = counts.where("_o > 0").select(group, F.ceil(F.col("_o") / block).cast("int").alias("_o"), F.ceil(F.col("_m") / block).cast("int").alias("_m"))
    placed = near(rows, stored(counts, "block-counts"), group).withColumn("_h", F.shiftrightunsigned(F.xxhash64("rid"), 1))
    own = F.when(F.col("main") == 0, F.col("_h") % F.greatest("_o", F.lit(1))).otherwise(F.col("_o") + F.col("_h") % F.greatest("_m", F.lit(1))).cast("int")
    partners = F.sequence(F.lit(0), F.when(F.col("main") == 0, F.col("_o") + F.col("_m")).otherwise(F.col("_o")) - 1)
    return placed.withColumn("own", own).withColumn("_other", F.explode(partners)).withColumn("b1", F.least("own", "_other")).withColumn("b2", F.greatest("own", "_other")).drop("_o", "_m", "_h", "_other")


def _block_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[tuple, list[tuple]]]:
    """Rows sorted by (group, b1, b2) -> that key and its rows, without the key."""
    key, rows = None, []
    for batch in batches:
        for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if row[:3] != key:
                if len(rows) > 1:
                    yield key, rows
                key, rows = row[:3], []
            rows.append(row[3:])
    if len(rows) > 1:
        yield key, rows


def _edges(ids: list[int], linked: np.ndarray, columns: np.ndarray) -> Iterator[pa.RecordBatch]:
    edges = spanning_forest(linked)
    if edges:
        yield pa.RecordBatch.from_arrays([pa.array([ids[a] for a, _ in edges], pa.int64()), pa.array([ids[columns[b]] for _, b in edges], pa.int64())], names=["u", "v"])


def _block_estimates(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Plausible pairs of different clusters within a pair of blocks, as spanning forests."""
    for key, rows in _block_rows(batches):
        side, ids, label, n, regs = zip(*rows, strict=True)
        side, label, n = np.array(side), np.array(label), np.array(n, float)
        regs = np.frombuffer(b"".join(regs), np.uint16).reshape(len(rows), -1)
        a = np.flatnonzero(side == key[1])
        b = np.flatnonzero(side == key[2])
        linked = np.zeros((len(rows), len(b)), bool)
        p = PERCENT / 100
        for i in a.tolist():
            used = ((regs[b] != 0) | (regs[i] != 0)).sum(1)
            equal = ((regs[b] == regs[i]) & (regs[i] != 0)).sum(1) / np.maximum(used, 1)
            chance = 0.7213 / (1 << MANTISSA) * n[i] * n[b] / (n[i] + n[b]) ** 2
            likely = (equal - chance) / (1 - chance) >= p - 5 * np.sqrt(p * (1 - p) / np.maximum(used, 1))
            linked[i] = likely & (label[b] != label[i]) & (100 * np.minimum(n[i], n[b]) >= PERCENT * np.maximum(n[i], n[b]))
        yield from _edges(ids, linked, b)


def _link(docs: DataFrame, reps: DataFrame, members: DataFrame) -> DataFrame | None:
    """Components (node, label) of confirmed links; None without candidates."""
    clusters = _clusters(reps, members)
    if clusters is None:
        return None
    clusters = clusters.select(F.col("node").alias("rid"), "label")
    sets = stored(_sets(docs, clusters.select("rid")), "sets")
    sizes = stored(clusters.groupBy("label").agg(F.count("*").alias("n")), "sizes")
    placed = near(clusters, sizes, "label")
    large = placed.where(F.col("n") > LARGE)
    settled = None
    if large.limit(1).count():
        pairs = large.where("rid <> label").select(F.col("label").alias("u"), F.col("rid").alias("v"))
        settled = stored(_confirmed(pairs, sets), "settled")
        main = settled.select(F.col("v").alias("rid")).union(settled.select(F.col("u").alias("rid"))).distinct().withColumn("main", F.lit(1))
        placed = placed.join(main, "rid", "left").withColumn("main", F.coalesce("main", F.lit(0)))
    else:
        placed = placed.withColumn("main", F.lit(0))
    groups = placed.where(F.col("n") <= LARGE) if settled is not None else placed
    groups = groups.select(F.xxhash64("label").alias("group"), "rid", "main")
    if settled is not None:
        groups = groups.unionByName(_large_groups(stored(placed.where(F.col("n") > LARGE).select("rid", "label", "main"), "large"), members))
    dealt = _in_blocks(stored(groups, "groups"), "group", BLOCK)
    full = dealt.join(sets, "rid").repartition("group", "b1", "b2").sortWithinPartitions("group", "b1", "b2")
    links = full.select("group", "b1", "b2", "own", "rid", "shingles").mapInArrow(_block_links, "u long, v long")
    links = stored(links if settled is None else links.unionByName(settled), "links")
    return components(links)


def _large_groups(large: DataFrame, members: DataFrame) -> DataFrame:
    """(group, rid, main) of clusters whose pairs are verified: whole, or by their buckets if that sends fewer sets."""
    blocks = lambda c: F.ceil(F.col(c) / BLOCK)
    sent = F.col("o") * (blocks("o") + blocks("m")) + F.col("m") * blocks("o")
    sizes = [(F.count("*") - F.sum("main")).alias("o"), F.sum("main").alias("m")]
    whole = large.groupBy("label").agg(*sizes).select("label", sent.alias("whole"))
    # a pair at the threshold shares a bucket, so the cluster's part of every bucket holds all pairs that may link
    inside = stored(near(members.select("key", "rid"), large, "rid"), "inside")
    name = [F.bit_xor(F.xxhash64("rid")).alias("x"), F.sum(F.xxhash64("rid").cast("decimal(38,0)")).alias("y")]
    parts = inside.groupBy("label", "key").agg(*sizes, *name).where("o > 0 and o + m > 1")
    parts = stored(parts.groupBy("label", "x", "y", "o", "m").agg(F.min("key").alias("key")), "buckets")
    apart = parts.groupBy("label").agg(F.sum(sent).alias("apart"))
    chosen = stored(whole.join(apart, "label", "left").select("label", (F.coalesce("apart", F.lit(0)) < F.col("whole")).alias("by_bucket")), "chosen")
    marked = near(large, chosen, "label")
    kept = near(near(inside, chosen.where("by_bucket").select("label"), "label", "left_semi"), parts.select("label", "key"), ["label", "key"], "left_semi")
    return marked.where("not by_bucket").select(F.xxhash64("label").alias("group"), "rid", "main").unionByName(kept.select(F.xxhash64("label", "key").alias("group"), "rid", "main"))


def _shared(sets: list[np.ndarray]) -> np.ndarray:
    """Sizes of all pairwise intersections, by products of 0/1 matrices over chunks of the shingles."""
    lengths = np.array([len(x) for x in sets])
    row = np.repeat(np.arange(len(sets)), lengths)
    values, col = np.unique(np.concatenate(sets), return_inverse=True)
    order = np.argsort(col, kind="stable")
    row, col = row[order], col[order]
    both = np.zeros((len(sets), len(sets)), np.float64)
    step = 8192
    for lo in range(0, len(values), step):
        a, b = np.searchsorted(col, [lo, lo + step])
        part = np.zeros((len(sets), min(step, len(values) - lo)), np.float32)
        part[row[a:b], col[a:b] - lo] = 1
        both += part @ part.T
    return both.round().astype(np.int64)


def _block_links(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Links between the documents of a pair of blocks, as spanning forests."""
    for key, rows in _block_rows(batches):
        side, ids, data = zip(*rows, strict=True)
        sets, side = [np.frombuffer(x, np.uint64) for x in data], np.array(side)
        n, both = np.array([len(x) for x in sets]), _shared(sets)
        linked = 100 * both >= PERCENT * (n[:, None] + n[None, :] - both)
        linked &= (side == key[1])[:, None] & (side == key[2])[None, :]
        np.fill_diagonal(linked, False)
        yield from _edges(ids, linked, np.arange(len(rows)))


def keep_one(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that stay: the smallest id of each component; of equal rows, one."""
    verdict = stored(near_duplicates(docs).select("doc_id", "kept"), "verdict")
    repeated = stored(verdict.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").select(F.col("doc_id").alias("id")), "repeated")
    gone = stored(verdict.where("not kept").select(F.col("doc_id").alias("id")).distinct(), "gone")
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")
    named = docs.select(whole, F.col("doc_id").cast("long").alias("id"), F.col("text").cast("string").alias("text"))
    out = near(named, gone, "id", "left_anti")
    if repeated.limit(1).count():
        again = near(out, repeated, "id", "left_semi").dropDuplicates(["id", "text"])
        out = near(out, repeated, "id", "left_anti").unionByName(again)
    return out.select(*[F.col(f"row.`{c}`") for c in docs.columns])
