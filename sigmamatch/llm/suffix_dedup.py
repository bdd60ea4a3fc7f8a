"""Removal of repeated 50-byte strings, found by merging Burrows-Wheeler transforms of shards.

A byte goes if a 50-byte string that covers it also starts in a document with a smaller id.

1. Every 50-byte window has an anchor: its 16-byte string with the least hash (the leftmost one).
   Equal windows have equal anchors, so only windows whose anchor occurs in two documents can
   repeat.  Anchors travel packed in arrays, grouped by hash; an anchor that is common inside one
   map task is settled there and sends one entry, whatever its number.
2. The stretches of text under such anchors (up to 34 windows long) travel to the anchor's bucket.
   Equal stretches are collapsed before and after the exchange to the smallest id.
3. In a bucket, the distinct stretches that agree with another on one side of their anchor form
   shards.  Each shard's transform is built over symbols
   of two bytes, and the transforms are merged by iterative interleave refinement: from the order
   by h bytes, one stable pass over the merged transform gives the order by h + 2 bytes and shows
   where common prefixes end.  After 25 rounds the intervals without an end hold equal 50-byte
   strings; their smallest id stays.  No suffix of the union is ever sorted again.
4. A bucket of more than ``hot_bytes`` of stretches is never held: each of its stretches is cut into
   parts of 5 windows, then of 1, which share 46, then all 50 bytes, and goes on to a bucket by those
   bytes.  Equal parts are collapsed before each exchange, so that a string that every document holds
   sends one part a task.
5. Documents meet the byte ranges to remove, and the rest is hashed.

Defined results: null text counts as empty; a text of fewer than 50 bytes stays whole; rows with a
null id stay whole and make nothing go; an id names one text, rows that repeat it share its ranges;
strings repeated inside one document stay; an empty table gives an empty result; other columns are
not read.  Bucket numbers grow with the bytes of the table.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

LENGTH, GRAM = 50, 16
#: Text bytes for one bucket of anchors and for one home of documents; least number of either.
BUCKET_BYTES, HOME_BYTES, LEAST_BUCKETS = 2 << 20, 8 << 20, 256
#: Bytes of a task's text that are looked through at once; bytes of a shard.
CHUNK, SHARD = 4 << 20, 200_000
#: Bytes of stretches that a bucket may hold; windows of a part, by level, in a bucket that holds more.
HOT_BYTES, PARTS = 32 << 20, (5, 1)
_A, _B, _C = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93, 0xC2B2AE3D27D4EB4F))
_TIMES = np.random.RandomState(11).randint(0, 1 << 62, (2, 128)).astype(np.uint64) * np.uint64(2) + np.uint64(1)
ENTRY = (("hash", np.uint64), ("key", np.int64), ("at", np.int32), ("n", np.uint8), ("gram", np.uint8))
RANGE = (("key", np.int64), ("at", np.int32), ("n", np.int32))
STRETCH = ENTRY
#: A window holds its anchor and at least so many bytes on one side of it.
SIDE = (LENGTH - GRAM) // 2


def _scramble(h: np.ndarray) -> np.ndarray:
    h = h * _A
    h ^= h >> np.uint64(32)
    h *= _B
    h ^= h >> np.uint64(29)
    return h


def _steps(name: str, x: np.ndarray) -> np.ndarray:
    """Hashes come sorted, so their differences are short."""
    return np.diff(x, prepend=x.dtype.type(0)) if name == "hash" else x


def pack(cols: dict[str, np.ndarray], kinds) -> bytes:
    """Columns as byte planes, which compress well."""
    return b"".join(np.ascontiguousarray(_steps(c, cols[c].astype(t)), t).view(np.uint8).reshape(-1, np.dtype(t).itemsize).T.tobytes() for c, t in kinds)


def unpack(data: bytes, kinds) -> dict[str, np.ndarray]:
    width = sum(np.dtype(t).itemsize for _, t in kinds)
    n, at, out = len(data) // width, 0, {}
    for c, t in kinds:
        size = np.dtype(t).itemsize
        planes = np.frombuffer(data, np.uint8, n * size, at).reshape(size, n)
        out[c] = np.ascontiguousarray(planes.T).view(t).reshape(-1)
        if c == "hash":
            out[c] = np.cumsum(out[c], dtype=t)
        at += n * size
    return out


def _joined(parts: list[bytes], kinds, grow=None) -> dict[str, np.ndarray]:
    grow = grow or zstandard.ZstdDecompressor().decompress
    cols = [unpack(grow(p), kinds) for p in parts]
    return {c: np.concatenate([x[c] for x in cols]) if cols else np.empty(0, t) for c, t in kinds}


def anchors(texts: list[bytes]) -> dict[str, np.ndarray]:
    """hash, doc (number in the list), at (first window), n (windows), gram (where the anchor is after ``at``), in text order."""
    lengths = np.array([len(t) for t in texts], np.int64)
    ends = np.cumsum(lengths)
    begins, size = ends - lengths, int(ends[-1]) if len(ends) else 0
    if size < LENGTH:
        return {"hash": np.empty(0, np.uint64), "doc": np.empty(0, np.int64), "at": np.empty(0, np.int64), "n": np.empty(0, np.int64), "gram": np.empty(0, np.int64)}
    words = np.ndarray((size,), "<u8", b"".join(texts) + bytes(8), strides=(1,)).copy()
    grams = size - GRAM + 1
    h = _scramble(_scramble(words[:grams]) ^ words[8 : 8 + grams])
    bits = np.uint64(size.bit_length())
    low = ((h >> bits) << bits) | np.arange(grams, dtype=np.uint64)
    width, span = LENGTH - GRAM + 1, 1
    while span * 2 <= width:
        low = np.minimum(low[:-span], low[span:])
        span *= 2
    rest = width - span
    low = np.minimum(low[: len(low) - rest], low[rest:]) if rest else low
    inside = np.zeros(len(low), bool)
    for b, n in zip(begins[lengths >= LENGTH].tolist(), lengths[lengths >= LENGTH].tolist(), strict=True):
        inside[b : b + n - LENGTH + 1] = True
    starts = np.flatnonzero(inside)
    where = (low[starts] & ((np.uint64(1) << bits) - np.uint64(1))).astype(np.int64)
    first = np.flatnonzero(np.r_[True, (where[1:] != where[:-1]) | (starts[1:] != starts[:-1] + 1)]) if len(starts) else np.empty(0, np.int64)
    n = np.diff(np.r_[first, len(starts)])
    doc = np.searchsorted(ends, starts[first], "right")
    # 48 bits tell anchors apart well enough: a false match only sends a stretch too many
    return {"hash": h[where[first]] >> np.uint64(16), "doc": doc, "at": starts[first] - begins[doc], "n": n, "gram": where[first] - starts[first]}


def _chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, list[bytes]]]:
    keys, texts, size = [], [], 0
    for batch in batches:
        for key, text in zip(batch.column("doc_id").to_pylist(), batch.column("text"), strict=True):
            data = text.as_py()
            if data is None or len(data) < LENGTH:
                continue
            keys.append(key)
            texts.append(data)
            size += len(data)
            if size >= CHUNK:
                yield np.array(keys, np.int64), texts
                keys, texts, size = [], [], 0
    if texts:
        yield np.array(keys, np.int64), texts


def _dealt(cols: dict[str, np.ndarray], dest: np.ndarray, kinds) -> pa.RecordBatch:
    """Rows (dest, data): the columns split by destination."""
    order = np.argsort(dest, kind="stable")
    dest = dest[order]
    first = np.flatnonzero(np.r_[True, dest[1:] != dest[:-1]]) if len(dest) else np.empty(0, np.int64)
    cols = {c: x[order] for c, x in cols.items()}
    edges = np.append(first, len(dest))
    squeeze = zstandard.ZstdCompressor(level=3).compress
    data = [squeeze(pack({c: x[a:b] for c, x in cols.items()}, kinds)) for a, b in zip(edges[:-1], edges[1:], strict=True)]
    return pa.RecordBatch.from_arrays([pa.array(dest[first].astype(np.int64)), pa.array(data, pa.binary())], names=["dest", "data"])


def _home(keys: np.ndarray, buckets: int) -> np.ndarray:
    """The home of documents, from their ids; texts and what is found in them both ask here."""
    return (_scramble(keys.astype(np.int64).view(np.uint64)) >> np.uint64(1)).astype(np.int64) % buckets


def _route(hashes: np.ndarray, buckets: int) -> np.ndarray:
    return (hashes >> np.uint64(8)).astype(np.int64) % buckets


def _grouped(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[bytes]]]:
    """Rows sorted by dest -> (dest, data of all its rows)."""
    at, parts = None, []
    for batch in batches:
        for dest, data in zip(batch.column("dest").to_pylist(), batch.column("data").to_pylist(), strict=True):
            if dest != at:
                if parts:
                    yield at, parts
                at, parts = dest, []
            parts.append(data)
    if parts:
        yield at, parts


def _repeated_anchors(texts: DataFrame, buckets: int, homes: int) -> DataFrame:
    """Rows (dest, data) of ENTRY, dest being the home of the document: anchors that occur in two documents."""

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for keys, chunk in _chunks(batches):
            a = anchors(chunk)
            order = np.argsort(a["hash"], kind="stable")
            cols = {c: a[c][order] for c in ("hash", "at", "n", "gram")} | {"key": keys[a["doc"][order]]}
            if not len(order):
                continue
            first = np.flatnonzero(np.r_[True, cols["hash"][1:] != cols["hash"][:-1]])
            many = np.minimum.reduceat(cols["key"], first) < np.maximum.reduceat(cols["key"], first)
            each = np.repeat(many, np.diff(np.r_[first, len(order)]))
            # settled here: these only pass through, under negative numbers
            own = {c: x[each] for c, x in cols.items()}
            yield _dealt(own, -1 - _home(own["key"], homes), ENTRY)
            flag = np.zeros(len(order), bool)
            flag[first[many]] = True
            cols["n"] = np.where(flag, 0, cols["n"])  # n = 0: the anchor is common in this task
            cols = {c: x[~each | flag] for c, x in cols.items()}
            yield _dealt(cols, _route(cols["hash"], buckets), ENTRY)

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for dest, parts in _grouped(batches):
            if dest < 0:
                yield pa.RecordBatch.from_arrays([pa.array([-1 - dest] * len(parts), pa.int64()), pa.array(parts, pa.binary())], names=["dest", "data"])
                continue
            cols = _joined(parts, ENTRY)
            order = np.argsort(cols["hash"], kind="stable")
            cols = {c: x[order] for c, x in cols.items()}
            first = np.flatnonzero(np.r_[True, cols["hash"][1:] != cols["hash"][:-1]])
            many = (np.minimum.reduceat(cols["key"], first) < np.maximum.reduceat(cols["key"], first)) | (np.minimum.reduceat(cols["n"], first) == 0)
            take = np.repeat(many, np.diff(np.r_[first, len(order)])) & (cols["n"] > 0)
            if take.any():
                cols = {c: x[take] for c, x in cols.items()}
                yield _dealt(cols, _home(cols["key"], homes), ENTRY)

    schema = "dest long, data binary"
    return texts.mapInArrow(look, schema).repartition("dest").sortWithinPartitions("dest").mapInArrow(meet, schema)


def _stretch_bytes(flat: np.ndarray, begin: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of stretches [begin, begin + n) of ``flat``, one after another, and where each begins."""
    ends = np.cumsum(n)
    at = np.arange(int(ends[-1]) if len(ends) else 0) + np.repeat(begin - (ends - n), n)
    return flat[at], ends - n


def _collapse(flat: np.ndarray, begin: np.ndarray, n: np.ndarray, key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(group of each stretch, number of the stretch with the least key in each group)."""
    place = np.arange(len(flat)) - np.repeat(begin, n)
    value = flat.astype(np.uint64) + np.uint64(1)
    digest = [np.add.reduceat(value * t[place], begin) ^ n.astype(np.uint64) for t in _TIMES]
    order = np.lexsort((key, digest[1], digest[0]))
    new = np.r_[True, (digest[0][order][1:] != digest[0][order][:-1]) | (digest[1][order][1:] != digest[1][order][:-1])]
    group = np.empty(len(n), np.int64)
    group[order] = np.cumsum(new) - 1
    return group, order[new]


def shard_transform(flat: np.ndarray, begin: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Transform of a shard over two-byte symbols: (symbol before, string, offset) by sorted suffix.

    Each string is read at even and at odd offsets, so it has two ends; 0 stands before a beginning.
    """
    width = int(n.max())
    grid = np.zeros((len(n), 2 * width + 4), np.uint8)
    row = np.repeat(np.arange(len(n)), n)
    grid[row, np.arange(len(flat)) - np.repeat(begin, n)] = flat + 1  # no byte of UTF-8 is above 0xF4
    string = np.repeat(np.arange(len(n)), n + 2)
    offset = np.arange(len(string)) - np.repeat(np.cumsum(n + 2) - (n + 2), n + 2)
    tails = np.lib.stride_tricks.sliding_window_view(grid, width + 2, axis=1)[string, offset]
    order = np.argsort(np.ascontiguousarray(tails).view(f"S{width + 2}").reshape(-1), kind="stable")
    string, offset = string[order], offset[order]
    back = np.maximum(offset - 2, 0)
    before = grid[string, back].astype(np.uint16) * 256 + grid[string, back + 1]
    return np.where(offset < 2, 0, before).astype(np.uint16), string, offset


def interleave(transforms: list[np.ndarray], ends: list[int], rounds: int) -> tuple[np.ndarray, np.ndarray]:
    """Merge transforms: (place in the merged order, interval) for each suffix of the shards in turn.

    ends: how many suffixes of each shard are empty.  Suffixes share an interval if they agree on
    ``rounds`` symbols.
    """
    symbols = np.concatenate(transforms)
    kind = np.uint8 if len(transforms) < 256 else np.uint16
    shard = np.repeat(np.arange(len(transforms)), [len(t) for t in transforms]).astype(kind)
    empty = np.repeat(np.arange(len(transforms)), ends).astype(kind)
    interval = np.zeros(len(symbols), np.int32)
    merged = np.empty_like(symbols)
    for _ in range(rounds):
        merged[np.argsort(shard, kind="stable")] = symbols
        order = np.argsort(merged, kind="stable")
        shard, before, at = shard[order], merged[order], interval[order]
        shard[: len(empty)] = empty  # beginnings lead to the ends, which have an order of their own
        at[: len(empty)] = 0
        interval = np.zeros(len(symbols), np.int32)
        np.cumsum((before[1:] != before[:-1]) | (at[1:] != at[:-1]), out=interval[1:])
    place = np.argsort(shard, kind="stable")
    return place, interval[place]


def _may_share(flat: np.ndarray, begin: np.ndarray, n: np.ndarray, anchor: np.ndarray, gram: np.ndarray) -> np.ndarray:
    """Which stretches agree with another one under the same anchor on the bytes at one side of it."""
    out = np.zeros(len(n), bool)
    for start, there in ((begin + gram - SIDE, gram >= SIDE), (begin + gram + GRAM, gram + GRAM + SIDE <= n)):
        index = np.flatnonzero(there)
        if len(index):
            side = flat[start[index][:, None] + np.arange(SIDE)].astype(np.uint64) + np.uint64(1)
            name = _scramble((side * _TIMES[0][:SIDE]).sum(1) ^ _scramble(anchor[index]))
            _, which, times = np.unique(name, return_inverse=True, return_counts=True)
            out[index] |= times[which] > 1
    return out


def repeats_in_bucket(flat: np.ndarray, anchor: np.ndarray, key: np.ndarray, at: np.ndarray, windows: np.ndarray, gram: np.ndarray) -> dict[str, np.ndarray]:
    """Ranges of bytes to remove (key, at, n) among stretches of one bucket."""
    n = windows.astype(np.int64) + LENGTH - 1
    begin = np.cumsum(n) - n
    group, head = _collapse(flat, begin, n, key)
    least = key[head]
    later = key > least[group]  # the whole stretch occurs in an earlier document
    out = {"key": [key[later]], "at": [at[later]], "n": [n[later]]}
    # a string can only be shared by different stretches under one anchor
    shared = _may_share(flat, begin[head], n[head], anchor[head], gram.astype(np.int64)[head])
    number = np.flatnonzero(shared)  # of the groups that go on
    head, least_ = head[shared], least[shared]
    if len(head) > 1:
        own, own_begin = _stretch_bytes(flat, begin[head], n[head])
        size, cuts, total = n[head], [0], 0
        for i, x in enumerate(size.tolist()):
            total += x
            if total >= SHARD:
                cuts.append(i + 1)
                total = 0
        if len(cuts) == 1 and len(head) > 1:
            cuts.append(len(head) // 2)
        if cuts[-1] != len(head):
            cuts.append(len(head))
        parts = []
        for a, b in zip(cuts, cuts[1:], strict=False):
            lo, hi = own_begin[a], own_begin[b - 1] + size[b - 1]
            parts.append((a, *shard_transform(own[lo:hi], own_begin[a:b] - lo, size[a:b])))
        place, interval = interleave([p[1] for p in parts], [2 * (b - a) for a, b in zip(cuts, cuts[1:], strict=False)], LENGTH // 2)
        string = np.concatenate([p[2] + p[0] for p in parts])
        offset = np.concatenate([p[3] for p in parts])
        window = offset < windows.astype(np.int64)[head][string]
        string, offset, interval = string[window], offset[window], interval[window]
        first = np.full(int(interval.max()) + 1, np.iinfo(np.int64).max)
        np.minimum.at(first, interval, least_[string])
        gone = least_[string] > first[interval]
        string, offset = string[gone], offset[gone]
        order = np.lexsort((offset, string))
        string, offset = string[order], offset[order]
        if len(string):
            new = np.flatnonzero(np.r_[True, (string[1:] != string[:-1]) | (offset[1:] != offset[:-1] + 1)])
            run, run_at, run_n = string[new], offset[new], np.diff(np.r_[new, len(string)]) + LENGTH - 1
            # the same for every place of the head's document that holds the stretch
            same = np.flatnonzero(~later)
            same = same[np.argsort(group[same], kind="stable")]
            lo, hi = np.searchsorted(group[same], number[run], "left"), np.searchsorted(group[same], number[run], "right")
            times = hi - lo
            member = same[np.arange(int(times.sum())) + np.repeat(lo - (np.cumsum(times) - times), times)]
            out["key"].append(key[member])
            out["at"].append(at[member] + np.repeat(run_at, times))
            out["n"].append(np.repeat(run_n, times))
    return {c: np.concatenate(x) for c, x in out.items()}


def _sent(cols: dict[str, np.ndarray], data: np.ndarray, begin: np.ndarray, n: np.ndarray, buckets: int, homes: int) -> pa.Table:
    """Rows (dest, data): stretches by bucket, without those that an earlier document here holds too; their ranges go under negative homes."""
    group, head = _collapse(data, begin, n, cols["key"])
    later = cols["key"] > cols["key"][head][group]
    ranges = {"key": cols["key"][later], "at": cols["at"][later], "n": n[later]}
    stay = np.flatnonzero(~later)
    dest = _route(cols["hash"][stay], buckets)
    stay = stay[np.argsort(dest, kind="stable")]
    dest = np.sort(dest, kind="stable")
    first = np.flatnonzero(np.r_[True, dest[1:] != dest[:-1]])
    rows, to, squeeze = [], [], zstandard.ZstdCompressor(level=3).compress
    edges = np.append(first, len(dest))
    for a, b in zip(edges[:-1], edges[1:], strict=True):
        own = stay[a:b]
        head_ = squeeze(pack({c: x[own] for c, x in cols.items()}, STRETCH))
        rows.append(len(head_).to_bytes(4, "little") + head_ + squeeze(_stretch_bytes(data, begin[own], n[own])[0].tobytes()))
        to.append(int(dest[a]))
    batches = [pa.RecordBatch.from_arrays([pa.array(to, pa.int64()), pa.array(rows, pa.binary())], names=["dest", "data"])]
    if later.any():
        batches.append(_dealt(ranges, -1 - _home(ranges["key"], homes), RANGE))
    return pa.Table.from_batches(batches)


def _received(parts: list[bytes]) -> tuple[dict[str, np.ndarray], np.ndarray]:
    """Rows of a bucket -> columns of the stretches, and their bytes one after another."""
    grow = zstandard.ZstdDecompressor().decompress
    sizes = [int.from_bytes(p[:4], "little") for p in parts]
    cols = _joined([p[4 : 4 + x] for p, x in zip(parts, sizes, strict=True)], STRETCH)
    return cols, np.frombuffer(b"".join(grow(p[4 + x :]) for p, x in zip(parts, sizes, strict=True)), np.uint8)


def _stretches(buckets: int, homes: int):
    def cut(docs: pa.Table, entries: pa.Table) -> pa.Table:
        """The documents and the repeated anchors of one home -> stretches by anchor bucket."""
        grow = zstandard.ZstdDecompressor().decompress
        texts = {k: grow(t) for k, t in zip(docs.column("doc_id").to_pylist(), docs.column("text").to_pylist(), strict=True) if t is not None and k is not None}
        cols = _joined(entries.column("data").to_pylist(), ENTRY)
        if not texts or not len(cols["key"]):
            return pa.schema([("dest", pa.int64()), ("data", pa.binary())]).empty_table()
        keys = np.array(sorted(texts), np.int64)
        flat = np.frombuffer(b"".join(texts[k] for k in keys.tolist()), np.uint8)
        begins = np.cumsum([0] + [len(texts[k]) for k in keys.tolist()])[:-1]
        n = cols["n"].astype(np.int64) + LENGTH - 1
        data, begin = _stretch_bytes(flat, begins[np.searchsorted(keys, cols["key"])] + cols["at"], n)
        return _sent(cols, data, begin, n, buckets, homes)

    return cut


def cut_parts(cols: dict[str, np.ndarray], flat: np.ndarray, width: int) -> tuple[dict[str, np.ndarray], np.ndarray, np.ndarray]:
    """Stretches cut into parts of at most ``width`` windows, with where each begins and how long it is.

    Windows part by how many bytes they hold before the anchor, so equal windows come in like parts;
    the new name is taken from the bytes that all windows of such a part hold.
    """
    n = cols["n"].astype(np.int64)
    begin = np.cumsum(n + LENGTH - 1) - (n + LENGTH - 1)
    gram, out = cols["gram"].astype(np.int64), []
    for low in range(0, LENGTH - GRAM + 1, width):
        high = min(low + width - 1, LENGTH - GRAM)
        most, least = np.minimum(gram, high), np.maximum(gram - n + 1, low)
        own = np.flatnonzero(most >= least)
        skip = (gram - most)[own]
        common = flat[(begin[own] + gram[own] - low)[:, None] + np.arange(LENGTH - high + low)].astype(np.uint64) + np.uint64(1)
        name = _scramble((common * _TIMES[0][: common.shape[1]]).sum(1) ^ _scramble(cols["hash"][own] + np.uint64(low))) >> np.uint64(16)
        out.append({"hash": name, "key": cols["key"][own], "at": cols["at"][own] + skip, "n": (most - least)[own] + 1, "gram": most[own], "begin": begin[own] + skip})
    made = {c: np.concatenate([x[c] for x in out]) for c in out[0]}
    at = made.pop("begin")
    return made, at, made["n"] + LENGTH - 1


def _merge(buckets: int, homes: int, hot: int, width: int | None):
    """Settle buckets; one of over ``hot`` bytes goes on in parts of ``width`` windows (None: is settled as it is)."""

    def settled(rows: list[bytes]) -> Iterator[pa.RecordBatch]:
        cols, flat = _received(rows)
        gone = repeats_in_bucket(flat, cols["hash"], cols["key"], cols["at"].astype(np.int64), cols["n"], cols["gram"])
        if len(gone["key"]):
            home = _home(gone["key"], homes)
            yield _dealt(gone, home if width is None else -1 - home, RANGE)

    def finer(rows: list[bytes]) -> Iterator[pa.RecordBatch]:
        for row in rows:
            cols, flat = _received([row])
            made, begin, n = cut_parts(cols, flat, width)
            data, begin = _stretch_bytes(flat, begin, n)
            yield from _sent(made, data, begin, n, buckets, homes).to_batches()

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, rows, size, over = None, [], 0, False

        def done() -> Iterator[pa.RecordBatch]:
            if rows and at < 0:
                home = -1 - at if width is None else at
                yield pa.RecordBatch.from_arrays([pa.array([home] * len(rows), pa.int64()), pa.array(rows, pa.binary())], names=["dest", "data"])
            elif rows:
                yield from finer(rows) if over else settled(rows)

        for batch in batches:
            for dest, data in zip(batch.column("dest").to_pylist(), batch.column("data").to_pylist(), strict=True):
                if dest != at:
                    yield from done()
                    at, rows, size, over = dest, [], 0, False
                rows.append(data)
                if dest >= 0 and width is not None:
                    size += zstandard.frame_content_size(data[4 + int.from_bytes(data[:4], "little") :])
                    if over or size > hot:
                        over = True
                        yield from finer(rows)
                        rows = []
        yield from done()

    return merge


def _cleaned(docs: pa.Table, ranges: pa.Table) -> pa.Table:
    cols = _joined(ranges.column("data").to_pylist(), RANGE)
    order = np.lexsort((cols["at"], cols["key"]))
    key, at, end = cols["key"][order], cols["at"][order].astype(np.int64), (cols["at"].astype(np.int64) + cols["n"])[order]
    rows, grow = [], zstandard.ZstdDecompressor().decompress
    for doc_id, text in zip(docs.column("doc_id").to_pylist(), docs.column("text").to_pylist(), strict=True):
        data = grow(text) if text is not None else b""
        lo, hi = (np.searchsorted(key, doc_id, "left"), np.searchsorted(key, doc_id, "right")) if doc_id is not None else (0, 0)
        kept, removed, spans, last = [], 0, 0, 0
        if hi > lo:
            a, reach = at[lo:hi], np.maximum.accumulate(end[lo:hi])
            new = np.flatnonzero(np.r_[True, a[1:] > reach[:-1]])
            for x, y in zip(a[new].tolist(), reach[np.r_[new[1:] - 1, len(a) - 1]].tolist(), strict=True):
                x, y = min(x, len(data)), min(y, len(data))
                kept.append(data[last:x])
                removed, spans, last = removed + y - x, spans + (y > x), y
        kept.append(data[last:])
        rows.append((doc_id, len(data), removed, spans, hashlib.sha256(b"".join(kept)).hexdigest()))
    kinds = [pa.int64()] * 4 + [pa.string()]
    return pa.table([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])


def _squeezed(homes: int):
    def squeeze(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack_, nth = zstandard.ZstdCompressor(level=3).compress, 0
        for batch in batches:
            texts = [None if t is None else pack_(t) for t in batch.column(1).to_pylist()]
            ids = batch.column(0).to_pylist()
            # rows without an id meet nothing, so any home does: they are dealt in turn
            dest = _home(np.array([nth + i if k is None else k for i, k in enumerate(ids)], np.int64), homes)
            nth += len(ids)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.binary()), pa.array(dest, pa.int64())], names=["doc_id", "text", "dest"])

    return squeeze


def remove_repeats(docs: DataFrame, hot_bytes: int = HOT_BYTES) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256), one row per document."""
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.encode(F.col("text").cast("string"), "UTF-8").alias("text"))
    total = texts.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = max(LEAST_BUCKETS, -(-total // BUCKET_BYTES))
    homes = max(LEAST_BUCKETS, -(-total // HOME_BYTES))
    entries = _repeated_anchors(texts.where("doc_id is not null"), buckets, homes)
    # one plan, so that both meetings of the documents read one exchange of the compressed texts
    homed = texts.mapInArrow(_squeezed(homes), "doc_id long, text binary, dest long")
    found = homed.groupBy("dest").cogroup(entries.groupBy("dest")).applyInArrow(_stretches(buckets, homes), "dest long, data binary")
    ranges = found
    for width in (*PARTS, None):
        ranges = ranges.repartition("dest").sortWithinPartitions("dest").mapInArrow(_merge(buckets, homes, hot_bytes, width), "dest long, data binary")
    return homed.groupBy("dest").cogroup(ranges.groupBy("dest")).applyInArrow(_cleaned, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")
