"""Removal of repeated passages: every byte inside a 400-byte string that starts anywhere else as well.

1. Exact copies of a text fall into one class; a class of two or more is covered whole.
2. Each string of ``LENGTH`` bytes is known by the least of its ``GRAM``-byte strings under a hash.  Equal strings have the
   same one, so only strings whose least gram is that of two places or more can repeat.  The others leave here, without loss.
3. The remaining stretches are laid out so that texts with a common anchor lie together, and are cut into shards of
   bounded size.  Each shard gets its suffix array by Larsson-Sadakane refinement (groups split by the rank of the suffix
   h further on, h doubling, only unsorted groups touched) and Kasai's common prefixes, walked in many lanes at once.
4. Each shard hands out one sorted 64-bit fingerprint per distinct string, in runs by their leading bits.  Runs are merged
   in levels, by ``RADIX`` bits a level at most: a shard, and a merged run, gives at most 2**RADIX rows, so the rows grow
   with the shards and not with their square.  The last level finds the fingerprints of two shards or more; each shard looks
   its own strings up among those by binary search.  (Suffixes of different shards meet as fingerprints, not as bytes.)
5. The covered bytes of a text are the union of its repeated strings.

Edge cases: null texts are empty; texts under ``LENGTH`` bytes lose nothing; overlapping occurrences inside one text
count; repeated rows are copies; very long stretches are cut with an overlap of LENGTH - 1, so no string is lost; an
empty table gives an empty table.  Cutting bytes may split a character: as text, the halves are dropped.  Fingerprints
have 64 bits; two different strings share one with a chance of about n**2 / 2**65.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treecorr.llm.common import materialize
from treecorr.llm.rolling import gram_hash, prefix_sums, sliding_min, span_hash

LENGTH, GRAM = 400, 240
BLOCK, SHARD_BYTES, RANGE_BYTES = 1 << 20, 1 << 20, 8 << 20
#: Most leading bits by which one level of the merge deals out its runs: runs of 8 KB from a full shard, two levels up to a TB.
RADIX = 10
BROADCAST_BYTES = 32 << 20
_KEYS = ["_sd_1", "_sd_2"]


def window_minima(a: np.ndarray, length: int, gram: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """Block by block: first start, gram hashes, and the least gram hash of each ``length``-byte string that starts there."""
    w = length - gram + 1
    for s in range(0, len(a) - length + 1, BLOCK):
        h = gram_hash(a[s : s + BLOCK + length - 1], gram)
        yield s, h, sliding_min(h, w)


def anchors(a: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions and hashes of all grams that are least in some ``length``-byte string, ties included."""
    w = length - gram + 1
    places, values = [np.empty(0, np.int64)], [np.empty(0, np.uint64)]
    for s, h, least in window_minima(a, length, gram):
        edge = np.zeros(w - 1, np.uint64)
        top = ~sliding_min(~np.concatenate((edge, least, edge)), w)  # the largest minimum among the windows that hold a gram
        at = np.flatnonzero(top == h)
        places.append(at + s)
        values.append(h[at])
    p, first = np.unique(np.concatenate(places), return_index=True)
    return p, np.concatenate(values)[first]


def suffix_array(a: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Suffixes of ``a`` ordered by at least ``depth`` bytes, and the group number of each suffix (equal: same prefix)."""
    n = len(a)
    padded = np.concatenate((a.astype(np.uint64), np.zeros(8, np.uint64)))
    key = np.zeros(n, np.uint64)
    for j in range(8):
        key = (key << np.uint64(8)) | padded[j : j + n]
    sa = np.argsort(key)
    sorted_ = key[sa]
    head = np.flatnonzero(np.concatenate(([True], sorted_[1:] != sorted_[:-1])))
    size = np.diff(np.append(head, n))
    rank = np.empty(n + 1, np.int64)
    rank[sa] = np.repeat(head, size)
    rank[n] = -1
    todo = np.flatnonzero(np.repeat(size, size) > 1)
    h = 8
    while h < depth and len(todo):
        s = sa[todo]
        key = (rank[s] << 32) | (rank[np.minimum(s + h, n)] + 1)
        order = np.argsort(key)
        s, key = s[order], key[order]
        sa[todo] = s
        new = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
        size = np.diff(np.append(new, len(s)))
        rank[s] = np.repeat(todo[new], size)
        todo = todo[np.repeat(size, size) > 1]
        h *= 2
    return sa, rank[:n]


def common_prefixes(a: np.ndarray, sa: np.ndarray, rank: np.ndarray, cap: int, lanes: int = 8192) -> np.ndarray:
    """Length, up to ``cap``, of what each suffix shares with the one before it in the array.

    Kasai's rule (a suffix shares at most one byte less than the suffix one further left) runs in lanes of neighbouring
    positions.  Suffixes of one group share ``cap`` and teach their neighbours nothing, as their order is open.
    """
    n = len(a)
    before = np.full(n, -1, np.int64)
    before[sa[1:]] = sa[:-1]
    tied = np.zeros(n, bool)
    tied[sa[1:]] = rank[sa[1:]] == rank[sa[:-1]]
    out = np.where(tied, cap, 0).astype(np.int32)
    wide = np.concatenate((a.astype(np.int16), np.full(cap + 1, -1, np.int16)))
    step = max(1, -(-n // lanes))
    p = np.arange(0, n, step)
    end = np.minimum(p + step, n)
    seen = np.zeros(len(p), np.int64)
    skip = np.append(np.where(tied, 0, np.arange(n)), n)  # next place that needs a walk
    skip = np.minimum.accumulate(np.where(np.append(tied, False), n, skip)[::-1])[::-1]
    p = skip[p]
    live = p < end
    p, end, seen = p[live], end[live], seen[live]
    while len(p):
        j = before[p]
        more = (j >= 0) & (seen < cap)
        more &= wide[p + seen] == wide[np.maximum(j, 0) + seen]
        seen += more
        stop = ~more
        if stop.any():
            at = p[stop]
            out[at] = seen[stop]
            nxt = skip[at + 1]
            seen[stop] = np.where(nxt == at + 1, np.maximum(seen[stop] - 1, 0), 0)
            p[stop] = nxt
            live = p < end
            if not live.all():
                p, end, seen = p[live], end[live], seen[live]
    return out


def shard_repeats(a: np.ndarray, room: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """(repeated inside the shard, first of its kind) for each position; room: bytes to the end of its stretch."""
    if not len(a):
        return np.zeros(0, bool), np.zeros(0, bool)
    sa, rank = suffix_array(a, length)
    same = common_prefixes(a, sa, rank, length) >= length
    repeated = same.copy()
    ordered = same[sa]
    repeated[sa[:-1]] |= ordered[1:]
    return repeated & (room >= length), ~same & (room >= length)


def _key(text: Column) -> list[Column]:
    whole = F.coalesce(text, F.lit(""))
    return [F.xxhash64(whole).alias("_sd_1"), F.xxhash64(F.lit(7), whole).alias("_sd_2")]


def _narrow(left: DataFrame, other: DataFrame, on: list[str], how: str, array: str, item_bytes: int) -> DataFrame:
    """Joins a stored table, broadcast if its rows and their arrays have been measured to fit, else by a shuffle."""
    held = other.agg(F.sum(96 + item_bytes * F.size(array))).first()[0] or 0
    return left.join(F.broadcast(other) if held <= BROADCAST_BYTES else other, on, how)


def _small(other: DataFrame, row_bytes: int) -> DataFrame:
    """A stored table, to be broadcast if its rows have been counted to fit: one text may be that of a third of all rows."""
    return F.broadcast(other) if other.count() * row_bytes <= BROADCAST_BYTES else other


def _layout(starts: list[int], parts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """The shard's bytes, each stretch closed by a byte that UTF-8 lacks, and the room from each position."""
    a = np.frombuffer(b"\xff".join(parts) + b"\xff", np.uint8)
    sizes = np.array([len(p) + 1 for p in parts])
    ends = np.repeat(np.cumsum(sizes) - 1, sizes)
    return a, ends - np.arange(len(a))


def _find_anchors(length: int, gram: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            values, digests = [], []
            for t in b.column(b.num_columns - 1):
                data = (t.as_py() or "").encode()
                values.append(anchors(np.frombuffer(data, np.uint8), length, gram)[1].view("i8"))
                digests.append(hashlib.sha256(data).hexdigest())
            offsets = pa.array(np.cumsum([0, *map(len, values)]), pa.int32())
            grams = pa.ListArray.from_arrays(offsets, pa.array(np.concatenate([*values, np.empty(0, "i8")])))
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array(digests, pa.string()), grams], names=[*b.schema.names[:-1], "_sd_sha", "_sd_gram"])

    return run


def _cut_stretches(length: int, gram: int):
    """(key, grams of two places or more, text) to the stretches of strings that such a gram leads."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            k1, k2, first, begins, parts = [], [], [], [], []
            for x1, x2, near, marked, text in zip(*(b.column(c).to_pylist() for c in range(5)), strict=True):
                data, known = (text or "").encode(), np.sort(np.array(marked, np.int64).view(np.uint64))
                for s, _, least in window_minima(np.frombuffer(data, np.uint8), length, gram):
                    turn = np.flatnonzero(np.concatenate(([True], least[1:] != least[:-1])))
                    hit = known[np.minimum(np.searchsorted(known, least[turn]), len(known) - 1)] == least[turn]
                    on = np.concatenate(([False], np.repeat(hit, np.diff(np.append(turn, len(least)))), [False]))
                    edge = np.flatnonzero(on[1:] != on[:-1])
                    for lo, hi in zip(edge[::2].tolist(), edge[1::2].tolist(), strict=True):
                        k1.append(x1), k2.append(x2), first.append(near), begins.append(s + lo)
                        parts.append(data[s + lo : s + hi + length - 1])
            yield pa.RecordBatch.from_arrays([pa.array(k1, pa.int64()), pa.array(k2, pa.int64()), pa.array(first, pa.int64()), pa.array(begins, pa.int64()), pa.array(parts, pa.binary())], names=[*_KEYS, "near", "begin", "part"])

    return run


def _pack_shards(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    number, held, size = TaskContext.get().partitionId() << 32, [], 0

    def row() -> pa.RecordBatch:
        k1, k2, s, p = zip(*held, strict=True)
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.binary())
        return pa.RecordBatch.from_arrays([pa.array([number], pa.int64()), *[pa.array([list(x)], pa.list_(t)) for x, t in zip((k1, k2, s, p), kinds, strict=True)]], names=["shard", "k1", "k2", "begins", "parts"])

    for b in batches:
        for r in zip(*(b.column(c).to_pylist() for c in range(4)), strict=True):
            if held and size + len(r[3]) > SHARD_BYTES:
                yield row()
                number, held, size = number + 1, [], 0
            held.append(r)
            size += len(r[3]) + 1
    if held:
        yield row()


def merge_levels(total: int) -> list[int]:
    """Leading bits that each level of the merge adds, so that the last level's runs hold about ``RANGE_BYTES``."""
    bits = max(1, int(8 * total // RANGE_BYTES).bit_length())
    levels = -(-bits // RADIX)
    return [bits // levels + (k < bits % levels) for k in range(levels)]


def _cut_run(prints: np.ndarray, prefix: int, bits: int, width: int) -> list[tuple[int, slice]]:
    """The filled runs of sorted fingerprints that share ``prefix`` in ``bits`` leading bits, by ``width`` bits more."""
    names = [prefix << width | k for k in range(1 << width)]
    cuts = [0, *np.searchsorted(prints, np.array([n << (64 - bits - width) for n in names[1:]], np.uint64)).tolist(), len(prints)]
    return [(n, slice(lo, hi)) for n, lo, hi in zip(names, cuts, cuts[1:], strict=False) if hi > lo]


def _sort_shards(length: int, width: int):
    """A shard to the bits of its repeated positions (prefix -1) and its sorted fingerprints by their leading bits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in range(b.num_rows):
                a, room = _layout(b.column(1)[r].as_py(), b.column(2)[r].as_py())
                repeated, first = shard_repeats(a, room, length)
                at = np.flatnonzero(first)
                prints = np.sort(span_hash(prefix_sums(a), at, at + length))
                runs = [(-1, np.packbits(repeated).tobytes()), *[(n, prints[own].astype("<u8").tobytes()) for n, own in _cut_run(prints, 0, 0, width)]]
                yield pa.RecordBatch.from_arrays([pa.array([b.column(0)[r].as_py()] * len(runs), pa.int64()), pa.array([n for n, _ in runs], pa.int64()), pa.array([x for _, x in runs], pa.binary())], names=["shard", "prefix", "data"])

    return run


def _merged(rows: pd.DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(sorted fingerprints, number of the shard of each, shard ids) of several runs."""
    runs = [np.frombuffer(x, "<u8") for x in rows["data"]]
    ids, number = np.unique(np.concatenate([np.asarray(x, np.int64) for x in rows["shards"]]), return_inverse=True)
    base = np.cumsum([0, *[len(x) for x in rows["shards"]]])
    own = [number[b + np.frombuffer(o, "<u4")] if o else np.full(len(x), number[b]) for b, o, x in zip(base, rows["owner"], runs, strict=False)]
    prints, of = np.concatenate(runs), np.concatenate(own)
    order = np.argsort(prints, kind="stable")
    return prints[order], of[order].astype("<u4"), ids


def _merge_runs(bits: int, width: int):
    """Runs of one unit and prefix to longer runs by ``width`` bits more."""

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        prints, of, ids = _merged(rows)
        out = [(rows["unit"].iloc[0], n, ids, of[own].tobytes(), prints[own].tobytes()) for n, own in _cut_run(prints, int(rows["prefix"].iloc[0]), bits, width)]
        return pd.DataFrame(out, columns=["unit", "prefix", "shards", "owner", "data"])

    return run


def _shared(rows: pd.DataFrame) -> pd.DataFrame:
    """Fingerprints that two or more shards hold, for each of these shards."""
    prints, of, ids = _merged(rows)
    twin = np.concatenate(([False], prints[1:] == prints[:-1], [False]))
    both = twin[1:] | twin[:-1]
    prints, of = prints[both], of[both]
    order = np.argsort(of, kind="stable")
    held, start = np.unique(of[order], return_index=True)
    return pd.DataFrame({"shard": ids[held], "data": [x.astype("<u8").tobytes() for x in np.split(prints[order], start[1:])] if len(held) else []})


def _foreign(found: DataFrame, widths: list[int]) -> DataFrame:
    """shard and, in a list, the fingerprints that it has in common with other shards."""
    slot = F.pmod(F.xxhash64("shard"), F.lit(1 << sum(widths)))
    runs = found.filter("prefix >= 0").select(F.shiftright(slot, widths[0]).alias("unit"), "prefix", F.array("shard").alias("shards"), F.lit(b"").alias("owner"), "data")
    done = widths[0]
    for width in widths[1:]:
        runs = runs.groupBy("unit", "prefix").applyInPandas(_merge_runs(done, width), "unit long, prefix long, shards array<long>, owner binary, data binary").withColumn("unit", F.shiftright("unit", width))
        done += width
    return runs.groupBy("unit", "prefix").applyInPandas(_shared, "shard long, data binary").groupBy("shard").agg(F.collect_list("data").alias("foreign"))


def _cover(length: int):
    """(shard parts, own bits, foreign fingerprints) to the covered spans of each stretch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in range(b.num_rows):
                k1, k2, begins, parts, bits, foreign = (b.column(c)[r].as_py() for c in range(6))
                a, room = _layout(begins, parts)
                hit = np.unpackbits(np.frombuffer(bits, np.uint8), count=len(a)).astype(bool)
                known = np.sort(np.concatenate([np.empty(0, "<u8"), *[np.frombuffer(x, "<u8") for x in foreign or ()]]))
                at = np.flatnonzero(~hit & (room >= length))
                if len(known) and len(at):
                    prints = span_hash(prefix_sums(a), at, at + length)
                    hit[at] = known[np.minimum(np.searchsorted(known, prints), len(known) - 1)] == prints
                depth = np.zeros(len(a) + 1, np.int64)
                places = np.flatnonzero(hit)
                depth[places] += 1
                np.subtract.at(depth, places + length, 1)
                inside = np.concatenate(([False], np.cumsum(depth[:-1]) > 0, [False]))
                turn = np.flatnonzero(inside[1:] != inside[:-1])
                lo, hi = turn[::2], turn[1::2]
                base = np.concatenate(([0], np.cumsum([len(p) + 1 for p in parts])[:-1]))
                of = np.searchsorted(base, lo, side="right") - 1
                shift = np.array(begins)[of] - base[of] if len(of) else np.empty(0, np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(np.array(k1, "i8")[of]), pa.array(np.array(k2, "i8")[of]), pa.array(lo + shift), pa.array(hi + shift)], names=[*_KEYS, "lo", "hi"])

    return run


def merged_spans(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for lo, hi in sorted(spans):
        if out and lo <= out[-1][1]:
            out[-1] = (out[-1][0], max(hi, out[-1][1]))
        else:
            out.append((lo, hi))
    return out


def find_repeats(docs: DataFrame, key: str, text: str, length: int = LENGTH, gram: int = GRAM) -> tuple[DataFrame, DataFrame]:
    """(rows, spans): rows has key, text keys, bytes, sha of the whole text and copies; spans the covered spans by text keys."""
    kind = docs.schema[key].dataType.simpleString()
    base = docs.select(F.col(key).alias("_sd_key"), *_key(F.col(text)), F.octet_length(F.coalesce(F.col(text), F.lit(""))).cast("long").alias("_sd_n"), F.col(text).alias("_sd_text"))
    seen = materialize(base.mapInArrow(_find_anchors(length, gram), f"_sd_key {kind}, _sd_1 long, _sd_2 long, _sd_n long, _sd_sha string, _sd_gram array<long>"))
    classes = materialize(seen.groupBy(*_KEYS).agg(F.count(F.lit(1)).alias("_sd_copies"), F.min("_sd_key").alias("_sd_own"), F.first("_sd_n").alias("_sd_n"), F.first("_sd_gram").alias("_sd_gram")))
    places = classes.select(*_KEYS, F.explode("_sd_gram").alias("gram"))
    often = materialize(places.groupBy("gram").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("gram"))
    marked = places.join(often, "gram").groupBy(*_KEYS).agg(F.collect_set("gram").alias("marked"), F.min("gram").alias("near"))
    pool = materialize(marked.join(classes.select(*_KEYS, "_sd_own", "_sd_n"), _KEYS))
    total = pool.agg(F.sum("_sd_n")).first()[0] or 0
    columns = [*_KEYS, "near", "marked", "_sd_text"]
    texts = _narrow(base.select("_sd_key", *_KEYS, "_sd_text"), pool.withColumnRenamed("_sd_n", "_sd_size"), _KEYS, "inner", "marked", 8).filter(F.col("_sd_key").eqNullSafe(F.col("_sd_own"))).select(*columns)
    cut = materialize(texts.mapInArrow(_cut_stretches(length, gram), "_sd_1 long, _sd_2 long, near long, begin long, part binary"))
    shards_wanted = max(1, int(total // SHARD_BYTES) + 1)
    widths = merge_levels(total)
    laid = cut.repartitionByRange(min(shards_wanted, 20_000), "near", *_KEYS, "begin").sortWithinPartitions("near", *_KEYS, "begin").select(*_KEYS, "begin", "part")
    shards = materialize(laid.mapInArrow(_pack_shards, "shard long, k1 array<long>, k2 array<long>, begins array<long>, parts array<binary>"))
    found = materialize(shards.select("shard", "begins", "parts").mapInArrow(_sort_shards(length, widths[0]), "shard long, prefix long, data binary"))
    shared = _foreign(found, widths)
    bits = found.filter("prefix < 0").select("shard", F.col("data").alias("bits"))
    whole = shards.join(bits, "shard").join(shared, "shard", "left").select("k1", "k2", "begins", "parts", "bits", "foreign")
    spans = whole.mapInArrow(_cover(length), "_sd_1 long, _sd_2 long, lo long, hi long").groupBy(*_KEYS).agg(F.collect_list(F.struct("lo", "hi")).alias("_sd_spans"))
    copied = materialize(classes.filter("_sd_copies > 1").select(*_KEYS, "_sd_copies"))
    rows = seen.select("_sd_key", *_KEYS, "_sd_n", "_sd_sha").join(_small(copied, 64), _KEYS, "left")
    return rows, materialize(spans)


def repeated_digest(docs: DataFrame, key: str = "doc_id", text: str = "text", length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """Per row: key, n_bytes, n_removed, n_spans, kept_sha256."""
    rows, spans = find_repeats(docs, key, text, length, gram)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for x1, x2, found, t in zip(*(b.column(c).to_pylist() for c in range(4)), strict=True):
                data, spans = (t or "").encode(), merged_spans([(s["lo"], s["hi"]) for s in found])
                kept = hashlib.sha256()
                for lo, hi in zip([0, *[s[1] for s in spans]], [*[s[0] for s in spans], len(data)], strict=True):
                    kept.update(data[lo:hi])
                out.append((x1, x2, sum(hi - lo for lo, hi in spans), len(spans), kept.hexdigest()))
            columns = list(zip(*out, strict=True)) if out else [()] * 5
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=[*_KEYS, "cut", "runs", "kept"])

    texts = _narrow(docs.select(*_key(F.col(text)), F.col(text).alias("_sd_text")), spans, _KEYS, "inner", "_sd_spans", 32).select(*_KEYS, "_sd_spans", "_sd_text")
    parts = materialize(texts.mapInArrow(run, "_sd_1 long, _sd_2 long, cut long, runs long, kept string").groupBy(*_KEYS).agg(F.first("cut").alias("cut"), F.first("runs").alias("runs"), F.first("kept").alias("kept")))
    all_of = F.col("_sd_copies").isNotNull() & (F.col("_sd_n") >= length)
    joined = rows.join(_small(parts, 192), _KEYS, "left")
    return joined.select(
        F.col("_sd_key").alias(key),
        F.col("_sd_n").alias("n_bytes"),
        F.when(all_of, F.col("_sd_n")).otherwise(F.coalesce("cut", F.lit(0))).cast("long").alias("n_removed"),
        F.when(all_of, 1).otherwise(F.coalesce("runs", F.lit(0))).cast("long").alias("n_spans"),
        F.when(all_of, F.lit(hashlib.sha256().hexdigest())).otherwise(F.coalesce("kept", "_sd_sha")).alias("kept_sha256"),
    )


def remove_repeats(docs: DataFrame, key: str = "doc_id", text: str = "text", length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """``docs`` with the covered bytes cut out of ``text``; all columns and rows stay, null texts too."""
    rows, spans = find_repeats(docs, key, text, length, gram)
    copied = rows.filter("_sd_copies IS NOT NULL").groupBy(*_KEYS).agg(F.first("_sd_n").alias("_sd_n")).filter(F.col("_sd_n") >= length).select(*_KEYS, F.array(F.struct(F.lit(0).cast("long").alias("lo"), F.col("_sd_n").alias("hi"))).alias("_sd_spans"))
    every = materialize(spans.unionByName(copied).groupBy(*_KEYS).agg(F.flatten(F.collect_list("_sd_spans")).alias("_sd_spans")))

    @F.pandas_udf("string")
    def keep(texts: pd.Series, found: pd.Series) -> pd.Series:
        out = []
        for t, f in zip(texts, found, strict=True):
            data, spans = t.encode(), merged_spans([(s["lo"], s["hi"]) for s in f])
            out.append(b"".join(data[lo:hi] for lo, hi in zip([0, *[s[1] for s in spans]], [*[s[0] for s in spans], len(data)], strict=True)).decode("utf-8", "ignore"))
        return pd.Series(out, dtype=object)

    both = _narrow(docs.select(F.struct(*docs.columns).alias("_sd_row"), *_key(F.col(text)), F.col(text).alias("_sd_text")), every, _KEYS, "left", "_sd_spans", 32)
    plain = both.filter("_sd_spans IS NULL").select("_sd_row.*")
    cut = both.filter("_sd_spans IS NOT NULL").select("_sd_row", keep("_sd_text", "_sd_spans").alias("_sd_kept"))
    return plain.unionByName(cut.select(*[F.col("_sd_kept").alias(text) if c == text else F.col("_sd_row")[c].alias(c) for c in docs.columns]))
