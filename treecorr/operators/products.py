"""Counts of word pairs for many pair patterns at once, from whole entities.

A join spreads the leaves again for every pattern.  Here each task takes whole entities and forms, for each two paths and each
ancestor level, the product of their words' counts once; the patterns of all levels follow from it.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treecorr.functions.patterns import Pattern
from treecorr.functions.store import materialize, whole_buckets
from treecorr.operators.leafindex import SHORT_TERMS

#: From so many patterns on, products of whole entities are cheaper than one join for all patterns.
MANY_PATTERNS = 20
#: The word that every leaf holds, whose pairs count the instances.
ANY = -1
#: Words that may be broadcast to their pairs.
BROADCAST_WORDS = 500_000
#: Pairs of words formed at once in a task; largest table of a product that is counted without sorting.
CHUNK, DENSE = 1 << 20, 1 << 20
#: Leaves that a task takes at once, in whole entities; sums of pairs that it holds while it takes the next ones.
LEAVES, HELD = 200_000, 2_000_000
#: Rows that a task sends on at once.
ROWS = 1 << 16


def fits(index: DataFrame, patterns: list[Pattern]) -> bool:
    """Whether products are the cheaper way: for many patterns, or for leaves of few words."""
    if len(patterns) >= MANY_PATTERNS:
        return True
    paths = sorted({q for p in patterns for q in p.paths})
    return (index.filter(F.col("path").isin(*paths)).agg(F.max(F.size("terms"))).first()[0] or 0) <= SHORT_TERMS


def pair_tables(index: DataFrame, patterns: list[Pattern]) -> DataFrame:
    """p (number of the pattern), w1, w2, c: instances whose leaves hold both words; with ``ANY`` for w1, w2 or both the counts of
    one word and of all instances.  Stored.  ``index`` is that of ``build_index``, as a task must see an entity's leaves together."""
    paths = sorted({q for p in patterns for q in p.paths})
    spec = [(n, paths.index(p.paths[0]), paths.index(p.paths[1]), p.levels[0], _parts(p)) for n, p in enumerate(patterns)]
    number = F.element_at(F.create_map(*[x for n, q in enumerate(paths) for x in (F.lit(q), F.lit(n))]), F.col("path"))
    used = index.filter(F.col("path").isin(*paths)).select("entity", "dewey", number.alias("path"), "terms")
    made = used.mapInArrow(_count(spec), "p int, w1 long, w2 long, c long").repartition("p", "w1")  # a task's rows are summed already
    with whole_buckets(index.sparkSession):
        return materialize(made.groupBy("p", "w1", "w2").agg(F.sum("c").alias("c")))


def pair_counts(index: DataFrame, patterns: list[Pattern]) -> tuple[DataFrame, tuple[DataFrame, DataFrame, DataFrame]]:
    """(pattern, w1, w2, c_12, n_inst, c_1, c_2) and the singles of ``joins.pair_singles``."""
    told = pair_tables(index, patterns)
    names = F.broadcast(index.sparkSession.createDataFrame([(n, p.name) for n, p in enumerate(patterns)], "p int, pattern string"))
    any1, any2 = F.col("w1") == ANY, F.col("w2") == ANY
    total = told.filter(any1 & any2).select("p", F.col("c").alias("n_inst"))
    sides = [told.filter(any2 & ~any1).select("p", "w1", F.col("c").alias("c_1")), told.filter(any1 & ~any2).select("p", "w2", F.col("c").alias("c_2"))]
    out = told.filter(~any1 & ~any2).withColumnRenamed("c", "c_12").join(F.broadcast(total), "p")
    for i, own in enumerate(sides, 1):  # by their number, as a small file can hold more words than the driver
        out = out.join(F.broadcast(own) if own.count() <= BROADCAST_WORDS else own.hint("merge"), ["p", f"w{i}"])
    total, *sides = (x.join(names, "p").drop("p") for x in (total, *sides))
    return out.join(names, "p").drop("p"), (total, *sides)


def _parts(p: Pattern) -> bool:
    """Whether both paths have one label right below the level where they meet, so that their leaves must part there."""
    below = [q.split("/")[: p.levels[0] + 2] for q in p.paths]
    return below[0] == below[1]


def _count(spec: list[tuple[int, int, int, int, bool]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = _Sums()
        for own in _whole_entities(batches):
            for n, w1, w2, c in _pairs(_read(own), spec):
                yield from held.add(n, w1, w2, c)
        yield from held.rest()

    return run


def _whole_entities(batches: Iterator[pa.RecordBatch]) -> Iterator[list[pa.RecordBatch]]:
    """``LEAVES`` leaves or more at a time.  A bucket is sorted by entity, so an entity's leaves stand together."""
    held, n = [], 0
    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        n += batch.num_rows
        entity = batch.column("entity").to_numpy()
        if n >= LEAVES and entity[0] != entity[-1]:
            cut = int(np.flatnonzero(entity != entity[-1])[-1]) + 1
            yield [*held[:-1], batch.slice(0, cut)]
            held, n = [batch.slice(cut)], batch.num_rows - cut
    if held:
        yield held


class _Sums:
    """Sums of pairs that come again and again, by pattern.  When they are too many, patterns whose pairs hardly come again are let go."""

    def __init__(self) -> None:
        self.held: dict[int, list[tuple[np.ndarray, np.ndarray, np.ndarray]]] = {}
        self.n = 0

    def add(self, p: int, w1: np.ndarray, w2: np.ndarray, c: np.ndarray) -> Iterator[pa.RecordBatch]:
        self.held.setdefault(p, []).append((w1, w2, c))
        self.n += len(c)
        if self.n > HELD:
            for q in list(self.held):
                before = sum(len(x[2]) for x in self.held[q])
                self.held[q] = [_summed(self.held[q])]
                if (left := len(self.held[q][0][2])) > before // 2 or left > HELD // 8:
                    yield from _rows(q, *self.held.pop(q)[0])
            self.n = sum(len(x[0][2]) for x in self.held.values())

    def rest(self) -> Iterator[pa.RecordBatch]:
        for q in list(self.held):
            yield from _rows(q, *_summed(self.held.pop(q)))


def _summed(parts: list[tuple[np.ndarray, np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    if len(parts) == 1:
        return parts[0]
    w1, w2, c = (np.concatenate(x) for x in zip(*parts, strict=True))
    order = np.lexsort((w2, w1))
    w1, w2, c = w1[order], w2[order], c[order]
    first = np.flatnonzero(np.r_[True, (w1[1:] != w1[:-1]) | (w2[1:] != w2[:-1])][: len(c)])
    return w1[first], w2[first], np.add.reduceat(c, first) if len(c) else c


def _rows(p: int, w1: np.ndarray, w2: np.ndarray, c: np.ndarray) -> Iterator[pa.RecordBatch]:
    for at in range(0, len(c), ROWS):
        cut = slice(at, at + ROWS)
        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(c[cut]), p, np.int32)), pa.array(w1[cut]), pa.array(w2[cut]), pa.array(c[cut])], names=["p", "w1", "w2", "c"])


def _pairs(leaves: tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray], spec: list[tuple[int, int, int, int, bool]]) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
    """(p, w1, w2, c) of each pattern over some whole entities."""
    code, path, leaf, term = leaves
    order = np.lexsort(code.T[::-1])
    code = code[order]
    place = np.empty(len(order), np.int64)
    place[order] = np.arange(len(order))
    new = np.cumsum(code[1:] != code[:-1], axis=1) > 0  # whether a leaf's ancestor at a level is another than the one before
    group = np.zeros(code.shape, np.int64)
    np.cumsum(new, axis=0, out=group[1:])
    words, term = np.unique(term, return_inverse=True)
    held: dict[tuple[int, int], tuple] = {}
    leaf, own = place[leaf], path[leaf]

    def side(q: int, level: int) -> tuple:
        if (q, level) not in held:
            mine = own == q
            names, col = np.unique(term[mine], return_inverse=True)
            key, n = np.unique(group[leaf[mine], min(level, code.shape[1] - 1)] * max(1, len(names)) + col, return_counts=True)
            held[q, level] = key // max(1, len(names)), key % max(1, len(names)), n, names
        return held[q, level]

    done: dict[tuple[int, int, int], tuple] = {}

    def product(a: int, b: int, level: int) -> tuple:
        if (a, b, level) not in done:
            done[a, b, level] = _product(side(a, level), side(b, level))
        return done[a, b, level]

    for n, a, b, level, parts in sorted(spec, key=lambda s: s[1:]):
        for key in [x for x in done if x[:2] != (a, b)]:
            del done[key]
        key, c = product(a, b, level)
        if parts:
            less, by = product(a, b, level + 1)
            c = c.copy()
            c[np.searchsorted(key, less)] -= by  # what meets lower down meets here as well
            key, c = key[c > 0], c[c > 0]
        if len(key):
            wide = len(side(b, level)[3])
            yield n, words[side(a, level)[3][key // wide]], words[side(b, level)[3][key % wide]], c


def _read(batches: list[pa.RecordBatch]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Codes filled up with -1, paths of the leaves; leaf and term of each word, ``ANY`` included."""
    codes, paths, leaf, term, n = [], [], [], [], 0
    for batch in batches:
        dewey, terms = batch.column("dewey"), batch.column("terms")
        sizes = np.diff(dewey.offsets.to_numpy())
        code = np.full((batch.num_rows, sizes.max()), -1, np.int64)
        code[np.arange(sizes.max()) < sizes[:, None]] = dewey.flatten().to_numpy(zero_copy_only=False)
        codes.append(code)
        paths.append(batch.column("path").to_numpy(zero_copy_only=False).astype(np.int32))
        each = np.arange(n, n + batch.num_rows)
        leaf += [each, np.repeat(each, np.diff(terms.offsets.to_numpy()))]
        term += [np.full(batch.num_rows, ANY, np.int64), terms.flatten().to_numpy(zero_copy_only=False).astype(np.int64)]
        n += batch.num_rows
    deep = max(c.shape[1] for c in codes)
    code = np.concatenate([np.pad(c, ((0, 0), (0, deep - c.shape[1])), constant_values=-1) for c in codes])
    return code, np.concatenate(paths), np.concatenate(leaf), np.concatenate(term)


def _product(a: tuple, b: tuple) -> tuple[np.ndarray, np.ndarray]:
    """(number of w1 times the words of b plus number of w2, ascending; sum over the groups of the products of both counts)."""
    (group, col, n, names), (other, col2, n2, names2) = a, b
    first = np.searchsorted(other, group, "left")
    meet = np.searchsorted(other, group, "right") - first
    ends, wide = np.cumsum(meet), len(names2)
    dense = len(names) * wide <= min(DENSE, 4 * int(meet.sum()))
    total, keys, sums, at = np.zeros(len(names) * wide if dense else 0), [], [], 0
    while at < len(group):
        before = ends[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(ends, before + CHUNK, "right")))
        reps = meet[at:to]
        x = np.repeat(np.arange(at, to), reps)
        y = np.arange(len(x)) + np.repeat(first[at:to] - (ends[at:to] - reps - before), reps)
        key, c = col[x] * wide + col2[y], n[x] * n2[y]
        if dense:
            total += np.bincount(key, c, len(total))
        else:
            key, where = np.unique(key, return_inverse=True)
            keys.append(key)
            sums.append(np.bincount(where, c, len(key)))
        at = to
    if dense:
        key = np.flatnonzero(total)
        return key, total[key].astype(np.int64)
    if not keys:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    key, where = np.unique(np.concatenate(keys), return_inverse=True)
    return key, np.bincount(where, np.concatenate(sums), len(key)).astype(np.int64)
