"""Exact top-k by inner product with MaxScore bounds, over shards of a quantised vector index.

Every dimension of a query is a term.  In a shard, the impact of a term on a vector is its product less the smallest
product in the shard, so impacts are never negative and a query's score is a constant plus its impacts.  Terms are
ordered by their largest impact; once k scores are known, the terms whose bounds together cannot lift a vector over the
k-th score are non-essential: only the essential terms are traversed for all vectors, the others are probed one by one,
while a vector is still competitive.  The shards' best k are merged by a window.

Edge cases: vectors that are null, empty or hold a null or a non-finite component take no part, neither as queries nor
as candidates; missing dimensions of a shorter vector count as zero; ties go to the smaller id; a query never meets its
own row but does meet repeated rows with another id (with an equal id none of them); an empty table gives no rows; further
columns are ignored, whatever their names; scores are exact while the sum of
absolute products stays below 2**53, beyond that they are computed in Python integers and kept modulo 2**64.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

SHARD_ROWS, QUERY_ROWS, SCALE = 8192, 256, 1024
_PACKED = "ids binary, width int, data binary"


def _pack(rows: int):
    """Packs (id, array<double>) rows into blocks: ids as int64, a dimension-major float64 matrix of floored values."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids: list[int] = []
        held: list[np.ndarray] = []

        def block() -> pa.RecordBatch:
            width = max(map(len, held))
            m = np.zeros((len(held), width))
            for i, v in enumerate(held):
                m[i, : len(v)] = v
            one = [np.array(ids, "<i8").tobytes(), width, np.ascontiguousarray(m.T).tobytes()]
            return pa.RecordBatch.from_arrays([pa.array([one[0]], pa.binary()), pa.array([one[1]], pa.int32()), pa.array([one[2]], pa.binary())], names=["ids", "width", "data"])

        for b in batches:
            for i, v in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                if i is None or not v or any(x is None for x in v):
                    continue
                a = np.asarray(v, "f8")
                if not np.isfinite(a).all():
                    continue
                ids.append(i)
                held.append(np.floor(SCALE * a))
                if len(ids) == rows:
                    yield block()
                    ids, held = [], []
        if ids:
            yield block()

    return run


def _unpack(ids: bytes, width: int, data: bytes) -> tuple[np.ndarray, np.ndarray]:
    i = np.frombuffer(ids, "<i8")
    return i, np.frombuffer(data, "<f8").reshape(width, len(i))


def search_shard(q: np.ndarray, own: int, ids: np.ndarray, m: np.ndarray, low: np.ndarray, high: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The best k (ids, scores) of one shard for one query; m is dimension-major, low and high are its row extremes."""
    q = np.pad(q, (0, max(0, len(m) - len(q))))[: len(m)]
    least, most = np.minimum(q * low, q * high), np.maximum(q * low, q * high)
    base, bound = least.sum(), most - least
    terms = np.argsort(-bound, kind="stable")
    rest = np.append(np.cumsum(bound[terms][::-1])[::-1], 0.0)  # rest[j]: what terms j.. can still add
    if not base + rest[0] < 2.0**53 or not np.abs(q).max(initial=0) * np.abs(m).max(initial=0) * max(1, len(m)) < 2.0**53:
        exact = np.array([sum(int(x) * int(y) for x, y in zip(q, c, strict=True)) for c in m.T], object)
        order = sorted((i for i in range(len(ids)) if ids[i] != own), key=lambda i: (-exact[i], ids[i]))[:k]
        return ids[order], np.array([((int(exact[i]) + 2**63) % 2**64) - 2**63 for i in order], "i8")
    seed = np.arange(min(len(ids), 4 * k))
    first = q @ m[:, seed]
    first = first[ids[seed] != own]
    theta = np.partition(first, len(first) - k)[len(first) - k] if len(first) >= k else -np.inf
    essential = int(np.searchsorted(-(base + rest), -theta, side="right"))  # the fewest leading terms whose rest stays below theta
    essential = min(max(essential, 1), len(terms))
    lead = terms[:essential]
    score = q[lead] @ m[lead] - least[lead].sum() + base
    alive = np.flatnonzero((score + rest[essential] >= theta) & (ids != own))
    score = score[alive]
    for j in range(essential, len(terms)):
        d = terms[j]
        score = score + (q[d] * m[d, alive] - least[d])
        if j % 4 == 3 or j == len(terms) - 1:
            if len(score) > k:
                theta = max(theta, np.partition(score, len(score) - k)[len(score) - k])
            keep = score + rest[j + 1] >= theta
            alive, score = alive[keep], score[keep]
    order = np.lexsort((ids[alive], -score))[:k]
    return ids[alive][order], np.rint(score[order]).astype("i8")


def top_k(vectors: DataFrame, key: str = "vec_id", vector: str = "embedding", k: int = 10, query_step: int = 100) -> DataFrame:
    """query_id, rank (from 1), vec_id, score: for each row whose key is divisible by ``query_step`` its k best others.

    Both sides are packed into blocks, so the pairing is one of few large rows; no block ever holds more than
    ``SHARD_ROWS`` vectors, and only k rows per query and shard leave a task.
    """
    rows = vectors.select(F.col(key).cast("long").alias("id"), F.transform(F.col(vector), lambda x: x.cast("double")).alias("v"))
    shards = rows.mapInArrow(_pack(SHARD_ROWS), _PACKED)
    asked = rows.filter(F.col("id") % query_step == 0).mapInArrow(_pack(QUERY_ROWS), _PACKED)
    pairs = shards.crossJoin(asked.select(F.col("ids").alias("q_ids"), F.col("width").alias("q_width"), F.col("data").alias("q_data")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in range(b.num_rows):
                ids, m = _unpack(*(b.column(c)[r].as_py() for c in range(3)))
                q_ids, q = _unpack(*(b.column(c)[r].as_py() for c in range(3, 6)))
                low, high = m.min(axis=1), m.max(axis=1)
                found = [(o, *search_shard(q[:, n].copy(), o, ids, m, low, high, k)) for n, o in enumerate(q_ids)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.repeat(q_ids, [len(f[1]) for f in found])), pa.array(np.concatenate([f[1] for f in found])), pa.array(np.concatenate([f[2] for f in found]))],
                    names=["query_id", "vec_id", "score"],
                )

    best = pairs.mapInArrow(run, "query_id long, vec_id long, score long")
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return best.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
