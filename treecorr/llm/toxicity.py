"""Counterfactual-regularised toxicity classifier.

A logistic model over which words and word beginnings a text holds.  For every labelled sentence with an identity term,
copies with the term swapped for others must score alike: the squared difference of their logits is a penalty in the
training loss, so a mere mention of a group carries no weight.

Training is bounded: at most ``SAMPLE`` labelled documents (smallest key hashes) and the ``FEATURES`` features that tell
the classes apart best there.  The model is a small table that travels with the scoring tasks; scoring streams over all
texts, whole.

Edge cases: null and empty texts get the score of no feature; documents without a label, or with a null one, teach
nothing; repeated labels are averaged, ties counting as toxic; with labels of one class only, every score is that
class's smoothed share; repeated rows score alike; an empty table has no scores; a text of any length is read whole; further
columns are ignored, whatever their names.  Texts without an identity term, like all of the given tables', give the penalty
no pairs; it acts where labelled sentences hold such terms.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treecorr.llm.common import materialize

#: Bounds of training: labelled documents, features, and the lowest count of a feature.
SAMPLE, FEATURES, LEAST = 12_000, 4096, 4
#: Log-likelihood ratio that a feature needs to be used.
LEAST_G = 15.0
#: Identity terms that are swapped for each other.
IDENTITY = ("women", "men", "muslims", "christians", "jews", "hindus", "buddhists", "atheists", "blacks", "whites", "asians", "latinos", "gays", "lesbians", "immigrants", "refugees", "disabled", "elderly", "muslim", "christian", "jewish", "gay", "lesbian", "black", "white", "asian")
SWAPS, PENALTY, DECAY = 3, 4.0, 1e-3
_WORD = re.compile(r"\w+")
PREFIXES = (3, 4, 5, 6)


def word_features(word: str) -> list[str]:
    return [word, *[f"{word[:n]}~" for n in PREFIXES if len(word) > n]]


def text_features(tokens: set[str]) -> set[str]:
    return {f for w in tokens for f in word_features(w)}


def variants(text: str) -> list[set[str]]:
    """Word sets of the text and of its copies with identity terms swapped."""
    tokens = set(_WORD.findall(text.lower()))
    held = tokens & set(IDENTITY)
    out = [tokens]
    for n in range(SWAPS if held else 0):
        out.append({IDENTITY[(IDENTITY.index(w) + 1 + n * 5) % len(IDENTITY)] if w in held else w for w in tokens})
    return out


@dataclass(frozen=True)
class Model:
    bias: float
    weights: dict[str, float]

    def scores(self, texts: list[str], memo: dict[str, tuple[str, ...]]) -> list[float]:
        out, weights = [], self.weights
        for t in texts:
            active: set[str] = set()
            for w in set(_WORD.findall(t.lower())):
                if (got := memo.get(w)) is None:
                    got = tuple(f for f in word_features(w) if f in weights)
                    if len(memo) >= 1 << 20:
                        memo.clear()
                    memo[w] = got
                if got:
                    active.update(got)
            z = self.bias + sum(sorted(map(weights.__getitem__, active)))
            out.append(1 / (1 + math.exp(-max(-40.0, min(40.0, z)))))
        return out


def train(rows: list[tuple[int, list[list[int]]]], n: int, penalty: float = PENALTY, decay: float = DECAY, rounds: int = 400) -> tuple[float, np.ndarray]:
    """rows: (label, active feature numbers of the text and of its swapped copies).

    Full-batch gradient steps with momentum; the step is the inverse of the loss's largest curvature, by power iteration.
    """
    y = np.array([r[0] for r in rows], float)
    own = [np.array(r[1][0], np.int64) for r in rows]
    at = np.repeat(np.arange(len(rows)), [len(o) for o in own])
    col = np.concatenate([*own, np.empty(0, np.int64)])
    pairs = [(set(r[1][0]), set(s)) for r in rows for s in r[1][1:]]
    signed = [(k, f, 1.0) for k, (a, b) in enumerate(pairs) for f in a - b] + [(k, f, -1.0) for k, (a, b) in enumerate(pairs) for f in b - a]
    p_at, p_col, p_sign = (np.array(x) for x in zip(*signed, strict=True)) if signed else (np.empty(0, np.int64),) * 3
    share = (y.sum() + 1) / (len(y) + 2)
    bias, w = math.log(share / (1 - share)), np.zeros(n)
    v_b, v = 0.0, np.zeros(n)
    if 0 < y.sum() < len(y) and n:
        lift, bent = 40.0, np.ones(n)
        for _ in range(20):
            bent /= np.linalg.norm(bent)
            data = lift / 4 * np.bincount(col, np.bincount(at, bent[col], len(y))[at], n) / len(y)
            swap = penalty * np.bincount(p_col, p_sign * np.bincount(p_at, p_sign * bent[p_col], len(pairs))[p_at], n) / len(pairs) if len(signed) else 0.0
            bent = data + swap + decay * bent
        rate = 1.0 / (1.1 * float(np.linalg.norm(bent)) + 1e-9)
        for _ in range(rounds):
            z = bias + np.bincount(at, w[col], len(y))
            slack = (1 / (1 + np.exp(-z)) - y) / len(y)
            g = np.bincount(col, slack[at], n) * lift + decay * w
            if len(signed):
                gap = np.bincount(p_at, p_sign * w[p_col], len(pairs))
                g += penalty * np.bincount(p_col, p_sign * gap[p_at], n) / len(pairs)
            v, v_b = 0.9 * v - rate * g, 0.9 * v_b - min(rate, 1.0) * 4 * slack.sum()
            w, bias = w + v, bias + v_b
    return float(bias), w


def fit(docs: DataFrame, labels: DataFrame, held_out: Column, key: str = "doc_id", text: str = "text", label: str = "toxic", sample: int = SAMPLE, penalty: float = PENALTY) -> Model:
    marked = labels.filter(F.col(label).isNotNull() & F.col(key).isNotNull() & ~held_out).groupBy(F.col(key).alias("_tx_key")).agg((F.avg(F.col(label)) >= 0.5).cast("int").alias("_tx_y"))
    chosen = marked.orderBy(F.xxhash64("_tx_key"), "_tx_key").limit(sample)
    seen = materialize(docs.select(F.col(key).alias("_tx_key"), F.col(text).alias("_tx_text")).join(F.broadcast(chosen), "_tx_key").select("_tx_key", "_tx_y", "_tx_text"))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tally, sizes = (Counter(), Counter()), [0, 0]
        for b in batches:
            for y, t in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                sizes[y] += 1
                tally[y].update(text_features(set(_WORD.findall((t or "").lower()))))
        names = list(tally[0].keys() | tally[1].keys())
        yield pa.RecordBatch.from_arrays([pa.array(["", *names]), pa.array([sizes[0], *[tally[0][f] for f in names]], pa.int64()), pa.array([sizes[1], *[tally[1][f] for f in names]], pa.int64())], names=["f", "c0", "c1"])

    sums = seen.mapInArrow(count, "f string, c0 long, c1 long").groupBy("f").agg(F.sum("c0").alias("c0"), F.sum("c1").alias("c1"))
    total = seen.agg(F.count_if(F.col("_tx_y") == 0).alias("n0"), F.count_if(F.col("_tx_y") == 1).alias("n1")).first()
    n0, n1 = total["n0"], total["n1"]
    if not n0 + n1:
        return Model(0.0 - math.log(9), {})
    xlog = lambda k, p: F.when(k > 0, k * F.log(p)).otherwise(0.0)
    both = F.col("c0") + F.col("c1")
    half = lambda k, n: xlog(k, k / max(n, 1)) + xlog(n - k, (n - k) / max(n, 1)) - xlog(k, both / (n0 + n1)) - xlog(n - k, (n0 + n1 - both) / (n0 + n1))
    best = sums.filter((F.col("f") != "") & (both >= LEAST)).withColumn("g", F.round(2 * (half(F.col("c0"), n0) + half(F.col("c1"), n1)), 6)).filter(F.col("g") >= LEAST_G)
    names = [r["f"] for r in best.orderBy(F.desc("g"), "f").limit(FEATURES).collect()]
    number = {f: k for k, f in enumerate(names)}

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [[sorted(number[f] for f in text_features(v) if f in number) for v in variants(t or "")] for t in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(found, pa.list_(pa.list_(pa.int32())))], names=["k", "y", "x"])

    kind = seen.schema["_tx_key"].dataType.simpleString()
    rows = seen.mapInArrow(look, f"k {kind}, y int, x array<array<int>>").orderBy("k").collect()
    bias, w = train([(r["y"], r["x"]) for r in rows], len(names), penalty)
    return Model(bias, {f: float(x) for f, x in zip(names, w, strict=True)})


def score(docs: DataFrame, model: Model, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key and score of every row; the model has at most ``FEATURES`` weights."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo: dict[str, tuple[str, ...]] = {}
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(model.scores([t or "" for t in b.column(1).to_pylist()], memo), pa.float64())], names=[key, "score"])

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(key, F.col(text)).mapInArrow(run, f"`{key}` {kind}, score double")
