"""Total correlation of terms from subset counts, and pattern scores from the most correlated terms."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treecorr.functions import dewey as D
from treecorr.functions.patterns import Pattern
from treecorr.functions.store import co_partitioned, materialize
from treecorr.operators import joins

#: Words that may be broadcast to the leaves that hold them.
BROADCAST_WORDS = 500_000


def _subsets(n: int) -> list[tuple[int, ...]]:
    return [s for k in range(n + 1) for s in combinations(range(1, n + 1), k)]


def event_counts(n: int) -> list[Column]:
    """Counts of all 2**n presence events, each an alternating sum of the counts of the sets that include it."""
    held = lambda s: F.col("c_" + "".join(map(str, s))) if s else F.col("n_inst")
    out = []
    for a in _subsets(n):
        e = F.lit(0).cast("long")
        for s in _subsets(n):
            if set(a) <= set(s):
                e = e + held(s) if (len(s) - len(a)) % 2 == 0 else e - held(s)
        out.append(e)
    return out


def total_correlation(counts: DataFrame, n: int) -> DataFrame:
    """``counts`` plus h_1..h_n, h_joint, tpc and ratio.  The formula is the same for presence and for occurrence counts."""
    total = F.col("n_inst")
    single = [D.entropy_of_counts([F.col(f"c_{i}"), total - F.col(f"c_{i}")], total) for i in range(1, n + 1)]
    out = counts.withColumns({f"h_{i}": h for i, h in enumerate(single, 1)} | {"h_joint": D.entropy_of_counts(event_counts(n), total)})
    tpc = sum((F.col(f"h_{i}") for i in range(2, n + 1)), F.col("h_1")) - F.col("h_joint")
    out = out.withColumn("tpc", F.when(F.abs(tpc) < 1e-12, F.lit(0.0)).otherwise(tpc))
    return out.withColumn("ratio", F.when(F.col("h_joint") > 1e-12, F.col("tpc") / F.col("h_joint")).otherwise(F.lit(0.0)))


def top_terms(terms: DataFrame, n: int, k: int, select_by: str = "tpc") -> DataFrame:
    """The k terms of each pattern with the largest correlation; ties in the order of the words."""
    w = Window.partitionBy("pattern").orderBy(F.desc(F.round(select_by, 9)), *[f"w{i}" for i in range(1, n + 1)])
    return terms.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)


def pattern_scores(terms: DataFrame, n: int, k: int | None = 50, select_by: str = "tpc", g: str = "square", measure: str = "ratio") -> DataFrame:
    """pattern, size, score, k_used: mean over the k most correlated terms (all with k None) times the size factor."""
    chosen = terms if k is None else top_terms(terms, n, k, select_by)
    return chosen.groupBy("pattern").agg(F.avg(measure).alias("m"), F.count(F.lit(1)).alias("k_used")).select("pattern", F.lit(n).alias("size"), (D.size_factor(n, g) * F.col("m")).alias("score"), "k_used")


def bounded_top_terms(index: DataFrame, patterns: list[Pattern], k: int, singles: tuple[DataFrame, DataFrame, DataFrame] | None = None) -> DataFrame:
    """Exact top k terms of pair patterns, with most words dropped before any pair of them is formed.

    A pair's correlation is at most the smaller of its two presence entropies.  The exact values of the pairs that the words
    of highest entropy form give a floor; only words whose entropy reaches it can take part in a pair of the top k.
    """
    total, one, two = singles or joins.pair_singles(index, patterns)
    spark, sides = index.sparkSession, []
    for i, single in enumerate((one, two), 1):
        c, n = F.col(f"c_{i}"), F.col("n_inst")
        sides.append(single.join(F.broadcast(total), "pattern").select("pattern", f"w{i}", D.entropy_of_counts([c, n - c], n).alias("h")))

    def exact(words: list[DataFrame]) -> DataFrame:
        words = [F.broadcast(w) if w.count() <= BROADCAST_WORDS else w for w in map(materialize, words)]
        with co_partitioned(spark):
            counts = materialize(joins.pair_counts_factorised(index, patterns, words))
        return total_correlation(counts.join(F.broadcast(total), "pattern").join(one, ["pattern", "w1"]).join(two, ["pattern", "w2"]), 2)

    def highest(i: int) -> DataFrame:
        w = Window.partitionBy("pattern").orderBy(F.desc("h"), f"w{i}")
        return sides[i - 1].withColumn("r", F.row_number().over(w)).filter(F.col("r") <= 2 * k).select("pattern", f"w{i}")

    floor = top_terms(exact([highest(1), highest(2)]), 2, k).groupBy("pattern").agg(F.min("tpc").alias("floor"), F.count(F.lit(1)).alias("n")).filter(F.col("n") == k).select("pattern", "floor")
    floor = F.broadcast(materialize(floor))
    able = [side.join(floor, "pattern", "left").filter(F.col("floor").isNull() | (F.col("h") >= F.col("floor") - 1e-9)).select("pattern", f"w{i}") for i, side in enumerate(sides, 1)]
    return top_terms(exact(able), 2, k)


def root_pairs(index: DataFrame) -> DataFrame:
    """pattern paths and term counts of pairs that meet at the database root only, from the paths' own counts.

    path_1, path_2, w1, w2, n_inst, c_1, c_2, c_12.  Different paths give a full cross product, so nothing but products is
    counted; one path with itself leaves out each leaf beside itself.  For study: the words of two paths are all paired.
    """
    f, n = leaf_counts(index)
    ends = n.select(F.col("path").alias("path_1"), F.col("n").alias("n1")).join(F.broadcast(n.select(F.col("path").alias("path_2"), F.col("n").alias("n2"))), F.col("path_1") <= F.col("path_2"))  # schema-sized
    side = lambda i: f.select(F.col("path").alias(f"path_{i}"), F.col("term").alias(f"w{i}"), F.col("freq").alias(f"f{i}"))
    both = side(1).join(F.broadcast(ends), "path_1").join(side(2), "path_2")
    own = index.select("path", F.col("terms").alias("a"), F.col("terms").alias("b")).select("path", F.explode("a").alias("w1"), "b").select("path", "w1", F.explode("b").alias("w2"))
    beside = own.groupBy(F.col("path").alias("path_1"), "w1", "w2").agg(F.count(F.lit(1)).alias("itself")).withColumn("path_2", F.col("path_1"))
    both = both.join(beside, ["path_1", "path_2", "w1", "w2"], "left")
    one = F.col("path_1") == F.col("path_2")
    return both.select(
        "path_1", "path_2", "w1", "w2",
        F.when(one, F.col("n1") * (F.col("n1") - 1)).otherwise(F.col("n1") * F.col("n2")).alias("n_inst"),
        F.when(one, F.col("f1") * (F.col("n1") - 1)).otherwise(F.col("f1") * F.col("n2")).alias("c_1"),
        F.when(one, F.col("f2") * (F.col("n1") - 1)).otherwise(F.col("f2") * F.col("n1")).alias("c_2"),
        (F.col("f1") * F.col("f2") - F.when(one, F.coalesce("itself", F.lit(0))).otherwise(0)).alias("c_12"),
    ).filter("c_12 > 0")


def leaf_counts(index: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(path, term, freq) and (path, n)."""
    terms = index.select("path", F.explode("terms").alias("term")).groupBy("path", "term").agg(F.count(F.lit(1)).alias("freq"))
    return terms, index.groupBy("path").agg(F.count(F.lit(1)).alias("n"))


def value_affinity_of_pairs(counts: DataFrame, singles: tuple[DataFrame, DataFrame, DataFrame], g: str = "square") -> DataFrame:
    """``value_affinity`` of pair patterns from counted values, when each leaf's only word is its whole value."""
    total, one, two = singles

    def entropy(of: DataFrame, c: str, name: str) -> DataFrame:
        return of.groupBy("pattern").agg((F.log2(F.sum(c).cast("double")) - F.sum(D.xlog2x(F.col(c))) / F.sum(c)).alias(name))

    both = entropy(counts, "c_12", "h").join(entropy(one, "c_1", "h1"), "pattern").join(entropy(two, "c_2", "h2"), "pattern")
    score = F.when(F.col("h") > 1e-12, D.size_factor(2, g) * (F.col("h1") + F.col("h2") - F.col("h")) / F.col("h")).otherwise(0.0)
    return both.select("pattern", F.lit(2).alias("size"), score.alias("score"))


def value_affinity(values: DataFrame, n: int, g: str = "square") -> DataFrame:
    """The correlation of whole field values.  values: pattern, v1..vn per instance.  pattern, size, score."""
    own = [f"v{i}" for i in range(1, n + 1)]

    def entropy(columns: list[str], name: str) -> DataFrame:
        c = values.groupBy("pattern", *columns).agg(F.count(F.lit(1)).alias("c"))
        total = F.sum("c")
        return c.groupBy("pattern").agg((F.log2(total.cast("double")) - F.sum(D.xlog2x(F.col("c"))) / total).alias(name))

    out = entropy(own, "h")
    for v in own:
        out = out.join(entropy([v], f"h_{v}"), "pattern")
    parts = sum((F.col(f"h_{v}") for v in own[1:]), F.col(f"h_{own[0]}"))
    return out.select("pattern", F.lit(n).alias("size"), F.when(F.col("h") > 1e-12, D.size_factor(n, g) * (parts - F.col("h")) / F.col("h")).otherwise(0.0).alias("score"))
