"""Effectiveness measures.  run: method, query_id, answer_key, rank; relevant: query_id, answer_key."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def precision_recall(run: DataFrame, relevant: DataFrame) -> DataFrame:
    """method, query_id, returned, found, relevant, precision, recall.  Every query with relevant answers counts for every
    method; one that returns nothing has precision and recall 0."""
    methods = run.select("method").distinct()
    asked = relevant.groupBy("query_id").agg(F.count(F.lit(1)).alias("relevant"))
    marked = run.join(relevant.withColumn("hit", F.lit(1)), ["query_id", "answer_key"], "left")
    got = marked.groupBy("method", "query_id").agg(F.count(F.lit(1)).alias("returned"), F.count("hit").alias("found"))
    out = asked.crossJoin(F.broadcast(methods)).join(got, ["method", "query_id"], "left").fillna(0, ["returned", "found"])
    share = lambda a, b: F.when(F.col(b) > 0, F.col(a) / F.col(b)).otherwise(0.0)
    return out.select("method", "query_id", "returned", "found", "relevant", share("found", "returned").alias("precision"), share("found", "relevant").alias("recall"))


def mean_precision_recall(pr: DataFrame) -> DataFrame:
    return pr.groupBy("method").agg(F.avg("precision").alias("precision"), F.avg("recall").alias("recall"), F.count(F.lit(1)).alias("queries"))


def f_measure(means: DataFrame, betas: list[float]) -> DataFrame:
    """method, beta, f: the weighted harmonic mean of precision and recall; 0 if both are 0."""
    grid = means.sparkSession.createDataFrame([(float(b),) for b in betas], "beta double")
    b2, p, r = F.pow("beta", F.lit(2)), F.col("precision"), F.col("recall")
    return means.crossJoin(F.broadcast(grid)).select("method", "beta", F.when(b2 * p + r > 0, (b2 + 1) * p * r / (b2 * p + r)).otherwise(0.0).alias("f"))


def running_precision(run: DataFrame, relevant: DataFrame) -> DataFrame:
    """method, query_id, rank, hit, precision_at."""
    w = Window.partitionBy("method", "query_id").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    marked = run.join(relevant.withColumn("hit", F.lit(1)), ["query_id", "answer_key"], "left").fillna(0, ["hit"])
    return marked.select("method", "query_id", "rank", "hit", (F.sum("hit").over(w) / F.count(F.lit(1)).over(w)).alias("precision_at"))


def average_precision(run: DataFrame, relevant: DataFrame, denominator: str = "returned") -> DataFrame:
    """method, query_id, ap: mean precision at the relevant answers, over the returned relevant ones or over ``all``."""
    at = running_precision(run, relevant).filter("hit = 1").groupBy("method", "query_id").agg(F.sum("precision_at").alias("s"), F.count(F.lit(1)).alias("n"))
    asked = relevant.groupBy("query_id").agg(F.count(F.lit(1)).alias("relevant"))
    out = asked.crossJoin(F.broadcast(run.select("method").distinct())).join(at, ["method", "query_id"], "left")
    under = F.col("n") if denominator == "returned" else F.col("relevant")
    return out.select("method", "query_id", F.when(F.col("n") > 0, F.col("s") / under).otherwise(0.0).alias("ap"))


def mean_average_precision(ap: DataFrame) -> DataFrame:
    return ap.groupBy("method").agg(F.avg("ap").alias("map"), F.count(F.lit(1)).alias("queries"))


def same_ranking(a: DataFrame, b: DataFrame) -> DataFrame:
    """query_id, same: whether two runs list the same answers in the same order."""
    both = a.select("query_id", "rank", F.col("answer_key").alias("x")).join(b.select("query_id", "rank", F.col("answer_key").alias("y")), ["query_id", "rank"], "full")
    return both.groupBy("query_id").agg(F.min(F.coalesce(F.col("x") == F.col("y"), F.lit(False))).alias("same"))


def kendall_tau(a: DataFrame, b: DataFrame) -> DataFrame:
    """query_id, tau over the answers that both runs return, where they are at least two.

    Discordant pairs are counted in n log n steps, as pairs of answers are too many to be formed; a query's ranks fit a task,
    as they do when they are made."""
    both = a.select("query_id", "answer_key", F.col("rank").alias("x")).join(b.select("query_id", "answer_key", F.col("rank").alias("y")), ["query_id", "answer_key"])

    @F.pandas_udf("double")
    def tau(x: pd.Series, y: pd.Series) -> float:
        pairs = len(x) * (len(x) - 1) // 2
        return float((pairs - 2 * inversions(y.to_numpy()[np.argsort(x.to_numpy(), kind="stable")])) / pairs) if pairs else float("nan")

    return both.groupBy("query_id").agg(tau("x", "y").alias("tau")).filter(F.col("tau").isNotNull() & ~F.isnan("tau"))


def inversions(ranks: np.ndarray) -> int:
    """Pairs of different ranks that stand in the wrong order: those that first differ in a bit, for each bit."""
    v, found = np.argsort(np.argsort(ranks, kind="stable"), kind="stable"), 0
    for bit in range(int(len(v)).bit_length() - 1, -1, -1):
        own = (v >> bit) & 1
        block = v >> (bit + 1)  # stably sorted, so each block keeps the order in which its ranks stand
        order = np.argsort(block, kind="stable")
        own, block = own[order], block[order]
        ones = np.cumsum(own)
        first = np.searchsorted(block, block, "left")
        before = ones - own - np.where(first > 0, ones[first - 1], 0)
        found += int(before[own == 0].sum())
    return found


def answer_profile(answers: DataFrame) -> DataFrame:
    """query_id, answers, most_leaves."""
    return answers.groupBy("query_id").agg(F.count(F.lit(1)).alias("answers"), F.max("size").alias("most_leaves"))


def index_bytes(index: DataFrame) -> DataFrame:
    """path, bytes that its entries need: 8 a term key and 8 a position."""
    return index.groupBy("path").agg(F.sum(F.size("terms") * 8 + F.size("dewey") * 8).alias("bytes"))


def cost_counters(counts: DataFrame, together: str) -> DataFrame:
    """pattern, n_inst, tuples (distinct term tuples), occurrences (their total): what a join had to process."""
    return counts.groupBy("pattern", "n_inst").agg(F.count(F.lit(1)).alias("tuples"), F.sum(together).alias("occurrences"))


def stored_bytes(spark, path: str) -> int:
    """Size of a stored table, such as the affinity table."""
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(where).getLength()
