"""Root-paths, the leaf index, collective entropy and frequency pruning."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treecorr.functions import dewey as D
from treecorr.functions.store import bucketed, materialize

#: Keep-lists of words are broadcast only below so many bytes.
BROADCAST_BYTES = 32 << 20
#: Leaves of one bucket of the stored index.
BUCKET_LEAVES, MOST_BUCKETS = 1_000_000, 100_000
#: Words of the longest leaf up to which whole values are keyed, as they repeat.
SHORT_TERMS = 16


def root_paths(leaves: DataFrame) -> DataFrame:
    """path, depth, n_instances."""
    return leaves.groupBy("path").agg(F.count(F.lit(1)).alias("n_instances")).select("path", F.size(F.split("path", "/")).alias("depth"), "n_instances")


def leaf_index(leaves: DataFrame, unit: str = "instance_term", stopwords: list[str] | None = None, min_len: int = 1) -> DataFrame:
    """entity, dewey, path, terms.  ``unit``: ``instance_term`` holds a word once a leaf, ``token`` as often as it occurs."""
    words = D.tokens(F.col("value"), stopwords, min_len) if unit == "token" else D.terms(F.col("value"), stopwords, min_len)
    return leaves.select("entity", "dewey", "path", words.alias("terms"))


def keyed(index: DataFrame) -> DataFrame:
    """The index with 64-bit term keys in place of words."""
    return index.withColumn("terms", F.transform("terms", D.term_key))


def vocabulary(index: DataFrame) -> DataFrame:
    """term_id, term, collision: whether another term has the same key."""
    terms = index.select(F.explode("terms").alias("term")).distinct().withColumn("term_id", D.term_key(F.col("term")))
    same = terms.groupBy("term_id").agg(F.count(F.lit(1)).alias("n"))
    return terms.join(same, "term_id").select("term_id", "term", (F.col("n") > 1).alias("collision"))


def write_index(index: DataFrame, name: str, buckets: int = 64) -> None:
    """Bucketed by entity and sorted by path and position, so that joins on entity need no exchange."""
    index.write.bucketBy(buckets, "entity").sortBy("path", "dewey").mode("overwrite").saveAsTable(name)


def path_terms(index: DataFrame) -> DataFrame:
    """path, term, freq (leaves that hold the term; occurrences with unit token)."""
    return index.select("path", F.explode("terms").alias("term")).groupBy("path", "term").agg(F.count(F.lit(1)).alias("freq"))


def collective_entropy(counts: DataFrame) -> DataFrame:
    """From (path, term, freq): path, n_occ, n_terms, entropy over all terms of the path, in one pass without a window."""
    n = F.sum("freq")
    return counts.groupBy("path").agg(n.alias("n_occ"), F.count(F.lit(1)).alias("n_terms"), (F.log2(n.cast("double")) - F.sum(D.xlog2x(F.col("freq"))) / n).alias("entropy"))


def collective_entropy_udaf(counts: DataFrame) -> DataFrame:
    """The same entropy by a grouped vectorised function, for measures that Columns cannot express; a path's counts must fit
    one task."""

    @F.pandas_udf("double")
    def entropy(freq: pd.Series) -> float:
        p = freq / freq.sum()
        return float(-(p * np.log2(p)).sum())

    return counts.groupBy("path").agg(entropy("freq").alias("entropy"))


def occurrence_probability(counts: DataFrame) -> DataFrame:
    total = counts.groupBy("path").agg(F.sum("freq").alias("n"))
    return counts.join(F.broadcast(total), "path").select("path", "term", (F.col("freq") / F.col("n")).alias("probability"))


def presence_probability(index: DataFrame) -> DataFrame:
    """path, term, share of the path's leaves that hold the term, and its presence entropy."""
    total = index.groupBy("path").agg(F.count(F.lit(1)).alias("n"))
    c, n = F.col("freq"), F.col("n")
    return path_terms(index).join(F.broadcast(total), "path").select("path", "term", (c / n).alias("probability"), D.entropy_of_counts([c, n - c], n).alias("presence_entropy"))


def classify_paths(index: DataFrame, eps: float, key_terms: int = 2, frequent: float = 0.1, frequent_terms: int = 30, counts: DataFrame | None = None) -> DataFrame:
    """path, kind: ``key_like`` paths have only infrequent terms in values of one or two words, ``frequent_only`` paths a
    few terms that are all frequent; both keep all terms.  All others are ``normal``."""
    size = index.groupBy("path").agg(F.count(F.lit(1)).alias("n"), F.avg(F.size("terms")).alias("mean_terms"))
    counts = path_terms(index) if counts is None else counts
    freq = counts.groupBy("path").agg(F.min("freq").alias("low"), F.expr("percentile(freq, 0.5)").alias("mid"), F.max("freq").alias("high"), F.count(F.lit(1)).alias("n_terms"))
    key_like = (F.col("mean_terms") <= key_terms) & (F.col("mid") < F.greatest(eps * F.col("n"), F.lit(2)))
    frequent_only = (F.col("n_terms") <= frequent_terms) & (F.col("low") >= frequent * F.col("n"))
    return size.join(freq, "path", "left").select("path", F.when(key_like, "key_like").when(frequent_only, "frequent_only").otherwise("normal").alias("kind"), "n", "low", "high", "n_terms")


def kept_terms(index: DataFrame, eps: float, upper: bool = True, kinds: DataFrame | None = None, counts: DataFrame | None = None) -> DataFrame:
    """(path, term) that pruning keeps.  Thresholds are relative to the path's own leaves; a path is never left empty."""
    counts = materialize(path_terms(index)) if counts is None else counts
    kinds = classify_paths(index, eps, counts=counts) if kinds is None else kinds
    freq = counts.join(F.broadcast(kinds.select("path", "kind", "n")), "path")
    inside = (F.col("freq") >= eps * F.col("n")) & ((F.col("freq") <= (1 - eps) * F.col("n")) if upper else F.lit(True))
    some = freq.filter(inside).select("path").distinct().withColumn("some", F.lit(True))
    return freq.join(F.broadcast(some), "path", "left").filter((F.col("kind") != "normal") | inside | F.col("some").isNull()).select("path", "term", "freq")


def _kept_small(kept: DataFrame) -> bool:
    return (kept.agg(F.sum(F.octet_length("term") + F.octet_length("path") + 64)).first()[0] or 0) <= BROADCAST_BYTES


def prune(index: DataFrame, eps: float, upper: bool = True) -> DataFrame:
    """The index without pruned terms.  Leaves stay, as they still count as instances.

    The words are spread and met with the keep-list, which is broadcast while it has been measured to be small.
    """
    if eps <= 0:
        return index
    kept = materialize(kept_terms(index, eps, upper)).select("path", "term", F.lit(True).alias("kept"))
    each = index.select("entity", "dewey", "path", F.explode_outer("terms").alias("term"))
    met = each.join(F.broadcast(kept) if _kept_small(kept) else kept, ["path", "term"], "left")
    return met.groupBy("entity", "dewey", "path").agg(F.collect_list(F.when(F.col("kept"), F.col("term"))).alias("terms"))


def term_ids(counts: DataFrame) -> DataFrame:
    """term, term_id: 64-bit ids in the order of the terms, so that ties are broken as by the words.  To be stored once."""
    return counts.select("term").distinct().repartitionByRange("term").sortWithinPartitions("term").withColumn("term_id", F.monotonically_increasing_id())


def build_index(index: DataFrame, kept: DataFrame) -> DataFrame:
    """The stored index that builds read: entity, dewey, path, terms (ids of the kept words), bucketed by entity.

    ``index`` is a stored table of word arrays, ``kept`` has path and term.  Words are keyed and pruned by one join, and
    come together again where the entity's bucket is, or short values as a whole; leaves without a kept word stay.
    """
    known = materialize(kept.select("path", "term").join(term_ids(kept), "term"))
    buckets = max(index.sparkSession.sparkContext.defaultParallelism, min(MOST_BUCKETS, index.count() // BUCKET_LEAVES + 1))
    known = F.broadcast(known) if _kept_small(known) else known
    if (index.agg(F.max(F.size("terms"))).first()[0] or 0) <= SHORT_TERMS:  # few values, so each is keyed once
        each = index.select("path", F.col("terms").alias("value")).distinct().select("path", "value", F.explode_outer("value").alias("term"))
        values = materialize(each.join(known, ["path", "term"], "left").groupBy("path", "value").agg(F.collect_list("term_id").alias("terms")))
        small = (values.agg(F.sum(F.octet_length(F.array_join("value", " ")) + 16 * F.size("terms") + 128)).first()[0] or 0) <= BROADCAST_BYTES
        met = index.withColumnRenamed("terms", "value").join(F.broadcast(values) if small else values.hint("merge"), ["path", "value"])
        return bucketed(met.select("entity", "dewey", "path", "terms").repartition(buckets, "entity"), "entity", buckets)
    each = index.select("entity", "dewey", "path", F.explode_outer("terms").alias("term"))
    dealt = each.join(known, ["path", "term"], "left").select("entity", "dewey", "path", "term_id").repartition(buckets, "entity")
    return bucketed(dealt.groupBy("entity", "dewey", "path").agg(F.collect_list("term_id").alias("terms")), "entity", buckets)


def node_types(leaves: DataFrame) -> DataFrame:
    """tag, leaves and distinct paths of it."""
    return leaves.groupBy(F.element_at(F.split("path", "/"), -1).alias("tag")).agg(F.count(F.lit(1)).alias("n_leaves"), F.countDistinct("path").alias("n_paths"))
