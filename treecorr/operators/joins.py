"""Instances of patterns by exact-level joins inside an entity, and what is counted over them.

Patterns are data: all patterns of one size run in one plan, the leaf index joined with a broadcast table of them.  As no
useful pattern meets at the database root, every join is on the entity.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treecorr.functions import dewey as D
from treecorr.functions.patterns import Pattern
from treecorr.functions.store import materialize


def specs(spark: SparkSession, patterns: list[Pattern]) -> DataFrame:
    """pattern, p1..pn, l12, l13, ...: the level at which each two leaves meet; same: whether the first two paths have one
    label right below that level, so that their leaves must part there."""
    n = patterns[0].size
    pairs = list(combinations(range(n), 2))
    below = lambda p, k: "/".join(p.paths[k].split("/")[: p.level(0, 1) + 2])
    rows = [(p.name, *p.paths, *[p.level(i, j) for i, j in pairs], n > 1 and below(p, 0) == below(p, 1)) for p in patterns]
    return spark.createDataFrame(rows, ", ".join(["pattern string", *[f"p{i + 1} string" for i in range(n)], *[f"l{i + 1}{j + 1} int" for i, j in pairs], "same boolean"]))


def _used(index: DataFrame, patterns: list[Pattern]) -> DataFrame:
    return index.filter(F.col("path").isin(*sorted({q for p in patterns for q in p.paths})))


def instances(index: DataFrame, patterns: list[Pattern], symmetric: str = "ordered") -> DataFrame:
    """pattern, entity, d1..dn, t1..tn (term arrays).  A repeated path yields each set of leaves in every order, or once
    with ``unordered``; the leaves are always distinct, every two of them checked.

    Leaves are never broadcast: a few MB of Parquet can hold millions of them, so the size of the files says too little."""
    n = patterns[0].size
    wanted, index = F.broadcast(specs(index.sparkSession, patterns).drop("same")), _used(index, patterns)
    out = index.select("entity", F.col("path").alias("p1"), F.col("dewey").alias("d1"), F.col("terms").alias("t1")).join(wanted, "p1")
    for j in range(2, n + 1):
        right = index.select("entity", F.col("path").alias(f"p{j}"), F.col("dewey").alias(f"d{j}"), F.col("terms").alias(f"t{j}"))
        out = out.join(right.hint("merge"), ["entity", f"p{j}"])
        for i in range(1, j):
            out = out.filter(D.joins_at(F.col(f"d{i}"), F.col(f"d{j}"), F.col(f"l{i}{j}")))
            if symmetric == "unordered":
                out = out.filter((F.col(f"p{i}") != F.col(f"p{j}")) | (F.col(f"d{i}") < F.col(f"d{j}")))
    return out.select("pattern", "entity", *[f"d{i}" for i in range(1, n + 1)], *[f"t{i}" for i in range(1, n + 1)])


def instance_counts(found: DataFrame) -> DataFrame:
    return found.groupBy("pattern").agg(F.count(F.lit(1)).alias("n_inst"))


def marginal(found: DataFrame, leaves: tuple[int, ...], n: int, occurrence: bool = False) -> DataFrame:
    """pattern, w.., c: instances of the pattern whose chosen leaves hold the words, counted inside the pattern.

    Instances are first counted by the chosen leaves, so each leaf's words are spread once however often it takes part;
    with all leaves chosen each instance is on its own already.
    With ``occurrence`` an instance counts once for every combination of words of the other leaves.
    """
    weight = F.lit(1)
    for i in range(1, n + 1):
        if occurrence and i not in leaves:
            weight = weight * F.size(f"t{i}")
    if len(leaves) == n:
        held = found.select("pattern", F.lit(1).cast("long").alias("c"), *[f"d{i}" for i in leaves], *[f"t{i}" for i in leaves])
    else:
        held = found.groupBy("pattern", *[f"d{i}" for i in leaves]).agg(F.sum(weight.cast("long")).alias("c"), *[F.first(f"t{i}").alias(f"t{i}") for i in leaves])
    for i in leaves:
        held = held.withColumn(f"w{i}", F.explode(f"t{i}")).drop(f"t{i}", f"d{i}")
    return held.groupBy("pattern", *[f"w{i}" for i in leaves]).agg(F.sum("c").alias("c_" + "".join(map(str, leaves))))


def subset_counts(found: DataFrame, n: int, occurrence: bool = False) -> DataFrame:
    """pattern, w1..wn, n_inst and c_S for every set S of leaves: the join table with all its marginals.

    Only tuples that occur together are terms, so the full counts drive and the others are joined to them.
    """
    full = tuple(range(1, n + 1))
    if occurrence:
        size = F.lit(1)
        for i in full:
            size = size * F.size(f"t{i}")
        total = found.groupBy("pattern").agg(F.sum(size.cast("long")).alias("n_inst"))
    else:
        total = instance_counts(found)
    out = marginal(found, full, n, occurrence).join(F.broadcast(total), "pattern")
    for k in range(n - 1, 0, -1):
        for s in combinations(full, k):
            out = out.join(marginal(found, s, n, occurrence), ["pattern", *[f"w{i}" for i in s]])
    return out


def pair_counts_factorised(index: DataFrame, patterns: list[Pattern], words: list[DataFrame] | None = None) -> DataFrame:
    """pattern, w1, w2, c_12 without materialised instances: products of counts under each common ancestor, less the
    products under its children where the leaves must part.  ``words``: the (pattern, w1) and (pattern, w2) that count."""
    wanted = F.broadcast(specs(index.sparkSession, patterns))
    each = _used(index, patterns).select("entity", "path", "dewey", F.explode("terms").alias("w"))

    def side(i: int, deeper: int) -> DataFrame:
        at = F.slice("dewey", 1, F.col("l12") + 1 + deeper)
        own = each.withColumnRenamed("path", f"p{i}").withColumnRenamed("w", f"w{i}").join(wanted.filter("same") if deeper else wanted, f"p{i}")
        own = own if words is None else own.join(words[i - 1], ["pattern", f"w{i}"], "left_semi")
        return own.groupBy("pattern", "entity", at.alias("at"), f"w{i}").agg(F.count(F.lit(1)).alias(f"c{i}"))

    def products(deeper: int) -> DataFrame:
        both = side(1, deeper).join(side(2, deeper), ["pattern", "entity", "at"])
        return both.groupBy("pattern", "w1", "w2").agg(F.sum(F.col("c1") * F.col("c2")).alias(f"x{deeper}"))

    if not any(a.split("/")[: p.level(0, 1) + 2] == b.split("/")[: p.level(0, 1) + 2] for p in patterns for a, b in [p.paths]):
        return products(0).select("pattern", "w1", "w2", F.col("x0").alias("c_12"))
    both = products(0).join(products(1), ["pattern", "w1", "w2"], "left")
    return both.select("pattern", "w1", "w2", (F.col("x0") - F.coalesce("x1", F.lit(0))).alias("c_12")).filter("c_12 > 0")


def pair_singles(index: DataFrame, patterns: list[Pattern]) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(pattern, n_inst), (pattern, w1, c_1), (pattern, w2, c_2), in work that is linear in the words: for each word of one
    leaf the number of other leaves it meets, from the leaves' counts under each ancestor."""
    wanted = F.broadcast(specs(index.sparkSession, patterns))
    leaves = _used(index, patterns).select("entity", "path", "dewey", "terms")

    def met(i: int, j: int) -> DataFrame:
        """Leaves of side i with ``m``, the leaves of side j that they meet."""
        own = leaves.withColumnRenamed("path", f"p{i}").join(wanted, f"p{i}")
        other = leaves.select("entity", F.col("path").alias(f"p{j}"), "dewey").join(wanted, f"p{j}")
        at = lambda deeper: F.slice("dewey", 1, F.col("l12") + 1 + deeper)
        under = lambda deeper, of: of.groupBy("pattern", "entity", at(deeper).alias(f"at{deeper}")).agg(F.count(F.lit(1)).alias(f"n{deeper}"))
        own = own.select("pattern", "entity", "terms", at(0).alias("at0"), F.when(F.col("same"), at(1)).alias("at1"))
        own = own.join(under(0, other), ["pattern", "entity", "at0"]).join(under(1, other.filter("same")), ["pattern", "entity", "at1"], "left")
        return own.select("pattern", "terms", (F.col("n0") - F.coalesce("n1", F.lit(0))).alias("m")).filter("m > 0")

    every = None
    for i, own in enumerate((met(1, 2), met(2, 1)), 1):
        words = own.select("pattern", F.lit(i).alias("side"), F.explode("terms").alias("w"), "m")
        every = words if every is None else every.unionByName(words)
        if i == 1:
            every = every.unionByName(own.select("pattern", F.lit(0).alias("side"), F.lit(None).cast(words.schema["w"].dataType).alias("w"), "m"))
    told = materialize(every.groupBy("pattern", "side", "w").agg(F.sum("m").alias("c")))
    one, two = (told.filter(F.col("side") == i).select("pattern", F.col("w").alias(f"w{i}"), F.col("c").alias(f"c_{i}")) for i in (1, 2))
    return told.filter("side = 0").select("pattern", F.col("c").alias("n_inst")), one, two


def pair_work(singles: tuple[DataFrame, DataFrame, DataFrame]) -> dict[str, float]:
    """Pattern name to about how many pairs of words its instances hold, as many entries as patterns."""
    total, one, two = singles
    sums = [x.groupBy("pattern").agg(F.sum(c).alias(f"s_{c}")) for x, c in ((one, "c_1"), (two, "c_2"))]
    rows = total.join(sums[0], "pattern", "left").join(sums[1], "pattern", "left").fillna(0).collect()
    return {r["pattern"]: r["s_c_1"] * r["s_c_2"] / r["n_inst"] for r in rows}


def pair_subset_counts(index: DataFrame, patterns: list[Pattern]) -> DataFrame:
    """What ``subset_counts`` has for pairs, without instance rows."""
    total, one, two = pair_singles(index, patterns)
    return pair_counts_factorised(index, patterns).join(F.broadcast(total), "pattern").join(one, ["pattern", "w1"]).join(two, ["pattern", "w2"])


def symmetric_total(index: DataFrame, path: str, level: int) -> DataFrame:
    """Number of ordered instances of two different leaves of one path that meet at a level, from counts alone."""
    own = index.filter(F.col("path") == path)
    count = lambda deeper: own.groupBy("entity", F.slice("dewey", 1, level + 1 + deeper).alias("at")).agg(F.count(F.lit(1)).alias("c")).agg(F.sum(F.col("c") * F.col("c")).alias(f"x{deeper}"))
    return count(0).crossJoin(F.broadcast(count(1))).select((F.col("x0") - F.col("x1")).alias("n_pairs"))


def pattern_values(leaves: DataFrame, pattern: Pattern) -> DataFrame:
    """entity, d1..dn, v1..vn: the values of all instances of a pattern, as rows."""
    found = instances(leaves.select("entity", "dewey", "path", F.array("value").alias("terms")), [pattern])
    return found.select("entity", *[f"d{i}" for i in range(1, pattern.size + 1)], *[F.col(f"t{i}")[0].alias(f"v{i}") for i in range(1, pattern.size + 1)])


def subtree_values(leaves: DataFrame, level: int) -> DataFrame:
    """node, value: the values below each node of a level, in document order."""
    held = F.sort_array(F.collect_list(F.struct("dewey", "value")))
    return leaves.groupBy(D.ancestor_at(F.col("dewey"), level).alias("node")).agg(held.alias("x")).select("node", F.array_join(F.transform("x", lambda v: v["value"]), " ").alias("value"))


def prefix_strings(leaves: DataFrame) -> DataFrame:
    """entity, prefix: the depth-first string of node numbers of each entity's tree, extended to the root.

    A node's number is the last step of its code; children come in the order of their labels, which their ordinals keep.
    """
    steps = F.transform(F.sequence(F.lit(1), F.size("dewey")), lambda n: F.slice("dewey", 1, n))
    inner = leaves.select("entity", F.explode(steps).alias("node")).distinct()
    ordered = inner.groupBy("entity").agg(F.sort_array(F.collect_list("node")).alias("nodes"))
    after = F.zip_with("nodes", F.concat(F.slice("nodes", 2, F.size("nodes")), F.array(F.slice(F.col("nodes")[0], 1, 1))), lambda x, y: F.struct(x.alias("x"), F.size(y).alias("n")))
    ups = F.transform(after, lambda p: F.concat_ws(" ", F.array(F.element_at(p["x"], -1).cast("string")), F.array_repeat(F.lit("-1"), F.greatest(F.size(p["x"]) - p["n"] + 1, F.lit(0)))))
    return ordered.select("entity", F.regexp_replace(F.array_join(ups, " "), " -1$", "").alias("prefix"))
