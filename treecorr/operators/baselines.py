"""Competing answer semantics and rankings, as the public literature defines them.

Node answers are found with keyword masks over ancestors; leaf-set answers are filtered candidates.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treecorr.functions import dewey as D
from treecorr.functions.store import materialize
from treecorr.operators.search import _ranked, by_shape

_MASK = "bit_or(shiftleft(1L, pos))"


def node_masks(hits: DataFrame) -> DataFrame:
    """query_id, node, mask of the keywords below it, for every ancestor of a hit but the database root."""
    up = F.transform(F.sequence(F.lit(2), F.size("dewey")), lambda n: F.slice("dewey", 1, n))
    return hits.select("query_id", "pos", F.explode(up).alias("node")).groupBy("query_id", "node").agg(F.expr(_MASK).alias("mask"))


def _whole(queries: DataFrame) -> DataFrame:
    return F.broadcast(queries.groupBy("query_id").agg(F.expr(_MASK).alias("whole")))


def covering_nodes(hits: DataFrame, queries: DataFrame) -> DataFrame:
    return node_masks(hits).join(_whole(queries), "query_id").filter("mask = whole").select("query_id", "node")


def smallest_lca(hits: DataFrame, queries: DataFrame) -> DataFrame:
    """Covering nodes without a covering node below them."""
    covering = covering_nodes(hits, queries)
    above = covering.filter("size(node) > 2").select("query_id", F.explode(F.transform(F.sequence(F.lit(2), F.size("node") - 1), lambda n: F.slice("node", 1, n))).alias("node")).distinct()
    return covering.join(above, ["query_id", "node"], "left_anti")


def owned_matches(hits: DataFrame, queries: DataFrame) -> DataFrame:
    """Each hit with ``low``: its deepest covering ancestor-or-self."""
    up = hits.select("query_id", "pos", "dewey", "path", F.explode(F.transform(F.sequence(F.lit(2), F.size("dewey")), lambda n: F.slice("dewey", 1, n))).alias("node"))
    return up.join(covering_nodes(hits, queries), ["query_id", "node"]).groupBy("query_id", "pos", "dewey", "path").agg(F.max_by("node", F.size("node")).alias("low"))


def exclusive_lca(hits: DataFrame, queries: DataFrame) -> DataFrame:
    """Nodes that still hold all keywords without the matches of covering nodes below them."""
    own = owned_matches(hits, queries).groupBy("query_id", F.col("low").alias("node")).agg(F.expr(_MASK).alias("mask"))
    return own.join(_whole(queries), "query_id").filter("mask = whole").select("query_id", "node")


def max_match(hits: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, node, dewey: matches below each smallest covering node that survive pruning of children whose keywords a
    sibling has and more."""
    roots = smallest_lca(hits, queries)
    masks = node_masks(hits).withColumn("parent", F.slice("node", 1, F.size("node") - 1))
    sibling = masks.select("query_id", "parent", F.col("mask").alias("other")).distinct()
    pruned = masks.join(sibling, ["query_id", "parent"]).filter("mask <> other AND (mask & other) = mask").select("query_id", F.col("node").alias("gone")).distinct()
    inside = hits.select("query_id", "dewey").distinct().withColumn("node", F.explode(F.transform(F.sequence(F.lit(2), F.size("dewey")), lambda n: F.slice("dewey", 1, n)))).join(roots, ["query_id", "node"])
    way = inside.filter("size(dewey) > size(node)").select("query_id", "node", "dewey", F.explode(F.transform(F.sequence(F.size("node") + 1, F.size("dewey")), lambda n: F.slice("dewey", 1, n))).alias("gone"))
    bad = way.join(pruned, ["query_id", "gone"], "left_semi").select("query_id", "node", "dewey").distinct()
    return inside.join(bad, ["query_id", "node", "dewey"], "left_anti").select("query_id", "node", "dewey")


def interconnected_shape(paths: list[str], meets: list[int], star: bool = False) -> bool:
    """No two different inner nodes with one label on the path between two matches, its ends apart; for all pairs of
    matches, or with ``star`` for the first one and each other."""
    labels = [p.split("/") for p in paths]
    for i in range(1 if star else len(paths)):
        for j in range(i + 1, len(paths)):
            level = min(meets[i:j])
            inner = labels[i][level:-1] + labels[j][level + 1 : -1]
            if len(set(inner)) < len(inner):
                return False
    return True


def homogeneous_shape(paths: list[str], meets: list[int]) -> bool:
    """No label repeats among the inner nodes of two different branches below the common ancestor."""
    if not meets:
        return True
    below = min(meets) + 1
    inner = [set(p.split("/")[below:-1]) for p in paths]
    return all(not inner[i] & inner[j] or min(meets[i:j]) >= below for i in range(len(paths)) for j in range(i + 1, len(paths)))


def leaf_norms(found: DataFrame, hits: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """From an inverted list: (term, ilf) and, stored, (entity, dewey, most, norm) of every leaf, or of those that are hit.

    ilf is the log of one more than the number of leaves over those that hold the word; ``most`` how often the leaf's
    commonest word occurs; ``norm`` the length of its vector of (tf / most) * ilf.  None of them depends on what is asked.
    """
    n = found.select("entity", "dewey").distinct().agg(F.count(F.lit(1)).alias("leaves"))
    ilf = materialize(found.groupBy("term").agg(F.count(F.lit(1)).alias("held")).crossJoin(F.broadcast(n)).select("term", F.log1p(F.col("leaves") / F.col("held")).alias("ilf")))
    asked = found if hits is None else found.join(hits.select("entity", "dewey").distinct(), ["entity", "dewey"], "left_semi")
    sums = asked.join(ilf, "term").groupBy("entity", "dewey").agg(F.max("tf").alias("most"), F.sum(F.pow(F.col("tf") * F.col("ilf"), F.lit(2))).alias("x"))
    return ilf, materialize(sums.select("entity", "dewey", "most", (F.sqrt("x") / F.col("most")).alias("norm")))


def interconnected(answers: DataFrame, hits: DataFrame, queries: DataFrame, norms: tuple[DataFrame, DataFrame], a: float = 1.0, b: float = 1.0, c: float = 0.1, star: bool = False) -> DataFrame:
    """Candidate answers whose matches are pairwise interconnected, by similarity over size.

    The similarity is the sum over the answer's leaves of the cosine between the leaf and the query, the size the number of
    the answer's nodes.  ``norms`` comes from ``leaf_norms`` over the whole tree, so a query scores alike in any batch.
    """
    kept = by_shape(answers, linked=("boolean", lambda paths, meets: interconnected_shape(paths, meets, star))).filter("linked").drop("linked")
    ilf, leaves = norms
    words = queries.groupBy("query_id").agg(F.count(F.lit(1)).alias("words"))
    known = hits.join(F.broadcast(ilf.join(F.broadcast(queries.select("term").distinct()), "term")), "term").join(leaves, ["entity", "dewey"])
    each = known.groupBy("query_id", "dewey").agg(F.sum(F.col("tf") / F.col("most") * F.col("ilf") / F.col("norm")).alias("x"))
    nodes = F.size(F.array_distinct(F.flatten(F.transform("leaves", lambda x: F.transform(F.sequence(F.col("lca_level") + 1, F.size(x["dewey"])), lambda n: F.slice(x["dewey"], 1, n))))))
    spread = kept.withColumn("nodes", nodes).select("query_id", "answer_key", "size", "nodes", "lca_level", F.explode("leaves").alias("leaf")).select("query_id", "answer_key", "size", "nodes", "lca_level", "leaf.dewey")
    sim = spread.join(each, ["query_id", "dewey"]).groupBy("query_id", "answer_key", "size", "nodes").agg(F.sum("x").alias("x"), F.count_if(F.size("dewey") - 1 == F.col("lca_level")).alias("nested"))
    sim = sim.join(F.broadcast(words), "query_id").withColumn("sim", F.col("x") / F.sqrt("words"))
    return _ranked(sim.withColumn("score", F.pow("sim", F.lit(a)) / F.pow("nodes", F.lit(b)) * (1 + c * F.col("nested"))))


def compact_valuable(answers: DataFrame, hits: DataFrame, queries: DataFrame) -> DataFrame:
    """Candidates whose branches share no inner label and whose matches no lower covering node claims."""
    low = owned_matches(hits, queries).select("query_id", "dewey", "low").distinct()
    spread = answers.select("query_id", "answer_key", "lca_level", F.explode("leaves").alias("leaf")).select("query_id", "answer_key", "lca_level", "leaf.dewey")
    claimed = spread.join(low, ["query_id", "dewey"]).filter(F.size("low") - 1 != F.col("lca_level")).select("query_id", "answer_key").distinct()
    alike = by_shape(answers, alike=("boolean", homogeneous_shape)).filter("alike").drop("alike")
    return alike.join(claimed, ["query_id", "answer_key"], "left_anti")


def _spread_ranks(n: int, tops: int, rounds: int, down: float, up: float, root: list[float] | None):
    """One partition of whole entities through all rounds, with numpy.  Without ``root`` (its rank in each round) it gives what the
    level-1 nodes sum up to, apart from the root's influence and per unit of it; with ``root`` the final ranks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(batches)
        if not held:
            return
        t = pa.Table.from_batches(held)
        ids, above = (t[c].to_numpy() for c in ("id", "above"))
        order = np.argsort(ids)
        at = order[np.minimum(np.searchsorted(ids, above, sorter=order), len(ids) - 1)]
        inner = np.flatnonzero(ids[at] == above)  # all others are at level 1
        parent, top = at[inner], np.setdiff1d(np.arange(len(ids)), inner)
        share = down / np.bincount(parent, minlength=len(ids))[parent]

        def flow(e: np.ndarray) -> np.ndarray:
            out = up * np.bincount(parent, e[inner], len(ids))
            out[inner] += share * e[parent]
            return out

        e, unit = np.full(len(ids), 1.0 / n), np.zeros(len(ids))
        unit[top] = down / tops
        plain, per_unit = [], []
        for k in range(rounds):
            plain.append(float(e[top].sum()))
            per_unit.append(float(unit[top].sum()))
            e = flow(e) + (1 - down - up) / n
            if root is None:
                unit = flow(unit)
            else:
                e[top] += down / tops * root[k]
        if root is None:
            yield pa.RecordBatch.from_arrays([pa.array(range(rounds), pa.int32()), pa.array(plain), pa.array(per_unit)], names=["k", "plain", "per_unit"])
        else:
            yield from pa.table({"node": t["node"], "score": pa.array(e)}).to_batches()

    return run


def node_rank(all_nodes: DataFrame, rounds: int = 20, down: float = 0.425, up: float = 0.425) -> DataFrame:
    """node, score: rank that flows along containment both ways, over the whole tree.

    Only the database root joins entities, and its influence is linear.  So each partition of whole entities goes through all
    rounds by itself, for its own part and for the part per unit of the root's rank; their sums give the root's rank in each
    round, and with it a second pass gives all ranks.  Two shuffles by entity stand for ``rounds`` of them.  (Changes shrink
    by 0.85 a round, so a tolerance of 1e-6 would not end twenty rounds early.)
    """
    tree = all_nodes.select("entity", F.col("dewey").alias("node"), F.xxhash64("dewey").alias("id"), F.xxhash64("parent").alias("above"))
    sizes = tree.agg(F.count(F.lit(1)).alias("n"), F.count_if(F.size("node") == 2).alias("tops")).first()
    n, tops = max(sizes["n"], 1), max(sizes["tops"], 1)
    below = tree.filter(F.size("node") > 1).repartition("entity")
    sums = below.select("id", "above").mapInArrow(_spread_ranks(n, tops, rounds, down, up, None), "k int, plain double, per_unit double")
    by_round = {r["k"]: r for r in sums.groupBy("k").agg(F.sum("plain").alias("plain"), F.sum("per_unit").alias("per_unit")).collect()}
    root = [1.0 / n]
    for k in range(rounds if by_round else 0):
        top = by_round[k]["plain"] + sum(root[s] * by_round[k - 1 - s]["per_unit"] for s in range(k))
        root.append((1 - down - up) / n + up * top)
    ranked = below.select("node", "id", "above").mapInArrow(_spread_ranks(n, tops, rounds, down, up, root), "node array<long>, score double")
    return ranked.unionByName(tree.filter(F.size("node") == 1).select("node", F.lit(root[-1]).alias("score")))


def word_places(leaves: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, pos, dewey, place: where each keyword stands in its entity's words, leaf after leaf in document order."""
    cut = leaves.select("entity", "dewey", D.tokens(F.col("value")).alias("w"))
    before = Window.partitionBy("entity").orderBy("dewey").rowsBetween(Window.unboundedPreceding, -1)
    each = cut.withColumn("start", F.coalesce(F.sum(F.size("w")).over(before), F.lit(0))).select("dewey", "start", F.posexplode("w").alias("n", "term"))
    return each.join(F.broadcast(queries.select("query_id", "pos", "term")), "term").select("query_id", "pos", "dewey", (F.col("start") + F.col("n")).alias("place"))


def smallest_windows(owned: DataFrame, places: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, low, width: the fewest neighbouring words that hold all keywords among the matches a node owns."""
    most = queries.agg(F.max("pos")).first()[0] or 0
    at = owned.select("query_id", "dewey", "pos", "low").join(places, ["query_id", "dewey", "pos"])
    w = Window.partitionBy("query_id", "low").orderBy("place", "pos").rowsBetween(Window.unboundedPreceding, 0)
    last = [F.max(F.when(F.col("pos") == k, F.col("place"))).over(w) for k in range(most + 1)]
    held = at.withColumn("last", F.filter(F.array(*last), lambda x: x.isNotNull())).join(F.broadcast(queries.groupBy("query_id").agg(F.count(F.lit(1)).alias("words"))), "query_id")
    return held.filter(F.size("last") == F.col("words")).groupBy("query_id", "low").agg(F.min(F.col("place") - F.array_min("last") + 1).alias("width"))


def exclusive_lca_ranked(hits: DataFrame, queries: DataFrame, ranks: DataFrame, places: DataFrame | None = None, decay: float = 0.8) -> DataFrame:
    """Exclusive answers by the decayed rank of their best match for each keyword, over the smallest window of words that
    holds all keywords (``places`` from ``word_places``; without it all windows count as 1)."""
    own = owned_matches(hits, queries).join(exclusive_lca(hits, queries).withColumnRenamed("node", "low"), ["query_id", "low"])
    each = own.join(ranks.withColumnRenamed("node", "dewey"), "dewey").withColumn("x", F.col("score") * F.pow(F.lit(decay), F.size("dewey") - F.size("low")))
    best = each.groupBy("query_id", "low", "pos").agg(F.max("x").alias("x")).groupBy("query_id", "low").agg(F.sum("x").alias("score"))
    if places is not None:
        best = best.join(smallest_windows(own, places, queries), ["query_id", "low"]).withColumn("score", F.col("score") / F.col("width"))
    w = Window.partitionBy("query_id").orderBy(F.desc(F.round("score", 12)), D.show(F.col("low")))
    return best.select("query_id", F.col("low").alias("node"), "score", F.row_number().over(w).alias("rank"))


def _type_counts(hits: DataFrame) -> DataFrame:
    """query_id, pos, type, f: nodes of each type (label path below the root) that hold the keyword."""
    up = F.transform(F.sequence(F.lit(2), F.size("dewey")), lambda n: F.struct(F.slice("dewey", 1, n).alias("node"), F.array_join(F.slice(F.split("path", "/"), 1, n), "/").alias("type")))
    return hits.select("query_id", "pos", F.explode(up).alias("x")).groupBy("query_id", "pos", F.col("x.type").alias("type")).agg(F.countDistinct("x.node").alias("f"))


def target_types(hits: DataFrame, queries: DataFrame, decay: float = 0.8) -> DataFrame:
    """query_id, type, confidence: which node type (label path) a query is most likely about.

    The log of one more than the product of the type's keyword counts, formed from the sum of their logs so that it can't
    overflow, times a decay by depth.
    """
    words = F.broadcast(queries.groupBy("query_id").agg(F.count(F.lit(1)).alias("words")))
    scored = _type_counts(hits).groupBy("query_id", "type").agg(F.sum(F.log("f")).alias("product"), F.count(F.lit(1)).alias("held")).join(words, "query_id").filter("held = words")
    depth = F.size(F.split("type", "/")) - 1
    scored = scored.withColumn("confidence", (F.col("product") + F.log1p(F.exp(-F.col("product")))) * F.pow(F.lit(decay), depth))
    w = Window.partitionBy("query_id").orderBy(F.desc(F.round("confidence", 9)), "type")
    return scored.withColumn("r", F.row_number().over(w)).filter("r = 1").select("query_id", "type", "confidence")


def type_inferred(hits: DataFrame, queries: DataFrame, type_nodes: DataFrame, conjunctive: bool = True, decay: float = 0.8) -> DataFrame:
    """Instances of the inferred type that hold the keywords (at least one without ``conjunctive``), by a bottom-up score.

    A type's via weight is the log of one more than the sum of its keyword counts.  A leaf scores the sum over its keywords
    of via * ln(1 + N / (1 + f)) * (1 + ln tf) over the length of its word weights; an inner node the sum of its children,
    each times its type's via weight, over the square root of their number.  ``type_nodes`` has the nodes of each type.
    """
    f = materialize(_type_counts(hits))
    via = materialize(f.groupBy("query_id", "type").agg(F.log1p(F.sum("f").cast("double")).alias("via")))
    best = F.broadcast(materialize(target_types(hits, queries, decay)).withColumn("level", F.size(F.split("type", "/"))).select("query_id", F.col("type").alias("target"), "level"))
    inside = hits.join(best, "query_id").filter((F.col("path") == F.col("target")) | F.col("path").startswith(F.concat("target", F.lit("/"))))
    own = inside.withColumnRenamed("path", "type").join(F.broadcast(f), ["query_id", "pos", "type"]).join(F.broadcast(type_nodes), "type").join(F.broadcast(via), ["query_id", "type"])
    weight = F.log1p(F.col("n_nodes") / (1 + F.col("f"))) * (1 + F.log(F.col("tf").cast("double")))
    level = materialize(own.groupBy("query_id", "level", "type", F.col("dewey").alias("node")).agg((F.first("via") * F.sum(weight) / F.sqrt(F.sum(weight * weight))).alias("score"), F.expr(_MASK).alias("mask")))
    deepest = inside.agg(F.max(F.size("dewey"))).first()[0] or 0
    for depth in range(deepest, 2, -1):  # levels of the tree: children at one depth flow into their parents
        low = level.filter((F.size("node") == depth) & (F.size("node") > F.col("level")))
        up = low.join(F.broadcast(via), ["query_id", "type"]).select(
            "query_id", "level", F.array_join(F.slice(F.split("type", "/"), 1, depth - 1), "/").alias("type"), F.slice("node", 1, depth - 1).alias("node"), (F.col("score") * F.col("via")).alias("score"), "mask"
        )
        up = up.groupBy("query_id", "level", "type", "node").agg((F.sum("score") / F.sqrt(F.count(F.lit(1)).cast("double"))).alias("score"), F.expr("bit_or(mask)").alias("mask"))
        level = materialize(level.filter((F.size("node") < depth) | (F.size("node") == F.col("level"))).unionByName(up))
    per = level.join(_whole(queries), "query_id")
    per = per.filter("mask = whole") if conjunctive else per
    w = Window.partitionBy("query_id").orderBy(F.desc(F.round("score", 9)), D.show(F.col("node")))
    return per.select("query_id", "node", "score", F.row_number().over(w).alias("rank"))


def type_nodes(all_nodes: DataFrame) -> DataFrame:
    """type (label path), n_nodes."""
    return all_nodes.groupBy(F.col("path").alias("type")).agg(F.count(F.lit(1)).alias("n_nodes"))


def as_answers(nodes: DataFrame, answers: DataFrame, below: bool = False) -> DataFrame:
    """Candidate answers that a node answer stands for: those whose common ancestor is the node (or lies below it)."""
    root = F.slice(F.col("leaves")[0]["dewey"], 1, F.col("lca_level") + 1)
    own = answers.withColumn("root", root)
    if below:
        both = own.join(nodes.withColumn("entity", F.get("node", F.lit(1))), ["query_id", "entity"]).filter(D.is_ancestor(F.col("node"), F.col("root")))
        return both.select(*answers.columns).distinct()
    return own.join(nodes.select("query_id", F.col("node").alias("root")).distinct(), ["query_id", "root"], "left_semi").select(*answers.columns)


def length_penalised(named: DataFrame, affinity: DataFrame, mean_length: DataFrame) -> DataFrame:
    """Value affinity divided by the mean length of the pattern's fields: the remedy that cannot work."""
    spread = named.select("query_id", "answer_key", F.explode(F.transform("leaves", lambda x: x["path"])).alias("path")).join(F.broadcast(mean_length), "path").groupBy("query_id", "answer_key").agg(F.avg("mean_len").alias("length"))
    return _ranked(named.join(F.broadcast(affinity.select("pattern", "score")), "pattern").filter("score > 0").join(spread, ["query_id", "answer_key"]).withColumn("score", F.col("score") / F.col("length")))
