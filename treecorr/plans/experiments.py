"""The experiments: build cost by pruning, sweeps, effectiveness of all methods on the planted workloads."""

from __future__ import annotations

import time
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treecorr.functions.store import at_once, materialize, shared_dir
from treecorr.operators import baselines, joins, leafindex, metrics, search
from treecorr.plans import builder, workloads
from treecorr.sources import trees

#: Pruning thresholds and weights of the published sweeps.
EPSILONS, BETAS, ALPHAS, KS = (0.0, 0.001, 0.01, 0.02, 0.03), (0.25, 0.5, 1.0, 2.0, 4.0), (0.0, 0.8, 1.0), (1, 10, 50, 100)


def build_times(spark: SparkSession, sf_dir: str, names=("order", "doc_flat", "customer"), max_size: int = 2, epsilons=EPSILONS) -> DataFrame:
    """tree, eps, seconds, patterns of building each affinity table."""
    rows = []
    for name in names:
        leaves = trees.leaves(spark, sf_dir, name)
        for eps in epsilons:
            began = time.time()
            n = builder.build_affinity(spark, leaves, max_size, eps, repeated=trees.REPEATED.get(name)).count()
            rows.append((name, eps, time.time() - began, n))
    return spark.createDataFrame(rows, "tree string, eps double, seconds double, patterns long")


def scale_times(spark: SparkSession, folders: list[str], tree: str = "doc_flat", max_size: int = 2, eps: float = 0.01) -> DataFrame:
    """folder, leaves, seconds, patterns: the same build over tables of several sizes."""
    rows = []
    for folder in folders:
        leaves = trees.leaves(spark, folder, tree)
        began = time.time()
        n = builder.build_affinity(spark, leaves, max_size, eps, repeated=trees.REPEATED.get(tree, set())).count()
        rows.append((folder.rstrip("/").split("/")[-1], leaves.count(), time.time() - began, n))
    return spark.createDataFrame(rows, "folder string, leaves long, seconds double, patterns long")


def affinity_bytes(spark: SparkSession, sf_dir: str, tree: str, max_size: int = 2, eps: float = 0.01) -> DataFrame:
    """tree, patterns, bytes of the stored affinity table."""
    path = f"{shared_dir(spark)}/affinity-{uuid.uuid4().hex}"
    builder.save_affinity(builder.build_affinity(spark, trees.leaves(spark, sf_dir, tree), max_size, eps, repeated=trees.REPEATED.get(tree, set())), path)
    made = (tree, builder.load_affinity(spark, path).count(), metrics.stored_bytes(spark, path))
    return spark.createDataFrame([made], "tree string, patterns long, bytes long")


def eps_sweep(spark: SparkSession, sf_dir: str, tree: str, epsilons=EPSILONS) -> DataFrame:
    """eps, path, terms kept: what pruning leaves for the pair joins, with its exceptions."""
    index = materialize(leafindex.leaf_index(trees.leaves(spark, sf_dir, tree)))
    counts = materialize(leafindex.path_terms(index))
    total, out = counts.groupBy("path").agg(F.count(F.lit(1)).alias("terms")), None
    for eps in epsilons:
        kept = (counts if eps <= 0 else leafindex.kept_terms(index, eps, counts=counts)).groupBy("path").agg(F.count(F.lit(1)).alias("kept"))
        made = total.join(kept, "path", "left").select(F.lit(float(eps)).alias("eps"), "path", F.coalesce("kept", F.lit(0)).alias("kept"), "terms")
        out = made if out is None else out.unionByName(made)
    return out


def sweep(spark: SparkSession, sf_dir: str, tree: str, option: str, values, max_size: int = 2, **fixed) -> DataFrame:
    """pattern, score for each value of one option of the build (k, g, eps, max_size, select_by, unit, symmetric)."""
    leaves, out = trees.leaves(spark, sf_dir, tree), None
    for v in values:
        options = {"max_size": max_size, "repeated": trees.REPEATED.get(tree, set())} | fixed | {option: v}
        made = builder.build_affinity(spark, leaves, **options).select(F.lit(option).alias("option"), F.lit(str(v)).alias("setting"), "pattern", "size", F.round("score", 6).alias("score"))
        out = made if out is None else out.unionByName(made)
    return out


def shortcut(spark: SparkSession, sf_dir: str, tree: str, kind: str, level: float) -> DataFrame:
    """Pair scores under a mining shortcut that doesn't fit the task: only frequent terms, a score cutoff, or a sample."""
    leaves = trees.leaves(spark, sf_dir, tree)
    index = leafindex.leaf_index(leaves)
    if kind == "frequent_only":
        index = leafindex.prune(index, level, upper=False)
    if kind == "sample":
        index = index.filter(F.pmod(F.xxhash64("entity"), F.lit(1000)) < int(1000 * level))
    pairs = builder.candidate_patterns(leaves, trees.REPEATED.get(tree, set()), 2)[2]
    from treecorr.operators import correlation

    terms = correlation.total_correlation(joins.subset_counts(joins.instances(index, pairs), 2), 2)
    return correlation.pattern_scores(terms.filter(F.col("ratio") >= level) if kind == "score_cutoff" else terms, 2)


def runs(spark: SparkSession, sf_dir: str, tree: str, which: str = "", eps: float = 0.03, alpha: float = 0.8, max_size: int = 5, mixed: str = "raw") -> tuple[DataFrame, DataFrame]:
    """(run, relevant) of all methods on the planted queries of a tree.  run: method, query_id, answer_key, rank.

    Both affinity tables hold the patterns of the candidate answers, of every size up to ``max_size``; the node rank, the
    leaf norms and the type counts are those of the whole tree.
    """
    leaves = materialize(trees.leaves(spark, sf_dir, tree))
    queries = workloads.planted(spark, tree, which)
    found = materialize(search.matches(leaves))
    hits = materialize(search.lookup(found, queries))
    answers = materialize(search.with_pattern(search.candidates(hits, queries, max_size)))
    names = {r["pattern"] for r in answers.select("pattern").distinct().collect()}  # schema-sized
    affinity = lambda m: lambda: materialize(builder.affinity_of(leaves, names, eps, measure=m))

    def ranked_nodes() -> tuple[DataFrame, DataFrame]:
        all_nodes = materialize(trees.node_places(leaves))
        ranks = materialize(baselines.node_rank(all_nodes))
        inside = leaves.join(search.covering_entities(hits, queries).select("entity").distinct(), "entity", "left_semi")  # no other owns a match
        return (
            materialize(baselines.exclusive_lca_ranked(hits, queries, ranks, baselines.word_places(inside, queries))),
            materialize(baselines.type_inferred(hits, queries, baselines.type_nodes(all_nodes))),
        )

    pa, va, scored, (elca, typed), norms = at_once(affinity("presence"), affinity("value"), lambda: materialize(search.content_scores(answers, hits, search.type_sizes(leaves))), ranked_nodes, lambda: baselines.leaf_norms(found, hits))
    unranked = lambda d: search._ranked(d.withColumn("score", F.lit(1.0)))
    node_run = lambda nodes, below=False: unranked(baselines.as_answers(nodes, answers, below))
    by_node = lambda nodes, below: search._ranked(_scored_by_node(nodes, answers, below))
    methods = {
        "presence_affinity": lambda: search.rank_structural(answers, pa, mixed),
        "value_affinity": lambda: search.rank_structural(answers, va, mixed),
        "blended": lambda: search.rank_blended(scored, pa, alpha),
        "content": lambda: search.rank_content(scored),
        "all_lca": lambda: unranked(answers),
        "smallest_lca": lambda: node_run(baselines.smallest_lca(hits, queries)),
        "max_match": lambda: node_run(baselines.max_match(hits, queries).select("query_id", "node").distinct()),
        "compact_valuable": lambda: unranked(baselines.compact_valuable(answers, hits, queries)),
        "interconnected": lambda: baselines.interconnected(answers, hits, queries, norms),
        "exclusive_lca": lambda: by_node(elca, False),
        "type_inferred": lambda: by_node(typed, True),
    }
    made = lambda name: lambda: materialize(methods[name]().select(F.lit(name).alias("method"), "query_id", "answer_key", "rank"))
    *own, relevant = at_once(*map(made, methods), lambda: materialize(workloads.relevant_answers(hits, queries)))
    out = own[0]
    for x in own[1:]:
        out = out.unionByName(x)
    return out, relevant


def _scored_by_node(found: DataFrame, answers: DataFrame, below: bool) -> DataFrame:
    root = F.slice(F.col("leaves")[0]["dewey"], 1, F.col("lca_level") + 1)
    own = answers.withColumn("root", root)
    nodes = found.select("query_id", "node", "score").withColumn("entity", F.get("node", F.lit(1)))
    fits = (F.slice("root", 1, F.size("node")) == F.col("node")) if below else (F.col("root") == F.col("node"))
    return own.join(nodes, ["query_id", "entity"]).filter(fits).groupBy("query_id", "answer_key", "size").agg(F.max("score").alias("score"))


def effectiveness(spark: SparkSession, sf_dir: str, tree: str | tuple[str, ...], which: str = "", **options) -> DataFrame:
    """method, precision, recall, F for each weight of ``BETAS``, map, queries; means over the queries of all given trees."""
    run = relevant = None
    for name in (tree,) if isinstance(tree, str) else tree:  # one by one, as their shuffles are large
        own = runs(spark, sf_dir, name, which, **options)
        run, relevant = own if run is None else (run.unionByName(own[0]), relevant.unionByName(own[1]))
    means = materialize(metrics.mean_precision_recall(metrics.precision_recall(run, relevant)))
    f = metrics.f_measure(means, list(BETAS)).groupBy("method").pivot("beta", list(BETAS)).agg(F.first("f")).select("method", *[F.col(f"`{b}`").alias(f_name(b)) for b in BETAS])
    ap = metrics.mean_average_precision(metrics.average_precision(run, relevant, "all")).select("method", "map")
    return means.join(f, "method").join(ap, "method").select("method", *[F.round(c, 6).alias(c) for c in ("precision", "recall", *map(f_name, BETAS), "map")], "queries")


def f_name(beta: float) -> str:
    """f025, f05, f1, f2, f4."""
    return f"f{beta:g}".replace(".", "")


def ranking_stable(spark: SparkSession, sf_dir: str, tree: str, which: str, epsilons=EPSILONS, mixed: str = "raw") -> DataFrame:
    """eps, query_id, same, tau: whether pruning at each threshold keeps the order of the answers, and Kendall's tau to the
    unpruned one."""
    leaves, queries = materialize(trees.leaves(spark, sf_dir, tree)), workloads.planted(spark, tree, which)
    hits = materialize(search.lookup(search.matches(leaves), queries))
    answers = materialize(search.with_pattern(search.candidates(hits, queries)))
    names = {r["pattern"] for r in answers.select("pattern").distinct().collect()}
    held = builder.words_of(builder.leaves_of(leaves, names))
    ranked = {e: materialize(search.rank_structural(answers, builder.affinity_of(leaves, names, e, held=held), mixed).select("query_id", "answer_key", "rank")) for e in epsilons}
    out = None
    for e in epsilons[1:]:
        plain = ranked[epsilons[0]]
        made = metrics.same_ranking(plain, ranked[e]).join(metrics.kendall_tau(plain, ranked[e]), "query_id", "left").select(F.lit(e).alias("eps"), "query_id", "same", F.round("tau", 6).alias("tau"))
        out = made if out is None else out.unionByName(made)
    return out
