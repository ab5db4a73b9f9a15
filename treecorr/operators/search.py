"""Query time: match lists, candidate answers, structural and content ranking, full answers."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treecorr.functions import dewey as D
from treecorr.functions.patterns import Pattern
from treecorr.functions.store import materialize


def matches(leaves: DataFrame) -> DataFrame:
    """The inverted list: term, entity, dewey, path, tf, len (words of the leaf)."""
    words = leaves.select("entity", "dewey", "path", D.tokens(F.col("value")).alias("w"))
    each = words.select("entity", "dewey", "path", F.size("w").alias("len"), F.explode("w").alias("term"))
    return each.groupBy("term", "entity", "dewey", "path", "len").agg(F.count(F.lit(1)).alias("tf"))


def write_matches(found: DataFrame, name: str, buckets: int = 64) -> None:
    """Clustered by term for lookups; the entity order inside serves the joins."""
    found.write.bucketBy(buckets, "term").sortBy("term", "entity").mode("overwrite").saveAsTable(name)


def tag_of(path: str | Column = "path") -> Column:
    return F.element_at(F.split(path, "/"), -1)


def type_stats(found: DataFrame) -> DataFrame:
    """tag, term, occ (occurrences in values of this node type), n_leaves."""
    return found.groupBy(tag_of().alias("tag"), "term").agg(F.sum("tf").alias("occ"), F.count(F.lit(1)).alias("n_leaves"))


def type_sizes(leaves: DataFrame) -> DataFrame:
    """tag, n (leaves with content), avglen (mean words)."""
    return leaves.select(tag_of().alias("tag"), F.size(D.tokens(F.col("value"))).alias("len")).groupBy("tag").agg(F.count(F.lit(1)).alias("n"), F.avg("len").alias("avglen"))


def parse(spark: SparkSession, queries: dict[str, str], stopwords: set[str] = frozenset()) -> DataFrame:
    """query_id, pos, term: keywords cut like values, without stop words and repetitions."""
    import re

    rows = []
    for name, text in queries.items():
        kept = list(dict.fromkeys(w for w in re.split(r"[\W_]+", text.lower()) if w and w not in stopwords))
        rows += [(name, k, w) for k, w in enumerate(kept)]
    return spark.createDataFrame(rows, "query_id string, pos int, term string")


def lookup(found: DataFrame, queries: DataFrame) -> DataFrame:
    """Hits of all queries: query_id, pos, term, entity, dewey, path, tf, len.  The queries are a small table."""
    return found.join(F.broadcast(queries.select("query_id", "pos", "term")), "term")


def covering_entities(hits: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, entity) that hold every keyword, by a bit mask in one aggregation."""
    whole = queries.groupBy("query_id").agg(F.expr("bit_or(shiftleft(1L, pos))").alias("whole"))
    mask = hits.groupBy("query_id", "entity").agg(F.expr("bit_or(shiftleft(1L, pos))").alias("mask"))
    return mask.join(F.broadcast(whole), "query_id").filter("mask = whole").select("query_id", "entity")


def candidates(hits: DataFrame, queries: DataFrame, max_size: int = 5, max_per_term: int | None = None) -> DataFrame:
    """query_id, entity, leaves (distinct, in document order), size, answer_key, lca_level, truncated.

    One leaf for each keyword from one entity, equal leaf sets once.  ``max_per_term`` bounds the leaves of a keyword in
    an entity; entities where it takes effect are marked truncated.
    """
    own = hits.join(covering_entities(hits, queries), ["query_id", "entity"], "left_semi").select("query_id", "entity", "pos", F.struct("dewey", "path").alias("leaf"))
    cut = F.lit(False)
    if max_per_term is not None:
        w = Window.partitionBy("query_id", "entity", "pos")
        own = own.withColumn("r", F.row_number().over(w.orderBy("leaf"))).withColumn("n", F.count(F.lit(1)).over(w)).filter(F.col("r") <= max_per_term)
        cut = F.col("n") > max_per_term
    own = own.withColumn("cut", cut)
    sizes = queries.groupBy("query_id").agg(F.count(F.lit(1)).alias("words"))
    most = sizes.agg(F.max("words")).first()[0] or 0
    out = own.filter("pos = 0").select("query_id", "entity", F.array("leaf").alias("leaves"), F.col("cut").alias("truncated")).join(F.broadcast(sizes), "query_id")
    for pos in range(1, most):
        nxt = own.filter(F.col("pos") == pos).select("query_id", "entity", "leaf", "cut")
        more = out.filter(F.col("words") > pos).join(nxt, ["query_id", "entity"]).select("query_id", "entity", F.array_sort(F.array_distinct(F.concat("leaves", F.array("leaf")))).alias("leaves"), (F.col("truncated") | F.col("cut")).alias("truncated"), "words")
        more = more.filter(F.size("leaves") <= max_size)  # a set only grows, so one that is too large goes at once
        if pos > 1:  # sets that meet again by another way are joined on once
            more = more.groupBy("query_id", "entity", "words", "leaves").agg(F.max("truncated").alias("truncated"))
        out = out.filter(F.col("words") <= pos).unionByName(more)
    out = out.dropDuplicates(["query_id", "entity", "leaves"])
    return with_shape(out.select("query_id", "entity", "leaves", "truncated")).filter(F.col("size") <= max_size)


def with_shape(answers: DataFrame) -> DataFrame:
    key = F.array_join(F.transform("leaves", lambda x: F.array_join(x["dewey"].cast("array<string>"), ",")), "|")
    level = F.when(F.size("leaves") == 1, F.size(F.col("leaves")[0]["dewey"]) - 1).otherwise(D.lca_level(F.col("leaves")[0]["dewey"], F.element_at("leaves", -1)["dewey"]))
    return answers.withColumns({"size": F.size("leaves"), "answer_key": key, "lca_level": level})


def by_shape(answers: DataFrame, **columns: tuple[str, Callable[[list[str], list[int]], object]]) -> DataFrame:
    """Adds columns (name: type and function) that depend only on an answer's shape: the label paths of its leaves in document
    order and the levels at which neighbours meet.  Shapes are made of root-paths, so there are few; each is looked at once."""
    meets = F.when(F.size("leaves") > 1, F.transform(F.sequence(F.lit(1), F.size("leaves") - 1), lambda i: D.lca_level(F.get("leaves", i - 1)["dewey"], F.get("leaves", i)["dewey"]))).otherwise(F.array().cast("array<int>"))
    shaped = materialize(answers.withColumns({"_paths": F.transform("leaves", lambda x: x["path"]), "_meets": meets}))
    shapes = [(list(r["_paths"]), list(r["_meets"])) for r in shaped.select("_paths", "_meets").distinct().collect()]
    rows = [(p, m, *[f(p, m) for _, f in columns.values()]) for p, m in shapes]
    told = answers.sparkSession.createDataFrame(rows, "_paths array<string>, _meets array<int>, " + ", ".join(f"{c} {kind}" for c, (kind, _) in columns.items()))
    return shaped.join(F.broadcast(told), ["_paths", "_meets"]).drop("_paths", "_meets")


def with_pattern(answers: DataFrame) -> DataFrame:
    """Adds the canonical pattern of each answer, extended to the root (codes and paths already reach it)."""
    return by_shape(answers, pattern=("string", lambda paths, meets: Pattern(tuple(paths), tuple(meets)).name))


def _ranked(scored: DataFrame) -> DataFrame:
    w = Window.partitionBy("query_id").orderBy(F.desc(F.round("score", 9)), "size", "answer_key")
    return scored.withColumn("rank", F.row_number().over(w))


def rank_structural(named: DataFrame, affinity: DataFrame, mixed: str = "raw", top: int | None = None) -> DataFrame:
    """Answers by the stored score of their pattern; answers whose pattern has none, or zero, are left out.

    ``mixed``: raw compares all sizes; ``tiers`` puts patterns of several leaves before single leaves; ``rank_norm``
    compares each score by its relative rank among the patterns of its kind.
    """
    table = affinity.select("pattern", F.col("score").alias("score"), "score_kind")
    if mixed == "rank_norm":
        table = table.withColumn("score", F.percent_rank().over(Window.partitionBy("score_kind").orderBy("score")) + 1e-6)
    out = named.join(F.broadcast(table), "pattern").filter("score > 0")
    if mixed == "tiers":
        out = out.withColumn("score", F.when(F.col("size") > 1, F.col("score") + 1000).otherwise(F.col("score")))
    out = _ranked(out)
    return out if top is None else out.filter(F.col("rank") <= top)


def content_scores(answers: DataFrame, hits: DataFrame, sizes: DataFrame, s: float = 0.2) -> DataFrame:
    """Adds ``content``: pivoted normalisation summed over the answer's leaves and the keywords they hold.

    Document frequency, number and mean length are those of the leaf's node type.
    """
    df = hits.groupBy("query_id", "pos", tag_of().alias("tag")).agg(F.count(F.lit(1)).alias("df"))
    tf = F.col("tf").cast("double")
    weight = (1 + F.log(1 + F.log(tf))) / ((1 - s) + s * F.col("len") / F.col("avglen")) * F.log((F.col("n") + 1) / F.col("df"))
    each = hits.withColumn("tag", tag_of()).join(F.broadcast(df), ["query_id", "pos", "tag"]).join(F.broadcast(sizes), "tag").select("query_id", "entity", "dewey", weight.alias("x"))
    per_leaf = each.groupBy("query_id", "entity", "dewey").agg(F.sum("x").alias("x"))
    spread = answers.select("query_id", "entity", "answer_key", F.explode(F.transform("leaves", lambda x: x["dewey"])).alias("dewey"))
    total = spread.join(per_leaf, ["query_id", "entity", "dewey"]).groupBy("query_id", "answer_key").agg(F.sum("x").alias("content"))
    return answers.join(total, ["query_id", "answer_key"])


def rank_content(scored: DataFrame) -> DataFrame:
    """Content alone (structure weight 0)."""
    return _ranked(scored.withColumn("score", F.col("content")))


def rank_blended(scored: DataFrame, affinity: DataFrame, alpha: float = 0.8, norm: str = "none") -> DataFrame:
    """alpha * structure + (1 - alpha) * content; ``norm=max`` scales both by their largest value in the query.

    Answers whose pattern has no structural score are left out, but for alpha 0, which is content alone.
    """
    both = scored.join(F.broadcast(affinity.select("pattern", F.col("score").alias("structure"))), "pattern", "left").withColumn("structure", F.coalesce("structure", F.lit(0.0)))
    both = both if alpha == 0 else both.filter("structure > 0")
    a, b = F.col("structure"), F.col("content")
    if norm == "max":
        w = Window.partitionBy("query_id")
        a, b = a / F.max("structure").over(w), b / F.max("content").over(w)
    return _ranked(both.withColumn("score", F.coalesce(alpha * a, F.lit(0.0)) + (1 - alpha) * b))


def expand_answers(ranked: DataFrame, leaves: DataFrame, mode: str = "full") -> DataFrame:
    """query_id, rank, dewey, path, value.  ``full`` shows everything below the answer's root, ``bare`` the answer's own
    leaves with their values (``scan``: read from the source), ``ids`` only their positions.  A single-leaf answer is shown with its siblings.

    The leaves are never broadcast, as they are far larger than their files."""
    leaves = leaves.hint("merge")
    if mode == "ids":
        return ranked.select("query_id", "rank", F.explode("leaves").alias("x")).select("query_id", "rank", "x.dewey", "x.path", F.lit(None).cast("string").alias("value"))
    if mode in ("bare", "scan"):  # scan re-reads the source: the older way, for comparing the cost
        own = ranked.select("query_id", "rank", "entity", F.explode("leaves").alias("x")).select("query_id", "rank", "entity", "x.dewey")
        return own.join(leaves, ["entity", "dewey"]).select("query_id", "rank", "dewey", "path", "value")
    first = F.col("leaves")[0]["dewey"]
    root = F.slice(first, 1, F.when(F.col("size") == 1, F.size(first) - 1).otherwise(F.col("lca_level") + 1))
    return ranked.select("query_id", "rank", "entity", root.alias("root")).join(leaves, "entity").filter(D.is_ancestor(F.col("root"), F.col("dewey"))).select("query_id", "rank", "dewey", "path", "value")


def children(all_nodes: DataFrame, code: list[int]) -> DataFrame:
    """Children of a node, found by its entity and its code."""
    own = all_nodes.filter(F.col("parent") == F.array(*[F.lit(c).cast("bigint") for c in code]))
    return own if len(code) < 2 else own.filter(F.col("entity") == code[1])


def register_sql(spark: SparkSession, found: DataFrame) -> None:
    """Table function KEYWORD_ENTITIES(words): entities that hold all words, from the inverted list."""
    found.createOrReplaceTempView("treecorr_matches")
    asked = "array_distinct(filter(split(lower(words), '[^\\\\p{L}\\\\p{N}]+'), w -> w <> ''))"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION keyword_entities(words STRING) RETURNS TABLE(entity BIGINT) RETURN SELECT entity FROM treecorr_matches WHERE array_contains({asked}, term) GROUP BY entity HAVING count(DISTINCT term) = max(size({asked}))")


def search(spark: SparkSession, leaves: DataFrame, affinity: DataFrame, queries: dict[str, str], top: int = 10, alpha: float = 1.0, found: DataFrame | None = None, max_size: int = 5) -> DataFrame:
    """Keyword queries against a tree, all in one plan: query_id, rank, answer_key, pattern, score.

    ``found`` is the stored inverted list, if there is one; ``alpha`` 1 ranks by structure, 0 by content, else by both.
    """
    asked = parse(spark, queries)
    hits = materialize(lookup(matches(leaves) if found is None else found, asked))
    named = with_pattern(candidates(hits, asked, max_size))
    ranked = rank_structural(named, affinity) if alpha == 1.0 else rank_blended(content_scores(named, hits, type_sizes(leaves)), affinity, alpha)
    return ranked.filter(F.col("rank") <= top).select("query_id", "rank", "answer_key", "pattern", F.round("score", 6).alias("score"))
