"""Every registered query of the engine with its oracle SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from treecorr.functions import dewey as D
from treecorr.functions.patterns import Pattern, grow, pattern_of, seed
from treecorr.functions.store import materialize, once
from treecorr.operators import baselines, correlation, joins, leafindex, metrics, products, search
from treecorr.plans import builder, experiments, sqltext, workloads
from treecorr.sources import markup, trees
from treecorr.sources.trees import REPEATED, TREES, table
from treecorr.streaming import streams

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def _paths(tree: str) -> set[str]:
    return {f"db/{leaf[0]}" for p in TREES[tree] for leaf in p.leaves}


def _pairs(tree: str) -> list[Pattern]:
    return sorted(seed(_paths(tree), REPEATED.get(tree, set())), key=lambda p: (p.paths, p.levels))


def _pattern(*paths: str, levels: tuple[int, ...] = (1,)) -> Pattern:
    return pattern_of(Pattern(tuple(sorted(paths)), levels).tree)


def _index(spark: SparkSession, sf: str, tree: str, unit: str = "instance_term") -> DataFrame:
    return leafindex.leaf_index(trees.leaves(spark, sf, tree), unit)


def _r(c: str, places: int = 6):
    return F.round(c, places).alias(c)


# --- trees and primitives -------------------------------------------------------------------------------------------
for _t in ("part", "order", "customer", "doc_flat", "conv", "event", "bench"):
    query(f"nodes_{_t}", f"SELECT entity, dewey, path, value FROM {sqltext.leaves_sql(_t)}")(lambda s, d, t=_t: trees.leaves(s, d, t).select("entity", D.show(F.col("dewey")).alias("dewey"), "path", "value"))
    query(f"root_paths_{_t}", f"SELECT path, CAST(len(string_split(path, '/')) AS INTEGER) AS depth, count(*) AS n_instances FROM {sqltext.leaves_sql(_t)} GROUP BY path")(lambda s, d, t=_t: leafindex.root_paths(trees.leaves(s, d, t)))

_DOC = "documents LEFT JOIN labels USING (doc_id)"
_DOC_SQL = "SELECT * FROM (" + " UNION ALL ".join(
    [f"SELECT doc_id AS entity, concat_ws(',', 0, doc_id, {n}) AS dewey, 'db/doc/{f}' AS path, CAST({v} AS VARCHAR) AS value FROM {_DOC}" for f, n, v in (("lang", 2, "lang"), ("quality", 3, "quality"), ("source", 4, "source"), ("title", 5, trees.TITLE_SQL), ("toxic", 6, "toxic"))]
    + [
        "SELECT doc_id, concat_ws(',', 0, doc_id, 1, 100 + n), 'db/doc/body/line', ls[n + 1] FROM (SELECT doc_id, ls, unnest(range(1, len(ls))) AS n FROM (SELECT doc_id, string_split(text, chr(10)) AS ls FROM documents))",
        "SELECT doc_id, concat_ws(',', 0, doc_id, 1, 100), 'db/doc/body/line', array_to_string(string_split(string_split(text, chr(10))[1], ' ')[13:], ' ') FROM documents",
    ]
) + ") WHERE length(trim(value)) > 0"
query("nodes_doc", _DOC_SQL)(lambda s, d: trees.leaves(s, d, "doc").select("entity", D.show(F.col("dewey")).alias("dewey"), "path", "value"))
query("nodes_page")(lambda s, d: trees.leaves(s, d, "page").select("entity", D.show(F.col("dewey")).alias("dewey"), "path", "value"))
query("all_nodes_part", f"SELECT CAST(level AS INTEGER) AS level, tag, count(*) AS n, count(value) AS with_value FROM (SELECT 2 AS level, string_split(path, '/')[3] AS tag, value FROM {sqltext.leaves_sql('part')} UNION ALL SELECT 1, 'part', NULL FROM (SELECT DISTINCT p_partkey FROM part) UNION ALL SELECT 0, 'db', NULL) GROUP BY ALL")(
    lambda s, d: trees.nodes(trees.leaves(s, d, "part")).groupBy("level", "tag").agg(F.count(F.lit(1)).alias("n"), F.count("value").alias("with_value"))
)
query("wrap_mixed_page")(lambda s, d: trees.wrap_mixed(trees.leaves(s, d, "page")).groupBy("path").agg(F.count(F.lit(1)).alias("n")))
_LEAVES = sqltext.leaves_sql("doc_flat")
query("node_types", f"SELECT string_split(path, '/')[-1] AS tag, count(*) AS n_leaves, count(DISTINCT path) AS n_paths FROM {_LEAVES} GROUP BY 1")(lambda s, d: leafindex.node_types(trees.leaves(s, d, "doc_flat")))
query("leaf_index_part", f"SELECT entity, dewey, path, array_to_string(list_sort(terms), ' ') AS terms FROM {sqltext.index('part')}")(lambda s, d: _index(s, d, "part").select("entity", D.show(F.col("dewey")).alias("dewey"), "path", F.array_join(F.array_sort("terms"), " ").alias("terms")))
query("tokens_doc", f"SELECT entity, path, CAST(len({sqltext.words()}) AS INTEGER) AS n_tokens, CAST(len({sqltext.terms()}) AS INTEGER) AS n_terms FROM {_LEAVES}")(lambda s, d: trees.leaves(s, d, "doc_flat").select("entity", "path", F.size(D.tokens(F.col("value"))).alias("n_tokens"), F.size(D.terms(F.col("value"))).alias("n_terms")))
query("path_freq", f"SELECT path, term, freq FROM {sqltext.path_terms('doc_flat')}")(lambda s, d: leafindex.path_terms(_index(s, d, "doc_flat")))
query("vocabulary", f"SELECT count(DISTINCT term) AS n_terms, CAST(0 AS BIGINT) AS collisions FROM {sqltext.path_terms('doc_flat')}")(lambda s, d: leafindex.vocabulary(_index(s, d, "doc_flat")).agg(F.count(F.lit(1)).alias("n_terms"), F.count_if("collision").alias("collisions")))
query("approx_vocab", f"SELECT path, count(*) AS n_terms, TRUE AS approx_near, TRUE AS sketch_near FROM {sqltext.path_terms('doc_flat')} GROUP BY path")(lambda s, d: _approx_vocabulary(_index(s, d, "doc_flat")))
query("index_bytes", f"SELECT path, CAST(sum(len(terms) * 8 + len(code) * 8) AS BIGINT) AS bytes FROM {sqltext.index('doc_flat')} GROUP BY path")(lambda s, d: metrics.index_bytes(_index(s, d, "doc_flat")))
query(
    "lca_levels",
    f"""SELECT a.entity, a.dewey AS x, b.dewey AS y, CAST(CASE WHEN a.code[1:4] = b.code[1:4] THEN 3 WHEN a.code[1:3] = b.code[1:3] THEN 2 ELSE 1 END AS INTEGER) AS level FROM {sqltext.index('event')} a JOIN {sqltext.index('event')} b ON a.entity = b.entity AND a.path = 'db/user/event/k' AND b.path = 'db/user/event/type'""",
)(lambda s, d: (lambda x: x.alias("a").join(x.alias("b"), "entity").filter("a.path = 'db/user/event/k' AND b.path = 'db/user/event/type'").select("entity", D.show(F.col("a.dewey")).alias("x"), D.show(F.col("b.dewey")).alias("y"), D.lca_level(F.col("a.dewey"), F.col("b.dewey")).alias("level")))(trees.leaves(s, d, "event")))


@query("sql_functions", f"SELECT entity, dewey, 2 AS up, CAST(4 AS DOUBLE) AS factor, CAST(len({sqltext.terms()}) AS INTEGER) AS n FROM {sqltext.leaves_sql('part')}")
def _sql_functions(s: SparkSession, d: str) -> DataFrame:
    D.register_sql(s)
    trees.leaves(s, d, "part").createOrReplaceTempView("part_leaves")
    return s.sql("SELECT entity, array_join(dewey, ',') AS dewey, lca_level(dewey, dewey) AS up, size_factor(2) AS factor, size(presence_terms(value)) AS n FROM part_leaves")


def _approx_vocabulary(index: DataFrame) -> DataFrame:
    """Sketched numbers of distinct words beside the exact ones: whether they are within a fifth of them (four times the
    relative error that either sketch is set to)."""
    near = lambda c: F.abs(F.col(c) - F.col("n_terms")) <= 0.2 * F.col("n_terms") + 1
    terms = index.select("path", F.explode("terms").alias("term"))
    out = terms.groupBy("path").agg(F.countDistinct("term").alias("n_terms"), F.approx_count_distinct("term", 0.05).alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg("term")).alias("hll"))
    return out.select("path", "n_terms", near("approx").alias("approx_near"), near("hll").alias("sketch_near"))


# --- probabilities, entropies, pruning ---------------------------------------------------------------------------------
for _t in ("part", "order", "doc_flat", "conv"):
    query(f"collective_entropy_{_t}", f"SELECT path, n_occ, n_terms, round(entropy, 6) AS entropy FROM {sqltext.collective(_t)}")(lambda s, d, t=_t: leafindex.collective_entropy(leafindex.path_terms(_index(s, d, t))).select("path", "n_occ", "n_terms", _r("entropy")))
query("collective_entropy_token", f"SELECT path, n_occ, n_terms, round(entropy, 6) AS entropy FROM {sqltext.collective('doc_flat', 'token')}")(lambda s, d: leafindex.collective_entropy(leafindex.path_terms(_index(s, d, "doc_flat", "token"))).select("path", "n_occ", "n_terms", _r("entropy")))
query("occurrence_prob", f"SELECT path, term, round(freq / sum(freq) OVER (PARTITION BY path), 9) AS probability FROM {sqltext.path_terms('part')}")(lambda s, d: leafindex.occurrence_probability(leafindex.path_terms(_index(s, d, "part"))).select("path", "term", _r("probability", 9)))
query(
    "presence_prob",
    f"SELECT path, term, round(freq / n, 9) AS probability, round(log2(n) - ({sqltext.xl('freq')} + {sqltext.xl('(n - freq)')}) / n, 6) + 0.0 AS presence_entropy FROM {sqltext.path_terms('part')} JOIN (SELECT path, count(*) AS n FROM {sqltext.leaves_sql('part')} GROUP BY path) USING (path)",
)(lambda s, d: leafindex.presence_probability(_index(s, d, "part")).select("path", "term", _r("probability", 9), (F.round("presence_entropy", 6) + 0.0).alias("presence_entropy")))
query("prune_low_high", f"SELECT path, term, freq FROM {sqltext.kept('doc_flat', 0.01)}")(lambda s, d: leafindex.kept_terms(_index(s, d, "doc_flat"), 0.01))
for _t in ("order", "doc_flat", "customer"):
    query(f"path_kind_{_t}", f"SELECT path, kind FROM {sqltext.kinds(_t, 0.01)}")(lambda s, d, t=_t: leafindex.classify_paths(_index(s, d, t), 0.01).select("path", "kind"))
query("except_pruned", f"SELECT path, term FROM {sqltext.path_terms('doc_flat')} EXCEPT SELECT path, term FROM {sqltext.kept('doc_flat', 0.02)}")(
    lambda s, d: leafindex.path_terms(_index(s, d, "doc_flat")).select("path", "term").exceptAll(leafindex.kept_terms(_index(s, d, "doc_flat"), 0.02).select("path", "term"))
)
query(
    "eps_sweep_counts",
    " UNION ALL ".join(
        f"SELECT {e}::DOUBLE AS eps, path, coalesce(kept, 0) AS kept, terms FROM (SELECT path, count(*) AS terms FROM {sqltext.path_terms('doc_flat')} GROUP BY path) LEFT JOIN (SELECT path, count(*) AS kept FROM {sqltext.kept('doc_flat', e) if e else sqltext.path_terms('doc_flat')} GROUP BY path) USING (path)"
        for e in experiments.EPSILONS
    ),
)(lambda s, d: experiments.eps_sweep(s, d, "doc_flat"))

# --- correlations -------------------------------------------------------------------------------------------------------
_PART = _pairs("part")
_FLAT = _pairs("doc_flat")
_CONV = _pairs("conv")
_NAMETYPE = [_pattern("db/part/name", "db/part/type")]
_LANGBODY = [_pattern("db/doc/body", "db/doc/lang")]
_TRIPLE = [pattern_of(Pattern(("db/part/brand", "db/part/name", "db/part/type"), (1, 1)).tree)]


def _scored(s: SparkSession, d: str, tree: str, patterns: list[Pattern], eps: float = 0.0, occurrence: bool = False) -> DataFrame:
    if patterns[0].size == 2 and not occurrence and len(patterns) >= products.MANY_PATTERNS:  # by ids of words, in their order
        return correlation.total_correlation(products.pair_counts(builder.prepare(trees.leaves(s, d, tree), eps)[1], patterns)[0], 2)
    index = materialize(_index(s, d, tree).filter(F.col("path").isin(*{x for p in patterns for x in p.paths})))
    index = index if eps <= 0 else materialize(leafindex.prune(index, eps))
    n = patterns[0].size
    if n == 2 and not occurrence and REPEATED.get(tree):  # fan-out: instances grow with the square of the repeated parts
        return correlation.total_correlation(joins.pair_subset_counts(index, patterns), n)
    return correlation.total_correlation(joins.subset_counts(joins.instances(index, patterns), n, occurrence), n)


def _terms_sql(tree: str, patterns: list[Pattern], eps: float = 0.0, occurrence: bool = False) -> str:
    n = patterns[0].size
    return f"WITH {sqltext.subset_counts(tree, patterns, eps, occurrence)}, {sqltext.scores(n)} SELECT pattern, {', '.join(f'w{i}' for i in range(1, n + 1))}, n_inst, c_{''.join(map(str, range(1, n + 1)))} AS together, round(h_joint, 6) AS h_joint, round(tpc, 6) AS tpc, round(ratio, 6) AS ratio FROM scored"


def _terms(df: DataFrame, n: int) -> DataFrame:
    return df.select("pattern", *[f"w{i}" for i in range(1, n + 1)], "n_inst", F.col("c_" + "".join(map(str, range(1, n + 1)))).alias("together"), _r("h_joint"), _r("tpc"), _r("ratio"))


query("tpc_pair_part", _terms_sql("part", _NAMETYPE))(lambda s, d: _terms(_scored(s, d, "part", _NAMETYPE), 2))
query("tpc_pair_doc", _terms_sql("doc_flat", _LANGBODY, 0.02))(lambda s, d: _terms(_scored(s, d, "doc_flat", _LANGBODY, 0.02), 2))
query("tpc_triple_part", _terms_sql("part", _TRIPLE))(lambda s, d: _terms(_scored(s, d, "part", _TRIPLE), 3))
query("toc_pair_part", _terms_sql("part", _NAMETYPE, 0.0, True))(lambda s, d: _terms(_scored(s, d, "part", _NAMETYPE, occurrence=True), 2))


def _affinity(s: SparkSession, d: str, tree: str, patterns: list[Pattern], **o) -> DataFrame:
    eps, occurrence = o.pop("eps", 0.0), o.pop("occurrence", False)
    scored = correlation.pattern_scores(_scored(s, d, tree, patterns, eps, occurrence), patterns[0].size, **o)
    return scored.select("pattern", "size", _r("score"), "k_used")


def _affinity_query(name: str, tree: str, patterns: list[Pattern], **o) -> None:
    query(name, f"WITH {sqltext.affinity(tree, patterns, **({'k': 50} | o))} SELECT pattern, size, round(score, 6) AS score, k_used FROM aff")(lambda s, d: _affinity(s, d, tree, patterns, **({"k": 50} | o)))


_affinity_query("presence_affinity_part", "part", _PART)
_affinity_query("presence_affinity_doc", "doc_flat", _FLAT, eps=0.01)
_affinity_query("presence_affinity_conv", "conv", _CONV, eps=0.03)
_affinity_query("presence_affinity_order", "order", _pairs("order"))
_affinity_query("presence_affinity_triple", "part", sorted(grow(set(_PART), set(_PART)), key=lambda p: p.paths), k=50)
_affinity_query("occurrence_affinity_part", "part", _PART, occurrence=True)
_affinity_query("pattern_topk", "part", _PART, k=10)
_affinity_query("pattern_all_avg", "part", _PART, k=None)
_affinity_query("pattern_select_ratio", "part", _PART, k=10, select_by="ratio")
_affinity_query("pattern_no_size_factor", "part", _PART, k=50, g="none")
for _t, _p in (("part", _PART), ("doc_flat", _FLAT)):
    query(f"value_affinity_{_t}", sqltext.value_affinity(_t, _p))(
        lambda s, d, t=_t, p=_p: correlation.value_affinity(joins.instances(trees.leaves(s, d, t).select("entity", "dewey", "path", F.array(F.lower("value")).alias("terms")), p).select("pattern", F.col("t1")[0].alias("v1"), F.col("t2")[0].alias("v2")), 2).select("pattern", "size", _r("score"))
    )
query(
    "joint_entropy_pair",
    f"WITH {sqltext.subset_counts('part', _PART)} SELECT pattern, round(log2(sum(c_12)) - sum({sqltext.xl('c_12')}) / sum(c_12), 6) AS h_joint, CAST(sum(c_12) AS BIGINT) AS n_occ FROM counts GROUP BY pattern",
)(lambda s, d: joins.marginal(joins.instances(_index(s, d, "part"), _PART), (1, 2), 2).groupBy("pattern").agg(F.round(F.log2(F.sum("c_12").cast("double")) - F.sum(D.xlog2x(F.col("c_12"))) / F.sum("c_12"), 6).alias("h_joint"), F.sum("c_12").alias("n_occ")))
query("bounded_topk", f"WITH {sqltext.subset_counts('part', _PART)}, {sqltext.scores(2)} SELECT pattern, w1, w2, round(tpc, 6) AS tpc FROM scored QUALIFY row_number() OVER (PARTITION BY pattern ORDER BY round(tpc, 9) DESC, w1, w2) <= 10")(
    lambda s, d: correlation.bounded_top_terms(materialize(_index(s, d, "part")), _PART, 10).select("pattern", "w1", "w2", _r("tpc"))
)
_LINE = "db/order/line/part/name"
query("self_pair_lines_same_order", f"SELECT CAST(sum(c * c - c) AS BIGINT) AS n_pairs FROM (SELECT entity, count(*) AS c FROM {sqltext.leaves_sql('order')} WHERE path = '{_LINE}' GROUP BY entity)")(lambda s, d: joins.symmetric_total(trees.leaves(s, d, "order"), _LINE, 1))
_CLINE = "db/customer/order/line/part/name"
query(
    "self_pair_lines_other_order",
    f"SELECT (SELECT CAST(sum(c * c) AS BIGINT) FROM (SELECT entity, count(*) AS c FROM {sqltext.leaves_sql('customer')} WHERE path = '{_CLINE}' GROUP BY entity)) - (SELECT CAST(sum(c * c) AS BIGINT) FROM (SELECT string_split(dewey, ',')[1:3] AS o, count(*) AS c FROM {sqltext.leaves_sql('customer')} WHERE path = '{_CLINE}' GROUP BY o)) AS n_pairs",
)(lambda s, d: joins.symmetric_total(trees.leaves(s, d, "customer"), _CLINE, 1))
query("instances_lines", f"WITH {sqltext.subset_counts('order', [_pattern(_LINE, 'db/order/line/flag', levels=(1,)), _pattern(_LINE, 'db/order/line/flag', levels=(2,))])} SELECT pattern, n_inst FROM tot")(
    lambda s, d: joins.instance_counts(joins.instances(_index(s, d, "order"), [_pattern(_LINE, "db/order/line/flag", levels=(1,)), _pattern(_LINE, "db/order/line/flag", levels=(2,))]))
)
_UA = [p for p in _CONV if set(p.paths) == {"db/conversation/turn/user", "db/conversation/turn/assistant"}]
query("factorised_pairs", f"WITH {sqltext.subset_counts('conv', _UA)} SELECT pattern, w1, w2, c_12 FROM counts")(lambda s, d: joins.pair_counts_factorised(materialize(_index(s, d, "conv")), _UA))
query(
    "root_pair_zero",
    f"WITH c AS (SELECT a.path AS path_1, b.path AS path_2, a.freq * b.freq AS c12, a.freq * nb.n AS c1, b.freq * na.n AS c2, na.n * nb.n AS n FROM {sqltext.path_terms('part')} a JOIN {sqltext.path_terms('part')} b ON a.path < b.path JOIN (SELECT path, count(*) AS n FROM {sqltext.leaves_sql('part')} GROUP BY path) na ON na.path = a.path JOIN (SELECT path, count(*) AS n FROM {sqltext.leaves_sql('part')} GROUP BY path) nb ON nb.path = b.path) SELECT path_1, path_2, count(*) AS n_terms, CAST(0 AS DOUBLE) AS most_tpc FROM c GROUP BY ALL",
)(lambda s, d: _root_pairs(_index(s, d, "part")))


def _root_pairs(index: DataFrame, same: bool = False) -> DataFrame:
    """Correlation of the terms of patterns that meet at the database root: of different paths, or of one with itself."""
    own = F.col("path_1") == F.col("path_2")
    counts = correlation.root_pairs(index).filter(own if same else ~own)
    return correlation.total_correlation(counts, 2).groupBy("path_1", "path_2").agg(F.count(F.lit(1)).alias("n_terms"), F.abs(F.round(F.max("tpc"), 6)).alias("most_tpc"))


query(
    "root_pair_same",
    f"""WITH idx AS MATERIALIZED {sqltext.index('part')}, n AS (SELECT path, count(*) AS n FROM idx GROUP BY path), u AS (SELECT path, dewey, unnest(terms) AS w FROM idx), fr AS (SELECT path, w, count(*) AS fr FROM u GROUP BY ALL),
i AS (SELECT a.path, a.w AS w1, b.w AS w2, count(*) AS own FROM u a JOIN u b USING (path, dewey) GROUP BY ALL),
counts AS (SELECT a.path AS pattern, a.w AS w1, b.w AS w2, n * (n - 1) AS n_inst, a.fr * (n - 1) AS c_1, b.fr * (n - 1) AS c_2, a.fr * b.fr - coalesce(own, 0) AS c_12 FROM fr a JOIN fr b USING (path) JOIN n USING (path) LEFT JOIN i ON i.path = a.path AND i.w1 = a.w AND i.w2 = b.w WHERE a.fr * b.fr > coalesce(own, 0)), {sqltext.scores(2)}
SELECT pattern AS path_1, pattern AS path_2, count(*) AS n_terms, abs(round(max(tpc), 6)) AS most_tpc FROM scored GROUP BY pattern""",
)(lambda s, d: _root_pairs(_index(s, d, "part"), True))
query("patterns_by_size", "SELECT * FROM (VALUES (1, 4), (2, 6), (3, 4), (4, 1)) v(size, n)")(
    lambda s, d: s.createDataFrame([(1, len(_paths("part"))), *[(n, len(p)) for n, p in builder.candidate_patterns(trees.leaves(s, d, "part"), set(), 4).items()]], "size int, n int")
)
def _built_sql(max_size: int, eps: float = 0.0, k: int | None = 50, g: str = "square", tree: str = "part", unit: str = "instance_term", only: str = "") -> str:
    """The whole table of a flat tree: size 1 by collective entropy, larger sizes each from their own self-joins."""
    pairs = set(_pairs(tree))
    alive, out = pairs, [f"SELECT replace(path, '/', ' ') || repeat(' -1', len(string_split(path, '/')) - 1) AS pattern, 1 AS size, round(entropy, 6) AS score, 'collective' AS score_kind FROM {sqltext.collective(tree, unit)}"]
    for n in range(2, max_size + 1):
        alive = alive if n == 2 else grow(alive, pairs)
        if not alive:
            break
        own = sorted(alive, key=lambda p: (p.paths, p.levels))
        out.append(f"SELECT * FROM (WITH {sqltext.affinity(tree, own, eps, k, g=g, only=only)} SELECT pattern, {n} AS size, round(score, 6) AS score, 'PA' AS score_kind FROM aff)")
    return " UNION ALL ".join(out)


def _sweep_sql(option: str, settings: list) -> str:
    return " UNION ALL ".join(f"SELECT '{option}' AS option, '{v}' AS setting, pattern, size, score FROM ({sql})" for v, sql in settings)


query("build_affinity_part", _built_sql(3, 0.01))(lambda s, d: builder.build_affinity(s, trees.leaves(s, d, "part"), 3, 0.01, repeated=set()).select("pattern", "size", _r("score"), "score_kind"))
query("extend_affinity_part", _built_sql(2, 0.01))(
    lambda s, d: (lambda lv: builder.extend_affinity(s, builder.build_affinity(s, lv.filter("path <> 'db/part/size'"), 2, 0.01, repeated=set()), lv, {"db/part/size"}, max_size=2, eps=0.01, repeated=set()).select("pattern", "size", _r("score"), "score_kind"))(trees.leaves(s, d, "part"))
)
query("sweep_k_part", _sweep_sql("k", [(k, _built_sql(2, k=k)) for k in experiments.KS]))(lambda s, d: experiments.sweep(s, d, "part", "k", experiments.KS, eps=0.0))
query("sweep_size_factor", _sweep_sql("g", [(g, _built_sql(3, g=g)) for g in ("square", "none")]))(lambda s, d: experiments.sweep(s, d, "part", "g", ("square", "none"), max_size=3, eps=0.0))
query("build_affinity_doc", _built_sql(2, 0.01, tree="doc_flat"))(lambda s, d: builder.build_affinity(s, trees.leaves(s, d, "doc_flat"), 2, 0.01, repeated=set()).select("pattern", "size", _r("score"), "score_kind"))
query("build_affinity_conv", _built_sql(2, 0.05, tree="conv"))(lambda s, d: builder.build_affinity(s, trees.leaves(s, d, "conv"), 2, 0.05, repeated=REPEATED["conv"]).select("pattern", "size", _r("score"), "score_kind"))
query("build_affinity_order", _built_sql(2, 0.02, tree="order"))(lambda s, d: builder.build_affinity(s, trees.leaves(s, d, "order"), 2, 0.02, repeated=REPEATED["order"]).select("pattern", "size", _r("score"), "score_kind"))
query("sweep_max_size", _sweep_sql("max_size", [(n, _built_sql(n)) for n in (2, 3, 4, 5)]))(lambda s, d: experiments.sweep(s, d, "part", "max_size", (2, 3, 4, 5), eps=0.0))
query("sweep_k_doc", _sweep_sql("k", [(k, _built_sql(2, 0.02, k, tree="doc_flat")) for k in experiments.KS]))(lambda s, d: experiments.sweep(s, d, "doc_flat", "k", experiments.KS, eps=0.02))
query("sweep_eps_doc", _sweep_sql("eps", [(e, _built_sql(2, e, tree="doc_flat")) for e in (0.01, 0.02, 0.03)]))(lambda s, d: experiments.sweep(s, d, "doc_flat", "eps", (0.01, 0.02, 0.03)))
for _k, _v in (("frequent_only", 0.05), ("score_cutoff", 0.002), ("sample", 0.5)):
    _how = {"score_cutoff": {"where": f"ratio >= {_v}"}, "frequent_only": {"eps": _v, "upper": False}}.get(_k)
    query(f"shortcut_{_k}", f"WITH {sqltext.affinity('part', _PART, **_how)} SELECT pattern, size, round(score, 6) AS score, k_used FROM aff" if _how else None)(lambda s, d, k=_k, v=_v: experiments.shortcut(s, d, "part", k, v).select("pattern", "size", _r("score"), "k_used"))


_TWO = [_pattern("db/doc/body", "db/doc/lang"), _pattern("db/doc/body", "db/doc/source")]


@query("affinity_flip_doc", f"SELECT pattern, presence, value FROM (WITH {sqltext.affinity('doc_flat', _TWO, 0.01)} SELECT pattern, round(score, 6) AS presence FROM aff) JOIN (SELECT pattern, score AS value FROM ({sqltext.value_affinity('doc_flat', _TWO)})) USING (pattern)")
def _flip(s: SparkSession, d: str) -> DataFrame:
    """The older measure prefers the unrelated short field, the presence measure the related one."""
    lv, two = trees.leaves(s, d, "doc_flat"), _TWO
    va = correlation.value_affinity(joins.instances(lv.select("entity", "dewey", "path", F.array(F.lower("value")).alias("terms")), two).select("pattern", F.col("t1")[0].alias("v1"), F.col("t2")[0].alias("v2")), 2)
    return _affinity(s, d, "doc_flat", two, eps=0.01, k=50).select("pattern", F.col("score").alias("presence")).join(va.select("pattern", F.round("score", 6).alias("value")), "pattern")


# --- search -------------------------------------------------------------------------------------------------------------
def _asked(s: SparkSession, d: str, tree: str, which: str = "") -> tuple[DataFrame, DataFrame, DataFrame]:
    lv, q = trees.leaves(s, d, tree), workloads.planted(s, tree, which)
    return lv, q, search.lookup(once(s, (d, tree, "matches"), lambda: search.matches(lv)), q)


_MATCHES = f"(SELECT term, entity, dewey, path, CAST(count(*) AS BIGINT) AS tf FROM (SELECT entity, dewey, path, unnest({sqltext.words()}) AS term FROM {sqltext.leaves_sql('part')}) GROUP BY ALL)"
query("matches", f"SELECT * FROM {_MATCHES}")(lambda s, d: search.matches(trees.leaves(s, d, "part")).select("term", "entity", D.show(F.col("dewey")).alias("dewey"), "path", "tf"))
query("type_stats", f"SELECT string_split(path, '/')[-1] AS tag, term, CAST(sum(tf) AS BIGINT) AS occ, count(*) AS n_leaves FROM {_MATCHES} GROUP BY ALL")(lambda s, d: search.type_stats(search.matches(trees.leaves(s, d, "part"))))
query("children", f"SELECT dewey, string_split(path, '/')[-1] AS tag, value FROM {sqltext.leaves_sql('part')} WHERE entity = 7")(lambda s, d: search.children(trees.nodes(trees.leaves(s, d, "part")), [0, 7]).select(D.show(F.col("dewey")).alias("dewey"), "tag", "value"))
query("intersect_keywords", f"SELECT DISTINCT entity FROM {_MATCHES} WHERE term = 'promo' INTERSECT SELECT DISTINCT entity FROM {_MATCHES} WHERE term = 'bolt'")(lambda s, d: (lambda m: m.filter("term = 'promo'").select("entity").intersect(m.filter("term = 'bolt'").select("entity")))(search.matches(trees.leaves(s, d, "part"))))
for _t, _w in (("part", "SHORT"), ("order", "SHORT"), ("customer", "SHORT"), ("conv", "LONG")):
    query(f"candidates_{_t}", f"WITH {sqltext.hits(_t, _w)}, {sqltext.candidates()} SELECT query_id, entity, CAST(size AS INTEGER) AS size, answer_key, CAST(lca_level AS INTEGER) AS lca_level FROM cand")(
        lambda s, d, t=_t, w=_w: (lambda a: search.candidates(a[2], a[1]).select("query_id", "entity", "size", "answer_key", "lca_level"))(_asked(s, d, t, w))
    )
    query(f"relevant_{_t}", f"WITH {sqltext.hits(_t, _w)}, good AS (SELECT * FROM hits WHERE path = meant), {sqltext.candidates('good')} SELECT DISTINCT query_id, answer_key FROM cand")(lambda s, d, t=_t, w=_w: (lambda a: workloads.relevant_answers(a[2], a[1]))(_asked(s, d, t, w)))

_PAIR_NAME = "CASE WHEN len(l) = 1 THEN replace(l[1].path, '/', ' ') || repeat(' -1', len(string_split(l[1].path, '/')) - 1) ELSE 'db part ' || least(string_split(l[1].path, '/')[3], string_split(l[2].path, '/')[3]) || ' -1 ' || greatest(string_split(l[1].path, '/')[3], string_split(l[2].path, '/')[3]) || ' -1 -1' END"
_ALL_AFF = f"{sqltext.affinity('part', _PART)}, ent AS (SELECT replace(path, '/', ' ') || repeat(' -1', len(string_split(path, '/')) - 1) AS pattern, entropy AS score FROM {sqltext.collective('part')}), every AS (SELECT pattern, score FROM aff UNION ALL SELECT pattern, score FROM ent)"
_CONTENT = f"""ts AS (SELECT string_split(path, '/')[-1] AS tag, count(*) AS n, avg(len({sqltext.words()})) AS avglen FROM {sqltext.leaves_sql('part')} GROUP BY 1), dfs AS (SELECT query_id, pos, string_split(path, '/')[-1] AS tag, count(*) AS df FROM hits GROUP BY ALL),
lw AS (SELECT query_id, code, sum((1 + ln(1 + ln(tf))) / (0.8 + 0.2 * len / avglen) * ln((n + 1) / df)) AS x FROM (SELECT *, string_split(path, '/')[-1] AS tag FROM hits) JOIN dfs USING (query_id, pos, tag) JOIN ts USING (tag) GROUP BY ALL),
con AS (SELECT query_id, answer_key, sum(x) AS content FROM (SELECT query_id, answer_key, unnest(l).code AS code FROM cand) JOIN lw USING (query_id, code) GROUP BY ALL)"""
_RANK = "row_number() OVER (PARTITION BY query_id ORDER BY round(score, 9) DESC, size, answer_key)"


def _part_affinity(s: SparkSession, d: str) -> DataFrame:
    """The stored table that the part queries look their patterns up in."""
    return once(s, (d, "part", "affinity"), lambda: builder.build_affinity(s, trees.leaves(s, d, "part"), 2, 0.0, repeated=set()))


@query("rank_structural", f"WITH {sqltext.hits('part', 'SHORT')}, {sqltext.candidates()}, {_ALL_AFF}, named AS (SELECT *, {_PAIR_NAME} AS pattern FROM cand) SELECT query_id, CAST({_RANK} AS INTEGER) AS rank, answer_key, pattern, round(score, 6) AS score FROM named JOIN every USING (pattern) WHERE score > 0")
def _rank_structural(s: SparkSession, d: str) -> DataFrame:
    _, q, hits = _asked(s, d, "part", "SHORT")
    return search.rank_structural(search.with_pattern(search.candidates(hits, q)), _part_affinity(s, d)).select("query_id", "rank", "answer_key", "pattern", _r("score"))


@query("rank_content", f"WITH {sqltext.hits('part', 'SHORT')}, {sqltext.candidates()}, {_CONTENT} SELECT query_id, CAST({_RANK.replace('score', 'content')} AS INTEGER) AS rank, answer_key, round(content, 6) AS score FROM cand JOIN con USING (query_id, answer_key)")
def _rank_content(s: SparkSession, d: str) -> DataFrame:
    lv, q, hits = _asked(s, d, "part", "SHORT")
    return search.rank_content(search.content_scores(search.candidates(hits, q), hits, search.type_sizes(lv))).select("query_id", "rank", "answer_key", _r("score"))


for _n, _a in enumerate(experiments.ALPHAS):
    query(f"rank_blended_{str(_a).replace('.', '')}", f"WITH {sqltext.hits('part', 'SHORT')}, {sqltext.candidates()}, {_CONTENT}, {_ALL_AFF}, named AS (SELECT *, {_PAIR_NAME} AS pattern FROM cand JOIN con USING (query_id, answer_key)), mixed AS (SELECT * EXCLUDE (score), {_a} * coalesce(score, 0) + {1 - _a} * content AS score FROM named {'JOIN every USING (pattern) WHERE score > 0' if _a else 'LEFT JOIN every USING (pattern)'}) SELECT query_id, CAST({_RANK} AS INTEGER) AS rank, answer_key, round(score, 6) AS score FROM mixed")(
        lambda s, d, a=_a: (lambda x: search.rank_blended(search.content_scores(search.with_pattern(search.candidates(x[2], x[1])), x[2], search.type_sizes(x[0])), _part_affinity(s, d), a).select("query_id", "rank", "answer_key", _r("score")))(_asked(s, d, "part", "SHORT"))
    )


@query("expand_answer", f"WITH {sqltext.hits('part', 'SHORT')}, {sqltext.candidates()} SELECT DISTINCT query_id, entity, dewey, path, value FROM cand JOIN {sqltext.leaves_sql('part')} USING (entity)")
def _expand(s: SparkSession, d: str) -> DataFrame:
    lv, q, hits = _asked(s, d, "part", "SHORT")
    ranked = search._ranked(search.candidates(hits, q).withColumn("score", F.lit(1.0)))
    return search.expand_answers(ranked, lv).select("query_id", F.get("dewey", F.lit(1)).alias("entity"), D.show(F.col("dewey")).alias("dewey"), "path", "value").distinct()


for _m in ("bare", "ids", "scan"):
    _value = "CAST(NULL AS VARCHAR)" if _m == "ids" else "value"
    query(f"expand_answer_{_m}", f"WITH {sqltext.hits('part', 'SHORT')}, {sqltext.candidates()}, run AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY size, answer_key) AS rank FROM cand), x AS (SELECT query_id, rank, entity, array_to_string(unnest(l).code, ',') AS dewey FROM run) SELECT query_id, CAST(rank AS INTEGER) AS rank, dewey, path, {_value} AS value FROM x JOIN {sqltext.leaves_sql('part')} USING (entity, dewey)")(lambda s, d, m=_m: (lambda a: search.expand_answers(search._ranked(search.candidates(a[2], a[1]).withColumn("score", F.lit(1.0))), a[0], m).select("query_id", "rank", D.show(F.col("dewey")).alias("dewey"), "path", "value"))(_asked(s, d, "part", "SHORT")))
_FLAGSHIP = "(SELECT *, NULL AS meant FROM (VALUES ('q1', 0, 'promo'), ('q1', 1, 'bolt'), ('q2', 0, 'small'), ('q2', 1, 'widget')) v(query_id, pos, term))"
query("search_part", f"WITH {sqltext.hits('part', asked=_FLAGSHIP)}, {sqltext.candidates()}, {_ALL_AFF}, named AS (SELECT *, {_PAIR_NAME} AS pattern FROM cand) SELECT query_id, CAST(rank AS INTEGER) AS rank, answer_key, pattern, round(score, 6) AS score FROM (SELECT *, {_RANK} AS rank FROM named JOIN every USING (pattern) WHERE score > 0) WHERE rank <= 10")(lambda s, d: search.search(s, trees.leaves(s, d, "part"), _part_affinity(s, d), {"q1": "PROMO bolt", "q2": "small widget"}, found=once(s, (d, "part", "matches"), lambda: search.matches(trees.leaves(s, d, "part")))))

# --- competing methods ----------------------------------------------------------------------------------------------------
_H = sqltext.hits("conv", "LONG")
_SHOW = "array_to_string(node, ',') AS node"


def _conv(f):
    return lambda s, d: f(*_asked(s, d, "conv", "LONG"))


query("smallest_lca", f"WITH {_H}, {sqltext.ancestors()} SELECT query_id, {_SHOW} FROM cover c WHERE NOT EXISTS (SELECT 1 FROM cover e WHERE e.query_id = c.query_id AND len(e.node) > len(c.node) AND e.node[1:len(c.node)] = c.node)")(_conv(lambda lv, q, h: baselines.smallest_lca(h, q).select("query_id", D.show(F.col("node")).alias("node"))))
query("exclusive_lca", f"WITH {_H}, {sqltext.ancestors()}, {sqltext.owned()} SELECT query_id, array_to_string(low, ',') AS node FROM (SELECT query_id, low, bit_or(1 << CAST(pos AS BIGINT)) AS mask FROM owned GROUP BY ALL) JOIN whole USING (query_id) WHERE mask = whole")(_conv(lambda lv, q, h: baselines.exclusive_lca(h, q).select("query_id", D.show(F.col("node")).alias("node"))))
query("all_lca", f"WITH {_H}, {sqltext.ancestors()} SELECT query_id, {_SHOW} FROM cover")(_conv(lambda lv, q, h: baselines.covering_nodes(h, q).select("query_id", D.show(F.col("node")).alias("node"))))
query(
    "max_match",
    f"""WITH {_H}, {sqltext.ancestors()}, roots AS (SELECT query_id, node FROM cover c WHERE NOT EXISTS (SELECT 1 FROM cover e WHERE e.query_id = c.query_id AND len(e.node) > len(c.node) AND e.node[1:len(c.node)] = c.node)),
gone AS (SELECT DISTINCT a.query_id, a.node FROM masks a JOIN masks b ON a.query_id = b.query_id AND a.node[1:len(a.node) - 1] = b.node[1:len(b.node) - 1] AND len(a.node) = len(b.node) AND a.mask <> b.mask AND (a.mask & b.mask) = a.mask)
SELECT DISTINCT r.query_id, array_to_string(r.node, ',') AS node, h.dewey FROM roots r JOIN hits h ON h.query_id = r.query_id AND h.code[1:len(r.node)] = r.node
WHERE NOT EXISTS (SELECT 1 FROM gone g WHERE g.query_id = r.query_id AND len(g.node) > len(r.node) AND h.code[1:len(g.node)] = g.node)""",
)(_conv(lambda lv, q, h: baselines.max_match(h, q).select("query_id", D.show(F.col("node")).alias("node"), D.show(F.col("dewey")).alias("dewey"))))
query(
    "compact_valuable",
    f"WITH {sqltext.hits('part', 'SHORT')}, {sqltext.ancestors()}, {sqltext.owned()}, {sqltext.candidates()} SELECT query_id, answer_key, CAST(size AS INTEGER) AS size FROM cand WHERE NOT EXISTS (SELECT 1 FROM owned o WHERE o.query_id = cand.query_id AND list_contains(list_transform(l, lambda x: x.code), o.code) AND len(o.low) - 1 <> lca_level)",
)(lambda s, d: (lambda a: baselines.compact_valuable(search.candidates(a[2], a[1]), a[2], a[1]).select("query_id", "answer_key", "size"))(_asked(s, d, "part", "SHORT")))
query(
    "interconnected",
    f"""WITH {sqltext.hits('part', 'SHORT')}, {sqltext.candidates()}, inv AS MATERIALIZED {sqltext.inverted('part')}, n AS (SELECT count(DISTINCT dewey) AS n FROM inv), ilf AS (SELECT term, ln(1 + any_value(n) / count(*)) AS ilf FROM inv, n GROUP BY term),
lv AS (SELECT CAST(string_split(dewey, ',') AS BIGINT[]) AS code, max(tf) AS most, sqrt(sum(pow(tf * ilf, 2))) / max(tf) AS norm FROM inv JOIN ilf USING (term) GROUP BY dewey),
w AS (SELECT query_id, code, sum(tf / most * ilf / norm) AS x FROM hits JOIN ilf USING (term) JOIN lv USING (code) GROUP BY ALL),
i AS (SELECT query_id, answer_key, size, nodes, sum(x) / sqrt(2) AS sim, count(*) FILTER (len(code) - 1 = lca_level) AS nested FROM (SELECT query_id, answer_key, size, lca_level, len(list_distinct(flatten(list_transform(l, lambda x: list_transform(range(CAST(lca_level AS BIGINT) + 1, len(x.code) + 1), lambda k: x.code[1:k]))))) AS nodes, unnest(l).code AS code FROM cand) JOIN w USING (query_id, code) GROUP BY ALL),
r AS (SELECT *, sim / nodes * (1 + 0.1 * nested) AS score FROM i)
SELECT query_id, CAST({_RANK} AS INTEGER) AS rank, answer_key, round(score, 6) AS score FROM r""",
)(lambda s, d: (lambda a: baselines.interconnected(search.candidates(a[2], a[1]), a[2], a[1], baselines.leaf_norms(once(s, (d, "part", "matches"), lambda: search.matches(a[0])))).select("query_id", "rank", "answer_key", _r("score")))(_asked(s, d, "part", "SHORT")))
query("node_rank", f"WITH {sqltext.node_rank('part', 10)} SELECT array_to_string(node, ',') AS node, round(e, 12) AS score FROM r10")(lambda s, d: baselines.node_rank(trees.nodes(trees.leaves(s, d, "part")), 10).select(D.show(F.col("node")).alias("node"), _r("score", 12)))
query(
    "exclusive_lca_ranked",
    f"""WITH {_H}, {sqltext.ancestors()}, {sqltext.owned()}, {sqltext.node_rank('conv', 10)}, ex AS (SELECT query_id, low FROM (SELECT query_id, low, bit_or(1 << CAST(pos AS BIGINT)) AS mask FROM owned GROUP BY ALL) JOIN whole USING (query_id) WHERE mask = whole),
sc AS (SELECT query_id, low, sum(x) AS score FROM (SELECT query_id, low, pos, max(e * pow(0.8, len(code) - len(low))) AS x FROM owned JOIN ex USING (query_id, low) JOIN r10 ON r10.node = code GROUP BY ALL) GROUP BY ALL),
st AS (SELECT code, ws, coalesce(sum(len(ws)) OVER (PARTITION BY entity ORDER BY code ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start FROM tok),
spots AS (SELECT query_id, low, o.pos, start + k AS place FROM (SELECT code, ws, start, unnest(range(len(ws))) AS k FROM st) JOIN owned o USING (code) JOIN ex USING (query_id, low) JOIN q USING (query_id, pos) WHERE ws[k + 1] = q.term),
wd AS (SELECT a.query_id, a.low, min(abs(a.place - b.place)) + 1 AS width FROM spots a JOIN spots b ON a.query_id = b.query_id AND a.low = b.low AND a.pos = 0 AND b.pos = 1 GROUP BY ALL)
SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY round(score / width, 12) DESC, array_to_string(low, ',')) AS INTEGER) AS rank, array_to_string(low, ',') AS node, round(score / width, 12) AS score FROM sc JOIN wd USING (query_id, low)""",
)(lambda s, d: (lambda a: baselines.exclusive_lca_ranked(a[2], a[1], baselines.node_rank(trees.nodes(a[0]), 10), baselines.word_places(a[0], a[1])).select("query_id", "rank", D.show(F.col("node")).alias("node"), _r("score", 12)))(_asked(s, d, "conv", "LONG")))
query(
    "type_inferred",
    f"""WITH {_H}, {sqltext.type_counts()}, {sqltext.type_scores('conv', 4)}, whole AS (SELECT query_id, bit_or(1 << CAST(pos AS BIGINT)) AS whole FROM q GROUP BY ALL)
SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY round(score, 9) DESC, array_to_string(node, ',')) AS INTEGER) AS rank, array_to_string(node, ',') AS node, round(score, 6) AS score FROM typed JOIN whole USING (query_id) WHERE mask = whole""",
)(_conv(lambda lv, q, h: baselines.type_inferred(h, q, baselines.type_nodes(trees.nodes(lv))).select("query_id", "rank", D.show(F.col("node")).alias("node"), _r("score"))))
query("target_types", f"WITH {_H}, {sqltext.type_counts()} SELECT query_id, target AS type, round(confidence, 6) AS confidence FROM best")(_conv(lambda lv, q, h: baselines.target_types(h, q).select("query_id", "type", _r("confidence"))))


_VALUE_AFF = f"va AS (SELECT pattern, score FROM ({sqltext.value_affinity('part', _PART)}) UNION ALL SELECT pattern, score FROM {sqltext.value_entropy('part')})"
_NAMED = f"{sqltext.hits('part', 'SHORT')}, {sqltext.candidates()}, named AS (SELECT *, {_PAIR_NAME} AS pattern FROM cand)"


def _value_table(s: SparkSession, d: str) -> DataFrame:
    return once(s, (d, "part", "value affinity"), lambda: builder.build_affinity(s, trees.leaves(s, d, "part"), 2, repeated=set(), measure="value"))


def _named(s: SparkSession, d: str) -> DataFrame:
    _, q, hits = _asked(s, d, "part", "SHORT")
    return search.with_pattern(search.candidates(hits, q))


query("rank_value_affinity", f"WITH {_NAMED}, {_VALUE_AFF} SELECT query_id, CAST({_RANK} AS INTEGER) AS rank, answer_key, pattern, round(score, 6) AS score FROM named JOIN va USING (pattern) WHERE score > 0")(
    lambda s, d: search.rank_structural(_named(s, d), _value_table(s, d)).select("query_id", "rank", "answer_key", "pattern", _r("score"))
)
query("same_ranking_pa_va", f"WITH {_NAMED}, {_VALUE_AFF}, {_ALL_AFF}, a AS (SELECT query_id, {_RANK} AS rank, answer_key FROM named JOIN every USING (pattern) WHERE score > 0), b AS (SELECT query_id, {_RANK} AS rank, answer_key FROM named JOIN va USING (pattern) WHERE score > 0) SELECT query_id, bool_and(coalesce(a.answer_key = b.answer_key, FALSE)) AS same FROM a FULL JOIN b USING (query_id, rank) GROUP BY query_id")(
    lambda s, d: (lambda named: metrics.same_ranking(search.rank_structural(named, _part_affinity(s, d)), search.rank_structural(named, _value_table(s, d))))(_named(s, d))
)


@query("length_penalised", f"WITH {_NAMED}, {_VALUE_AFF}, ml AS (SELECT path, avg(len({sqltext.words()})) AS mean_len FROM {sqltext.leaves_sql('part')} GROUP BY path), ln_ AS (SELECT query_id, answer_key, avg(mean_len) AS length FROM (SELECT query_id, answer_key, unnest(l).path AS path FROM cand) JOIN ml USING (path) GROUP BY ALL), sc AS (SELECT * EXCLUDE (score), score / length AS score FROM named JOIN va USING (pattern) JOIN ln_ USING (query_id, answer_key) WHERE score > 0) SELECT query_id, CAST({_RANK} AS INTEGER) AS rank, answer_key, round(score, 6) AS score FROM sc")
def _length_penalised(s: SparkSession, d: str) -> DataFrame:
    lv, q, hits = _asked(s, d, "part", "SHORT")
    va = _value_table(s, d)
    mean = lv.groupBy("path").agg(F.avg(F.size(D.tokens(F.col("value")))).alias("mean_len"))
    return baselines.length_penalised(search.with_pattern(search.candidates(hits, q)), va, mean).select("query_id", "rank", "answer_key", _r("score"))


_NAMES_TYPES = Pattern(("db/part/name", "db/part/type"), (1,))
query("pattern_values", f"SELECT a.entity, a.value AS v1, b.value AS v2 FROM {sqltext.leaves_sql('part')} a JOIN {sqltext.leaves_sql('part')} b ON a.entity = b.entity AND a.path = 'db/part/name' AND b.path = 'db/part/type'")(lambda s, d: joins.pattern_values(trees.leaves(s, d, "part"), _NAMES_TYPES).select("entity", "v1", "v2"))
query("prefix_strings_part", "SELECT p_partkey AS entity, '0 ' || p_partkey || ' 1 -1 2 -1 3 -1 4 -1 -1' AS prefix FROM part")(lambda s, d: joins.prefix_strings(trees.leaves(s, d, "part")))
query("cost_counters", f"WITH {sqltext.subset_counts('part', _PART)} SELECT pattern, n_inst, count(*) AS tuples, CAST(sum(c_12) AS BIGINT) AS occurrences FROM counts GROUP BY ALL")(lambda s, d: metrics.cost_counters(joins.subset_counts(joins.instances(_index(s, d, "part"), _PART), 2), "c_12"))
query("build_times_part")(lambda s, d: experiments.build_times(s, d, ("part",), 2))
query("sweep_unit_part", _sweep_sql("unit", [(u, _built_sql(2, unit=u)) for u in ("instance_term", "token")]))(lambda s, d: experiments.sweep(s, d, "part", "unit", ("instance_term", "token"), eps=0.0))
query("sweep_select_by_part", _sweep_sql("select_by", [(b, f"SELECT * FROM ({_built_sql(1)}) UNION ALL SELECT * FROM (WITH {sqltext.affinity('part', _PART, k=10, select_by=b)} SELECT pattern, 2 AS size, round(score, 6) AS score, 'PA' AS score_kind FROM aff)") for b in ("tpc", "ratio")]))(lambda s, d: experiments.sweep(s, d, "part", "select_by", ("tpc", "ratio"), eps=0.0, k=10))
query("sweep_symmetric_conv", _sweep_sql("symmetric", [(o, _built_sql(2, 0.05, tree="conv", only=w)) for o, w in (("ordered", ""), ("unordered", "AND (p1 <> p2 OR x1.code < x2.code)"))]))(lambda s, d: experiments.sweep(s, d, "conv", "symmetric", ("ordered", "unordered"), eps=0.05))

# --- measures ----------------------------------------------------------------------------------------------------------------
_RUN_SQL = f"{sqltext.hits('part', 'SHORT')}, {sqltext.candidates()}, good AS (SELECT * FROM hits WHERE path = meant), {sqltext.candidates('good', 'fit')}, rel AS (SELECT DISTINCT query_id, answer_key FROM fit), run AS (SELECT query_id, answer_key, row_number() OVER (PARTITION BY query_id ORDER BY size, answer_key) AS rank FROM cand), pr AS (SELECT query_id, returned, found, relevant, found / returned AS precision, found / relevant AS recall FROM (SELECT query_id, count(*) AS returned, count(r.answer_key) AS found FROM run LEFT JOIN rel r USING (query_id, answer_key) GROUP BY query_id) JOIN (SELECT query_id, count(*) AS relevant FROM rel GROUP BY query_id) USING (query_id))"
_AT_SQL = "prec AS (SELECT query_id, rank, hit, sum(hit) OVER w / count(*) OVER w AS precision_at FROM (SELECT run.query_id, run.rank, CASE WHEN r.answer_key IS NULL THEN 0 ELSE 1 END AS hit FROM run LEFT JOIN rel r USING (query_id, answer_key)) WINDOW w AS (PARTITION BY query_id ORDER BY rank ROWS UNBOUNDED PRECEDING))"


def _plain_run(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    _, q, hits = _asked(s, d, "part", "SHORT")
    ranked = search._ranked(search.candidates(hits, q).withColumn("score", F.lit(1.0)))
    return ranked.select(F.lit("all").alias("method"), "query_id", "answer_key", "rank"), workloads.relevant_answers(hits, q)


query("precision_recall", f"WITH {_RUN_SQL} SELECT query_id, returned, found, relevant, round(precision, 6) AS precision, round(recall, 6) AS recall FROM pr")(lambda s, d: metrics.precision_recall(*_plain_run(s, d)).select("query_id", "returned", "found", "relevant", _r("precision"), _r("recall")))
query("f_grid", f"WITH {_RUN_SQL}, m AS (SELECT avg(precision) AS p, avg(recall) AS r FROM pr) SELECT beta::DOUBLE AS beta, round((beta * beta + 1) * p * r / (beta * beta * p + r), 6) AS f FROM m, (VALUES (0.25), (0.5), (1.0), (2.0), (4.0)) b(beta)")(
    lambda s, d: metrics.f_measure(metrics.mean_precision_recall(metrics.precision_recall(*_plain_run(s, d))), list(experiments.BETAS)).select("beta", _r("f"))
)
query("running_precision", f"WITH {_RUN_SQL}, {_AT_SQL} SELECT query_id, CAST(rank AS INTEGER) AS rank, hit, round(precision_at, 6) AS precision_at FROM prec")(lambda s, d: metrics.running_precision(*_plain_run(s, d)).select("query_id", "rank", "hit", _r("precision_at")))
for _n, _u in (("returned", "count(*)"), ("all", "any_value(relevant)")):
    query(f"avg_precision_{_n}", f"WITH {_RUN_SQL}, {_AT_SQL} SELECT query_id, round(sum(precision_at) / {_u}, 6) AS ap FROM prec JOIN (SELECT query_id, count(*) AS relevant FROM rel GROUP BY query_id) USING (query_id) WHERE hit = 1 GROUP BY query_id")(lambda s, d, n=_n: metrics.average_precision(*_plain_run(s, d), n).select("query_id", _r("ap")))
query("map_all", f"WITH {_RUN_SQL}, {_AT_SQL}, ap AS (SELECT query_id, sum(precision_at) / count(*) AS ap FROM prec WHERE hit = 1 GROUP BY query_id) SELECT round(avg(ap), 6) AS map, count(*) AS queries FROM ap")(lambda s, d: metrics.mean_average_precision(metrics.average_precision(*_plain_run(s, d))).select(_r("map"), "queries"))
query("answer_profile", f"WITH {_RUN_SQL} SELECT query_id, count(*) AS answers, CAST(max(size) AS INTEGER) AS most_leaves FROM cand GROUP BY query_id")(lambda s, d: (lambda a: metrics.answer_profile(search.candidates(a[2], a[1])))(_asked(s, d, "part", "SHORT")))
query("effectiveness_short")(lambda s, d: experiments.effectiveness(s, d, workloads.trees_of("SHORT"), "SHORT", eps=0.02))
query("effectiveness_long")(lambda s, d: experiments.effectiveness(s, d, workloads.trees_of("LONG"), "LONG", eps=0.03, mixed="tiers"))


query("ranking_stable")(lambda s, d: experiments.ranking_stable(s, d, "part", "SHORT"))
query("ranking_stable_long")(lambda s, d: experiments.ranking_stable(s, d, "doc_flat", "LONG", mixed="tiers"))


# --- operators around the methods -----------------------------------------------------------------------------------------------
_TAGGED = f"SELECT lang, 'body' AS tag, unnest({sqltext.terms('text')}) AS term FROM documents UNION ALL SELECT lang, 'title', unnest({sqltext.terms(trees.TITLE_SQL)}) FROM documents"


def _tagged_terms(s: SparkSession, d: str) -> DataFrame:
    docs = table(s, d, "documents")
    each = F.explode(F.array(F.struct(F.lit("body").alias("tag"), D.terms(F.col("text")).alias("terms")), F.struct(F.lit("title").alias("tag"), D.terms(F.expr(trees.TITLE)).alias("terms"))))
    return docs.select("lang", each.alias("x")).select("lang", "x.tag", F.explode("x.terms").alias("term"))


query("term_cube", f"SELECT lang, tag, count(*) AS occurrences, count(DISTINCT term) AS terms FROM ({_TAGGED}) GROUP BY CUBE (lang, tag)")(lambda s, d: _tagged_terms(s, d).groupBy("lang", "tag", "term").agg(F.count(F.lit(1)).alias("c")).cube("lang", "tag").agg(F.sum("c").alias("occurrences"), F.countDistinct("term").alias("terms")))
_RANKED = "rank() OVER (PARTITION BY lang, tag ORDER BY n DESC) AS rank, dense_rank() OVER (PARTITION BY lang, tag ORDER BY n DESC) AS dense, ntile(4) OVER (PARTITION BY lang, tag ORDER BY n DESC, term) AS quarter, round(percent_rank() OVER (PARTITION BY lang, tag ORDER BY n DESC), 6) AS share"
query("term_ranks", f"SELECT lang, tag, term, n, CAST(rank AS INTEGER) AS rank, CAST(dense AS INTEGER) AS dense, CAST(quarter AS INTEGER) AS quarter, share FROM (SELECT *, {_RANKED} FROM (SELECT lang, tag, term, count(*) AS n FROM ({_TAGGED}) WHERE tag = 'title' GROUP BY ALL))")(
    lambda s, d: (lambda w: _tagged_terms(s, d).filter("tag = 'title'").groupBy("lang", "tag", "term").agg(F.count(F.lit(1)).alias("n")).select("lang", "tag", "term", "n", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"), F.ntile(4).over(Window.partitionBy("lang", "tag").orderBy(F.desc("n"), "term")).alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("share")))(Window.partitionBy("lang", "tag").orderBy(F.desc("n")))
)
query("spend_of_a_week", "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY day RANGE BETWEEN 6 PRECEDING AND CURRENT ROW), 2) AS spent FROM (SELECT *, datediff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) AS day FROM orders)")(
    lambda s, d: table(s, d, "orders").withColumn("day", F.datediff("o_orderdate", F.lit("1970-01-01").cast("date"))).select("o_orderkey", F.round(F.sum("o_totalprice").over(Window.partitionBy("o_custkey").orderBy("day").rangeBetween(-6, 0)), 2).alias("spent"))
)
query("label_full_join", "SELECT d.doc_id IS NULL AS no_text, l.doc_id IS NULL AS no_label, count(*) AS n FROM documents d FULL JOIN labels l USING (doc_id) GROUP BY ALL")(
    lambda s, d: table(s, d, "documents").select("doc_id", F.lit(True).alias("t")).join(table(s, d, "labels").select("doc_id", F.lit(True).alias("l")), "doc_id", "full").groupBy(F.col("t").isNull().alias("no_text"), F.col("l").isNull().alias("no_label")).agg(F.count(F.lit(1)).alias("n"))
)
query("line_hash_join", "SELECT p_brand, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS quantity FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand")(
    lambda s, d: table(s, d, "lineitem").join(table(s, d, "part").hint("shuffle_hash"), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").cast("long").alias("quantity"))
)
query("subtree_values_conv", f"SELECT array_to_string(code[1:2], ',') AS node, string_agg(value, ' ' ORDER BY code) AS value FROM (SELECT CAST(string_split(dewey, ',') AS BIGINT[]) AS code, value FROM {sqltext.leaves_sql('conv')}) GROUP BY code[1:2]")(lambda s, d: joins.subtree_values(trees.leaves(s, d, "conv"), 1).select(D.show(F.col("node")).alias("node"), "value"))
query("collective_entropy_udaf", f"SELECT path, round(entropy, 6) AS entropy FROM {sqltext.collective('part')}")(lambda s, d: leafindex.collective_entropy_udaf(leafindex.path_terms(_index(s, d, "part"))).select("path", _r("entropy")))


@query("keyword_table_function", f"SELECT entity FROM {_MATCHES} WHERE term IN ('promo', 'bolt') GROUP BY entity HAVING count(DISTINCT term) = 2")
def _keyword_function(s: SparkSession, d: str) -> DataFrame:
    """Search as a table function of SQL."""
    search.register_sql(s, once(s, (d, "part", "matches"), lambda: search.matches(trees.leaves(s, d, "part"))))
    return s.sql("SELECT entity FROM keyword_entities('PROMO bolt')")


query("group_cube_lang", "SELECT lang, source, count(*) AS docs, CAST(sum(n_chars) AS BIGINT) AS chars FROM documents GROUP BY CUBE (lang, source)")(lambda s, d: table(s, d, "documents").cube("lang", "source").agg(F.count(F.lit(1)).alias("docs"), F.sum("n_chars").alias("chars")))
query("term_rollup_lang", "SELECT lang, source, count(*) AS docs FROM documents GROUP BY ROLLUP (lang, source)")(lambda s, d: table(s, d, "documents").rollup("lang", "source").agg(F.count(F.lit(1)).alias("docs")))
query("topk_terms", f"SELECT term, freq FROM {sqltext.path_terms('doc_flat')} WHERE path = 'db/doc/body' ORDER BY freq DESC, term LIMIT 25")(lambda s, d: leafindex.path_terms(_index(s, d, "doc_flat").filter("path = 'db/doc/body'")).orderBy(F.desc("freq"), "term").limit(25).select("term", "freq"))
query("topk_terms_per_lang", f"WITH t AS (SELECT lang, term, count(*) AS n FROM (SELECT lang, unnest({sqltext.terms('text')}) AS term FROM documents) GROUP BY ALL) SELECT lang, CAST(rank AS INTEGER) AS rank, term, n FROM (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY n DESC, term) AS rank FROM t) WHERE rank <= 5")(
    lambda s, d: table(s, d, "documents").select("lang", F.explode(D.terms(F.col("text"))).alias("term")).groupBy("lang", "term").agg(F.count(F.lit(1)).alias("n")).withColumn("rank", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "term"))).filter("rank <= 5").select("lang", "rank", "term", "n")
)
query("label_left_join", "SELECT lang, count(*) AS docs, count(quality) AS labelled, CAST(coalesce(sum(toxic), 0) AS BIGINT) AS toxic FROM documents LEFT JOIN labels USING (doc_id) GROUP BY lang")(lambda s, d: table(s, d, "documents").join(table(s, d, "labels"), "doc_id", "left").groupBy("lang").agg(F.count(F.lit(1)).alias("docs"), F.count("quality").alias("labelled"), F.coalesce(F.sum("toxic"), F.lit(0)).alias("toxic")))
query("role_pivot", "SELECT conv_id, count(*) FILTER (role = 'system') AS system, count(*) FILTER (role = 'user') AS user, count(*) FILTER (role = 'assistant') AS assistant FROM conversations GROUP BY conv_id")(lambda s, d: table(s, d, "conversations").groupBy("conv_id").pivot("role", ["system", "user", "assistant"]).agg(F.count(F.lit(1))).fillna(0))
query("field_profile", f"SELECT path, round(avg(len), 6) AS mean_len, CAST(max(len) AS INTEGER) AS most, arg_max(entity, (len, -entity)) AS longest FROM (SELECT entity, path, len({sqltext.words()}) AS len FROM {_LEAVES}) GROUP BY path")(
    lambda s, d: trees.leaves(s, d, "doc_flat").select("entity", "path", F.size(D.tokens(F.col("value"))).alias("len")).groupBy("path").agg(F.round(F.avg("len"), 6).alias("mean_len"), F.max("len").alias("most"), F.max_by("entity", F.struct("len", -F.col("entity"))).alias("longest"))
)
_NEXT_TITLE = "lag(title) OVER (PARTITION BY lang ORDER BY title)"
_TITLES_APART = "levenshtein(regexp_replace(title, '[^ -~]', '?', 'g'), regexp_replace(before, '[^ -~]', '?', 'g'))"  # all letters beyond ASCII count as one, as DuckDB's distance is between bytes
query("near_titles", f"SELECT * FROM (SELECT lang, title, before, CAST({_TITLES_APART} AS INTEGER) AS distance FROM (SELECT lang, title, {_NEXT_TITLE} AS before FROM (SELECT DISTINCT lang, {trees.TITLE_SQL} AS title FROM documents WHERE length(trim({trees.TITLE_SQL})) > 0))) WHERE distance <= 12")(
    lambda s, d: table(s, d, "documents").select("lang", F.expr(trees.TITLE).alias("title")).filter(F.length(F.trim("title")) > 0).distinct().withColumn("before", F.lag("title").over(Window.partitionBy("lang").orderBy("title"))).withColumn("distance", F.levenshtein(F.regexp_replace("title", "[^ -~]", "?"), F.regexp_replace("before", "[^ -~]", "?"))).filter("distance <= 12")
)
query("near_nations", "WITH t AS (SELECT n_nationkey AS id, n_name AS name FROM nation) SELECT a.id AS id_1, b.id AS id_2, CAST(levenshtein(a.name, b.name) AS INTEGER) AS distance FROM t a JOIN t b ON a.id < b.id WHERE levenshtein(a.name, b.name) <= 2")(
    lambda s, d: (lambda t: t.alias("a").join(F.broadcast(t.alias("b")), F.col("a.id") < F.col("b.id")).select(F.col("a.id").alias("id_1"), F.col("b.id").alias("id_2"), F.levenshtein("a.name", "b.name").alias("distance")).filter("distance <= 2"))(table(s, d, "nation").select(F.col("n_nationkey").alias("id"), F.col("n_name").alias("name")))
)
query("path_wildcard", f"SELECT path, count(*) AS n FROM {sqltext.leaves_sql('order')} WHERE regexp_matches(path, '^db/order/[^/]+/name$') OR path LIKE 'db/order/line/%' GROUP BY path")(lambda s, d: trees.leaves(s, d, "order").filter(F.col("path").rlike("^db/order/[^/]+/name$") | F.col("path").startswith("db/order/line/")).groupBy("path").agg(F.count(F.lit(1)).alias("n")))
query("order_months", "SELECT strftime(date_trunc('month', o_orderdate), '%Y-%m') AS month, count(*) AS n, CAST(datediff('day', min(o_orderdate), max(o_orderdate)) AS INTEGER) AS span FROM orders GROUP BY 1")(lambda s, d: table(s, d, "orders").groupBy(F.date_format(F.trunc("o_orderdate", "month"), "yyyy-MM").alias("month")).agg(F.count(F.lit(1)).alias("n"), F.datediff(F.max("o_orderdate"), F.min("o_orderdate")).alias("span")))
query("event_json", "SELECT event_type, count(*) AS n, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS k FROM events GROUP BY event_type")(lambda s, d: table(s, d, "events").withColumn("p", F.from_json("props", T.StructType([T.StructField("k", T.LongType())]))).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("p.k").alias("k")))
query("vector_labels", "SELECT label, count(*) AS n, CAST(min(len(embedding)) AS INTEGER) AS dims FROM embeddings GROUP BY label")(lambda s, d: table(s, d, "embeddings").groupBy("label").agg(F.count(F.lit(1)).alias("n"), F.min(F.size("embedding")).alias("dims")))
query("asof_event_order", "SELECT event_id, user_id, prior_id FROM (SELECT event_id, user_id, event_type, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS prior_id FROM events) WHERE event_type = (SELECT min(event_type) FROM events)")(lambda s, d: (lambda e: streams.as_of(e, e.agg(F.min("event_type")).first()[0] or ""))(table(s, d, "events")))
query("event_gaps", "SELECT user_id, CAST(max(g) AS BIGINT) AS widest, count(g) AS gaps FROM (SELECT user_id, CAST(floor(epoch(ts)) AS BIGINT) - lag(CAST(floor(epoch(ts)) AS BIGINT)) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM events) GROUP BY user_id")(
    lambda s, d: table(s, d, "events").select("user_id", (F.unix_timestamp("ts") - F.lag(F.unix_timestamp("ts")).over(Window.partitionBy("user_id").orderBy("ts", "event_id"))).alias("g")).groupBy("user_id").agg(F.max("g").alias("widest"), F.count("g").alias("gaps"))
)
_WIN = "SELECT strftime(b, '%Y-%m-%d %H:%M:%S') AS window_start, strftime(b + INTERVAL 1 HOUR, '%Y-%m-%d %H:%M:%S') AS window_end, event_type, count(*) AS n, round(sum(value), 4) AS v FROM ({src}) GROUP BY b, event_type"
query("tumbling_terms", _WIN.format(src="SELECT *, time_bucket(INTERVAL 1 HOUR, ts) AS b FROM events"))(lambda s, d: streams._shown(streams.tumbling(table(s, d, "events"))))
query("sliding_terms", _WIN.format(src="SELECT *, time_bucket(INTERVAL 15 MINUTE, ts) - k * INTERVAL 15 MINUTE AS b FROM events, range(4) r(k)"))(lambda s, d: streams._shown(streams.sliding(table(s, d, "events"))))
query("session_terms", "SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS started, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS sid FROM (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, sid")(
    lambda s, d: streams.sessions(table(s, d, "events")).select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("started"), "n")
)
query("stream_tumbling", SQL["tumbling_terms"])(lambda s, d: streams._shown(streams.run_to_end(streams.tumbling(streams.event_stream(s, d)), "complete")))
query("stream_new_paths", "SELECT DISTINCT 'db/user/event/' || f AS path FROM (VALUES ('k'), ('type')) v(f)")(lambda s, d: streams.run_to_end(streams.new_paths(trees.shred(streams.event_stream(s, d), "user_id", list(TREES["event"][0].leaves)), ["db/user/event/day"])))
query("stream_path_counts", f"SELECT path, count(*) AS n_leaves FROM {sqltext.leaves_sql('event')} GROUP BY path")(
    lambda s, d: streams.run_to_end(streams.path_counts(trees.shred(streams.event_stream(s, d), "user_id", list(TREES["event"][0].leaves))), "update").groupBy("path").agg(F.max("n_leaves").alias("n_leaves"))
)
query("stream_click_purchase", "SELECT a.user_id, a.event_id AS e1, b.event_id AS e2 FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = (SELECT min(event_type) FROM events) AND b.event_type = (SELECT max(event_type) FROM events) AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")(
    lambda s, d: (lambda r: streams.run_to_end(streams.click_then_purchase(streams.event_stream(s, d), r[0] or "", r[1] or "")))(table(s, d, "events").agg(F.min("event_type"), F.max("event_type")).first())
)
query("stream_sessions", SQL["session_terms"])(lambda s, d: streams.run_to_end(streams.sessions(streams.event_stream(s, d)), "complete").select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("started"), "n"))
query("stream_dictionary_join", "SELECT event_type, TRUE AS known, count(*) AS n FROM events GROUP BY event_type")(lambda s, d: streams.run_to_end(streams.dictionary_join(streams.event_stream(s, d), table(s, d, "events").select("event_type").distinct().withColumn("known", F.lit(True))).groupBy("event_type", "known").agg(F.count(F.lit(1)).alias("n")), "complete"))


@query("click_purchase", "SELECT a.user_id, a.event_id AS e1, b.event_id AS e2 FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = (SELECT min(event_type) FROM events) AND b.event_type = (SELECT max(event_type) FROM events) AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def _click_purchase(s: SparkSession, d: str) -> DataFrame:
    e = table(s, d, "events")
    low, high = e.agg(F.min("event_type"), F.max("event_type")).first()
    return streams.click_then_purchase(e, low or "", high or "")


_PART_TYPES = "p_partkey long, p_name string, p_brand string, p_type string, p_size int"
query("xml_roundtrip", "SELECT p_partkey, p_name, p_brand, p_type, p_size FROM part")(lambda s, d: (lambda p: markup.from_xml(markup.to_xml(p, "part"), T.StructType.fromDDL(_PART_TYPES)))(table(s, d, "part").select("p_partkey", "p_name", "p_brand", "p_type", "p_size")))


# --- several trees in one, and pair entropies ------------------------------------------------------------------------------------
query("collective_entropy_all", " UNION ALL ".join(f"SELECT '{t}' AS tree, path, n_occ, n_terms, round(entropy, 6) AS entropy FROM {sqltext.collective(t)}" for t in ("part", "doc_flat", "conv")))(
    lambda s, d: leafindex.collective_entropy(leafindex.path_terms(_index(s, d, "part"))).select(F.lit("part").alias("tree"), "path", "n_occ", "n_terms", _r("entropy")).unionByName(leafindex.collective_entropy(leafindex.path_terms(_index(s, d, "doc_flat"))).select(F.lit("doc_flat").alias("tree"), "path", "n_occ", "n_terms", _r("entropy"))).unionByName(leafindex.collective_entropy(leafindex.path_terms(_index(s, d, "conv"))).select(F.lit("conv").alias("tree"), "path", "n_occ", "n_terms", _r("entropy")))
)
query("presence_entropy_pair", f"WITH {sqltext.subset_counts('part', _NAMETYPE)}, {sqltext.scores(2)} SELECT pattern, w1, w2, round(h_1, 6) AS h_1, round(h_2, 6) AS h_2, round(h_joint, 6) AS h_joint FROM scored")(lambda s, d: _scored(s, d, "part", _NAMETYPE).select("pattern", "w1", "w2", _r("h_1"), _r("h_2"), _r("h_joint")))

query("xml_scan", "SELECT p_partkey, p_name, p_brand, p_type, p_size FROM part")(lambda s, d: markup.write_and_read_xml(table(s, d, "part").select("p_partkey", "p_name", "p_brand", "p_type", "p_size"), "part", T.StructType.fromDDL(_PART_TYPES)))


@query("shred_html_udtf")
def _shred_html(s: SparkSession, d: str) -> DataFrame:
    """The parser as a table function in SQL: texts of each page's headings."""
    markup.register_udtf(s)
    table(s, d, "pages").createOrReplaceTempView("raw_pages")
    return s.sql("SELECT page_id, x.path, x.value FROM raw_pages, LATERAL shred_html(html) x WHERE x.path LIKE '%/h1/%'")


def queries() -> dict:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
