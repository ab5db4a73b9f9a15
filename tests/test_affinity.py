import math

import pytest
from pyspark.sql import functions as F

from treecorr.functions import dewey as D
from treecorr.functions.patterns import Pattern
from treecorr.functions.store import co_partitioned
from treecorr.operators import correlation, joins, leafindex
from treecorr.plans import builder
from treecorr.plans.registry import _root_pairs
from treecorr.sources import fixtures, trees

SF = "/root/testdata/sf0.001"


def scores(df, size=2):
    return {r["pattern"]: r["score"] for r in df.collect() if r["size"] == size}


def pair(spark, name, a, b, occurrence=False):
    index = leafindex.leaf_index(fixtures.fixture(spark, name))
    p = Pattern(tuple(sorted((a, b))), (1,))
    return {(r["w1"], r["w2"]): r for r in correlation.total_correlation(joins.subset_counts(joins.instances(index, [p]), 2, occurrence), 2).collect()}


def test_probabilities_and_entropies_of_the_examples(spark):
    index = leafindex.leaf_index(fixtures.fixture(spark, "tiny_bib"))
    counts = leafindex.path_terms(index)
    occurrence = {(r["path"], r["term"]): r["probability"] for r in leafindex.occurrence_probability(counts).collect()}
    presence = {(r["path"], r["term"]): r["probability"] for r in leafindex.presence_probability(index).collect()}
    assert occurrence["db/paper/title", "design"] == 0.25 and presence["db/paper/title", "design"] == 0.5
    entropy = {r["path"]: r["entropy"] for r in leafindex.collective_entropy(counts).collect()}
    assert entropy == {"db/paper/title": 1.5, "db/paper/booktitle": 1.0}
    movie = pair(spark, "tiny_movie", "db/movie/plot", "db/movie/writer")
    assert movie["robot", "aldiss"]["h_joint"] == 1.5
    assert round(movie["robot", "aldiss"]["tpc"], 4) == 0.3113 and round(movie["robot", "aldiss"]["ratio"], 4) == 0.2075
    assert movie["evolution", "fagan"]["tpc"] == pytest.approx(1.0)
    bib = pair(spark, "tiny_bib", "db/paper/booktitle", "db/paper/title")
    assert bib["sigmod", "design"]["tpc"] == pytest.approx(1.0) and bib["vldb", "xml"]["tpc"] == 0


def test_occurrence_correlation_is_lower(spark):
    movie = pair(spark, "tiny_movie", "db/movie/plot", "db/movie/writer", True)
    assert round(movie["evolution", "fagan"]["tpc"], 4) == 0.3113 and round(movie["robot", "aldiss"]["tpc"], 4) == 0.0738
    assert round(pair(spark, "tiny_bib", "db/paper/booktitle", "db/paper/title", True)["sigmod", "design"]["tpc"], 4) == 0.3113


def test_pattern_scores_of_the_fixtures(spark):
    bib = fixtures.fixture(spark, "tiny_bib")
    one = lambda k: list(scores(builder.build_affinity(spark, bib, 2, 0, k)).values())[0]
    assert one(2) == pytest.approx(4.0) and one(4) == pytest.approx(2.0)
    value = scores(builder.build_affinity(spark, fixtures.fixture(spark, "tiny_movie"), 2, measure="value"))
    assert value["db movie plot -1 writer -1 -1"] == pytest.approx(3.0) == value["db movie tagline -1 writer -1 -1"]
    near = fixtures.fixture(spark, "tiny_near")
    assert set(scores(builder.build_affinity(spark, near, 2, measure="value")).values()) == {4.0}
    every = scores(builder.build_affinity(spark, near, 2, 0, None))
    assert every["db proceedings editor -1 title -1 -1"] == pytest.approx(2.0) and every["db paper author -1 title -1 -1"] == pytest.approx(4.0)


def test_mean_correlation_breaks_the_tie(spark):
    def mean(field):
        top = sorted((r["tpc"] for r in pair(spark, "tiny_movie", f"db/movie/{field}", "db/movie/writer").values()), reverse=True)[:2]
        return sum(top) / 2

    assert round(mean("tagline"), 4) == 0.8113 and mean("plot") > mean("tagline")


@pytest.mark.parametrize("name", ["tiny_bib", "tiny_movie", "tiny_repeat", "tiny_near"])
def test_builder_equals_naive(spark, name):
    got = scores(builder.build_affinity(spark, fixtures.fixture(spark, name), 3, 0, 2)) | scores(builder.build_affinity(spark, fixtures.fixture(spark, name), 3, 0, 2), 3)
    want = builder.affinity_naive(fixtures.FIXTURES[name], 3, 2)
    assert got.keys() == want.keys() and all(got[k] == pytest.approx(want[k]) for k in want)


def test_leaves_of_one_pattern_instance_are_distinct(spark):
    index = leafindex.leaf_index(fixtures.fixture(spark, "tiny_repeat"))
    three = Pattern(("db/paper/author/name",) * 3, (1, 1))
    rows = joins.instances(index, [three]).collect()
    assert len(rows) == 12 and all(len({tuple(r[f"d{i}"][:3]) for i in (1, 2, 3)}) == 3 for r in rows)
    assert joins.instances(index, [three], "unordered").count() == 2
    two = fixtures.fixture(spark, "tiny_authors")
    names = Pattern(("db/paper/author/name",) * 2, (1,))
    assert joins.instances(leafindex.leaf_index(two), [names]).count() == 2 and joins.instances(leafindex.leaf_index(two), [names], "unordered").count() == 1


def test_pruning_exceptions(spark):
    index = leafindex.leaf_index(fixtures.fixture(spark, "tiny_kind"))
    kinds = {r["path"].split("/")[-1]: r["kind"] for r in leafindex.classify_paths(index, 0.05).collect()}
    assert kinds == {"code": "key_like", "pay": "frequent_only", "note": "normal"}
    kept = leafindex.kept_terms(index, 0.05)
    by = {r["path"].split("/")[-1]: r["n"] for r in kept.groupBy("path").agg(F.count(F.lit(1)).alias("n")).collect()}
    assert by["code"] == 60 and by["pay"] == 4 and by["note"] == 7
    assert leafindex.prune(index, 0.05).count() == index.count()


def test_pruning_both_ways_agree(spark, monkeypatch):
    index = leafindex.leaf_index(trees.leaves(spark, SF, "doc_flat"))
    show = lambda df: sorted((r["entity"], r["path"], tuple(sorted(r["terms"]))) for r in df.collect())
    small = show(leafindex.prune(index, 0.02))
    monkeypatch.setattr(leafindex, "BROADCAST_BYTES", 0)
    assert show(leafindex.prune(index, 0.02)) == small


def test_factorised_counts_equal_instances(spark):
    index = leafindex.leaf_index(trees.leaves(spark, SF, "conv"))
    ps = [p for p in builder.candidate_patterns(trees.leaves(spark, SF, "conv"), trees.REPEATED["conv"], 2)[2]]
    want = joins.subset_counts(joins.instances(index, ps), 2).select("pattern", "w1", "w2", "c_12")
    assert joins.pair_counts_factorised(index, ps).exceptAll(want).count() == 0 == want.exceptAll(joins.pair_counts_factorised(index, ps)).count()


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_instance_joins_broadcast_no_leaf(spark):
    """Small files can hold more leaves than the driver has memory for, so only the table of patterns is broadcast."""
    for n, ps in builder.candidate_patterns(trees.leaves(spark, SF, "part"), set(), 3).items():
        plan = plan_of(joins.instances(leafindex.leaf_index(trees.leaves(spark, SF, "part")), ps))
        assert plan.count("SortMergeJoin") == n - 1 and plan.count("BroadcastExchange") == 1


def test_instance_joins_move_no_leaf(spark):
    """The build's index is dealt out by entity, so neither pairs nor triples shuffle a leaf to meet another."""
    leaves = trees.leaves(spark, SF, "conv")
    _, index = builder.prepare(leaves, 0.05)
    assert dict(index.dtypes)["terms"] == "array<bigint>" and index.count() == leaves.count()
    sizes = builder.candidate_patterns(leaves, trees.REPEATED["conv"], 3)
    before = {k: spark.conf.get(k) for k in ("spark.sql.autoBroadcastJoinThreshold", "spark.sql.adaptive.enabled")}
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        with co_partitioned(spark):
            plans = [plan_of(joins.instances(index, sizes[n])) for n in (2, 3)] + [plan_of(joins.pair_counts_factorised(index, sizes[2]))]
        loose = plan_of(joins.instances(leafindex.leaf_index(leaves), sizes[2]))
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
    moved = [p.replace("BroadcastExchange", "").count("Exchange") for p in plans]
    assert moved[:2] == [0, 0] and moved[2] <= 2 and loose.replace("BroadcastExchange", "").count("Exchange") >= 2  # the pairs' sums only
    assert spark.conf.get("spark.sql.requireAllClusterKeysForCoPartition") == "true"


def test_bounded_pairs_equal_all_pairs(spark, monkeypatch):
    for name, eps in (("conv", 0.03), ("part", 0.0)):
        leaves = trees.leaves(spark, SF, name)
        show = lambda d: sorted((r["pattern"], round(r["score"], 9)) for r in d.collect())
        options = {"max_size": 2, "eps": eps, "k": 5, "repeated": trees.REPEATED.get(name, set())}
        whole = show(builder.build_affinity(spark, leaves, **options))
        monkeypatch.setattr(builder, "PAIR_ROWS", 0)
        assert show(builder.build_affinity(spark, leaves, **options)) == whole
        monkeypatch.undo()


def test_named_patterns_score_as_in_the_whole_table(spark):
    leaves = trees.leaves(spark, SF, "conv")
    options = {"eps": 0.05, "k": 10}
    whole = {r["pattern"]: r["score"] for r in builder.build_affinity(spark, leaves, 2, repeated=trees.REPEATED["conv"], **options).collect()}
    some = set(sorted(whole)[::2])
    assert {r["pattern"]: pytest.approx(r["score"]) for r in builder.affinity_of(leaves, some, **options).collect()} == {k: whole[k] for k in some}


def test_extension_joins_only_patterns_of_new_paths(spark, monkeypatch):
    leaves, asked = trees.leaves(spark, SF, "part"), []
    old = builder.build_affinity(spark, leaves.filter("path <> 'db/part/size'"), 3, 0.01, repeated=set())
    plain = builder.score_patterns
    monkeypatch.setattr(builder, "score_patterns", lambda index, patterns, *a: (asked.extend(patterns), plain(index, patterns, *a))[1])
    new = builder.extend_affinity(spark, old, leaves, {"db/part/size"}, max_size=3, eps=0.01, repeated=set())
    assert len(asked) == 3 + 3 and all("db/part/size" in p.paths for p in asked)
    assert {r["pattern"] for r in new.collect()} == {r["pattern"] for r in builder.build_affinity(spark, leaves, 3, 0.01, repeated=set()).collect()}


def test_split_root_triple_has_the_correlation_of_its_pair(spark):
    """Leaves that meet at the database root only are independent, so a triple split there keeps what its inner pair has."""
    rows = [(e, [0, e, n], f"db/x/{f}", v) for e, vs in enumerate([("a", "p"), ("a", "p"), ("b", "q"), ("c", "q")], 1) for n, (f, v) in enumerate(zip("fg", vs, strict=True), 1)]
    rows += [(e + 10, [0, e + 10, 1], "db/y/h", v) for e, v in enumerate(("u", "v", "v"))]
    leaves = spark.createDataFrame(rows, "entity long, dewey array<long>, path string, value string")
    index = leafindex.leaf_index(leaves)
    pair = correlation.total_correlation(joins.subset_counts(joins.instances(index, [Pattern(("db/x/f", "db/x/g"), (1,))]), 2), 2)
    triple = correlation.total_correlation(joins.subset_counts(joins.instances(index.withColumn("entity", F.lit(0)), [Pattern(("db/x/f", "db/x/g", "db/y/h"), (1, 0))]), 3), 3)
    of_pair = {(r["w1"], r["w2"]): r["tpc"] for r in pair.collect()}
    assert triple.count() == 2 * len(of_pair) and all(r["tpc"] == pytest.approx(of_pair[r["w1"], r["w2"]]) for r in triple.collect())
    same = correlation.total_correlation(correlation.root_pairs(index).filter("path_1 = path_2 AND path_1 = 'db/y/h'"), 2).collect()
    assert same and any(r["tpc"] > 0 for r in same)  # a leaf is never beside itself, so one path is only nearly independent


def test_invariants_of_term_scores(spark):
    leaves = trees.leaves(spark, SF, "part")
    index = leafindex.leaf_index(leaves)
    for n, ps in builder.candidate_patterns(leaves, set(), 3).items():
        for r in correlation.total_correlation(joins.subset_counts(joins.instances(index, ps), n), n).collect():
            parts = [r[f"h_{i}"] for i in range(1, n + 1)]
            assert -1e-9 <= r["tpc"] <= sum(parts) - max(parts) + 1e-9 and 0 <= r["h_joint"] <= n + 1e-9 and r["ratio"] <= n - 1 + 1e-9
            full = r["c_" + "".join(map(str, range(1, n + 1)))]
            assert full <= min(r[f"c_{i}"] for i in range(1, n + 1)) <= r["n_inst"]


def test_root_patterns_are_independent(spark):
    assert all(r["most_tpc"] == 0 for r in _root_pairs(leafindex.leaf_index(trees.leaves(spark, SF, "part"))).collect())


def test_extension_equals_full_build(spark):
    leaves = trees.leaves(spark, SF, "part")
    full = builder.build_affinity(spark, leaves, 2, 0.01, repeated=set())
    old = builder.build_affinity(spark, leaves.filter("path <> 'db/part/size'"), 2, 0.01, repeated=set())
    new = builder.extend_affinity(spark, old, leaves, {"db/part/size"}, max_size=2, eps=0.01, repeated=set())
    show = lambda d: sorted((r["pattern"], round(r["score"], 9)) for r in d.collect())
    assert show(new) == show(full)


def test_table_is_small_and_reloads(spark, tmp_path):
    table = builder.build_affinity(spark, trees.leaves(spark, SF, "part"), 3, repeated=set())
    builder.save_affinity(table, str(tmp_path / "t"))
    assert sum(f.stat().st_size for f in (tmp_path / "t").rglob("*.parquet")) < 2_000_000
    assert builder.load_affinity(spark, str(tmp_path / "t")).count() == table.count()


def test_size_factors_and_lca(spark):
    row = spark.range(1).select(*[D.size_factor(n).alias(str(n)) for n in (2, 3, 4, 5)]).first()
    assert [round(x, 4) for x in row] == [4.0, 2.25, 1.7778, 1.5625]
    codes = [([0, 1, 2], [0, 1, 3]), ([0], [0, 4]), ([0, 1], [0, 1]), ([0, 1, 2, 3], [0, 2])]
    df = spark.createDataFrame(codes, "a array<long>, b array<long>")
    D.register_sql(spark)
    df.createOrReplaceTempView("codes")
    want = [1, 0, 1, 0]
    assert [r[0] for r in df.select(D.lca_level(F.col("a"), F.col("b"))).collect()] == want == [r[0] for r in spark.sql("SELECT lca_level(a, b) FROM codes").collect()]
    assert [r[0] for r in df.select(D.is_ancestor(F.col("a"), F.col("b"))).collect()] == [False, True, True, False]
    assert math.isclose(4 * 0.611 * 0.985 / (0.611 + 0.985) / 2, 0.7542, abs_tol=1e-4)


def test_flip_on_given_documents(spark):
    """Value affinity puts the unrelated source before lang; the presence measure reverses that."""
    leaves = trees.leaves(spark, "/root/testdata/sf0.01", "doc_flat").filter("path <> 'db/doc/title'")
    pa = scores(builder.build_affinity(spark, leaves, 2, 0.01, 50, repeated=set()))
    va = scores(builder.build_affinity(spark, leaves, 2, measure="value", repeated=set()))
    lang, source = "db doc body -1 lang -1 -1", "db doc body -1 source -1 -1"
    assert round(pa[lang], 4) == 1.8282 and round(pa[source], 4) == 0.0755 and round(va[lang], 4) == 0.6345 and round(va[source], 4) == 1.6739


def test_value_affinity_keeps_long_values_from_the_driver(spark, monkeypatch):
    """Ids are dealt out by samples of the words in the driver, where whole documents were more than it takes."""
    def made(pad):
        rows = [(e, [0, e, k], f"db/x/{f}", v) for e in range(1, 13) for k, f, v in ((1, "a", pad + "aBc"[e % 3]), (2, "b", "xYz"[e % 3] + str(e % 2)), (3, "c", pad.upper() + "Dé"[e % 2]))]
        return spark.createDataFrame(rows, "entity long, dewey array<long>, path string, value string")

    longest, ids = [], leafindex.term_ids
    monkeypatch.setattr(leafindex, "term_ids", lambda counts: (longest.append(counts.agg(F.max(F.octet_length("term"))).first()[0]), ids(counts))[1])
    short, long = (scores(builder.build_affinity(spark, made(pad), max_size=2, measure="value", repeated=set())) for pad in ("w ", "word " * 500))
    assert long == pytest.approx(short) and len(long) == 3 and max(longest) <= 65
    assert builder.build_affinity(spark, made("word " * 500), max_size=3, measure="value", repeated=set()).count() == 7
