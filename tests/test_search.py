import pytest
from pyspark.sql import functions as F

from treecorr.operators import baselines, metrics, search
from treecorr.plans import builder
from treecorr.sources import markup, trees
from treecorr.streaming import streams

SF = "/root/testdata/sf0.001"
LEAF = "entity long, dewey array<long>, path string, value string"


def library(spark):
    """Two documents whose phrase lies in a title and in a note deep below; one conversation of another type."""
    rows = [
        (1, [0, 1, 1], "db/doc/title", "high school musical"), (1, [0, 1, 2, 1], "db/doc/notes/note", "a high school musical it is"), (1, [0, 1, 3], "db/doc/source", "src1"),
        (2, [0, 2, 1], "db/doc/title", "high noon"), (2, [0, 2, 2, 1], "db/doc/notes/note", "school days"), (2, [0, 2, 2, 2], "db/doc/notes/quote", "musical"),
        (3, [0, 3, 1, 1], "db/doc/notes/note", "high school musical again high"), (4, [0, 4, 100, 1], "db/talk/turn/user", "high school musical"),
    ]
    return spark.createDataFrame(rows, LEAF)


@pytest.fixture(scope="module")
def asked(spark):
    leaves = library(spark)
    q = search.parse(spark, {"hsm": "High School, musical high"})
    return leaves, q, search.lookup(search.matches(leaves), q).cache()


def test_parse_drops_repeats_and_stop_words(spark):
    q = search.parse(spark, {"a": "The Bolt the BOLT", "b": ""}, {"the"})
    assert [(r["query_id"], r["pos"], r["term"]) for r in q.collect()] == [("a", 0, "bolt")]


def test_candidates_cover_the_query(asked):
    _, q, hits = asked
    found = search.candidates(hits, q).collect()
    assert {r["entity"] for r in found} == {1, 2, 3, 4} and len({r["answer_key"] for r in found}) == len(found)
    assert all(r["size"] <= 3 for r in found) and {r["answer_key"] for r in found if r["entity"] == 1} == {"0,1,1", "0,1,2,1", "0,1,1|0,1,2,1"}
    assert {r["answer_key"]: r["lca_level"] for r in found}["0,2,1|0,2,2,1|0,2,2,2"] == 1
    capped = search.candidates(hits, q, max_per_term=1).collect()
    assert any(r["truncated"] for r in capped) and len(capped) < len(found)


def test_node_answers_nest(asked):
    _, q, hits = asked
    show = lambda d: {tuple(r["node"]) for r in d.collect()}
    smallest, exclusive, every = show(baselines.smallest_lca(hits, q)), show(baselines.exclusive_lca(hits, q)), show(baselines.covering_nodes(hits, q))
    assert smallest <= exclusive | every and smallest <= every and exclusive <= every
    assert (0, 1) in every and (0, 1) not in smallest and (0, 2) in smallest and (0, 2) in exclusive
    assert {tuple(r["node"]) for r in baselines.max_match(hits, q).collect()} <= smallest


def test_root_pruning_loses_the_title(asked):
    """The smallest-ancestor methods drop an answer whose root is above another answer."""
    _, q, hits = asked
    answers = search.candidates(hits, q)
    slca = {r["answer_key"] for r in baselines.as_answers(baselines.smallest_lca(hits, q), answers).collect()}
    assert "0,1,1|0,1,2,1" not in slca and "0,1,2,1" in slca


def test_type_inference_drops_the_rarer_type(asked):
    _, q, hits = asked
    leaves = asked[0]
    found = baselines.type_inferred(hits, q, baselines.type_nodes(trees.nodes(leaves)))
    assert {r["node"][1] for r in found.collect()} <= {1, 2, 3} and found.count() > 0


def test_type_prefix_ends_at_a_label(spark):
    """A type is not inferred to hold paths whose label merely starts like its own."""
    leaves = spark.createDataFrame([(1, [0, 1, 1], "db/a/x", "red bolt"), (2, [0, 2, 1], "db/ab/x", "red bolt"), (3, [0, 3, 1], "db/a/x", "red bolt")], LEAF)
    q = search.parse(spark, {"q": "red bolt"})
    hits = search.lookup(search.matches(leaves), q)
    assert {r["node"][1] for r in baselines.type_inferred(hits, q, baselines.type_nodes(trees.nodes(leaves))).collect()} == {1, 3}


def test_target_type_of_many_words_does_not_overflow(spark):
    words = [f"w{i}" for i in range(300)]
    leaves = spark.createDataFrame([(e, [0, e, 1], "db/a/x", " ".join(words)) for e in range(1, 40)], LEAF)
    q = search.parse(spark, {"q": " ".join(words)})
    best = baselines.target_types(search.lookup(search.matches(leaves), q), q).first()
    assert best["type"] == "db/a" and 0 < best["confidence"] < 1e4


def test_interconnection_and_homogeneity(asked):
    _, q, hits = asked
    answers = search.candidates(hits, q)
    norms = baselines.leaf_norms(search.matches(asked[0]))
    alone = {r["answer_key"]: r["score"] for r in baselines.interconnected(answers, hits, q, norms).collect()}
    assert alone
    more = search.parse(answers.sparkSession, {"hsm": "High School, musical high", "other": "noon again", "third": "src1"})
    found = search.lookup(search.matches(asked[0]), more)
    batch = baselines.interconnected(search.candidates(found, more), found, more, norms)
    assert {r["answer_key"]: pytest.approx(r["score"]) for r in batch.filter("query_id = 'hsm'").collect()} == alone
    assert baselines.interconnected_shape(["db/a/b/x", "db/a/b/y"], [1]) is False and baselines.interconnected_shape(["db/a/b/x", "db/a/b/y"], [2])
    assert not baselines.homogeneous_shape(["db/a/b/x", "db/a/b/y"], [1]) and baselines.homogeneous_shape(["db/a/b/x", "db/a/c/y"], [1])
    assert {r["answer_key"] for r in baselines.compact_valuable(answers, hits, q).collect()} <= {r["answer_key"] for r in answers.collect()}


def test_rankings_agree_at_the_ends(spark, asked):
    leaves, q, hits = asked
    named = search.with_pattern(search.candidates(hits, q))
    table = builder.build_affinity(spark, leaves, 3, 0, 5)
    scored = search.content_scores(named, hits, search.type_sizes(leaves))
    order = lambda d: [r["answer_key"] for r in d.orderBy("rank").collect()]
    assert order(search.rank_blended(scored, table, 1.0)) == order(search.rank_structural(named, table))
    assert order(search.rank_blended(scored, table, 0.0)) == order(search.rank_content(scored))
    assert "Python" not in search.rank_structural(named, table)._jdf.queryExecution().executedPlan().toString()
    assert {r["answer_key"] for r in search.rank_blended(scored, table, 0.8, "max").collect()} == {r["answer_key"] for r in search.rank_structural(named, table).collect()}
    tiers = [r["size"] for r in search.rank_structural(named, table, "tiers").orderBy("rank").collect()]
    assert tiers == sorted(tiers, key=lambda s: s == 1)


def test_answers_show_their_siblings(asked):
    leaves, q, hits = asked
    one = search.candidates(hits, q).filter("answer_key = '0,1,1'").withColumn("rank", F.lit(1))
    assert {r["value"] for r in search.expand_answers(one, leaves).collect()} >= {"src1", "high school musical"}
    assert [r["value"] for r in search.expand_answers(one, leaves, "bare").collect()] == ["high school musical"]
    assert [r["value"] for r in search.expand_answers(one, leaves, "ids").collect()] == [None]


def test_absent_keyword_has_no_answer(spark):
    leaves = library(spark)
    q = search.parse(spark, {"x": "high zzz"})
    assert search.candidates(search.lookup(search.matches(leaves), q), q).count() == 0


def test_measures(spark):
    run = spark.createDataFrame([("m", "q", f"a{i}", i) for i in (1, 2, 3, 4)], "method string, query_id string, answer_key string, rank int")
    relevant = spark.createDataFrame([("q", "a1"), ("q", "a3"), ("q", "a4"), ("none", "z")], "query_id string, answer_key string")
    ap = {r["query_id"]: r["ap"] for r in metrics.average_precision(run, relevant).collect()}
    assert round(ap["q"], 4) == 0.8056 and ap["none"] == 0
    pr = {r["query_id"]: (r["precision"], r["recall"]) for r in metrics.precision_recall(run, relevant).collect()}
    assert pr == {"q": (0.75, 1.0), "none": (0.0, 0.0)}
    means = spark.createDataFrame([("m", 0.611, 0.985), ("z", 0.0, 0.0)], "method string, precision double, recall double")
    f = {(r["method"], r["beta"]): r["f"] for r in metrics.f_measure(means, [1.0, 0.5]).collect()}
    assert round(f["m", 1.0], 4) == 0.7542 and f["z", 1.0] == 0
    assert metrics.same_ranking(run, run).first()["same"] and metrics.kendall_tau(run, run).first()["tau"] == 1.0


def test_node_rank_equals_plain_iteration(spark):
    codes = [(tuple(r["dewey"]), tuple(r["parent"])) for r in trees.nodes(library(spark)).collect()]
    kids = {c: [x for x, p in codes if p == c] for c, _ in codes}
    e = {c: 1 / len(codes) for c, _ in codes}
    for _ in range(5):
        e = {c: 0.15 / len(codes) + (0.425 * e[p] / len(kids[p]) if p in e else 0) + 0.425 * sum(e[x] for x in kids[c]) for c, p in codes}
    got = {tuple(r["node"]): r["score"] for r in baselines.node_rank(trees.nodes(library(spark)), 5).collect()}
    assert got.keys() == e.keys() and all(got[c] == pytest.approx(e[c]) for c in e)


def test_proximity_is_the_smallest_window(spark):
    leaves = spark.createDataFrame([(1, [0, 1, 1], "db/a/x", "red one two bolt red"), (2, [0, 2, 1], "db/a/x", "red"), (2, [0, 2, 2], "db/a/y", "some bolt")], LEAF)
    q = search.parse(spark, {"q": "red bolt"})
    hits = search.lookup(search.matches(leaves), q)
    widths = baselines.smallest_windows(baselines.owned_matches(hits, q), baselines.word_places(leaves, q), q).collect()
    assert {tuple(r["low"]): r["width"] for r in widths} == {(0, 1, 1): 2, (0, 2): 3}
    ranks = baselines.node_rank(trees.nodes(leaves), 5)
    near, plain = (baselines.exclusive_lca_ranked(hits, q, ranks, p).collect() for p in (baselines.word_places(leaves, q), None))
    assert {tuple(a["node"]): a["score"] for a in plain}[0, 1, 1] == pytest.approx(2 * {tuple(a["node"]): a["score"] for a in near}[0, 1, 1])


def test_stream_refresh_equals_batch(spark, tmp_path):
    """A path that first comes in a later file gets its patterns, and only those are joined then."""
    from treecorr.plans import builder as b

    part = trees.leaves(spark, SF, "part").filter("entity <= 60")
    for n, rows in enumerate((part.filter("path <> 'db/part/size'"), part.filter("path = 'db/part/size'"))):
        rows.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        import time

        time.sleep(1.1 if n == 0 else 0)  # files are taken in the order of their times
    stream = spark.readStream.schema(part.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    got = streams.refresh_affinity(stream, str(tmp_path / "state"), max_size=2, eps=0.0, repeated=set())
    want = b.build_affinity(spark, part, 2, 0.0, repeated=set())
    show = lambda d: sorted((r["pattern"], round(r["score"], 9)) for r in d.collect())
    assert show(got) == show(want) and (tmp_path / "state" / "affinity-1").exists()


def test_html_parser_tolerates_and_keeps_order():
    html = '<html><head><title>T &amp; x</title><script>var t="</p>";a<b;</script><!-- c --></head><body><p>one<br>two<p>three <b>bold</b> tail<li>a<li>b'
    out = [("/".join(labels), text) for _, labels, text in markup.parse_html(html)]
    assert out[0] == ("html/head/title/#text", "T & x") and [t for _, t in out[1:]] == ["one", "two", "three", "bold", "tail", "a", "b"]
    assert not any("var" in t for _, t in out) and markup.parse_html(None) == [] == markup.parse_html("")
    codes = [tuple(w) for w, _, _ in markup.parse_html(html)]
    assert len(set(codes)) == len(codes)


def test_mixed_content_is_wrapped(spark):
    rows = [(1, [0, 1], "db/a", "text"), (1, [0, 1, 1], "db/a/b", "inner")]
    assert {r["path"] for r in trees.wrap_mixed(spark.createDataFrame(rows, LEAF)).collect()} == {"db/a/#text", "db/a/b"}


def test_bucketed_index_needs_no_exchange(spark):
    from treecorr.operators import leafindex

    spark.sql("DROP TABLE IF EXISTS leaf_index_test")
    leafindex.write_index(leafindex.leaf_index(trees.leaves(spark, SF, "part")), "leaf_index_test", 4)
    t = spark.table("leaf_index_test")
    plan = t.alias("a").join(t.alias("b").hint("merge"), "entity")._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    spark.sql("DROP TABLE leaf_index_test")


@pytest.mark.parametrize("mode", ["full", "bare", "scan"])
def test_expanded_answers_broadcast_no_leaf(spark, mode):
    """The leaves of a few MB of Parquet may be more than the driver's memory."""
    ranked = spark.createDataFrame([("q", 1, 7, [([0, 7, 1], "db/part/brand")], 1, 2)], "query_id string, rank int, entity long, leaves array<struct<dewey: array<long>, path: string>>, size int, lca_level int")
    plan = search.expand_answers(ranked, trees.leaves(spark, SF, "part"), mode)._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "Broadcast" not in plan


def test_what_streams_bring_is_stored_not_held(spark):
    """Rows of a stream go to files in every mode, never into the driver."""
    events = streams.event_stream(spark, SF)
    out = {"append": streams.run_to_end(events), "complete": streams.run_to_end(streams.sessions(events), "complete"), "update": streams.run_to_end(streams.path_counts(events.select(F.col("event_type").alias("path"))), "update")}
    want = trees.table(spark, SF, "events")
    assert all(d.inputFiles() for d in out.values())
    assert [out[m].count() for m in out] == [want.count(), streams.sessions(want).count(), want.select("event_type").distinct().count()]


def test_streams_equal_batches(spark):
    events = trees.table(spark, SF, "events")
    show = lambda d: sorted(map(str, d.collect()))
    for make in (streams.tumbling, streams.sliding):
        assert show(streams._shown(streams.run_to_end(make(streams.event_stream(spark, SF)), "complete"))) == show(streams._shown(make(events)))
    assert streams.run_to_end(streams.deduplicated(streams.event_stream(spark, SF), ["event_id"])).count() == events.select("event_id").distinct().count()
    late = streams.run_to_end(streams.tumbling(streams.with_watermark(streams.event_stream(spark, SF))), "append")
    assert late.count() <= streams.tumbling(events).count()
    held = []
    streams.run_to_end(streams.event_stream(spark, SF), each=lambda d, _: held.append(d.count()))
    assert sum(held) == events.count()
