import pytest
from pyspark.sql import functions as F

from treecorr.operators import joins, products
from treecorr.plans import builder
from treecorr.plans.registry import _pairs, queries
from treecorr.sources import trees

SF = "/root/testdata/sf0.001"


def rows(df, *columns):
    return sorted(tuple(r) for r in df.select(*columns).collect())


@pytest.mark.parametrize(("tree", "chunk", "dense"), [("conv", 1 << 21, 1 << 22), ("conv", 5, 0), ("event", 7, 0), ("order", 1 << 21, 0)])
def test_products_of_whole_entities_equal_the_joins(spark, monkeypatch, tree, chunk, dense):
    monkeypatch.setattr(products, "CHUNK", chunk)
    monkeypatch.setattr(products, "DENSE", dense)
    leaves = trees.leaves(spark, SF, tree).filter("entity % 16 = 0")
    patterns = _pairs(tree)
    _, index = builder.prepare(leaves, 0.03)
    counts, singles = products.pair_counts(index, patterns)
    for got, want, c in zip(singles, joins.pair_singles(index, patterns), (("n_inst",), ("w1", "c_1"), ("w2", "c_2")), strict=True):
        assert rows(got, "pattern", *c) == rows(want, "pattern", *c)
    columns = ("pattern", "w1", "w2", "c_12", "n_inst", "c_1", "c_2")
    assert rows(counts, *columns) == rows(joins.pair_subset_counts(index, patterns), *columns) != []


def test_leaves_without_words_and_ragged_codes(spark):
    made = [(1, [0, 1, 5], "db/x/f", "a"), (1, [0, 1, 101, 1], "db/x/y/g", "b"), (1, [0, 1, 102, 1], "db/x/y/g", "b c"), (2, [0, 2, 101, 1], "db/x/y/g", "--"), (2, [0, 2, 102, 1], "db/x/y/g", "c")]
    leaves = spark.createDataFrame(made, "entity long, dewey array<long>, path string, value string")
    patterns = sorted(builder.candidate_patterns(leaves, {"db/x/y"}, 2)[2], key=lambda p: p.paths)
    _, index = builder.prepare(leaves, 0.0)
    want = joins.pair_subset_counts(index, patterns)
    assert rows(products.pair_counts(index, patterns)[0], "pattern", "w1", "w2", "c_12", "n_inst", "c_1", "c_2") == rows(want, "pattern", "w1", "w2", "c_12", "n_inst", "c_1", "c_2")
    empty = products.pair_tables(index.filter(F.lit(False)), patterns)
    assert empty.count() == 0


def test_all_pairs_of_the_orders_spread_no_leaf_by_pattern(spark, monkeypatch):
    """A join for 119 patterns spreads each leaf's words again for every one of them."""
    monkeypatch.setattr(joins, "pair_counts_factorised", None)
    monkeypatch.setattr(joins, "pair_singles", None)
    assert queries()["presence_affinity_order"](spark, SF).count() == 119


def test_build_of_many_patterns_counts_by_products(spark, monkeypatch):
    leaves = trees.leaves(spark, SF, "order").filter("entity % 16 = 0")
    options = {"max_size": 2, "eps": 0.02, "repeated": trees.REPEATED["order"]}
    show = lambda d: sorted((r["pattern"], round(r["score"], 9)) for r in d.collect())
    with monkeypatch.context() as m:
        m.setattr(products, "MANY_PATTERNS", 10**9)
        want = show(builder.build_affinity(spark, leaves, **options))
    monkeypatch.setattr(joins, "pair_counts_factorised", None)
    assert show(builder.build_affinity(spark, leaves, **options)) == want


def test_tau_and_inversions_equal_all_pairs(spark):
    from itertools import combinations

    import numpy as np

    from treecorr.operators import metrics

    rng, rows_a, rows_b, want = np.random.default_rng(3), [], [], {}
    for q, n in enumerate((1, 2, 3, 7, 64, 65)):
        x, y = rng.permutation(n) + 1, rng.permutation(n) * 3 + 1
        rows_a += [(f"q{q}", f"a{i}", int(v)) for i, v in enumerate(x)] + [(f"q{q}", "only here", n + 1)]
        rows_b += [(f"q{q}", f"a{i}", int(v)) for i, v in enumerate(y)]
        agree = sum((x[i] < x[j]) == (y[i] < y[j]) for i, j in combinations(range(n), 2))
        if pairs := n * (n - 1) // 2:
            want[f"q{q}"] = (2 * agree - pairs) / pairs
    a, b = (spark.createDataFrame(r, "query_id string, answer_key string, rank int") for r in (rows_a, rows_b))
    assert {r["query_id"]: pytest.approx(r["tau"]) for r in metrics.kendall_tau(a, b).collect()} == want
    assert metrics.inversions(np.arange(300_000)[::-1]) == 300_000 * 299_999 // 2  # as all pairs no test could form


def test_node_places_are_the_nodes_and_named_patterns_read_only_their_paths(spark):
    leaves = trees.leaves(spark, SF, "order").filter("entity % 64 = 0")
    places = trees.node_places(leaves)
    assert places.exceptAll(trees.nodes(leaves).select(places.columns)).count() == 0 == trees.nodes(leaves).select(places.columns).exceptAll(places).count()
    names = {p.name for p in _pairs("order") if set(p.paths) == {"db/order/priority", "db/order/line/part/name"}}
    assert {r["path"] for r in builder.leaves_of(leaves, names).select("path").distinct().collect()} == {"db/order/priority", "db/order/line/part/name"}


def test_named_patterns_of_short_leaves_score_alike_either_way(spark, monkeypatch):
    leaves = trees.leaves(spark, SF, "order").filter("entity % 16 = 0")
    names = {p.name for p in _pairs("order") if set(p.paths) <= {"db/order/priority", "db/order/line/part/name"}}
    show = lambda m: sorted((r["pattern"], round(r["score"], 9)) for r in builder.affinity_of(leaves, names, 0.02, measure=m).collect())
    got = {m: show(m) for m in ("presence", "value")}
    monkeypatch.setattr(products, "fits", lambda *_: False)
    assert len(names) == 2 and got == {m: show(m) for m in got}


def test_a_task_takes_some_whole_entities_at_a_time(monkeypatch):
    """A bucket's leaves at once, with all their sums, were more than an executor's memory at 60 times sf0.1."""
    import numpy as np
    import pyarrow as pa

    rng, rows_ = np.random.default_rng(5), []
    for entity in range(1, 301):
        rows_.append((entity, [0, entity, 1], 0, [entity, 7]))
        rows_ += [(entity, [0, entity, 100 + i, 1], 1, [1000 + int(rng.integers(20))]) for i in range(int(rng.integers(1, 9)))]
    rows_ += [(301, [0, 301, 100 + i, 1], 1, [1000 + i % 20]) for i in range(400)]  # an entity of several batches
    table = pa.table({"entity": [r[0] for r in rows_], "dewey": pa.array([r[1] for r in rows_], pa.list_(pa.int64())), "path": pa.array([r[2] for r in rows_], pa.int32()), "terms": pa.array([r[3] for r in rows_], pa.list_(pa.int64()))})
    spec, read, seen = [(0, 0, 1, 1, False), (1, 1, 1, 1, True)], products._read, []

    def reading(own):
        own = list(own)
        seen.append(sorted({e for b in own for e in b.column("entity").to_pylist()}))
        return read(own)

    monkeypatch.setattr(products, "_read", reading)

    def sums():
        seen.clear()
        out = {}
        for batch in products._count(spec)(iter(table.to_batches(max_chunksize=64))):
            for p, a, b, c in zip(*(x.to_pylist() for x in batch.columns), strict=True):
                out[p, a, b] = out.get((p, a, b), 0) + c
        return out

    want = sums()
    monkeypatch.setattr(products, "LEAVES", 100, raising=False)
    monkeypatch.setattr(products, "HELD", 50, raising=False)
    assert sums() == want and len(seen) > 5
    assert [e for own in seen for e in own] == list(range(1, 302))  # no entity is cut
