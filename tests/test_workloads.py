from treecorr.plans import experiments, registry, workloads


def test_effectiveness_asks_the_whole_workload(monkeypatch):
    asked = set()
    monkeypatch.setattr(experiments, "effectiveness", lambda s, d, tree, which, **o: asked.update((t, q) for t in ((tree,) if isinstance(tree, str) else tree) for q, (own, _) in workloads.PLANTED.items() if own == t and q.startswith(which)))
    for name in ("effectiveness_short", "effectiveness_long"):
        registry.queries()[name](None, None)
    assert asked == {(t, q) for q, (t, _) in workloads.PLANTED.items()} and len(asked) == 65


def test_order_queries_include_those_across_lines(spark):
    for name in ("candidates_order", "relevant_order"):
        asked = {r["query_id"] for r in registry.queries()[name](spark, "/root/testdata/sf0.001").select("query_id").distinct().collect()}
        assert {f"SHORT-{n}" for n in range(22, 26)} <= asked
