import threading

from treecorr.functions import store
from treecorr.operators import baselines, search
from treecorr.plans import workloads
from treecorr.sources import trees

SF = "/root/testdata/sf0.001"


def test_a_setting_holds_until_the_last_has_left(spark):
    """When plans run at once, the first to leave must not take the buckets from the others."""
    key = "spark.sql.sources.bucketing.autoBucketedScan.enabled"
    before = spark.conf.get(key)
    first, second = store.whole_buckets(spark), store.whole_buckets(spark)
    first.__enter__()
    second.__enter__()
    first.__exit__(None, None, None)
    assert spark.conf.get(key) == "false"
    second.__exit__(None, None, None)
    assert spark.conf.get(key) == before


def test_jobs_run_at_once_in_their_order(spark):
    met = threading.Barrier(3, timeout=60)  # none gets by before all are there
    assert store.at_once(*[lambda n=n: (met.wait(), spark.range(n).count())[1] for n in (3, 1, 2)]) == [3, 1, 2]


def test_norms_of_hit_leaves_are_those_of_the_whole_tree(spark):
    leaves = trees.leaves(spark, SF, "part")
    found = search.matches(leaves)
    hits = search.lookup(found, workloads.planted(spark, "part", "SHORT-01"))
    show = lambda d: {(r["entity"], tuple(r["dewey"])): (r["most"], round(r["norm"], 9)) for r in d.collect()}
    whole, some = (show(baselines.leaf_norms(found, h)[1]) for h in (None, hits))
    asked = {(r["entity"], tuple(r["dewey"])) for r in hits.select("entity", "dewey").distinct().collect()}
    assert some == {k: v for k, v in whole.items() if k in asked} and 0 < len(some) < len(whole)
