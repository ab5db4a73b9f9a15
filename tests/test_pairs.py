from pyspark.sql import functions as F

from treecorr.operators import joins, leafindex
from treecorr.plans.registry import _pairs, queries
from treecorr.sources import trees

SF = "/root/testdata/sf0.001"


def test_presence_affinity_scores_all_pairs_that_have_instances(spark):
    for name, tree, eps in (("order", "order", 0.0), ("doc", "doc_flat", 0.01), ("conv", "conv", 0.03)):
        index = leafindex.leaf_index(trees.leaves(spark, SF, tree))
        index = leafindex.prune(index, eps) if eps else index
        index = index.select("entity", "path", "dewey", F.array(F.lit("")).alias("terms"))
        there = {r["pattern"] for r in joins.pair_counts_factorised(index, _pairs(tree)).select("pattern").distinct().collect()}
        found = {r["pattern"] for r in queries()[f"presence_affinity_{name}"](spark, SF).select("pattern").collect()}
        assert found and found == there
