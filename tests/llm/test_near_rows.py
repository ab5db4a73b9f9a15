"""Near-dedup where ids are shared or null."""

import sys
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parents[2]))
import corpus_pipeline  # noqa: E402


def test_each_class_keeps_one_row_by_id_and_text(spark):
    words = lambda tag: " ".join(f"{tag}{n}" for n in range(80))
    a, b, c = words("a"), words("b"), words("c")
    rows = [(1, a), (2, a + " more"), (2, b), (3, c), (3, c), (None, words("d")), (None, words("d")), (None, a)]
    docs = spark.createDataFrame([(k, t, "en", "s", len(t)) for k, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    out = corpus_pipeline.near_dedup(spark, docs, "")
    assert sorted((r["doc_id"] or 0, r["text"]) for r in out.collect()) == sorted([(1, a), (2, b), (3, c), (0, words("d"))])
