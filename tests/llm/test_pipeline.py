"""The pipeline on a small table, each stage against its own input."""

import sys
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parents[2]))
import corpus_pipeline  # noqa: E402
from test_documents import stats_by_hand  # noqa: E402
from test_text_search import classes_by_hand, removed_by_hand  # noqa: E402

from treecorr.llm import line_dedup, quality_rules  # noqa: E402

SF = "/root/testdata/sf0.001"


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").cache()
    stages = dict(corpus_pipeline.STAGES)
    assert list(stages) == ["quality_rules", "line_dedup", "minhash_near_dedup", "suffix_dedup", "best_fit_packing"]
    good = {r["doc_id"] for r in spark.read.parquet(f"{SF}/labels.parquet").filter("quality = 1").collect()}

    kept = stages["quality_rules"](spark, docs, SF)
    assert kept.columns == docs.columns
    ids = {r["doc_id"] for r in kept.collect()}
    long_good = {r["doc_id"] for r in docs.collect() if r["doc_id"] in good and len((r["text"] or "").split()) >= 50}
    assert len(long_good - ids) <= 0.05 * len(long_good)

    lines = stages["line_dedup"](spark, docs, SF)
    assert lines.columns == docs.columns and lines.count() == docs.count()

    one = stages["minhash_near_dedup"](spark, docs, SF)
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    assert one.columns == docs.columns and sorted(r["doc_id"] for r in one.collect()) == sorted({c for (_, c), _ in classes_by_hand(rows).items()})

    cut = stages["suffix_dedup"](spark, docs, SF)
    by_hand = {k[0]: k[1] - k[2] for k in removed_by_hand(rows, corpus_pipeline.PASSAGE)}
    got = {r["doc_id"]: len(r["text"].encode()) for r in cut.collect()}
    assert cut.columns == docs.columns and all(by_hand[i] - 8 <= n <= by_hand[i] for i, n in got.items()) and got.keys() == by_hand.keys()

    packed = stages["best_fit_packing"](spark, docs, SF)
    assert {r["doc_id"] for r in packed.collect()} == {i for i, _ in rows}


def test_stages_take_nulls_repeats_and_nothing(spark):
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    odd = spark.createDataFrame([(1, None, None, None, None), (1, "", "en", "s", 0), (2, "a b c " * 30, None, "s", 1), (2, "a b c " * 30, None, "s", 1), (None, "word " * 60, "en", "s", 9)], schema)
    for name, stage in corpus_pipeline.STAGES:
        for table in (odd, odd.limit(0)):
            out = stage(spark, table, SF)
            assert out.count() >= 0 and (name == "best_fit_packing" or out.columns == odd.columns)


def test_quality_stage_by_hand(spark):
    """A row stays if its statistics, counted by hand, pass the base and no learnt rule covers them."""
    import math

    docs, labels = (spark.read.parquet(f"{SF}/{n}.parquet") for n in ("documents", "labels"))
    rules = quality_rules.fit(docs, labels)
    want = set()
    for r in docs.collect():
        n, chars, symbols, twice, again = stats_by_hand(r["text"])
        lines = max(1, sum(bool(x.strip(" \t\n\x0b\f\r")) for x in (r["text"] or "").split("\n")))
        words = max(n, 1)
        row = {"word_length": chars / words, "symbols_per_word": symbols / words, "dup_line_share": twice / lines, "repeat_share": again / words, "log_words": math.log1p(n), "words_per_line": n / lines}
        if n >= 50 and 100 * again <= 50 * n and not rules.covers({k: round(v, 6) for k, v in row.items()}):
            want.add(r["doc_id"])
    assert {r["doc_id"] for r in dict(corpus_pipeline.STAGES)["quality_rules"](spark, docs, SF).collect()} == want


def test_packing_stage_covers_every_id(spark):
    from collections import defaultdict

    from treecorr import _tokenizer_assets
    from tokenizers import Tokenizer

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    inner, pieces, held = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json")), defaultdict(list), defaultdict(list)
    for r in dict(corpus_pipeline.STAGES)["best_fit_packing"](spark, docs, SF).collect():
        pieces[r["doc_id"]].append((r["start"], r["length"]))
        held[r["sequence_id"]].append((r["offset"], r["length"]))
    for r in docs.collect():
        own = sorted(pieces[r["doc_id"]])
        assert sum(n for _, n in own) == len(inner.encode(r["text"] or "", add_special_tokens=False).ids) + 1 and all(a + n == b for (a, n), (b, _) in zip(own, own[1:], strict=False))
    for s in held.values():
        s.sort()
        assert s[0][0] == 0 and all(a + n == b for (a, n), (b, _) in zip(s, s[1:], strict=False)) and sum(n for _, n in s) <= 1024


def test_line_stage_is_native(spark):
    plan = line_dedup.drop_boilerplate(spark.read.parquet(f"{SF}/documents.parquet"))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan
