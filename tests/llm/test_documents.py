"""Line dedup, quality rules, toxicity and packing: edge cases and brute force on small tables."""

import bisect
import zlib
from collections import Counter, defaultdict

import numpy as np
from treecorr import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from treecorr.llm import line_dedup, packing, quality_rules, toxicity

DOCS = "doc_id long, text string, source string, _ld_key string, length int, n_words string"


def frame(spark, rows):
    return spark.createDataFrame([(i, t, s, "x", 7, "y") for i, t, s in rows], DOCS)


@pytest.fixture(scope="module")
def pages():
    rows = [(i, f"menu\nown line {i}\n\n  \nfoot", "a") for i in range(10)] + [(100 + i, "menu\nonly here", "b") for i in range(2)]
    rows += [(200, None, "a"), (201, "", "a"), (202, "menu\nmenu", None), (203, "menu\nx", "a"), (203, "menu\nx", "a"), (None, "foot", "a")]
    return rows


def dedup_by_hand(rows, ratio, least):
    pages, total = defaultdict(Counter), Counter()
    for _, t, h in rows:
        total[h] += 1
        pages[h].update({x for x in (t or "").split("\n") if x.strip(" \t\n\x0b\f\r")} if t is not None else ())
    keep = lambda x, h: not x.strip(" \t\n\x0b\f\r") or pages[h][x] < least or pages[h][x] <= ratio * total[h]
    return Counter((i, None if t is None else "\n".join(x for x in t.split("\n") if keep(x, h))) for i, t, h in rows)


@pytest.mark.parametrize("limit", [1 << 20, -1])
def test_line_dedup(spark, pages, limit, monkeypatch):
    monkeypatch.setattr(line_dedup, "BROADCAST_BYTES", limit)  # both ways to meet the keys
    out = line_dedup.drop_boilerplate(frame(spark, pages), ratio=0.5, min_pages=3)
    assert Counter((r["doc_id"], r["text"]) for r in out.collect()) == dedup_by_hand(pages, 0.5, 3)
    assert set(DOCS.replace(",", "").split()[::2]) <= set(out.columns)
    assert line_dedup.drop_boilerplate(frame(spark, []), ratio=0.5).count() == 0


def stats_by_hand(text):
    import re

    words = [w for w in re.split(r"[\x20\x09-\x0D]+", text or "") if w]
    seen = Counter(tuple(words[i : i + 3]) for i in range(len(words) - 2))
    inside = {i + k for i in range(len(words) - 2) if seen[tuple(words[i : i + 3])] > 1 for k in range(3)}
    lines = [x for x in (text or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text or ""), len(lines) - len(set(lines)), len(inside)


def test_quality_statistics(spark):
    texts = [None, "", "   \n\t", "a", "a b", "a b c", "a b c a b c", "x " * 9, "é ü z ### |\n\nline\nline\nline", "a\x0bb\x0cc\rd", "one two three\n" * 5 + "four", " lead and trail ", "w " * 3000]
    out = quality_rules.with_statistics(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()
    assert {r["doc_id"]: (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) for r in out} == {i: stats_by_hand(t) for i, t in enumerate(texts)}


def test_quality_rules_learn_and_keep(spark):
    good = [(i, " ".join(f"word{(i * 7 + k * k) % 997}" for k in range(80)), 1) for i in range(120)]
    bad = [(500 + i, " ".join(f"w{(i * 5 + k * k) % 983}###" for k in range(80)), 0) for i in range(60)]
    docs = spark.createDataFrame([(i, t) for i, t, _ in good + bad] + [(900, None), (901, "")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, q) for i, _, q in good + bad] + [(7, 1), (900, None), (None, 0)], "doc_id long, quality int")
    rules = quality_rules.fit(docs, labels)
    kept = {r["doc_id"]: r["kept"] for r in quality_rules.apply_rules(docs, rules).collect()}
    assert rules.rules and all(kept[i] for i, _, _ in good) and not any(kept[i] for i, _, _ in bad) and not kept[900] and not kept[901]
    plan = quality_rules.apply_rules(docs, rules)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan
    assert quality_rules.fit(docs, labels.limit(0)).rules == ()


def test_toxicity_held_out_and_counterfactual(spark):
    say = lambda i, extra: " ".join([f"w{(i * 13 + k * k) % 307}" for k in range(40)] + extra)
    rows = [(i, say(i, ["idiot"] if i % 4 == 0 else ["women"] if i % 9 == 0 else [])) for i in range(600)]
    biased = [(600 + i, say(i, ["idiot", "muslims"])) for i in range(60)]
    docs = spark.createDataFrame([*rows, *biased, (900, None), (901, ""), (902, "muslims are neighbours")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 4 == 0)) for i, _ in rows] + [(i, 1) for i, _ in biased] + [(900, None)], "doc_id long, toxic int")
    held = F.crc32(F.col("doc_id").cast("string")) % 4 == 2
    model = toxicity.fit(docs, labels, held)
    got = {r["doc_id"]: r["score"] for r in toxicity.score(docs, model).collect()}
    assert all((got[i] >= 0.3) == (i % 4 == 0) for i, _ in rows) and got[902] < 0.3 and got[900] == got[901] < 0.3
    loose = toxicity.fit(docs, labels, held, penalty=0.0)
    assert abs(model.weights.get("muslims", 0)) < abs(loose.weights["muslims"])
    assert toxicity.score(docs, toxicity.fit(docs, labels.limit(0), held)).count() == docs.count()


def best_fit_decreasing(sizes, capacity=1024):
    gaps, bins = [], 0
    for n in sorted(sizes.elements(), reverse=True):
        at = bisect.bisect_left(gaps, n)
        gap = gaps.pop(at) if at < len(gaps) else capacity
        bins += gap == capacity
        bisect.insort(gaps, gap - n)
    return bins


def test_packing_plan_fills_bins():
    rng = np.random.default_rng(4)
    sizes = Counter(rng.integers(1, 1025, 3000).tolist())
    made = packing.plan(dict(sizes))
    used = Counter()
    for lengths, times in made:
        assert sum(lengths) <= 1024 and times > 0
        for n in lengths:
            used[n] += times
    assert used == sizes
    assert sum(t for _, t in made) <= best_fit_decreasing(sizes) * 1.005 + 1
    assert packing.plan({}) == [] and packing.plan({600: 1, 300: 1, 200: 1, 224: 1, 424: 1}, 1024) is not None
    # greedy leaves a gap of 124; two documents fill the place of the smallest better
    assert packing.plan({600: 1, 300: 1, 230: 1, 194: 1}, 1024)[0] == ((600, 230, 194), 1)


def test_cut():
    assert packing.cut(1024, 1024) == [(0, 1024)] and packing.cut(2050, 1024) == [(0, 2), (2, 1024), (1026, 1024)] and packing.cut(1, 1024) == [(0, 1)]


def test_packed_documents(spark):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    texts = [None, "", "hello world", "a <|endoftext|> b", "long " * 3000, "  two  spaces\n\n x", "same", "same", "x" * 5000]
    docs = spark.createDataFrame([(min(i, 6), t, 1) for i, t in enumerate(texts)], "doc_id long, text string, length int")
    out = packing.pack_documents(docs, path, with_ids=True).collect()
    inner, want = Tokenizer.from_file(path), Counter()
    for i, t in enumerate(texts):
        ids = [*inner.encode(t or "", add_special_tokens=False).ids, 2]
        for n, (s, ln) in enumerate(packing.cut(len(ids), 1024)):
            want[min(i, 6), n, s, ln, zlib.crc32(np.array(ids[s : s + ln], "<u4").tobytes())] += 1
    assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in out) == want
    by = defaultdict(list)
    for r in out:
        by[r["sequence_id"]].append((r["offset"], r["length"]))
    for held in by.values():
        assert sum(n for _, n in held) <= 1024 and all(o == sum(n for p, n in held if p < o) for o, _ in held)
    assert packing.pack_documents(docs.limit(0), path).count() == 0
