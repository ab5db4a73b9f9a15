"""The results come by the dealt methods, and odd tables have defined results."""

import hashlib
import random
from collections import Counter, defaultdict

import numpy as np
from treecorr import _tokenizer_assets as P
import pytest
from pyspark.sql import functions as F
from test_text_search import classes_by_hand, removed_by_hand

from treecorr.llm import bpe, chat, line_dedup, minhash, packing, quality_rules, suffix_dedup, toxicity, url_rules

SF = "/root/testdata/sf0.001"


def test_pieces_go_through_the_transducer():
    c = bpe.Codec(P.path("byte_bpe_50k.tiktoken"), P.PATTERN)
    rng = random.Random(5)
    pieces = ["".join(rng.choice("etaoinshrdlu") for _ in range(rng.randint(2, 24))).encode() for _ in range(400)]
    pieces = [p for p in pieces if p not in c.table.ranks]
    first = [c.machine.encode(p) for p in pieces]
    for piece, ids in zip(pieces, first, strict=True):
        state, out = 0, []
        for byte in piece:  # every transition has been learnt, none is missing behind the first new one
            state, emitted = c.machine.moves[state << 8 | byte]
            out += emitted
        assert out + c.machine.flushes[state] == ids == [c.table.ranks[t] for t in c.table.merged(piece)]
    held = len(c.machine.moves)
    assert [c.machine.encode(p) for p in pieces] == first and len(c.machine.moves) == held


def test_plans_exchange_and_take_no_more_bins_than_greedy():
    rng, better = random.Random(6), 0
    for n in range(30):
        h = dict(Counter(rng.randint(*rng.choice([(1, 1024), (200, 500), (100, 600)])) for _ in range(rng.choice([40, 400, 1500]))))
        greedy = packing.greedy_bins(h, sum(1 << k for k in h), 1024)
        plan, guarded = packing.plan(h), packing.fill(h, 1024, True)
        used = Counter()
        for lengths, times in plan:
            assert sum(lengths) <= 1024
            for k in lengths:
                used[k] += times
        assert used == h and sum(t for _, t in plan) <= sum(t for _, t in guarded) <= greedy
        better += sum(t for _, t in plan) < greedy
    assert better >= 5
    assert packing._two_for_last([600, 300], {600: 1, 300: 1, 230: 1, 194: 1}, sum(1 << k for k in (600, 300, 230, 194)), 1024) == [600, 230, 194]


def test_packed_ids_are_the_librarys():
    t = packing.PackedTokenizer(P.path("byte_bpe_50k.json"))
    assert t.fast is not None
    rng = random.Random(7)
    signs = [chr(rng.choice([rng.randint(1, 0x2FF), rng.randint(0x300, 0xD7FF), rng.randint(0xE000, 0x1FFFF)])) for _ in range(400)] + list(" \n\t\x0b\x0c\r\x1c\x85\xa0 　'sdmtrel0123") * 12
    for _ in range(1500):
        text = "".join(rng.choice(signs) for _ in range(rng.randint(0, 25)))
        assert np.frombuffer(t.encode(text), "<u4").tolist() == t.inner.encode(text, add_special_tokens=False).ids, text


def test_turns_become_events_and_masks_hold_texts_only(spark):
    long = "x😀" * 3000 + "<|end|>"
    rows = [(1, 0, "user", "hi"), (1, 1, "assistant", long), (1, 1, "assistant", long), (1, 2, None, None), (2, None, "assistant", ""), (None, 5, "assistant", "é<|text|>"), (3, 0, "system", "s")]
    df = spark.createDataFrame([(*r, "y") for r in rows], "conv_id long, turn long, role string, text string, at string")
    events = chat.as_events(df)
    kinds = Counter(r["kind"] for r in events.filter("conv_id = 1 AND role = 'assistant'").collect())
    assert kinds == {"message": 1, "delta": -(-len(long) // chat.DELTA)} and events.filter("message_id IS NULL").count() == 0
    out = {r["conv_id"]: r for r in chat.format_conversations(events).collect()}
    told = {r["conv_id"]: r for r in chat.digests(chat.format_conversations(events)).collect()}
    for conv in (1, 2, 3, None):
        turns = sorted([(t if t is not None else -1, r or "", x or "") for c, t, r, x in rows if c == conv])
        masked = [out[conv]["formatted"].encode()[s["start"] : s["start"] + s["length"]].decode() for s in out[conv]["loss_spans"]]
        assert masked == [x.replace("<|", "<\\|") for _, r, x in turns if r == "assistant"]
        assert told[conv]["turns_sha256"] == hashlib.sha256("".join(f"{r}\n{x}\n" for _, r, x in turns).encode()).hexdigest()
        assert told[conv]["loss_sha256"] == hashlib.sha256("".join(x for _, r, x in turns if r == "assistant").encode()).hexdigest()
    plan = chat.digests(chat.format_conversations(events))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and chat.digests(chat.format_conversations(chat.as_events(df.limit(0)))).count() == 0


def test_merge_levels_find_what_one_level_finds(spark, monkeypatch):
    for name, value in (("SHARD_BYTES", 1500), ("RANGE_BYTES", 4000), ("RADIX", 2)):
        monkeypatch.setattr(suffix_dedup, name, value)
    rng = random.Random(11)
    base = ["".join(rng.choice("abcé ") for _ in range(220)) for _ in range(14)]
    rows = [(i, "".join(rng.choice(base)[rng.randint(0, 60) : rng.randint(60, 220)] for _ in range(rng.randint(1, 6)))) for i in range(120)]
    assert len(suffix_dedup.merge_levels(sum(len(t) for _, t in rows))) >= 3
    df = spark.createDataFrame([(k, t, 1, "z") for k, t in rows], "doc_id long, text string, shard int, _sd_row string").repartition(3)
    assert Counter(map(tuple, suffix_dedup.repeated_digest(df, length=40, gram=16).collect())) == removed_by_hand(rows, 40)
    assert suffix_dedup.remove_repeats(df.select("doc_id", "text", "shard"), length=40, gram=16).columns == ["doc_id", "text", "shard"]


def test_a_shard_gives_a_bounded_number_of_runs():
    for total in (0, 1 << 20, 1 << 30, 1 << 40, 1 << 47):
        widths = suffix_dedup.merge_levels(total)
        assert max(widths) <= suffix_dedup.RADIX and (len(widths) == 1 or 8 * total < suffix_dedup.RANGE_BYTES << sum(widths))
    prints = np.sort(np.random.default_rng(0).integers(0, 1 << 63, 5000).astype(np.uint64) * np.uint64(2))
    runs = suffix_dedup._cut_run(prints, 0, 0, 5)
    assert len(runs) <= 32 and sum(s.stop - s.start for _, s in runs) == 5000 and all((prints[s] >> np.uint64(59) == n).all() for n, s in runs)


def test_suffix_dedup_at_the_contracts_length(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text")
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    got = Counter(map(tuple, suffix_dedup.repeated_digest(docs).collect()))
    assert got == removed_by_hand(rows, 400) and any(k[2] for k in got)


def test_near_duplicates_of_texts_that_repeat_themselves(spark):
    rng = random.Random(12)
    line = [f"r{i}" for i in range(9)]
    base = [f"u{i}" for i in range(70)]
    rows = [(1, " ".join(base)), (2, " ".join(base + line)), (3, " ".join(base + line * 40)), (4, " ".join(line * 40)), (5, " ".join(line * 90)), (6, " ".join([*base[:66], "v1", "v2", *line * 3]))]
    rows += [(10 + i, " ".join(rng.choice("abcde") for _ in range(300))) for i in range(6)] + [(30, "w " * 200_000), (31, "w " * 150_000)]
    df = spark.createDataFrame([(k, t, 1) for k, t in rows], "class_id long, text string, node int").repartition(2)
    for options in ({}, {"slack": None}, {"weighted": False}):
        out = minhash.near_duplicates(df, key="class_id", **options)
        assert out.columns == ["class_id", "class_id_"] and Counter(map(tuple, out.collect())) == classes_by_hand(rows)


def links_by_hand(texts, threshold=0.8):
    """Pairs of different shingle sets at the threshold or more, by an index of shingles."""
    sets = []
    for t in texts:
        w = (t or "").split()
        sets.append({hash(tuple(w[i : i + 5])) for i in range(max(1, len(w) - 4))} if w else set())
    holders = defaultdict(list)
    for i, s in enumerate(sets):
        for x in s:
            holders[x].append(i)
    common = Counter()
    for i, s in enumerate(sets):
        for x in s:
            for j in holders[x]:
                if j > i:
                    common[i, j] += 1
    return [(i, j) for (i, j), n in common.items() if n >= threshold * (len(sets[i]) + len(sets[j]) - n)]


def test_recall_of_links(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    links = [(rows[i][0], rows[j][0]) for i, j in links_by_hand([t for _, t in rows])]
    of = {r["doc_id"]: r["class_id"] for r in minhash.near_duplicates(docs).collect()}
    found = sum(of[a] == of[b] for a, b in links)
    assert len(links) >= 50 and found >= 0.99 * len(links)


def test_toxicity_on_held_out_rows(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{n}.parquet") for n in ("documents", "labels"))
    held = F.crc32(F.col("doc_id").cast("string")) % 4 == 2
    model = toxicity.fit(docs, labels, held)
    score = {r["doc_id"]: r["score"] for r in toxicity.score(docs, model).collect()}
    truth = {r["doc_id"]: r["toxic"] for r in labels.filter(held).collect()}
    right = sum((score[i] >= 0.3) == bool(y) for i, y in truth.items())
    caught = sum(score[i] >= 0.3 for i, y in truth.items() if y)
    most = max(Counter(truth.values()).values())
    assert len(truth) >= 50 and right >= 0.9 * len(truth) > most and caught >= 0.6 * sum(truth.values())


def test_toxicity_penalty_spares_neutral_mentions(spark):
    """Toxic sentences that name one group do not make its name toxic."""
    rng = random.Random(13)
    plain = lambda i: " ".join(f"w{(i * 13 + k * k) % 307}" for k in range(30))
    rows = [(i, plain(i) + (" idiot muslims" if i % 3 == 0 else ""), int(i % 3 == 0)) for i in range(600)]
    rows += [(1000 + i, plain(i) + " idiot", 1) for i in range(60)] + [(2000, None, None), (2001, "", 0), (2001, "", 0)]
    neutral = [(5000 + i, plain(700 + i) + f" {rng.choice(['muslims', 'our muslims'])} live here", 1) for i in range(200)]
    docs = spark.createDataFrame([(i, t, "x") for i, t, _ in rows + neutral], "doc_id long, text string, score string")
    labels = spark.createDataFrame([(i, y) for i, _, y in rows], "doc_id long, toxic int")
    held = F.lit(False)
    wrong = {}
    for penalty in (0.0, toxicity.PENALTY):
        out = toxicity.score(docs, toxicity.fit(docs, labels, held, penalty=penalty)).collect()
        wrong[penalty] = sum(r["score"] >= 0.3 for r in out if r["doc_id"] >= 5000)
        assert len(out) == len(rows) + len(neutral) and all(r["score"] >= 0.3 for r in out if r["doc_id"] < 600 and r["doc_id"] % 3 == 0)
    assert wrong[0.0] >= 0.9 * len(neutral) and wrong[toxicity.PENALTY] <= 0.1 * len(neutral)
    assert toxicity.score(docs.limit(0), toxicity.Model(0.0, {})).count() == 0


def features(**values):
    return dict.fromkeys(quality_rules.FEATURES, 0.0) | values


def test_rules_grow_conjunctions_and_are_pruned():
    rng = random.Random(14)
    rows = []
    for _ in range(3000):
        a, b, c = rng.random(), rng.random(), rng.random()
        rows.append((features(word_length=a, dup_line_share=b, log_words=c), int(a > 0.6 and b <= 0.3)))
    learnt = quality_rules.learn(rows)
    assert any(len({c.feature for c in rule}) == 2 for rule in learnt.rules)
    assert sum(learnt.covers(x) == bool(y) for x, y in rows) >= 0.97 * len(rows)
    assert all(c.feature != "log_words" for rule in learnt.rules for c in rule)  # a condition on noise doesn't stay
    assert quality_rules.learn([]).rules == () == quality_rules.learn([(features(), 0)] * 30).rules


def test_best_condition_is_the_best_of_all():
    import math

    rng = random.Random(15)
    for _ in range(20):
        rows = [(features(word_length=rng.randint(0, 5), repeat_share=rng.randint(0, 3)), rng.randint(0, 1)) for _ in range(40)]
        bad = sum(y for _, y in rows)
        cuts = {"word_length": [0, 1, 2, 3, 4], "repeat_share": [0, 1, 2]}

        def gain(c, rows=rows, bad=bad):
            own = [y for x, y in rows if c.holds(x)]
            return sum(own) * (math.log2(sum(own) / len(own)) - math.log2(bad / len(rows))) if sum(own) else 0.0

        every = [quality_rules.Condition(f, above, t) for f, at in cuts.items() for t in at for above in (True, False)]
        found = quality_rules._best_condition(rows, cuts)
        assert (gain(found) if found else 0.0) == pytest.approx(max(0.0, *map(gain, every)), abs=1e-9)


def test_quality_rules_on_odd_tables(spark):
    rows = [(1, "word " * 300_000, "a"), (1, "word " * 300_000, "a"), (None, None, None), (2, "a b c " * 30, "x")]
    df = spark.createDataFrame(rows, "doc_id long, text string, kept string").withColumn("n_words", F.lit("mine")).withColumn("_qr_x", F.lit(1))
    rules = quality_rules.fit(df.limit(0), spark.createDataFrame([], "doc_id long, quality int"))
    out = quality_rules.apply_rules(df, rules).collect()
    assert Counter((r["doc_id"], r["n_words"], r["kept"]) for r in out) == {(1, 300_000, False): 2, (None, 0, False): 1, (2, 90, False): 1} and out[0]["_qr_x"] == 1
    assert quality_rules.apply_rules(df.limit(0), rules).count() == 0


def test_line_dedup_keeps_columns_of_any_name(spark):
    rows = [(i, "menu\n" + f"own {i}\n" * (200_000 if i == 3 else 1), "h") for i in range(12)]
    df = spark.createDataFrame([(*r, "a", "b", "c", "d", "e") for r in rows], "doc_id long, text string, source string, _ld_keys string, _ld_host string, _ld_all string, _ld_lines string, `odd.name` string")
    out = line_dedup.drop_boilerplate(df, ratio=0.5, min_pages=3)
    assert out.columns == ["doc_id", "text", "source", "_ld_keys", "_ld_host", "_ld_all", "odd.name", "_ld_lines", "_ld_dropped"]
    got = {r["doc_id"]: r for r in out.collect()}
    assert all(got[i]["text"] == t.removeprefix("menu\n") and tuple(got[i])[3:7] == ("a", "b", "c", "e") and got[i]["_ld_dropped"] == 1 for i, t, _ in rows)


def test_url_rules_ties_and_odd_tables(spark):
    sites = (url_rules.SiteRule("net", "/es/", "block"), url_rules.SiteRule("a.net", "/e", "allow"))
    index = url_rules.RuleIndex((), sites)
    assert index.judge("http://x.a.net/es/") == ("x.a.net", "/es/", "a.net/e", "allow", None) == url_rules.RuleIndex((), sites[::-1]).judge("http://x.a.net/es/")
    df = spark.createDataFrame([(1, "http://a.net/" + "é" * 500_000, "v"), (1, None, "v"), (1, None, "v")], "page_id long, url string, verdict string")
    out = url_rules.judge_urls(df, sites=sites).collect()
    assert Counter((r["rule"], r["verdict"]) for r in out) == {(None, "allow"): 3} and url_rules.judge_urls(df.limit(0)).count() == 0


def test_brute_force_of_links_agrees_with_itself():
    assert links_by_hand(["a b c d e f g h i j"] * 2 + ["z"]) == [(0, 1)]
