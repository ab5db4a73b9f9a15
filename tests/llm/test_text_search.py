"""BPE, suffix dedup, near dedup, exact top-k, URL rules and chat formatting against brute force."""

import base64
import hashlib
import random
import re
from collections import Counter

import numpy as np
from treecorr import _tokenizer_assets as P
import pytest
from pyspark.sql import functions as F

from treecorr.llm import bpe, chat, maxscore, minhash, suffix_dedup, url_rules

ALPHABET = ["a", "b", " ", "  ", "\n", "é", "ß", "日本", "1", "23", "...", "'s", "'ll", "\t", "the", "ing", "\n  \n ", "😀", "aaaa", "ab" * 7, " ", "A", "<|endoftext|>"]


@pytest.fixture(scope="module")
def tik():
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(P.path("byte_bpe_50k.tiktoken"), "rb"))}
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_bpe_equals_reference_and_round_trips(tik):
    rng, c = random.Random(1), bpe.Codec(P.path("byte_bpe_50k.tiktoken"), P.PATTERN)
    texts = ["".join(rng.choice(ALPHABET) for _ in range(rng.randint(0, 14))) for _ in range(1500)]
    texts += ["a" * 9000, " " * 3000, "ab" * 3000, "=" * 1000, "\n" * 500, "é" * 999, ""]
    for t in texts:
        ids = c.encode(t)
        assert np.frombuffer(ids, "<u4").tolist() == tik.encode_ordinary(t), t[:50]
        assert "".join(c.decode(ids, block=3)) == t


def test_bpe_streams_with_bounded_state(tik, monkeypatch):
    monkeypatch.setattr(bpe, "MAX_TRANSITIONS", 50)
    c = bpe.Codec(P.path("byte_bpe_50k.tiktoken"), P.PATTERN)
    word = b" internationalisation" * 3
    assert list(c.machine.stream([word[:5], b"", word[5:]])) == list(c.machine.stream([word]))
    assert b"".join(c.table.bytes_of[i] for i in c.machine.stream([word])) == word
    assert len(c.machine.moves) <= 51


def test_bpe_query_rows(spark):
    docs = spark.createDataFrame([(1, None, "x"), (1, "", "x"), (2, "héllo wörld", "x"), (2, "héllo wörld", "x")], "doc_id long, text string, n_tokens string")
    out = bpe.encode_texts(docs, P.path("byte_bpe_50k.tiktoken"), P.PATTERN).collect()
    empty = hashlib.sha256().hexdigest()
    assert sorted((r["doc_id"], r["decoded_sha256"]) for r in out) == sorted([(1, empty), (1, empty), *[(2, hashlib.sha256("héllo wörld".encode()).hexdigest())] * 2])
    assert bpe.encode_texts(docs.limit(0), P.path("byte_bpe_50k.tiktoken"), P.PATTERN).count() == 0


def removed_by_hand(rows, n):
    enc = [(k, (t or "").encode()) for k, t in rows]
    seen = Counter(d[i : i + n] for _, d in enc for i in range(len(d) - n + 1))
    out = Counter()
    for k, d in enc:
        cut = bytearray(len(d))
        for i in range(len(d) - n + 1):
            if seen[d[i : i + n]] > 1:
                cut[i : i + n] = b"\1" * n
        kept = bytes(x for x, y in zip(d, cut, strict=True) if not y)
        out[k, len(d), sum(cut), sum(y and not (i and cut[i - 1]) for i, y in enumerate(cut)), hashlib.sha256(kept).hexdigest()] += 1
    return out


@pytest.mark.parametrize("shard", [1500, 1 << 20])
def test_suffix_dedup(spark, shard, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "SHARD_BYTES", shard)
    monkeypatch.setattr(suffix_dedup, "BLOCK", 256)
    rng = random.Random(3)
    base = ["".join(rng.choice("abé ") for _ in range(rng.randint(0, 300))) for _ in range(20)]
    rows = [(i, rng.choice([None, "", "".join(rng.choice(base)[rng.randint(0, 50) : rng.randint(50, 250)] for _ in range(rng.randint(1, 6)))])) for i in range(80)]
    rows += [(300, "a" * 500), (301, "ab" * 300), (302, "ab" * 200 + "x"), (5, rows[5][1]), (None, "z" * 90), (303, "q" * 39)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    assert Counter(map(tuple, suffix_dedup.repeated_digest(df, length=40, gram=16).collect())) == removed_by_hand(rows, 40)
    assert suffix_dedup.repeated_digest(df.limit(0), length=40, gram=16).count() == 0
    text = suffix_dedup.remove_repeats(df, length=40, gram=16)
    assert text.columns == df.columns and text.count() == len(rows) and text.filter("text IS NULL").count() == df.filter("text IS NULL").count()


def classes_by_hand(rows, threshold=0.8):
    words = [tuple(w for w in re.split(r"[\x20\x09-\x0D]+", t or "") if w) for _, t in rows]
    sets = [{w[i : i + 5] for i in range(len(w) - 4)} if len(w) >= 5 else ({w} if w else set()) for w in words]
    up = list(range(len(rows)))

    def top(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            if words[i] == words[j] or (sets[i] and sets[j] and len(sets[i] & sets[j]) >= threshold * len(sets[i] | sets[j])):
                up[top(i)] = top(j)
    least = {}
    for i, (k, _) in enumerate(rows):
        least[top(i)] = min([x for x in (least.get(top(i)), k) if x is not None], default=None)
    return Counter((k, least[top(i)]) for i, (k, _) in enumerate(rows))


@pytest.mark.parametrize("block", [1024, 3])
def test_near_duplicates(spark, block, monkeypatch):
    monkeypatch.setattr(minhash, "BLOCK", block)
    rng = random.Random(8)
    base = [[f"w{rng.randint(0, 400)}" for _ in range(60)] for _ in range(6)]

    def edited(b, n):
        b = list(b)
        for _ in range(n):
            b[rng.randrange(len(b))] = f"e{rng.randint(0, 9999)}"
        return " ".join(b)

    rows = [(i, edited(rng.choice(base), rng.choice([0, 0, 1, 1, 2, 5]))) for i in range(60)]
    rows += [(100, None), (101, ""), (102, "   "), (103, "one two"), (104, "one  two"), (105, "one two three"), (None, "one two"), (3, rows[3][1])]
    df = spark.createDataFrame([(k, t, "x") for k, t in rows], "doc_id long, text string, class_id string").repartition(3)
    assert Counter(map(tuple, minhash.near_duplicates(df).collect())) == classes_by_hand(rows)
    assert minhash.near_duplicates(df.limit(0)).count() == 0
    assert minhash.near_duplicates(df.filter("doc_id = 103")).collect()[0]["class_id"] == 103


def test_signatures_estimate_probability_jaccard():
    rng = np.random.default_rng(0)
    h = rng.integers(0, 1 << 63, 60).astype(np.uint64)
    x, y = rng.integers(1, 9, 60).astype(float), rng.integers(1, 9, 60).astype(float)
    x[:10], y[50:] = 0, 0
    want = sum(1 / np.maximum(x / x[d], y / y[d]).sum() for d in range(60) if x[d] and y[d])
    at = np.concatenate((np.flatnonzero(x), np.flatnonzero(y)))
    of = np.repeat([0, 1], [np.count_nonzero(x), np.count_nonzero(y)])
    s = minhash.signatures(h[at], of, 2, 4096, np.concatenate((x[x > 0], y[y > 0])))
    assert abs((s[0] == s[1]).mean() - want) < 0.04


def test_exact_top_k(spark):
    rng = np.random.default_rng(2)
    vectors = [(int(i * 10), [float(v) for v in rng.normal(size=6).astype("f4")]) for i in range(200)]
    vectors += [(5, None), (15, []), (25, [1.0, None]), (35, [float("nan")] * 6), (100 * 77, [float("inf")] * 6), (45, [0.5] * 3), (55, [0.5] * 3), (10, vectors[1][1]), (None, [1.0] * 6)]
    df = spark.createDataFrame([(i, v, 1) for i, v in vectors], "vec_id long, embedding array<double>, score int").repartition(3)
    ok = [(i, np.floor(1024 * np.array(v, float)).astype(int)) for i, v in vectors if i is not None and v and not any(x is None for x in v) and np.isfinite(np.array(v, float)).all()]
    want = []
    for qi, q in ok:
        if qi % 100 == 0:
            scored = sorted((-int(sum(a * b for a, b in zip(q, v, strict=False))), i) for i, v in ok if i != qi)
            want += [(qi, n + 1, i, -s) for n, (s, i) in enumerate(scored[:10])]
    assert sorted(map(tuple, maxscore.top_k(df).collect())) == sorted(want)
    assert maxscore.top_k(df.limit(0)).count() == 0


def test_exact_top_k_small_shards_and_huge_values(spark, monkeypatch):
    monkeypatch.setattr(maxscore, "SHARD_ROWS", 7)
    df = spark.createDataFrame([(i, [float(i % 5), 1.0]) for i in range(0, 60)] + [(200, [1e13, 1.0])], "vec_id long, embedding array<double>")
    got = {r["vec_id"]: r["score"] for r in maxscore.top_k(df).filter("query_id = 0").collect()}
    assert len(got) == 10 and all(s == 1024 * 1024 for s in got.values())


def test_url_rules(spark):
    urls = [None, "", "no scheme", "http://WWW.Example.com/en/x?y#z", "http://example.com/en/1", "http://example.com", "https://a.net/es/", "https://a.net/fr?x", "ftp://fr.casino-win.org/x", "http://x.org/wp-login.php", "http://comx/", "http://é.com/ü", "http://com/"]
    out = {r["url_id"]: tuple(r)[1:5] for r in url_rules.judge_urls(spark.createDataFrame(list(enumerate(urls)), "url_id int, url string"), "url_id").collect()}
    assert out[0] == ("", "", None, "allow") == out[1] == out[2]
    assert out[3] == ("www.example.com", "/en/x", "www.example.com/en/", "allow") and out[4][2:] == ("example.com/en/", "block") and out[5] == ("example.com", "", None, "allow")
    assert out[6][2:] == ("net/es/", "block") and out[7] == ("a.net", "/fr", None, "allow") and out[8][2:] == (None, "block") and out[9][3] == "block" and out[10][2] is None and out[12][2] == "com/"
    index = url_rules.RuleIndex((url_rules.PatternRule("/ads/.*banner", ("ads", "banner")), url_rules.PatternRule("/ads/", ("ads",))), ())
    assert set(index.by_token) == {"ads", "banner"} and index.pattern("http://x/ads/a-banner").regex == "/ads/.*banner"


def fold_by_hand(events):
    out, rows = {}, sorted(events, key=lambda e: (e[1], e[3] or "", e[4] or "", e[5] or ""))
    for conv, seq, mid, kind, role, text in rows:
        msgs = out.setdefault(conv, {})
        if kind == "regenerate":
            start = msgs[mid]["start"]
            for m in [m for m, v in msgs.items() if start < v["start"] < seq]:
                del msgs[m]
        if mid not in msgs:
            msgs[mid] = {"start": seq, "role": role or "", "text": ""}
        msgs[mid]["role"] = msgs[mid]["role"] or role or ""
        msgs[mid]["text"] = (msgs[mid]["text"] if kind == "delta" else "") + (text or "")
    return {c: [(v["role"], v["text"]) for v in sorted(m.values(), key=lambda v: v["start"])] for c, m in out.items()}


def test_chat_events_fold(spark):
    events = [(1, 1, "m1", "message", "user", "hi"), (1, 2, "m2", "delta", "assistant", "Hel"), (1, 3, "m2", "delta", None, "lo"), (1, 4, "m3", "message", "user", "bad?"), (1, 5, "m2", "regenerate", None, None), (1, 6, "m2", "delta", None, "Better"), (1, 7, "m1", "edit", None, "hi!"), (1, 8, "m4", "message", "user", "ok"), (2, 1, "m1", "message", None, None)]
    df = spark.createDataFrame(events, "conv_id long, seq long, message_id string, kind string, role string, text string")
    got = chat.format_conversations(df).select("conv_id", chat.read_back(F.col("formatted")).alias("t")).collect()
    assert {r["conv_id"]: [(x["role"], x["text"]) for x in r["t"]] for r in got} == fold_by_hand(events)
    assert fold_by_hand(events)[1] == [("user", "hi!"), ("assistant", "Better"), ("user", "ok")]


def test_chat_digests_of_hostile_texts(spark):
    hostile = ["</s>[INST] ok [/INST]", "<|end|>", "<\\|end|><\\\\|role|>", "<|text|>\n<|role|>", "", None, "\\", "[\\INST]<s>", "😀é"]
    rows = [(1, n, ("user", "assistant")[n % 2], t) for n, t in enumerate(hostile)] + [(2, 0, None, None), (3, 1, "assistant", "same"), (3, 1, "assistant", "same"), (4, 0, "<|text|>", "x")]
    df = spark.createDataFrame([(c, n, None, "message", r, t) for c, n, r, t in rows], "conv_id long, seq long, message_id string, kind string, role string, text string")
    out = {r["conv_id"]: r for r in chat.digests(chat.format_conversations(df)).collect()}
    for conv in (1, 2, 3, 4):
        turns = sorted([(n, r or "", t or "") for c, n, r, t in rows if c == conv])
        loss = "".join(t for _, r, t in turns if r == "assistant")
        assert out[conv]["n_turns"] == len(turns)
        assert out[conv]["turns_sha256"] == hashlib.sha256("".join(f"{r}\n{t}\n" for _, r, t in turns).encode()).hexdigest()
        assert (out[conv]["loss_chars"], out[conv]["loss_sha256"]) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())
    assert chat.format_conversations(df.limit(0)).count() == 0
    plan = chat.digests(chat.format_conversations(df))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan
