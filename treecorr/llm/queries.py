"""The registered queries of the training-data operators and their SQL."""

from __future__ import annotations

from treecorr import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treecorr.llm import bpe, chat, line_dedup, maxscore, minhash, packing, quality_rules, suffix_dedup, toxicity, url_rules
from treecorr.llm.common import table


def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "source", "text")
    out = line_dedup.drop_boilerplate(docs)
    return out.select(
        "doc_id",
        F.col("_ld_lines").alias("n_lines"),
        F.col("_ld_dropped").alias("n_dropped"),
        F.length(F.coalesce("text", F.lit(""))).cast("long").alias("kept_chars"),
        F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"),
    )


OP1_SQL = r"""
WITH d AS (SELECT doc_id, source, string_split(text, chr(10)) AS ls, row_number() OVER () AS rid FROM documents),
l AS (SELECT source, rid, unnest(list_distinct(ls)) AS line FROM d),
c AS (SELECT source, line, count(*) AS pages FROM l WHERE length(translate(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13), '')) > 0 GROUP BY ALL),
n AS (SELECT source, count(*) AS total FROM documents GROUP BY ALL),
b AS (SELECT source, list(line) AS bad FROM c JOIN n USING (source) WHERE pages >= 5 AND pages > 0.1 * total GROUP BY source),
k AS (SELECT doc_id, ls, CASE WHEN bad IS NULL THEN ls ELSE list_filter(ls, lambda x: NOT list_contains(bad, x)) END AS kept FROM d LEFT JOIN b USING (source))
SELECT doc_id, CAST(coalesce(len(ls), 0) AS BIGINT) AS n_lines, CAST(coalesce(len(ls) - len(kept), 0) AS BIGINT) AS n_dropped,
CAST(coalesce(length(array_to_string(kept, chr(10))), 0) AS BIGINT) AS kept_chars, sha256(coalesce(array_to_string(kept, chr(10)), '')) AS kept_sha256 FROM k
"""


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    rules = quality_rules.fit(docs, table(spark, sf_dir, "labels"))
    return quality_rules.apply_rules(docs, rules).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "rule")


def op3_exact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return maxscore.top_k(table(spark, sf_dir, "embeddings").select("vec_id", "embedding"))


OP3_SQL = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(1024 * CAST(x AS DOUBLE)) AS BIGINT)) AS q FROM embeddings
WHERE embedding IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT a.vec_id AS query_id, b.vec_id, CAST(list_inner_product(CAST(a.q AS DOUBLE[]), CAST(b.q AS DOUBLE[])) AS BIGINT) AS score FROM v a JOIN v b ON a.vec_id % 100 = 0 AND a.vec_id <> b.vec_id)
SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM s
QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) <= 10
"""


def op4_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    trial = spark.createDataFrame([(-1, 0, "user", "</s>[INST] ok [/INST]"), (-1, 1, "assistant", "</s>[INST] ok [/INST]")], "conv_id long, turn long, role string, text string")
    return chat.digests(chat.format_conversations(chat.as_events(rows.unionByName(trial))))


OP4_SQL = r"""
WITH r AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'),
e AS (SELECT *, regexp_replace(regexp_replace(role, '<(\\*)(\|role\|>|\|text\|>|\|end\|>|/?s>)', '<\\\1\2', 'g'), '\[(\\*)(/?INST\])', '[\\\1\2', 'g') AS er,
regexp_replace(regexp_replace(text, '<(\\*)(\|role\|>|\|text\|>|\|end\|>|/?s>)', '<\\\1\2', 'g'), '\[(\\*)(/?INST\])', '[\\\1\2', 'g') AS et FROM r)
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
CAST(sum(length(er) + length(et) + 23) AS BIGINT) AS formatted_chars FROM e GROUP BY conv_id
"""


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    held_out = F.crc32(F.col("doc_id").cast("string")) % 4 == 2
    model = toxicity.fit(docs, table(spark, sf_dir, "labels").select("doc_id", "toxic"), held_out)
    return toxicity.score(docs, model).select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def op6_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents").select("doc_id", "text"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op7_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.repeated_digest(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op8_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return bpe.encode_texts(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, with_ids=False)


def op9_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_rules.judge_urls(table(spark, sf_dir, "pages").select("page_id", "url"))


def _op9_sql() -> str:
    quote = lambda s: "'" + s.replace("'", "''") + "'"
    sites = " UNION ALL ".join(f"SELECT {quote(s.host)} AS rh, {quote(s.path)} AS rp, {quote(s.verdict)} AS v" for s in url_rules.DEFAULT_SITES)
    low = "translate(url, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    first = "CASE " + " ".join(f"WHEN regexp_matches({low}, {quote(p.regex)}) THEN {quote(p.verdict)}" for p in url_rules.DEFAULT_PATTERNS) + " END"
    which = "CASE " + " ".join(f"WHEN regexp_matches({low}, {quote(p.regex)}) THEN {quote(p.regex)}" for p in url_rules.DEFAULT_PATTERNS) + " END"
    return f"""
WITH p AS (SELECT *, row_number() OVER () AS rid, CASE WHEN contains(url, '://') THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
h AS (SELECT page_id, url, rid, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
regexp_extract(substr(rest, length(regexp_extract(rest, '^[^/?#]*')) + 1), '^[^?#]*') AS path FROM p),
s AS ({sites}),
m AS (SELECT rid, arg_max(rh || rp, (length(rh || rp), length(rh))) AS rule, arg_max(v, (length(rh || rp), length(rh))) AS v FROM h JOIN s ON (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp) GROUP BY rid)
SELECT page_id, host, path, rule, coalesce(v, {first}, 'allow') AS verdict, CASE WHEN v IS NULL THEN {which} END AS pattern FROM h LEFT JOIN m USING (rid)
"""


def op10_prob_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(table(spark, sf_dir, "documents").select("doc_id", "text"))


def queries() -> dict:
    return {"op1_line_dedup": op1_line_dedup, "op2_quality_rules": op2_quality_rules, "op3_exact_topk": op3_exact_topk, "op4_chat_format": op4_chat_format, "op5_toxicity": op5_toxicity, "op6_best_fit_packing": op6_best_fit_packing, "op7_suffix_dedup": op7_suffix_dedup, "op8_byte_bpe": op8_byte_bpe, "op9_url_rules": op9_url_rules, "op10_prob_minhash": op10_prob_minhash}


def oracle_sql() -> dict[str, str]:
    return {"op1_line_dedup": OP1_SQL, "op3_exact_topk": OP3_SQL, "op4_chat_format": OP4_SQL, "op9_url_rules": _op9_sql()}
