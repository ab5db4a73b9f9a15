"""Quality rules as a learned decision list over interpretable text statistics.  DataFrame operations only.

Sequential covering: on a bounded labelled sample, each rule grows by the threshold condition with the most information
gain until it covers no good document, is pruned on held-back rows, and removes what it covers.  The ordered rules come
out as one Spark CASE expression.

Edge cases: null and empty texts have no words, so they fail the base thresholds; rows without a label teach nothing;
with no label of either kind the list is empty and keeps everything that passes the base; repeated labels of a document
are averaged, ties counting as good; repeated rows are judged alike and each teaches; an empty table is judged empty; a
text of any length is counted whole.  Extra columns pass through; an input column named like one of the results gives way.
"""

from __future__ import annotations

import bisect
import math
import zlib
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treecorr.llm.common import let, words

#: At most so many labelled documents teach the list: those with the smallest key hash.
SAMPLE = 12_000
SYMBOLS = "#*$%&|<>"
FEATURES = ("word_length", "symbols_per_word", "dup_line_share", "repeat_share", "log_words", "words_per_line")


def repeat_words(tokens: Column) -> Column:
    """Number of word positions inside 3-word windows that occur twice or more in the text."""
    windows = lambda h: F.zip_with(
        F.zip_with(F.slice(h, 1, F.greatest(F.size(h) - 2, F.lit(0))), F.slice(h, 2, F.greatest(F.size(h) - 2, F.lit(0))), lambda a, b: F.xxhash64(a, b)),
        F.slice(h, 3, F.greatest(F.size(h) - 2, F.lit(0))),
        lambda ab, c: F.xxhash64(ab, c),
    )

    def covered(g: Column) -> Column:
        placed = F.sort_array(F.transform(g, lambda x, i: F.struct(x.alias("h"), i.alias("i"))))
        twins = lambda s: F.zip_with(F.slice(s, 1, F.size(s) - 1), F.slice(s, 2, F.size(s) - 1), lambda a, b: F.when(a["h"] == b["h"], F.array(a["i"], a["i"] + 1, a["i"] + 2, b["i"], b["i"] + 1, b["i"] + 2)))
        return F.size(F.array_distinct(F.flatten(let(placed, lambda s: F.filter(twins(s), lambda p: p.isNotNull())))))

    return let(
        F.transform(tokens, lambda w: F.xxhash64(w)),
        lambda h: let(windows(h), lambda g: F.when(F.size(F.array_distinct(g)) == F.size(g), F.lit(0)).otherwise(covered(g))),
    ).cast("long")


def with_statistics(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` plus n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words (long), n_lines, base_failed and the features."""
    whole = F.coalesce(F.col(text), F.lit(""))
    bare = F.translate(whole, " \t\n\x0b\f\r", "")
    worded = F.filter(F.split(whole, "\n", -1), lambda x: F.length(F.translate(x, " \t\n\x0b\f\r", "")) > 0)
    out = docs.withColumn("_qr_words", words(F.col(text))).withColumn("_qr_lines", worded)
    out = (
        out.withColumn("n_words", F.size("_qr_words").cast("long"))
        .withColumn("word_chars", F.length(bare).cast("long"))
        .withColumn("n_symbols", (F.length(whole) - F.length(F.translate(whole, SYMBOLS, ""))).cast("long"))
        .withColumn("n_dup_lines", (F.size("_qr_lines") - F.size(F.array_distinct("_qr_lines"))).cast("long"))
        .withColumn("n_repeat_words", repeat_words(F.col("_qr_words")))
        .withColumn("n_lines", F.size("_qr_lines").cast("long"))
        .drop("_qr_words", "_qr_lines")
    )
    n, lines = F.greatest(F.col("n_words"), F.lit(1)), F.greatest(F.col("n_lines"), F.lit(1))
    out = out.withColumn("base_failed", (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words")))
    made = {
        "word_length": F.col("word_chars") / n,
        "symbols_per_word": F.col("n_symbols") / n,
        "dup_line_share": F.col("n_dup_lines") / lines,
        "repeat_share": F.col("n_repeat_words") / n,
        "log_words": F.log1p(F.col("n_words").cast("double")),
        "words_per_line": F.col("n_words") / lines,
    }
    return out.withColumns({k: F.round(v, 6) for k, v in made.items()})


@dataclass(frozen=True)
class Condition:
    feature: str
    above: bool
    threshold: float

    def column(self) -> Column:
        c = F.col(self.feature)
        return c > self.threshold if self.above else c <= self.threshold

    def holds(self, row: dict) -> bool:
        return (row[self.feature] > self.threshold) == self.above


@dataclass(frozen=True)
class DecisionList:
    """Ordered rejecting rules; what no rule covers is kept."""

    rules: tuple[tuple[Condition, ...], ...] = ()

    def verdict(self) -> Column:
        """The number of the first rule that covers the row (from 1), 0 if none does."""
        out = F.lit(0)
        for k in range(len(self.rules), 0, -1):
            every = F.lit(True)
            for c in self.rules[k - 1]:
                every = every & c.column()
            out = F.when(every, F.lit(k)).otherwise(out)
        return out

    def covers(self, row: dict) -> bool:
        return any(all(c.holds(row) for c in rule) for rule in self.rules)


def _best_condition(rows: list[tuple[dict, int]], cuts: dict[str, list[float]]) -> Condition | None:
    """The condition with the largest gain of (bad rows covered) x (log2 precision after - before)."""
    bad = sum(y for _, y in rows)
    before, best, found = math.log2(bad / len(rows)), 1e-9, None
    for f, at in cuts.items():
        tally = [[0, 0] for _ in range(len(at) + 1)]
        for row, y in rows:
            tally[bisect.bisect_left(at, row[f])][y] += 1
        low = [0, 0]
        for k, t in enumerate(at):
            low = [low[0] + tally[k][0], low[1] + tally[k][1]]
            for above, (good_n, bad_n) in ((False, low), (True, (len(rows) - bad - low[0], bad - low[1]))):
                if bad_n and (gain := bad_n * (math.log2(bad_n / (bad_n + good_n)) - before)) > best:
                    best, found = gain, Condition(f, above, t)
    return found


def learn(rows: list[tuple[dict, int]], max_rules: int = 12, max_conditions: int = 4, bins: int = 64, least_precision: float = 0.9) -> DecisionList:
    """rows: (features, 1 for bad).  A rule is kept only while its precision on the held-back third is ``least_precision`` or more."""
    cuts = {}
    for f in FEATURES:
        values = sorted({r[f] for r, _ in rows})
        cuts[f] = sorted({values[int(k * (len(values) - 1) / bins)] for k in range(bins)}) if values else []
    grow, prune, rules = [r for i, r in enumerate(rows) if i % 3], [r for i, r in enumerate(rows) if i % 3 == 0], []
    worth = lambda rule, of: (sum(y for x, y in of if all(c.holds(x) for c in rule)), sum(all(c.holds(x) for c in rule) for x, _ in of))
    while len(rules) < max_rules and any(y for _, y in grow):
        rule, left = [], grow
        while len(rule) < max_conditions and any(not y for _, y in left) and (c := _best_condition(left, cuts)):
            rule.append(c)
            left = [(x, y) for x, y in left if c.holds(x)]
        while len(rule) > 1:  # drop final conditions while that doesn't lower (p - n) / (p + n) on held-back rows
            score = lambda r: (lambda p, n: (2 * p - n) / n if n else -1.0)(*worth(r, prune))
            if score(rule[:-1]) < score(rule):
                break
            rule = rule[:-1]
        p, n = worth(rule, prune) if rule else (0, 0)
        if not rule or n == 0 or p / n < least_precision:
            break
        rules.append(tuple(rule))
        grow = [(x, y) for x, y in grow if not all(c.holds(x) for c in rule)]
        prune = [(x, y) for x, y in prune if not all(c.holds(x) for c in rule)]
    return DecisionList(tuple(rules))


def fit(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", label: str = "quality", sample: int = SAMPLE) -> DecisionList:
    """Learns from at most ``sample`` labelled documents that pass the base thresholds; label 1 is good, 0 bad."""
    marked = labels.filter(F.col(label).isNotNull() & F.col(key).isNotNull()).groupBy(F.col(key).alias("_qr_key")).agg((F.avg(F.col(label)) < 0.5).cast("int").alias("_qr_bad"))
    chosen = marked.orderBy(F.xxhash64("_qr_key"), "_qr_key").limit(sample)
    seen = with_statistics(docs.select(F.col(key).alias("_qr_key"), F.col(text).alias("_qr_text")).join(F.broadcast(chosen), "_qr_key"), "_qr_text")
    rows = seen.filter(~F.col("base_failed")).select("_qr_key", "_qr_bad", *FEATURES).collect()
    rows.sort(key=lambda r: (zlib.crc32(str(r["_qr_key"]).encode()), str(r["_qr_key"]), tuple(r[f] for f in FEATURES)))
    return learn([({f: r[f] for f in FEATURES}, r["_qr_bad"]) for r in rows])


def apply_rules(docs: DataFrame, rules: DecisionList, text: str = "text") -> DataFrame:
    """``docs`` with the statistics, ``rule`` (first covering rule, 0 for none) and ``kept``."""
    out = with_statistics(docs, text).withColumn("rule", rules.verdict())
    return out.withColumn("kept", ~F.col("base_failed") & (F.col("rule") == 0))
