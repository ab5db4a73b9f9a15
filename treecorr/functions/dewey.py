"""Column functions on Dewey codes, words and entropies.  A code is an array: [0, entity, ordinal, ...]; the root is level 0."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

#: Deepest level that a code may reach; the level comparison is unrolled up to here so that it stays in generated code.
MAX_DEPTH = 12
TOKEN_GAP = r"[^\p{L}\p{N}]+"


def dewey(parent: Column, ordinal: Column) -> Column:
    return F.concat(parent, F.array(ordinal.cast("bigint")))


def ancestor_at(code: Column, level: Column | int) -> Column:
    """The ancestor-or-self at a level; the code itself if the level lies deeper."""
    return F.slice(code, 1, (F.lit(level) if isinstance(level, int) else level) + 1)


def level_of(code: Column) -> Column:
    return F.size(code) - 1


def lca_level(a: Column, b: Column) -> Column:
    """Level of the lowest common ancestor."""
    out = F.lit(-1)
    for k in range(MAX_DEPTH, 0, -1):
        same = (F.size(a) >= k) & (F.size(b) >= k) & (F.get(a, F.lit(k - 1)) == F.get(b, F.lit(k - 1)))
        out = F.when(same, F.lit(k - 1) if k == MAX_DEPTH else F.greatest(out, F.lit(k - 1))).otherwise(F.lit(k - 2))
    return out


def lca(a: Column, b: Column) -> Column:
    return ancestor_at(a, lca_level(a, b))


def is_ancestor(a: Column, b: Column) -> Column:
    """Whether ``a`` is ``b`` or lies above it."""
    return F.slice(b, 1, F.size(a)) == a


def joins_at(a: Column, b: Column, level: Column | int) -> Column:
    """Same ancestor at the level and different ones right below."""
    n = F.lit(level) if isinstance(level, int) else level
    return (F.slice(a, 1, n + 1) == F.slice(b, 1, n + 1)) & (F.slice(a, 1, n + 2) != F.slice(b, 1, n + 2))


def show(code: Column) -> Column:
    """A code as text, for results."""
    return F.array_join(code.cast("array<string>"), ",")


def tokens(value: Column, stopwords: list[str] | None = None, min_len: int = 1) -> Column:
    """Lower-cased words of a value, in order; null has none."""
    out = F.filter(F.split(F.lower(F.coalesce(value, F.lit(""))), TOKEN_GAP), lambda w: F.length(w) >= min_len)
    return F.array_except(out, F.array(*map(F.lit, stopwords))) if stopwords else out


def terms(value: Column, stopwords: list[str] | None = None, min_len: int = 1) -> Column:
    """The distinct words of a value."""
    return F.array_distinct(tokens(value, stopwords, min_len))


def term_key(term: Column) -> Column:
    """64-bit key of a term, stable across jobs; 32 bits would collide beyond some hundred thousand terms."""
    return F.xxhash64(term)


def xlog2x(c: Column) -> Column:
    return F.when(c > 0, c * F.log2(c.cast("double"))).otherwise(F.lit(0.0))


def entropy_of_counts(counts: list[Column], total: Column) -> Column:
    """Entropy in bits of events with these counts, which sum to ``total``."""
    return F.log2(total.cast("double")) - reduce(lambda x, y: x + y, map(xlog2x, counts)) / total


def size_factor(n: int | Column, g: str = "square") -> Column:
    """Weight of patterns of n leaves: n**2/(n-1)**2, or 1 with ``none``."""
    c = F.lit(n) if isinstance(n, int) else n
    return F.lit(1.0) if g == "none" else F.when(c > 1, F.pow(c, 2) / F.pow(c - 1, 2)).otherwise(F.lit(1.0))


def register_sql(spark: SparkSession) -> None:
    """SQL functions of the same meaning: ANCESTOR_AT, LCA_LEVEL, IS_ANCESTOR, SIZE_FACTOR, PRESENCE_TERMS."""
    for name, args, kind, body in (
        ("ancestor_at", "code ARRAY<BIGINT>, level INT", "ARRAY<BIGINT>", "slice(code, 1, level + 1)"),
        ("lca_level", "a ARRAY<BIGINT>, b ARRAY<BIGINT>", "INT", "size(filter(sequence(1, greatest(1, least(size(a), size(b)))), k -> slice(a, 1, k) = slice(b, 1, k))) - 1"),
        ("is_ancestor", "a ARRAY<BIGINT>, b ARRAY<BIGINT>", "BOOLEAN", "slice(b, 1, size(a)) = a"),
        ("size_factor", "n INT", "DOUBLE", "CASE WHEN n > 1 THEN power(n, 2) / power(n - 1, 2) ELSE 1.0D END"),
        ("presence_terms", "v STRING", "ARRAY<STRING>", "array_distinct(filter(split(lower(coalesce(v, '')), '[^\\\\p{L}\\\\p{N}]+'), w -> w <> ''))"),
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
