"""Line dedup by site-relative frequency: a line on too large a share of a host's pages is boilerplate there.

DataFrame operations only.  Per host, the share of a line is the number of the host's rows that contain it over the
host's rows.  Lines above ``ratio`` go, all others stay in place.

Edge cases: a null text stays null and counts as a page without lines; a null host is one host of its own, apart from
the empty name; lines of white space only are neither counted nor dropped; a line repeated inside one page counts once
there, and all its copies share its verdict; repeated rows are pages of their own; hosts where fewer than
``min_pages`` pages hold a line keep it; an empty table gives an empty table; a page is split whole, whatever its length,
and its lines meet the counts as 64-bit keys.  Further columns pass through, whatever their names; only an input column
named like one of the two counts gives way to it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treecorr.llm.common import materialize

#: Bytes of line keys that may be broadcast; beyond them the salted join takes over.
BROADCAST_BYTES = 32 << 20
SALTS = 64


def _lines(text: Column) -> Column:
    return F.split(text, "\n", -1)


def _filled(line: Column) -> Column:
    return F.length(F.translate(line, " \t\n\x0b\f\r", "")) > 0


def boilerplate(pages: DataFrame, host: str, text: str, ratio: float, min_pages: int) -> DataFrame:
    """One row per host that has boilerplate: ``_ld_host`` and ``_ld_keys``, the 64-bit keys of its lines.

    A host has at most (its mean number of distinct lines / ratio) keys, however many pages it has.
    """
    own = F.struct(F.col(host).alias("h"))  # a struct, so that null hosts group and join as a value
    per_page = F.array_distinct(F.transform(F.filter(_lines(F.col(text)), _filled), lambda x: F.xxhash64(x)))
    counts = pages.select(own.alias("_ld_host"), F.explode(per_page).alias("_ld_key")).groupBy("_ld_host", "_ld_key").agg(F.count(F.lit(1)).alias("_ld_pages"))
    totals = pages.select(own.alias("_ld_host")).groupBy("_ld_host").agg(F.count(F.lit(1)).alias("_ld_total"))
    often = counts.filter(F.col("_ld_pages") >= min_pages).join(totals, "_ld_host").filter(F.col("_ld_pages") > ratio * F.col("_ld_total"))
    return often.groupBy("_ld_host").agg(F.sort_array(F.collect_list("_ld_key")).alias("_ld_keys"))


def drop_boilerplate(pages: DataFrame, host: str = "source", text: str = "text", ratio: float = 0.1, min_pages: int = 5) -> DataFrame:
    """``pages`` with ``text`` rid of boilerplate lines, plus ``_ld_lines`` and ``_ld_dropped`` (long).

    The pages are never shuffled while the keys fit ``BROADCAST_BYTES``; beyond it, hot hosts are salted.
    """
    keys = materialize(boilerplate(pages, host, text, ratio, min_pages))
    held = keys.agg(F.sum(F.size("_ld_keys") * 8 + 64)).first()[0] or 0
    others = [F.col(f"`{c}`") for c in pages.columns if c != text]
    left = pages.select(F.struct(F.lit(0).alias("_"), *others).alias("_ld_row"), F.struct(F.col(host).alias("h")).alias("_ld_host"), F.col(text).alias("_ld_text"))
    if held <= BROADCAST_BYTES:
        both = left.join(F.broadcast(keys), "_ld_host", "left")
    else:
        salt = F.pmod(F.xxhash64("_ld_text"), F.lit(SALTS)).cast("int")
        spread = keys.withColumn("_ld_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        both = left.withColumn("_ld_salt", F.coalesce(salt, F.lit(0))).join(spread, ["_ld_host", "_ld_salt"], "left")
    kept = F.when(F.col("_ld_keys").isNull(), F.col("_ld_all")).otherwise(F.filter("_ld_all", lambda x: ~_filled(x) | ~F.array_contains(F.col("_ld_keys"), F.xxhash64(x))))
    both = both.withColumn("_ld_all", _lines(F.col("_ld_text"))).withColumn("_ld_kept", kept)
    size = lambda c: F.coalesce(F.size(c), F.lit(0)).cast("long")
    counts = {"_ld_lines": F.greatest(size("_ld_all"), F.lit(0)), "_ld_dropped": F.greatest(size("_ld_all") - size("_ld_kept"), F.lit(0))}
    own = [F.array_join("_ld_kept", "\n").alias(c) if c == text else F.col("_ld_row")[c].alias(c) for c in pages.columns if c not in counts]
    return both.select(*own, *[v.alias(k) for k, v in counts.items()])
