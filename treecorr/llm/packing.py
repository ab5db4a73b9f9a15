"""Best-two-fit packing of documents into sequences of a fixed number of tokens.

Only lengths matter for packing, so the plan is made from the histogram of piece lengths, which has at most
``capacity`` rows however many pieces there are.  A bin is filled greedily with the longest pieces that fit; then its
smallest piece is exchanged for two unpacked pieces that fill the widened gap better, unless that would cost bins later.
The resulting bin pattern is repeated while its pieces last.  Each piece then takes the slot of its rank among the pieces of its length; ranks come
from (length, salt) groups, so a length that a third of all pieces share is still spread over many tasks.

Edge cases: a null or empty text is a document of the end token alone; a longer document is cut into full pieces with a
shorter one first; repeated rows are pieces of their own; equal lengths are interchangeable, ordered by key; a text of
any length is tokenised whole; an empty table gives no pieces.
"""

from __future__ import annotations

import json
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from treecorr._tokenizer_assets import PATTERN
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treecorr.llm.common import materialize

CAPACITY, END_ID, SALTS = 1024, 2, 64
#: Texts on which a file's own splitting must agree with the pattern: contractions, letters, digits, signs, white space of all kinds.
PROBES = ("it's we'LL 'd've", "ab12cd 34-5_6", "  two  \t\n x\u00a0y\u3000z \n", "\u00e9e\u0301 \u00df\u0416\u65e5\u672c \U0001f600\u200d!?", "\u0663\u00bd\u2167 \u1680\u2028a\x0b\x1cb\x85c", " ")


class PackedTokenizer:
    """Ids of a tokenizer file of the ``tokenizers`` library, as little-endian unsigned 32-bit integers.

    A byte-level file whose merges are in the order of their ids, each entry being what the library makes of its own
    string, is a rank vocabulary.  That is verified when the file is loaded, entry by entry, and its splitting on ``PROBES``; its texts then go through
    the rank encoder, which is several times as fast.  Other files, and texts that hold a special token's string, go
    through the library.
    """

    def __init__(self, path: str) -> None:
        from tokenizers import Tokenizer

        self.inner = Tokenizer.from_file(path)
        self.special = [t.content for t in self.inner.get_added_tokens_decoder().values()]
        self.fast = self._rank_encoder(path)

    def _rank_encoder(self, path: str):
        import tiktoken

        with open(path, "rb") as f:
            file = json.load(f)
        model, before = file["model"], file["pre_tokenizer"] or {}
        plain = {"type": "ByteLevel", "add_prefix_space": False, "use_regex": True}
        if model.get("type", "BPE") != "BPE" or file["normalizer"] or {k: before.get(k) for k in plain} != plain or any(model.get(k) for k in ("dropout", "unk_token", "ignore_merges", "byte_fallback", "end_of_word_suffix", "continuing_subword_prefix")):
            return None
        shown = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]  # printable bytes stand for themselves
        byte_of = {chr(b): b for b in shown} | {chr(256 + n): b for n, b in enumerate(b for b in range(256) if b not in set(shown))}
        vocabulary, added = model["vocab"], {t.content for t in self.inner.get_added_tokens_decoder().values()}
        joined = [m if isinstance(m, str) else " ".join(m) for m in model["merges"]]
        order = [vocabulary[m.replace(" ", "")] for m in joined]
        sound = order == sorted(order) and all([t.id for t in self.inner.model.tokenize(k)] == [v] for k, v in vocabulary.items() if k not in added)
        splits = regex.compile(PATTERN)
        cut = [[(b, e) for _, (b, e) in self.inner.pre_tokenizer.pre_tokenize_str(t)] == [m.span() for m in splits.finditer(t)] for t in PROBES]
        if not sound or not all(cut):
            return None
        ranks = {bytes(byte_of[c] for c in k): v for k, v in vocabulary.items() if k not in added}
        return tiktoken.Encoding("ranks", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})

    def encode(self, text: str) -> bytes:
        if self.fast is None or any(s in text for s in self.special):
            return array("I", self.inner.encode(text, add_special_tokens=False).ids).tobytes()
        return self.fast.encode_to_numpy(text, disallowed_special=()).astype("<u4").tobytes()


_TOKENIZERS: dict[str, PackedTokenizer] = {}


def cut(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of a document of n tokens."""
    if n <= capacity:
        return [(0, n)]
    first = n % capacity
    return [(0, first)] * bool(first) + [(s, capacity) for s in range(first, n, capacity)]


def tokenize_pieces(docs: DataFrame, tokenizer: str, key: str = "doc_id", text: str = "text", capacity: int = CAPACITY, end_id: int = END_ID, with_ids: bool = False) -> DataFrame:
    """key, piece, start, length, ids_crc32 and, if asked for, ids (packed little-endian unsigned 32-bit)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = _TOKENIZERS.get(tokenizer) or _TOKENIZERS.setdefault(tokenizer, PackedTokenizer(tokenizer))
        end = np.array([end_id], "<u4").tobytes()
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                rows, packed = [], []
                for k, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                    ids = t.encode(text or "") + end
                    for n, (start, length) in enumerate(cut(len(ids) // 4, capacity)):
                        own = ids[4 * start : 4 * (start + length)]
                        rows.append((k, n, start, length, zlib.crc32(own)))
                        packed.append(own)
                if rows:
                    k, n, s, ln, crc = zip(*rows, strict=True)
                    columns = [pa.array(k, b.column(0).type), pa.array(n, pa.int32()), pa.array(s, pa.int64()), pa.array(ln, pa.int64()), pa.array(crc, pa.int64())]
                    names = [key, "piece", "start", "length", "ids_crc32"]
                    yield pa.RecordBatch.from_arrays(columns + [pa.array(packed, pa.binary())] * with_ids, names=names + ["ids"] * with_ids)

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(key, F.col(text)).mapInArrow(run, f"`{key}` {kind}, piece int, start long, length long, ids_crc32 long" + ", ids binary" * with_ids)


def plan(histogram: dict[int, int], capacity: int = CAPACITY) -> list[tuple[tuple[int, ...], int]]:
    """Bin patterns (lengths in order) with how many bins each has, exchanges in place.

    Each exchange is made wherever it tightens its bin, or only where greedy filling of what is then left doesn't need more bins
    than without it; the second takes no more bins than plain greedy filling.  The shorter of these two plans is returned.
    """
    return min((fill(histogram, capacity, guarded) for guarded in (True, False)), key=lambda p: sum(t for _, t in p))


def _longest(held: int, most: int) -> int:
    """The greatest number up to ``most`` whose bit is set, 0 if none is."""
    return max(0, (held & ((2 << most) - 1)).bit_length() - 1)


def _greedy_bin(left: dict[int, int], held: int, capacity: int) -> list[int]:
    bin_, gap, used, at = [], capacity, 0, 0
    while n := _longest(held, gap):
        used, at = (used + 1, n) if n == at else (1, n)
        bin_.append(n)
        gap -= n
        if used == left[n]:
            held &= ~(1 << n)
    return bin_


def _two_for_last(bin_: list[int], left: dict[int, int], held: int, capacity: int) -> list[int] | None:
    """The bin with its smallest piece exchanged for the two unpacked ones that fit its widened gap best, if they fit better."""
    small = bin_[-1]
    room, best, pair = capacity - sum(bin_) + small, small, ()
    rest = {n: left[n] - bin_[:-1].count(n) for n in set(bin_)}
    for n, c in rest.items():
        if not c:
            held &= ~(1 << n)
    a = _longest(held, room - 1)
    while 2 * a > best:  # a >= b, a + b as near to room as can be
        others = held & ~(1 << a) if rest.get(a, left[a]) == 1 else held
        b = _longest(others, min(a, room - a))
        if b and a + b > best:
            best, pair = a + b, (a, b)
            if best == room:
                break
        a = _longest(held, a - 1)
    return [*bin_[:-1], *pair] if pair else None


def _take(bin_: list[int], left: dict[int, int], held: int) -> tuple[int, dict[int, int], int]:
    """How often the bin can be made, and what is left after that."""
    uses = {n: bin_.count(n) for n in set(bin_)}
    times = min(left[n] // k for n, k in uses.items())
    left = left | {n: left[n] - times * k for n, k in uses.items()}
    for n in uses:
        if not left[n]:
            del left[n]
            held &= ~(1 << n)
    return times, left, held


def greedy_bins(left: dict[int, int], held: int, capacity: int) -> int:
    """Bins that greedy filling without exchanges takes."""
    left, bins = dict(left), 0
    while held:
        uses, gap, open_ = {}, capacity, held
        while n := _longest(open_, gap):
            uses[n] = min(left[n], gap // n)
            gap -= n * uses[n]
            open_ &= ~(1 << n)
        times = min(left[n] // k for n, k in uses.items())
        bins += times
        for n, k in uses.items():
            left[n] -= times * k
            if not left[n]:
                held &= ~(1 << n)
    return bins


def fill(histogram: dict[int, int], capacity: int, guarded: bool) -> list[tuple[tuple[int, ...], int]]:
    """Greedy filling from the longest piece, each bin's smallest piece exchanged for two that fit more tightly.

    Every pattern is used as often as the scarcest of its lengths allows, so a length can be left over only by less than
    its number of uses; the number of patterns stays within a small multiple of the number of lengths.
    """
    left = {n: c for n, c in histogram.items() if c > 0}
    held, out = sum(1 << n for n in left), []
    while held:
        bin_ = _greedy_bin(left, held, capacity)
        after = _take(bin_, left, held)
        if len(bin_) > 1 and sum(bin_) < capacity and (swapped := _two_for_last(bin_, left, held, capacity)):
            other = _take(swapped, left, held)
            if not guarded or other[0] + greedy_bins(*other[1:], capacity) <= after[0] + greedy_bins(*after[1:], capacity):
                bin_, after = swapped, other
        times, left, held = after
        out.append((tuple(bin_), times))
    return out


def pack(pieces: DataFrame, order: list[str], capacity: int = CAPACITY, length: str = "length") -> DataFrame:
    """``pieces`` (a stored table) plus sequence_id and offset; ``order`` names columns that tell pieces apart."""
    spark = pieces.sparkSession
    salted = pieces.withColumn("_pk_salt", F.pmod(F.xxhash64(*order), F.lit(SALTS)).cast("int"))
    counts = salted.groupBy(F.col(length).alias("_pk_length"), "_pk_salt").agg(F.count(F.lit(1)).alias("_pk_n"))
    tally = counts.collect()  # at most capacity x SALTS rows
    histogram: dict[int, int] = {}
    starts = []
    for r in sorted(tally, key=lambda r: (r["_pk_length"], r["_pk_salt"])):
        starts.append((r["_pk_length"], r["_pk_salt"], histogram.get(r["_pk_length"], 0)))
        histogram[r["_pk_length"]] = histogram.get(r["_pk_length"], 0) + r["_pk_n"]
    slots, used, sequence = [], dict.fromkeys(histogram, 0), 0
    for bin_, times in plan(histogram, capacity):
        offset = 0
        for n in bin_:
            slots.append((n, used[n], used[n] + times, sequence, offset))
            used[n] += times
            offset += n
        sequence += times
    base = F.broadcast(spark.createDataFrame(starts, "_pk_length long, _pk_salt int, _pk_base long"))
    seats = F.broadcast(spark.createDataFrame(slots, "_pk_length long, _pk_from long, _pk_to long, _pk_sequence long, _pk_offset long"))
    w = Window.partitionBy(F.col(length), "_pk_salt").orderBy(*order)
    ranked = salted.withColumn("_pk_rank", F.row_number().over(w) - 1)
    ranked = ranked.join(base, (F.col(length) == base["_pk_length"]) & (ranked["_pk_salt"] == base["_pk_salt"])).drop(base["_pk_length"], base["_pk_salt"]).withColumn("_pk_rank", F.col("_pk_rank") + F.col("_pk_base"))
    seated = ranked.join(seats, (F.col(length) == seats["_pk_length"]) & (F.col("_pk_rank") >= F.col("_pk_from")) & (F.col("_pk_rank") < F.col("_pk_to")))
    return seated.select(*pieces.columns, (F.col("_pk_sequence") + F.col("_pk_rank") - F.col("_pk_from")).alias("sequence_id"), F.col("_pk_offset").alias("offset"))


def pack_documents(docs: DataFrame, tokenizer: str, key: str = "doc_id", text: str = "text", capacity: int = CAPACITY, end_id: int = END_ID, with_ids: bool = False) -> DataFrame:
    """key, piece, start, length, ids_crc32, sequence_id, offset (and ids): where each piece of each document lies."""
    pieces = materialize(tokenize_pieces(docs, tokenizer, key, text, capacity, end_id, with_ids))
    return pack(pieces, [key, "piece", "ids_crc32"], capacity)
