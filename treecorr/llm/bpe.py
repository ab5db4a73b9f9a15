"""Byte-level BPE as a lazily determinised finite-state transducer, and streaming decode.

Reading a piece byte by byte, the last token of the encoding of every prefix is unique: it is the vocabulary suffix that
is compatible with the last token before it.  A state holds the positions where a later token may still start, what may
follow there, and the tokens that lead to them and are not yet emitted.  Once the token boundaries of all such positions
agree up to some point, the tokens before it are final and are emitted, so the lookahead is bounded by the longest tokens
that may still grow.  Prefixes after which the same may follow share a state, whatever token was emitted last.  States and
transitions are made when first met and dropped all at once beyond a bound, like a lazy automaton.  Decoding looks ids up in
blocks and runs an incremental UTF-8 machine over them.

Edge cases: null texts are empty and give no ids; a piece that is itself a vocabulary entry is one id; ids outside the
vocabulary raise an error; lone bytes decode to themselves, the state machine carrying split characters across blocks;
very long pieces go through the same transducer, whose states are bounded, and are not remembered; repeated rows each get their row.
"""

from __future__ import annotations

import base64
import bisect
import codecs
import hashlib
import re
from array import array
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from treecorr import _tokenizer_assets
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Bounds of what one worker process keeps: transitions, and encoded stretches of at most so many characters.
MAX_TRANSITIONS, MAX_PAIRS, MAX_STRETCHES, LONG = 400_000, 1_000_000, 600_000, 48
#: A token before an open tail is told by the entries it allows there if at most so many are below the tail.
FEW = 8
_END = 1 << 62
_BYTES = [bytes((b,)) for b in range(256)]


class MergeTable:
    """Ranks of a byte-level vocabulary with the edge histories that decide whether two tokens may stand side by side."""

    def __init__(self, ranks: dict[bytes, int]) -> None:
        self.ranks = ranks
        self.bytes_of = {v: k for k, v in ranks.items()}
        self.size_of = {v: len(k) for k, v in ranks.items()}
        self._edges: dict[tuple[int, bool], list[tuple[int, bytes]]] = {}
        self._fits: dict[int, bool] = {}

    def merged(self, data: bytes, stop: int = 1) -> list[bytes]:
        """Merges by lowest rank, leftmost first, until ``stop`` parts are left or nothing merges."""
        parts = [data[i : i + 1] for i in range(len(data))]
        while len(parts) > stop:
            rank, at = min(((self.ranks.get(a + b, _END), i) for i, (a, b) in enumerate(zip(parts, parts[1:], strict=False))), default=(_END, 0))
            if rank == _END:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def edges(self, token: int, right: bool) -> list[tuple[int, bytes]]:
        """What stood at one edge of the token while it grew: (rank of the merge that ended it, bytes), oldest first."""
        got = self._edges.get((token, right))
        if got is None:
            out, end, data = [], _END, self.bytes_of[token]
            while True:
                out.append((end, data))
                if len(data) == 1:
                    break
                end = self.ranks[data]
                parts = self.merged(data, 2)
                data = parts[-1] if right else parts[0]
            got = self._edges[token, right] = out[::-1]
        return got

    def compatible(self, left: int, right: int) -> bool:
        """Whether no merge crosses the border between two finished tokens."""
        got = self._fits.get(left << 32 | right)
        if got is None:
            if len(self._fits) >= MAX_PAIRS:
                self._fits.clear()
            a, b, i, j, got = self.edges(left, True), self.edges(right, False), 0, 0, True
            while True:
                (end_a, x), (end_b, y) = a[i], b[j]
                cross = self.ranks.get(x + y, _END)
                # at equal rank the leftmost merge comes first: the left token's own before the border, that before the right's
                if cross < end_a and cross <= end_b and cross != _END:
                    got = False
                    break
                if end_a == end_b == _END:
                    break
                i, j = (i + 1, j) if end_a <= end_b else (i, j + 1)
            self._fits[left << 32 | right] = got
        return got


class LastTokens:
    """The automaton of the last token of every prefix: what may still grow, in few states.

    A state is the open tails of the prefix, longest first, each as its node in the tree of the entries and the token before
    it.  That token only matters while a merge may still cross the border to what follows.  Once none can, it is dropped from
    the state; where few entries are below the node, one token stands for all that allow the same ones of them.
    """

    def __init__(self, table: MergeTable) -> None:
        self.table = table
        self.kids: dict[int, int] = {}
        self.token, self.depth, self.above, self.byte = [-1], [0], [0], [0]
        for data, token in table.ranks.items():
            node = 0
            for byte in data:
                kid = self.kids.get(node << 8 | byte)
                if kid is None:
                    kid = self.kids[node << 8 | byte] = len(self.token)
                    self.token.append(-1)
                    self.depth.append(self.depth[node] + 1)
                    self.above.append(node)
                    self.byte.append(byte)
                node = kid
            if node:
                self.token[node] = token
        # of the entries strictly below each node: the lowest rank, and all where they are few
        self.lowest, self.below = [_END] * len(self.token), [()] * len(self.token)
        for node in range(len(self.token) - 1, 0, -1):  # nodes are made after those above them
            token, up, mine = self.token[node], self.above[node], self.below[node]
            self.lowest[up] = min(self.lowest[up], self.lowest[node], token if token >= 0 else _END)
            if self.below[up] is not None:
                self.below[up] = None if mine is None or len(mine) + len(self.below[up]) >= FEW else (*self.below[up], *mine, *[token] * (token >= 0))
        self.reset()

    def reset(self) -> None:
        self.states: list[tuple[int, ...]] = []
        self.depths: list[tuple[int, ...]] = []
        self.numbers: dict[tuple[int, ...], int] = {}
        self.steps: dict[int, tuple[int, int]] = {}
        self._crossing: dict[int, tuple[int, ...]] = {}
        self._stands: dict[int, int] = {}
        self._first: dict[tuple[int, int], int] = {}
        self.number((0, -1))

    def number(self, state: tuple[int, ...]) -> int:
        got = self.numbers.get(state)
        if got is None:
            got = self.numbers[state] = len(self.states)
            self.states.append(state)
            self.depths.append(tuple(map(self.depth.__getitem__, state[::2])))
        return got

    def crossing(self, node: int, left: int) -> tuple[int, ...]:
        """What may merge across the border between ``left`` and the tail at ``node``; empty if nothing can any more.

        First 1 if something may merge already, else 0; then, for each edge of ``left`` that may merge with a longer tail, the
        node of the edge with the tail behind it and the rank of the merge that ended the edge.
        """
        path = []
        while (got := self._crossing.get(node << 32 | left)) is None and node:
            path.append(node)
            node = self.above[node]
        if got is None:
            out: list[int] = []
            for end, edge in self.table.edges(left, True):
                at: int | None = 0
                for byte in edge:
                    if (at := self.kids.get(at << 8 | byte)) is None:
                        break
                if at is not None and self.lowest[at] < end:
                    out += (at, end)
            got = self._crossing[left] = (0, *out) if out else ()
        for node in reversed(path):
            may, out = got[0] if got else 0, []
            for i in range(1, len(got), 2):
                kid, end = self.kids.get(got[i] << 8 | self.byte[node]), got[i + 1]
                if kid is not None:
                    may |= 0 <= self.token[kid] < end
                    if self.lowest[kid] < end:
                        out += (kid, end)
            got = self._crossing[node << 32 | left] = (int(may), *out) if may or out else ()
        return got

    def _stand_in(self, node: int, left: int) -> int:
        """The token that stands for ``left`` before the tail at ``node``, -1 if anything may follow, -2 if nothing may."""
        got = self._stands.get(node << 32 | left)
        if got is None:
            got, fits = left, [self.table.compatible(left, t) for t in self.below[node]]
            if all(fits):
                got = -1
            elif not any(fits):
                got = -2
            else:
                got = self._first.setdefault((node, sum(fit << i for i, fit in enumerate(fits))), left)
            self._stands[node << 32 | left] = got
        return got

    def step(self, number: int, byte: int) -> tuple[int, int]:
        """The state after one more byte, and the last token there."""
        got = self.steps.get(number << 8 | byte)
        if got is None:
            kids, state, found, after = self.kids, self.states[number], -1, []
            for i in range(0, len(state), 2):
                node = kids.get(state[i] << 8 | byte)
                if node is None:
                    continue
                left, may = state[i + 1], 0
                if left >= 0:
                    if across := self.crossing(node, left):
                        may = across[0]
                    else:
                        left = -1
                if found < 0 and (token := self.token[node]) >= 0 and (not may or self.table.compatible(left, token)):
                    found = token
                if self.lowest[node] < _END:
                    if may and self.below[node] is not None:
                        left = self._stand_in(node, left)
                    if left > -2:
                        after += (node, left)
            if found < 0:
                raise ValueError("the vocabulary cannot encode this text")
            after += (0, found if self.crossing(0, found) else -1)
            got = self.steps[number << 8 | byte] = self.number(tuple(after)), found
        return got


class Moves(dict):
    """Transitions by state and byte, each learnt when first asked for."""

    def __init__(self, learn) -> None:
        super().__init__()
        self.learn = learn

    def __missing__(self, key: int) -> tuple[int, tuple[int, ...]]:
        return self.learn(key >> 8, key & 255)


class Transducer:
    """The lazily determinised transducer of one merge table."""

    def __init__(self, table: MergeTable) -> None:
        self.table, self.inner = table, LastTokens(table)
        self.moves = Moves(self._learn)
        self.reset()

    def reset(self) -> None:
        # state of the last tokens; then, for positions behind what is emitted, from the last one on, position and last token there
        self.states: list[tuple[int, ...]] = [(0,)]
        self.numbers: dict[tuple[int, ...], int] = {(0,): 0}
        self.moves.clear()
        self.flushes: dict[int, list[int]] = {}

    def _move(self, state: int, byte: int) -> tuple[int, tuple[int, ...]]:
        held, size_of = self.states[state], self.table.size_of
        inner, found = self.inner.step(held[0], byte)
        n = held[1] + 1 if len(held) > 1 else 1
        last, kept = dict(zip(held[1::2], held[2::2], strict=True)), [inner]
        last[n] = found
        # all live positions have one boundary in common: go back from the furthest one until a single position is left
        ahead = [n - depth for depth in self.inner.depths[inner]]
        while len(ahead) > 1:
            at = ahead.pop()
            token = last[at]
            kept += (at, token)
            back = at - size_of[token]
            k = bisect.bisect_left(ahead, back)
            if k == len(ahead) or ahead[k] != back:
                ahead.insert(k, back)
        at = ahead[0]
        kept[1::2] = [x - at for x in kept[1::2]]
        key = tuple(kept)
        out: list[int] = []
        while at:
            out.append(token := last[at])
            at -= size_of[token]
        number = self.numbers.get(key)
        if number is None:
            number = self.numbers[key] = len(self.states)
            self.states.append(key)
        return number, tuple(out[::-1])

    def _learn(self, state: int, byte: int) -> tuple[int, tuple[int, ...]]:
        full = len(self.inner.steps) >= MAX_TRANSITIONS
        if full or len(self.moves) >= MAX_TRANSITIONS:
            kept = self.states[state]
            if full:
                open_tails = self.inner.states[kept[0]]
                self.inner.reset()
                kept = (self.inner.number(open_tails), *kept[1:])
            self.reset()
            state = self.numbers.setdefault(kept, len(self.states))
            if state == len(self.states):
                self.states.append(kept)
        got = self.moves[state << 8 | byte] = self._move(state, byte)
        return got

    def _end(self, state: int) -> list[int]:
        if (end := self.flushes.get(state)) is None:
            held = self.states[state]
            last, end, at = dict(zip(held[1::2], held[2::2], strict=True)), [], held[1] if len(held) > 1 else 0
            while at:
                end.append(last[at])
                at -= self.table.size_of[last[at]]
            end.reverse()
            self.flushes[state] = end
        return end

    def stream(self, chunks: Iterable[bytes]) -> Iterator[int]:
        """Ids of one piece that arrives in chunks, each as soon as it is certain."""
        state = 0
        for chunk in chunks:
            for byte in chunk:
                state, out = self.moves[state << 8 | byte]
                yield from out
        yield from self._end(state)

    def encode(self, piece: bytes) -> list[int]:
        """Ids of a whole piece: a vocabulary entry by itself, any other through the transducer to its end."""
        if (whole := self.table.ranks.get(piece)) is not None:
            return [whole]
        state, ids, moves = 0, [], self.moves
        for byte in piece:
            state, out = moves[state << 8 | byte]
            if out:
                ids += out
        return ids + self._end(state)


_SPACED = re.compile(r"\s (?:\s|\Z)")


class Memo(dict):
    """A bounded memo in two generations: when the young one is full it becomes the old one, and what is used moves on."""

    def __init__(self, make, bound: int = MAX_STRETCHES) -> None:
        super().__init__()
        self.make, self.bound, self.old = make, bound, {}

    def __missing__(self, key: str) -> bytes:
        out = self.old.get(key)
        if out is None:
            out = self.make(key)
        if len(key) <= LONG:
            if len(self) >= self.bound:
                self.old = dict(self)
                self.clear()
            self[key] = out
        return out


class SpacedEncoder:
    """Encodes texts by their stretches between single spaces, each made once while it is remembered.

    Only for ``_tokenizer_assets.PATTERN``: no match of it crosses a single space unless white space surrounds it, or stands
    before it at the end of the text; such texts go as a whole.
    """

    def __init__(self, whole) -> None:
        self.whole = whole
        self.heads, self.tails = Memo(whole, MAX_STRETCHES // 8), Memo(lambda x: whole(" " + x))

    def encode(self, text: str) -> bytes:
        if _SPACED.search(text):
            return self.whole(text)
        parts = text.split(" ")
        return self.heads[parts[0]] + b"".join(map(self.tails.__getitem__, parts[1:]))


class Codec:
    """Encoder and decoder of one rank file and one splitting pattern."""

    def __init__(self, path: str, pattern: str) -> None:
        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
        self.table = MergeTable(ranks)
        self.machine = Transducer(self.table)
        self.pieces = regex.compile(pattern)
        self.by_piece = Memo(self._piece, MAX_STRETCHES // 2)
        self.by_stretch = SpacedEncoder(self._encode) if pattern == _tokenizer_assets.PATTERN else None

    def _piece(self, piece: str) -> bytes:
        return array("I", self.machine.encode(piece.encode())).tobytes()

    def _encode(self, stretch: str) -> bytes:
        return b"".join(map(self.by_piece.__getitem__, self.pieces.findall(stretch)))

    def encode(self, text: str) -> bytes:
        """Ids as little-endian unsigned 32-bit integers."""
        return self.by_stretch.encode(text) if self.by_stretch else self._encode(text)

    def decode(self, ids: bytes, block: int = 1 << 16) -> Iterator[str]:
        """Text of packed ids, block by block; a character split between blocks waits for its other bytes."""
        machine, look = codecs.getincrementaldecoder("utf-8")("surrogateescape"), self.table.bytes_of
        for at in range(0, len(ids), 4 * block):
            yield machine.decode(b"".join(map(look.__getitem__, np.frombuffer(ids[at : at + 4 * block], "<u4").tolist())))
        yield machine.decode(b"", True)


_CODECS: dict[tuple[str, str], Codec] = {}


def codec(path: str, pattern: str) -> Codec:
    """One codec a process, so that what it has learnt serves all tasks."""
    if (path, pattern) not in _CODECS:
        _CODECS[path, pattern] = Codec(path, pattern)
    return _CODECS[path, pattern]


def encode_texts(docs: DataFrame, vocabulary: str, pattern: str, key: str = "doc_id", text: str = "text", with_ids: bool = True) -> DataFrame:
    """key, n_tokens, ids_sha256, decoded_sha256 and, if asked for, ids (packed).  Each text is encoded and decoded in one pass."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(vocabulary, pattern)
        for b in batches:
            n, ids_hash, text_hash, all_ids = [], [], [], []
            for t in b.column(1):
                ids = c.encode(t.as_py() or "")
                back = hashlib.sha256()
                for part in c.decode(ids):
                    back.update(part.encode("utf-8", "surrogateescape"))
                n.append(len(ids) // 4)
                ids_hash.append(hashlib.sha256(ids).hexdigest())
                text_hash.append(back.hexdigest())
                if with_ids:
                    all_ids.append(ids)
            columns, names = [b.column(0), pa.array(n, pa.int64()), pa.array(ids_hash, pa.string()), pa.array(text_hash, pa.string())], [key, "n_tokens", "ids_sha256", "decoded_sha256"]
            if with_ids:
                columns, names = [*columns, pa.array(all_ids, pa.binary())], [*names, "ids"]
            yield pa.RecordBatch.from_arrays(columns, names=names)

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(key, F.col(text)).mapInArrow(run, f"`{key}` {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids binary" * with_ids)
