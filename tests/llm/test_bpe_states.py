"""States of the byte-level encoder: shared by prefixes that allow the same, and right for any vocabulary."""

import itertools
import random

from treecorr import _tokenizer_assets as P

from treecorr.llm import bpe


def test_prefixes_that_allow_the_same_share_their_states():
    machine = bpe.Codec(P.path("byte_bpe_50k.tiktoken"), P.PATTERN).machine
    heads = random.Random(7).sample([k for k in machine.table.ranks if len(k) > 2 and k.isalpha()], 500)
    for piece in (head + b"internationalisation" for head in heads):
        assert machine.table.ranks.get(piece) or machine.encode(piece) == [machine.table.ranks[t] for t in machine.table.merged(piece)]
    assert len(machine.moves) < 5000  # 9,633 when the token before a tail always told states apart


def vocabulary(rng, alphabet, size):
    table = bpe.MergeTable({bytes((b,)): n for n, b in enumerate(alphabet)})
    while len(table.ranks) < size:
        new = b"".join(rng.choices(list(table.ranks), k=2))
        if len(new) <= 7 and new not in table.ranks and len(table.merged(new)) == 2:
            table.ranks[new] = len(table.ranks)
    return table.ranks


def test_all_short_strings_of_random_vocabularies(monkeypatch):
    for seed in range(24):
        rng, alphabet = random.Random(seed), (b"abc", b"ab")[seed % 2]
        monkeypatch.setattr(bpe, "FEW", (0, 2, 8, 100)[seed // 2 % 4])
        monkeypatch.setattr(bpe, "MAX_TRANSITIONS", (40, 100_000)[seed % 3 > 0])
        table = bpe.MergeTable(vocabulary(rng, alphabet, rng.choice((6, 12, 25, 40))))
        machine = bpe.Transducer(table)
        words = [bytes(w) for n in range(1, 8) for w in itertools.product(alphabet, repeat=n)]
        for word in [*rng.sample(words, min(len(words), 600)), *(bytes(rng.choices(alphabet, k=60)) for _ in range(20))]:
            by_hand = [table.ranks[t] for t in table.merged(word)]
            assert machine.encode(word) == by_hand, (seed, word)
            assert list(machine.stream([word[:3], word[3:]])) == by_hand, (seed, word)


def test_long_entries_after_a_reset(monkeypatch):
    monkeypatch.setattr(bpe, "MAX_TRANSITIONS", 60)
    ranks = {b"a": 0, b"b": 1, b"x": 2} | {b"ab" * (1 << n): 3 + n for n in range(11)} | {b"x" + b"ab" * 1024: 14}
    machine = bpe.Transducer(bpe.MergeTable(ranks))
    word = b"x" + b"ab" * 1100 + b"a"
    assert machine.encode(word) == [ranks[t] for t in machine.table.merged(word)]
