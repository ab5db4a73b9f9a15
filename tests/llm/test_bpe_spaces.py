"""The stretch memo of the byte-level encoder at the end of a text, and with another splitting pattern."""

import base64

from treecorr import _tokenizer_assets

from treecorr.llm import bpe


def test_ids_are_those_of_the_whole_text(tmp_path):
    tokens = [bytes([n]) for n in range(256)] + [b"\n ", b"  ", b"a b"]
    path = tmp_path / "ranks"
    path.write_bytes(b"".join(base64.b64encode(t) + b" %d\n" % n for n, t in enumerate(tokens)))
    for pattern in (_tokenizer_assets.PATTERN, r"[a-z ]+|\s"):
        c = bpe.Codec(str(path), pattern)
        for text in ("a\n ", "a  ", "a b", "a \n b", " ", "a b ", "b\t ", ""):
            assert c.encode(text) == c._encode(text), (pattern, text)
