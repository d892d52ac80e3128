"""Byte-level BPE over a vocabulary file of ranks."""

from __future__ import annotations

import base64
import re
from collections.abc import Iterator

import numpy as np

#: Pattern of the public byte-level vocabularies.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
#: White space as the pattern's engine knows it, in runs that its backtracking might not survive: it gives up
#: somewhere below a million characters.  Half of RUN falls into any such run as a whole aligned block.
RUN = 20_000
_WHITE = "\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
_BLOCK, _LONG = re.compile(f"[{_WHITE}]{{{RUN // 2}}}"), re.compile(f"[{_WHITE}]{{{RUN},}}")
_loaded: dict[str, BPE] = {}


def default_vocabulary() -> str:
    """The multilingual file of the `_tokenizer_assets` module, which ships vocabularies of public tokenizers; any
    other path to a file of ranks can be given instead."""
    from eonseek import _tokenizer_assets

    return str(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))


def white_runs(text: str) -> Iterator[tuple[int, int]]:
    """(start, end) of the runs of white space of at least RUN characters; other texts cost a look every RUN / 2."""
    if len(text) >= RUN and any(_BLOCK.match(text, p) for p in range(0, len(text), RUN // 2)):
        for m in _LONG.finditer(text):
            yield m.span()


class BPE:
    def __init__(self, path: str, pattern: str = PATTERN):
        import tiktoken

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.core = tiktoken.Encoding("vocabulary", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        #: Bytes of each token.
        self.width = np.zeros(max(ranks.values()) + 1, dtype=np.int64)
        for token, rank in ranks.items():
            self.width[rank] = len(token)

    def tokens(self, text: str) -> list[int]:
        """Token ids of the whole text, of any length and make.

        A long run of white space is given to the merges by rule, as the pattern's engine recurses in it: no
        pre-token goes on from other characters into white space, so the run begins one; it is a whole
        pre-token at the text's end, and otherwise without its last character, with which the next one begins.
        """
        out: list[int] = []
        at = 0
        for a, b in white_runs(text):
            last = b if b == len(text) else b - 1
            out += self.core.encode_ordinary(text[at:a])
            out += self.core._encode_single_piece(text[a:last])
            at = last
        return out + self.core.encode_ordinary(text[at:]) if at else self.core.encode_ordinary(text)

    def encode(self, text: str) -> np.ndarray:
        return np.array(self.tokens(text), dtype=np.int32)

    def count(self, text: str) -> int:
        return len(self.tokens(text))


def load(path: str) -> BPE:
    """One vocabulary per process and path."""
    if path not in _loaded:
        _loaded[path] = BPE(path)
    return _loaded[path]
