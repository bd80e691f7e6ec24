"""Byte-pair ids of a public vocabulary.

``vocabulary`` is the path of a rank file: a line for each token with its
bytes in base 64 and its rank.  Ids equal those of the same vocabulary in the
``tokenizers`` library with add_special_tokens=False, the end-of-text marker
inside a text included; tests compare the two.
"""

from __future__ import annotations

import base64
import functools

import numpy as np
import tiktoken

END_OF_TEXT = "<|endoftext|>"


def default_vocabulary() -> str:
    from partialsky import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")


def default_pattern() -> str:
    from partialsky import _tokenizer_assets

    return _tokenizer_assets.PATTERN


@functools.lru_cache(maxsize=2)
def encoding(vocabulary: str, pattern: str) -> tiktoken.Encoding:
    with open(vocabulary, "rb") as lines:
        ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}
    return tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={END_OF_TEXT: len(ranks)})


class Encoder:
    def __init__(self, vocabulary: str | None = None, pattern: str | None = None):
        self.own = encoding(vocabulary or default_vocabulary(), pattern or default_pattern())

    def ids(self, text: str) -> np.ndarray:
        return self.own.encode_to_numpy(text, allowed_special="all")

    def count(self, text: str) -> int:
        return len(self.own.encode(text, allowed_special="all") if END_OF_TEXT in text else self.own.encode_ordinary(text))
