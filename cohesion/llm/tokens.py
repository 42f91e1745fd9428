"""The public byte-level BPE, loaded once per Python worker.

The ids are those of the ``tokenizers`` file ``byte_bpe_50k.json`` without special tokens (a special
token's string inside a text is ordinary text). They are produced from the same vocabulary's rank
file, which encodes several times faster; a test compares both. Files are named by a parameter and
never copied.
"""

from __future__ import annotations

import base64
from functools import cache
from pathlib import Path

import numpy as np


def vocabulary(name: str = "byte_bpe_50k.tiktoken") -> str:
    """Where a public vocabulary file lies on this machine."""
    from cohesion import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


@cache
def encoder(path: str | None = None):
    """``encode(text) -> list of ids`` and the byte length of every id."""
    from cohesion import _tokenizer_assets
    import tiktoken

    lines = Path(path or vocabulary()).read_bytes().splitlines()
    ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}
    encoding = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    lengths = np.zeros(max(ranks.values()) + 1, np.int64)
    for token, rank in ranks.items():
        lengths[rank] = len(token)
    return encoding.encode_ordinary, lengths
