"""Reading public vocabulary files; each worker process loads a file once."""

from __future__ import annotations

import base64
import os
from functools import lru_cache

os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")


@lru_cache(maxsize=4)
def read_ranks(path: str) -> dict[bytes, int]:
    """Token bytes to rank, from a file of base64 tokens and ranks."""
    with open(path, "rb") as lines:
        return {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in lines if line.strip())}


@lru_cache(maxsize=4)
def load_tokenizer(path: str):
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path)


def public_path(name: str) -> str:
    from quarry import _tokenizer_assets

    return _tokenizer_assets.path(name)
