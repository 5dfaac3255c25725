"""Where the public vocabularies lie on the machine; they are never copied."""

from __future__ import annotations

from cohesion import _tokenizer_assets

BYTE_PATTERN = _tokenizer_assets.PATTERN


def word_vocabulary() -> str:
    return _tokenizer_assets.path("word_bpe_49k.json")


def byte_ranks() -> str:
    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")
