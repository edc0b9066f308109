"""Byte-level BPE of a public vocabulary file, shared by packing and token counts.

The vocabulary's path is a parameter; nothing is copied into the repository.  Encoding
uses the rank file of the same vocabulary; tests hold its ids against the ``.json`` file.
"""

from __future__ import annotations

import base64
from functools import lru_cache

import numpy as np

END_OF_TEXT = "<|endoftext|>"
END_ID = 50256
JSON_FILE, RANK_FILE = "byte_bpe_50k.json", "byte_bpe_50k.tiktoken"


def locate(name: str) -> str:
    from wavefront import _tokenizer_assets

    return _tokenizer_assets.path(name)


@lru_cache(maxsize=2)
def ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as lines:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}


@lru_cache(maxsize=2)
def encoder(path: str):
    from wavefront import _tokenizer_assets
    import tiktoken

    return tiktoken.Encoding("byte_bpe", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks(path), special_tokens={END_OF_TEXT: END_ID})


@lru_cache(maxsize=1)
def _blank_runs(shortest: int = 4096):
    import regex

    return regex.compile(rf"\p{{White_Space}}{{{shortest},}}").finditer


def encode(text: str, path: str) -> np.ndarray:
    """Ids of a whole text as unsigned 32-bit numbers; the special string is its own id, as the library's default has it.

    The encoder's pattern looks ahead behind white space and runs out of stack on very long runs of it, so these are cut out
    first.  A run is one pre-token but for its last character, which belongs to what follows; at the end of the text or
    before the special string the whole run is one.  So the parts' ids are the text's.
    """
    own, at, parts = encoder(path), 0, []
    for run in _blank_runs()(text):
        a, b = run.span()
        ends = b == len(text) or text.startswith(END_OF_TEXT, b)
        stop = b if ends else b - 1
        parts.append(own.encode_to_numpy(text[at:a], allowed_special="all"))
        parts.append(np.array(own._encode_single_piece(text[a:stop]), np.uint32))
        at = stop
    rest = own.encode_to_numpy(text[at:], allowed_special="all")
    return np.concatenate([*parts, rest]) if parts else rest
