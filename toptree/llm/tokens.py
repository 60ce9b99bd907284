"""Token ids of the public byte-level vocabulary, fast and exact.

``encoder(path)`` reads a tokenizer file. For a byte-level BPE whose ids are its merge ranks it
builds the same vocabulary in tiktoken, which is several times faster, and compares both on
probe texts; if they ever differ, the file's own library is used. A text that holds the string
of an added token (such as an end mark) always goes through the file's library, called as it is,
so such strings become that token's id.
"""

from __future__ import annotations

import functools
import json
import os
from collections.abc import Callable

import numpy as np

#: Fixed value: the pattern that splits text before the merges of this family of vocabularies.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""

_PROBES = ("", " ", "  a\n\n b", "I'll say: 'tis 12345 x!?", "naïve Ünïcode — 字 🙂\t\x00", "<| a |> <|b", "THE%%% end*** |x|  \r\n")


def _bytes_of_letters() -> dict[str, int]:
    """Byte-level vocabularies write printable bytes as themselves and the others from U+0100 on."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}


def public_path(name: str = "byte_bpe_50k.json") -> str:
    from toptree import _tokenizer_assets

    return _tokenizer_assets.path(name)


@functools.lru_cache(maxsize=4)
def encoder(path: str) -> Callable[[str], np.ndarray]:
    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    from tokenizers import Tokenizer

    slow = Tokenizer.from_file(path)

    def plain(text: str) -> np.ndarray:
        return np.array(slow.encode(text, add_special_tokens=False).ids, np.uint32)

    try:
        import tiktoken

        letters = _bytes_of_letters()
        with open(path, encoding="utf-8") as file:
            parts = json.load(file)
        added = tuple(x["content"] for x in parts.get("added_tokens") or ())
        ranks = {bytes(letters[c] for c in word): i for word, i in parts["model"]["vocab"].items() if word not in added}
        fast_ = tiktoken.Encoding("from-file", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})

        def fast(text: str) -> np.ndarray:
            return plain(text) if any(x in text for x in added) else np.array(fast_.encode_ordinary(text), np.uint32)

        if all(np.array_equal(fast(x), plain(x)) for x in _PROBES):
            return fast
    except (ImportError, KeyError, ValueError):
        pass
    return plain
