"""Byte-level BPE as the tokenizers library gives it, fast: a rank-based encoder for ordinary text, the library itself
where the two could part or where the encoder is slow.

Both split text by the same pattern and merge by the same ranks, and agree on every code point (a test goes through
them).  They part on the special string, which the library by default reads as one token; and the encoder's time
grows with the square of a pre-token's length.  Only such texts go through the library.
"""

from __future__ import annotations

import base64
import json
import os
from functools import cached_property

import numpy as np
from graphsieve import _tokenizer_assets
import regex

#: Pre-tokens of this many characters or more go through the library.
LONG = 2000
#: Below this code point, and in no other range, the splitting pattern of the regex module classes every character as the library does.
SAFE_BELOW = 0x0530


class ByteBpe:
    """Ids and pre-tokens of texts; one for each worker process."""

    def __init__(self, json_path: str | None = None, ranks_path: str | None = None):
        import tiktoken

        self.json_path = json_path or _tokenizer_assets.path("byte_bpe_50k.json")
        with open(ranks_path or _tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.fast = tiktoken.Encoding("byte_bpe_50k", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.fast._mergeable_ranks = {}  # the encoder has its own copy
        with open(self.json_path, encoding="utf-8") as f:
            self.special = [t["content"] for t in json.load(f)["added_tokens"]]
        self.split = regex.compile(_tokenizer_assets.PATTERN).findall
        self.unsafe = regex.compile(f"[^\\x00-{chr(SAFE_BELOW - 1)}\\u2010-\\u203a\\u20ac\\u3041-\\u3096\\u30a1-\\u30fa\\u4e00-\\u9fa5\\uac00-\\ud7a3\\U0001f300-\\U0001f5ff\\U0001f600-\\U0001f64f]").search

    @cached_property
    def library(self):
        """Loaded only where a text needs it: a worker keeps it from then on."""
        from tokenizers import Tokenizer

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        return Tokenizer.from_file(self.json_path)

    def by_library(self, text: str) -> bool:
        return any(s in text for s in self.special) or len(text) >= LONG and (max(map(len, text.split()), default=0) >= LONG or " " * LONG in text or "\n" * LONG in text)

    def ids(self, text: str) -> np.ndarray:
        if self.by_library(text):
            return np.array(self.library.encode(text, add_special_tokens=False).ids, dtype="<u4")
        return self.fast.encode_to_numpy(text, disallowed_special=()).astype("<u4", copy=False)

    def pretokens(self, text: str) -> tuple[list[str], int]:
        """The text's pre-tokens, and how many special strings stand between them."""
        specials, parts = 0, [text]
        for s in self.special:
            if s in text:
                cut = [p.split(s) for p in parts]
                specials += sum(len(c) - 1 for c in cut)
                parts = [x for c in cut for x in c]
        out: list[str] = []
        for p in parts:
            if self.unsafe(p) is None:
                out += self.split(p)
            else:
                out += [p[a:b] for _, (a, b) in self.library.pre_tokenizer.pre_tokenize_str(p)]
        return out, specials

    def pieces(self, pretoken: str) -> int:
        """How many ids one pre-token makes."""
        if len(pretoken) >= LONG:
            return len(self.library.encode(pretoken, add_special_tokens=False).ids)
        return len(self.fast.encode_ordinary(pretoken))


_held: dict[tuple, ByteBpe] = {}


def byte_bpe(json_path: str | None = None, ranks_path: str | None = None) -> ByteBpe:
    if (key := (json_path, ranks_path)) not in _held:
        _held[key] = ByteBpe(json_path, ranks_path)
    return _held[key]
