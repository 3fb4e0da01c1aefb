"""Token ids of texts by a public byte-level BPE vocabulary."""

from __future__ import annotations

import base64
import json
import os
from functools import cache, cached_property

import numpy as np
import regex

os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")

#: Characters for which every Unicode version splits alike: the rank encoder takes only these.
UNUSUAL = regex.compile("[^\t\n\r\x20-\x7e¡-ɏ]")


class ByteBpe:
    """``ids(text)`` equals the tokenizer's ids of the whole text.

    The same vocabulary comes as merge ranks, for which a much faster encoder is at hand. It takes
    texts of usual characters; texts with others, or with the text of a special token,
    go to the tokenizer itself.
    """

    def __init__(self, path: str, ranks: str | None, pattern: str) -> None:
        self.path = path
        with open(path) as f:
            self.special = [t["content"] for t in json.load(f)["added_tokens"]]
        self.encoder = None
        if ranks:
            import tiktoken

            with open(ranks, "rb") as f:
                held = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
            self.encoder = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=held, special_tokens={})

    @cached_property
    def tokenizer(self):
        """Loaded for the first unusual text: most workers never hold it."""
        from tokenizers import Tokenizer

        return Tokenizer.from_file(self.path)

    def ids(self, text: str) -> np.ndarray:
        if not text:
            return np.empty(0, np.uint32)
        if self.encoder is None or UNUSUAL.search(text) or any(s in text for s in self.special):
            return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, np.uint32)
        return self.encoder.encode_to_numpy(text, disallowed_special=()).astype(np.uint32)


@cache
def byte_bpe(path: str | None = None) -> ByteBpe:
    """The tokenizer of one Python worker. Default: the 50k vocabulary installed on every node."""
    from spark_er import _tokenizer_assets

    if path:
        return ByteBpe(path, None, _tokenizer_assets.PATTERN)
    return ByteBpe(_tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
