"""Token ids of whole texts from public vocabulary files."""

from __future__ import annotations

import base64
import os
import re
from collections.abc import Iterable, Iterator

import numpy as np

from .shared import KEPT

#: Characters up to here are classed alike by both tokenizer libraries.
_PLAIN = re.compile("[^\x00-ɏ]")
_SPECIAL = "<|endoftext|>"


def default_vocabulary() -> str:
    from steadyframe import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


class Encoder:
    """ids of texts as ``tokenizers`` gives them for a byte-level BPE file.

    Where the file lies beside the same vocabulary as ranks, texts of Latin letters without
    special strings go through ``tiktoken``, which is several times faster and gives the same ids;
    all others go through ``tokenizers``. Nothing is added to a text.
    """

    def __init__(self, path: str) -> None:
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.exact = Tokenizer.from_file(path)
        self.fast = None
        ranks = re.sub(r"\.json$", ".tiktoken", path)
        if ranks != path and os.path.exists(ranks):
            from steadyframe import _tokenizer_assets
            import tiktoken

            with open(ranks, "rb") as f:
                table = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
            self.fast = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=table, special_tokens={})

    def ids(self, text: str | None) -> np.ndarray:
        if not text:
            return np.zeros(0, dtype=np.uint32)
        if self.fast is None or len(text) > 1 << 20 or _SPECIAL in text or _PLAIN.search(text):
            return np.array(self.exact.encode(text, add_special_tokens=False).ids, dtype=np.uint32)
        return np.array(self.fast.encode_ordinary(text), dtype=np.uint32)


def encoder(path: str) -> Encoder:
    """One encoder per worker process and file, kept under the path."""
    if path not in KEPT:
        KEPT[path] = Encoder(path)
    return KEPT[path]


def encoded(texts: Iterable[str | None], path: str) -> Iterator[np.ndarray]:
    e = encoder(path)
    return (e.ids(t) for t in texts)
