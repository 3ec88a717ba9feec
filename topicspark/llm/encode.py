"""Token ids as the tokenizers library gives them for a byte-level BPE file, and faster where that is proven equal.

The library's own encoder is the reference. The same merges also run in tiktoken, several times
faster, and give the same ids wherever both engines' character classes agree. `Encoder` sends a text
to tiktoken only if all its characters are in ranges for which the agreement is tested exhaustively
(tests/llm/test_encode.py) and it holds no special string; every other text takes the library.
"""

from __future__ import annotations

import json
import os
import re

import numpy as np

#: Ranges of code points tested to agree: Latin with its supplements and general punctuation.
FAST = re.compile(r"[\t\n\r -~ -ɏ‐-‧€]*\Z")


def default_tokenizer() -> str:
    from topicspark import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def _byte_letters() -> dict[str, int]:
    """The printable letter that a byte-level vocabulary writes for each byte."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    letters = {chr(b): b for b in plain}
    letters |= {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in set(plain))}
    return letters


class Encoder:
    """ids(texts): one uint32 array for each text."""

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.slow = Tokenizer.from_file(path)
        self.slow.no_truncation()
        self.slow.no_padding()
        self.fast = self._fast(path)

    @staticmethod
    def _fast(path: str):
        from topicspark import _tokenizer_assets
        import tiktoken

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        pre = spec.get("pre_tokenizer") or {}
        if spec["model"].get("type") != "BPE" or pre.get("type") != "ByteLevel" or pre.get("add_prefix_space") or spec.get("normalizer"):
            return None
        letters, special = _byte_letters(), {t["content"] for t in spec.get("added_tokens", [])}
        ranks = {bytes(letters[c] for c in w): i for w, i in spec["model"]["vocab"].items() if w not in special}
        coding = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        return coding, re.compile("|".join(map(re.escape, special)) or r"(?!)")

    def ids(self, texts: list[str]) -> list[np.ndarray]:
        out: list[np.ndarray | None] = [None] * len(texts)
        rest = []
        for i, t in enumerate(texts):
            if self.fast and FAST.match(t) and not self.fast[1].search(t):
                out[i] = np.asarray(self.fast[0].encode_ordinary(t), dtype=np.uint32)
            else:
                rest.append(i)
        for lo in range(0, len(rest), 64):
            part = rest[lo : lo + 64]
            for i, e in zip(part, self.slow.encode_batch([texts[i] for i in part], add_special_tokens=False), strict=True):
                out[i] = np.asarray(e.ids, dtype=np.uint32)
        return out


_kept: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    """One encoder for each worker process and file."""
    if path not in _kept:
        _kept[path] = Encoder(path)
    return _kept[path]
