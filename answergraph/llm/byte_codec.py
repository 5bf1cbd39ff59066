"""Byte-level BPE ids from a tokenizer file, the fast way where it is the same way."""

from __future__ import annotations

import json

import numpy as np

from .common import worker_cache


def vocabulary(path: str | None = None) -> str:
    """The tokenizer file's content, read on the driver: it is small and is sent to the workers."""
    if path is None:
        from answergraph import _tokenizer_assets

        path = _tokenizer_assets.path("byte_bpe_50k.json")
    with open(path, encoding="utf-8") as f:
        return f.read()


def _printable_bytes() -> dict[str, int]:
    """The usual stand-ins of byte-level vocabularies: printable bytes stand for themselves, the others for U+0100 on."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    out = {chr(b): b for b in plain}
    for k, b in enumerate(b for b in range(256) if b not in set(plain)):
        out[chr(0x100 + k)] = b
    return out


class ByteCodec:
    """encode(text) gives the ids that `tokenizers` gives without special tokens added.

    Where the file is plain byte-level BPE (ids in merge order, the usual split pattern, nothing else configured),
    `tiktoken` computes the same ids several times faster; texts that hold a special token's string, and other
    files, go through `tokenizers` itself.
    """

    PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"

    def __init__(self, content: str):
        self.content, self._slow, self.fast = content, None, None
        spec = json.loads(content)
        self.specials = [t["content"] for t in spec.get("added_tokens", [])]
        model, pre = spec["model"], spec.get("pre_tokenizer") or {}
        self.size = 1 + max([*model["vocab"].values(), *(t["id"] for t in spec.get("added_tokens", []))])
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model.get("merges", [])]
        vocab = model.get("vocab", {})
        base = len(vocab) - len(merges) - sum(s in vocab for s in self.specials)
        plain = (
            model.get("type") == "BPE" and spec.get("normalizer") is None and pre.get("type") == "ByteLevel"
            and not pre.get("add_prefix_space") and pre.get("use_regex", True) and not model.get("dropout")
            and not model.get("ignore_merges") and base == 256
            and all(vocab.get(a + b) == base + k for k, (a, b) in enumerate(merges))
        )
        if plain:
            import tiktoken

            stand = _printable_bytes()
            ranks = {bytes(stand[c] for c in t): i for t, i in vocab.items() if t not in self.specials}
            self.fast = tiktoken.Encoding("plain", pat_str=self.PATTERN, mergeable_ranks=ranks, special_tokens={})

    @property
    def slow(self):
        if self._slow is None:
            from tokenizers import Tokenizer

            self._slow = Tokenizer.from_str(self.content)
        return self._slow

    def encode(self, text: str | None) -> np.ndarray:
        if not text:
            return np.empty(0, dtype=np.uint32)
        if self.fast is None or any(s in text for s in self.specials):
            return np.array(self.slow.encode(text, add_special_tokens=False).ids, dtype=np.uint32)
        return self.fast.encode_to_numpy(text, disallowed_special=()).astype(np.uint32)


def codec(content: str) -> ByteCodec:
    return worker_cache(f"byte-codec-{hash(content)}", lambda: ByteCodec(content))
