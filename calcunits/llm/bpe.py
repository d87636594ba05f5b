"""Exact byte-level BPE ids of the ``tokenizers`` library, through the faster of two installed encoders where both agree.

The vocabulary file is read where the encoder runs; its path is a parameter. Texts made of plain Latin characters go to
``tiktoken`` with the same merges; every other text (special strings, other scripts, rare blanks, runs of thousands of
characters without a break) goes to ``tokenizers`` itself, so the ids are those of ``tokenizers`` for every text.
"""

from __future__ import annotations

import functools
import hashlib
import json
import os
import re

import numpy as np

os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")

#: Characters on whose classes both regex engines agree (letters of Latin, digits, ASCII marks, usual blanks), in runs that are not huge.
_PLAIN = re.compile(r"[\t\n\r\x20-\x7e¡-¬®-ſ]*\Z")
_HUGE_RUN = re.compile(r"\S{4000}|\s{400}")
#: Fixed value: the split pattern of this byte-level vocabulary (as its file's byte-level pre-tokenizer applies it).
_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def _byte_of() -> dict[str, int]:
    """The printable character that stands for each byte in byte-level vocabularies, inverted."""
    shown = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}


class ByteBPE:
    """``ids(texts)``: one unsigned 32-bit array per text; begin, end and added special tokens are never added."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.exact = Tokenizer.from_file(path)
        self.exact.no_truncation()
        self.exact.no_padding()
        self.fast, self.special = None, None
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        added = [t["content"] for t in spec.get("added_tokens", [])]
        self.special = re.compile("|".join(map(re.escape, added))) if added else None
        pre = spec.get("pre_tokenizer") or {}
        model = spec["model"]
        plain = spec.get("normalizer") is None and pre.get("type") == "ByteLevel" and not pre.get("add_prefix_space") and pre.get("use_regex", True)
        if plain and model.get("type") == "BPE" and not model.get("dropout") and not model.get("ignore_merges"):
            self.fast = self._same_merges(model, set(added))

    @staticmethod
    def _same_merges(model: dict, added: set[str]):
        """A ``tiktoken`` encoder if ids rank the merges, else None."""
        import tiktoken

        vocab, byte = model["vocab"], _byte_of()
        merged = ["".join(m) if isinstance(m, list) else m.replace(" ", "", 1) for m in model["merges"]]
        ids = [vocab[m] for m in merged]
        if ids != sorted(ids) or len(set(ids)) != len(ids) or (ids and max(vocab[c] for c in byte) > ids[0]):
            return None
        ranks = {bytes(byte[c] for c in token): i for token, i in vocab.items() if token not in added}
        return tiktoken.Encoding("same-merges", pat_str=_PATTERN, mergeable_ranks=ranks, special_tokens={})

    def ids(self, texts: list[str | None]) -> list[np.ndarray]:
        out: list[np.ndarray] = []
        for text in texts:
            text = text or ""
            if self.fast is not None and _PLAIN.match(text) and not _HUGE_RUN.search(text) and not (self.special and self.special.search(text)):
                out.append(np.array(self.fast.encode_ordinary(text), dtype="<u4"))
            else:
                out.append(np.array(self.exact.encode(text, add_special_tokens=False).ids, dtype="<u4"))
        return out


@functools.lru_cache(maxsize=2)
def encoder(path: str) -> ByteBPE:
    """One encoder per Python worker."""
    return ByteBPE(path)


def version_digest(path: str) -> str:
    """Digest of the vocabulary file and of the library's version: counts of another version are never reused."""
    import tokenizers

    with open(path, "rb") as f:
        return hashlib.sha256(f.read() + b"\0tokenizers " + tokenizers.__version__.encode()).hexdigest()
