"""Exact token ids of the public tokenizers with a memo of pre-token results.

The libraries split a text by a fixed pattern and encode every part on its own,
so the ids of a text are the joined ids of its parts. Parts repeat a lot: a
bounded memo holds what the library gave for each. Texts with characters for
which this module does not state the pattern's classes, or with a special
string, go to the library as a whole.
"""

from __future__ import annotations

import base64
import re

import numpy as np

#: Letters and numbers among the characters of the short way (fixed values, from the Unicode classes L and N).
_L = "A-Za-zªµºÀ-ÖØ-öø-ſ"
_N = "0-9²³¹¼-¾"
_ODD = re.compile("[^\t\n\r -~¡-įı-ſ‐-‧€]")
_GAP = re.compile(r"(?<=[ \n\t])(?=[A-Za-z0-9])")

#: Entries of a memo before it starts anew.
MEMO = 500_000


def tokenizer_path(name: str, folder: str | None = None) -> str:
    if folder:
        return f"{folder}/{name}"
    from nullfuse import _tokenizer_assets

    return _tokenizer_assets.path(name)


def split_long(text: str, limit: int) -> list[str]:
    """Parts of about limit characters that end in white space before an ASCII
    letter or digit: no pattern of the vocabularies joins what lies on both sides."""
    parts, at = [], 0
    while len(text) - at > limit:
        cut = _GAP.search(text, at + limit)
        if not cut:
            break
        parts.append(text[at : cut.start()])
        at = cut.start()
    return [*parts, text[at:]]


class LowerWordLengths:
    """Numbers of tokens by the lower-casing word BPE (white space is dropped)."""

    special = ("<|startoftext|>", "<|endoftext|>")
    pattern = re.compile(f"'(?:s|t|re|ve|m|ll|d)|[{_L}]+|[{_N}]|[^\\s{_L}{_N}]+")

    def __init__(self, path: str, long_text: int = 1 << 20):
        from tokenizers import Tokenizer

        self.library, self.memo, self.long_text = Tokenizer.from_file(path), {}, long_text
        self.library.no_truncation()
        self.library.no_padding()

    def whole(self, text: str) -> int:
        parts = [text] if any(s in text for s in self.special) else split_long(text, self.long_text)
        return sum(len(e) for e in self.library.encode_batch_fast(parts, add_special_tokens=False))

    def count(self, texts: list[str]) -> list[int]:
        parts = [None if _ODD.search(t) or any(s in t for s in self.special) else self.pattern.findall(t.lower()) for t in texts]
        memo = self.memo
        if len(memo) > MEMO:
            memo.clear()
        new = list({p for one in parts if one for p in one if p not in memo})
        memo.update(zip(new, map(len, self.library.encode_batch_fast(new, add_special_tokens=False)), strict=True))
        return [self.whole(t) if p is None else sum(map(memo.__getitem__, p)) for t, p in zip(texts, parts, strict=True)]


class ByteIds:
    """Ids of the byte-level BPE as little-endian unsigned 32-bit bytes.

    The rank file holds the same vocabulary and merges as the JSON file, and
    encodes a list of new parts faster; a line break parts them, whose id no
    other part holds.
    """

    special = ("<|endoftext|>",)
    pattern = re.compile(f" ?[{_L}]+|'(?:s|t|re|ve|m|ll|d)| ?[{_N}]+| ?[^\\s{_L}{_N}]+|\\s+(?!\\S)|\\s+")

    def __init__(self, json_path: str, ranks_path: str):
        from nullfuse import _tokenizer_assets
        import tiktoken
        from tokenizers import Tokenizer

        with open(ranks_path, "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        self.ranked = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.library, self.memo, self.line = Tokenizer.from_file(json_path), {}, ranks[b"\n"]
        self.library.no_truncation()
        self.library.no_padding()

    def whole(self, text: str) -> bytes:
        return np.array(self.library.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def learn(self, new: list[str]) -> None:
        blank = [p for p in new if p.isspace()]
        new = [p for p in new if not p.isspace()]
        for p in blank:
            self.memo[p] = np.array(self.ranked.encode_ordinary(p), "<u4").tobytes()
        if new:
            ids = np.array(self.ranked.encode_ordinary("\n".join(new)), "<u4")
            ends = np.append(np.flatnonzero(ids == self.line), len(ids)) * 4
            raw, at = ids.tobytes(), 0
            for p, end in zip(new, ends.tolist(), strict=True):
                self.memo[p] = raw[at:end]
                at = end + 4

    def encode(self, texts: list[str]) -> list[bytes]:
        parts = [None if _ODD.search(t) or any(s in t for s in self.special) else self.pattern.findall(t) for t in texts]
        memo = self.memo
        if len(memo) > MEMO:
            memo.clear()
        self.learn(list({p for one in parts if one for p in one if p not in memo}))
        return [self.whole(t) if p is None else b"".join(map(memo.__getitem__, p)) for t, p in zip(texts, parts, strict=True)]
