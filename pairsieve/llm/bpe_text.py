"""Whole texts to token ids by a public vocabulary file, through a bounded cache of text chunks.

Neither pre-tokenizer looks across a blank that a non-blank follows, so a text is cut there and each distinct chunk is
tokenized once per worker. A chunk that holds a character outside the checked range is encoded by the tokenizers library; special-token
strings are cut out first, as the library does. The ids are the library's in every case.
"""

from __future__ import annotations

import json
import re
from array import array
from functools import lru_cache

import numpy as np
import regex
import tiktoken
from tokenizers import Tokenizer

#: Fixed value: the byte-level pre-tokenizer's public pattern.
BYTE_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
CACHE = 500_000
#: Characters for which cutting at blanks, lower-casing and normalising are the same in Python and in the library.
_PLAIN = "\t\n\r\x20-\x7e\xa1-\xa7\xa9\xab\xac\xae\xb1\xb6\xb7\xbb\xbf-\xffĀ-įĹ-ňŊ-ž‐-―‘-‟†-•…€"
ODD = re.compile(f"[^{_PLAIN}]")
#: Blanks that some of the libraries here do not take for one.
_ODD_BLANK = re.compile("[\x1c-\x1f\x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]")
_BEFORE_WORD = re.compile(r" (?=\S)")


def alphabet() -> list[str]:
    """The byte-level alphabet: printable Latin-1 bytes stand for themselves, the others for U+0100 onwards in order."""
    own = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = iter(range(0x100, 0x200))
    own_set = set(own)
    return [chr(b) if b in own_set else chr(next(rest)) for b in range(256)]


@lru_cache(4)
def library(path: str) -> Tokenizer:
    tok = Tokenizer.from_file(path)
    tok.no_truncation()
    tok.no_padding()
    return tok


class _Chunks(dict):
    """Chunk (without ``lead``) -> ids of ``lead`` + chunk as little-endian unsigned 32-bit bytes."""

    def __init__(self, owner: ByteIds, lead: str):
        super().__init__()
        self.owner, self.lead = owner, lead

    def __missing__(self, chunk: str) -> bytes:
        if self.lead and (not chunk or chunk[0].isspace()):
            raise _InnerBlank
        if len(self) >= self.owner.cap:
            self.clear()
        ids = self.owner.encode(self.lead + chunk)
        if len(chunk) < 64:
            self[chunk] = ids
        return ids


class _InnerBlank(Exception):
    """A blank that another blank or the end follows: such a text is cut by pattern."""


class ByteIds:
    """Ids of whole texts by a byte-level BPE file; texts are cut before blanks, chunks are looked up or encoded once."""

    def __init__(self, path: str, cache: int = CACHE):
        self.path, self.cap, self.lib = path, cache, library(path)
        with open(path) as f:
            spec = json.load(f)
        back = {c: b for b, c in enumerate(alphabet())}
        ranks = {bytes(back[c] for c in t): i for t, i in spec["model"]["vocab"].items()}
        self.special = {t["content"]: np.array([t["id"]], dtype="<u4").tobytes() for t in spec["added_tokens"]}
        self.cut = re.compile("|".join(f"({re.escape(s)})" for s in sorted(self.special, key=len, reverse=True))) if self.special else None
        self.core = tiktoken.Encoding("chunks", pat_str=BYTE_PATTERN, mergeable_ranks={k: v for k, v in ranks.items() if k.decode("utf-8", "ignore") not in self.special}, special_tokens={})._core_bpe
        self.head, self.after = _Chunks(self, ""), _Chunks(self, " ")

    def encode(self, chunk: str) -> bytes:
        """Ids of one chunk: the library's own where its pattern might know other characters than the fast one's."""
        if ODD.search(chunk):
            return np.array(self.lib.encode(chunk, add_special_tokens=False).ids, dtype="<u4").tobytes()
        return array("I", self.core.encode_ordinary(chunk)).tobytes()

    def _plain(self, text: str) -> bytes:
        if not text:
            return b""
        try:
            head, *rest = text.split(" ")
            return (self.head[head] if head else b"") + b"".join(map(self.after.__getitem__, rest))
        except _InnerBlank:
            head, *rest = _BEFORE_WORD.split(text)
            return (self.head[head] if head else b"") + b"".join(map(self.after.__getitem__, rest))

    def ids(self, text: str | None) -> bytes:
        """Ids of the whole text (null: none)."""
        if not text:
            return b""
        if self.cut is None or not any(s in text for s in self.special):
            return self._plain(text)
        return b"".join([self.special[x] if x in self.special else self._plain(x) for x in self.cut.split(text) if x])


#: Fixed value: the word-level file's public split pattern; what it does not match is dropped.
WORD_PATTERN = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")
@lru_cache(4)
def word_spec(path: str) -> dict:
    """Vocabulary, merges, byte alphabet and special tokens of a word-level BPE file."""
    with open(path) as f:
        spec = json.load(f)
    return {"vocab": spec["model"]["vocab"], "merges": [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in spec["model"]["merges"]], "end": spec["model"]["end_of_word_suffix"], "special": spec["added_tokens"]}


class WordCutter:
    """Texts to groups between blanks, and groups to pre-tokens (UTF-8), as a word-level BPE file's library does.

    A special-token string is a group and a pre-token of its own. Groups with a character outside the checked range pass the library's
    own normaliser and pre-tokenizer, which look at nothing beyond a blank.
    """

    def __init__(self, path: str):
        self.lib = library(path)
        self.special = {t["content"]: np.array([t["id"]], dtype="<u4").tobytes() for t in word_spec(path)["special"]}
        self.cut = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self.back = {c: b for b, c in enumerate(alphabet())}

    def groups(self, text: str) -> list[str]:
        if self.cut is not None and any(s in text for s in self.special):
            return [g for x in self.cut.split(text) for g in ([x] if x in self.special else self._plain(x))]
        return self._plain(text)

    @staticmethod
    def _plain(text: str) -> list[str]:
        return text.split(" ") if _ODD_BLANK.search(text) else text.split()

    def words(self, group: str) -> list[bytes]:
        if group in self.special:
            return [group.encode()]
        if ODD.search(group):
            found = self.lib.pre_tokenizer.pre_tokenize_str(self.lib.normalizer.normalize_str(group))
            return [bytes(map(self.back.__getitem__, w)) for w, _ in found]
        return [w.encode() for w in WORD_PATTERN.findall(group.lower())]


@lru_cache(2)
def byte_ids(path: str) -> ByteIds:
    return ByteIds(path)
