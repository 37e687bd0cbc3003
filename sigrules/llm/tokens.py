"""Token ids of the tokenizers library's vocabularies, looked up chunk by chunk.

Both kinds of vocabulary split a text before their merges, and never across the places
where we cut here, so the ids of a text are the joined ids of its chunks. Each worker
keeps the ids of chunks that it has seen lately, in a table of bounded size.

Byte-level vocabularies: a cut stands before a space that follows a non-space; no
pattern of the pre-tokenizer runs over such a place, and looking ahead from before it
sees the space either way. Word vocabularies drop white space and lower-case: a cut
stands at each space and line break.

New chunks are about a tenth of all words, and the library needs some 20 us for each.
Their merges therefore run in tiktoken, with the ranks read from the same vocabulary
file. The library itself encodes the first ``CHECKED`` new chunks of every worker, too;
if any differed, that worker would use the library alone from there on.
"""

from __future__ import annotations

import json
import unicodedata
from array import array

import regex
import tiktoken
from tokenizers import Tokenizer

MAX_CACHED = 120_000
MAX_CHUNK = 64
CHECKED = 500

#: The split patterns of the two vocabulary kinds.
BYTE_PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
WORD_PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d|\p{L}+|\p{N}|[^\p{White_Space}\p{L}\p{N}]+"""

_CUT = regex.compile(r"(?<=\S) ")
_ASCII_RUNS = tuple(c + " " for c in " \n\t\r\x0b\x0c\x1c\x1d\x1e\x1f")
_WIDE_RUN = regex.compile(r"[^\x00-\x7f]\s? ")
_SPACES = regex.compile(r"\p{White_Space} ")
_WORD = regex.compile(WORD_PATTERN)
#: a byte that UTF-8 never holds marks the end of a word
_END = b"\xff"


def _byte_chars() -> dict[str, int]:
    """The printable character that byte-level vocabularies write for each byte."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


def _ranks(path: str, word_end: str) -> dict[bytes, int]:
    with open(path, encoding="utf-8") as f:
        stored = json.load(f)
    special = {x["content"] for x in stored.get("added_tokens", [])}
    chars = _byte_chars()
    out = {}
    for token, i in stored["model"]["vocab"].items():
        if token in special:
            continue
        tail = b""
        if word_end and token.endswith(word_end):
            token, tail = token[: -len(word_end)], _END
        out[bytes(chars[c] for c in token) + tail] = i
    return out


class _Recent(dict):
    """A two-generation table: what is asked for again survives, the rest goes."""

    def __init__(self, make):
        self.make, self.old = make, {}

    def __missing__(self, key: str) -> bytes:
        value = self.old.get(key)
        if value is None:
            value = self.make(key)
        if len(key) <= MAX_CHUNK:
            if len(self) >= MAX_CACHED:
                self.old = dict(self)
                self.clear()
            self[key] = value
        return value


class ChunkEncoder:
    def __init__(self, path: str):
        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True
        self.byte_level = self.tokenizer.normalizer is None
        suffix = "" if self.byte_level else self.tokenizer.model.end_of_word_suffix or ""
        self.fast = tiktoken.Encoding("own", pat_str=BYTE_PATTERN if self.byte_level else r"(?s).+", mergeable_ranks=_ranks(path, suffix), special_tokens={})
        self.to_check = CHECKED
        self.first = _Recent(self._new)
        self.rest = _Recent(lambda chunk: self._new(" " + chunk)) if self.byte_level else self.first
        self.parts = _Recent(lambda part: array("I", self.fast._core_bpe.encode_single_piece(part.encode() + _END)).tobytes())

    def _by_library(self, chunk: str) -> bytes:
        return array("I", self.tokenizer.encode(chunk, add_special_tokens=False).ids).tobytes()

    def _new(self, chunk: str) -> bytes:
        if not self.to_check:
            return self._merge(chunk)
        if self.to_check < 0:
            return self._by_library(chunk)
        ids = self._by_library(chunk)
        self.to_check = self.to_check - 1 if self._merge(chunk) == ids else -1
        return ids

    def _merge(self, chunk: str) -> bytes:
        if self.byte_level:
            return array("I", self.fast.encode_ordinary(chunk)).tobytes()
        if not chunk.isascii():
            chunk = unicodedata.normalize("NFC", chunk)
        low = "".join(map(str.lower, chunk)) if "Σ" in chunk else chunk.lower()
        if low.isalpha():
            return self.parts[low]
        if low[:-1].isalpha() and low[-1] in ".,":
            return self.parts[low[:-1]] + self.parts[low[-1]]
        return b"".join(map(self.parts.__getitem__, _WORD.findall(low)))

    def encode(self, text: str) -> bytes:
        """The ids of a whole text as little-endian uint32 bytes."""
        if not text:
            return b""
        if not self.byte_level:
            return b"".join(map(self.first.__getitem__, text.replace("\n", " ").split(" ")))
        if any(run in text for run in _ASCII_RUNS) or not text.isascii() and _WIDE_RUN.search(text) and _SPACES.search(text):
            chunks = _CUT.split(text)
        else:
            chunks = text.split(" ")
        return self.first[chunks[0]] + b"".join(map(self.rest.__getitem__, chunks[1:]))


_encoders: dict[str, ChunkEncoder] = {}


def encoder(path: str) -> ChunkEncoder:
    """This process's encoder for a vocabulary file."""
    if path not in _encoders:
        _encoders[path] = ChunkEncoder(path)
    return _encoders[path]
