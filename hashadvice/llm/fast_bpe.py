"""Public tokenizers, remembered word by word.

A byte-pair model works on one pre-token at a time, so ids of a text are the ids of its
pre-tokens in turn. Texts of common Latin characters are split here and each different pre-token
is encoded once; any other text goes to the library whole. Ids are the library's own.
"""

from __future__ import annotations

import json
import os
import re
import sys
from array import array

import numpy as np

from .common import kept

#: The two splitting patterns of the public tokenizer files, for characters up to
#: U+024F (letters, numbers, white space), and the characters for which they hold.
#: Letters, the most frequent, are tried first; no other part begins with one.
LETTER, NUMBER, SPACE = "A-Za-zªµºÀ-ÖØ-öø-ɏ", "0-9²³¹¼-¾", "\t-\r \u0085 "
SHORT = "'s|'t|'re|'ve|'m|'ll|'d"
WORD = re.compile(rf"[{LETTER}]+|{SHORT}|[{NUMBER}]|[^{SPACE}{LETTER}{NUMBER}]+")
BYTE = re.compile(rf" ?[{LETTER}]+|{SHORT}| ?[{NUMBER}]+| ?[^{SPACE}{LETTER}{NUMBER}]+|[{SPACE}]+(?![^{SPACE}])|[{SPACE}]+")
OTHER = re.compile("[^\t-\r -įı-ɏ]")
#: Pre-tokens kept at most; beyond it those not met for longest are forgotten.
#: Longer pre-tokens than LONG are encoded as trees of halves and not remembered.
MOST, LONG = 400_000, 256


def vocabulary(name: str) -> str:
    """Where a public tokenizer file is; an existing path stands for itself."""
    if os.path.sep in name:
        return name
    from hashadvice import _tokenizer_assets

    return _tokenizer_assets.path(name)


IDS = np.dtype("<u4")


def as_bytes(ids: list[int]) -> bytes:
    return array("I", ids).tobytes() if sys.byteorder == "little" else np.array(ids, IDS).tobytes()


class Known(dict):
    """pre-token -> its ids, found by ``encode`` at the first use and remembered.

    Two halves: when the younger one is full it becomes the older one, from which pre-tokens that
    are met again move up, so frequent ones stay. Long ones stay until ``forget``."""

    def __init__(self, encode):
        self.encode, self.older, self.passing = encode, {}, {}

    def __missing__(self, word: str) -> bytes:
        if len(word) > LONG:
            if word not in self.passing:
                self.passing[word] = self.encode(word)
            return self.passing[word]
        found = self.older.get(word)
        if found is None:
            found = self.encode(word)
        if len(self) >= MOST // 2:
            self.older = dict(self)
            self.clear()
        self[word] = found
        return found

    def forget(self) -> None:
        self.passing.clear()


class Encoder:
    """ids of whole texts, as the library gives them without added special tokens."""

    def __init__(self, name: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        path = vocabulary(name)
        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        with open(path, encoding="utf-8") as f:
            kind = json.load(f)
        self.lower = kind["normalizer"] is not None
        self.pattern = WORD if self.lower else BYTE
        self.known = Known(self.one)
        self.table = dict(enumerate(self.alphabet()))
        if not self.lower:
            names = self.tokenizer.get_vocab(with_added_tokens=True)
            back = {c: b for b, c in enumerate(self.alphabet())}
            self.bytes = [b""] * (max(names.values()) + 1)
            for token, i in names.items():
                self.bytes[i] = bytes(back[c] for c in token)

    def alphabet(self) -> list[str]:
        """The 256 characters that stand for bytes: printable ones for themselves, others from 256 on."""
        plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
        other = iter(range(256, 512))
        return [chr(b) if b in plain else chr(next(other)) for b in range(256)]

    def decode(self, ids: bytes) -> str:
        """Text of byte-level ids, special ones included."""
        return b"".join(map(self.bytes.__getitem__, np.frombuffer(ids, IDS).tolist())).decode("utf-8", "replace")

    def model_ids(self, mapped: str) -> list[int]:
        return [t.id for t in self.tokenizer.model.tokenize(mapped)]

    def tree(self, mapped: str) -> list[int]:
        """ids of one long pre-token in byte characters: halves apart, then joined."""
        if len(mapped) <= LONG:
            return self.model_ids(mapped)
        half = len(mapped) // 2
        return self.join(mapped[:half], self.tree(mapped[:half]), mapped[half:], self.tree(mapped[half:]))

    def join(self, left: str, a: list[int], right: str, b: list[int], window: int = 4) -> list[int]:
        """Re-encode a window of tokens around the cut, wider until its ends are both sides' own.

        A sequence of tokens is the encoding of its text exactly if each pair of neighbours is
        that of theirs, so equal tokens at both ends of the window leave all pairs in order."""
        while True:
            i, j = max(0, len(a) - window), min(len(b), window)
            reach = sum(len(self.bytes[t]) for t in a[i:]), sum(len(self.bytes[t]) for t in b[:j])
            mid = self.model_ids(left[len(left) - reach[0] :] + right[: reach[1]])
            if (i == 0 or mid[:2] == a[i : i + 2]) and (j == len(b) or mid[-2:] == b[j - 2 : j]):
                return a[:i] + mid + b[j:]
            window *= 2

    def one(self, word: str) -> bytes:
        """ids of one pre-token, by the model alone in byte characters; long ones as trees."""
        if self.lower and len(word) > LONG:
            return self.whole(word)
        mapped = word if word.isascii() and word.isalnum() else word.encode().decode("latin-1").translate(self.table)
        return as_bytes(self.model_ids(mapped) if len(word) <= LONG else self.tree(mapped))

    def split(self, text: str) -> list[str] | None:
        """Pre-tokens, or None if the library must split."""
        if "<|" in text or OTHER.search(text):
            return None
        return self.pattern.findall(text.lower() if self.lower else text)

    def whole(self, text: str) -> bytes:
        return as_bytes(self.tokenizer.encode(text, add_special_tokens=False).ids)

    def encode_all(self, texts: list[str]) -> list[bytes]:
        """ids of each text, as little-endian unsigned 32-bit integers."""
        known, out = self.known.__getitem__, []
        for t in texts:
            words = self.split(t)
            out.append(self.whole(t) if words is None else b"".join(map(known, words)))
        self.known.forget()
        return out


_encoders: dict[str, Encoder] = kept("bpe")


def encoder(name: str) -> Encoder:
    """One encoder for a worker process."""
    if name not in _encoders:
        _encoders[name] = Encoder(name)
    return _encoders[name]
