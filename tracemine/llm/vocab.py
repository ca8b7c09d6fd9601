"""Public byte-level BPE vocabulary as arrays, and the cutting of texts into cacheable chunks."""

from __future__ import annotations

import json
from functools import lru_cache

import numpy as np
import regex

# Fixed value: the pre-token pattern that belongs to the vocabulary file.
PRETOKEN = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+")
#: A run of plain white space and the run of other characters after it. Where a text has
#: no other kind of white space, no pre-token crosses the end of a chunk.
CHUNK = regex.compile(r"[ \t\n\r]*[^ \t\n\r]+|[ \t\n\r]+")
ODD_SPACE = regex.compile(r"[\x0b\x0c\x1c-\x1f\x85\xa0 ᠎ -​    　﻿]")


def byte_letters() -> dict[str, int]:
    """The printable stand-in of each byte in byte-level vocabularies."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    other = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(other)}


class ByteBpe:
    """Vocabulary, merge ranks and special tokens of a byte-level BPE file."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        letters = byte_letters()
        vocab = spec["model"]["vocab"]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.size = max([*vocab.values(), *self.special.values()]) + 1
        self.token_bytes: list[bytes] = [b""] * self.size
        for word, i in vocab.items():
            self.token_bytes[i] = bytes(letters[c] for c in word) if word not in self.special else word.encode()
        for word, i in self.special.items():
            self.token_bytes[i] = word.encode()
        self.byte_id = np.zeros(256, np.int64)
        for c, b in letters.items():
            self.byte_id[b] = vocab[c]
        merges = [m.split(" ") if isinstance(m, str) else m for m in spec["model"]["merges"]]
        keys = np.array([vocab[a] * self.size + vocab[b] for a, b in merges], np.int64)
        made = np.array([vocab[a + b] for a, b in merges], np.int64)
        order = np.argsort(keys, kind="stable")
        self.keys, self.rank, self.made = keys[order], order.astype(np.int64), made
        self._probe = _PairTable(self.keys, self.rank)
        self.split_special = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        inside = np.zeros((256, 256), bool)
        for word, i in vocab.items():
            if word not in self.special:
                b = self.token_bytes[i]
                inside[list(b[:-1]), list(b[1:])] = True
        #: inside[a, b]: some token holds byte b right after byte a.
        self.inside = inside

    def ranks(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Merge rank of each neighbouring pair; a number above all ranks where there is none."""
        return self._probe.look(left * self.size + right)

    def pieces(self, text: str) -> list[str]:
        """The text between special strings and these strings, as the library finds them."""
        return [p for p in self.split_special.split(text) if p] if self.split_special and any(s in text for s in self.special) else [text] if text else []


class _PairTable:
    """Open addressing over pair keys, looked up a whole array at a time."""

    NONE = 1 << 40

    def __init__(self, keys: np.ndarray, values: np.ndarray):
        self.bits = int(len(keys) * 8).bit_length()
        self.key = np.full(1 << self.bits, -1, np.int64)
        self.value = np.full(1 << self.bits, self.NONE, np.int64)
        todo, step = np.arange(len(keys)), 0
        while len(todo):
            at = self._slot(keys[todo], step)
            free = self.key[at] == -1
            _, first = np.unique(np.where(free, at, -1 - np.arange(len(at))), return_index=True)
            take = first[free[first]]
            self.key[at[take]], self.value[at[take]] = keys[todo[take]], values[todo[take]]
            rest = np.ones(len(todo), bool)
            rest[take] = False
            # A slot that another key holds sends its loser on to the next step.
            todo = todo[rest]
            step += 1
        self.steps = step

    def _slot(self, keys: np.ndarray, step: int) -> np.ndarray:
        return (((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64) + step) & ((1 << self.bits) - 1)

    def look(self, keys: np.ndarray) -> np.ndarray:
        at = self._slot(keys, 0)
        out = np.where(self.key[at] == keys, self.value[at], self.NONE)
        todo = np.flatnonzero((self.key[at] != keys) & (self.key[at] != -1))
        for step in range(1, self.steps):
            if not len(todo):
                break
            at = self._slot(keys[todo], step)
            hit = self.key[at] == keys[todo]
            out[todo[hit]] = self.value[at[hit]]
            todo = todo[~hit & (self.key[at] != -1)]
        return out


@lru_cache(maxsize=4)
def byte_bpe(path: str) -> ByteBpe:
    return ByteBpe(path)


def chunks(text: str) -> list[str]:
    """Parts of a text without special strings that encode independently of each other."""
    return [text] if ODD_SPACE.search(text) else CHUNK.findall(text)
