"""Rank-synchronous BPE over ragged numpy arrays.

All sequences of a batch lie in one array of symbols. A round finds every sequence's
lowest-rank neighbouring pair and merges all places of that pair at once; sequences
without a pair leave the batch. A pair made by a merge always ranks after it, so this
gives the same symbols as merging one place at a time.
"""

from __future__ import annotations

import numpy as np

from tracemine.llm.vocab import ByteBpe

#: Symbols of the sequences that are merged together.
BATCH_SYMBOLS = 1 << 18


def merge(bpe: ByteBpe, symbols: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Merged symbols of all sequences, one after another, and their new sizes."""
    out_size = size.astype(np.int64).copy()
    seq = np.repeat(np.arange(len(size)), size)
    live = np.arange(len(size))
    parts: list[tuple[np.ndarray, np.ndarray]] = []
    none = bpe._probe.NONE
    rank = np.full(len(symbols), none, np.int64)
    if len(symbols) > 1:
        rank[:-1] = np.where(seq[1:] == seq[:-1], bpe.ranks(symbols[:-1], symbols[1:]), none)
    while len(symbols):
        start = np.flatnonzero(np.r_[True, seq[1:] != seq[:-1]])
        low = np.minimum.reduceat(rank, start)
        count = np.diff(np.append(start, len(symbols)))
        done = low == none
        if done.any():
            gone = np.repeat(done, count)
            parts.append((seq[gone], symbols[gone]))
            symbols, seq, rank = symbols[~gone], seq[~gone], rank[~gone]
            low, count = low[~done], count[~done]
            if not len(symbols):
                break
        hit = rank == np.repeat(low, count)
        # Of overlapping places, as in a run of one symbol, every other one merges.
        run = hit.copy()
        run[1:] &= hit[:-1]
        if run.any():
            head = np.maximum.accumulate(np.where(hit & ~run, np.arange(len(hit)), 0))
            hit &= (np.arange(len(hit)) - head) % 2 == 0
        symbols = symbols.copy()
        symbols[hit] = bpe.made[rank[hit]]
        keep = np.ones(len(symbols), bool)
        keep[1:] &= ~hit[:-1]
        fresh = hit[keep]
        symbols, seq, rank = symbols[keep], seq[keep], rank[keep]
        again = fresh.copy()
        again[:-1] |= fresh[1:]
        spot = np.flatnonzero(again)
        spot = spot[spot < len(symbols) - 1]
        same = seq[spot] == seq[spot + 1]
        new = np.full(len(spot), none, np.int64)
        new[same] = bpe.ranks(symbols[spot[same]], symbols[spot[same] + 1])
        rank[spot] = new
        rank[-1] = none
    all_seq = np.concatenate([p[0] for p in parts]) if parts else np.zeros(0, np.int64)
    all_sym = np.concatenate([p[1] for p in parts]) if parts else np.zeros(0, np.int64)
    out_size[live] = np.bincount(all_seq, minlength=len(size))
    return all_sym[np.argsort(all_seq, kind="stable")], out_size


def encode(bpe: ByteBpe, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Symbols of every word, one after another, and the number in each."""
    symbols, sizes, lo = [], [], 0
    while lo < len(words):
        hi, total = lo, 0
        while hi < len(words) and (hi == lo or total + len(words[hi]) <= BATCH_SYMBOLS):
            total += len(words[hi])
            hi += 1
        body = np.frombuffer(b"".join(words[lo:hi]), np.uint8)
        s, n = merge(bpe, bpe.byte_id[body], np.array([len(w) for w in words[lo:hi]], np.int64))
        symbols.append(s)
        sizes.append(n)
        lo = hi
    if not sizes:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    return np.concatenate(symbols), np.concatenate(sizes)
