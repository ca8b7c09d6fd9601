"""Packing of documents into sequences of a fixed token capacity by best-two-fit.

Only lengths matter to a packing, and there are at most ``capacity`` different ones, so
the plan is made on their histogram: a greedy fill takes the largest piece that fits, then
the bin's smallest piece gives way to two unpacked ones that fit its expanded gap more
tightly. The pattern is used as often as the pieces last. The plan's size depends on the
capacity, not on the documents; pieces find their place in it by their rank among pieces of
their length, counted per partition first, so no length gathers in one task.

Edge cases: a null or empty text is one piece with the end id alone; repeated rows are
packed one by one; a text longer than the capacity is cut, its last piece may be short.
"""

from __future__ import annotations

import json
import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache
from operator import add

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tracemine.llm.common import cut, stage, texts

CAPACITY = 2048
#: Words whose ids a worker remembers (some 200 bytes each); the memory is emptied when it is full.
REMEMBERED = 1_000_000
#: New words that go to the library at once, with a special token between them.
TOGETHER = 256
MARK = "<|startoftext|>"
PIECE = "doc_id long, piece int, start long, length long, ids_crc32 long, ids binary"


class WordEncoder:
    """Ids of texts by a vocabulary in which white space only separates words.

    Words a worker has met are remembered. New words of plain letters and a tail of
    punctuation are looked up by their two parts, as the vocabulary's pattern cuts there;
    unknown letter parts go to the library many at once, and their ids are told apart by the
    end-of-word mark that closes each. All other words go to the library as they stand.
    """

    def __init__(self, path: str):
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer, pre_tokenizers

        self.whole = Tokenizer.from_file(path)
        self.whole.no_truncation()
        self.whole.no_padding()
        spec = json.loads(self.whole.to_str())
        self.mark = self.whole.token_to_id(MARK)
        steps = [n["type"] for n in (spec["normalizer"] or {}).get("normalizers", [])]
        suffix = spec["model"].get("end_of_word_suffix")
        self.parted = steps == ["NFC", "Replace", "Lowercase"] and bool(suffix)
        if self.parted:
            self.letters = Tokenizer(self.whole.model)
            self.letters.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
            vocab = self.whole.get_vocab()
            self.closes = np.zeros(max(vocab.values()) + 1, bool)
            for word, i in vocab.items():
                self.closes[i] = word.endswith(suffix)
        self.words: dict[str, bytes] = {}
        self.parts: dict[str, bytes] = {}

    def _alone(self, words: list[str]) -> dict[str, bytes]:
        out = {}
        joined = [w for w in words if MARK not in w]
        for lo in range(0, len(joined), TOGETHER):
            some = joined[lo : lo + TOGETHER]
            ids = np.array(self.whole.encode(MARK.join(some), add_special_tokens=False).ids, "<u4")
            edge = np.flatnonzero(ids == self.mark)
            body = ids.tobytes()
            out.update((w, body[4 * a : 4 * b]) for w, a, b in zip(some, [0, *(edge + 1).tolist()], [*edge.tolist(), len(ids)], strict=True))
        for w in words:
            if MARK in w:
                out[w] = np.array(self.whole.encode(w, add_special_tokens=False).ids, "<u4").tobytes()
        return out

    def _letter_parts(self, cores: list[str]) -> None:
        for lo in range(0, len(cores), TOGETHER):
            some = cores[lo : lo + TOGETHER]
            ids = np.array(self.letters.encode(" ".join(some), add_special_tokens=False).ids, "<u4")
            edge = (np.flatnonzero(self.closes[ids]) + 1).tolist()
            body = ids.tobytes()
            self.parts.update((w, body[4 * a : 4 * b]) for w, a, b in zip(some, [0, *edge[:-1]], edge, strict=True))

    def _learn(self, new: list[str]) -> None:
        if not self.parted:
            self.words.update(self._alone(new))
            return
        if len(self.parts) > REMEMBERED:
            self.parts.clear()
        whole, cores, tails, rest = [], [], [], []
        for w, m in zip(new, map(PARTED.fullmatch, new), strict=True):
            if m is None:
                rest.append(w)
            else:
                core, tail = m.groups()
                whole.append(w)
                cores.append(core.lower())
                tails.append(tail)
        self._letter_parts(list(set(cores).difference(self.parts)))
        self.parts.update(self._alone(list(set(tails).difference(self.parts))))
        get = self.parts.__getitem__
        self.words.update(zip(whole, map(add, map(get, cores), map(get, tails)), strict=True))
        self.words.update(self._alone(rest))

    def encode(self, batch: list[str]) -> list[bytes]:
        """Ids (little-endian unsigned 32-bit) of each text, without special tokens added."""
        cut = [t.translate(_PLAIN).split(" ") if ODD.search(t) else t.split() for t in batch]
        if len(self.words) > REMEMBERED:
            self.words.clear()
        self._learn(list(set().union(*cut).difference(self.words)))
        get = self.words.__getitem__
        return [b"".join(map(get, p)) for p in cut]


@lru_cache(maxsize=4)
def word_encoder(path: str) -> WordEncoder:
    return WordEncoder(path)


def encode_batch(path: str, batch: list[str]) -> list[bytes]:
    return word_encoder(path).encode(batch)


#: Letters that are their own normal form, and punctuation that starts no contraction.
PARTED = re.compile(r"([A-Za-zÀ-ÖØ-öø-ÿ]+)([!-&(-/:-@\[-`{-~]*)")
#: Characters that str.split takes for white space and the vocabulary's pattern does not.
ODD = re.compile(r"[\x1c-\x1f]")
_PLAIN = {c: " " for c in (9, 10, 11, 12, 13)}


def _pieces(path: str, capacity: int, end_id: int, with_ids: bool):
    closing = np.array([end_id], "<u4").tobytes()

    def cut_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        step = 4 * capacity
        for batch in batches:
            text, ids = batch["text"].to_pylist(), batch["doc_id"].to_pylist()
            lo = 0
            while lo < len(text):
                hi, size = lo, 0
                while hi < len(text) and (hi == lo or size + len(text[hi]) < 2_000_000):
                    size += len(text[hi])
                    hi += 1
                rows: list[tuple] = []
                for doc, body in zip(ids[lo:hi], encode_batch(path, text[lo:hi]), strict=True):
                    body += closing
                    for n, at in enumerate(range(0, len(body), step)):
                        part = body[at : at + step]
                        rows.append((doc, n, at // 4, len(part) // 4, zlib.crc32(part), part if with_ids else None))
                kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=["doc_id", "piece", "start", "length", "ids_crc32", "ids"])
                lo = hi

    return cut_up


@dataclass
class Plan:
    """Slots of each length: which of its ranks a pattern takes, and where they lie."""

    length: list[int] = field(default_factory=list)
    first_rank: list[int] = field(default_factory=list)
    per_bin: list[int] = field(default_factory=list)
    first_bin: list[int] = field(default_factory=list)
    offset: list[int] = field(default_factory=list)
    bins: int = 0


def _largest(left: np.ndarray, most: int) -> int:
    """The largest length up to ``most`` that is left, or 0."""
    at = np.flatnonzero(left[1 : most + 1])
    return int(at[-1]) + 1 if len(at) and most > 0 else 0


def _two_fit(left: np.ndarray, room: int, more_than: int) -> tuple[int, int]:
    """Two lengths left whose sum is the largest in (more_than, room], or (0, 0)."""
    best, pair = more_than, (0, 0)
    there = np.flatnonzero(left)
    there = there[there > 0]
    if len(there):
        below = np.zeros(room + 1, np.int64)
        inside = there[there <= room]
        below[inside] = inside
        below = np.maximum.accumulate(below)
        for a in inside[::-1].tolist():
            if 2 * a <= best:
                break
            b = int(below[min(room - a, a)]) if room > a else 0
            if b == a and left[a] < 2:
                b = int(below[a - 1])
            if b and a + b > best:
                best, pair = a + b, (a, b)
                if best == room:
                    break
    return pair


def best_two_fit(histogram: dict[int, int], capacity: int) -> Plan:
    """The plan for ``histogram`` (count of pieces by length 1..capacity)."""
    left = np.zeros(capacity + 1, np.int64)
    for n, c in histogram.items():
        left[n] = c
    plan = Plan()
    used = np.zeros(capacity + 1, np.int64)
    while left.any():
        taken: dict[int, int] = {}
        trial = left.copy()
        gap = capacity
        while gap and (n := _largest(trial, gap)):
            fit = min(int(trial[n]), gap // n)
            taken[n] = taken.get(n, 0) + fit
            trial[n] -= fit
            gap -= fit * n
        if gap and sum(taken.values()) > 1:
            small = min(taken)
            a, b = _two_fit(trial, gap + small, small)
            if a:
                taken[small] -= 1
                if not taken[small]:
                    del taken[small]
                for n in (a, b):
                    taken[n] = taken.get(n, 0) + 1
        times = min(int(left[n]) // c for n, c in taken.items())
        at = 0
        for n in sorted(taken, reverse=True):
            c = taken[n]
            plan.length.append(n)
            plan.first_rank.append(int(used[n]))
            plan.per_bin.append(c)
            plan.first_bin.append(plan.bins)
            plan.offset.append(at)
            used[n] += c * times
            left[n] -= c * times
            at += n * c
        plan.bins += times
    return plan


def _place(shared):
    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        length, first_rank, per_bin, first_bin, offset = shared.value
        for b in batches:
            n, r = b["length"].to_numpy(), b["rank"].to_numpy()
            # Slots are sorted by (length, first rank): the last one that starts at or before.
            at = np.searchsorted(length * (1 << 40) + first_rank, n * (1 << 40) + r, side="right") - 1
            inside = r - first_rank[at]
            seq = first_bin[at] + inside // per_bin[at]
            spot = offset[at] + (inside % per_bin[at]) * n
            keep = [c for c in b.schema.names if c != "rank"]
            yield pa.RecordBatch.from_arrays([b[c] for c in keep] + [pa.array(seq), pa.array(spot)], names=keep + ["sequence_id", "offset"])

    return place


def pack_documents(docs: DataFrame, path: str, capacity: int = CAPACITY, end_id: int = 0, with_ids: bool = False) -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset.

    A document is its ids and ``end_id``; documents longer than ``capacity`` are cut into
    pieces of it. ``with_ids`` adds the piece's ids as bytes (little-endian unsigned 32-bit).
    """
    spark = docs.sparkSession
    pieces = stage(texts(docs), _pieces(path, capacity, end_id, with_ids), PIECE)
    if not with_ids:
        pieces = pieces.drop("ids")
    pieces = cut(pieces.withColumn("part", F.spark_partition_id()))
    by_part = pieces.groupBy("part", "length").agg(F.count("*").alias("n"))
    histogram = {r["length"]: r["n"] for r in by_part.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    plan = best_two_fit(histogram, capacity)
    order = np.lexsort((plan.first_rank, plan.length)) if plan.length else np.zeros(0, int)
    arrays = tuple(np.array(x, np.int64)[order] for x in (plan.length, plan.first_rank, plan.per_bin, plan.first_bin, plan.offset))
    shared = spark.sparkContext.broadcast(arrays)
    before = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    base = by_part.select("part", "length", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    within = F.row_number().over(Window.partitionBy("part", "length").orderBy("doc_id", "piece"))
    ranked = pieces.withColumn("rank", within.cast("long") - 1).join(base, ["part", "length"])
    ranked = ranked.select("doc_id", "piece", "start", "length", "ids_crc32", *(["ids"] if with_ids else []), (F.col("rank") + F.col("base")).alias("rank"))
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long" + (", ids binary" if with_ids else "") + ", sequence_id long, offset long"
    return stage(ranked, _place(shared), schema, None)
