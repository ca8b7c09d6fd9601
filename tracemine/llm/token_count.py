"""Token counts of whole texts by rank-synchronous merging of distinct pre-tokens.

A task cuts texts into chunks that encode independently, merges the chunks it has not met
before in one ragged batch and counts surviving symbols. Edge cases: a null or empty text
has no tokens; special strings inside a text count as one token each, the library's
default; repeated rows are counted alike; very long texts are taken whole.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracemine.llm import rank_merge
from tracemine.llm.common import stage, texts
from tracemine.llm.vocab import PRETOKEN, byte_bpe, chunks

#: Chunks whose counts a worker remembers; the memory is emptied when it is full.
REMEMBERED = 500_000
_known: dict[str, dict[str, int]] = {}


def learn_counts(path: str, new: list[str], known: dict[str, int]) -> None:
    """Enter the token counts of chunks that ``known`` lacks."""
    bpe = byte_bpe(path)
    words: list[bytes] = []
    per_chunk = []
    for c in new:
        found = PRETOKEN.findall(c)
        per_chunk.append(len(found))
        words += [w.encode() for w in found]
    if not words:
        return
    _, size = rank_merge.encode(bpe, words)
    total = np.concatenate([[0], np.cumsum(size)])
    edge = np.concatenate([[0], np.cumsum(per_chunk)])
    known.update(zip(new, (total[edge[1:]] - total[edge[:-1]]).tolist(), strict=True))


def count_texts(path: str, batch: list[str], known: dict[str, int]) -> list[int]:
    bpe = byte_bpe(path)
    parts: list[tuple[list[str], int]] = []
    for t in batch:
        found: list[str] = []
        special = 0
        for p in bpe.pieces(t):
            if p in bpe.special:
                special += 1
            else:
                found += chunks(p)
        parts.append((found, special))
    if len(known) > REMEMBERED:
        known.clear()
    new = list(set().union(*(p for p, _ in parts)).difference(known))
    learn_counts(path, new, known)
    return [special + sum(map(known.__getitem__, found)) for found, special in parts]


def _counter(path: str):
    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = _known.setdefault(path, {})
        for batch in batches:
            text = batch["text"].to_pylist()
            out: list[int] = []
            lo = 0
            while lo < len(text):
                hi, size = lo, 0
                while hi < len(text) and (hi == lo or size + len(text[hi]) < 2_000_000):
                    size += len(text[hi])
                    hi += 1
                out += count_texts(path, text[lo:hi], known)
                lo = hi
            yield pa.RecordBatch.from_arrays([batch["doc_id"], batch["n_bytes"], pa.array(out, pa.int64())], names=["doc_id", "n_bytes", "n_tokens"])

    return count


def count_documents(docs: DataFrame, path: str, limit: int = 1024) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit (n_tokens > limit) of every document."""
    sized = texts(docs).withColumn("n_bytes", F.octet_length("text").cast("long"))
    counted = stage(sized, _counter(path), "doc_id long, n_bytes long, n_tokens long")
    return counted.withColumn("over_limit", F.col("n_tokens") > limit)
