"""BPE encoding by forced boundaries, and decoding.

Two neighbouring bytes that no vocabulary token holds in a row can never be joined, so a
pre-token is cut between them with certainty. The fragments encode independently, each
distinct one once in a worker's memory, and their ids are put together again. Edge cases:
a null or empty text gives no ids and an empty decoded text; special strings become their
own ids and decode to themselves; repeated rows and very long texts are nothing special.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from tracemine.llm import rank_merge
from tracemine.llm.common import stage, texts
from tracemine.llm.vocab import PRETOKEN, ByteBpe, byte_bpe, chunks

#: Chunks and fragments whose ids a worker remembers; each memory is emptied when it is full.
REMEMBERED = 250_000
_chunks: dict[str, dict[str, bytes]] = {}
_fragments: dict[str, dict[bytes, bytes]] = {}


def forced_cuts(bpe: ByteBpe, words: list[bytes]) -> tuple[list[bytes], np.ndarray]:
    """The fragments of all words, in order, and how many each word has."""
    body = b"".join(words)
    data = np.frombuffer(body, np.uint8)
    end = np.cumsum([len(w) for w in words])
    cut = np.zeros(len(data) + 1, bool)
    cut[1:-1] = ~bpe.inside[data[:-1], data[1:]]
    cut[end] = True
    edge = np.flatnonzero(cut)
    lo = np.concatenate([[0], edge[:-1]]).tolist()
    hi = edge.tolist()
    count = np.searchsorted(edge, end, side="right")
    return [body[a:b] for a, b in zip(lo, hi, strict=True)], np.diff(np.concatenate([[0], count]))


def _learn(path: str, new: list[str], known: dict[str, bytes]) -> None:
    bpe, fragments = byte_bpe(path), _fragments.setdefault(path, {})
    if len(fragments) > REMEMBERED:
        fragments.clear()
    words: list[bytes] = []
    per_chunk = []
    for c in new:
        found = PRETOKEN.findall(c)
        per_chunk.append(len(found))
        words += [w.encode() for w in found]
    if not words:
        return
    parts, per_word = forced_cuts(bpe, words)
    fresh = list(set(parts).difference(fragments))
    symbols, size = rank_merge.encode(bpe, fresh)
    body = symbols.astype("<u4").tobytes()
    edge = np.concatenate([[0], np.cumsum(size * 4)]).tolist()
    fragments.update((f, body[a:b]) for f, a, b in zip(fresh, edge[:-1], edge[1:], strict=True))
    words_at = np.concatenate([[0], np.cumsum(per_word)])
    at = words_at[np.concatenate([[0], np.cumsum(per_chunk)])].tolist()
    ids = list(map(fragments.__getitem__, parts))
    known.update((c, b"".join(ids[a:b])) for c, a, b in zip(new, at[:-1], at[1:], strict=True))


def encode_texts(path: str, batch: list[str]) -> list[bytes]:
    """Ids of each text as little-endian unsigned 32-bit integers."""
    bpe, known = byte_bpe(path), _chunks.setdefault(path, {})
    parts: list[list[str | bytes]] = []
    seen: set[str] = set()
    for t in batch:
        found: list[str | bytes] = []
        for p in bpe.pieces(t):
            if p in bpe.special:
                found.append(np.array([bpe.special[p]], "<u4").tobytes())
            else:
                cut = chunks(p)
                seen.update(cut)
                found += cut
        parts.append(found)
    if len(known) > REMEMBERED:
        known.clear()
    _learn(path, list(seen.difference(known)), known)
    get = known.get
    return [b"".join([get(p) if isinstance(p, str) else p for p in found]) for found in parts]


def decode_ids(path: str, ids: bytes) -> str:
    """The text of ids, special tokens included; bytes that are not UTF-8 are replaced."""
    token_bytes = byte_bpe(path).token_bytes
    return b"".join(map(token_bytes.__getitem__, np.frombuffer(ids, "<u4").tolist())).decode("utf-8", "replace")


def _groups(text: list[str], limit: int = 2_000_000) -> Iterator[list[str]]:
    lo = 0
    while lo < len(text):
        hi, size = lo, 0
        while hi < len(text) and (hi == lo or size + len(text[hi]) < limit):
            size += len(text[hi])
            hi += 1
        yield text[lo:hi]
        lo = hi


def _digest(path: str):
    def digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, one, two = [], [], []
            for group in _groups(batch["text"].to_pylist()):
                for ids in encode_texts(path, group):
                    n.append(len(ids) // 4)
                    one.append(hashlib.sha256(ids).hexdigest())
                    two.append(hashlib.sha256(decode_ids(path, ids).encode()).hexdigest())
            yield pa.RecordBatch.from_arrays(
                [batch["doc_id"], pa.array(n, pa.int64()), pa.array(one, pa.string()), pa.array(two, pa.string())], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
            )

    return digest


def round_trip(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, n_tokens and the digests of ids and decoded text of every document."""
    return stage(texts(docs), _digest(path), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def _ids(path: str):
    def ids(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [np.frombuffer(x, "<u4").astype(np.int32) for group in _groups(batch["text"].to_pylist()) for x in encode_texts(path, group)]
            yield pa.RecordBatch.from_arrays([batch["doc_id"], pa.array(out, pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return ids


def encode_documents(docs: DataFrame, path: str) -> DataFrame:
    """doc_id and the ids (array of int) of every document."""
    return stage(texts(docs), _ids(path), "doc_id long, ids array<int>")


def _texts(path: str):
    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [decode_ids(path, np.array(x or [], "<u4").tobytes()) for x in batch["ids"].to_pylist()]
            yield pa.RecordBatch.from_arrays([batch["doc_id"], pa.array(out, pa.string())], names=["doc_id", "text"])

    return decode


def decode_documents(encoded: DataFrame, path: str) -> DataFrame:
    """doc_id and text of every row of (doc_id, ids); null ids give an empty text."""
    return stage(encoded.select("doc_id", "ids"), _texts(path), "doc_id long, text string")
