"""Exact substring dedup by relative Lempel-Ziv parsing against indexed reference blocks.

A text is read as letters, one for each window of ``WINDOW`` words, so a match of m letters
is a match of m + ``WINDOW`` - 1 words. A reference block is a set of passages in corpus order,
(doc_id, text, position), with an index of all its suffixes. ``parse`` factors a passage
greedily: at each place it takes the longest match with anything earlier in the block, and a
letter that has none is a literal. The letter after a factor is the first window that leans over
the factor's end, so what straddles two factors is looked up like everything else.

1. Anchors (the smallest ``SEED``-word hash of a window; equal windows have equal ones) that the
   corpus repeats are counted; only passages under these can match anywhere.
2. Each slice of a task is a block: its passages are parsed against each other, and what no
   factor covers is filed under its anchor. A passage repeated in a slice leaves it once.
3. All passages of an anchor, from every slice of the corpus, meet in one block and are parsed
   there. An anchor with over ``HOT`` passages is split by window and by document first, then by
   window alone, so no block holds more than a bounded part of a hot passage.
4. Factors of a document meet at their boundaries, where overlapping and adjoining spans
   become one; covered words go.

Windows are compared by 64-bit hashes of their words. Edge cases: null and empty texts and
texts shorter than a window lose nothing; rows without a doc_id are left as they are and match nothing; rows with one doc_id and one text are the same
document and do not remove each other; rows with one doc_id and different texts are documents
in the order of their texts' hashes; very long texts grow only their own slice.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracemine.llm import bitmaps
from tracemine.llm import textkit as tk
from tracemine.llm.common import cut, discard, stage, texts

WINDOW = 20
SEED = 8
#: Slots of the bitmaps of repeated and of hot anchors (2**27 bits are 16 MB), at least.
BITMAP_BITS = 27
#: Passages under one anchor beyond which its block is split.
HOT = 2048
#: Parts into which the passages of a hot window are dealt before they meet.
SALT = 1024
#: Letters of a block of several anchors.
BLOCK_LETTERS = 1 << 18
#: A filed passage, or (``length`` > 0) a factor that is handed on; ``then`` is the cell of a second round.
ROW = "cell long, then long, doc_id long, mark long, start long, letters binary, length long, ref_doc long, ref_start long"
NAMES = ["cell", "then", "doc_id", "mark", "start", "letters", "length", "ref_doc", "ref_start"]
FACTOR = "doc_id long, mark long, start long, length long, ref_doc long, ref_start long"


# --- the parse ----------------------------------------------------------------------------


class Factors(NamedTuple):
    """Factor i takes ``size`` letters from place ``at`` and copies those from place ``source``."""

    at: np.ndarray
    size: np.ndarray
    source: np.ndarray


def _suffix_ranks(letters: np.ndarray, end: np.ndarray) -> list[np.ndarray]:
    """Ranks of all suffixes by their first 2**k letters, for k = 0, 1, ... until no two differ further.

    A suffix goes up to its passage's ``end``; a shorter one sorts before what it begins.
    """
    n = len(letters)
    _, which, count = np.unique(letters, return_inverse=True, return_counts=True)
    rank = (np.cumsum(count) - count)[which]
    ranks, open_, step = [rank], np.arange(n), 1
    longest = int((end - np.arange(n)).max(initial=0))
    while len(open_) and step < longest:
        after = open_ + step
        inside = after < end[open_]
        second = np.where(inside, rank[np.minimum(after, n - 1)], -1)
        order = np.lexsort((second, rank[open_]))
        open_, second, first = open_[order], second[order], rank[open_][order]
        group = np.r_[True, first[1:] != first[:-1]]
        fresh = group | np.r_[True, second[1:] != second[:-1]]
        place = np.arange(len(open_))
        base = np.maximum.accumulate(np.where(group, place, 0))
        head = np.maximum.accumulate(np.where(fresh, place, 0))
        rank = rank.copy()
        rank[open_] = first + head - base
        ranks.append(rank)
        alone = fresh & np.r_[fresh[1:], True]
        open_ = open_[~alone]
        step *= 2
    return ranks


def _common(ranks: list[np.ndarray], end: np.ndarray, p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Letters that the suffixes at ``p`` and ``q`` share."""
    room = np.minimum(end[p] - p, end[q] - q)
    size = np.zeros(len(p), np.int64)
    for k in range(len(ranks) - 1, -1, -1):
        on = np.flatnonzero(size < room)
        on = on[ranks[k][p[on] + size[on]] == ranks[k][q[on] + size[on]]]
        size[on] += 1 << k
    return np.minimum(size, room)


def _nearest_before(at: np.ndarray) -> np.ndarray:
    """For each entry the index of the last earlier entry with a smaller value, or -1."""
    n = len(at)
    # least[k][i] is the smallest of the 2**k entries that end at i.
    least = [at]
    while 2 << (len(least) - 1) <= n:
        wide, half = least[-1].copy(), 1 << (len(least) - 1)
        np.minimum(wide[half:], least[-1][:-half], out=wide[half:])
        least.append(wide)
    back = np.arange(-1, n - 1)
    for k in range(len(least) - 1, -1, -1):
        has = np.flatnonzero(back >= (1 << k) - 1)
        skip = has[least[k][back[has]] > at[has]]
        back[skip] -= 1 << k
    return back


def longest_matches(letters: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(size, source) of the longest match of every place with an earlier place; size 0 if there is none.

    In the order of the suffixes, the longest match with anything earlier is that with the
    nearest earlier place on either side.
    """
    n = len(letters)
    ranks = _suffix_ranks(letters, end)
    order = np.lexsort((np.arange(n), ranks[-1]))
    size, source = np.zeros(n, np.int64), np.full(n, -1, np.int64)
    for side in (order, order[::-1]):
        back = _nearest_before(side)
        has = np.flatnonzero(back >= 0)
        p, q = side[has], side[back[has]]
        common = _common(ranks, end, p, q)
        better = common > size[p]
        size[p[better]], source[p[better]] = common[better], q[better]
    return size, source


def parse(letters: np.ndarray, edge: np.ndarray) -> Factors:
    """Greedy longest factors of passages ``letters[edge[i]:edge[i + 1]]``, in corpus order.

    Places outside the factors are literals: letters without an earlier equal one.
    """
    none = np.zeros(0, np.int64)
    if not len(letters):
        return Factors(none, none, none)
    _, which, count = np.unique(letters, return_inverse=True, return_counts=True)
    # A letter that occurs once is a literal and ends every match, so the index leaves it out.
    spot = np.flatnonzero(count[which] > 1)
    if not len(spot):
        return Factors(none, none, none)
    passage = np.searchsorted(edge, spot, side="right")
    new = np.r_[True, (spot[1:] != spot[:-1] + 1) | (passage[1:] != passage[:-1])]
    head = np.flatnonzero(new)
    end = np.repeat(np.append(head[1:], len(spot)), np.diff(np.append(head, len(spot))))
    size, source = longest_matches(which[spot], end)
    match = np.flatnonzero(size)
    following = np.searchsorted(match, np.arange(len(spot) + 1)).tolist()
    starts, sizes = match.tolist(), size.tolist()
    at, p, n = [], 0, len(spot)
    while p < n and (i := following[p]) < len(starts):
        p = starts[i]
        at.append(p)
        p += sizes[p]
    taken = np.array(at, np.int64)
    return Factors(spot[taken], size[taken], spot[source[taken]])


def _covered(n: int, found: Factors) -> np.ndarray:
    return _between(n, found.at, found.at + found.size)


# --- passages -----------------------------------------------------------------------------


def _sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every ``width`` consecutive values."""
    out, have = x, 1
    while have * 2 <= width:
        out = np.minimum(out[:-have], out[have:])
        have *= 2
    if have < width:
        out = np.minimum(out[: len(out) - (width - have)], out[width - have :])
    return out


def _windows(data: np.ndarray, at: np.ndarray):
    """For a slice: window hashes, anchors, rows and word positions, and run starts."""
    start, end, row = tk.words(data, at)
    if len(start) < WINDOW:
        return None
    h = tk.word_hashes(data, start, end)
    whole = row[WINDOW - 1 :] == row[: len(row) - WINDOW + 1]
    if not whole.any():
        return None
    anchor = _sliding_min(tk.window_hashes(h, SEED), WINDOW - SEED + 1)[whole]
    window = tk.window_hashes(h, WINDOW)[whole]
    first = np.flatnonzero(whole)
    row_at = np.searchsorted(row, np.arange(len(at) - 1))
    position = first - row_at[row[first]]
    row = row[first]
    new = np.ones(len(first), bool)
    new[1:] = (anchor[1:] != anchor[:-1]) | (row[1:] != row[:-1])
    return window, anchor, row, position, new


def _anchor_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for _, _, data, at in tk.slices(batch["text"]):
            if (got := _windows(data, at)) is None:
                continue
            window, anchor, row, _, new = got
            run = np.cumsum(new) - 1
            twice = np.zeros(run[-1] + 1, bool)
            twice[np.bincount(run) > WINDOW - SEED + 1] = True
            for d in range(1, WINDOW - SEED + 1):
                same = (window[d:] == window[:-d]) & (run[d:] == run[:-d])
                twice[run[d:][same]] = True
            keys, which = np.unique(anchor[new], return_inverse=True)
            count = np.bincount(which, weights=1.0 + twice)
            yield pa.RecordBatch.from_arrays([pa.array(tk.as_long(keys)), pa.array(count.astype(np.int64))], names=["anchor", "n"])


def repeated_anchors(docs: DataFrame) -> DataFrame:
    """(anchor, n) of every anchor that stands over two windows at least, and its passages."""
    counted = stage(docs.select("text"), _anchor_counts, "anchor long, n long")
    return counted.groupBy("anchor").agg(F.sum("n").alias("n")).where("n >= 2")


def _rows(cell, then, doc, mark, start, letters, length, ref_doc, ref_start) -> pa.RecordBatch:
    columns = [pa.array(np.ascontiguousarray(x, np.int64)) for x in (cell, then, doc, mark, start)]
    columns += [pa.array(letters, pa.binary())] + [pa.array(np.ascontiguousarray(x, np.int64)) for x in (length, ref_doc, ref_start)]
    return pa.RecordBatch.from_arrays(columns, names=NAMES)


def _factor_rows(found: Factors, doc: np.ndarray, mark: np.ndarray, pos: np.ndarray) -> pa.RecordBatch:
    """Factors over places with (doc, mark, word position), as rows that are handed on."""
    at, ref = found.at, found.source
    spread = tk.as_long(tk.mix(tk.as_unsigned(doc[at])))
    return _rows(spread, spread, doc[at], mark[at], pos[at], [b""] * len(at), found.size + WINDOW - 1, doc[ref], pos[ref])


def _filed(anchor, window, doc, mark, pos, hot) -> pa.RecordBatch:
    """Passages of consecutive windows under one anchor; under a hot one each window alone."""
    new = np.ones(len(doc), bool)
    new[1:] = (anchor[1:] != anchor[:-1]) | (doc[1:] != doc[:-1]) | (mark[1:] != mark[:-1]) | (pos[1:] != pos[:-1] + 1) | hot[1:]
    head = np.flatnonzero(new)
    tail = np.append(head[1:], len(doc))
    body = window.tobytes()
    letters = [body[8 * a : 8 * b] for a, b in zip(head.tolist(), tail.tolist(), strict=True)]
    alone = hot[head]
    by_window = tk.mix(window[head] ^ np.uint64(0x5DEECE66D))
    part = tk.mix(tk.as_unsigned(doc[head]) ^ tk.as_unsigned(mark[head])) % np.uint64(SALT)
    then = np.where(alone, by_window, anchor[head])
    cell = np.where(alone, tk.mix(by_window + part + np.uint64(1)), anchor[head])
    zero = np.zeros(len(head), np.int64)
    return _rows(tk.as_long(cell), tk.as_long(then), doc[head], mark[head], pos[head], letters, zero, zero, zero)


def _slices(bits: int, repeated, hot):
    """Parse each slice as a block of its own and file what stays under its anchors.

    ``repeated`` and ``hot`` are broadcast bitmaps of anchors.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        some, many = repeated.value, hot.value
        for batch in batches:
            ids, marks = batch["doc_id"].to_numpy(), batch["mark"].to_numpy()
            for lo, hi, data, at in tk.slices(batch["text"]):
                if (got := _windows(data, at)) is None:
                    continue
                window, anchor, row, pos, _ = got
                # A repeated row is parsed once.
                order = np.lexsort((marks[lo:hi], ids[lo:hi]))
                again = np.r_[False, (ids[lo:hi][order][1:] == ids[lo:hi][order][:-1]) & (marks[lo:hi][order][1:] == marks[lo:hi][order][:-1])]
                place = np.empty(hi - lo, np.int64)
                place[order] = np.arange(hi - lo)
                on = bitmaps.test(some, tk.as_long(anchor), bits) & ~again[place[row]]
                if not on.any():
                    continue
                window, anchor, row, pos = window[on], anchor[on], row[on], pos[on]
                corpus = np.argsort(place[row], kind="stable")
                window, anchor, row, pos = window[corpus], anchor[corpus], row[corpus], pos[corpus].astype(np.int64)
                doc, mark = ids[lo + row], marks[lo + row]
                new = np.r_[True, (row[1:] != row[:-1]) | (pos[1:] != pos[:-1] + 1)]
                found = parse(window, np.append(np.flatnonzero(new), len(window)))
                if len(found.at):
                    yield _factor_rows(found, doc, mark, pos)
                left = ~_covered(len(window), found)
                yield _filed(anchor[left], window[left], doc[left], mark[left], pos[left], bitmaps.test(many, tk.as_long(anchor[left]), bits))

    return run


def _expand(batch: pa.RecordBatch):
    """Per letter of filed passages: (letter, row)."""
    column = batch["letters"]
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    at = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1]
    body = column.buffers()[2]
    letters = np.frombuffer(body, np.uint8)[at[0] : at[-1]].view(np.uint64) if body is not None else np.zeros(0, np.uint64)
    size = np.diff(at) // 8
    row = np.repeat(np.arange(len(size)), size)
    return letters, row, np.arange(len(letters)) - (np.cumsum(size) - size)[row]


def _parse_block(block: pa.RecordBatch, last: bool) -> Iterator[pa.RecordBatch]:
    """Factors of a block's passages; before the ``last`` round also what stays of split cells."""
    letters, row, nth = _expand(block)
    doc, mark, pos = (block[c].to_numpy()[row] for c in ("doc_id", "mark", "start"))
    pos = pos + nth
    order = np.lexsort((pos, mark, doc))
    # Repeated rows may have filed one place twice.
    doc, mark, pos = doc[order], mark[order], pos[order]
    once = np.r_[True, (doc[1:] != doc[:-1]) | (mark[1:] != mark[:-1]) | (pos[1:] != pos[:-1])]
    order, doc, mark, pos = order[once], doc[once], mark[once], pos[once]
    letters, row = letters[order], row[order]
    new = np.r_[True, (doc[1:] != doc[:-1]) | (mark[1:] != mark[:-1]) | (pos[1:] != pos[:-1] + 1)]
    found = parse(letters, np.append(np.flatnonzero(new), len(letters)))
    if len(found.at):
        yield _factor_rows(found, doc, mark, pos)
    if not last:
        left = np.zeros(block.num_rows, bool)
        left[row[~_covered(len(letters), found)]] = True
        left &= block["cell"].to_numpy() != block["then"].to_numpy()
        keep = block.filter(pa.array(left))
        if keep.num_rows:
            yield keep.set_column(0, "cell", keep["then"])


def _cells(last: bool):
    """Parse blocks of whole cells, from rows sorted by cell."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        size = 0
        for batch in batches:
            known = batch["length"].to_numpy() > 0
            if known.any():
                yield batch.filter(pa.array(known))
            batch = batch.filter(pa.array(~known))
            if not batch.num_rows:
                continue
            held.append(batch)
            size += batch["letters"].nbytes // 8
            if size >= BLOCK_LETTERS:
                whole = _joined(held)
                cell = whole["cell"].to_numpy()
                at = int(np.searchsorted(cell, cell[-1]))
                if at:
                    yield from _parse_block(whole.slice(0, at), last)
                held = [whole.slice(at)]
                size = held[0]["letters"].nbytes // 8 if at else 0
        if held:
            yield from _parse_block(_joined(held), last)

    return run


def _joined(held: list[pa.RecordBatch]) -> pa.RecordBatch:
    return pa.Table.from_batches(held).combine_chunks().to_batches()[0]


def _marked(docs: DataFrame) -> DataFrame:
    """doc_id, text and the hash that tells texts with one doc_id apart."""
    return texts(docs).withColumn("mark", F.xxhash64("text"))


def factors(docs: DataFrame, bitmap_bits: int = BITMAP_BITS, hot: int = HOT) -> DataFrame:
    """The factors of every document: (doc_id, mark, start, length, ref_doc, ref_start), in words.

    A factor's words are equal to those from ``ref_start`` of ``ref_doc``, which come first
    in corpus order. Anchors travel as bitmaps that grow with their number up to 256 MB; beyond
    that more passages are filed than needed, and nothing is lost.
    """
    spark = docs.sparkSession
    docs = _marked(docs).where("doc_id IS NOT NULL")
    anchors = cut(repeated_anchors(docs))
    bits = bitmaps.bits_for(anchors.count(), bitmap_bits)
    repeated = spark.sparkContext.broadcast(bitmaps.bitmap(anchors, "anchor", bits))
    many = spark.sparkContext.broadcast(bitmaps.bitmap(anchors.where(F.col("n") > hot), "anchor", bits))
    discard(anchors)
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1)
    rows = stage(docs, _slices(bits, repeated, many), ROW)
    for last in (False, True):
        # Whole cells in a task; their passages are put in corpus order there.
        rows = stage(rows.repartition(parts, "cell").sortWithinPartitions("cell"), _cells(last), ROW, None)
    return rows.select("doc_id", "mark", "start", "length", "ref_doc", "ref_start")


def spans(found: DataFrame) -> DataFrame:
    """(doc_id, mark, __spans): each document's covered word ranges, in order; they may overlap."""
    return found.groupBy("doc_id", "mark").agg(F.array_sort(F.collect_list(F.struct("start", "length"))).alias("__spans"))


def _each(batch: pa.RecordBatch):
    """(first row, bytes, offsets, word starts, word ends, word rows, covered words) by slice."""
    covers = batch["__spans"].to_pylist()
    for lo, hi, data, at in tk.slices(batch["text"]):
        start, end, row = tk.words(data, at)
        first = np.searchsorted(row, np.arange(hi - lo + 1))
        edge = np.zeros(len(start) + 1, np.int64)
        for r in range(hi - lo):
            if cover := covers[lo + r]:
                a = first[r] + np.array([c["start"] for c in cover])
                b = np.minimum(a + np.array([c["length"] for c in cover]), first[r + 1])
                np.add.at(edge, a, 1)
                np.add.at(edge, b, -1)
        yield lo, data, at, start, end, row, np.cumsum(edge[:-1]) > 0


def _between(n: int, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """True from each ``lo`` up to its ``hi``."""
    edge = np.zeros(n + 1, np.int8)
    np.add.at(edge, lo, 1)
    np.add.at(edge, hi, -1)
    return np.cumsum(edge[:-1], dtype=np.int8) > 0


def _digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        n, gone, sha = [], [], []
        for _, data, at, start, end, row, out in _each(batch):
            rows = len(at) - 1
            n += np.bincount(row, minlength=rows).tolist()
            gone += np.bincount(row, weights=out, minlength=rows).astype(int).tolist()
            start, end, row = start[~out], end[~out], row[~out]
            joined = np.append(data, np.uint8(32))
            gap = end[:-1][row[1:] == row[:-1]]
            joined[gap] = 32
            keep = _between(len(data) + 1, start, end)
            keep[gap] = True
            total = np.zeros(len(keep) + 1, np.int64)
            np.cumsum(keep, out=total[1:])
            body, cuts = joined[keep].tobytes(), total[at].tolist()
            sha += [hashlib.sha256(body[a:b]).hexdigest() for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
        yield pa.RecordBatch.from_arrays([batch["doc_id"], pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(sha, pa.string())], names=["doc_id", "n_words", "n_removed", "kept_sha256"])


def removed_words(docs: DataFrame, bitmap_bits: int = BITMAP_BITS, hot: int = HOT) -> DataFrame:
    """doc_id, n_words, n_removed and the digest of the kept words of every document."""
    both = _marked(docs).join(spans(factors(docs, bitmap_bits, hot)), ["doc_id", "mark"], "left")
    return stage(both.select("doc_id", "text", "__spans"), _digest, "doc_id long, n_words long, n_removed long, kept_sha256 string")


def _cut_texts(batch: pa.RecordBatch) -> pa.RecordBatch:
    """``batch`` with the spans cut from its texts."""
    covers = batch["__spans"].is_valid().to_pylist()
    out = batch["text"].to_pylist()
    for lo, data, at, start, _, row, gone in _each(batch):
        stop = np.append(start[1:], len(data))
        stop = np.minimum(stop, at[1:][row])
        keep = ~_between(len(data), start[gone], stop[gone])
        total = np.zeros(len(keep) + 1, np.int64)
        np.cumsum(keep, out=total[1:])
        body, cuts = data[keep].tobytes(), total[at].tolist()
        for r, (a, b) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)):
            if covers[lo + r]:
                out[lo + r] = body[a:b].decode("utf-8", "replace")
    return batch.set_column(batch.schema.get_field_index("text"), "text", pa.array(out, pa.string()))


def strip_documents(docs: DataFrame, bitmap_bits: int = BITMAP_BITS, hot: int = HOT) -> DataFrame:
    """``docs`` with duplicate words, and the space after each, cut from the texts.

    Other columns stay. Texts without a duplicate span, nulls among them, are unchanged.
    Repeated rows stay and get the same text; texts that share a doc_id get each its own.
    """
    columns = docs.columns
    found = spans(factors(docs, bitmap_bits, hot)).withColumnsRenamed({"doc_id": "__id", "mark": "__mark"})
    marked = docs.withColumns({"__row": F.col("doc_id").cast("long"), "__hash": F.xxhash64(F.coalesce("text", F.lit("")))})
    both = marked.join(found, (F.col("__row") == F.col("__id")) & (F.col("__hash") == F.col("__mark")), "left")

    def strip(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield _cut_texts(batch).select(columns)

    return stage(both.select(*columns, "__spans"), strip, docs.schema)
