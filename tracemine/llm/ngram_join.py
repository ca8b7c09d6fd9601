"""Exact Jaccard self-join on word shingles with adaptive multi-match prefixes.

* Equal shingle sets become one representative, so copies never meet each other.
* A frequency sketch of fixed size orders shingles, rare ones first. Each document keeps
  the prefix that any partner must share a token with. Where that prefix holds frequent
  tokens it may be lengthened by one or two tokens, and then two or three frequent tokens
  must be shared at once; the level with the least estimated candidates is taken. Two
  documents are compared at the lower of their levels, so both sides file every level
  up to their own.
* Keys with very many documents are split into blocks, and every pair of blocks is a task.
* Parity bitmaps bound the symmetric difference of two sets from below: pairs above the
  bound are never sent on. Each document first gets one partner per key (verified, then
  joined into components); only pairs that still lie in different components follow. All
  pairs that pass are verified on whole shingle sets.

Sets are compared by 64-bit shingle hashes. Edge cases: null and empty texts have an empty
set and link with nothing; texts shorter than a shingle are one shingle; repeated rows of a
document are one set; very long texts grow only their own slice.
"""

from __future__ import annotations

import itertools
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracemine.llm import bitmaps
from tracemine.llm import textkit as tk
from tracemine.llm.common import cut, discard, packed, stage, texts
from tracemine.llm.components import components

#: Counters of the frequency sketch that tasks receive (2**20 are 4 MB).
SKETCH_BITS = 20
#: Bits of the parity bitmap that goes with a key; a long document has a longer one too, 4 a shingle or more.
PARITY = 2048
#: Keys of a document, rarest first, that look for its first partners.
EARLY = 8
MAX_LEVEL = 3
#: Rounds of candidates, the last of which is exhaustive.
ROUNDS = 4
#: Documents of one key that a task compares at once.
BLOCK = 1024
#: Slots of the bitmap of candidate documents, at least.
CANDIDATE_BITS = 23
#: Slots of the bitmap of keys that two documents share, at least.
REPEATED_BITS = 27


def shingles(data: np.ndarray, at: np.ndarray, k: int) -> Iterator[np.ndarray]:
    """The sorted distinct shingle hashes of each text of a slice."""
    start, end, row = tk.words(data, at)
    h = tk.word_hashes(data, start, end, fold=True)
    grams = tk.window_hashes(h, k)
    edge = np.searchsorted(row, np.arange(len(at))).tolist()
    for a, b in zip(edge[:-1], edge[1:], strict=True):
        if b - a >= k:
            yield np.unique(grams[a : b - k + 1])
        elif b > a:
            yield tk.window_hashes(h[a:b], b - a)
        else:
            yield np.zeros(0, np.uint64)


def _sketch(k: int):
    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = None
        for batch in batches:
            for _, _, data, at in tk.slices(batch["text"]):
                grams = np.concatenate(list(shingles(data, at, k)))
                found = np.bincount((grams >> np.uint64(64 - SKETCH_BITS)).astype(np.int64), minlength=1 << SKETCH_BITS)
                total = found if total is None else total + found
        if total is not None:
            for block, part in enumerate(total.astype(np.uint32).reshape(64, -1)):
                if part.any():
                    yield pa.RecordBatch.from_arrays([pa.array([block], pa.int32()), pa.array([zlib.compress(part.tobytes(), 1)], pa.binary())], names=["block", "counts"])

    return count


def _add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total: dict[int, np.ndarray] = {}
    for b in batches:
        for block, packed in zip(b["block"].to_pylist(), b["counts"].to_pylist(), strict=True):
            part = np.frombuffer(zlib.decompress(packed), np.uint32).astype(np.int64)
            total[block] = total[block] + part if block in total else part
    for block, part in total.items():
        yield pa.RecordBatch.from_arrays([pa.array([block], pa.int32()), pa.array([np.minimum(part, 2**32 - 1).astype(np.uint32).tobytes()], pa.binary())], names=["block", "counts"])


def frequency_sketch(docs: DataFrame, k: int) -> np.ndarray:
    """Shingle counts over all documents by hash slot; 2**SKETCH_BITS counters."""
    rows = stage(stage(docs.select("text"), _sketch(k), "block int, counts binary").repartition(16, "block"), _add, "block int, counts binary")
    out = np.zeros((64, (1 << SKETCH_BITS) // 64), np.uint32)
    for r in rows.toLocalIterator():
        out[r["block"]] = np.frombuffer(r["counts"], np.uint32)
    return out.reshape(-1)


def frequency_excess(sketch: np.ndarray) -> np.ndarray:
    """Counts above what slots hold by chance; 0 marks a rare token."""
    usual = float(np.median(sketch))
    over = sketch.astype(np.float32) - np.float32(usual)
    return np.where(over > 4 * np.sqrt(usual) + 4, over, 0).astype(np.float32)


def _least(n: int, percent: int) -> int:
    """Tokens that a set of ``n`` shares at least with any partner."""
    return -(-percent * n // 100)


def _level_cost(light: float, heavy: np.ndarray, base: int, m: int) -> float:
    """Estimated candidates and keys when ``m`` of the frequent tokens must be shared."""
    h = min(base + m - 1, len(heavy)) if base else 0
    if m == 1:
        return light + float(heavy[:base].sum())
    combos = 1.0
    for i in range(m):
        combos *= max(h - i, 0) / (i + 1)
    return light + combos * (m + float(np.sort(heavy[:h])[: max(1, h // 2)].mean() if h else 0) / 4 ** (m - 1))


def _keys(grams: np.ndarray, over: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray, int]:
    """(keys, tokens in each key: 0 for a rare one, level) of one document."""
    n = len(grams)
    need = _least(n, percent)
    base = n - need + 1
    rank = np.lexsort((grams, np.ceil(np.log2(over + 1))))[: base + MAX_LEVEL - 1]
    tokens, heavy = grams[rank], over[rank]
    first = int(np.searchsorted(heavy > 0, True)) if (heavy > 0).any() else len(heavy)
    if first >= base:
        return tokens[:base], np.zeros(base, np.int8), 1
    # Prefix positions from ``first`` on are frequent tokens.
    costs = [_level_cost(float(first), heavy[first:], base - first, m) for m in range(1, MAX_LEVEL + 1) if m <= need]
    level = 1 + int(np.argmin(costs))
    keys, kinds = [tokens[:first]], [np.zeros(first, np.int8)]
    for m in range(1, level + 1):
        pool = np.sort(tokens[first : base + m - 1])
        if len(pool) < m:
            continue
        combos = np.array(list(itertools.combinations(range(len(pool)), m)), np.int64)
        mixed = np.zeros(len(combos), np.uint64)
        for i in range(m):
            mixed = tk.mix(mixed + pool[combos[:, i]])
        keys.append(mixed)
        kinds.append(np.full(len(combos), m, np.int8))
    return np.concatenate(keys), np.concatenate(kinds), level


def _parity(grams: np.ndarray) -> np.ndarray:
    """Parity of the set's tokens in each slot; a power of two of slots, 4 a token at least."""
    bits = max(PARITY, 1 << (4 * len(grams) - 1).bit_length()) if len(grams) else PARITY
    return (np.bincount((grams & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1).astype(bool)


def _folded(parity: np.ndarray, bits: int) -> np.ndarray:
    """The parity bitmap that the same set has in fewer slots."""
    return np.bitwise_xor.reduce(parity.reshape(-1, bits), axis=0) if len(parity) > bits else parity


def _profile(k: int, percent: int, shared):
    """Per document: set size, identity, keys and parity bitmap."""

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        over_all = shared.value
        for batch in batches:
            n, one, two, keys, kinds, levels, parity, longer = [], [], [], [], [], [], [], []
            for _, _, data, at in tk.slices(batch["text"]):
                for grams in shingles(data, at, k):
                    n.append(len(grams))
                    a, b = _names(grams)
                    one.append(a)
                    two.append(b)
                    if len(grams):
                        key, kind, level = _keys(grams, over_all[(grams >> np.uint64(64 - SKETCH_BITS)).astype(np.int64)], percent)
                    else:
                        key, kind, level = grams, np.zeros(0, np.int8), 1
                    keys.append(key.tobytes())
                    kinds.append(kind.tobytes())
                    levels.append(level)
                    bits = _parity(grams)
                    parity.append(np.packbits(_folded(bits, PARITY)).tobytes())
                    longer.append(np.packbits(bits).tobytes() if len(bits) > PARITY else None)
            yield pa.RecordBatch.from_arrays(
                [
                    batch["doc_id"],
                    pa.array(n, pa.int64()),
                    pa.array(tk.as_long(np.array(one, np.uint64))),
                    pa.array(tk.as_long(np.array(two, np.uint64))),
                    pa.array(keys, pa.binary()),
                    pa.array(kinds, pa.binary()),
                    pa.array(levels, pa.int8()),
                    pa.array(parity, pa.binary()),
                    pa.array(longer, pa.binary()),
                ],
                names=["doc_id", "n", "one", "two", "keys", "kinds", "level", "parity", "longer"],
            )

    return build


def _identity(k: int):
    """doc_id, set size and identity only."""

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = [g for _, _, data, at in tk.slices(batch["text"]) for g in shingles(data, at, k)]
            one, two = zip(*map(_names, sets), strict=True) if sets else ((), ())
            yield pa.RecordBatch.from_arrays(
                [batch["doc_id"], pa.array([len(g) for g in sets], pa.int64()), pa.array(tk.as_long(np.array(one, np.uint64))), pa.array(tk.as_long(np.array(two, np.uint64)))], names=["doc_id", "n", "one", "two"]
            )

    return build


def _names(grams: np.ndarray) -> tuple[int, int]:
    """Two 64-bit sums that name a set."""
    return int(tk.mix(grams).sum(dtype=np.uint64)), int(tk.mix(grams ^ np.uint64(0xA5A5A5A5A5A5A5A5)).sum(dtype=np.uint64))


def _explode(shared=None, bits: int = REPEATED_BITS):
    """A row for each key of a document; ``shared`` (a bitmap of ``bits`` slots) lets only repeated keys through."""

    def explode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        flags = shared.value if shared is not None else None
        for b in batches:
            keys, kinds = b["keys"].to_pylist(), b["kinds"].to_pylist()
            size = np.array([len(x) for x in kinds], np.int64)
            key, kind = np.frombuffer(b"".join(keys), np.int64), np.frombuffer(b"".join(kinds), np.int8)
            rep, n = np.repeat(b["rep"].to_numpy(), size), np.repeat(b["n"].to_numpy(), size)
            early = (np.arange(len(key)) - np.repeat(np.cumsum(size) - size, size) < EARLY).astype(np.int8)
            if flags is not None:
                on = bitmaps.test(flags, key, bits)
                key, kind, rep, n, early = key[on], kind[on], rep[on], n[on], early[on]
            if len(key):
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (key, kind, early, rep, n)], names=["key", "kind", "early", "rep", "n"])

    return explode


def _groups(batches: Iterator[pa.RecordBatch], columns: tuple[str, ...]) -> Iterator[dict[str, np.ndarray]]:
    """Runs of whole (key, kind, part) groups, from rows sorted by these."""
    rest: dict[str, np.ndarray] = {}
    for batch in itertools.chain(batches, [None]):
        if batch is None:
            ready, rest = rest, {}
        elif not batch.num_rows:
            continue
        else:
            got = {c: batch[c].to_numpy(zero_copy_only=False) for c in columns if c != "parity"}
            if "parity" in columns:
                got["parity"] = np.frombuffer(b"".join(batch["parity"].to_pylist()), np.uint64).reshape(-1, PARITY // 64)
            rest = {c: np.concatenate([rest[c], v]) for c, v in got.items()} if rest else got
            last = (rest["key"] == rest["key"][-1]) & (rest["kind"] == rest["kind"][-1]) & (rest["part"] == rest["part"][-1])
            ready = {c: v[~last] for c, v in rest.items()}
            rest = {c: v[last] for c, v in rest.items()}
        if ready and len(ready["key"]):
            yield ready


def _same_group(b: dict[str, np.ndarray], i, j) -> np.ndarray:
    return (b["key"][i] == b["key"][j]) & (b["kind"][i] == b["kind"][j]) & (b["part"][i] == b["part"][j])


FILED = ("key", "kind", "part", "early", "cross", "side", "rep", "n", "comp")
FILED_TYPES = "key long, kind byte, part long, early byte, cross byte, side byte, rep long, n long, comp long"


def _fits(percent: int):
    """Rows whose group holds a document of another component and of a size that could link.

    Groups come sorted by size. A run of neighbours that could link in size is one chain; it
    stays where two components meet in it.
    """
    columns = FILED

    def fits(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in _groups(batches, columns):
            joined = _same_group(b, slice(None, -1), slice(1, None)) & (100 * b["n"][:-1] >= percent * b["n"][1:])
            head = np.flatnonzero(np.r_[True, ~joined])
            chain = np.cumsum(np.r_[True, ~joined]) - 1
            on = (np.minimum.reduceat(b["comp"], head) < np.maximum.reduceat(b["comp"], head))[chain]
            if on.any():
                yield pa.RecordBatch.from_arrays([pa.array(b[c][on]) for c in columns], names=list(columns))

    return fits


def _pairs(percent: int, every: bool):
    """Pairs of one key's documents that size, level and parity allow.

    ``every`` False: for each document the next one that passes. True: all in
    different components.
    """

    def compare(b: dict[str, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        n = len(b["rep"])
        new = np.flatnonzero(np.r_[True, ~_same_group(b, slice(1, None), slice(None, -1))])
        stop = np.repeat(np.append(new[1:], n), np.diff(np.append(new, n)))
        left, out = np.arange(n), []
        shift = 0
        while True:
            shift += 1
            left = left[left + shift < stop[left]]
            if not len(left):
                break
            right = left + shift
            x, y = b["n"][left], b["n"][right]
            ok = (100 * np.minimum(x, y) >= percent * np.maximum(x, y)) & (b["rep"][left] != b["rep"][right])
            kind = b["kind"][left]
            ok &= (kind == 0) | (np.minimum(b["level"][left], b["level"][right]) == kind)
            ok &= (b["cross"][left] == 0) | (b["side"][left] != b["side"][right])
            if every:
                ok &= b["comp"][left] != b["comp"][right]
            spot = np.flatnonzero(ok)
            if len(spot):
                apart = np.bitwise_count(b["parity"][left[spot]] ^ b["parity"][right[spot]]).sum(axis=1, dtype=np.int64)
                spot = spot[(200 - (100 - percent)) * apart <= (100 - percent) * (x + y)[spot]]
            if len(spot):
                out.append((left[spot], right[spot]))
                if not every:
                    left = np.delete(left, spot)
        if not out:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        a, c = (b["rep"][np.concatenate(z)] for z in zip(*out, strict=True))
        both = np.unique(np.stack([np.minimum(a, c), np.maximum(a, c)], axis=1), axis=0)
        return both[:, 0], both[:, 1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ready in _groups(batches, ("key", "part", "kind", "level", "side", "cross", "rep", "n", "comp", "parity")):
            a, c = compare(ready)
            if len(a):
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(c)], names=["a", "b"])

    return run


def _blocks(rows: DataFrame, sizes: DataFrame, block: int) -> DataFrame:
    """Rows of keys with two documents at least, dealt to all pairs of the key's blocks."""
    shared = rows.join(sizes, ["key", "kind"])
    shared = shared.withColumn("nb", F.ceil(F.col("docs") / block).cast("int"))
    mine = F.pmod(F.xxhash64("rep"), F.col("nb")).cast("int")
    return (
        shared.withColumn("mine", mine)
        .withColumn("other", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
        .withColumn("part", F.least("mine", "other").cast("long") * F.lit(1 << 20) + F.greatest("mine", "other"))
        .withColumn("cross", (F.col("mine") != F.col("other")).cast("byte"))
        .withColumn("side", (F.col("mine") > F.col("other")).cast("byte"))
        .select("key", "kind", "part", "early", "cross", "side", "rep", "n")
    )


def _sets(k: int, shared, bits: int):
    """Whole sorted shingle sets of the documents that the candidate bitmap lets through."""

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        flags = shared.value
        for batch in batches:
            on = bitmaps.test(flags, batch["doc_id"].to_numpy(), bits)
            if not on.any():
                continue
            batch = batch.filter(pa.array(on))
            ids = batch["doc_id"].to_numpy()
            for lo, hi, data, at in tk.slices(batch["text"]):
                sets = [g.tobytes() for g in shingles(data, at, k)]
                yield pa.RecordBatch.from_arrays([pa.array(ids[lo:hi]), pa.array(sets, pa.binary())], names=["doc_id", "grams"])

    return build


def _verify(percent: int):
    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            a, c = [], []
            for x, y, p, q in zip(b["a"].to_pylist(), b["b"].to_pylist(), b["x"].to_pylist(), b["y"].to_pylist(), strict=True):
                p, q = np.frombuffer(p, np.uint64), np.frombuffer(q, np.uint64)
                at = np.searchsorted(q, p)
                same = int((q[np.minimum(at, len(q) - 1)] == p).sum())
                if 100 * same >= percent * (len(p) + len(q) - same):
                    a.append(x)
                    c.append(y)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(c, pa.int64())], names=["a", "b"])

    return check


def _close(percent: int):
    """Pairs whose own parity bitmaps leave room for enough common tokens."""

    def close(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            on = []
            for p, q, m, n in zip(batch["p"].to_pylist(), batch["q"].to_pylist(), batch["m"].to_pylist(), batch["n"].to_pylist(), strict=True):
                x, y = (np.unpackbits(np.frombuffer(v, np.uint8)).astype(bool) for v in (p, q))
                bits = min(len(x), len(y))
                apart = int((_folded(x, bits) ^ _folded(y, bits)).sum())
                on.append((200 - (100 - percent)) * apart <= (100 - percent) * (m + n))
            yield batch.select(["a", "b"]).filter(pa.array(on, pa.bool_()))

    return close


def _links(docs: DataFrame, pairs: DataFrame, reps: DataFrame, k: int, percent: int) -> DataFrame:
    """The candidate pairs (a, b) whose whole sets are similar enough."""
    spark = docs.sparkSession
    size = lambda c, n, p: reps.select(F.col("rep").alias(c), F.col("n").alias(n), F.coalesce("longer", "parity").alias(p))
    near = pairs.join(size("a", "m", "p"), "a").join(size("b", "n", "q"), "b").select("a", "b", "m", "n", "p", "q")
    near = cut(stage(packed(near, pairs.count(), 10_000), _close(percent), "a long, b long"))
    discard(pairs)
    found = near.count()
    bits = bitmaps.bits_for(2 * found, CANDIDATE_BITS)
    ends = near.select(F.col("a").alias("v")).unionByName(near.select(F.col("b").alias("v")))
    shared = spark.sparkContext.broadcast(bitmaps.bitmap(ends, "v", bits))
    sets = cut(stage(docs, _sets(k, shared, bits), "doc_id long, grams binary"))
    both = near.join(sets.select(F.col("doc_id").alias("a"), F.col("grams").alias("x")), "a")
    both = both.join(sets.select(F.col("doc_id").alias("b"), F.col("grams").alias("y")), "b")
    both = packed(both.select("a", "b", "x", "y"), found, 500)
    links = cut(stage(both, _verify(percent), "a long, b long"))
    discard(near, sets)
    return links


def join_documents(docs: DataFrame, shingle: int = 3, percent: int = 90, block: int = BLOCK) -> DataFrame:
    """doc_id, n_shingles, component_id of every document.

    Documents link when 100 * intersection >= percent * union of their shingle sets.
    ``component_id`` is the smallest doc_id reachable by links, the document included.
    """
    spark = docs.sparkSession
    docs = texts(docs)
    over = spark.sparkContext.broadcast(frequency_excess(frequency_sketch(docs, shingle)))
    schema = "doc_id long, n long, one long, two long, keys binary, kinds binary, level byte, parity binary, longer binary"
    identity = ["n", "one", "two"]
    profiles = stage(docs, _profile(shingle, percent, over), schema).where("n > 0 AND doc_id IS NOT NULL")
    reps = profiles.groupBy(*identity).agg(F.min("doc_id").alias("rep"), F.min_by(F.struct("keys", "kinds", "level", "parity", "longer"), "doc_id").alias("p"))
    reps = cut(reps.select(*identity, "rep", "p.*"))
    schema = "key long, kind byte, early byte, rep long, n long"
    filing = packed(reps.select("keys", "kinds", "rep", "n"), reps.count(), 2_000)
    every = stage(filing, _explode(), schema, 8192)
    sizes = every.groupBy("key", "kind").agg(F.count("*").alias("docs"), F.min("n").alias("low"), F.max("n").alias("high"))
    # A pair of documents too unlike in size needs no further look.
    sizes = cut(sizes.where((F.col("docs") > 2) | ((F.col("docs") == 2) & (100 * F.col("low") >= percent * F.col("high")))).select("key", "kind", "docs"))
    # Beyond the largest bitmap more keys pass than are shared; the join with their sizes drops them.
    bits = bitmaps.bits_for(sizes.count(), REPEATED_BITS)
    shared = spark.sparkContext.broadcast(bitmaps.bitmap(sizes, "key", bits))
    every = stage(filing, _explode(shared, bits), schema, 8192)
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1)

    def by_key(rows: DataFrame, count: int, *order: str) -> DataFrame:
        """Whole groups of keys, one after another; a task takes several shuffled parts."""
        dealt = rows.repartition(parts, "key", "kind", "part").sortWithinPartitions("key", "kind", "part", *order)
        return packed(dealt, count, 50_000)

    def fitting(rows: DataFrame, count: int) -> DataFrame:
        return cut(stage(by_key(rows, count, "n").select(*FILED), _fits(percent), FILED_TYPES, None))

    def candidates(rows: DataFrame, every: bool) -> DataFrame:
        dealt = by_key(rows.join(reps.select("rep", "level", "parity"), "rep"), rows.count(), "side", "rep")
        return cut(stage(dealt, _pairs(percent, every), "a long, b long", 8192).distinct())

    total = sizes.agg(F.sum("docs")).first()[0] or 0
    filed = fitting(_blocks(every, sizes, block).withColumn("comp", F.col("rep")), total)
    # Rounds of one partner for each key, while they find links: components of dense groups grow
    # fast this way. The last round takes all pairs that still lie in different components.
    links, now = None, filed.where("early = 1")
    for step in range(ROUNDS):
        last = step == ROUNDS - 1
        more = _links(docs, candidates(now, last), reps, shingle, percent)
        if not more.isEmpty():
            links = more if links is None else links.unionByName(more)
            group = components(links, "a", "b").withColumnRenamed("node", "rep")
        elif links is None:
            group = more.select(F.col("a").alias("rep"), F.col("b").alias("component_id"))
        if not last:
            joined = filed.drop("comp").join(group, "rep", "left").withColumn("comp", F.coalesce("component_id", "rep"))
            now = fitting(joined, filed.count())
    named = reps.select(*identity, "rep").join(group, "rep", "left")
    named = named.select(*identity, F.coalesce("component_id", "rep").alias("component_id"))
    out = stage(docs, _identity(shingle), "doc_id long, n long, one long, two long").join(named, identity, "left")
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"))


def keep_one(docs: DataFrame, shingle: int = 5, percent: int = 80) -> DataFrame:
    """One document of each near-duplicate group, the one with the smallest doc_id.

    Documents without words have no group and stay.
    """
    columns = docs.columns
    lead = join_documents(docs, shingle, percent).where("doc_id <> component_id").select(F.col("doc_id").alias("__id")).distinct()
    return docs.join(lead, docs["doc_id"] == lead["__id"], "left_anti").select(*columns)
