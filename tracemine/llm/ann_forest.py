"""Near-duplicate vectors by a forest of random-projection trees.

Trees are grown on a bounded sample: a node is split at a random quantile of the projection
on a random direction, and whatever lies near the split goes to both sides. Every vector then
descends every tree. Within a leaf all pairs are compared in double precision; a pair
that meets in several leaves counts only in the first of them. Leaves that stay large,
because their vectors are too alike to be told apart, are compared block against block.
Leaves hand on link counts and a spanning forest of their links, never the pairs.

Equal vectors are one representative with a weight before trees come in. Edge cases:
vectors that are null, empty, zero, or hold a null or non-finite component link with
nothing; vectors of different size never link; ties at the threshold link; an empty table
gives no rows; other columns are ignored.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tracemine.llm.common import cut, discard, stage
from tracemine.llm.components import components, union_find

_MASK = (1 << 64) - 1


#: Vectors that a task turns into arrays at once.
BATCH_ROWS = 2048


@dataclass(frozen=True)
class ForestConfig:
    """``sample`` bounds the rows that trees are fitted on; ``rounds`` the refits of large leaves."""

    trees: int = 6
    leaf: int = 768
    spill: float = 0.15
    sample: int = 20_000
    block: int = 2048
    rounds: int = 3
    seed: int = 11


def _child(node: int, side: int) -> int:
    x = (node * 2 + side + 0x9E3779B97F4A7C15) & _MASK
    x = ((x ^ (x >> 30)) * 0xBF58476D1CE4E5B9) & _MASK
    x = ((x ^ (x >> 27)) * 0x94D049BB133111EB) & _MASK
    return (x ^ (x >> 31)) >> 1


def _root(tree: int, size: int, seed: int) -> int:
    return _child(_child(seed, tree), size)


@dataclass
class Split:
    direction: np.ndarray
    low: float
    high: float
    left: int
    right: int


def _grow(nodes: dict[int, Split], node: int, x: np.ndarray, scale: float, config: ForestConfig) -> None:
    """Split ``node`` while the rows that its sample stands for are more than a leaf."""
    if len(x) * scale <= config.leaf or len(x) < 8:
        return
    rng = np.random.default_rng([config.seed, node & 0xFFFFFFFF, node >> 32])
    for _ in range(8):
        direction = rng.standard_normal(x.shape[1])
        direction /= np.linalg.norm(direction)
        p = x @ direction
        at = float(np.quantile(p, rng.uniform(0.35, 0.65)))
        margin = config.spill * float(p.std())
        left, right = p <= at + margin, p >= at - margin
        # A clump lies wholly on one side or in the overlap: such a split is of no use.
        if max(left.sum(), right.sum()) <= 0.8 * len(x):
            break
    else:
        return
    a, b = _child(node, 0), _child(node, 1)
    nodes[node] = Split(direction, at - margin, at + margin, a, b)
    _grow(nodes, a, x[left], scale, config)
    _grow(nodes, b, x[right], scale, config)


def _descend(nodes: dict[int, Split], x: np.ndarray, roots: list[int]) -> list[list[int]]:
    """The leaves of each row of ``x``, tree after tree."""
    out: list[list[int]] = [[] for _ in range(len(x))]
    todo = [(r, np.arange(len(x))) for r in reversed(roots)]
    while todo:
        node, rows = todo.pop()
        split = nodes.get(node)
        if split is None:
            for r in rows.tolist():
                out[r].append(node)
            continue
        p = x[rows] @ split.direction
        right, left = rows[p >= split.low], rows[p <= split.high]
        if len(right):
            todo.append((split.right, right))
        if len(left):
            todo.append((split.left, left))
    return out


def _unit(rows: list[bytes], dtype: str) -> np.ndarray:
    x = np.frombuffer(b"".join(rows), dtype).reshape(len(rows), -1).astype(np.float64)
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def _vectors(column: pa.Array, dtype: str) -> list[bytes]:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    at = column.offsets.to_numpy()
    flat = column.values.to_numpy(zero_copy_only=False).astype(dtype)
    return [flat[a:b].tobytes() for a, b in zip(at[:-1], at[1:], strict=True)]


def _by_size(rows: list[bytes]) -> Iterator[np.ndarray]:
    size = np.array([len(r) for r in rows])
    for n in np.unique(size):
        yield np.flatnonzero(size == n)


def _file(shared, dtype: str, config: ForestConfig):
    """A row for each vector and leaf, with all leaves of the vector."""

    def file(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        nodes = shared.value
        for batch in batches:
            rows = _vectors(batch["embedding"], dtype)
            rep, weight = batch["rep"].to_numpy(), batch["weight"].to_numpy()
            for some in _by_size(rows):
                mine = [rows[i] for i in some.tolist()]
                size = len(mine[0]) // np.dtype(dtype).itemsize
                found = _descend(nodes, _unit(mine, dtype), [_root(t, size, config.seed) for t in range(config.trees)])
                n = np.array([len(f) for f in found])
                at = np.repeat(np.arange(len(mine)), n)
                packed = [np.array(sorted(f), np.int64).tobytes() for f in found]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(np.concatenate([np.array(f, np.int64) for f in found])),
                        pa.array(rep[some][at]),
                        pa.array(weight[some][at]),
                        pa.array([mine[i] for i in at.tolist()], pa.binary()),
                        pa.array([packed[i] for i in at.tolist()], pa.binary()),
                    ],
                    names=["leaf", "rep", "weight", "vector", "leaves"],
                )

    return file


def _compare(leaf: int, b: dict[str, np.ndarray], threshold: float, dtype: str):
    """(vector, weight linked to it, root) of the pairs that this leaf owns."""
    rep, weight, side, cross = b["rep"], b["weight"], b["side"], bool(b["cross"][0])
    x = _unit(b["vector"].tolist(), dtype)
    own = [np.frombuffer(v, np.int64) for v in b["leaves"].tolist()]
    names, which = np.unique(np.concatenate(own), return_inverse=True)
    # Leaves before this one as bits of each vector: a pair with such a bit in common met there.
    earlier = int(np.searchsorted(names, leaf))
    bits = np.zeros((len(rep), max(1, -(-earlier // 64))), np.uint64)
    row = np.repeat(np.arange(len(rep)), [len(o) for o in own])
    before = which < earlier
    np.bitwise_or.at(bits, (row[before], which[before] >> 6), np.uint64(1) << (which[before] & 63).astype(np.uint64))
    linked = np.zeros(len(rep), np.int64)
    us, vs = [], []
    for lo in range(0, len(rep), 256):
        hi = min(lo + 256, len(rep))
        i, j = np.nonzero(x[lo:hi] @ x[lo:].T >= threshold)
        i, j = i + lo, j + lo
        ok = i < j
        if cross:
            ok &= side[i] != side[j]
        i, j = i[ok], j[ok]
        if earlier and len(i):
            first = ~(bits[i] & bits[j]).any(axis=1)
            i, j = i[first], j[first]
        if len(i):
            linked += np.bincount(i, weights=weight[j], minlength=len(rep)).astype(np.int64)
            linked += np.bincount(j, weights=weight[i], minlength=len(rep)).astype(np.int64)
            a, c = union_find(i, j)
            us.append(a)
            vs.append(c)
    if not us:
        return None
    node, root = union_find(np.concatenate(us), np.concatenate(vs))
    low = np.full(len(rep), np.iinfo(np.int64).max)
    np.minimum.at(low, root, rep[node])
    return rep[node], linked[node], low[root]


def _search(threshold: float, dtype: str):
    fields = ("leaf", "part", "cross", "side", "rep", "weight", "vector", "leaves")

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest: dict[str, np.ndarray] = {}
        for batch in itertools.chain(batches, [None]):
            if batch is not None:
                if not batch.num_rows:
                    continue
                got = {c: np.array(batch[c].to_pylist(), object) if c in ("vector", "leaves") else batch[c].to_numpy(zero_copy_only=False) for c in fields}
                rest = {c: np.concatenate([rest[c], v]) for c, v in got.items()} if rest else got
                last = (rest["leaf"] == rest["leaf"][-1]) & (rest["part"] == rest["part"][-1])
                ready = {c: v[~last] for c, v in rest.items()}
                rest = {c: v[last] for c, v in rest.items()}
            else:
                ready = rest
            if not ready or not len(ready["rep"]):
                continue
            edge = np.flatnonzero(np.r_[True, (ready["leaf"][1:] != ready["leaf"][:-1]) | (ready["part"][1:] != ready["part"][:-1]), True])
            for a, b in zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True):
                if b - a > 1 and (out := _compare(int(ready["leaf"][a]), {c: v[a:b] for c, v in ready.items()}, threshold, dtype)):
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in out], names=["rep", "linked", "root"])

    return search


def usable(vector: Column) -> Column:
    """True for vectors with a direction: no null or non-finite component, not all zero."""
    finite = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return F.coalesce(vector.isNotNull() & (F.size(vector) > 0) & finite & F.exists(vector, lambda x: x != 0), F.lit(False))


def _representatives(vectors: DataFrame) -> DataFrame:
    return vectors.where("usable").groupBy("one", "two").agg(F.min("vec_id").alias("rep"), F.count("*").alias("weight"), F.first("embedding").alias("embedding"))


def _sampled(rows: DataFrame, total: int, bound: int) -> DataFrame:
    """About ``bound`` rows at most, chosen by a hash of the id."""
    keep = F.pmod(F.xxhash64(F.lit(5), "rep"), F.lit(1 << 20)) < int((1 << 20) * min(1.0, bound / max(total, 1)))
    return rows.where(keep)


def fit_forest(reps: DataFrame, total: int, dtype: str, config: ForestConfig) -> dict[int, Split]:
    """Splits by node. Leaves that come out large are sampled and split again."""
    nodes: dict[int, Split] = {}
    share = max(1.0, total / config.sample)
    rows = _vectors(_sampled(reps, total, config.sample).select("embedding").toArrow()["embedding"], dtype)
    for some in _by_size(rows) if rows else ():
        mine = _unit([rows[i] for i in some.tolist()], dtype)
        for tree in range(config.trees):
            _grow(nodes, _root(tree, mine.shape[1], config.seed), mine, share, config)
    return nodes


def _refit(filed: DataFrame, sizes: DataFrame, nodes: dict[int, Split], dtype: str, config: ForestConfig) -> bool:
    """Split leaves that the first sample was too thin for; True if any was split."""
    large = sizes.where(F.col("n") > 4 * config.block)
    total = large.agg(F.sum("n")).first()[0]
    if not total:
        return False
    share = max(1.0, total / config.sample)
    rows = _sampled(filed.join(large, "leaf", "left_semi"), total, config.sample).select("leaf", "vector").toArrow()
    leaf, vector = rows["leaf"].to_numpy(), np.array(rows["vector"].to_pylist(), object)
    before = len(nodes)
    for node in np.unique(leaf).tolist():
        _grow(nodes, node, _unit(vector[leaf == node].tolist(), dtype), share, config)
    return len(nodes) > before


def near_duplicates(vectors: DataFrame, threshold: float = 0.9, config: ForestConfig = ForestConfig()) -> DataFrame:
    """vec_id, n_links, component_id, kept of every row of (vec_id, embedding)."""
    spark = vectors.sparkSession
    dtype = "f4" if "array<float>" in dict(vectors.dtypes)["embedding"] else "f8"
    v = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding")
    v = v.withColumn("usable", usable(F.col("embedding")))
    v = v.withColumn("one", F.xxhash64("embedding")).withColumn("two", F.xxhash64(F.lit(7), "embedding"))
    reps = cut(_representatives(v))
    total = reps.count()
    nodes = fit_forest(reps, total, dtype, config)
    schema = "leaf long, rep long, weight long, vector binary, leaves binary"
    for step in range(config.rounds + 1):
        shared = spark.sparkContext.broadcast(nodes)
        filed = stage(reps.select("rep", "weight", "embedding"), _file(shared, dtype, config), schema, BATCH_ROWS)
        sizes = cut(filed.groupBy("leaf").agg(F.count("*").alias("n")).where("n > 1"))
        if step == config.rounds or not _refit(filed, sizes, nodes, dtype, config):
            break
    nb = F.ceil(F.col("n") / config.block).cast("int")
    mine = F.pmod(F.xxhash64("rep"), F.col("nb")).cast("int")
    dealt = (
        filed.join(sizes, "leaf")
        .withColumn("nb", nb)
        .withColumn("mine", mine)
        .withColumn("other", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
        .select(
            "leaf",
            (F.least("mine", "other").cast("long") * F.lit(1 << 20) + F.greatest("mine", "other")).alias("part"),
            (F.col("mine") != F.col("other")).cast("byte").alias("cross"),
            (F.col("mine") > F.col("other")).cast("byte").alias("side"),
            "rep",
            "weight",
            "vector",
            "leaves",
        )
    )
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1)
    dealt = dealt.repartition(parts, "leaf", "part").sortWithinPartitions("leaf", "part", "rep")
    found = cut(stage(dealt, _search(threshold, dtype), "rep long, linked long, root long", BATCH_ROWS))
    discard(sizes)
    linked = found.groupBy("rep").agg(F.sum("linked").alias("linked"))
    group = components(found, "rep", "root").withColumnRenamed("node", "rep")
    named = reps.select("one", "two", "rep", "weight").join(linked, "rep", "left").join(group, "rep", "left")
    named = named.select("one", "two", (F.col("weight") - 1 + F.coalesce("linked", F.lit(0))).alias("n_links"), F.coalesce("component_id", "rep").alias("group"))
    out = v.select("vec_id", "usable", "one", "two").join(named, ["one", "two"], "left")
    return out.select(
        "vec_id",
        F.when(F.col("usable"), F.col("n_links")).otherwise(F.lit(0)).cast("long").alias("n_links"),
        F.when(F.col("usable"), F.col("group")).otherwise(F.col("vec_id")).alias("component_id"),
    ).withColumn("kept", F.col("vec_id") == F.col("component_id"))
