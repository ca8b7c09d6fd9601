"""Connected components of a link table, with nothing gathered on the driver.

A round joins links inside each partition by a union-find, so a node is left with one link
to a root in each partition that holds it. Then each node takes the smallest of its roots,
and its other roots are linked to that one: these links, between roots only, are the next
round's graph. A node has as many links as there are partitions at most, so no node is hot
however large its component is. Partitions are as many as the links need, ``SHARE`` to each. Each round's choices are kept and composed at the end.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tracemine.llm.common import cut, discard, stage

MAX_ROUNDS = 60


def union_find(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, smallest node of its group) for every node of the links u-v."""
    nodes, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = at[: len(u)], at[len(u) :]
    label = np.arange(len(nodes))
    while True:
        low = np.minimum(label[a], label[b])
        new = label.copy()
        np.minimum.at(new, label[a], low)
        np.minimum.at(new, label[b], low)
        while True:
            hop = new[new]
            if np.array_equal(hop, new):
                break
            new = hop
        if np.array_equal(new, label):
            return nodes, nodes[label]
        label = new


#: Links for each task of a round: the fewer tasks, the more a round joins.
SHARE = 250_000
#: Links that a task holds at once; more are joined in several goes.
HELD = 2_000_000


def _contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(node, root) of every node of the partition's links, roots included."""
    us: list[np.ndarray] = []
    vs: list[np.ndarray] = []
    held = 0
    for b in batches:
        us.append(b["u"].to_numpy())
        vs.append(b["v"].to_numpy())
        held += b.num_rows
        if held > HELD:
            node, root = union_find(np.concatenate(us), np.concatenate(vs))
            us, vs, held = [node], [root], len(node)
            if held > HELD // 2:
                yield pa.RecordBatch.from_arrays([pa.array(node), pa.array(root)], names=["u", "v"])
                us, vs, held = [], [], 0
    if held:
        node, root = union_find(np.concatenate(us), np.concatenate(vs))
        yield pa.RecordBatch.from_arrays([pa.array(node), pa.array(root)], names=["u", "v"])


def components(links: DataFrame, u: str = "u", v: str = "v") -> DataFrame:
    """(node, component_id) for every node with a link; the id is the smallest node reachable.

    ``links`` may hold nulls and self links (both ignored) and repeated links.
    """
    graph = cut(links.select(F.col(u).cast("long").alias("u"), F.col(v).cast("long").alias("v")).where("u <> v"))
    rounds: list[DataFrame] = []
    for _ in range(MAX_ROUNDS):
        stars = stage(graph.coalesce(1 + graph.count() // SHARE), _contract, "u long, v long", None)
        chosen = cut(stars.select("u", "v", F.min("v").over(Window.partitionBy("u")).alias("m")))
        rounds.append(chosen.groupBy("u").agg(F.first("m").alias("m")))
        graph = chosen.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        if graph.isEmpty():
            break
    else:
        raise RuntimeError(f"components did not settle in {MAX_ROUNDS} rounds")
    out = rounds[0]
    for later in rounds[1:]:
        # A node's choice in one round is a root whose own choice may follow in the next.
        then = later.select(F.col("u").alias("m"), F.col("m").alias("then"))
        out = out.join(then, "m", "left").select("u", F.coalesce("then", "m").alias("m"))
    return out.select(F.col("u").alias("node"), F.col("m").alias("component_id"))
