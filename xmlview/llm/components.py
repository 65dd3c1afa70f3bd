"""Connected components of an edge table: distributed union-find.

Each task contracts its own edges to a forest with a union-find over arrays; what is left is hooked together by alternating star
steps, written to the shared folder after each, until nothing changes. Forests that one task can hold are finished by one task.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .frames import batch_of, cut, lean

#: Edges that a single task may hold: 16 bytes each.
EDGES_PER_TASK = 4_000_000


def forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, least node of its component) for the nodes of the edges (a, b), by repeated hooking and pointer jumping."""
    nodes, at = np.unique(np.concatenate((a, b)), return_inverse=True)
    u, v = at[: len(a)], at[len(a) :]
    root = np.arange(len(nodes))
    while True:
        ru, rv = root[u], root[v]
        live = ru != rv
        if not live.any():
            return nodes, nodes[root]
        u, v, ru, rv = u[live], v[live], ru[live], rv[live]
        np.minimum.at(root, np.maximum(ru, rv), np.minimum(ru, rv))
        while True:
            up = root[root]
            if (up == root).all():
                break
            root = up


def _contract(batches):
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])
    parts = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches if b.num_rows]
    if parts:
        node, root = forest(np.concatenate([x for x, _ in parts]), np.concatenate([y for _, y in parts]))
        far = node != root
        yield batch_of(schema, node[far], root[far])


def components(edges: DataFrame, per_task: int = EDGES_PER_TASK) -> DataFrame:
    """(node, root) of every node of a frame of edges (a bigint, b bigint); root is the component's least node.

    Loops and repeated edges don't matter; edges with a null end are ignored; no edges give no rows.
    """
    kind = "a bigint, b bigint"
    e = cut(edges.toDF("a", "b").where("a <> b").mapInArrow(lean(_contract), kind))
    n = e.count()
    while n > per_task:
        e = cut(e.repartition(max(2, -(-2 * n // per_task)), "b").mapInArrow(lean(_contract), kind))
        both = e.union(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        # Large star: every greater neighbour is tied to the least of the neighbourhood; small star: the rest.
        low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.where("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        down = large.union(low.where("m < a").select("a", F.col("m").alias("b"))).distinct()
        least = down.groupBy("a").agg(F.min("b").alias("m"))
        small = down.join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").union(least.select("a", F.col("m").alias("b")))
        following = cut(small.where("a <> b").distinct())
        same = following.exceptAll(e.distinct()).isEmpty() and e.distinct().exceptAll(following).isEmpty()
        e, n = following, following.count()
        if same:
            break
    else:
        e = cut(e.coalesce(1).mapInArrow(lean(_contract), kind))
    return e.select(F.col("a").alias("node"), F.col("b").alias("root")).union(e.select("b", "b").distinct())
