"""Connected components of an edge table by alternating large-star and small-star steps.

Each step replaces edges by edges to the smallest known neighbour, so the number of rows never grows beyond the
number of distinct edges, and a hub costs one partial minimum and a join that adaptive execution can split. Once a count shows that
few edges are left, one task finishes them: the same result, without a dozen shuffles of next to nothing.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from regroup.plans.staging import stage


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
    return both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = down.groupBy("a").agg(F.min("b").alias("m"))
    moved = down.join(least, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return least.select("a", F.col("m").alias("b")).union(moved).where("a <> b").distinct()


#: Edges (16 bytes each) that one task may finish.
FEW_EDGES = 1 << 20


def settle(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nodes and the least node reachable from each, by repeated minima over edges and pointer jumping."""
    nodes, at = np.unique(np.concatenate((a, b)), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    label = np.arange(len(nodes))
    while True:
        low = np.minimum(label[x], label[y])
        new = label.copy()
        np.minimum.at(new, label[x], low)
        np.minimum.at(new, label[y], low)
        new = new[new]
        if (new == label).all() and (new[x] == new[y]).all():
            return nodes, nodes[label]
        label = new


def _finish(batches):
    rows = [(x.column(0).to_numpy(), x.column(1).to_numpy()) for x in batches]
    if rows:
        nodes, least = settle(np.concatenate([r[0] for r in rows]), np.concatenate([r[1] for r in rows]))
        yield pa.RecordBatch.from_arrays([pa.array(nodes), pa.array(least)], ["node", "component"])


def connected_components(edges: DataFrame, max_rounds: int = 60, few: int = FEW_EDGES) -> DataFrame:
    """edges(a, b) -> (node, component): the smallest node reachable, for every node that has an edge."""
    now = stage(edges.select(F.col("a").cast("long"), F.col("b").cast("long")).where("a <> b"), "edges")
    mark = None
    for _ in range(max_rounds):
        if now.count() <= few:
            return stage(now.coalesce(1).mapInArrow(_finish, "node long, component long"), "components")
        now = stage(_small_star(_large_star(now)), "star")
        row = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)"))).first()
        if row == mark:
            break
        mark = row
    else:
        raise RuntimeError("components did not settle")
    roots = now.groupBy(F.col("b").alias("node")).agg(F.min("b").alias("component"))
    return stage(now.select(F.col("a").alias("node"), F.col("b").alias("component")).union(roots), "components")
