"""Connected components of a link table, by contraction."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from planreuse.llm.store import cut


def least_reached(n: int, r: np.ndarray, c: np.ndarray) -> np.ndarray:
    """Least index that each of n indices reaches over the pairs."""
    label = np.arange(n)
    while True:
        m = np.minimum(label[r], label[c])
        new = label.copy()
        np.minimum.at(new, r, m)
        np.minimum.at(new, c, m)
        np.minimum.at(new, label[r], m)
        np.minimum.at(new, label[c], m)
        new = new[new]
        if (new == label).all():
            return label
        label = new


def _solved(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """All edges of a partition: (node, component)."""
    held = [np.stack([b.column(0).to_numpy(), b.column(1).to_numpy()]) for b in batches if b.num_rows]
    if held:
        nodes, at = np.unique(np.concatenate(held, axis=1), return_inverse=True)
        r, c = at.reshape(2, -1)
        yield pa.record_batch([pa.array(nodes), pa.array(nodes[least_reached(len(nodes), r, c)])], names=["node", "component"])


def _keyed(df: DataFrame, col: str) -> DataFrame:
    """Join key as a new expression: both join sides are then exchanged and a hot key's partition can be split."""
    return df.withColumn("key", F.bitwise_not(col))


def _roots(edges: DataFrame) -> DataFrame:
    """(node, component): every node hooks onto its least neighbour, if that is less, and pointers are followed to their ends."""
    one = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    hooks = cut(one.groupBy("u").agg(F.least(F.first("u"), F.min("v")).alias("component")).withColumnRenamed("u", "node"))
    while True:
        up = hooks.select(F.bitwise_not("node").alias("key"), F.col("component").alias("up"))
        jumped = cut(_keyed(hooks, "component").join(up, "key").selectExpr("node", "up AS component", "up <> component AS moved"))
        hooks = jumped.select("node", "component")
        if not jumped.where("moved").limit(1).count():
            return hooks


def components(links: DataFrame, a: str = "a", b: str = "b", in_task: int = 2_000_000) -> DataFrame:
    """(node, component) for every node that a link names; the component is its least reachable node.

    Links are undirected and may repeat; loops and nulls connect nothing. While
    there are more than in_task distinct links, each round merges every node into
    the least one that its hooks lead to and keeps the links between merged nodes;
    at most in_task links (16 bytes each) are then solved by one task. The bound
    changes the work, never the result. Only counts reach the driver.
    """
    one = links.select(F.col(a).cast("long").alias("u"), F.col(b).cast("long").alias("v")).where("u is not null and v is not null and u <> v")
    edges = cut(one.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct())
    merged: list[DataFrame] = []
    while edges.count() > in_task:
        roots = _roots(edges)
        merged.append(roots)
        near = roots.select(F.bitwise_not("node").alias("key"), F.col("component").alias("c"))
        left = _keyed(edges, "u").join(near, "key").select(F.col("c").alias("x"), F.bitwise_not("v").alias("key"))
        both = left.join(near, "key").where("x <> c")
        edges = cut(both.select(F.least("x", "c").alias("u"), F.greatest("x", "c").alias("v")).distinct())
    out = edges.repartition(1).mapInArrow(_solved, "node long, component long")
    for roots in reversed(merged):
        then = out.select(F.bitwise_not("node").alias("key"), F.col("component").alias("last"))
        out = _keyed(roots, "component").join(then, "key", "left").select("node", F.coalesce("last", "component").alias("component"))
    return cut(out)
