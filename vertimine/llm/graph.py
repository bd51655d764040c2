"""Connected components of an edge table, without a collect and without a local checkpoint."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vertimine.llm.textkit import drop, lean, written

#: edges that one task turns into a forest at a time
FOREST_EDGES = 1 << 20


def spanning_stars(pairs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, smallest node of its component) of all nodes that the rows of ``pairs`` name."""
    nodes, at = np.unique(pairs, return_inverse=True)
    x, y = at.reshape(-1, 2).T
    root = np.arange(len(nodes))
    while (root[x] != root[y]).any():
        p, q = root[x], root[y]
        np.minimum.at(root, np.maximum(p, q), np.minimum(p, q))
        while (root != root[root]).any():
            root = root[root]
    return nodes, nodes[root]


@lean
def _forests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The edges of a task as stars that join as much; a star's smallest node has a loop."""
    held = [np.stack([b.column("hi").to_numpy(), b.column("lo").to_numpy()], axis=1) for b in batches if b.num_rows]
    if held:
        node, root = spanning_stars(np.concatenate(held))
        yield pa.record_batch({"hi": node, "lo": root})


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(node, component) for every node of ``edges`` (a, b: long); a component is named by its smallest node.

    The edges are first dealt evenly, without a key, so that no task has over about ``FOREST_EDGES`` of them, and each task
    hands on stars that join as much as its share does: at most one edge a node. If one task could hold all edges,
    its stars are the components. Otherwise each round links all larger neighbours of a node to its smallest one, then all
    smaller ones, so paths halve while the number of edges never grows. The pass that finds
    the minima also tells if only stars are left; edges that come as stars need no round. Minima are
    combined before the shuffle; the join that brings a node's minimum back to its edges
    reads two plain exchanges (the minima are a written table by then), so that adaptive
    execution can split a hub. Null ends are dropped; loops count as a node."""
    spark = edges.sparkSession
    given = written(spark, edges.where("a is not null and b is not null").select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")), "edges")
    shares = max(1, -(-given.count() // FOREST_EDGES))
    forests = given.repartition(shares).mapInArrow(_forests, "hi long, lo long")
    now = nodes = written(spark, forests if shares == 1 else forests.distinct(), "edges")
    drop(given)
    if shares == 1:
        return now.select(F.col("hi").alias("node"), F.col("lo").alias("component"))
    for _ in range(most_rounds):
        both = now.select(F.col("hi").alias("u"), F.col("lo").alias("v")).unionAll(now.where("hi != lo").select(F.col("lo").alias("u"), F.col("hi").alias("v")))
        u, v = F.col("u"), F.col("v")
        low = written(spark, both.groupBy("u").agg(F.least(F.min("v"), u).alias("m"), F.count_if(v < u).alias("up"), F.count_if(v > u).alias("down")), "edges")
        state = low.agg(F.coalesce(F.max("up"), F.lit(0)).alias("parents"), F.count_if((F.col("up") > 0) & (F.col("down") > 0)).alias("inner")).first()
        if state.parents <= 1 and not state.inner:  # only stars are left
            drop(low)
            break
        large = both.where("v > u").join(low.select("u", "m"), "u").select(v.alias("hi"), F.col("m").alias("lo"))
        low2 = written(spark, large.groupBy("hi").agg(F.min("lo").alias("m")), "edges")
        small = large.join(low2, "hi")
        before, now = now, written(spark, small.where("lo != m").select(F.col("lo").alias("hi"), F.col("m").alias("lo")).unionAll(low2.select("hi", F.col("m").alias("lo"))).where("hi != lo").distinct(), "edges")
        drop(low, low2, *(() if before is nodes else (before,)))
    else:
        raise RuntimeError(f"components are not settled after {most_rounds} rounds")
    roots = nodes.select(F.col("hi").alias("node")).distinct()  # each node of a forest is once on this side
    now = now.where("hi != lo")
    return roots.join(now, roots.node == now.hi, "left").select("node", F.coalesce("lo", "node").alias("component"))
