"""Transitive duplicate groups (connected components) and group-level measures."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from .scratch import Scratch

MAX_ROUNDS = 60
#: Edges that a task contracts at once.
CHUNK_EDGES = 1 << 22
EDGES = "u long, v long"


def local_forest(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, root) of every node that isn't the least of its component, for these edges alone."""
    nodes, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = at[: len(u)], at[len(u) :]
    parent = np.arange(len(nodes))
    while True:
        pa_, pb = parent[a], parent[b]
        apart = pa_ != pb
        if not apart.any():
            break
        a, b, pa_, pb = a[apart], b[apart], pa_[apart], pb[apart]
        np.minimum.at(parent, np.maximum(pa_, pb), np.minimum(pa_, pb))
        while ((up := parent[parent]) != parent).any():
            parent = up
    moved = np.flatnonzero(parent != np.arange(len(nodes)))
    return nodes[moved], nodes[parent[moved]]


def _contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A task's edges become stars. Same components, at most as many edges as nodes."""
    held_u, held_v = [], []

    def stars() -> pa.RecordBatch:
        u, v = local_forest(np.concatenate(held_u), np.concatenate(held_v))
        return pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], ["u", "v"])

    n = 0
    for batch in batches:
        held_u.append(batch.column(0).to_numpy())
        held_v.append(batch.column(1).to_numpy())
        n += batch.num_rows
        if n >= CHUNK_EDGES:
            out = stars()
            if out.num_rows > CHUNK_EDGES // 2:
                yield out
                held_u, held_v, n = [], [], 0
            else:
                held_u, held_v, n = [out.column(0).to_numpy()], [out.column(1).to_numpy()], out.num_rows
    if n:
        yield stars()


def _neighbour_min(edges: DataFrame) -> DataFrame:
    return edges.groupBy("u").agg(F.min("v").alias("m"))


def _is_forest_of_stars(cur: DataFrame) -> bool:
    """Every node is one node's leaf, or a root, not both."""
    ends = cur.select(F.col("u").alias("n"), F.lit(1).alias("leaf"), F.lit(0).alias("root")).unionByName(cur.select(F.col("v").alias("n"), F.lit(0).alias("leaf"), F.lit(1).alias("root")))
    return not ends.groupBy("n").agg(F.sum("leaf").alias("leaf"), F.max("root").alias("root")).where("leaf > 1 OR (leaf = 1 AND root = 1)").limit(1).count()


def star_edges(edges: DataFrame, src: str, dst: str, scratch: Scratch | None = None) -> DataFrame:
    """(node, root) for every node of an undirected edge list, root = smallest reachable id.

    Each task first contracts the edges it has, so that a small graph, or parts that lie
    together, need no round. Rounds alternate two contractions: each node hands its larger
    neighbours to its smallest neighbour, then its smaller neighbours to the smallest of
    them. Minima are map-side combined and joined back, so a hub's row list never sits in one
    task. Every round is written to the shared folder; rounds grow with the
    logarithm of the diameter.
    """
    scratch = scratch or Scratch(edges.sparkSession, "components")
    cur = (
        edges.select(F.greatest(src, dst).cast("long").alias("u"), F.least(src, dst).cast("long").alias("v"))
        .where("u <> v")
        .distinct()
    )
    cur = scratch.cut(cur.mapInArrow(_contract, EDGES), "edges")
    for _ in range(MAX_ROUNDS):
        if _is_forest_of_stars(cur):
            break
        both = cur.unionByName(cur.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = _neighbour_min(both).select("u", F.least("u", "m").alias("m"))
        large = (
            both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        )
        low = _neighbour_min(large)
        small = (
            large.join(low, "u")
            .select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e"))
            .select("e.u", "e.v")
            .where("u <> v")
            .distinct()
        )
        nxt = scratch.cut(small.mapInArrow(_contract, EDGES), "round")
        scratch.drop(cur)
        cur = nxt
    else:
        raise RuntimeError(f"components did not settle in {MAX_ROUNDS} rounds")
    stars = cur.select(F.col("u").alias("node"), F.col("v").alias("root"))
    roots = cur.select(F.col("v").alias("node")).distinct().select("node", F.col("node").alias("root"))
    return stars.unionByName(roots)


def connected_groups(vertices: DataFrame, pairs: DataFrame, id_col: str = "page_id", src: str = "lo_id", dst: str = "hi_id") -> DataFrame:
    """Every vertex with its group id (smallest member); vertices without pairs are singletons."""
    stars = star_edges(pairs, src, dst)
    return (
        vertices.select(id_col)
        .join(stars.withColumnRenamed("node", id_col), id_col, "left")
        .select(id_col, F.coalesce("root", id_col).alias("group_id"))
    )
