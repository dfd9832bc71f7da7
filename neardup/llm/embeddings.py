"""Embedding near duplicates by an inverted multi-index.

Unit vectors are cut into halves; each half has a codebook of its own, fitted on a
bounded sample, and the two codes span a product grid of cells. Every vector is filed
under its home cell and probes the cells that multi-sequence traversal visits first:
cells in order of the sum of the two halves' squared distances. How many are visited is
measured on a bounded set of sample queries: partners made at the threshold, and the true
partners, found by brute force over all rows, are ranked in their queries' traversals, and
visits go on until the target share of both is reached. Every candidate pair is verified by cosine in double precision.

Labels of a few blocks of rows are compared whole, block by block, and so miss nothing. Visits
have no upper bound: where they are many, labels that take fewer blocks than visits are
compared whole as well.

Equal vectors of a label are one node with a count. Cells beyond ``BLOCK`` residents are
dealt in blocks, and probes go to each. A task sums link counts and reports a spanning
forest of what it linked, so a dense cluster never becomes a list of all its pairs.

Defined results: rows with a null label, and vectors that are null, zero, or hold null or
non-finite components, link with nothing; vectors whose length isn't the usual one link with
their exact copies only; repeated rows link with each other; a null vec_id is never kept.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from neardup.operators.groups import star_edges
from neardup.operators.scratch import Scratch

COSINE = 0.93
TARGET_RECALL = 0.995
#: Bounds: codebook sample, recall queries, residents of one block.
FIT_ROWS, QUERY_ROWS, BLOCK = 20_000, 1_000, 4_096
#: A label of so many blocks at most is compared whole; so is one of as many blocks as visits, if visits are above MOST_VISITS.
EXACT_BLOCKS, MOST_VISITS = 4, 256
CELL_ROWS = 256
#: Made partners of a sampled query.
PARTNERS = 16
MOST_CODES = 1_024


@dataclass
class Grid:
    """Two codebooks of equal size; a cell is code_left * size + code_right."""

    left: np.ndarray
    right: np.ndarray

    @property
    def size(self) -> int:
        return len(self.left)

    def traverse(self, unit: np.ndarray, visits: int) -> np.ndarray:
        """First ``visits`` cells of every row, nearest first; the home cell leads."""
        h = self.left.shape[1]
        near = []
        for half, book in ((unit[:, :h], self.left), (unit[:, h:], self.right)):
            d = (half**2).sum(1)[:, None] - 2 * half @ book.T + (book**2).sum(1)
            order = np.argsort(d, 1, kind="stable")
            near.append((order, np.take_along_axis(d, order, 1)))
        visits = min(visits, self.size**2)
        # The cell at ranks (i, j) has (i + 1)(j + 1) - 1 cells before it at least.
        ranks = [(i, j) for i in range(min(self.size, visits)) for j in range(min(self.size, visits // (i + 1)))]
        i, j = (np.array(x) for x in zip(*ranks, strict=True))
        first = np.argsort(near[0][1][:, i] + near[1][1][:, j], 1, kind="stable")[:, :visits]
        return np.take_along_axis(near[0][0], i[first], 1) * self.size + np.take_along_axis(near[1][0], j[first], 1)


    def places(self, unit: np.ndarray, cells: np.ndarray) -> np.ndarray:
        """Place of each of a row's ``cells`` in the row's traversal, from 1; cells at equal distances count as before it."""
        h = self.left.shape[1]
        left, right = ((half**2).sum(1)[:, None] - 2 * half @ book.T + (book**2).sum(1) for half, book in ((unit[:, :h], self.left), (unit[:, h:], self.right)))
        out = np.empty(cells.shape, np.int64)
        for k, (a, b, c) in enumerate(zip(left, right, cells, strict=True)):
            reach = a[c // self.size] + b[c % self.size] + 1e-12
            out[k] = np.searchsorted(np.sort(b), reach[:, None] - a, "right").sum(1)
        return out


def _k_means(x: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    rng = np.random.default_rng(7)
    book = x[rng.choice(len(x), k, replace=False)]
    for _ in range(rounds):
        code = ((book**2).sum(1) - 2 * x @ book.T).argmin(1)
        count = np.bincount(code, minlength=k)
        sums = np.zeros_like(book)
        np.add.at(sums, code, x)
        book = np.where(count[:, None] > 0, sums / np.maximum(count, 1)[:, None], book)
    return book


def fit_grid(unit: np.ndarray, rows: int) -> Grid:
    """Codebooks whose grid has about ``CELL_ROWS`` of ``rows`` vectors a cell."""
    k = int(np.clip(math.ceil(math.sqrt(rows / CELL_ROWS)), 2, MOST_CODES))
    k = min(k, len(unit))
    h = unit.shape[1] // 2
    return Grid(_k_means(unit[:, :h], k), _k_means(unit[:, h:], k))


def _units(column: pa.ListArray, dim: int) -> np.ndarray:
    x = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, dim)
    # Scaling by the largest component first keeps squares from over- or underflowing.
    x = x / np.abs(x).max(1, keepdims=True) if len(x) else x
    return x / np.sqrt((x**2).sum(1, keepdims=True))


def nodes_of(vectors: DataFrame, id_col: str, vec_col: str, label_col: str) -> tuple[DataFrame, DataFrame]:
    """Rows (vec_id, node or null) and distinct valid nodes (node, label, v, n, least)."""
    rows = vectors.select(F.col(id_col).alias("vec_id"), F.col(label_col).alias("label"), F.col(vec_col).alias("v"))
    sound = (
        F.col("label").isNotNull() & F.col("v").isNotNull() & (F.size("v") > 0)
        & F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0)
    )
    rows = rows.select("vec_id", "label", "v", F.when(F.coalesce(sound, F.lit(False)), F.xxhash64("label", "v")).alias("node"))
    nodes = rows.where("node IS NOT NULL").groupBy("node").agg(F.first("label").alias("label"), F.first("v").alias("v"), F.count("*").alias("n"), F.min("vec_id").alias("least"))
    return rows.select("vec_id", "node"), nodes


def fewest_visits(place: np.ndarray, weight: np.ndarray, target: float) -> int:
    """Least number of visits that reaches the target share of the weights."""
    order = np.argsort(place, kind="stable")
    share = weight[order].cumsum() / weight.sum()
    return int(place[order][np.searchsorted(share, target - 1e-12)])


def visits_assumed(unit: np.ndarray, grid: Grid, cosine: float, target: float) -> int:
    """Cells to visit so that the target share of made partners, which lie at ``cosine`` in random directions, is reached.

    They need no partner among the rows, so that rare near copies are found as well; partners
    nearer than ``cosine`` lie in earlier cells. Every home cell of queries weighs the same.
    """
    rng = np.random.default_rng(11)
    aside = rng.normal(size=(len(unit), PARTNERS, unit.shape[1]))
    aside -= (aside * unit[:, None]).sum(2, keepdims=True) * unit[:, None]
    aside /= np.maximum(np.sqrt((aside**2).sum(2, keepdims=True)), 1e-300)
    made = (cosine * unit[:, None] + math.sqrt(1 - cosine**2) * aside).reshape(-1, unit.shape[1])
    place = grid.places(unit, grid.traverse(made, 1)[:, 0].reshape(len(unit), PARTNERS))
    _, cell, count = np.unique(grid.traverse(unit, 1)[:, 0], return_inverse=True, return_counts=True)
    return fewest_visits(place.ravel(), np.repeat(1 / count[cell], PARTNERS), target)


def visits_needed(nodes: DataFrame, queries: list, grid: Grid, dim: int, cosine: float, target: float) -> int:
    """Cells to visit so that the target share of the queries' true partners lie in them; brute force over all rows.

    Queries weigh the same whatever their number of partners, and so do home cells of queries:
    one dense cluster doesn't hide the small groups.
    """
    if not queries:
        return 1
    spark = nodes.sparkSession
    packed = spark.sparkContext.broadcast((np.array([q["node"] for q in queries]), [q["label"] for q in queries], np.array([q["v"] for q in queries], np.float64), grid))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, labels, vectors, g = packed.value
        unit = vectors / np.sqrt((vectors**2).sum(1, keepdims=True))
        labels, cells = np.array(labels), g.size**2
        for batch in batches:
            x = _units(batch.column(2), dim)
            home = g.traverse(x, 1)[:, 0] if len(x) else np.zeros(0, int)
            node, label = batch.column(0).to_numpy(), batch.column(1).to_numpy(zero_copy_only=False)
            keys = []
            for lo in range(0, len(x), 4_096):
                part = slice(lo, lo + 4_096)
                q, r = np.nonzero((unit @ x[part].T >= cosine) & (labels[:, None] == label[part]) & (ids[:, None] != node[part]))
                keys.append(q * cells + home[part][r])
            key, n = np.unique(np.concatenate(keys or [np.zeros(0, int)]), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(key // cells), pa.array(key % cells), pa.array(n)], ["query", "cell", "n"])

    # A query's partners lie in a few cells: at most one row for a query and a cell.
    got = nodes.select("node", "label", "v").mapInArrow(run, "query long, cell long, n long").groupBy("query", "cell").agg(F.sum("n").alias("n")).toPandas()
    if not len(got):
        return 1
    query, n = got["query"].to_numpy(), got["n"].to_numpy(np.float64)
    vectors = np.array([q["v"] for q in queries], np.float64)
    unit = vectors / np.sqrt((vectors**2).sum(1, keepdims=True))
    share = n / np.bincount(query, n)[query]
    asked = np.unique(query)
    home = grid.traverse(unit, 1)[:, 0]
    _, cell, count = np.unique(home[asked], return_inverse=True, return_counts=True)
    weight = np.zeros(len(queries))
    weight[asked] = 1 / count[cell]
    place = grid.places(unit[query], got["cell"].to_numpy()[:, None])[:, 0]
    return fewest_visits(place, share * weight[query], target)


def _verify(dim: int, cosine: float):
    """Rows sorted by cell and block, residents first; yields link counts (0) and forest edges (1)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        here, ids, counts, units, visits, gain, tree = None, [], [], [], [], None, None

        def close():
            if gain is not None and gain.any():
                at = np.flatnonzero(gain)
                yield pack(0, ids[at], gain[at])

        def pack(kind: int, a, b) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(np.full(len(a), kind, np.int32)), pa.array(np.asarray(a, np.int64)), pa.array(np.asarray(b, np.int64))], ["kind", "a", "b"])

        for batch in batches:
            if not batch.num_rows:
                continue
            key = np.stack([batch.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in (0, 1, 2, 3)], 1)
            node, n, home = (batch.column(i).to_numpy() for i in (4, 5, 6))
            x = _units(batch.column(7), dim)
            cuts = np.flatnonzero(np.r_[True, (key[1:] != key[:-1]).any(1), True])
            for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
                place = tuple(key[lo, :3])
                if place != here:
                    yield from close()
                    here, ids, counts, units, visits, gain, tree = place, np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros((0, dim)), None, np.zeros(0, np.int64), np.zeros(0, np.int64)
                if key[lo, 3] == 0:
                    ids, counts = np.r_[ids, node[lo:hi]], np.r_[counts, n[lo:hi]]
                    seen = batch.column(8).slice(lo, hi - lo).flatten().to_numpy().reshape(hi - lo, -1)
                    units, visits = np.r_[units, x[lo:hi]], seen if visits is None else np.r_[visits, seen]
                    gain, tree = np.zeros(len(ids), np.int64), np.arange(len(ids))
                    continue
                if not len(ids):
                    continue
                for at in range(lo, hi, 1_024):
                    end = min(at + 1_024, hi)
                    p, r = np.nonzero(x[at:end] @ units.T >= cosine)
                    apart = node[at:end][p] != ids[r]
                    p, r = p[apart], r[apart]
                    if not len(p):
                        continue
                    total = np.bincount(p, counts[r], end - at).astype(np.int64)
                    some = np.flatnonzero(total)
                    yield pack(0, node[at:end][some], total[some])
                    one_way = ~(visits[r] == home[at:end][p][:, None]).any(1)
                    np.add.at(gain, r[one_way], n[at:end][p[one_way]])
                    a, b = [], []
                    for q, mine in zip(some, np.split(r, np.flatnonzero(np.diff(p)) + 1), strict=True):
                        roots = np.unique(tree[mine])
                        a += [node[at + q]] * len(roots)
                        b += list(ids[roots])
                        if len(roots) > 1:
                            tree[np.isin(tree, roots)] = roots[0]
                    yield pack(1, a, b)
        yield from close()

    return run


def links_of(nodes: DataFrame, dim: int, cosine: float, target: float, scratch: Scratch) -> DataFrame:
    """Link counts (kind 0: a = node, b = others) and forest edges (kind 1: a, b) of nodes of up to ``dim`` components.

    Nodes meet if label and number of components are equal; both go into one key.
    """
    spark = nodes.sparkSession
    zero = F.lit(0).cast(dict(nodes.dtypes)["v"].removeprefix("array<").removesuffix(">"))
    full = F.concat("v", F.array_repeat(zero, F.lit(dim) - F.size("v")))
    valid = nodes.select("node", F.xxhash64("label", F.size("v")).alias("label"), full.alias("v"), "n")
    parts = 1 << 30
    lk = F.col("label").alias("lk")
    groups = scratch.cut(valid.groupBy(lk).agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks"), F.count("*").alias("c")), "groups")
    total = groups.where(F.col("blocks") > EXACT_BLOCKS).agg(F.sum("c")).first()[0] or 0
    limit = EXACT_BLOCKS
    if total:
        large = valid.join(groups.where(F.col("blocks") > EXACT_BLOCKS).select("lk"), lk == F.col("lk"), "left_semi").select("node", "label", "v")

        def sample(most: int, salt: int) -> list:
            keep = parts if total <= most else int(0.95 * most / total * parts)
            return large.where(F.pmod(F.xxhash64("node", F.lit(salt)), F.lit(parts)) < keep).orderBy("node").limit(most).collect()

        learn = sample(FIT_ROWS, 1) or large.limit(FIT_ROWS).collect()
        units = np.array([r["v"] for r in learn], np.float64)
        grid = fit_grid(units / np.sqrt((units**2).sum(1, keepdims=True)), total)
        queries = sample(QUERY_ROWS, 2) or learn[:QUERY_ROWS]
        asked = np.array([q["v"] for q in queries], np.float64)
        visits = max(visits_assumed(asked / np.sqrt((asked**2).sum(1, keepdims=True)), grid, cosine, target), visits_needed(large, queries, grid, dim, cosine, target))
        visits = min(visits, grid.size**2)
        # Beyond MOST_VISITS labels go block by block where that is fewer places; the visits aren't cut.
        limit = EXACT_BLOCKS if visits <= MOST_VISITS else max(EXACT_BLOCKS, visits)

    dealt = valid.select(lk, "node", "label", "v", "n").join(groups, "lk")
    small = dealt.where(F.col("blocks") <= limit).withColumn("cell", F.lit(-1).cast("long"))
    none = F.lit(None).cast("array<long>").alias("cells")
    block = F.pmod(F.xxhash64("node"), F.coalesce("blocks", F.lit(1))).alias("block")
    blocks = F.explode(F.sequence(F.lit(0).cast("long"), F.coalesce("blocks", F.lit(1)).cast("long") - 1)).alias("block")
    met = small.select("lk", "cell", block, F.lit(0).alias("role"), "node", "n", F.col("cell").alias("home"), "v", F.array("cell").alias("cells")).unionByName(
        small.select("lk", "cell", blocks, F.lit(1).alias("role"), "node", "n", F.col("cell").alias("home"), "v", none)
    )
    if total:
        shared = spark.sparkContext.broadcast(grid)

        def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            step = int(np.clip((1 << 19) // visits, 64, 2_048))
            for batch in batches:
                for lo in range(0, batch.num_rows, step):
                    part = batch.slice(lo, step)
                    cells = shared.value.traverse(_units(part.column(2), dim), visits)
                    yield pa.RecordBatch.from_arrays(
                        [*(part.column(i) for i in range(4)), pa.array(cells[:, 0].astype(np.int64)), pa.array(list(cells.astype(np.int64)), pa.list_(pa.int64()))],
                        ["node", "label", "v", "n", "home", "cells"],
                    )

        kinds = dict(valid.dtypes)
        spread = dealt.where(F.col("blocks") > limit).select("node", "label", "v", "n")
        filed = scratch.cut(spread.mapInArrow(place, f"node long, label {kinds['label']}, v {kinds['v']}, n long, home long, cells array<long>"), "filed")
        crowded = filed.groupBy(lk, F.col("home").alias("cell")).agg(F.count("*").alias("c")).where(F.col("c") > BLOCK).select("lk", "cell", F.ceil(F.col("c") / BLOCK).cast("int").alias("blocks"))
        every = filed.select(lk, "node", "n", "home", "v", "cells")
        residents = every.withColumn("cell", F.col("home")).join(crowded, ["lk", "cell"], "left").select("lk", "cell", block, F.lit(0).alias("role"), "node", "n", "home", "v", "cells")
        probes = every.withColumn("cell", F.explode("cells")).join(crowded, ["lk", "cell"], "left").select("lk", "cell", blocks, F.lit(1).alias("role"), "node", "n", "home", "v", none)
        met = met.unionByName(residents).unionByName(probes)
    met = met.repartition("lk", "cell", "block").sortWithinPartitions("lk", "cell", "block", "role")
    return scratch.cut(met.mapInArrow(_verify(dim, cosine), "kind int, a long, b long"), "found")


def near_duplicates(vectors: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", label_col: str = "label", cosine: float = COSINE, target: float = TARGET_RECALL) -> DataFrame:
    """Per row: vec_id, n_links, component_id, kept."""
    scratch = Scratch(vectors.sparkSession, "multiindex")
    rows, nodes = nodes_of(vectors, id_col, vec_col, label_col)
    nodes = scratch.cut(nodes, "nodes")
    d = F.size("v").alias("d")
    usual = nodes.groupBy(d).count().orderBy(F.col("count").desc(), "d").select("d").first()
    if not usual:
        return rows.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.col("vec_id").isNotNull().alias("kept"))
    found = links_of(nodes.where(d == usual["d"]), max(2, usual["d"]), cosine, target, scratch)
    longest = nodes.where(d != usual["d"]).agg(F.max(d).alias("d")).first()["d"]
    if longest:
        found = found.unionByName(links_of(nodes.where(d != usual["d"]), max(2, longest), cosine, target, scratch))
    links = found.where("kind = 0").groupBy(F.col("a").alias("node")).agg(F.sum("b").alias("others"))
    stars = star_edges(found.where("kind = 1"), "a", "b", scratch).withColumnRenamed("node", "_n")
    rooted = nodes.select("node", "n", "least").join(stars, F.col("node") == F.col("_n"), "left").select("node", "n", "least", F.coalesce("root", "node").alias("root"))
    least = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    known = rooted.join(least, "root").join(links, "node", "left").select("node", (F.col("n") - 1 + F.coalesce("others", F.lit(0))).alias("links"), "component_id")
    out = rows.join(known, "node", "left").select("vec_id", F.coalesce("links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(False)))


def measured_recall(vectors: DataFrame, cosine: float = COSINE, id_col: str = "vec_id", vec_col: str = "embedding", label_col: str = "label", queries: int = QUERY_ROWS, target: float = TARGET_RECALL) -> DataFrame:
    """(n_queries, n_true, n_found, recall): links found for a bounded sample of rows, against brute force over all rows."""
    spark = vectors.sparkSession
    scratch = Scratch(spark, "recall")
    found = scratch.cut(near_duplicates(vectors, id_col, vec_col, label_col, cosine, target), "found")
    rows, nodes = nodes_of(vectors, id_col, vec_col, label_col)
    nodes = scratch.cut(nodes, "nodes")
    asked = nodes.orderBy(F.xxhash64("node", F.lit(3))).limit(queries).select("least", F.col("label").alias("q_label"), F.col("v").alias("q"))
    dot = F.aggregate(F.zip_with("q", "v", lambda a, b: a.cast("double") * b.cast("double")), F.lit(0.0), lambda acc, x: acc + x)
    norm = lambda c: F.sqrt(F.aggregate(c, F.lit(0.0), lambda acc, x: acc + x.cast("double") * x.cast("double")))
    near = (F.col("q_label") == F.col("label")) & (F.size("q") == F.size("v")) & (dot / (norm("q") * norm("v")) >= cosine)
    # The stated query set against all rows: its size is a parameter.
    met = nodes.select("label", "v", "n").join(F.broadcast(scratch.cut(asked, "asked")), F.col("label") == F.col("q_label")).where(near)
    true = met.groupBy("least").agg((F.sum("n") - 1).alias("n_true"))
    both = true.join(found.select(F.col("vec_id").alias("least"), "n_links").dropDuplicates(["least"]), "least")
    n = both.agg(F.count("*").alias("n_queries"), F.coalesce(F.sum("n_true"), F.lit(0)).alias("n_true"), F.coalesce(F.sum(F.least("n_links", "n_true")), F.lit(0)).alias("n_found"))
    return n.withColumn("recall", F.when(F.col("n_true") > 0, F.col("n_found") / F.col("n_true")))
