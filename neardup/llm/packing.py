"""Best-fit packing of documents into sequences of several permitted lengths.

Items are taken longest first; each goes to the open bin it fills best, of equals to the one
last put into. Where it fits none, a
bin is opened, of the length that costs least: for every permitted length the bin is filled
in advance with the largest items still to come, downsized to the least length that holds
them, and its cost divided by the words in it. At the end every bin is downsized to its
contents. A bin of length c costs c * (1 + c / QUADRATIC) + FIXED: linear work, attention and
a fixed share.

Items longer than the largest length are cut into full pieces and a rest, nothing is
dropped. Sizes travel without texts; they are dealt by hash over shards of about
``SHARD_ITEMS`` items, each packed by one task. Shards and the order in them follow ids,
sizes and the place among equal rows, so the plan doesn't depend on how rows were dealt,
and a task that runs again makes the same bins.

Defined results: null, empty and blank texts have size 0 and take no bin (bin null,
position and capacity 0); repeated rows are separate items; ties fall to a hash of the id;
other columns are left out.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from neardup.operators.scratch import Scratch

from .mixing import word_count
from .ordinals import counted, numbered

LENGTHS = (512, 1024, 2048, 4096, 8192)
QUADRATIC = 16_384
FIXED = 16
SHARD_ITEMS = 50_000


def bin_cost(capacity: int) -> float:
    return capacity * (1 + capacity / QUADRATIC) + FIXED


class _Waiting:
    """Items still to come: their distinct sizes, ascending, with counts."""

    def __init__(self, sizes: list[int]):
        self.counts: dict[int, int] = {}
        for s in sizes:
            self.counts[s] = self.counts.get(s, 0) + 1
        self.sizes = sorted(self.counts)

    def take(self, size: int) -> None:
        self.counts[size] -= 1
        if not self.counts[size]:
            del self.counts[size], self.sizes[bisect_left(self.sizes, size)]

    def filling(self, space: int) -> int:
        """Words put into ``space`` by the largest items that fit, one after the other."""
        left, at = space, len(self.sizes)
        while left and (at := bisect_right(self.sizes, left, 0, at)):
            size = self.sizes[at - 1]
            left -= size * min(self.counts[size], left // size)
            at -= 1
        return space - left


def opening(size: int, waiting: _Waiting, lengths: tuple[int, ...]) -> int:
    """The permitted length whose bin, opened by an item of ``size``, costs least a word; the shortest of equals."""
    best = None
    for c in lengths[bisect_left(lengths, size) :]:
        words = size + waiting.filling(c - size)
        cost = bin_cost(lengths[bisect_left(lengths, words)]) / words
        if best is None or cost < best[0] - 1e-12:
            best = (cost, c)
    return best[1]


def _pack(sizes: list[int], lengths: tuple[int, ...]) -> tuple[list[int], list[int], list[int]]:
    """Best fit of descending sizes: bin and offset of each item, contents of each bin."""
    spaces: list[int] = []  # distinct free spaces of open bins, ascending
    stacks: dict[int, list[int]] = {}
    where, offset, filled = [], [], []
    waiting = _Waiting(sizes)
    for size in sizes:
        waiting.take(size)
        at = bisect_left(spaces, size)
        if at < len(spaces):
            free = spaces[at]
            stack = stacks[free]
            b = stack.pop()
            if not stack:
                del spaces[at], stacks[free]
        else:
            b = len(filled)
            filled.append(0)
            free = opening(size, waiting, lengths)
        where.append(b)
        offset.append(filled[b])
        filled[b] += size
        if rest := free - size:
            if rest in stacks:
                stacks[rest].append(b)
            else:
                stacks[rest] = [b]
                spaces.insert(bisect_left(spaces, rest), rest)
    return where, offset, filled


def pack_sizes(sizes: np.ndarray, lengths: tuple[int, ...] = LENGTHS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bin, offset and final capacity per item (sizes in 1..max(lengths)); equal sizes keep their order."""
    lengths = tuple(sorted(lengths))
    order = np.argsort(-sizes, kind="stable")
    where, offset, filled = _pack(sizes[order].tolist(), lengths)
    final = np.array([lengths[bisect_left(lengths, f)] for f in filled], np.int64)
    out = [np.zeros(len(sizes), np.int64) for _ in range(3)]
    out[0][order], out[1][order] = where, offset
    out[2][order] = final[where] if len(where) else []
    return tuple(out)


def pack(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: object = None, lengths: tuple[int, ...] = LENGTHS) -> DataFrame:
    """(doc_id, piece, start, size, bin, position, capacity): where each piece of each document goes."""
    scratch = Scratch(docs.sparkSession, "packing")
    most = max(lengths)
    sized = docs.select(F.col(id_col).alias("doc_id"), (word_count(F.col(text_col)) if size is None else size).cast("long").alias("n"))
    distinct = counted(sized, scratch, "sizes")
    total = distinct.agg(F.sum(F.col("n_equal") * F.greatest(F.lit(1), F.ceil(F.col("n") / most)))).first()[0] or 0
    shards = max(1, -(-total // SHARD_ITEMS))
    pieces = numbered(distinct).select("doc_id", "ordinal", F.posexplode(F.expr(f"sequence(0L, greatest(n - 1, 0L), {most}L)")).alias("piece", "start"), "n").select(
        "doc_id", "ordinal", "piece", "start", F.least(F.lit(most), F.col("n") - F.col("start")).alias("size")
    )
    turn = F.xxhash64(F.lit(9), "doc_id", "size", "ordinal", "piece")
    pieces = pieces.withColumn("turn", turn).withColumn("shard", F.pmod("turn", F.lit(shards)))
    kind = dict(distinct.dtypes)["doc_id"]

    def solve(rows: pa.Table) -> pa.Table:
        shard = rows["shard"][0].as_py()
        rows = rows.sort_by([("size", "descending"), ("turn", "ascending"), ("doc_id", "ascending"), ("piece", "ascending"), ("ordinal", "ascending")])
        sizes = rows["size"].to_numpy()
        some = int(np.count_nonzero(sizes))  # sizes of 0 come last
        place = [np.zeros(len(sizes), np.int64) for _ in range(3)]
        for full, part in zip(place, pack_sizes(sizes[:some], lengths), strict=True):
            full[:some] = part
        name = pa.array((np.int64(shard) << 32) + place[0], mask=sizes == 0)
        return pa.table([*(rows[c] for c in ("doc_id", "piece", "start", "size")), name, pa.array(place[1]), pa.array(place[2])], ["doc_id", "piece", "start", "size", "bin", "position", "capacity"])

    schema = f"doc_id {kind}, piece int, start long, size long, bin long, position long, capacity long"
    return pieces.groupBy("shard").applyInArrow(solve, schema)


def packing_report(packed: DataFrame) -> DataFrame:
    """Per capacity: bins, words and the share of positions filled."""
    bins = packed.where("bin IS NOT NULL").groupBy("bin", "capacity").agg(F.sum("size").alias("words"))
    return bins.groupBy("capacity").agg(F.count("*").alias("bins"), F.sum("words").alias("words"), F.round(F.sum("words") / F.sum("capacity"), 6).alias("fill"))
