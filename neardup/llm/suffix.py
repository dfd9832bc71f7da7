"""Removal of long repeated byte strings by a logarithmic family of sparse suffix arrays.

A string of ``length`` bytes that starts in two places is removed wherever it stands.
Indexing a suffix at every byte would move a hundred times the corpus, so suffixes are
indexed at sampled positions: of all ``gram``-byte strings inside a ``length``-byte window
the one with the least hash is the window's anchor. The choice depends on the window's bytes
only, so equal windows have equal anchors at equal offsets, and no repeat is missed.
The windows that share an anchor form a segment.

Index family. Documents come in batches. The anchors' suffixes, cut to their first ``gram``
bytes (the head) and sorted by these bytes, are the batch's suffix array: a table dealt by
range of heads, in order within each range, equal heads as one row with a count. A new
array is merge-scanned with all levels of the family: in the merged order every head is
compared with its neighbour byte by byte, and those with a common prefix of all ``gram``
bytes that the new array takes part in may lie in long matches. Then the array joins the
family as a level of its own size; two levels of the same size are first merged into
one of twice that size. Postings (which document, where) are written once a batch. With a
folder of its own a family stays between runs: files come first, then a manifest is swapped.

Matches. Of segments with a repeated head, those with equal bytes are resolved whole, and
each distinct segment goes on once. Where a head leads to several distinct segments, their
windows are compared in blocks of ``BLOCK`` neighbours. All windows of a block hold the
same middle bytes, its core; blocks meet by core, and each carries the few bytes around
it. Two windows of a core are equal when those bytes are. This is exact at the edges of
passages, and a block moves once instead of all its windows. Segments whose head leads to
more than ``HOT_SEGMENTS`` distinct ones (a line in a large part of all documents, each in
surroundings of its own) are not gathered by core: their windows go as digests, counted with
map-side combines.

Heads and the bytes around cores are compared as bytes, segments and cores by 128-bit
BLAKE2b digests.

Defined results: a null text is empty; rows that repeat (id, text) repeat each other; a
text shorter than ``length`` keeps all its bytes; the column ``text`` has the bytes that are
kept, with U+FFFD where a cut leaves part of a character.
"""

from __future__ import annotations

import hashlib
import json
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from neardup.operators.scratch import Scratch
from neardup.operators.state import SharedFolder

from .textbytes import Rolling, mix, slices

LENGTH = 400
GRAM = 64
BATCHES = 4
BLOCK = 32
HOT_SEGMENTS = 20_000
#: Bytes of texts handed on at once.
OUT_BYTES = 8 << 20
_PLACE = np.uint64((1 << 24) - 1)


def _sliding_least(values: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every run of ``width`` values, from block-wise prefix and suffix minima."""
    n = len(values) - width + 1
    if n <= 0:
        return values[:0]
    pad = -len(values) % width
    grid = np.concatenate([values, np.full(pad, np.iinfo(values.dtype).max, values.dtype)]).reshape(-1, width)
    ahead = np.minimum.accumulate(grid, axis=1).ravel()
    back = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(back[:n], ahead[width - 1 : width - 1 + n])


def segments(data: np.ndarray, offsets: np.ndarray, length: int = LENGTH, gram: int = GRAM):
    """Segments of a slice of texts: row, start in the slice, windows, anchor after start, end in the slice."""
    none = np.zeros(0, np.int64)
    windows = len(data) - length + 1
    if windows <= 0:
        return none, none, none, none, none
    whole = Rolling(data)
    width = length - gram + 1
    if len(data) > int(_PLACE):  # places beyond 24 bits: one very long text; keep more bits for places
        place = np.uint64((1 << 40) - 1)
    else:
        place = _PLACE
    grams = whole.grams(gram)[: len(data) - gram + 1]
    anchor = (_sliding_least((grams & ~place) | np.arange(len(grams), dtype=np.uint64), width) & place).astype(np.int64)
    rows = np.flatnonzero(np.diff(offsets) >= length)
    usable = np.zeros(windows + 1, np.int8)  # windows inside one text
    np.add.at(usable, offsets[rows], 1)
    np.add.at(usable, offsets[rows + 1] - length + 1, -1)
    inside = np.cumsum(usable[:-1]).astype(bool)
    first = inside.copy()
    first[1:] &= ~inside[:-1] | (anchor[1:] != anchor[:-1])
    first[offsets[rows]] = True
    start = np.flatnonzero(first)
    if not len(start):
        return none, none, none, none, none
    stop = np.append(start[1:], windows)
    row = np.searchsorted(offsets, start, "right") - 1
    stop = np.minimum(stop, offsets[row + 1] - length + 1)
    return row, start, stop - start, anchor[start] - start, stop - 1 + length


def _binary(rows: np.ndarray) -> pa.Array:
    """A binary column of equally long byte rows."""
    n, width = rows.shape
    bounds = pa.array(np.arange(n + 1, dtype=np.int32) * width).buffers()[1]
    return pa.Array.from_buffers(pa.binary(), n, [None, bounds, pa.py_buffer(np.ascontiguousarray(rows))])


def _bytes_of(column: pa.Array, width: int) -> np.ndarray:
    """Rows of ``width`` bytes of a binary column without nulls."""
    if not len(column):
        return np.zeros((0, width), np.uint8)
    first = np.frombuffer(column.buffers()[1], np.int32)[column.offset]
    return np.frombuffer(column.buffers()[2], np.uint8)[first : first + width * len(column)].reshape(-1, width)


def digests(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """BLAKE2b-128 of slices of a byte array, as rows of 16 bytes."""
    raw = memoryview(np.ascontiguousarray(data))
    made = b"".join([hashlib.blake2b(raw[a:b], digest_size=16).digest() for a, b in zip(start.tolist(), end.tolist(), strict=True)])
    return np.frombuffer(made, np.uint8).reshape(-1, 16)


def with_row_key(rows: DataFrame) -> DataFrame:
    """Adds rk: the id itself where ids are unique and present, else a hash of (id, text), which repeated rows share."""
    clash = rows.groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1 OR doc_id IS NULL").limit(1).count()
    if not clash:
        return rows.withColumn("rk", F.col("doc_id"))
    return rows.withColumn("rk", F.xxhash64(F.coalesce(F.col("doc_id").cast("string"), F.lit("-")), "text"))


def sparse_suffixes(docs: DataFrame, length: int, gram: int) -> DataFrame:
    """(rk, pos, n_win, off, head, seg) of every anchor; docs has rk and text."""
    narrow = docs.select("rk", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ring = np.arange(gram)
        for batch in batches:
            for lo, _, data, offsets in slices(batch.column(1)):
                row, start, n, off, end = segments(data, offsets, length, gram)
                head = data[(start + off)[:, None] + ring] if len(row) else np.zeros((0, gram), np.uint8)
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0).take(pa.array(row + lo)), *(pa.array(x.astype(np.int32)) for x in (start - offsets[row], n, off)),
                        _binary(head), _binary(digests(data, start, end)),
                    ],
                    ["rk", "pos", "n_win", "off", "head", "seg"],
                )

    return narrow.mapInArrow(run, POSTINGS)


POSTINGS = "rk long, pos int, n_win int, off int, head binary, seg binary"
ARRAY = "head binary, n long, fresh long, lcp int"


def common_prefix(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Length of the common prefix of rows of bytes."""
    differ = a != b
    return np.where(differ.any(1), differ.argmax(1), a.shape[1]).astype(np.int32)


def _scan(gram: int):
    """Rows (head, n, fresh) in head order in; equal heads as one row out, with the prefix it shares with the head before."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = np.zeros((0, gram), np.uint8), np.zeros((0, 2), np.int64)  # the last head, which may go on
        before = None
        for batch in batches:
            if not batch.num_rows:
                continue
            head = np.concatenate([held[0], _bytes_of(batch.column(0), gram)])
            count = np.concatenate([held[1], np.stack([batch.column(i).to_numpy() for i in (1, 2)], 1)])
            lcp = common_prefix(head[1:], head[:-1])
            first = np.flatnonzero(np.r_[True, lcp < gram])
            sums = np.add.reduceat(count, first, axis=0)
            lead = np.r_[0 if before is None else common_prefix(head[:1], before)[0], lcp][first].astype(np.int32)
            yield _array_rows(head[first[:-1]], sums[:-1], lead[:-1])
            if len(first) > 1:
                before = head[first[-2]][None]
            held = head[first[-1:]], sums[-1:]
        if len(held[0]):
            yield _array_rows(*held, np.array([0 if before is None else common_prefix(held[0], before)[0]], np.int32))

    return run


def _array_rows(head: np.ndarray, count: np.ndarray, lcp: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([_binary(head), pa.array(count[:, 0]), pa.array(count[:, 1]), pa.array(lcp)], ["head", "n", "fresh", "lcp"])


def merge_scan(arrays: list[DataFrame], gram: int) -> DataFrame:
    """Suffix arrays (head, n, fresh) merged in head order, range by range: head, n, fresh, lcp."""
    merged = arrays[0].select("head", "n", "fresh")
    for more in arrays[1:]:
        merged = merged.unionByName(more.select("head", "n", "fresh"))
    return merged.repartitionByRange("head").sortWithinPartitions("head").mapInArrow(_scan(gram), ARRAY)


class SuffixFamily:
    """Levels of sizes 1, 2, 4, ... batches, each a suffix array, in a folder of the shared store.

    Opened again on the same folder it goes on where the last ``add`` ended; an ``add`` that
    fails leaves files that no manifest names.
    """

    def __init__(self, spark: SparkSession, folder: str, length: int = LENGTH, gram: int = GRAM):
        self.spark, self.folder = spark, folder.rstrip("/")
        self._files = SharedFolder(spark, self.folder)
        known = self._files.read("MANIFEST")
        self.now = json.loads(known) if known else {"length": length, "gram": gram, "levels": [], "postings": [], "repeated": []}
        if (self.now["length"], self.now["gram"]) != (length, gram):
            raise ValueError(f"the family in {folder} is of length {self.now['length']}, gram {self.now['gram']}")
        self.length, self.gram = length, gram

    @property
    def sizes(self) -> list[int]:
        return [size for size, _ in self.now["levels"]]

    def level(self, at: int) -> DataFrame:
        return self._table(self.now["levels"][at][1], ARRAY)

    def _table(self, name: str, schema: str) -> DataFrame:
        return self.spark.read.schema(schema).parquet(f"{self.folder}/{name}")

    def _write(self, df: DataFrame, label: str) -> str:
        name = f"{label}-{uuid.uuid4().hex}"
        # Heads in order share long prefixes with their neighbours: a stronger codec pays.
        df.write.option("compression", "zstd").parquet(f"{self.folder}/{name}")
        return name

    def extend(self, docs: DataFrame, batches: int = 1) -> None:
        """Adds documents (rk, text), dealt over batches by hash; the texts are read once."""
        part = F.pmod(F.xxhash64("rk"), F.lit(batches)).cast("int")
        name = f"postings-{uuid.uuid4().hex}"
        sparse_suffixes(docs, self.length, self.gram).withColumn("batch", part).write.option("compression", "zstd").partitionBy("batch").parquet(f"{self.folder}/{name}")
        have = {int(p.split("=")[1]) for p in self._files.folders(name)}
        for b in range(batches):
            if b in have:
                self._add(f"{name}/batch={b}")

    def _add(self, postings: str) -> None:
        levels, gone = [*self.now["levels"]], []
        while len(levels) > 1 and levels[-1][0] == levels[-2][0]:
            (size, a), (_, b) = levels.pop(), levels.pop()
            levels.append([2 * size, self._write(merge_scan([self._table(x, ARRAY) for x in (a, b)], self.gram), "level")])
            gone += [a, b]
        counted = self._table(postings, POSTINGS).groupBy("head").agg(F.count("*").alias("n")).withColumn("fresh", F.lit(0).cast("long"))
        array = self._write(merge_scan([counted], self.gram), "level")
        fresh = self._table(array, ARRAY).withColumn("fresh", F.col("n"))
        scanned = merge_scan([fresh, *(self._table(x, ARRAY) for _, x in levels)], self.gram)
        found = self._write(scanned.where("fresh > 0 AND n > 1").select("head"), "repeated")
        self.now = {
            **self.now, "levels": [*levels, [1, array]],
            "postings": [*self.now["postings"], postings], "repeated": [*self.now["repeated"], found],
        }
        self._files.swap("MANIFEST", json.dumps(self.now))
        for name in gone:
            self._files.delete(name)

    def _union(self, names: list[str], schema: str) -> DataFrame:
        return self.spark.read.schema(schema).parquet(*(f"{self.folder}/{x}" for x in names)) if names else self.spark.createDataFrame([], schema)

    def repeats(self) -> DataFrame:
        """Heads that stand in two places or more."""
        return self._union(self.now["repeated"], "head binary").distinct()

    def postings(self) -> DataFrame:
        return self._union(self.now["postings"], POSTINGS)

    def drop_arrays(self) -> None:
        """Frees the levels of a family that gets no further batch."""
        for _, name in self.now["levels"]:
            self._files.delete(name)


_BLOCKS = "kind int, core binary, rk long, at long, i0 int, i1 int, whole boolean, around binary"
_BLOCK_NAMES = [x.split()[0] for x in _BLOCKS.split(", ")]


def _blocks(docs: DataFrame, wanted: DataFrame, length: int) -> DataFrame:
    """Blocks of the wanted segments' windows, with core digest and the bytes on both sides of the core.

    A block's windows are those whose anchor lies BLOCK * b to BLOCK * b + BLOCK - 1 bytes
    after their start; window i starts at ``at`` - (BLOCK - 1) + i; i0 to i1 are present.
    kind is 1 for segments of a hot head.
    """
    joined = docs.join(wanted, docs["rk"] == wanted["w_rk"]).select(docs["rk"], "text", "segs")
    side = BLOCK - 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, data, offsets in slices(batch.column(1)):
                segs = batch.column(2).slice(lo, hi - lo)
                counts = np.diff(segs.offsets.to_numpy())
                flat = segs.flatten()
                pos, n, off, whole, hot = (flat.field(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in range(5))
                row = np.repeat(np.arange(hi - lo), counts)
                low, high = (off - n + 1) // BLOCK, off // BLOCK
                many = high - low + 1
                base = np.zeros(len(n) + 1, np.int64)
                np.cumsum(many, out=base[1:])
                s = np.repeat(np.arange(len(n)), many)
                b = np.arange(base[-1]) - base[s] + low[s]
                i0 = BLOCK * b + side - np.minimum(BLOCK * b + side, off[s])
                i1 = BLOCK * b + side - np.maximum(BLOCK * b, (off - n + 1)[s])
                at = pos[s] + off[s] - BLOCK * b
                start = offsets[row[s]] + at
                ring = np.concatenate([np.arange(-side, 0), np.arange(length - side, length)])
                around = data[np.clip(start[:, None] + ring, 0, max(len(data) - 1, 0))]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(hot[s].astype(np.int32)), _binary(digests(data, start, start + length - side)), batch.column(0).take(pa.array(row[s] + lo)), pa.array(at),
                        pa.array(i0.astype(np.int32)), pa.array(i1.astype(np.int32)), pa.array(whole[s].astype(bool)), _binary(around),
                    ],
                    _BLOCK_NAMES,
                )

    return joined.mapInArrow(run, _BLOCKS)


def _window_keys(core: np.ndarray, around: np.ndarray) -> np.ndarray:
    """One hash for each of a block's BLOCK windows, from its core and the bytes it has on both sides."""
    side = BLOCK - 1
    left, right = around[:, :side].astype(np.uint64) + np.uint64(1), around[:, side:].astype(np.uint64) + np.uint64(1)
    out = np.zeros((len(core), BLOCK), np.uint64)
    up, down = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
    run = mix(np.ascontiguousarray(core[:, :8]).view(np.uint64)[:, 0])
    for i in range(side, -1, -1):
        if i < side:
            run = run * up + left[:, i]
        out[:, i] = run
    run = np.zeros(len(core), np.uint64)
    for i in range(BLOCK):
        if i:
            run = run * down + right[:, i - 1]
        out[:, i] = mix(out[:, i] + mix(run + np.uint64(i + 1)))
    return out


def _window_bytes(core: np.ndarray, around: np.ndarray, row: np.ndarray, i: np.ndarray) -> np.ndarray:
    """What tells windows apart, as bytes: core digest, place in the block and the BLOCK - 1 bytes outside the core."""
    ring = i[:, None] + np.arange(BLOCK - 1)
    return np.concatenate([core[row], i[:, None].astype(np.uint8), around[row[:, None], ring]], 1)


def equal_windows(core: np.ndarray, around: np.ndarray, row: np.ndarray, i: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(order, new): windows in an order that brings equal ones together, and where another one begins.

    Windows are sorted by hash, neighbours with equal hashes compared by their bytes; should
    unequal ones share a hash, the bytes themselves are the order.
    """
    keys = _window_keys(core, around)[row, i]
    order = np.argsort(keys, kind="stable")
    keys = keys[order]
    same = np.flatnonzero(keys[1:] == keys[:-1])
    clash = False
    for lo in range(0, len(same), 1 << 16):
        a, b = order[same[lo : lo + (1 << 16)]], order[same[lo : lo + (1 << 16)] + 1]
        clash = clash or bool((_window_bytes(core, around, row[a], i[a]) != _window_bytes(core, around, row[b], i[b])).any())
    if not clash:
        return order, np.r_[True, keys[1:] != keys[:-1]][: len(keys)]
    exact = _window_bytes(core, around, row, i)
    exact = exact.view([("x", "V%d" % exact.shape[1])])["x"][:, 0]
    _, inverse = np.unique(np.array([x.tobytes() for x in exact]), return_inverse=True)
    order = np.argsort(inverse, kind="stable")
    return order, np.r_[True, np.diff(inverse[order]) != 0]


def _columns(batch: pa.RecordBatch) -> tuple:
    rk, at, i0, i1, whole = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(2, 7))
    core, around = _bytes_of(batch.column(1), 16), _bytes_of(batch.column(7), 2 * (BLOCK - 1))
    i = np.arange(BLOCK)
    present = (i >= i0[:, None]) & (i <= i1[:, None])
    return core, rk, at, whole, around, present


def _compare_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Blocks sorted by core in; runs of repeated windows (rk, pos, n_win) out."""
    held: list[pa.RecordBatch] = []

    def solve(batch: pa.RecordBatch) -> pa.RecordBatch:
        core, rk, at, whole, around, present = _columns(batch)
        row, i = np.nonzero(present)
        order, new = equal_windows(core, around, row, i)
        twice = np.empty(len(row), bool)
        twice[order] = (np.diff(np.r_[np.flatnonzero(new), len(row)]) > 1)[np.cumsum(new) - 1]
        hit = np.zeros((len(core), BLOCK + 2), np.int8)
        hit[:, 1:-1][present] = twice
        hit[whole.astype(bool)] = 0
        step = np.diff(hit, axis=1)
        row, first = np.nonzero(step == 1)
        last = np.nonzero(step == -1)[1]
        return pa.RecordBatch.from_arrays([pa.array(rk[row]), pa.array(at[row] - (BLOCK - 1) + first), pa.array((last - first).astype(np.int32))], ["rk", "pos", "n_win"])

    for batch in batches:
        if not batch.num_rows:
            continue
        core = _bytes_of(batch.column(1), 16)
        held.append(batch)
        # Cores are sorted: everything before the last one is complete.
        other = np.flatnonzero((core != core[-1]).any(1))
        open_from = int(other[-1]) + 1 if len(other) else 0
        apart = len(held) > 1 and (_bytes_of(held[-2].column(1), 16)[-1] != core[-1]).any()
        if open_from or apart:
            done = [*held[:-1], batch.slice(0, open_from)]
            if ready := [b for b in done if b.num_rows]:
                yield solve(pa.Table.from_batches(ready).combine_chunks().to_batches()[0])
            held = [batch.slice(open_from)]
    if held:
        yield solve(pa.Table.from_batches(held).combine_chunks().to_batches()[0])


def _hot_windows(blocks: DataFrame) -> DataFrame:
    """(h, rk, pos, whole) of every window of hot blocks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 4_096):
                core, rk, at, whole, around, present = _columns(batch.slice(lo, 4_096))
                row, i = np.nonzero(present)
                exact = _window_bytes(core, around, row, i)
                keys = digests(exact.ravel(), np.arange(len(row)) * exact.shape[1], np.arange(1, len(row) + 1) * exact.shape[1])
                yield pa.RecordBatch.from_arrays([_binary(keys), pa.array(rk[row]), pa.array(at[row] - (BLOCK - 1) + i), pa.array(whole[row].astype(bool))], ["h", "rk", "pos", "whole"])

    return blocks.mapInArrow(run, "h binary, rk long, pos long, whole boolean")


def _cut_spans(docs: DataFrame, length: int) -> DataFrame:
    """Digest columns and the kept text of (doc_id, text, starts array<struct<pos, n_win>>)."""
    names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "text"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, runs = batch.column(1), batch.column(2)
            lo, weight, found = 0, 0, []

            def flush(hi: int, found: list) -> pa.RecordBatch:
                sizes, removed, spans, kept, left = zip(*found, strict=True)
                return pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo), *(pa.array(x, pa.int64()) for x in (sizes, removed, spans)), pa.array(kept, pa.string()), pa.array(left, pa.string())], names
                )

            for k in range(batch.num_rows):
                raw = memoryview(texts[k].as_buffer() or b"") if texts[k].is_valid else memoryview(b"")
                cuts = merged_spans(runs[k].values if runs[k].is_valid else None, length)
                parts, at = [], 0
                for start, end in cuts:
                    parts.append(raw[at:start])
                    at = end
                left = b"".join([*parts, raw[at:]])
                found.append((len(raw), sum(b - a for a, b in cuts), len(cuts), hashlib.sha256(left).hexdigest(), left.decode("utf-8", "replace")))
                weight += len(left)
                if weight > OUT_BYTES:
                    yield flush(k + 1, found)
                    lo, weight, found = k + 1, 0, []
            if found:
                yield flush(batch.num_rows, found)

    return docs.mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, text string")


def merged_spans(windows: pa.StructArray | None, length: int) -> list[tuple[int, int]]:
    """Maximal byte ranges covered by windows given as runs (first start, number of starts)."""
    if windows is None or not len(windows):
        return []
    lo = windows.field(0).to_numpy(zero_copy_only=False)
    hi = lo + windows.field(1).to_numpy(zero_copy_only=False) - 1 + length
    order = np.argsort(lo, kind="stable")
    lo, hi = lo[order], np.maximum.accumulate(hi[order])
    new = np.flatnonzero(np.r_[True, lo[1:] > hi[:-1]])
    return list(zip(lo[new].tolist(), hi[np.r_[new[1:] - 1, len(hi) - 1]].tolist(), strict=True))


def repeated_windows(docs: DataFrame, family: SuffixFamily, scratch: Scratch) -> DataFrame:
    """(rk, runs array<struct<pos, n_win>>) of documents with a repeated window.

    docs has rk and text of every document that the family holds.
    """
    # Written first, so that the join's sides are plain exchanges and a hot head can be split.
    repeats = scratch.cut(family.repeats(), "repeats")
    cand = family.postings().join(repeats, "head", "left_semi").select("rk", "pos", "n_win", "off", F.xxhash64("head").alias("gram"), "seg")
    cand = scratch.cut(cand, "candidates")
    scratch.tidy()
    least = F.min(F.struct("rk", "pos", "n_win", "off"))
    distinct = scratch.cut(cand.groupBy("seg").agg(F.first("gram").alias("gram"), F.count("*").alias("n"), least.alias("rep")), "segments")
    copied = scratch.cut(distinct.where("n > 1").select("seg"), "copied")
    whole = scratch.cut(cand.join(copied, "seg", "left_semi").select("rk", F.col("pos").cast("long").alias("pos"), "n_win"), "whole")
    scratch.drop(cand)
    scratch.tidy()
    several = distinct.groupBy("gram").agg(F.count("*").alias("k")).where("k > 1").select("gram", (F.col("k") > HOT_SEGMENTS).cast("int").alias("hot"))
    several = scratch.cut(several, "several")
    piece = F.struct("rep.pos", "rep.n_win", "rep.off", (F.col("n") > 1).alias("whole"), "hot")
    wanted = distinct.join(several, "gram").groupBy(F.col("rep.rk").alias("w_rk")).agg(F.collect_list(piece).alias("segs"))
    wanted = scratch.cut(wanted, "wanted")
    some = F.exists("segs", lambda x: x["hot"] == 0)
    cold = _blocks(docs, wanted.where(some).withColumn("segs", F.filter("segs", lambda x: x["hot"] == 0)), family.length)
    edge = cold.repartition("core").sortWithinPartitions("core").mapInArrow(_compare_blocks, "rk long, pos long, n_win int")
    edge = scratch.cut(edge, "compared")
    scratch.tidy()
    if several.where("hot = 1").limit(1).count():
        hot = wanted.withColumn("segs", F.filter("segs", lambda x: x["hot"] == 1)).where(F.size("segs") > 0)
        windows = scratch.cut(_hot_windows(_blocks(docs, hot, family.length)), "windows")
        twice = windows.groupBy("h").agg(F.count("*").alias("n")).where("n > 1").select("h")
        edge = edge.unionByName(windows.where("NOT whole").join(twice, "h", "left_semi").select("rk", "pos", F.lit(1).alias("n_win")))
    return whole.unionByName(edge).groupBy("rk").agg(F.collect_list(F.struct("pos", "n_win")).alias("runs"))


def with_texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, text, rk) of any document table."""
    return with_row_key(docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text")))


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, gram: int = GRAM, batches: int = BATCHES, family: SuffixFamily | None = None) -> DataFrame:
    """Per document: doc_id, n_bytes, n_removed, n_spans, kept_sha256, text (what is kept).

    With a ``family`` that already holds these documents no index is built.
    """
    scratch = Scratch(docs.sparkSession, "suffix")
    rows = with_texts(docs, id_col, text_col)
    narrow, own = rows.select("rk", "text"), family is None
    if own:
        family = SuffixFamily(docs.sparkSession, scratch.path("family"), length, gram)
        family.extend(narrow, batches)
        family.drop_arrays()
        scratch.tidy()
    runs = scratch.cut(repeated_windows(narrow, family, scratch), "runs").withColumnRenamed("rk", "w_rk")
    if own:
        scratch._delete(family.folder)
    scratch.tidy()
    full = rows.join(runs, F.col("rk") == F.col("w_rk"), "left")
    return _cut_spans(full.select("doc_id", "text", "runs"), family.length)
