"""SimHash near duplicates by a byte-position inverted index with count filtering.

A 64-bit fingerprint is eight positional bytes. Two fingerprints within four bits of
each other differ in at most four bytes, so they share at least four positional bytes:
pairs are tallied on shared positional bytes, those below four are left out, and the
rest is verified bit by bit. Postings of single bytes would meet every 256th pair of
the corpus eight times, which grows with its square; postings are therefore kept for
position triples. Twenty triples suffice so that any four positions contain one of them
(the eight positions are split 3, 3, 2 in a way no four-set escapes), and each holds 24
bits. The pair is linked in the first triple that its shared positions contain.

Equal fingerprints are one node. A posting list yields a spanning forest of its links,
never all its pairs; a list too long for one task's memory is linked by neighbourhood
keys instead: two members within four bits share a pattern within two bits of both, so
every member joins the smallest member at each of its patterns. Both ways are exact.

Defined results: null and empty texts have fingerprint zero and link like any other;
repeated rows are equal nodes; null ids never become a component id unless all are.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, functions as F

from neardup.operators.groups import star_edges
from neardup.operators.scratch import Scratch

from .textbytes import ASCII_FOLD, Words, slices

MAX_DISTANCE = 4
MIN_SHARED = 8 - MAX_DISTANCE
SEED = 42
#: Posting lists up to this length are compared inside a task.
LIST_ROWS = 1 << 15
SMALL_RUN = 12


def _covering_triples() -> list[tuple[int, int, int]]:
    """Triples of 0..7 such that every four positions contain one.

    Turan's construction: positions in three classes; take the triples inside a class
    and those with two members in one class and one in the next class.
    """
    group = [0, 0, 0, 1, 1, 1, 2, 2]
    picked = []
    for t in combinations(range(8), 3):
        g = sorted(group[i] for i in t)
        if len(set(g)) == 1:
            picked.append(t)
        elif len(set(g)) == 2:
            two = max(set(g), key=g.count)
            one = min(set(g), key=g.count)
            if one == (two + 1) % 3:
                picked.append(t)
    return picked


TRIPLES = _covering_triples()
#: First triple inside each set of shared positions (bit i = position i shared), -1 if none.
FIRST_TRIPLE = np.array([next((k for k, t in enumerate(TRIPLES) if all(m >> i & 1 for i in t)), -1) for m in range(256)], np.int16)
_SPREAD = np.array([int.from_bytes(bytes(b >> i & 1 for i in range(8)), "little") for b in range(256)], np.uint64)


def fingerprints(data: np.ndarray, offsets: np.ndarray, width: int = 4) -> np.ndarray:
    """One fingerprint per text: majority bits of the XXH64 of its word shingles."""
    words = Words(data, offsets)
    n = words.per_row
    out = np.zeros(len(n), np.uint64)
    if not len(words.start):
        return out
    # All words again, folded and joined by single spaces.
    sizes = words.end - words.start + 1
    at = np.zeros(len(sizes) + 1, np.int64)
    np.cumsum(sizes, out=at[1:])
    joined = ASCII_FOLD[data[np.minimum(np.repeat(words.start - at[:-1], sizes) + np.arange(at[-1]), len(data) - 1)]]
    joined[at[1:] - 1] = 0x20
    count = np.where(n >= width, n - width + 1, (n > 0).astype(n.dtype))
    first = np.zeros(len(n) + 1, np.int64)
    np.cumsum(count, out=first[1:])
    begin = np.repeat(words.first[:-1] - first[:-1], count) + np.arange(first[-1])
    last = np.minimum(begin + width, np.repeat(words.first[1:], count)) - 1
    raw, digest = joined.tobytes(), xxhash.xxh64_intdigest
    hashes = np.array([digest(raw[s:e], SEED) for s, e in zip(at[begin].tolist(), (at[last + 1] - 1).tolist(), strict=True)], np.uint64)
    lanes = _SPREAD[hashes.view(np.uint8).reshape(-1, 8)]
    # Byte counters hold 255 at most: sum blocks of up to 255 shingles, then the blocks.
    full = np.flatnonzero(count)
    blocks = (count[full] + 254) // 255
    base = np.zeros(len(full) + 1, np.int64)
    np.cumsum(blocks, out=base[1:])
    starts = np.repeat(first[full] - 255 * base[:-1], blocks) + 255 * np.arange(base[-1])
    part = np.add.reduceat(lanes, starts, axis=0).view(np.uint8).reshape(-1, 64)
    ones = np.add.reduceat(part.astype(np.int64), base[:-1], axis=0)
    out[full] = np.packbits(2 * ones > count[full][:, None], axis=1, bitorder="little").view(np.uint64).ravel()
    return out


def fingerprint_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fp long) of every document; texts don't leave their task."""
    narrow = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    kind = dict(narrow.dtypes)["doc_id"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            parts = [fingerprints(data, offsets) for _, _, data, offsets in slices(batch.column(1))]
            fp = np.concatenate(parts) if parts else np.zeros(0, np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fp.view(np.int64))], ["doc_id", "fp"])

    return narrow.mapInArrow(run, f"doc_id {kind}, fp long")


def _linked(a: np.ndarray, b: np.ndarray, triple: np.ndarray) -> np.ndarray:
    """Tally, then verify; each link counts in one triple only."""
    x = a ^ b
    shared = (x.view(np.uint8).reshape(-1, 8) == 0) @ (1 << np.arange(8))
    enough = np.bitwise_count(shared) >= MIN_SHARED
    return enough & (FIRST_TRIPLE[shared] == triple) & (np.bitwise_count(x) <= MAX_DISTANCE)


def _forest(fp: np.ndarray, triple: int) -> list[tuple[int, int]]:
    """Spanning forest of one long list's links: each member is compared with those not yet reached."""
    edges, left = [], fp
    while len(left) > 1:
        front, left = [left[0]], left[1:]
        while front and len(left):
            x = front.pop()
            hit = _linked(left, np.broadcast_to(x, left.shape), triple)
            if hit.any():
                new = left[hit]
                edges += [(int(x), int(y)) for y in new.view(np.int64)]
                front += list(new)
                left = left[~hit]
    return [(x - (1 << 64) if x >> 63 else x, y) for x, y in edges]


def _postings_to_edges(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sorted (key, fp) rows in, (kind, a, b) out: links (0), or members of over-long lists (1)."""
    held_k, held_f = np.zeros(0, np.int64), np.zeros(0, np.int64)
    hot = None

    def pack(kind: int, a, b) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(a), kind, np.int32)), pa.array(np.asarray(a, np.int64)), pa.array(np.asarray(b, np.int64))], ["kind", "a", "b"])

    def solve(key: np.ndarray, fp: np.ndarray) -> Iterator[pa.RecordBatch]:
        if not len(key):
            return
        u = fp.view(np.uint64)
        starts = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
        size = np.diff(np.r_[starts, len(key)])
        for lo, n in zip(starts[size > SMALL_RUN], size[size > SMALL_RUN], strict=True):
            if n > LIST_ROWS:
                yield pack(1, key[lo : lo + n], fp[lo : lo + n])
            elif edges := _forest(u[lo : lo + n], int(key[lo] >> 24)):
                yield pack(0, *zip(*edges, strict=True))
        small = np.repeat((size > 1) & (size <= SMALL_RUN), size)
        key, fp, u = key[small], fp[small], u[small]
        triple = (key >> 24).astype(np.int16)
        for lag in range(1, SMALL_RUN):
            at = np.flatnonzero(key[lag:] == key[:-lag])
            if not len(at):
                break
            at = at[_linked(u[at], u[at + lag], triple[at])]
            if len(at):
                yield pack(0, fp[at], fp[at + lag])

    for batch in batches:
        key, fp = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
        if hot is not None:
            same = int(np.searchsorted(key, hot, "right"))
            if same:
                yield pack(1, key[:same], fp[:same])
            key, fp = key[same:], fp[same:]
            if not len(key):
                continue
            hot = None
        key, fp = np.r_[held_k, key], np.r_[held_f, fp]
        if not len(key):
            continue
        last = int(np.searchsorted(key, key[-1], "left"))
        yield from solve(key[:last], fp[:last])
        held_k, held_f = key[last:], fp[last:]
        if len(held_k) > LIST_ROWS:
            yield pack(1, held_k, held_f)
            hot, held_k, held_f = held_k[0], held_k[:0], held_f[:0]
    yield from solve(held_k, held_f)


def _neighbourhood_edges(members: DataFrame) -> DataFrame:
    """Links of over-long lists: members meet at patterns within two bits of them."""
    free = [[8 * p + i for p in range(8) if p not in t for i in range(8)] for t in TRIPLES]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys, fps = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
            for key, fp in zip(keys, fps, strict=True):
                bits = free[int(key >> 24)]
                one = [1 << b for b in bits]
                masks = np.array([0, *one, *(a | b for a, b in combinations(one, 2))], np.uint64).view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(masks), key)), pa.array(masks ^ fp), pa.array(np.full(len(masks), fp))], ["key", "pattern", "fp"])

    seen = members.mapInArrow(run, "key long, pattern long, fp long")
    least = seen.groupBy("key", "pattern").agg(F.min("fp").alias("a"), F.count("*").alias("n")).where("n > 1").drop("n")
    return seen.join(least, ["key", "pattern"]).where("a <> fp").select("a", F.col("fp").alias("b")).distinct()


def link_fingerprints(fps: DataFrame, scratch: Scratch) -> DataFrame:
    """Edges (a, b) that connect distinct fingerprints just as all links within four bits do."""
    def byte(p: int) -> str:
        return f"(shiftrightunsigned(fp, {8 * p}) & 255)"

    keys = [f"{k}L << 24 | {byte(a)} << 16 | {byte(b)} << 8 | {byte(c)}" for k, (a, b, c) in enumerate(TRIPLES)]
    posted = fps.select(F.explode(F.expr(f"array({', '.join(keys)})")).alias("key"), "fp")
    found = scratch.cut(posted.repartition("key").sortWithinPartitions("key", "fp").mapInArrow(_postings_to_edges, "kind int, a long, b long"), "links")
    near = found.where("kind = 0").select("a", "b")
    over = found.where("kind = 1").select(F.col("a").alias("key"), F.col("b").alias("fp"))
    return near.unionByName(_neighbourhood_edges(over)) if over.limit(1).count() else near


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: doc_id, fingerprint (hex), component_id (smallest linked doc_id)."""
    scratch = Scratch(docs.sparkSession, "simhash")
    per_doc = scratch.cut(fingerprint_documents(docs, id_col, text_col), "fingerprints")
    nodes = scratch.cut(per_doc.groupBy("fp").agg(F.min("doc_id").alias("least")), "nodes")
    stars = star_edges(link_fingerprints(nodes.select("fp"), scratch), "a", "b", scratch)
    rooted = nodes.join(stars, nodes["fp"] == stars["node"], "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    label = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    named = rooted.join(label, "root").select("fp", "component_id")
    return per_doc.join(named, "fp").select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
