"""SimHash near-dedup by pigeonhole blocks.

A fingerprint of 64 bits is cut into ``BLOCKS`` blocks. Two that differ in at most ``RADIUS`` bits agree in at least
``BLOCKS - RADIUS`` of them, so for some choice of that many blocks both get the same key. Equal fingerprints count
once, however many documents have them. Fingerprints are dealt out by key and sorted; one pass over the sorted rows
compares those of equal key and passes on links that suffice to connect them, not every pair.

A key that more than ``RUN`` fingerprints share is not gathered: its rows stream out as a crowd, and the crowd is linked
by meeting in the middle. Two fingerprints within 4 bits have a common neighbour within 2 bits of both, so an aggregate
over every fingerprint's ball of radius 2 connects them in linear work, spread evenly.

Defined cases: null or blank texts have fingerprint zero and are linked like any other; rows with a null doc_id get a
fingerprint, no component and link nothing; repeated doc_ids share a component; an empty table gives an empty table.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cubeforge.llm.components import components
from cubeforge.llm.shared import pieces, stored
from cubeforge.llm.words import LOWER, joined, shingles, words

SHINGLE = 4
RADIUS = 4
BLOCKS = 7
RUN = 1 << 14
_LANES = np.array([sum((x >> i & 1) << 16 * i for i in range(4)) for x in range(16)], np.uint64)
_LINKS = "kind int, a long, b long"


def fingerprints(raw: np.ndarray, offsets: np.ndarray, k: int = SHINGLE) -> np.ndarray:
    """One unsigned 64-bit fingerprint per text."""
    low = LOWER[raw]
    w = words(low, offsets)
    first, last, count = shingles(w, k)
    flat, at, end = joined(low, w)
    text, digest = flat.tobytes(), xxhash.xxh64_intdigest
    h = np.array([digest(text[a:b], 42) for a, b in zip(at[first].tolist(), end[last].tolist(), strict=True)], np.uint64)
    out, some = np.zeros(len(count), np.uint64), np.flatnonzero(count)
    if len(some):
        begin = (np.cumsum(count) - count)[some]
        half = count[some].astype(np.uint64)
        wide = 1 if int(count.max()) > 0xFFFF else 4  # bits summed at once, in lanes of 16
        for bit in range(0, 64, wide):
            part = (h >> np.uint64(bit)) & np.uint64((1 << wide) - 1)
            sums = np.add.reduceat(_LANES[part.astype(np.intp)] if wide > 1 else part, begin)
            for i in range(wide):
                ones = (sums >> np.uint64(16 * i)) & np.uint64(0xFFFF) if wide > 1 else sums
                out[some] |= (2 * ones > half).astype(np.uint64) << np.uint64(bit + i)
    return out


def _fingerprint(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        done = [fingerprints(raw, offsets) for _, _, raw, offsets in pieces(b.column(1))]
        if done:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(np.concatenate(done).view(np.int64))], ["doc_id", "fp"])


def fingerprinted(docs: DataFrame) -> DataFrame:
    """(doc_id, fp): fp is the fingerprint as a signed bigint."""
    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(_fingerprint, "doc_id long, fp long")


def masks(blocks: int = BLOCKS, radius: int = RADIUS) -> list[int]:
    edges = [64 * i // blocks for i in range(blocks + 1)]
    block = [((1 << edges[i + 1]) - 1) ^ ((1 << edges[i]) - 1) for i in range(blocks)]
    return [sum(c) for c in combinations(block, blocks - radius)]


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _ones(x: np.ndarray) -> np.ndarray:
    return np.bitwise_count(x)


def _forest(fp: np.ndarray, node: np.ndarray, radius: int) -> list[tuple[int, int]]:
    """Links that connect what lies within ``radius`` of each other, fewer than there are rows."""
    label, links = np.arange(len(fp)), []
    for i in range(1, len(fp)):
        near = np.flatnonzero(_ones(fp[:i] ^ fp[i]) <= radius)
        if len(near):
            roots = np.unique(label[near])
            links += [(int(node[r]), int(node[i])) for r in roots]
            label[i] = roots[0]
            if len(roots) > 1:
                label[: i + 1][np.isin(label[: i + 1], roots)] = roots[0]
    return links


def _scan(run: int, radius: int, short: int = 64):
    """Over rows (table, key, fp, node) sorted by table and key: links, and rows of crowded keys."""

    def blocks(t: np.ndarray, key: np.ndarray, fp: np.ndarray, node: np.ndarray) -> Iterator[pa.RecordBatch]:
        new = np.ones(len(t), bool)
        new[1:] = (t[1:] != t[:-1]) | (key[1:] != key[:-1])
        begin = np.flatnonzero(new)
        size = np.diff(np.append(begin, len(t)))
        left = np.repeat(begin + size, size) - np.arange(len(t))  # rows of the same key from here on
        left[np.repeat(size > short, size)] = 0
        a, b = [], []
        step = 1
        while len(at := np.flatnonzero(left > step)):
            hit = at[_ones(fp[at] ^ fp[at + step]) <= radius]
            a.append(node[hit])
            b.append(node[hit + step])
            step += 1
        for s, n in zip(begin[size > short].tolist(), size[size > short].tolist(), strict=True):
            links = _forest(fp[s : s + n], node[s : s + n], radius)
            a.append(np.array([x for x, _ in links], np.int64))
            b.append(np.array([x for _, x in links], np.int64))
        a, b = np.concatenate([np.zeros(0, np.int64), *a]), np.concatenate([np.zeros(0, np.int64), *b])
        if len(a):
            pair = np.unique(np.stack([np.maximum(a, b), np.minimum(a, b)]), axis=1)
            yield rows(0, pair[0], pair[1])

    def rows(kind: int, a: np.ndarray, b: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(a), kind, np.int32)), pa.array(a), pa.array(b)], ["kind", "a", "b"])

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        crowd = None
        for batch in batches:
            cols = [c.to_numpy() for c in batch.columns]
            if held:
                cols = [np.concatenate(x) for x in zip(held, cols, strict=True)]
            held = []
            t, key, fp, node = cols
            if not len(t):
                continue
            if crowd is not None:  # the key goes on that was too large for memory
                same = (t == crowd[0]) & (key == crowd[1])
                n = int(same.argmin()) if not same.all() else len(t)
                if n:
                    yield rows(1, node[:n], fp[:n].view(np.int64))
                    t, key, fp, node = (x[n:] for x in (t, key, fp, node))
                if not len(t):
                    continue
                crowd = None
            cut = len(t) - 1
            while cut > 0 and t[cut - 1] == t[-1] and key[cut - 1] == key[-1]:
                cut -= 1  # the last key may go on in the next batch
            yield from finish(t[:cut], key[:cut], fp[:cut], node[:cut])
            held = [x[cut:] for x in (t, key, fp, node)]
            if len(held[0]) > run:
                crowd = (held[0][0], held[1][0])
                yield rows(1, held[3], held[2].view(np.int64))
                held = []
        if held:
            yield from finish(*held)

    def finish(t: np.ndarray, key: np.ndarray, fp: np.ndarray, node: np.ndarray) -> Iterator[pa.RecordBatch]:
        if not len(t):
            return
        new = np.ones(len(t), bool)
        new[1:] = (t[1:] != t[:-1]) | (key[1:] != key[:-1])
        begin = np.flatnonzero(new)
        size = np.diff(np.append(begin, len(t)))
        full = np.repeat(size > run, size)
        if full.any():
            yield rows(1, node[full], fp[full].view(np.int64))
            t, key, fp, node = (x[~full] for x in (t, key, fp, node))
        if len(t):
            yield from blocks(t, key, fp.view(np.uint64), node)

    return scan


def _ball(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(node, fp) -> (near, node) for every value within 2 bits of fp."""
    one = [1 << i for i in range(64)]
    flips = np.array([0, *one, *[a ^ b for a, b in combinations(one, 2)]], np.uint64)
    for b in batches:
        node, fp = b.column(0).to_numpy(), b.column(1).to_numpy().view(np.uint64)
        for lo in range(0, len(fp), 100):
            near = fp[lo : lo + 100, None] ^ flips
            yield pa.RecordBatch.from_arrays([pa.array(near.ravel().view(np.int64)), pa.array(np.repeat(node[lo : lo + 100], len(flips)))], ["near", "node"])


def links(points: DataFrame, blocks: int = BLOCKS, radius: int = RADIUS, run: int = RUN) -> DataFrame:
    """points (node, fp), fp distinct -> edges (a, b) that connect all points within ``radius``, through points."""
    if radius != 4 and run < 1 << 62:
        raise ValueError("crowds are linked through a ball of radius 2, which serves a radius of 4")
    keyed = points.select(F.posexplode(F.array(*[F.col("fp").bitwiseAND(F.lit(_signed(m))) for m in masks(blocks, radius)])).alias("t", "key"), "fp", "node")
    dealt = keyed.repartition("t", "key").sortWithinPartitions("t", "key")
    found = stored(dealt.mapInArrow(_scan(run, radius), _LINKS), "links")
    edges = found.where("kind = 0").select("a", "b").distinct()
    crowd = found.where("kind = 1").select(F.col("a").alias("node"), F.col("b").alias("fp")).distinct()
    if not crowd.take(1):
        return edges
    met = crowd.mapInArrow(_ball, "near long, node long")
    least = met.groupBy("near").agg(F.min("node").alias("b"), F.max("node").alias("most")).where("b < most").select("near", "b")
    return edges.union(met.join(least, "near").where("node > b").select(F.col("node").alias("a"), "b").distinct())


def near_duplicates(docs: DataFrame, blocks: int = BLOCKS, run: int = RUN) -> DataFrame:
    """docs (doc_id, text) -> (doc_id, fp, component_id) of each row; the smallest doc_id reachable by links."""
    prints = stored(fingerprinted(docs), "fingerprints")
    points = stored(prints.where("doc_id is not null").groupBy("fp").agg(F.min("doc_id").alias("node")), "points")
    found = components(links(points, blocks, run=run))
    named = points.join(found, "node", "left").select("fp", F.coalesce("component", "node").alias("component_id"))
    out = prints.join(named, "fp", "left")
    return out.select("doc_id", "fp", F.when(F.col("doc_id").isNotNull(), F.col("component_id")).alias("component_id"))


def one_of_each(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose doc_id is the smallest of its group of near copies; rows without doc_id stay."""
    gone = near_duplicates(docs).where("doc_id <> component_id").select(F.col("doc_id").alias("__gone")).distinct()
    return docs.join(gone, docs["doc_id"] == gone["__gone"], "left_anti")


def op2_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
