"""Substring dedup by MinHash banding of paragraphs, with equal passages extended word by word.

The words of a whole text, whatever line ends lie between them, are cut at anchors: positions whose 5-word shingle has the least hash
of some window of shingles, that is the MinHash of the window. An anchor depends on the words around it alone, so a passage that
stands in several documents, amid other text and wrapped in any way, is cut alike in all of them. Two kinds of pieces come of it.

* Paragraphs: from one selected anchor (one in ``EVERY``) to the next, some ``EVERY`` x ``WINDOW`` / 2 words, together the whole text. Equal ones are combined. The
  others get MinHash signatures of their shingles in bands, tuned so that a pair of Jaccard similarity ``SIMILARITY`` collides with
  probability ``RECALL`` or more. Colliding paragraphs are compared by exact Jaccard similarity and clustered by connected components.
* Seeds: from each anchor to the next, equal in two documents. Seeds that follow one another in both are joined and extended
  over the words on both sides, across up to ``SKIP`` words that differ if ``AGREE`` equal words follow; so at least AGREE of AGREE + 1
  words agree, a word edit similarity of 0.8. ``least`` words always hold a whole seed.

Of equal or similar pieces the one in the smallest doc_id stays; a passage in another document that has ``least`` words or more in
common with one kept document is a removal. Overlapping removals merge.

No piece's rows meet in one task: the first document of a piece is a map-side combined minimum, and rows join it by joins that Spark splits when skewed.
In a bucket all paragraphs are compared with one of them. Those of buckets that still hold several clusters are compared across clusters where
they share one of their rarest shingles.

Defined cases: words are lower-cased (A-Z); null texts have no paragraphs; rows with a null doc_id are ignored; repeated rows of
one doc_id are one document and do not repeat each other; an empty table gives an empty table. Ranges are UTF-8 byte offsets.
Words are compared by 32-bit hashes when a seed is extended, seeds and paragraphs by 64-bit hashes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.llm.components import components
from cubeforge.llm.lines import Pair, _places
from cubeforge.llm.shared import as_bytes, bounded_batches, free_name, pieces, released, slices, stored
from cubeforge.llm.words import LOWER, mixed, word_hashes, words

SHINGLE = 5
WINDOW = 12
EVERY = 10
LEAST = 50
SIMILARITY = 0.8
RECALL = 0.995
TILE = 500
CONTEXT = 50  # words on either side of a seed that it may be extended over
SKIP, AGREE = 2, 4
DOC_BITS = 1 << 26  # of the filter of candidate documents


def tuned(similarity: float = SIMILARITY, recall: float = RECALL, low: float = 0.3, stray: float = 0.5) -> tuple[int, int]:
    """Bands and rows with the fewest hashes that reach the recall and keep pairs of similarity ``low`` mostly apart."""
    found = []
    for rows in range(1, 9):
        for bands in range(1, 65):
            if 1 - (1 - similarity**rows) ** bands >= recall and 1 - (1 - low**rows) ** bands <= stray:
                found.append((bands * rows, bands, rows))
                break
    if not found:
        raise ValueError("no banding reaches this recall")
    return min(found)[1:]


def window_of(least: int) -> int:
    """A window so short that ``least`` words in a row hold two anchors."""
    if least < 2 * SHINGLE:
        raise ValueError(f"least must be {2 * SHINGLE} or more")
    return min(WINDOW, (least - SHINGLE + 1) // 2)


def _signed(x: np.ndarray) -> np.ndarray:
    return x.astype(np.uint64).view(np.int64)


_ODD = np.uint64(0x5851F42D4C957F2D)
_LONG = np.uint64(0xA0761D6478BD642F)  # marks keys of long runs


class Text:
    """Words of many texts, hashes of any range of them, and their anchors."""

    def __init__(self, raw: np.ndarray, offsets: np.ndarray, window: int):
        low = LOWER[raw]
        w = self.words = words(low, offsets)
        self.hashes = word_hashes(low, w)
        n = len(self.hashes)
        self.text = np.repeat(np.arange(len(w.first) - 1), w.per_text)
        odd = np.uint64(0xD1342543DE82EF95)
        power, self._unpower = (np.cumprod(np.concatenate([[np.uint64(1)], np.full(n, x, np.uint64)]), dtype=np.uint64) for x in (odd, np.uint64(pow(int(odd), -1, 1 << 64))))
        self._prefix = np.zeros(n + 1, np.uint64)
        self._prefix[1:] = np.cumsum(mixed(self.hashes) * power[:n], dtype=np.uint64)
        at = np.arange(max(0, n - SHINGLE + 1))
        self.at = at[self.text[at] == self.text[at + SHINGLE - 1]] if len(at) else at  # first words of shingles
        self.shingle = self.range_hash(self.at, self.at + SHINGLE)
        self.anchors = self.at[self._least_of(mixed(self.shingle + _ODD), window)]

    def range_hash(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Hash of words a..b - 1, whatever stands before them: the sum over the range, its first power divided out."""
        return mixed((self._prefix[b] - self._prefix[a]) * self._unpower[a] + (b - a).astype(np.uint64))

    def _least_of(self, order: np.ndarray, window: int) -> np.ndarray:
        chosen = np.zeros(len(order), bool)
        if len(order) >= window:
            views = np.lib.stride_tricks.sliding_window_view(order, window)
            begin = np.flatnonzero(self.text[self.at[: len(views)]] == self.text[self.at[window - 1 :]])
            for lo in range(0, len(begin), 1 << 16):
                part = begin[lo : lo + (1 << 16)]
                chosen[part + views[part].argmin(axis=1)] = True
        return chosen

    def placed(self, s: np.ndarray, e: np.ndarray) -> np.ndarray:
        """Word ranges inside their texts: first word << 32 | last word + 1."""
        first = self.words.first[self.text[s]]
        return (s - first) << 32 | (e - first)


def seeds(t: Text, least: int) -> dict[str, np.ndarray]:
    """text, key, span, lead (first of its key in the text) of each stretch between anchors.

    Where words repeat with a period, equal stretches follow one another: such a run is one row with one stretch's key and the
    run's range, and one more with a key of its own if it has ``least`` words, which it then shares with runs as long.
    """
    a = t.anchors
    same = t.text[a[1:]] == t.text[a[:-1]] if len(a) else np.zeros(0, bool)
    s, e = a[:-1][same], a[1:][same] + SHINGLE
    if not len(s):
        return {"text": np.zeros(0, np.int64), "key": np.zeros(0, np.int64), "span": np.zeros(0, np.int64), "lead": np.zeros(0, bool)}
    key = t.range_hash(s, e)
    new = np.ones(len(s), bool)
    new[1:] = (s[1:] != e[:-1] - SHINGLE) | (t.text[s[1:]] != t.text[s[:-1]]) | (key[1:] != key[:-1])
    begin = np.flatnonzero(new)
    ends = np.append(begin[1:], len(s)) - 1
    s, e, key = s[begin], e[ends], key[begin]
    long = (ends > begin) & (e - s >= least)
    s, e, key = np.concatenate([s, s[long]]), np.concatenate([e, e[long]]), np.concatenate([key, key[long] ^ _LONG])
    text = t.text[s]
    order = np.lexsort([s, key, text])
    lead = np.ones(len(s), bool)
    lead[order[1:]] = (key[order[1:]] != key[order[:-1]]) | (text[order[1:]] != text[order[:-1]])
    return {"text": text, "key": _signed(key), "span": t.placed(s, e), "lead": lead}


def paragraphs(t: Text, bands: int, rows: int) -> dict[str, np.ndarray]:
    """text, key, span and band keys b0.. of the paragraphs; each shingle of a text is in exactly one."""
    at, n = t.at, len(t.at)
    names = ["text", "key", "span", *[f"b{i}" for i in range(bands)]]
    if not n:
        return {k: np.zeros(0, np.int64) for k in names}
    new = np.ones(n, bool)
    new[1:] = t.text[at[1:]] != t.text[at[:-1]]
    place = np.searchsorted(at, t.anchors)
    new[place[mixed(t.shingle[place] ^ _LONG) % np.uint64(EVERY) == 0]] = True
    begin = np.flatnonzero(new)
    last = np.append(begin[1:], n) - 1
    s, e = at[begin], at[last] + SHINGLE
    mins = [np.minimum.reduceat(mixed(t.shingle ^ np.uint64(0x9E3779B97F4A7C15 * (i + 1) & (1 << 64) - 1)), begin) for i in range(bands * rows)]
    found = {"text": t.text[s], "key": _signed(t.range_hash(s, e)), "span": t.placed(s, e)}
    for i in range(bands):
        k = np.full(len(s), i + 1, np.uint64)
        for m in mins[i * rows : (i + 1) * rows]:
            k = mixed(k * _ODD + m)
        found[f"b{i}"] = _signed(k)
    return found


def _rows_of(docs: DataFrame, cut, fields: list[str], window: int) -> DataFrame:
    """One row (doc_id, *fields) for each piece that ``cut`` makes of a ``Text``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = np.asarray(b.column(0))
            for lo, _, raw, offsets in pieces(b.column(1)):
                found = cut(Text(raw, offsets, window))
                yield pa.RecordBatch.from_arrays([pa.array(ids[lo + found["text"]]), *[pa.array(found[f]) for f in fields]], ["doc_id", *fields])

    return docs.mapInArrow(run, "doc_id long, " + ", ".join(f"{f} {'boolean' if f == 'lead' else 'long'}" for f in fields))


def _aligned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sorted (doc_id, kept_doc_id, shift, a, z, ka, kz): ranges that touch, at the same shift, as one."""
    held: np.ndarray | None = None
    names = ["doc_id", "a", "z", "kept_doc_id", "ka", "kz"]

    def rows(x: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(x[:, i]) for i in (0, 3, 4, 1, 5, 6)], names)

    for b in batches:
        if not b.num_rows:
            continue
        x = np.stack([np.asarray(c) for c in b.columns], axis=1)
        if held is not None:
            x = np.concatenate([held[None], x])
        new = np.ones(len(x), bool)
        new[1:] = (x[1:, :3] != x[:-1, :3]).any(axis=1) | (x[1:, 3] > x[:-1, 4])
        begin = np.flatnonzero(new)
        out = x[begin]
        out[:, 4], out[:, 6] = np.maximum.reduceat(x[:, 4], begin), np.maximum.reduceat(x[:, 6], begin)
        held = out[-1]
        yield rows(out[:-1])
    if held is not None:
        yield rows(held[None])


def _contexts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(doc_id, text, spans) -> (doc_id, a, z, before, after): hashes of the words around, nearest first."""
    for b in (big.slice(lo, 200) for big in batches for lo in range(0, big.num_rows, 200)):
        found = []
        for doc, text, spans in zip(b.column(0).to_pylist(), as_bytes(b.column(1)).to_pylist(), b.column(2).to_pylist(), strict=True):
            raw = LOWER[np.frombuffer(text, np.uint8)]
            h = (word_hashes(raw, words(raw, np.array([0, len(raw)]))) >> np.uint64(32)).astype("<u4")
            found += [(doc, s["a"], s["z"], h[max(0, s["a"] - CONTEXT) : s["a"]][::-1].tobytes(), h[s["z"] : s["z"] + CONTEXT].tobytes()) for s in spans]
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.binary())
        yield pa.RecordBatch.from_arrays([pa.array([f[i] for f in found], k) for i, k in enumerate(kinds)], ["doc_id", "a", "z", "before", "after"])


def _padded(column: pa.Array, fill: int) -> np.ndarray:
    out = np.full((len(column), CONTEXT + SKIP + AGREE + 1), fill, np.int64)
    for i, x in enumerate(column.to_pylist()):
        out[i, : len(x) // 4] = np.frombuffer(x, "<u4")
    return out


def extension(one: np.ndarray, two: np.ndarray) -> np.ndarray:
    """How many of the words of ``one`` go on agreeing with ``two``, across small differences; a row a pair."""
    n, width = one.shape
    i, j = np.zeros(n, np.int64), np.zeros(n, np.int64)
    end = np.zeros(n, np.int64)  # behind the last agreeing word
    active = np.arange(n)
    last = width - SKIP - AGREE - 1
    edits = sorted(((p, q) for p in range(SKIP + 1) for q in range(SKIP + 1) if p or q), key=lambda x: (max(x), sum(x)))
    while len(active):
        a, b = i[active], j[active]
        equal = one[active, a] == two[active, b]
        i[active], j[active] = a + equal, b + equal
        end[active[equal]] = i[active[equal]]
        stuck, go = active[~equal], active[equal]
        for p, q in edits:
            if not len(stuck):
                break
            a, b = i[stuck] + p, j[stuck] + q
            ok = np.ones(len(stuck), bool)
            for k in range(AGREE):
                ok &= one[stuck, np.minimum(a + k, width - 1)] == two[stuck, np.minimum(b + k, width - 1)]
            i[stuck[ok]], j[stuck[ok]] = a[ok], b[ok]
            go, stuck = np.concatenate([go, stuck[ok]]), stuck[~ok]
        active = go[(i[go] < last) & (j[go] < last)]
    return end


def _extended(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(doc_id, kept_doc_id, a, z, before, after, kept_before, kept_after) -> the range with the words on both sides that agree."""
    for b in (big.slice(lo, 10_000) for big in batches for lo in range(0, big.num_rows, 10_000)):
        a, z = (np.asarray(b.column(i)) for i in (2, 3))
        left = extension(_padded(b.column(4), -1), _padded(b.column(6), -2))
        right = extension(_padded(b.column(5), -1), _padded(b.column(7), -2))
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array(a - left), pa.array(z + right), b.column(1)], ["doc_id", "a", "z", "kept_doc_id"])


def _parts(docs: DataFrame) -> int:
    """In how many partitions tables made of ``docs`` are stored at most: one for each MB, as the optimizer reckons it, or four a core.

    A small input in many shuffle partitions would else be stored, dozens of times, as hundreds of files of some rows each.
    """
    size = int(str(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return max(4 * docs.sparkSession.sparkContext.defaultParallelism, min(size >> 20, 1 << 20))


def _kept(df: DataFrame, parts: int, name: str) -> DataFrame:
    return stored(df.coalesce(parts), name)


def equal_passages(docs: DataFrame, least: int) -> DataFrame:
    """(doc_id, a, z, kept_doc_id): words a..z - 1 agree with a passage of kept_doc_id, which is smaller."""
    window, parts = window_of(least), _parts(docs)
    found = _rows_of(docs, lambda t: seeds(t, least), ["key", "span", "lead"], window)
    lead = F.col("lead")
    first = found.groupBy("key").agg(F.min("doc_id").alias("kept_doc_id"), F.max("doc_id").alias("last"), F.min_by(F.when(lead, F.col("span")), F.when(lead, F.col("doc_id"))).alias("kept_span"))
    first = _kept(first.where("kept_doc_id < last").select("key", "kept_doc_id", "kept_span"), parts, "first")  # so that a common seed's rows can be split when they meet it
    both = found.join(first, "key").where("doc_id > kept_doc_id")
    a, ka, z, kz = (F.shiftright("span", 32), F.shiftright("kept_span", 32), F.col("span").bitwiseAND(0xFFFFFFFF), F.col("kept_span").bitwiseAND(0xFFFFFFFF))
    both = both.select("doc_id", "kept_doc_id", (a - ka).alias("shift"), a.alias("a"), z.alias("z"), ka.alias("ka"), kz.alias("kz"))
    dealt = both.repartition("doc_id").sortWithinPartitions("doc_id", "kept_doc_id", "shift", "a", "z")
    aligned = _kept(dealt.mapInArrow(_aligned, "doc_id long, a long, z long, kept_doc_id long, ka long, kz long"), parts, "aligned")
    released(first)
    places = aligned.select("doc_id", "a", "z").union(aligned.select("kept_doc_id", "ka", "kz")).distinct()
    around = _kept(_fetched(docs, places, _contexts, "doc_id long, a long, z long, before binary, after binary"), parts, "contexts")
    released()
    kept = around.select(F.col("doc_id").alias("kept_doc_id"), F.col("a").alias("ka"), F.col("z").alias("kz"), F.col("before").alias("kept_before"), F.col("after").alias("kept_after"))
    pairs = aligned.join(around, ["doc_id", "a", "z"]).join(kept, ["kept_doc_id", "ka", "kz"])
    return pairs.select("doc_id", "kept_doc_id", "a", "z", "before", "after", "kept_before", "kept_after").mapInArrow(_extended, "doc_id long, a long, z long, kept_doc_id long")


def _fetched(docs: DataFrame, places: DataFrame, run, schema: str) -> DataFrame:
    """``run`` over (doc_id, text, spans) of the documents that ``places`` (doc_id, a, z, ...) names; spans have its other columns.

    Never a broadcast, however few the places: with it the filter and ``run`` would be one task, which holds two Python workers at once, and
    executors keep as many workers as they ever had.
    """
    rest = [c for c in places.columns if c != "doc_id"]
    by_doc = places.groupBy(F.col("doc_id").alias("__doc")).agg(F.collect_list(F.struct(*rest)).alias("spans"))
    near = docs.where(_held(docs, places.select("doc_id"))).hint("merge")
    return near.join(by_doc, F.col("doc_id") == F.col("__doc")).select("doc_id", "text", "spans").mapInArrow(run, schema)


def _shingle_sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(doc_id, text, spans of a, z, content) -> (content, shingles), the shingles once each."""
    for b in (big.slice(lo, 200) for big in batches for lo in range(0, big.num_rows, 200)):
        contents, sets = [], []
        for text, spans in zip(as_bytes(b.column(1)).to_pylist(), b.column(2).to_pylist(), strict=True):
            raw = LOWER[np.frombuffer(text, np.uint8)]
            h = word_hashes(raw, words(raw, np.array([0, len(raw)])))
            s = np.zeros(max(0, len(h) - SHINGLE + 1), np.uint64)
            for i in range(SHINGLE):
                s = mixed(s * _ODD + h[i : i + len(s)])
            for p in spans:
                contents.append(p["content"])
                sets.append(np.unique(_signed(s[p["a"] : p["z"] - SHINGLE + 1])))
        ends = np.concatenate([[0], np.cumsum([len(x) for x in sets])]).astype(np.int32)
        flat = np.concatenate(sets) if sets else np.zeros(0, np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(contents, pa.int64()), pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))], ["content", "shingles"])


def _similar(a: np.ndarray, b: np.ndarray, similarity: float) -> bool:
    """Are two sorted sets of this Jaccard similarity?"""
    if min(len(a), len(b)) < similarity * max(len(a), len(b)):
        return False
    common = int((b[np.minimum(np.searchsorted(b, a), len(b) - 1)] == a).sum())
    return common >= similarity * (len(a) + len(b) - common)


def _linked(group: list[tuple[int, int, np.ndarray]], similarity: float) -> list[tuple[int, int]]:
    """(content, cluster, shingles): links that join clusters which hold similar paragraphs; inside a cluster nothing is compared."""
    clusters: dict[int, list[tuple[int, np.ndarray]]] = {}
    for content, cluster, own in group:
        clusters.setdefault(cluster, []).append((content, own))
    out, done = [], []
    for now in clusters.values():
        joined = []
        for c in done:
            link = next(((x, y) for x, own in now for y, there in reversed(c) if _similar(own, there, similarity)), None)
            if link:
                out.append(link)
                joined.append(c)
        done = [c for c in done if not any(c is j for j in joined)]
        done.append([x for c in joined for x in c] + now)
    return out


def _alike(similarity: float):
    """Sorted (shingle, tile, content, cluster, shingles) -> links of each (shingle, tile)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, group = None, {}

        def done() -> pa.RecordBatch:
            found = _linked(list(group.values()), similarity)
            return pa.RecordBatch.from_arrays([pa.array([x[i] for x in found], pa.int64()) for i in (0, 1)], ["a", "b"])

        for b in batches:
            shingles = b.column(4)
            for i, key in enumerate(zip(*(b.column(j).to_pylist() for j in range(4)), strict=True)):
                if key[:2] != at:
                    if len(group) > 1:
                        yield done()
                    at, group = key[:2], {}
                group[key[2]] = (key[2], key[3], shingles[i].values.to_numpy().copy())
        if len(group) > 1:
            yield done()

    return run


def paragraph_clusters(rows: DataFrame, docs: DataFrame, bands: int, similarity: float = SIMILARITY, tile: int = TILE) -> DataFrame:
    """rows (doc_id, key, span, b0..) -> (content, cluster) of paragraphs that resemble a different one."""
    parts = _parts(docs)
    distinct = rows.groupBy("key").agg(F.min_by("span", "doc_id").alias("span"), F.min("doc_id").alias("doc_id"), *[F.min(f"b{i}").alias(f"b{i}") for i in range(bands)])
    distinct = _kept(distinct.withColumnRenamed("key", "content"), parts, "distinct")
    keyed = distinct.select(F.explode(F.array(*[F.col(f"b{i}") for i in range(bands)])).alias("band"), "content")
    shared = _kept(keyed.groupBy("band").agg(F.min("content").alias("head"), F.max("content").alias("last")).where("head < last").select("band", "head"), parts, "bands")
    members = _kept(keyed.join(shared, "band"), parts, "members")
    wanted = members.select("content").distinct().join(distinct, "content")
    places = _kept(wanted.select("doc_id", F.shiftright("span", 32).alias("a"), F.col("span").bitwiseAND(0xFFFFFFFF).alias("z"), "content"), parts, "places")
    released(distinct, shared)
    sets = _kept(_fetched(docs, places, _shingle_sets, "content long, shingles array<bigint>"), parts, "shingles")
    sets = _kept(sets.dropDuplicates(["content"]), parts, "sets") if _repeated_rows(sets) else sets
    pairs = _kept(members.where("content <> head").select("content", "head").distinct(), parts, "pairs")
    heads = sets.select(F.col("content").alias("head"), F.col("shingles").alias("others"))
    common, total = F.size(F.array_intersect("shingles", "others")), F.size("shingles") + F.size("others")
    links = pairs.join(sets, "content").join(heads, "head").where(common >= similarity * (total - common)).select(F.col("content").alias("a"), F.col("head").alias("b"))
    clusters = _kept(components(links, parts=parts), parts, "clusters")
    released(pairs, places)
    # paragraphs of buckets in which several clusters are left
    now = members.join(clusters, members["content"] == clusters["node"], "left").select("band", "content", F.coalesce("component", "content").alias("cluster"))
    now = _kept(now, parts, "clustered")
    open_ = now.groupBy("band").agg(F.min("cluster").alias("least"), F.max("cluster").alias("most")).where("least < most").select("band")
    rest = now.join(_kept(open_, parts, "open"), "band").select("content", "cluster").distinct().join(sets, "content")
    more = _compared(_kept(rest, parts, "rest"), similarity, tile, parts)
    if more.take(1):
        clusters = components(clusters.select(F.col("node").alias("a"), F.col("component").alias("b")).union(more), parts=parts)
    return clusters.select(F.col("node").alias("content"), F.col("component").alias("cluster"))


def _compared(rows: DataFrame, similarity: float, tile: int, parts: int) -> DataFrame:
    """rows (content, cluster, shingles) -> links (a, b) that join all clusters with similar paragraphs.

    Equal sets count once. With the shingles of all sets in one order, rarest first, two sets of this similarity share one among the
    first n - ceil(similarity n) + 1 of each, so only those that do are compared. A shingle of more than ``tile`` sets is split.
    """
    one = rows.groupBy(F.xxhash64("shingles").alias("own"), F.size("shingles").alias("n")).agg(F.min("content").alias("head"))
    one = _kept(one, parts, "sets-once")
    named = rows.join(one, (F.xxhash64("shingles") == F.col("own")) & (F.size("shingles") == F.col("n")))
    equal = named.where("content <> head").select(F.col("content").alias("a"), F.col("head").alias("b"))
    heads = _kept(named.where("content = head").select("content", "cluster", "shingles"), parts, "heads-once")
    each = heads.select("content", "cluster", F.explode("shingles").alias("shingle"))
    often = _kept(each.groupBy("shingle").agg(F.count("*").alias("n"), (F.min("cluster") < F.max("cluster")).alias("apart")), parts, "often")
    ranked = each.join(often, "shingle").groupBy("content").agg(F.sort_array(F.collect_list(F.struct("n", "shingle", "apart"))).alias("ranked"))
    size = F.size("ranked")
    first = F.slice("ranked", F.lit(1), (size - F.ceil(size * similarity - 1e-9) + 1).cast("int"))
    keys = ranked.select("content", F.explode(F.filter(first, lambda x: x["apart"])).alias("x")).select("content", F.col("x.shingle").alias("shingle"), F.ceil(F.col("x.n") / tile).cast("int").alias("tiles"))
    own = F.pmod(F.xxhash64("content"), F.col("tiles")).cast("int")
    others = F.transform(F.sequence(F.lit(0), F.col("tiles") - 1), lambda t: F.least(t, own) * F.col("tiles") + F.greatest(t, own))
    spread = keys.select("content", "shingle", F.explode(others).alias("tile"))
    groups = spread.join(heads, "content").select("shingle", F.col("tile").cast("long"), "content", "cluster", "shingles").repartition("shingle", "tile").sortWithinPartitions("shingle", "tile", "content")
    found = _kept(groups.mapInArrow(_alike(similarity), "a long, b long").distinct().union(equal), parts, "more")
    released(one, heads, often)
    return found


def _repeated_rows(sets: DataFrame) -> bool:
    """Do repeated rows of one doc_id give a content twice?"""
    return bool(sets.groupBy("content").count().where("count > 1").take(1))


def similar_passages(docs: DataFrame, similarity: float = SIMILARITY, tile: int = TILE) -> DataFrame:
    """(doc_id, a, z, kept_doc_id): a paragraph outside the first document of its cluster."""
    (bands, rows), parts = tuned(similarity), _parts(docs)
    fields = ["key", "span", *[f"b{i}" for i in range(bands)]]
    found = _kept(_rows_of(docs, lambda t: paragraphs(t, bands, rows), fields, WINDOW), parts, "paragraphs")
    clusters = paragraph_clusters(found, docs, bands, similarity, tile)
    members = found.select("doc_id", "key", "span").join(clusters, F.col("key") == F.col("content")).select("cluster", "doc_id", "span")
    members = _kept(members, parts, "near")
    released(found)
    heads = _kept(members.groupBy("cluster").agg(F.min("doc_id").alias("kept_doc_id")), parts, "heads")
    near = members.join(heads, "cluster").where("doc_id > kept_doc_id")
    return near.select("doc_id", F.shiftright("span", 32).alias("a"), F.col("span").bitwiseAND(0xFFFFFFFF).alias("z"), "kept_doc_id")


def _held(docs: DataFrame, ids: DataFrame):
    """A condition on doc_id that holds for all of ``ids`` and few others: a filter of fixed size, filled by the tasks.

    It only saves moving texts in vain: with more candidates than it has room for, it lets more texts pass.
    """

    def fill(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bitmap = np.zeros(DOC_BITS // 8, np.uint8)
        for b in batches:
            Pair._set(bitmap, _places(mixed(b.column(0).to_numpy().view(np.uint64)), DOC_BITS))
        at = np.flatnonzero(bitmap.reshape(-1, 1 << 13).any(axis=1))
        for i in at.tolist():
            yield pa.RecordBatch.from_arrays([pa.array([i]), pa.array([bitmap[i << 13 : i + 1 << 13].tobytes()], pa.binary())], ["block", "bits"])

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out: dict[int, np.ndarray] = {}
        for b in batches:
            for i, bits in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                part = np.frombuffer(bits, np.uint8)
                out[i] = out[i] | part if i in out else part
        for i, part in out.items():
            yield pa.RecordBatch.from_arrays([pa.array([i]), pa.array([part.tobytes()], pa.binary())], ["block", "bits"])

    filled = ids.distinct().mapInArrow(fill, "block long, bits binary").repartition("block").mapInArrow(merge, "block long, bits binary")
    bitmap = np.zeros(DOC_BITS // 8, np.uint8)
    for r in filled.collect():  # DOC_BITS / 8 bytes at most; one job, where an iterator would take one for each partition
        bitmap[r.block << 13 : r.block + 1 << 13] = np.frombuffer(r.bits, np.uint8)
    sent = docs.sparkSession.sparkContext.broadcast(bitmap.tobytes())

    @F.pandas_udf("boolean")
    def held(doc_id):
        import pandas as pd

        return pd.Series(Pair.holds(np.frombuffer(sent.value, np.uint8), _places(mixed(doc_id.to_numpy().astype(np.int64).view(np.uint64)), DOC_BITS)))

    return held("doc_id")


def _joined(ranges: list[list[int]]) -> list[list[int]]:
    """[a, z, kept], sorted: those that touch as one, with the least kept."""
    out: list[list[int]] = []
    for a, z, kept in ranges:
        if out and a <= out[-1][1]:
            out[-1][1], out[-1][2] = max(out[-1][1], z), min(out[-1][2], kept)
        else:
            out.append([a, z, kept])
    return out


def _merged(least: int):
    """Sorted (doc_id, kept_doc_id, a, z) -> removals: ranges that share ``least`` words with one kept document, those that touch as one."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        doc, by_kept = None, {}

        def rows() -> list[tuple]:
            long = [r for ranges in by_kept.values() for r in _joined(ranges) if r[1] - r[0] >= least]
            return [(doc, a, z, kept) for a, z, kept in _joined(sorted(long))]

        for b in batches:
            done = []
            for d, kept, a, z in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if d != doc:
                    done += rows() if doc is not None else []
                    doc, by_kept = d, {}
                by_kept.setdefault(kept, []).append([a, z, kept])
            yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in done], pa.int64()) for i in range(4)], ["doc_id", "a", "z", "kept_doc_id"])
        last = rows() if doc is not None else []
        yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in last], pa.int64()) for i in range(4)], ["doc_id", "a", "z", "kept_doc_id"])

    return run


def _in_bytes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(doc_id, text, spans of a, z, kept_doc_id) -> removals with byte offsets."""
    names = ["doc_id", "start", "end", "n_words", "kept_doc_id"]
    for b in (big.slice(lo, 200) for big in batches for lo in range(0, big.num_rows, 200)):
        found = []
        for doc, text, spans in zip(b.column(0).to_pylist(), as_bytes(b.column(1)).to_pylist(), b.column(2).to_pylist(), strict=True):
            raw = np.frombuffer(text, np.uint8)
            w = words(raw, np.array([0, len(raw)]))
            found += [(doc, int(w.start[s["a"]]), int(w.end[s["z"] - 1]), s["z"] - s["a"], s["kept_doc_id"]) for s in spans if s["z"] <= len(w.end)]
        yield pa.RecordBatch.from_arrays([pa.array([f[i] for f in found], pa.int64()) for i in range(5)], names)


def repeated_passages(docs: DataFrame, similarity: float = SIMILARITY, least: int = LEAST, tile: int = TILE) -> DataFrame:
    """docs (doc_id, text) -> removals (doc_id, start, end, n_words, kept_doc_id): the passage stands in kept_doc_id too, and stays there."""
    docs = docs.where("doc_id is not null and text is not null").select(F.col("doc_id").cast("long"), "text")
    parts = _parts(docs)
    both = equal_passages(docs, least).unionByName(similar_passages(docs, similarity, tile))
    dealt = both.select("doc_id", "kept_doc_id", "a", "z").repartition("doc_id").sortWithinPartitions("doc_id", "kept_doc_id", "a", "z")
    removals = _kept(dealt.mapInArrow(_merged(least), "doc_id long, a long, z long, kept_doc_id long"), parts, "removals")
    released()
    out = _fetched(docs, removals, _in_bytes, "doc_id long, start long, end long, n_words long, kept_doc_id long")
    return out.distinct()  # repeated rows of one doc_id


def without_repeats(docs: DataFrame, least: int = LEAST) -> DataFrame:
    """``docs`` with the removals cut out of their texts."""
    own, cuts = free_name(docs, "cut_id"), free_name(docs, "cuts")
    gone = repeated_passages(docs, least=least).groupBy(F.col("doc_id").alias(own)).agg(F.sort_array(F.collect_list(F.struct("start", "end"))).alias(cuts))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for big in batches for part in slices(big, big.schema.get_field_index("text"))):
            texts = []
            for text, ranges in zip(b.column("text").to_pylist(), b.column(cuts).to_pylist(), strict=True):
                if text is not None and ranges:
                    raw = text.encode()
                    for c in reversed(ranges):
                        raw = raw[: c["start"]] + raw[c["end"] :]
                    text = raw.decode()
                texts.append(text)
            names = [n for n in b.schema.names if n != cuts]
            yield pa.RecordBatch.from_arrays([pa.array(texts, pa.string()) if n == "text" else b.column(n) for n in names], names)

    return docs.join(gone, F.col("doc_id") == F.col(own), "left").drop(own).mapInArrow(run, docs.schema)


def op9_paragraph_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    bounded_batches(spark)
    return repeated_passages(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
