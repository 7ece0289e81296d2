"""Line dedup with a pair of Bloom filters: lines seen once, lines seen at least twice.

Three scans of the documents. The first fills a filter pair per task and merges the pairs by OR; what two tasks have
both seen once counts as seen twice. The second sends on only lines that the twice-filter holds, as (key, doc_id), and an
ordinary aggregate over the key's full text confirms them and picks the first document. The third removes them.
A filter never misses a repeat, so the result does not depend on its size; ``bits`` only sets how many lines that
occur once are shuffled in vain. Filters have a fixed size, so what is broadcast does not grow with the data.

Defined cases: null or empty text is one empty line; keys of under ``min_chars`` code points never count; repeated
doc_ids are one document; rows with a null doc_id hold no key and keep all lines; input columns named ``n_lines`` or
``n_dropped`` are replaced, all others are kept; an empty table gives an empty table.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cubeforge.llm.shared import as_bytes, free_name, slices, stored

BITS = 1 << 27
BLOCK = 1 << 16  # bytes of a filter that travel together
MIN_CHARS = 10


def line_key(line: bytes) -> bytes:
    return line.strip().lower()  # bytes: ASCII white space, A-Z


def _counts(key: bytes, min_chars: int) -> bool:
    n = len(key)
    return n >= min_chars and (n >= 4 * min_chars or len(key.decode("utf-8", "replace")) >= min_chars)


def _keys(text: bytes, min_chars: int) -> set[bytes]:
    return {k for k in map(line_key, text.split(b"\n")) if _counts(k, min_chars)}


def _places(hashes: np.ndarray, bits: int) -> np.ndarray:
    """Three bit numbers for each 64-bit hash, by double hashing."""
    a, b = hashes, (hashes >> np.uint64(32)) | np.uint64(1)
    return np.stack([(a + np.uint64(i) * b) % np.uint64(bits) for i in range(3)])


class Pair:
    """Filters of keys seen once and of keys seen twice or more."""

    def __init__(self, bits: int):
        self.bits = bits
        self.once, self.twice = np.zeros(bits // 8, np.uint8), np.zeros(bits // 8, np.uint8)

    @staticmethod
    def _set(to: np.ndarray, places: np.ndarray) -> None:
        flat = places.ravel()
        np.bitwise_or.at(to, (flat >> np.uint64(3)).astype(np.int64), np.uint8(1) << (flat & np.uint64(7)).astype(np.uint8))

    @staticmethod
    def holds(bitmap: np.ndarray, places: np.ndarray) -> np.ndarray:
        return ((bitmap[(places >> np.uint64(3)).astype(np.int64)] >> (places & np.uint64(7)).astype(np.uint8)) & 1).all(axis=0)

    def add(self, hashes: np.ndarray) -> None:
        """hashes: a document's distinct keys, for any number of documents."""
        distinct, n = np.unique(hashes, return_counts=True)
        places = _places(distinct, self.bits)
        self._set(self.twice, places[:, (n > 1) | self.holds(self.once, places)])
        self._set(self.once, places)


def _hashes(texts: list[bytes], min_chars: int) -> np.ndarray:
    return np.array([xxhash.xxh3_64_intdigest(k) for t in texts for k in _keys(t, min_chars)], np.uint64)


def twice_filter(docs: DataFrame, bits: int = BITS, min_chars: int = MIN_CHARS) -> np.ndarray:
    """The merged filter of keys that at least two rows of ``docs`` (doc_id, text) may hold; bits / 8 bytes."""

    def fill(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pair = Pair(bits)
        for b in batches:
            texts = as_bytes(b.column(0)).to_pylist()
            for lo in range(0, len(texts), 1000):
                pair.add(_hashes(texts[lo : lo + 1000], min_chars))
        size = min(BLOCK, bits // 8)
        for i in range(0, bits // 8, size):
            if (o := pair.once[i : i + size]).any():
                t = pair.twice[i : i + size]
                yield pa.RecordBatch.from_pydict({"block": [i // size], "once": [zlib.compress(o.tobytes(), 1)], "twice": [zlib.compress(t.tobytes(), 1)]}, pa.schema([("block", pa.int64()), ("once", pa.binary()), ("twice", pa.binary())]))

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        once: dict[int, np.ndarray] = {}
        twice: dict[int, np.ndarray] = {}
        for b in batches:
            for k, o, t in zip(*(c.to_pylist() for c in b.columns), strict=True):
                o, t = (np.frombuffer(zlib.decompress(x), np.uint8) for x in (o, t))
                if k in once:
                    twice[k] = twice[k] | t | (once[k] & o)
                    once[k] = once[k] | o
                else:
                    once[k], twice[k] = o, t
        for k, t in twice.items():
            if t.any():
                yield pa.RecordBatch.from_pydict({"block": [k], "twice": [zlib.compress(t.tobytes(), 1)]}, pa.schema([("block", pa.int64()), ("twice", pa.binary())]))

    blocks = docs.where("doc_id is not null and text is not null").select("text").mapInArrow(fill, "block long, once binary, twice binary")
    merged = blocks.repartition("block").mapInArrow(merge, "block long, twice binary")
    out, size = np.zeros(bits // 8, np.uint8), min(BLOCK, bits // 8)
    for r in merged.toLocalIterator():  # bits / 8 bytes at most
        out[r.block * size : (r.block + 1) * size] = np.frombuffer(zlib.decompress(r.twice), np.uint8)
    return out


def suspects(docs: DataFrame, twice: np.ndarray, min_chars: int = MIN_CHARS) -> DataFrame:
    """(key binary, doc_id) for each document's distinct keys that the filter holds."""
    bits, sent = len(twice) * 8, docs.sparkSession.sparkContext.broadcast(twice.tobytes())

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bitmap = np.frombuffer(sent.value, np.uint8)
        for b in batches:
            ids, texts = b.column(0).to_pylist(), as_bytes(b.column(1)).to_pylist()
            for lo in range(0, len(texts), 1000):
                rows = [(k, i) for i, t in zip(ids[lo : lo + 1000], texts[lo : lo + 1000], strict=True) for k in _keys(t, min_chars)]
                if rows:
                    hit = Pair.holds(bitmap, _places(np.array([xxhash.xxh3_64_intdigest(k) for k, _ in rows], np.uint64), bits))
                    rows = [r for r, h in zip(rows, hit.tolist(), strict=True) if h]
                    yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in rows], pa.binary()), pa.array([i for _, i in rows], pa.int64())], ["key", "doc_id"])

    return docs.where("doc_id is not null and text is not null").select(F.col("doc_id").cast("long"), "text").mapInArrow(find, "key binary, doc_id long")


def _without(drops: str):
    """Rows with the digests of the lines to drop in the column ``drops``: that column goes, and the lines."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for big in batches for part in slices(big, big.schema.get_field_index("text"))):
            n, gone, kept = [], [], []
            for text, drop in zip(as_bytes(b.column("text")).to_pylist(), b.column(drops).to_pylist(), strict=True):
                lines = text.split(b"\n")
                n.append(len(lines))
                if drop:
                    drop = set(drop)
                    stay = [x for x in lines if xxhash.xxh3_128_digest(line_key(x)) not in drop]
                    gone.append(len(lines) - len(stay))
                    kept.append(b"\n".join(stay))
                else:
                    gone.append(0)
                    kept.append(text)
            out = {f: b.column(f) for f in b.schema.names if f not in (drops, "n_lines", "n_dropped")}
            out |= {"text": pa.array(kept, pa.binary()).cast(pa.string()), "n_lines": pa.array(n, pa.int64()), "n_dropped": pa.array(gone, pa.int64())}
            yield pa.RecordBatch.from_arrays(list(out.values()), list(out))

    return run


def drop_repeated_lines(docs: DataFrame, bits: int = BITS, min_chars: int = MIN_CHARS) -> DataFrame:
    """``docs`` with each repeated line left only in the smallest doc_id that holds it, and n_lines, n_dropped."""
    slim = docs.select("doc_id", "text")
    found = stored(suspects(slim, twice_filter(slim, bits, min_chars), min_chars), "suspects")
    first = found.groupBy("key").agg(F.min("doc_id").alias("first"), F.max("doc_id").alias("last")).where("first < last").select("key", "first")
    first = stored(first, "repeats")  # so that a very common line's rows can be split when they meet it
    pairs = found.join(first, "key").where("doc_id > first").select("doc_id", "key")
    own, cuts = free_name(docs, "drop_id"), free_name(docs, "drops")
    drops = pairs.mapInArrow(_digests, "drop_id long, digest binary").groupBy(F.col("drop_id").alias(own)).agg(F.collect_set("digest").alias(cuts))
    both = docs.join(drops, F.col("doc_id") == F.col(own), "left").drop(own)
    fields = [f for f in docs.schema.fields if f.name not in ("n_lines", "n_dropped")]
    schema = T.StructType([*fields, T.StructField("n_lines", T.LongType()), T.StructField("n_dropped", T.LongType())])
    return both.mapInArrow(_without(cuts), schema)


def _digests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        made = pa.array([xxhash.xxh3_128_digest(k) for k in b.column(1).to_pylist()], pa.binary())
        yield pa.RecordBatch.from_arrays([b.column(0), made], ["drop_id", "digest"])


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return drop_repeated_lines(docs).select("doc_id", "n_lines", "n_dropped", F.sha2("text", 256).alias("kept_sha256"))


OP10_SQL = r"""
with l as (
  select doc_id, n, line, lower_key, count(*) over (partition by doc_id) as n_lines from (
    select doc_id, n, line, translate(trim(line, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as lower_key
    from (select doc_id, unnest(lines) as line, generate_subscripts(lines, 1) as n from (select doc_id, string_split(coalesce(text, ''), chr(10)) as lines from documents))
  )
), k as (
  select lower_key, min(doc_id) as first from l where length(lower_key) >= 10 group by 1 having count(distinct doc_id) >= 2
), m as (
  select l.doc_id, l.n, l.line, k.first is not null and l.doc_id > k.first as gone from l left join k using (lower_key)
)
select doc_id, count(*)::bigint as n_lines, count(*) filter (gone)::bigint as n_dropped,
  sha256(coalesce(string_agg(line, chr(10) order by n) filter (not gone), '')) as kept_sha256
from m group by doc_id
"""
