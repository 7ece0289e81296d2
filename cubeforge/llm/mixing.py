"""Mixing sources to target weights by nested hash thresholds, in DataFrame functions only.

A source's target is a share of all words by weight, stopped at ``MOST`` times what the source holds; what is cut off
goes to the others (water filling, solved with prefix sums over one row per source). A target of q whole copies and a
rest takes every document q times and, once more, the documents whose hash lies under a threshold. The threshold comes
from histograms of words by source and hash bucket: the bucket in which the rest runs out is refined by the next bits of
the hash, and only its rows are read into the next histogram. Nothing is sorted and no source meets in one task.

Size: number of words ``[^\\x20\\x09-\\x0D]+``. Defined cases: null text has size 0; null sources form one source, ranked last;
rows with equal doc_id share a hash and are taken or left together; a source without words has target 0; the last
document at a threshold is taken if that brings the source nearer to its target; an empty table gives an empty table.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from cubeforge.llm.shared import stored
from cubeforge.llm.words import WORD

WEIGHTS = (5, 2, 1)  # by rank of the source's name, repeating
MOST = 3
BITS, LEVELS = 12, 4  # a hash of 48 bits in 4 histograms of 4096 buckets a source


def size_of(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def hash_of(doc_id: Column) -> Column:
    text = F.coalesce(doc_id.cast("string"), F.lit(""))
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, BITS * LEVELS // 4), 16, 10).cast("long")


def sized(docs: DataFrame) -> DataFrame:
    """(doc_id, source, size, h) of every row, written once: the texts are not read again."""
    return stored(docs.select("doc_id", "source", size_of(F.col("text")).alias("size"), hash_of(F.col("doc_id")).alias("h")), "sized")


def targets(by_source: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST) -> DataFrame:
    """(source, source_size) -> and target, by weight and water filling; one row per source throughout."""
    rank = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last()))
    weighed = by_source.withColumn("w", F.element_at(F.array(*map(F.lit, weights)), ((rank - 1) % len(weights) + 1).cast("int")).cast("long"))
    unit = math.lcm(*weights)
    order = Window.orderBy((F.col("source_size") * (F.lit(unit) / F.col("w")).cast("long")), F.col("source").asc_nulls_last())
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy(F.lit(1)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    cap = F.col("source_size") * most
    left = F.sum("source_size").over(whole) - F.coalesce(F.sum(cap).over(before), F.lit(0))
    weight = F.sum("w").over(whole) - F.coalesce(F.sum("w").over(before), F.lit(0))
    flagged = weighed.withColumn("full", cap * weight < F.col("w") * left)
    spare = F.sum("source_size").over(whole) - F.coalesce(F.sum(F.when(F.col("full"), cap)).over(whole), F.lit(0))
    share = F.sum(F.when(~F.col("full"), F.col("w"))).over(whole)
    exact = F.when(F.col("full"), cap.cast("double")).otherwise((spare * F.col("w")).cast("double") / share.cast("double"))
    return flagged.select("source", "source_size", exact.alias("target"))


def thresholds(base: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST) -> DataFrame:
    """One row per source: source_size, target, copies, and ``cut``: hashes under it are taken once more, ``at_cut``: so is it."""
    by_source = base.groupBy("source").agg(F.sum("size").alias("source_size"))
    copies = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    state = targets(by_source, weights, most).withColumn("copies", copies)
    state = state.withColumn("rest", F.col("target") - F.col("copies") * F.col("source_size"))
    state = stored(state.withColumns({"cut": F.lit(0).cast("long"), "below": F.lit(0).cast("long"), "own": F.lit(0).cast("long")}), "targets")
    for level in range(LEVELS):
        outer, inner = BITS * (LEVELS - level), BITS * (LEVELS - level - 1)
        edge = state.select(F.col("source").alias("s"), "cut", "below", "rest")
        inside = base.join(edge, base["source"].eqNullSafe(edge["s"]) & (F.shiftright("h", outer) == F.col("cut")))
        bars = inside.groupBy("source", F.shiftright("h", inner).alias("bucket"), "below", "rest").agg(F.sum("size").alias("words"))
        run = F.sum("words").over(Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0))
        over = bars.withColumn("upto", F.col("below") + run).where("upto > rest")
        first = over.groupBy(F.col("source").alias("s")).agg(F.min(F.struct("bucket", (F.col("upto") - F.col("words")).alias("below"), "words")).alias("b"))
        joined = state.join(first, state["source"].eqNullSafe(first["s"]), "left")
        beyond = (F.col("cut") + 1) * (1 << BITS)  # the rest exceeds what is there: all are under the cut
        state = stored(joined.select("source", "source_size", "target", "copies", "rest", F.coalesce("b.bucket", beyond).alias("cut"), F.coalesce(F.col("b.below"), F.col("below")).alias("below"), F.coalesce("b.words", F.lit(0)).alias("own")), "cuts")
    some = F.col("rest") > 0  # otherwise whole copies are all, also of documents without words
    nearer = F.col("below") + F.col("own") - F.col("rest") < F.col("rest") - F.col("below")
    return state.select("source", "source_size", "target", "copies", F.when(some, F.col("cut")).otherwise(F.lit(0)).alias("cut"), (some & nearer).alias("at_cut"))


def times_taken(rows: DataFrame, cuts: DataFrame) -> DataFrame:
    """``rows`` (source, h, ...) with source_size, target and times; one row per source on the other side of the join."""
    cuts = cuts.withColumnRenamed("source", "s")
    more = (F.col("h") < F.col("cut")) | ((F.col("h") == F.col("cut")) & F.col("at_cut"))
    return rows.join(cuts, rows["source"].eqNullSafe(cuts["s"])).withColumn("times", F.col("copies") + more.cast("long")).drop("s", "copies", "cut", "at_cut")


def mix(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST) -> DataFrame:
    """The mixed corpus: each row of ``docs`` as often as it is taken, with its own columns."""
    cuts = thresholds(sized(docs), weights, most)
    names = docs.columns
    packed = docs.select("source", hash_of(F.col("doc_id")).alias("h"), F.struct(*[F.col(f"`{n}`") for n in names]).alias("row"))
    taken = times_taken(packed, cuts).where("times > 0")
    return taken.select("row", F.explode(F.sequence(F.lit(1), F.col("times")))).select("row.*")


def op3_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    base = sized(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    mixed = times_taken(base, thresholds(base))
    return mixed.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("times")).alias("taken"))


OP3_SQL = r"""
with base as (
  select doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::bigint as size,
    ('0x' || substr(md5(coalesce(doc_id::varchar, '')), 1, 12))::bigint as h from documents
), s as (
  select source, sum(size)::bigint as n from base group by source
), w as (
  select *, [5, 2, 1][((row_number() over (order by source nulls last) - 1) % 3 + 1)::int] as w from s
), f as (
  select *, 3 * n * (sum(w) over () - coalesce(sum(w) over before, 0)) < w * (sum(n) over () - coalesce(sum(3 * n) over before, 0)) as full_up
  from w window before as (order by n * (10 // w), source nulls last rows between unbounded preceding and 1 preceding)
), t as (
  select *, case when full_up then (3 * n)::double
    else ((sum(n) over () - coalesce(sum(case when full_up then 3 * n end) over (), 0)) * w)::double / (sum(case when not full_up then w end) over ())::double end as target from f
), r as (
  select *, case when n > 0 then floor(target / n) else 0 end::bigint as copies, target - (case when n > 0 then floor(target / n) else 0 end::bigint) * n as rest from t
), g as (
  select source, h, sum(size)::bigint as own from base group by source, h
), c as (
  select *, sum(own) over (partition by source order by h rows between unbounded preceding and current row) as upto from g
)
select b.doc_id, b.size, r.n as source_size, r.target,
  (b.size * (r.copies + case when c.upto <= r.rest or (c.upto - c.own <= r.rest and c.upto - r.rest < r.rest - (c.upto - c.own)) then 1 else 0 end))::bigint as taken
from base b join c on c.source is not distinct from b.source and c.h = b.h join r on r.source is not distinct from b.source
"""
