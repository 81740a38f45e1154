"""Mixing sources to target weights along a time-varying curriculum.

Each source has a relative weight schedule over training time t in [0, 1]. Its integral, scaled to the
source's target, is the demand D(t) in words; a document whose middle lies at cumulative word c of its
source (passes over the source included) is trained on at the t with D(t) = c, so positions come from
inverting the demand, and a range sort by position gives the training order.

Cases: a null text has size 0; null sources form one source, last; an empty table gives an empty result;
repeated rows each count; ties of the order key (md5 of the id) are broken by id and size; a source
without words gets target 0 and none of its documents is taken.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, cut, text_or_empty

WEIGHTS = (5, 2, 1)
MOST_PASSES = 3
#: Relative weight at time knots, for the sources in turn: one fades, one is steady, one rises.
SCHEDULES = (((0.0, 1.5), (1.0, 0.5)), ((0.0, 1.0), (1.0, 1.0)), ((0.0, 0.5), (1.0, 1.5)))
ROWS_A_BUCKET = 500


def word_count(text: Column) -> Column:
    return F.regexp_count(text, F.lit(WORD)).cast("long")


def source_targets(sized: DataFrame, weights=WEIGHTS, most_passes: int = MOST_PASSES) -> DataFrame:
    """Per source: rank, weight, size and target. One row per source; the share of all words beyond a
    source's cap of ``most_passes`` times its size goes to the others by weight (water filling in closed
    form: sources saturate in the order of cap over weight)."""
    total = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    ranked = total.withColumn("source_rank", F.row_number().over(by_name).cast("int"))
    weight = F.element_at(F.array(*[F.lit(int(w)) for w in weights]), (F.col("source_rank") - 1) % len(weights) + 1)
    ranked = ranked.withColumn("weight", weight.cast("long")).withColumn("cap", F.col("source_size") * most_passes)
    every = Window.orderBy(F.lit(1)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    order = Window.orderBy((F.col("cap").cast("double") / F.col("weight")), "source_rank")
    ranked = (
        ranked.withColumn("all_words", F.sum("source_size").over(every))
        .withColumn("left", F.col("all_words") - (F.sum("cap").over(order.rowsBetween(Window.unboundedPreceding, 0)) - F.col("cap")))
        .withColumn("open_weight", F.sum("weight").over(order.rowsBetween(0, Window.unboundedFollowing)))
        .withColumn("fits", F.col("left") * F.col("weight") <= F.col("cap") * F.col("open_weight"))
    )
    # the first source that its share fits into sets the level for all after it
    level = F.struct(F.col("cap").cast("double") / F.col("weight"), "source_rank", "left", "open_weight")
    ranked = ranked.withColumn("level", F.min(F.when(F.col("fits"), level)).over(every))
    share = (F.col("level.left") * F.col("weight")).cast("double") / F.col("level.open_weight").cast("double")
    open_ = F.struct(F.col("cap").cast("double") / F.col("weight"), "source_rank") >= F.struct(F.col("level.col1"), F.col("level.source_rank"))
    target = F.when(open_, share).otherwise(F.col("cap").cast("double"))
    return ranked.select("source", "source_rank", "weight", "source_size", target.alias("target"))


def demand_position(share: Column, rank: Column, schedules=SCHEDULES) -> Column:
    """t at which a source has been asked for ``share`` (0 to 1) of its target: the inverse of the
    integrated piecewise linear schedule, segment by segment."""
    by_turn = F.lit(None).cast("double")
    for turn, knots in enumerate(schedules):
        areas = [(b - a) * (u + v) / 2 for (a, u), (b, v) in zip(knots, knots[1:], strict=False)]
        whole, before, found = sum(areas), 0.0, F.lit(float(knots[-1][0]))
        branches = []
        for (a, u), (b, v), area in zip(knots, knots[1:], areas, strict=False):
            slope = (v - u) / (b - a)
            need = share * F.lit(whole) - F.lit(before)
            if slope:
                root = F.sqrt(F.greatest(F.lit(0.0), F.lit(u * u) + F.lit(2 * slope) * need))
                at = F.lit(a) + (root - F.lit(u)) / F.lit(slope)
            else:
                at = F.lit(a) + need / F.lit(u)
            before += area
            branches.append((share * F.lit(whole) <= F.lit(before), at))
        for fits, at in reversed(branches):
            found = F.when(fits, at).otherwise(found)
        by_turn = F.when((rank - 1) % len(schedules) == turn, found).otherwise(by_turn)
    return by_turn


def with_sizes(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", "source", word_count(text_or_empty()).alias("size"))


def mixture(rows: DataFrame, sized: DataFrame, weights=WEIGHTS, most_passes: int = MOST_PASSES, schedules=SCHEDULES) -> DataFrame:
    """``rows`` (doc_id, source, size and any others) with source_size, target, copies, taken and the
    position of the first copy; ``mid`` is the document's middle in its source's word count.

    The running word count of a source is summed in two steps, so that no source is one task: sums of
    buckets of the order key first, then inside each bucket."""
    n = max(1, sized.count())
    digits = max(2, math.ceil(math.log(max(1, n / ROWS_A_BUCKET), 16)))
    key = F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")))
    bucket = F.substring(key, 1, digits)
    targets = source_targets(sized, weights, most_passes)
    sums = sized.groupBy("source", bucket.alias("__bucket")).agg(F.sum("size").alias("__sum"))
    ahead = Window.partitionBy("source").orderBy("__bucket").rowsBetween(Window.unboundedPreceding, 0)
    starts = sums.withColumn("__start", F.sum("__sum").over(ahead) - F.col("__sum"))
    starts = starts.join(F.broadcast(targets), starts["source"].eqNullSafe(targets["source"]), "inner").select(
        F.coalesce(starts["source"], F.lit("")).alias("__s"), starts["source"].isNull().alias("__n"), "__bucket", "__start", "source_rank", "source_size", "target"
    )
    keyed = rows.withColumns({"__key": key, "__bucket": bucket, "__s": F.coalesce("source", F.lit("")), "__n": F.col("source").isNull()})
    inside = Window.partitionBy("__s", "__n", "__bucket").orderBy("__key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, 0)
    keyed = keyed.withColumn("__inside", F.sum("size").over(inside) - F.col("size"))
    out = keyed.join(starts, ["__s", "__n", "__bucket"])
    mid = (F.col("__start") + F.col("__inside")).cast("double") + F.col("size") / F.lit(2.0)
    out = out.withColumn("mid", mid)
    copies = F.greatest(F.lit(0).cast("long"), F.ceil((F.col("target") - F.col("mid")) / F.col("source_size").cast("double")).cast("long"))
    out = out.withColumn("copies", F.when(F.col("source_size") > 0, copies).otherwise(F.lit(0).cast("long")))
    position = F.when(F.col("copies") > 0, demand_position(F.col("mid") / F.col("target"), F.col("source_rank"), schedules))
    out = out.withColumn("taken", F.col("copies") * F.col("size")).withColumn("position", position)
    return out.drop("__key", "__bucket", "__inside", "__start", "__s", "__n")


def training_order(docs: DataFrame, weights=WEIGHTS, most_passes: int = MOST_PASSES, schedules=SCHEDULES, position: str | None = "position") -> DataFrame:
    """All columns of ``docs``, one row for each copy that the mix takes, range-sorted by position, which is
    the column ``position``; None leaves it out."""
    sized = cut(with_sizes(docs), "mix-sizes")
    whole = docs.select("doc_id", "source", word_count(text_or_empty()).alias("size"), F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("__row"))
    mixed = mixture(whole, sized, weights, most_passes, schedules)
    turns = F.sequence(F.lit(0).cast("long"), F.col("copies") - 1)
    each = mixed.where("copies > 0").withColumn("__turn", F.explode(turns))
    at = (F.col("__turn") * F.col("source_size") + F.col("mid")) / F.col("target")
    each = each.withColumn("position", demand_position(at, F.col("source_rank"), schedules))
    return each.orderBy("position", "doc_id").select("__row.*", *([F.col("position").alias(position)] if position else []))


def op1_mixing(spark, sf_dir: str) -> DataFrame:
    sized = cut(with_sizes(spark.read.parquet(f"{sf_dir}/documents.parquet")), "mix-sizes")
    out = mixture(sized, sized)
    return out.orderBy("position", "doc_id").select("doc_id", "size", "source_size", "target", "taken", F.coalesce(F.floor(F.col("position") * 1e6), F.lit(-1).cast("long")).alias("position_millionth"))


ORACLE = r"""
WITH sized AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size,
         md5(coalesce(CAST(doc_id AS VARCHAR), '')) AS k FROM documents),
ranked AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY source NULLS LAST) AS rnk FROM sized GROUP BY source),
weighed AS (SELECT *, CASE (rnk - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS w, 3 * source_size AS cap FROM ranked),
ordered AS (
  SELECT *, row_number() OVER (ORDER BY CAST(cap AS DOUBLE) / w, rnk) AS o,
         (SELECT sum(source_size) FROM ranked) - (sum(cap) OVER (ORDER BY CAST(cap AS DOUBLE) / w, rnk ROWS UNBOUNDED PRECEDING) - cap) AS left_,
         sum(w) OVER (ORDER BY CAST(cap AS DOUBLE) / w DESC, rnk DESC ROWS UNBOUNDED PRECEDING) AS open_w FROM weighed),
lvl AS (SELECT o AS lo, left_ AS ll, open_w AS lw FROM ordered WHERE left_ * w <= cap * open_w ORDER BY o LIMIT 1),
targets AS (
  SELECT source, rnk, source_size, CASE WHEN o >= lo THEN CAST(ll * w AS DOUBLE) / CAST(lw AS DOUBLE) ELSE CAST(cap AS DOUBLE) END AS target FROM ordered, lvl),
placed AS (
  SELECT s.doc_id, s.size, t.source_size, t.target, t.rnk,
         CAST(sum(s.size) OVER (PARTITION BY s.source ORDER BY s.k, s.doc_id, s.size ROWS UNBOUNDED PRECEDING) - s.size AS DOUBLE) + s.size / 2.0 AS mid
  FROM sized s JOIN targets t ON s.source IS NOT DISTINCT FROM t.source),
counted AS (
  SELECT *, CASE WHEN source_size > 0 THEN greatest(0, CAST(ceil((target - mid) / CAST(source_size AS DOUBLE)) AS BIGINT)) ELSE 0 END AS copies FROM placed)
SELECT doc_id, size, source_size, target, CAST(copies * size AS BIGINT) AS taken,
       CASE WHEN copies > 0 THEN CAST(floor(1e6::DOUBLE * CASE (rnk - 1) % 3
         WHEN 0 THEN 0.0::DOUBLE + (sqrt(greatest(0.0::DOUBLE, 2.25::DOUBLE + (-2.0::DOUBLE) * ((mid / target) * 1.0::DOUBLE - 0.0::DOUBLE))) - 1.5::DOUBLE) / (-1.0::DOUBLE)
         WHEN 1 THEN 0.0::DOUBLE + ((mid / target) * 1.0::DOUBLE - 0.0::DOUBLE) / 1.0::DOUBLE
         ELSE 0.0::DOUBLE + (sqrt(greatest(0.0::DOUBLE, 0.25::DOUBLE + 2.0::DOUBLE * ((mid / target) * 1.0::DOUBLE - 0.0::DOUBLE))) - 0.5::DOUBLE) / 1.0::DOUBLE END) AS BIGINT) ELSE -1 END AS position_millionth
FROM counted
"""
