"""Joins that Spark lacks, as compositions of its own: as-of, and intervals by buckets."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, key: str, time: str, value: str, strict: bool = True) -> DataFrame:
    """left with `value` of the last row of right with the same key and an earlier time (or an equal one, if not strict); null without one.

    One sort of both sides together: no row meets more than one partner. Of right rows at one time the largest value counts."""
    # at one time: right rows come after left ones if strict, before them if not
    mark = F.lit(1 if strict else 0)
    both = right.groupBy(key, time).agg(F.max(value).alias("_right")).withColumn("_turn", mark).withColumn("_left", F.lit(None).cast(left.schema.simpleString()))
    own = left.select(F.col(key), F.col(time), F.lit(None).cast(right.schema[value].dataType).alias("_right"), F.lit(0 if strict else 1).alias("_turn"), F.struct(*[F.col(c) for c in left.columns]).alias("_left"))
    run = W.partitionBy(key).orderBy(time, "_turn").rowsBetween(W.unboundedPreceding, -1)
    out = own.unionByName(both.select(own.columns)).withColumn("_found", F.last("_right", ignorenulls=True).over(run)).where("_left IS NOT NULL")
    return out.select("_left.*", F.col("_found").alias(value if value not in left.columns else f"{value}_asof"))


def interval_join(left: DataFrame, right: DataFrame, key: str, start: Column, end: Column, point: Column, width: int) -> DataFrame:
    """Pairs with the same key and start <= point < end (whole numbers): left rows stand in each bucket of `width` that their interval touches,
    right rows in their own, so pairs come from an equi-join. Columns of both sides must differ but for the key."""
    touched = F.sequence(F.floor(start / width), F.floor((end - 1) / width))
    spread = left.withColumns({"_start": start, "_end": end}).where("_end > _start").withColumn("_bucket", F.explode(touched))
    points = right.withColumn("_point", point).withColumn("_bucket", F.floor(F.col("_point") / width))
    return spread.join(points, [key, "_bucket"]).where("_point >= _start AND _point < _end").drop("_bucket", "_start", "_end", "_point")
