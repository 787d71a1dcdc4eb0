"""Surrounding operators: joins, windows and top-k forms that built-in calls do not give directly."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def near_in_time(left: DataFrame, right: DataFrame, key: str, ts: str, gap_s: int) -> DataFrame:
    """Rows of ``right`` (its columns prefixed r_) within ``gap_s`` seconds before or after a row of ``left`` with the same key.

    Both sides are cut into buckets of the gap's length; a right row is filed under its bucket and both neighbours, so equal
    buckets meet and the exact condition decides: no cross product inside a key.
    """
    micros = lambda c: F.unix_micros(F.col(c).cast("timestamp"))  # noqa: E731  also for times without a zone
    bucket = lambda c: F.floor(micros(c) / F.lit(gap_s * 1_000_000)).cast("long")
    l_ = left.withColumn("bucket", bucket(ts))
    r = right.select(*[F.col(c).alias(f"r_{c}") for c in right.columns])
    r = r.withColumn("bucket", F.explode(F.sequence(bucket(f"r_{ts}") - 1, bucket(f"r_{ts}") + 1)))
    close = F.abs(micros(ts) - micros(f"r_{ts}")) <= gap_s * 1_000_000
    return l_.join(r, (l_[key] == r[f"r_{key}"]) & (l_["bucket"] == r["bucket"]) & close).drop(l_["bucket"]).drop(r["bucket"])


def as_of(left: DataFrame, right: DataFrame, key: str, ts: str, value: str) -> DataFrame:
    """Each left row with the last ``value`` of ``right`` before it (strictly) in the same key: one union, one window, no join."""
    both = left.select("*", F.lit(1).alias("side"), F.lit(None).cast(dict(right.dtypes)[value]).alias("last_value_")).unionByName(
        right.select(key, ts, F.lit(0).alias("side"), F.col(value).alias("last_value_")), allowMissingColumns=True
    )
    # a left row sorts before right rows of the same instant, so only earlier ones count
    order = Window.partitionBy(key).orderBy(ts, F.desc("side")).rowsBetween(Window.unboundedPreceding, -1)
    return both.withColumn("last_", F.last("last_value_", ignorenulls=True).over(order)).filter("side = 1").drop("side", "last_value_")


def top_k_per_group(df: DataFrame, group: list[str], order: list[Column], k: int) -> DataFrame:
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*group).orderBy(*order))).filter(F.col("rank") <= k)


def jaccard(a: Column, b: Column) -> Column:
    """Similarity of two word arrays as sets; two empty ones are alike."""
    union = F.size(F.array_union(a, b))
    return F.when(union == 0, 1.0).otherwise(F.size(F.array_intersect(a, b)) / union)


def salted_sum(df: DataFrame, key: str, value: str, salts: int = 16) -> DataFrame:
    """Sum by a skewed key in two steps, so a hot key is spread over ``salts`` partial groups first."""
    part = df.withColumn("salt", F.pmod(F.xxhash64(*df.columns), F.lit(salts))).groupBy(key, "salt").agg(F.sum(value).alias("s"))
    return part.groupBy(key).agg(F.sum("s").alias("total"))
