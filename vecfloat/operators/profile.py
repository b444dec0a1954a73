"""Statistics of a column by vector, as exact integers: one pass of partial aggregation each."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from vecfloat.functions import bits, dec_expr


def _moments(x: Column, name: str) -> list[Column]:
    """Sum and sum of squares, exact."""
    return [F.sum(x).cast("bigint").alias(f"{name}_sum"), F.sum(x * x).cast("bigint").alias(f"{name}_sq")]


def non_unique(v: DataFrame) -> DataFrame:
    """vec, n, non_unique: values beyond the first of their kind."""
    per = v.groupBy("vec", "x").agg(F.count(F.lit(1)).alias("c"))
    return per.groupBy("vec").agg(F.sum("c").alias("n"), (F.sum("c") - F.count(F.lit(1))).alias("non_unique"))


def magnitudes(v: DataFrame, scale: int = 100) -> DataFrame:
    """vec, n, sum and sum of squares of values times ``scale``."""
    return v.groupBy("vec").agg(F.count(F.lit(1)).alias("n"), *_moments(F.round(F.col("x") * scale).cast("bigint"), "value"))


def exponents(v: DataFrame) -> DataFrame:
    """vec, n and the moments and range of the binary exponent."""
    e = v.select("vec", bits.exponent(bits.double_bits("x")).alias("e"))
    return e.groupBy("vec").agg(F.count(F.lit(1)).alias("n"), *_moments(F.col("e"), "exponent"), F.min("e").alias("least"), F.max("e").alias("most"))


def xor_zeros(v: DataFrame) -> DataFrame:
    """vec, pairs, and the leading and trailing zero bits of each value XOR the one before, summed."""
    b = v.select("vec", "idx", bits.double_bits("x").alias("b"))
    u = b.withColumn("u", F.col("b").bitwiseXOR(F.lag("b").over(Window.partitionBy("vec").orderBy("idx")))).where("u is not null")
    return u.groupBy("vec").agg(F.count(F.lit(1)).alias("pairs"), F.sum(bits.leading_zeros(F.col("u"))).cast("bigint").alias("leading"), F.sum(bits.trailing_zeros(F.col("u"))).cast("bigint").alias("trailing"))


def visible_precision(v: DataFrame) -> DataFrame:
    """vec, n, and the range and moments of the visible decimals."""
    q = v.select("vec", dec_expr.visible_decimals(F.col("x")).cast("bigint").alias("q"))
    return q.groupBy("vec").agg(F.count(F.lit(1)).alias("n"), F.min("q").alias("least"), F.max("q").alias("most"), *_moments(F.col("q"), "decimals"))


def success_visible(v: DataFrame) -> DataFrame:
    """vec, n, ok: values that the plain procedure restores with their visible decimals as exponent."""
    q = v.select("vec", "x", dec_expr.visible_decimals(F.col("x")).alias("q"))
    return q.groupBy("vec").agg(F.count(F.lit(1)).alias("n"), F.count_if(dec_expr.succeeds_at(F.col("x"), F.col("q"))).alias("ok"))


def _by_exponent(v: DataFrame, *keys: str) -> DataFrame:
    """keys, e, n, ok: every value meets every exponent inside its task, and only counts are shuffled."""
    each = v.select(*keys, "x", F.explode(F.sequence(F.lit(0), F.lit(21))).alias("e"))
    counts = each.groupBy(*keys, "e").agg(F.count(F.lit(1)).alias("n"), F.count_if(dec_expr.succeeds_at(F.col("x"), F.col("e"))).alias("ok"))
    return counts.withColumn("e", F.col("e").cast("bigint"))


def success_by_exponent(v: DataFrame) -> DataFrame:
    """e, n, ok over the whole column."""
    return _by_exponent(v)


def success_best_vector(v: DataFrame) -> DataFrame:
    """vec, e, n, ok: the best exponent of each vector, the larger on ties."""
    best = _by_exponent(v, "vec").groupBy("vec", "n").agg(F.max(F.struct("ok", "e")).alias("b"))
    return best.select("vec", F.col("b.e").alias("e"), "n", F.col("b.ok").alias("ok"))


def advise_decimal(df: DataFrame, x: str) -> DataFrame:
    """n, scale, whole_digits, exact: the DECIMAL that would hold the column, and how many values come back from it.

    Values without visible decimals up to 21 are never exact.
    """
    q, d = dec_expr.visible_decimals(F.col(x)), F.length(F.floor(F.abs(F.col(x))).cast("decimal(38,0)").cast("string"))
    return df.agg(F.count(F.lit(1)).alias("n"), F.max(q).cast("bigint").alias("scale"), F.max(d).cast("bigint").alias("whole_digits"), F.count(q).alias("exact"))
