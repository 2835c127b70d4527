"""Backward search over tables: all live patterns advance by one symbol in a few joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from symrank.session import durable

from . import bitvec, text


def count_relational(docs: DataFrame, patterns: list[str], ell: int = 5) -> DataFrame:
    """(pattern, n) from the zero-skipping vector of the joined layout: both ends of an interval are ranks at sym * n + end.

    Patterns with equal intervals and symbols share their requests. One round for each symbol of the longest pattern.
    """
    spark = docs.sparkSession
    s = durable(text.by_suffix_sort(docs), "transform")
    codes = text.cumulative(text.histogram(s)).select("sym", "glyph")
    n, sigma = s.count(), codes.count()
    index = bitvec.ZeroSkip(durable(text.joined(text.coded(s), n), "ones"), n * sigma, ell)
    live = spark.createDataFrame([(p, 0, n) for p in sorted(set(patterns))], "pattern string, lo long, hi long")
    done = []
    for step in range(max(map(len, patterns), default=0)):
        done.append(live.where((F.length("pattern") <= step) | (F.col("lo") >= F.col("hi"))))
        live = live.where((F.length("pattern") > step) & (F.col("lo") < F.col("hi")))
        c = F.expr(f"substring(pattern, length(pattern) - {step}, 1)")
        at = live.withColumn("glyph", c).join(F.broadcast(codes), "glyph", "left")
        done.append(at.where("sym is null").select("pattern", F.lit(0).cast("long").alias("lo"), F.lit(0).cast("long").alias("hi")))
        at = at.where("sym is not null").select("pattern", (F.col("sym") * n + F.col("lo")).alias("a"), (F.col("sym") * n + F.col("hi")).alias("b"))
        ask = at.select(F.explode(F.array("a", "b")).alias("i")).distinct().select(F.col("i").alias("req"), F.lit(0).cast("long").alias("bv"), "i")
        answer = index.rank(ask).select("i", "rank")
        live = at.join(answer.select(F.col("i").alias("a"), F.col("rank").alias("lo")), "a").join(answer.select(F.col("i").alias("b"), F.col("rank").alias("hi")), "b").select("pattern", "lo", "hi")
        live = durable(live, "live")
        if live.isEmpty():
            break
    for part in done:
        live = live.unionByName(part)
    return live.select("pattern", F.greatest(F.col("hi") - F.col("lo"), F.lit(0)).alias("n"))
