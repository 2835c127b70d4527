"""Wavelet trees as tables: bits of all nodes as words keyed by node, and symbol ranks as a join per level."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from symrank.functions import columns as C
from symrank.kernels.wavelet import RRR_BLOCK, balanced_codes, huffman_codes
from symrank.session import durable

from .prefix import exclusive, ordinal


class WaveletTable:
    """s: (pos, sym). Codes are made on the driver from the alphabet's counts and broadcast."""

    def __init__(self, s: DataFrame, shape: str = "balanced"):
        if shape not in ("balanced", "huffman"):
            raise ValueError(f"unknown shape {shape!r}")
        spark = s.sparkSession
        counts = {r.sym: r["count"] for r in s.groupBy("sym").count().collect()}
        by = huffman_codes(counts) if shape == "huffman" else balanced_codes(max(counts, default=0) + 1)
        self.depth = max(map(len, by.values()), default=0)
        self.codes = F.broadcast(spark.createDataFrame(sorted(by.items()), "sym long, code string"))
        level, words = s.join(self.codes, "sym").select("code", F.lit("").alias("node"), F.col("pos").alias("p")), None
        for k in range(self.depth):
            at = level.where(F.length("code") > k).withColumn("bit", F.expr(f"int(substring(code, {k + 1}, 1))"))
            # a node's sequence keeps its order below: positions are ordinals among equal bits
            at = durable(ordinal(at, ["node", "bit"], "p", "q"), "level")
            part = at.groupBy("node", C.word_of("p").alias("word")).agg(F.bit_or(F.when(F.col("bit") == 1, C.bit_of("p")).otherwise(0)).alias("bits"), F.count("*").alias("size"))
            words = part if words is None else words.unionByName(part)
            level = at.select("code", F.concat("node", F.col("bit").cast("string")).alias("node"), F.col("q").alias("p"))
        if words is not None:
            # one word beyond each node's end answers ranks at its length
            end = words.groupBy("node").agg((F.max("word") + 1).alias("word")).withColumns({"bits": F.lit(0).cast("long"), "size": F.lit(0).cast("long")})
            full = words.unionByName(end).withColumn("_ones", F.bit_count("bits").cast("long"))
            self.words = durable(exclusive(full, ["node"], "word", "_ones", "before").select("node", "word", "bits", "before"), "words")

    def rank(self, requests: DataFrame) -> DataFrame:
        """(req, sym, i, rank): occurrences of sym before i; symbols without a code have none."""
        r = requests.join(self.codes, "sym", "left").withColumn("p", F.when(F.col("code").isNull(), 0).otherwise(F.col("i")))
        for k in range(self.depth):
            r = r.withColumns({"node": F.when(F.length("code") > k, F.substring("code", 1, k)), "word": C.word_of("p")})
            r = r.join(self.words, ["node", "word"], "left")
            ones = F.col("before") + C.rank_in_word("bits", F.col("p") % 64)
            turn = F.expr(f"substring(code, {k + 1}, 1)")
            r = r.withColumn("p", F.when(F.length("code") > k, F.when(turn == "1", F.coalesce(ones, F.lit(0))).otherwise(F.col("p") - F.coalesce(ones, F.lit(0)))).otherwise(F.col("p"))).drop("node", "word", "bits", "before")
        return r.select("req", "sym", "i", F.col("p").alias("rank"))


def rrr_blocks(ones: DataFrame) -> DataFrame:
    """(bv, block, class): blocks that hold ones, by their number."""
    return ones.groupBy("bv", F.expr(f"x div {RRR_BLOCK}").alias("block")).agg(F.count("*").alias("class"))
