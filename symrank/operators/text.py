"""Symbols, alphabets, entropies and the relational forms of the transform."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from symrank.session import durable

from .prefix import exclusive, previous


def explode_symbols(docs: DataFrame, unit: str = "char") -> DataFrame:
    """(doc_id, off, glyph): one row per symbol, then one for the terminator, whose glyph is the empty string."""
    if unit == "char":
        parts = F.split("text", "")
        parts = F.filter(parts, lambda c: c != "")
    elif unit == "byte":
        parts = F.transform(F.sequence(F.lit(1), F.octet_length("text")), lambda i: F.hex(F.substring(F.encode("text", "UTF-8"), i, F.lit(1))))
        parts = F.when(F.octet_length("text") > 0, parts).otherwise(F.array().cast("array<string>"))
    elif unit == "token":
        parts = F.filter(F.split("text", r"\s+"), lambda c: c != "")
    else:
        raise ValueError(f"unknown unit {unit!r}")
    return docs.where("text is not null").select("doc_id", F.posexplode(F.concat(parts, F.array(F.lit("")))).alias("off", "glyph")).withColumn("off", F.col("off").cast("long"))


def histogram(symbols: DataFrame) -> DataFrame:
    """(glyph, freq)."""
    return symbols.groupBy("glyph").agg(F.count("*").alias("freq"))


def bytes_of(hist: DataFrame) -> DataFrame:
    """(glyph, freq) by bytes, in hexadecimal, from the same by characters; the terminator is one symbol."""
    pairs = F.when(F.col("glyph") == "", F.array(F.lit(""))).otherwise(F.regexp_extract_all(F.hex(F.encode("glyph", "UTF-8")), F.lit("(..)"), F.lit(1)))
    return hist.select("freq", F.explode(pairs).alias("glyph")).groupBy("glyph").agg(F.sum("freq").alias("freq"))


def cumulative(hist: DataFrame) -> DataFrame:
    """(sym, glyph, freq, c_before): codes in glyph order and the symbols that sort before. As many rows as the alphabet has."""
    over = Window.orderBy("glyph")
    return hist.select((F.row_number().over(over) - 1).alias("sym"), "glyph", "freq", F.coalesce(F.sum("freq").over(over.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("c_before"))


def h0(hist: DataFrame, by: list[str] | None = None) -> DataFrame:
    """(n, sigma, h0): zero-order entropy in bits per symbol."""
    by = by or []
    total = hist.groupBy(*by).agg(F.sum("freq").alias("n"), F.count("*").alias("sigma"), F.sum(F.col("freq") * F.log2("freq")).alias("s"))
    return total.select(*by, "n", "sigma", (F.log2("n") - F.col("s") / F.col("n")).alias("h0"))


def hk(docs: DataFrame, k: int) -> DataFrame:
    """(n, hk): entropy of a character given the k before it, over characters that have so many in their text."""
    chunk = 256
    parts = docs.where("text is not null").select(F.explode(F.transform(F.sequence(F.lit(0), F.floor(F.length("text") / chunk).cast("int")), lambda c: F.struct(c.alias("c"), F.substr("text", c * chunk + 1, F.lit(chunk + k)).alias("t")))).alias("x")).select("x.*")
    grams = parts.where(F.length("t") > k).select(F.explode(F.transform(F.sequence(F.lit(1), F.least(F.lit(chunk), F.length("t") - k)), lambda i: F.substr("t", i, F.lit(k + 1)))).alias("g"))
    pair = grams.groupBy("g").agg(F.count("*").alias("f")).withColumn("ctx", F.substring("g", 1, k))
    ctx = pair.groupBy("ctx").agg(F.sum("f").alias("fc"), F.sum(F.col("f") * F.log2("f")).alias("s"))
    return ctx.agg(F.sum("fc").alias("n"), (F.sum(F.col("fc") * F.log2("fc") - F.col("s")) / F.sum("fc")).alias("hk"))


def by_suffix_sort(docs: DataFrame) -> DataFrame:
    """(pos, doc_id, off, glyph): the transform by sorting whole suffixes. For short texts: a suffix is spelt out for each position."""
    t = docs.where("text is not null").select("doc_id", "text", F.explode(F.sequence(F.lit(1), F.length("text") + 1)).alias("i"))
    t = t.select("doc_id", (F.col("i") - 1).cast("long").alias("off"), F.expr("substring(text, i)").alias("suffix"), F.when(F.col("i") == 1, "").otherwise(F.expr("substring(text, i - 1, 1)")).alias("glyph"))
    order = Window.orderBy("suffix", "doc_id")
    return t.select((F.row_number().over(order) - 1).cast("long").alias("pos"), "doc_id", "off", "glyph")


def by_doubling(docs: DataFrame, q: int = 8) -> DataFrame:
    """(pos, doc_id, off, glyph): the same by rank doubling; every window is over one class of equal ranks.

    The rank of a suffix is the number of suffixes that are smaller by their first h symbols, first q; a round doubles h by
    joining each suffix with the one h further. Classes of one are done and only looked up. Each round is written to the
    shared folder.
    """
    docs = docs.where("text is not null")
    t = docs.select("doc_id", "text", F.explode(F.sequence(F.lit(1), F.length("text") + 1)).alias("i"))
    t = t.select("doc_id", (F.col("i") - 1).cast("long").alias("off"), F.expr(f"substring(text, i, {q})").alias("key"), (F.length("text") - F.col("i") + 1 < q).alias("closed"), F.when(F.col("i") == 1, "").otherwise(F.expr("substring(text, i - 1, 1)")).alias("glyph"))
    # a key that reaches its terminator is decided by the document
    t = t.withColumn("tie", F.when(F.col("closed"), F.col("doc_id")))
    ties = durable(t.groupBy("key", "tie").agg(F.count("*").alias("size")), "ties")
    # texts of few words have few keys, and each round of them is written, so no plan holds the ones before it
    keys = durable(ties.groupBy("key").agg(F.sum("size").alias("size")).withColumn("rank", F.lit(0).cast("long")), "keys")
    # smaller keys: those with a smaller first symbol, and so on by longer prefixes; a window holds the prefixes that go on
    # from one shorter prefix
    before = ""
    for n in (1, 2, 4, q - 1, q):
        sums = keys.groupBy(F.substring("key", 1, n).alias("p")).agg(F.sum("size").alias("s"))
        inside = Window.partitionBy(F.substring("p", 1, len(before))).orderBy("p").rowsBetween(Window.unboundedPreceding, -1)
        less = sums.select(F.col("p").alias("q"), F.coalesce(F.sum("s").over(inside), F.lit(0)).alias("less"))
        less = less.hint("merge") if n >= q - 1 else less  # as many as the keys by then
        keys = durable(keys.join(less, F.substring("key", 1, n) == F.col("q")).withColumn("rank", F.col("rank") + F.col("less")).drop("q", "less"), "keys")
        before = "x" * n
    # equal keys with a terminator in them are in the order of their documents, many to a key: a sum in two levels
    closed = exclusive(ties.where("tie is not null"), ["key"], "tie", "size", "less")
    ties = ties.where("tie is null").withColumn("less", F.lit(0).cast("long")).unionByName(closed)
    ties = ties.join(keys.select("key", "rank"), "key").select(F.col("key").alias("key2"), F.col("tie").alias("tie2"), "size", (F.col("rank") + F.col("less")).alias("rank"))
    # Spark takes t, a row for every position, to be as small as the file of texts that it is made from, and would broadcast it
    ranks = t.join(durable(ties, "ties").hint("merge"), F.expr("key = key2 and tie <=> tie2")).select("doc_id", "off", "glyph", "rank", "size")
    ranks, h = durable(ranks, "ranks"), q
    while not (open_ := ranks.where("size > 1")).isEmpty():
        other = ranks.select("doc_id", (F.col("off") - h).alias("off"), F.col("rank").alias("next"))
        inside = Window.partitionBy("rank")
        step = open_.join(other.hint("merge"), ["doc_id", "off"], "left").withColumn("more", F.rank().over(inside.orderBy("next")) - 1)
        step = step.withColumn("rank", F.col("rank") + F.col("more")).drop("more", "next")
        step = step.withColumn("size", F.count("*").over(Window.partitionBy("rank")))
        ranks, h = durable(ranks.where("size = 1").unionByName(step), "ranks"), 2 * h
    return ranks.select(F.col("rank").cast("long").alias("pos"), "doc_id", "off", "glyph")


def coded(s: DataFrame) -> DataFrame:
    """(pos, sym, glyph): the transform with codes in glyph order; the terminator is 0."""
    return s.join(F.broadcast(cumulative(histogram(s)).select("sym", "glyph")), "glyph").select("pos", F.col("sym").cast("long").alias("sym"), "glyph")


def per_symbol(s: DataFrame) -> DataFrame:
    """(bv, x): a vector for each symbol."""
    return s.select(F.col("sym").alias("bv"), F.col("pos").alias("x"))


def joined(s: DataFrame, n: int) -> DataFrame:
    """(bv = 0, x = sym * n + pos): all vectors, one after the other."""
    return s.select(F.lit(0).cast("long").alias("bv"), (F.col("sym").cast("long") * n + F.col("pos")).alias("x"))


def runs(s: DataFrame, by: list[str], order: str, value: str) -> DataFrame:
    """(…, runs): maximal runs of equal values, none of them null; orders are distinct."""
    told = previous(s, by, order, value, "_before")
    return told.groupBy(*by).agg(F.count_if(F.col("_before").isNull() | (F.col("_before") != F.col(value))).alias("runs"))


def runs_of_ones(ones: DataFrame) -> DataFrame:
    """(bv, runs): runs of neighbouring members of each set."""
    told = previous(ones.withColumn("_x", F.col("x")), ["bv"], "x", "_x", "_before")
    return told.groupBy("bv").agg(F.count_if(F.col("_before").isNull() | (F.col("x") - F.col("_before") > 1)).alias("runs"))
