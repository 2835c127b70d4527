"""Readers, writers, stand-in corpora and pattern batches."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

FORMATS = ("parquet", "csv", "json", "orc", "text")


def table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    """A Parquet table, with only the wanted columns; a missing one is an error here, not later."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if missing := set(cols) - set(df.columns):
        raise ValueError(f"{name} has no columns {sorted(missing)}")
    return df.select(*cols) if cols else df


def text_files(spark: SparkSession, path: str, whole: bool = False) -> DataFrame:
    """(doc, text): a row per file, or per line."""
    return spark.read.text(path, wholetext=whole).select(F.col("_metadata.file_path").alias("doc"), F.col("value").alias("text"))


def documents(spark: SparkSession, path: str, fmt: str, id_col: str, text_col: str) -> DataFrame:
    """(doc_id, text) from JSON, CSV, ORC or Parquet with a declared schema."""
    schema = f"`{id_col}` bigint, `{text_col}` string"
    reader = spark.read.schema(schema)
    df = reader.csv(path, header=True, multiLine=True, escape='"') if fmt == "csv" else reader.format(fmt).load(path)
    return df.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))


def binary_files(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.format("binaryFile").load(path).select("path", "length", "content")


def write(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "errorifexists", partition_by: tuple[str, ...] = ()) -> None:
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt!r}")
    w = df.write.mode(mode).format(fmt)
    (w.partitionBy(*partition_by) if partition_by else w).save(path)


def table_stream(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table as a stream, be it one file or a folder of parts. The pattern in the path makes a stream take either."""
    schema = spark.read.parquet(f"{sf_dir}/{name}.parquet").schema
    return spark.readStream.schema(schema).parquet(f"{sf_dir}/{name}.parque[t]")


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as a stream, their time as a UTC timestamp."""
    return table_stream(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def corpus(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Stand-in corpora as (doc_id, text)."""
    docs = lambda: table(spark, sf_dir, "documents", "doc_id", "text", "lang")
    letters = lambda col, pairs: F.element_at(F.create_map(*[F.lit(x) for p in pairs for x in p]), col)
    if name == "all":
        return docs().select("doc_id", "text")
    if name in ("en", "fr", "de", "es"):
        return docs().where(F.col("lang") == name).select("doc_id", "text")
    if name == "pages":
        return table(spark, sf_dir, "pages", "page_id", "html").select(F.col("page_id").alias("doc_id"), F.col("html").alias("text"))
    if name == "conv":
        t = table(spark, sf_dir, "conversations", "conv_id", "turn", "text")
        return t.select((F.col("conv_id") * 1_000_000 + F.col("turn")).alias("doc_id"), "text")
    if name == "events":
        t = table(spark, sf_dir, "events", "user_id", "event_id", "ts", "event_type")
        one = t.groupBy("user_id").agg(F.sort_array(F.collect_list(F.struct("ts", "event_id", F.substring("event_type", 1, 1).alias("c")))).alias("x"))
        return one.select(F.col("user_id").alias("doc_id"), F.array_join(F.col("x.c"), "").alias("text"))
    if name == "lineflags":
        t = table(spark, sf_dir, "lineitem", "l_suppkey", "l_shipdate", "l_partkey", "l_linenumber", "l_orderkey", "l_returnflag", "l_linestatus")
        pairs = [(a + b, chr(65 + k)) for k, (a, b) in enumerate((a, b) for a in "ANR" for b in "FO")]
        t = t.withColumn("c", letters(F.concat("l_returnflag", "l_linestatus"), pairs))
        one = t.groupBy("l_suppkey").agg(F.sort_array(F.collect_list(F.struct("l_shipdate", "l_partkey", "l_linenumber", "l_orderkey", "c"))).alias("x"))
        return one.select(F.col("l_suppkey").alias("doc_id"), F.array_join(F.col("x.c"), "").alias("text"))
    if name == "emb16":
        t = table(spark, sf_dir, "embeddings", "vec_id", "embedding")
        digit = F.expr("transform(embedding, v -> lower(hex(cast(greatest(0, least(15, floor((v + 0.4) * 20))) as bigint))))")
        return t.select(F.col("vec_id").alias("doc_id"), F.array_join(digit, "").alias("text"))
    if name == "names":
        return table(spark, sf_dir, "part", "p_partkey", "p_name").select(F.col("p_partkey").alias("doc_id"), F.col("p_name").alias("text"))
    raise ValueError(f"unknown corpus {name!r}")


CORPORA = ("en", "all", "pages", "conv", "fr", "events", "lineflags", "emb16")
#: Characters of a sampling chunk.
CHUNK = 256


def patterns(docs: DataFrame, count: int, length: int = 20) -> DataFrame:
    """(pid, pattern): `count` substrings at places that hashes pick, the least hashes first.

    Every chunk of text has as many draws, about twice as many as are wanted; a place may be drawn twice. The order is
    total and made of MD5 only, so any engine draws the same batch.
    """
    cut = F.expr(f"transform(sequence(0, int(length(text) div {CHUNK})), c -> struct(c, substring(text, c * {CHUNK} + 1, {CHUNK + length - 1}) as t))")
    texts = docs.where("text is not null")
    sizes = texts.agg(F.sum(F.expr(f"length(text) div {CHUNK} + 1")).alias("n")).first()
    draws = max(1, -(-2 * count // max(1, sizes.n or 0)))
    drawn = texts.select("doc_id", F.explode(cut).alias("x")).select("doc_id", "x.c", "x.t").withColumn("d", F.explode(F.sequence(F.lit(0), F.lit(draws - 1))))
    h = F.md5(F.concat_ws(":", F.col("doc_id").cast("string"), F.col("c").cast("string"), F.col("d").cast("string")).cast("binary"))
    drawn = drawn.withColumn("h", h).withColumn("off", F.conv(F.substring("h", 1, 4), 16, 10).cast("int") % CHUNK)
    drawn = drawn.where(F.col("off") + length <= F.length("t")).select("h", "doc_id", "c", "d", F.expr(f"substring(t, off + 1, {length})").alias("pattern"))
    top = drawn.orderBy("h", "doc_id", "c", "d").limit(count)
    return top.select(F.conv(F.substring("h", 1, 15), 16, 10).cast("bigint").alias("pid"), "pattern")


def read_patterns(spark: SparkSession, path: str, fmt: str = "text", col: str = "value") -> DataFrame:
    """(pattern) from a path: the lines of text files, or a column of another format."""
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt!r}")
    return spark.read.format(fmt).load(path).select(F.col(col).alias("pattern")).where("pattern is not null").distinct()
