"""A corpus through five stages: language ID, exact dedup, near-dedup, benchmark decontamination, BPE."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from symrank.llm import bpe, decontaminate, exact_dedup, language, simhash
from symrank.llm.common import discard, durable, table
from symrank.llm.queries import PIECES, WORD_BPE, held_out, vocabulary

#: Documents whose language is less certain than this are rejected, as are those without letters.
LEAST_SCORE = 0.5


#: Bytes of the last stage's tables in a worker.
TABLES = 16 << 20
#: Rows of a file have numbers below 2^ROW_BITS. Lists of rows that go are broadcast up to so many.
ROW_BITS, BROADCAST_ROWS = 36, 500_000


def numbered(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """docs with a __row_id, the same in every run of the plan: ids of documents may repeat or be null, and rows are decided one
    by one. A written table's rows are numbered by their file and their place in it; anything else is written first."""
    if docs._jdf.queryExecution().analyzed().getClass().getSimpleName() != "LogicalRelation":
        docs = durable(spark, docs, "rows")
    at = docs.metadataColumn("_metadata")
    file, row = at.getField("file_path"), at.getField("row_index")
    files = docs.select(file.alias("__row_file")).distinct()
    files = durable(spark, files.select("__row_file", F.row_number().over(Window.orderBy("__row_file")).cast("long").alias("__row_part")), "files")
    joined = docs.select("*", file.alias("__row_file"), row.alias("__row_at")).join(some(files), "__row_file")
    return joined.withColumn("__row_id", F.shiftleft("__row_part", ROW_BITS).bitwiseOR(F.col("__row_at"))).select(*docs.columns, "__row_id")


def some(rows: DataFrame) -> DataFrame:
    """Written rows, to be broadcast if they are few."""
    return F.broadcast(rows) if rows.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else rows


def by_row(rows: DataFrame) -> DataFrame:
    """Numbered rows as documents whose id is the row's."""
    return rows.select(F.col("__row_id").alias("doc_id"), "text")


def without(spark: SparkSession, rows: DataFrame, gone: DataFrame) -> DataFrame:
    """The numbered rows but for those with the __row_ids of `gone`, as documents again. What goes is the smaller part, so the
    texts needn't be moved while it is short."""
    gone = some(durable(spark, gone.select(F.col("__row_id").alias("__gone_id")).distinct(), "gone"))
    return rows.join(gone, F.col("__row_id") == F.col("__gone_id"), "left_anti").drop("__row_id")


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents without letters and those whose language isn't clear.

    Each row is judged by its own text: null and empty texts go, repeated rows share their fate, null ids are no matter. The
    fit reads rows with a language; without any all documents go. Extra columns stay; an empty table stays empty.
    """
    rows = numbered(spark, docs)
    model = language.train(spark, docs.where(~held_out()), language.pieces_of(vocabulary(PIECES)))
    found = language.identify(spark, by_row(rows), model)
    return without(spark, rows, found.where((F.col("lang_pred") == "und") | (F.col("score") < LEAST_SCORE)).select(F.col("doc_id").alias("__row_id")))


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts one row stays, that with the largest id.

    Null counts as an empty text. Of repeated rows one stays; a null id stays only in a group without others. Extra columns
    stay; an empty table stays empty.
    """
    rows = numbered(spark, docs)
    found = exact_dedup.exact_duplicates(spark, rows.select(F.struct("doc_id", "__row_id").alias("key"), "text"), id_col="key")
    return without(spark, rows, found.where("not kept").select("key.__row_id"))


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near copies the row with the smallest id stays; a null id only in a group without others.

    Null and empty texts have the same fingerprint and are one group. Of repeated rows one stays. Extra columns stay; an
    empty table stays empty.
    """
    rows = numbered(spark, docs)
    found = simhash.near_duplicates(spark, by_row(rows)).select(F.col("doc_id").alias("__row_id"), "component_id")
    found = durable(spark, found, "groups")
    groups = found.groupBy("component_id").agg(F.count("*").alias("n")).where("n > 1").select("component_id")
    members = found.join(some(durable(spark, groups, "large")), "component_id").join(rows.select("__row_id", "doc_id"), "__row_id")
    members = durable(spark, members, "members")
    first = members.groupBy("component_id").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "__row_id")).alias("best")).select(F.col("best.__row_id").alias("first_id"))
    return without(spark, rows, members.join(some(durable(spark, first, "firsts")), F.col("__row_id") == F.col("first_id"), "left_anti"))


def clean(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go.

    Null and empty texts hold none; repeated rows share their fate, null ids are no matter. Extra columns stay; an empty
    table, or an empty benchmark, changes nothing.
    """
    rows = numbered(spark, docs)
    held = decontaminate.benchmark_matches(spark, by_row(rows), table(spark, sf_dir, "benchmark"))
    return without(spark, rows, held.select(F.col("doc_id").alias("__row_id")))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of what is left, a row for each row; null and empty texts have no tokens. The tables are small:
    by now the executors' other memory is in use."""
    return bpe.encode_documents(spark, docs, bpe.read_spec(vocabulary(WORD_BPE)), memory=TABLES)


STAGES = [("language_id", language_id), ("exact_dedup", exact), ("simhash_near_dedup", near), ("benchmark_decontamination", clean), ("bpe", encode)]

#: SQL can express neither language ID nor BPE; the tests compare with a brute-force run.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        before, docs = docs, durable(spark, stage(spark, docs, sf_dir), name)
        if k:
            discard(before)
    return docs
