"""The comparisons of the indexes: sizes against work and time, ablations, clustering, alphabets, locality, scale-out."""

from __future__ import annotations

import sys
import time
from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from symrank.functions import sizing
from symrank.kernels.bits import Work
from symrank.kernels.shard import Asked, ShardIndex, concatenated, suffix_order, transform
from symrank.operators import bitvec as B
from symrank.operators import text as T
from symrank.operators.index import Index, IndexSpec, assign_shards, dealt_by_shard, shard_count, texts_by_shard
from symrank.session import durable
from symrank.sources.tables import corpus, patterns

#: The indexes that are compared, by name.
INDEXES = {
    "ef_library joined": IndexSpec("ef_library"),
    "ef_trimmed joined two_select": IndexSpec("ef_trimmed", bounds="two_select"),
    "ef_trimmed joined": IndexSpec("ef_trimmed"),
    "ef_trimmed joined wide": IndexSpec("ef_trimmed", probe="wide"),
    "ef_trimmed joined two_level": IndexSpec("ef_trimmed", probe="two_level"),
    "ef_trimmed joined balanced": IndexSpec("ef_trimmed", width="balanced"),
    "ef_trimmed per_symbol": IndexSpec("ef_trimmed", "per_symbol", probe="auto"),
    "sorted joined": IndexSpec("sorted"),
    "zs joined": IndexSpec("zs"),
    "zs per_symbol": IndexSpec("zs", "per_symbol"),
    "pu joined": IndexSpec("pu"),
    "pu per_symbol": IndexSpec("pu", "per_symbol"),
    "wt_balanced": IndexSpec("wt_balanced"),
    "wt_huffman": IndexSpec("wt_huffman"),
    "wt_rrr": IndexSpec("wt_rrr"),
}
#: Patterns of a batch; a corpus of fewer chunks of text (see patterns) gives one for each.
BATCH = 50_000
#: Text of a shard at most where the number of shards is what is compared.
SCALED_BYTES = 4 << 20
#: Stand-ins for the four roles of the published corpora.
ROLES = ["events", "en", "all", "pages"]
MEASURES = "shard long, index string, n long, payload_bits long, directory_bits long, patterns long, occurrences long, measure string, value double"


def measure(docs: DataFrame, batch: list[str], specs: dict[str, IndexSpec] | None = None, unit: str = "char", shards: int | None = None) -> DataFrame:
    """Long table of MEASURES: every index over the same shards and patterns. A shard's transform is made once for all, and the
    rounds of distinct requests too; each index answers all of them. A task holds the text of one shard, and one index."""
    specs = {k: replace(v, unit=unit) for k, v in (INDEXES if specs is None else specs).items()}
    held = docs.sparkSession.sparkContext.broadcast(sorted(set(batch)))

    def measured(shard, texts):
        s, alphabet = transformed(texts, unit)
        freq = np.bincount(s)
        freq = freq[freq > 0]
        h0_bits = float((freq * np.log2(len(s) / freq)).sum())
        out, asked = [], Asked()
        for name, spec in specs.items():
            ix, work = ShardIndex.of_transform(s, alphabet, spec.structure, spec.layout, unit, **spec.options()), Work()
            n = int(ix.count(held.value, work, asked=asked).sum())
            payload, directory = ix.size()
            facts = dict(work) | {"stored_bits": 8 * len(ix.dump()), "h0_bits": h0_bits}
            if parts := ix.info():
                facts |= {"ell": parts[0]["ell"], "filled": sum(p["filled"] for p in parts), "buckets": sum(sizing.buckets(p["m"], p["ell"]) for p in parts)}
            out += [(shard, name, ix.n, payload, directory, len(held.value), n, m, float(v)) for m, v in facts.items()]
        types = [pa.int64(), pa.string(), *[pa.int64()] * 5, pa.string(), pa.float64()]
        return pa.record_batch([pa.array(c, t) for c, t in zip(zip(*out), types)], names=[c.split()[0] for c in MEASURES.split(", ")])

    def run(batches):
        for shard, texts in texts_by_shard(batches):
            yield measured(shard, texts)

    return sharded(docs, shards).mapInArrow(run, MEASURES)


def sharded(docs: DataFrame, shards: int | None = None) -> DataFrame:
    """(shard, text) of texts that aren't null, sorted by shard and id."""
    kept = docs.where("text is not null").select("doc_id", "text")
    shards = shards or max(1, shard_count(kept))
    return dealt_by_shard(assign_shards(kept, shards=shards), shards).select("shard", "text")


def transformed(texts: list[str], unit: str) -> tuple[np.ndarray, np.ndarray]:
    """(transform, alphabet) of a shard; what else the sort needs is gone by then."""
    codes, alphabet, doc = concatenated(texts, unit)
    return transform(codes, suffix_order(codes, doc, len(alphabet) + 1)), alphabet


def stored_sizes(docs: DataFrame, specs: dict[str, IndexSpec]) -> DataFrame:
    """(shard, index, n, said_bits, held_bits): the sizes that each index tells, and those of its bytes; one transform a shard."""

    def run(batches):
        for shard, texts in texts_by_shard(batches):
            s, alphabet = transformed(texts, "char")
            for name, spec in specs.items():
                ix = ShardIndex.of_transform(s, alphabet, spec.structure, spec.layout, **spec.options())
                yield pa.record_batch([pa.array([shard]), pa.array([name]), pa.array([ix.n]), pa.array([sum(ix.size())]), pa.array([8 * len(ix.dump())])], ["shard", "index", "n", "said_bits", "held_bits"])

    return sharded(docs).mapInArrow(run, "shard long, index string, n long, said_bits long, held_bits long")


STEPS = ("ranks", "requests", "selects", "scanned_bits", "compared", "popcount_words", "summed_sizes", "summed_classes", "levels")
#: The index that query times are set against.
AGAINST = "wt_huffman"


def summary(measured: DataFrame) -> DataFrame:
    """A row per index: bits per symbol as payload, with directories, as stored, and beyond the entropy; width and share of
    buckets that are filled (joined: of the one vector; per symbol: of all); occurrences; steps and CPU time per pattern and
    shard, and how many times faster than AGAINST, if that was measured."""
    size = measured.groupBy("index", "shard").agg(F.first("n").alias("n"), F.first("payload_bits").alias("p"), F.first("directory_bits").alias("d"), F.first("occurrences").alias("o"), F.first("patterns").alias("k"))
    size = size.groupBy("index").agg((F.sum("p") / F.sum("n")).alias("bits_per_symbol"), (F.sum("d") / F.sum("n")).alias("directory_per_symbol"), F.sum("o").alias("occurrences"), F.sum("k").alias("k"), F.sum("n").alias("n"))
    steps = measured.groupBy("index").pivot("measure", [*STEPS, "cpu_ns", "stored_bits", "h0_bits", "filled", "buckets"]).agg(F.sum("value"))
    widths = measured.where("measure = 'ell'").groupBy("index").agg(F.min("value").cast("int").alias("ell"))
    out = size.join(steps, "index").join(widths, "index", "left").withColumn("cpu_us", F.coalesce("cpu_ns", F.lit(0.0)) / F.col("k") / 1000)
    against = F.broadcast(out.where(F.col("index") == AGAINST).groupBy().agg(F.max("cpu_us").alias("against")))
    per = [(F.coalesce(F.col(c), F.lit(0.0)) / F.col("k")).alias(c) for c in STEPS]
    return out.join(against).select(
        "index", "n", "bits_per_symbol", "directory_per_symbol", (F.col("stored_bits") / F.col("n")).alias("stored_per_symbol"),
        (F.col("h0_bits") / F.col("n")).alias("h0"), (F.col("bits_per_symbol") - F.col("h0_bits") / F.col("n")).alias("over_h0"),
        "ell", F.when(F.col("filled") > 0, 100 * F.col("filled") / F.col("buckets")).alias("pct_filled"),
        "occurrences", *per, "cpu_us", (F.col("against") / F.col("cpu_us")).alias("times_faster"),
    )


def compare(spark: SparkSession, sf: str, names: list[str], count: int | None = None, specs: dict[str, IndexSpec] | None = None) -> DataFrame:
    out = None
    for name in names:
        docs = corpus(spark, sf, name)
        batch = [r.pattern for r in patterns(docs, BATCH if count is None else count).collect()]
        part = summary(durable(measure(docs, batch, specs), "measured")).withColumn("corpus", F.lit(name))
        out = part if out is None else out.unionByName(part)
    return out


def characteristics(spark: SparkSession, sf: str, names: list[str]) -> DataFrame:
    """(corpus, n, sigma, h0) of stand-in corpora, by bytes as published tables have it."""
    out = None
    for name in names:
        h = T.histogram(T.explode_symbols(corpus(spark, sf, name), "byte")).withColumn("corpus", F.lit(name))
        out = h if out is None else out.unionByName(h)
    return T.h0(out, ["corpus"])


def clustering(spark: SparkSession, sf: str, ell: int = 6) -> DataFrame:
    """(order, filled, largest, met): buckets of the joined vector in the transform's order, in text order, and scattered by a
    hash. `met` is the size of the bucket of an average one: what a linear search meets."""
    s = durable(T.coded(T.by_suffix_sort(corpus(spark, sf, "names"))), "names")
    n = s.count()
    raw = T.by_suffix_sort(corpus(spark, sf, "names")).select("doc_id", "off", "glyph")
    codes = s.select("glyph", "sym").distinct()
    text = raw.join(F.broadcast(codes), "glyph").withColumn("pos", (F.row_number().over(Window.orderBy("doc_id", "off")) - 1).cast("long"))
    mixed = text.withColumn("pos", (F.row_number().over(Window.orderBy(F.md5(F.concat_ws(":", F.col("doc_id").cast("string"), F.col("off").cast("string")).cast("binary")))) - 1).cast("long"))
    out = None
    for name, rows in (("transform", s), ("text", text), ("scattered", mixed)):
        size = T.joined(rows, n).groupBy(F.shiftright("x", ell).alias("b")).agg(F.count("*").alias("s"))
        part = size.agg(F.count("*").alias("filled"), F.max("s").alias("largest"), F.round(F.sum(F.col("s") * F.col("s")) / F.sum("s"), 6).alias("met")).withColumn("order", F.lit(name))
        out = part if out is None else out.unionByName(part)
    return out


def phrases(docs: DataFrame, count: int, length: int = 3) -> DataFrame:
    """(pattern): the distinct phrases of `length` words, the `count` least hashes first."""
    w = docs.where("text is not null").select(F.expr(r"filter(split(text, '\\s+'), x -> x <> '')").alias("w"))
    all_ = w.where(f"size(w) >= {length}").select(F.explode(F.expr(f"transform(sequence(0, size(w) - {length}), i -> array_join(slice(w, i + 1, {length}), ' '))")).alias("pattern"))
    return all_.distinct().orderBy(F.md5(F.col("pattern").cast("binary")), "pattern").limit(count)


def alphabets(spark: SparkSession, sf: str) -> DataFrame:
    """(unit, index, …): the same conversations by bytes, characters and tokens."""
    docs, out = corpus(spark, sf, "conv"), None
    specs = {k: INDEXES[k] for k in ("ef_trimmed joined", "zs joined", "pu joined", "wt_balanced", "wt_huffman")}
    for unit in ("byte", "char", "token"):
        batch = [r.pattern for r in (phrases(docs, BATCH) if unit == "token" else patterns(docs, BATCH)).collect()]
        part = summary(durable(measure(docs, batch, specs, unit), "measured")).withColumn("unit", F.lit(unit))
        out = part if out is None else out.unionByName(part)
    return out


def scale_out(spark: SparkSession, sf: str, counts: tuple[int, ...] = (1, 2, 7)) -> DataFrame:
    """(shards, bits_per_symbol, stored_per_symbol, occurrences, cpu_us): the same counts from any number of shards, at what cost.
    A shard has to fit in a task: a collection of more text starts from as many as its bytes ask for, in place of one."""
    docs, out = corpus(spark, sf, "conv"), None
    batch = [r.pattern for r in patterns(docs, BATCH).collect()]
    least = -(-(docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0) // SCALED_BYTES) or 1
    for k in (least * c for c in counts):
        part = summary(durable(measure(docs, batch, {"zs joined": INDEXES["zs joined"]}, shards=k), "measured")).select(F.lit(k).alias("shards"), "bits_per_symbol", "stored_per_symbol", "occurrences", "cpu_us")
        out = part if out is None else out.unionByName(part)
    return out


def locality(spark: SparkSession, sf: str) -> DataFrame:
    docs = corpus(spark, sf, "conv")
    return Index.build(docs, IndexSpec("zs")).locality([r.pattern for r in patterns(docs, BATCH).collect()])


def width_sweep(spark: SparkSession, sf: str, name: str) -> DataFrame:
    """(ell, filled, bits_per_symbol, pct_filled, is_best) of the zero-skipping joined vector of a whole corpus, shard by shard in NumPy."""
    from symrank.functions import sizing
    from symrank.kernels.vectors import filled_by_width

    def run(key, rows):
        texts = [t for _, t in sorted(zip(rows.column("doc_id").to_pylist(), rows.column("text").to_pylist()))]
        codes, alphabet, doc = concatenated(texts, "char")
        s = transform(codes, suffix_order(codes, doc, len(alphabet) + 1))
        n, by = len(s), np.argsort(s, kind="stable")
        m = n * (len(alphabet) + 1)
        found = filled_by_width(s[by] * n + by, m)
        return pa.table({"ell": pa.array(range(len(found)), pa.int64()), "filled": pa.array(found, pa.int64()), "bits": pa.array([sizing.zs_bits(m, e, f) for e, f in enumerate(found)], pa.int64()), "n": pa.array([n] * len(found), pa.int64()), "buckets": pa.array([sizing.buckets(m, e) for e in range(len(found))], pa.int64())})

    dealt = assign_shards(corpus(spark, sf, name).where("text is not null").select("doc_id", "text"))
    swept = dealt.groupBy("shard").applyInArrow(run, "ell long, filled long, bits long, n long, buckets long").groupBy("ell").agg(F.sum("filled").alias("filled"), (F.sum("bits") / F.sum("n")).alias("bits_per_symbol"), (100 * F.sum("filled") / F.sum("buckets")).alias("pct_filled"))
    best = swept.agg(F.min(F.struct("bits_per_symbol", "ell")).alias("b")).select(F.col("b.ell").alias("best"))
    return swept.join(F.broadcast(best)).withColumn("is_best", F.col("ell") == F.col("best")).drop("best")


def exchanges(df: DataFrame) -> tuple[list, list[dict]]:
    """Runs df once: its rows, and of each shuffle in its final plan bytes and records written, and partitions."""
    rows = df.collect()
    out, open_ = [], [df._jdf.queryExecution().executedPlan()]
    while open_:
        node = open_.pop()
        name = node.getClass().getSimpleName()
        if name == "AdaptiveSparkPlanExec":
            open_.append(node.executedPlan())
            continue
        if name.endswith("QueryStageExec"):
            open_.append(node.plan())
            continue
        if name == "ShuffleExchangeExec":
            value = lambda k: node.metrics().get(k).get().value()  # noqa: B023, E731
            out.append({"bytes": value("shuffleBytesWritten"), "records": value("shuffleRecordsWritten"), "partitions": value("numPartitions")})
        children = node.children()
        open_ += [children.apply(k) for k in range(children.size())]
    return rows, out


def costs(spark: SparkSession, sf: str, name: str = "all") -> DataFrame:
    """(index, documents, text_bytes, shuffles, shuffle_bytes, shuffle_records, build_s, index_bytes) of building each index once."""
    docs, rows = durable(corpus(spark, sf, name), "corpus"), []
    n, size = docs.agg(F.count("*"), F.sum(F.octet_length("text"))).first()
    for label in ("ef_library joined", "ef_trimmed joined", "zs joined", "zs per_symbol", "pu joined", "wt_huffman"):
        began = time.perf_counter()
        built = Index.build(docs, INDEXES[label]).shards.select(F.octet_length("blob").alias("b")).agg(F.sum("b").alias("b"))
        found, moved = exchanges(built)
        moved = [e for e in moved if e["records"]]
        took = time.perf_counter() - began
        # the last, smallest exchange adds up the shards' sizes
        deal = max(moved, key=lambda e: e["bytes"])
        rows.append((label, n, size, len(moved), deal["bytes"], deal["records"], took, found[0].b))
    return spark.createDataFrame(rows, "index string, documents long, text_bytes long, shuffles long, shuffle_bytes long, shuffle_records long, build_s double, index_bytes long")


def main() -> None:
    """python -m symrank.plans.experiments SF_DIR [CORPUS…]: the comparison tables as text."""
    spark = SparkSession.builder.getOrCreate()
    sf, names = sys.argv[1], sys.argv[2:] or ROLES
    characteristics(spark, sf, names).show(truncate=False)
    for name in names:
        compare(spark, sf, [name]).orderBy("index").show(50, truncate=False)
        width_sweep(spark, sf, name).orderBy("ell").show(50, truncate=False)


if __name__ == "__main__":
    main()


__all__ = ["B", "INDEXES", "alphabets", "characteristics", "clustering", "compare", "locality", "measure", "scale_out", "summary", "width_sweep"]
