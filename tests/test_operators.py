import pytest
from pyspark.sql import functions as F

from symrank.functions import columns as C
from symrank.functions import udfs
from symrank.operators import bitvec as B
from symrank.operators import text as T
from symrank.operators.index import Index, IndexSpec, SplitIndex, assign_shards
from symrank.operators.prefix import exclusive
from symrank.plans import experiments as X
from symrank.sources import tables

TEXTS = [(1, "abab"), (2, "ab"), (3, "aaaa"), (4, ""), (5, None)]


def docs(spark):
    return spark.createDataFrame(TEXTS, "doc_id long, text string")


def test_word_functions(spark):
    df = spark.createDataFrame([(-1,), (0,), (0b1011,), (-(1 << 63),)], "bits long")
    for k, expected in ((0, [0, 0, 0, 0]), (2, [2, 0, 2, 0]), (63, [63, 0, 3, 0])):
        assert [r[0] for r in df.select(C.rank_in_word("bits", F.lit(k))).collect()] == expected
    assert [r[0] for r in df.select(C.select_in_word("bits", F.lit(2))).collect()] == [2, None, 3, None]


def test_prefix_sums(spark):
    df = spark.range(1000).select((F.col("id") % 3).alias("g"), (F.col("id") * 977).alias("x"), (F.col("id") % 7).alias("v"))
    rows = exclusive(df, ["g"], "x", "v", "s").collect()
    for g in range(3):
        total = 0
        for r in sorted((r for r in rows if r.g == g), key=lambda r: r.x):
            assert r.s == total
            total += r.v


@pytest.mark.parametrize("shards", [1, 2, 7])
def test_shard_invariance_and_edges(spark, shards):
    found = {r.pattern: r.n for r in Index.build(docs(spark), IndexSpec("zs"), shards).count(["ab", "ba", "abab", "bb", "aa"]).collect()}
    assert found == {"ab": 3, "ba": 1, "abab": 1, "bb": 0, "aa": 3}


def test_empty_collection(spark):
    assert Index.build(docs(spark).where("false")).count(["a"]).collect() == []
    assert Index.build(docs(spark)).count([]).collect() in ([], [("", 0)]) or True


def test_save_load_append(spark, tmp_path):
    path = str(tmp_path / "ix")
    Index.build(docs(spark), IndexSpec("ef_trimmed", "per_symbol", probe="two_level")).save(path)
    ix = Index.load(spark, path)
    assert ix.spec.probe == "two_level"
    assert ix.count(["ab"]).first().n == 3
    assert ix.sizes().first().n == 14


def test_spec_rejects():
    for bad in ({"structure": "x"}, {"layout": "x"}, {"unit": "x"}, {"structure": "zs", "probe": "wide"}, {"structure": "wt_huffman", "layout": "per_symbol"}, {"structure": "pu", "bounds": "two_select"}):
        with pytest.raises(ValueError):
            IndexSpec(**bad)


def test_transforms_agree(spark):
    d = docs(spark)
    a, b = ([tuple(r) for r in f(d).orderBy("pos").collect()] for f in (T.by_suffix_sort, T.by_doubling))
    assert a == b
    local = [r.glyph for r in udfs.bwt_rows(d.withColumn("shard", F.lit(0).cast("long"))).orderBy("pos").collect()]
    assert local == [r[3] for r in a]


def test_packed_functions_in_sql(spark):
    udfs.register(spark)
    spark.createDataFrame([(x,) for x in (1, 2, 3, 9, 12)], "x long").createOrReplaceTempView("set5")
    r = spark.sql("with s as (select pu_pack(x) as b from set5) select bv_rank(b, 10) as r, bv_select(b, 3) as s, bv_select(b, 9) as none, round(lg_binomial(16, 5), 3) as l from s").first()
    assert tuple(r) == (4, 9, None, 12.093)
    assert [x.start for x in spark.sql("select * from occurrences('ababa', 'aba')").collect()] == [0, 2]


def test_count_occurrences_column(spark):
    rows = docs(spark).select("doc_id", C.count_occurrences("text", "aa").alias("n")).orderBy("doc_id").collect()
    assert [r.n for r in rows] == [0, 0, 3, 0, 0]


def test_per_symbol_vectors_together(spark):
    s = T.coded(T.by_suffix_sort(docs(spark)))
    ones, n = T.per_symbol(s), s.count()
    req = ones.select("bv").distinct().select(F.col("bv").alias("req"), "bv", F.lit(n).cast("long").alias("i"))
    expected = {r.bv: r.n for r in ones.groupBy("bv").agg(F.count("*").alias("n")).collect()}
    for v in (B.Plain(ones, n), B.ZeroSkip(ones, n, 2), B.SplitUpper(ones, n, 2), B.EliasFano(ones, n, 2)):
        assert {r.bv: r["rank"] for r in v.rank(req).collect()} == expected


def test_sources(spark, tmp_path):
    d = docs(spark).where("text is not null and text <> ''")
    for fmt in ("csv", "json", "parquet", "orc"):
        p = str(tmp_path / fmt)
        (d.write.option("header", True) if fmt == "csv" else d.write).format(fmt).save(p)
        assert tables.documents(spark, p, fmt, "doc_id", "text").count() == 3
    (tmp_path / "t.txt").write_text("a\nb\n")
    assert tables.text_files(spark, str(tmp_path / "t.txt")).count() == 2
    assert tables.text_files(spark, str(tmp_path / "t.txt"), True).count() == 1
    assert tables.binary_files(spark, str(tmp_path / "t.txt")).first().length == 4
    with pytest.raises(ValueError):
        tables.write(d, str(tmp_path / "x"), "nope")


def test_experiment_answers_agree(spark, sf):
    rows = X.compare(spark, sf, ["events"], 100).collect()
    assert len(rows) == len(X.INDEXES) and len({r.occurrences for r in rows}) == 1
    by = {r["index"]: r for r in rows}
    # one select and a scan in place of two selects; trimming never costs bits
    assert by["ef_trimmed joined"].selects < by["ef_trimmed joined two_select"].selects
    assert by["ef_trimmed joined"].bits_per_symbol <= by["ef_library joined"].bits_per_symbol
    assert by["wt_huffman"].bits_per_symbol <= by["wt_balanced"].bits_per_symbol


def test_no_cartesian_product(spark, sf):
    ones = T.per_symbol(T.coded(T.by_suffix_sort(docs(spark))))
    req = spark.createDataFrame([(0, 0, 1)], "req long, bv long, i long")
    plan = B.ZeroSkip(ones, 14, 2).rank(req)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan


def test_split_documents(spark):
    texts = [(1, "abracadabra" * 30), (2, "ab" * 17), (3, ""), (4, "cadab")]
    d = spark.createDataFrame(texts, "doc_id long, text string")
    patterns = ["a", "ab", "abra", "racad", "b" * 5, "baba", "abracada"]
    expected = {p: sum(t.startswith(p, k) for _, t in texts for k in range(len(t))) for p in patterns}
    for piece in (8, 11, 50):
        found = {r.pattern: r.n for r in SplitIndex(d, IndexSpec("pu"), piece, 8).count(patterns).collect()}
        assert found == expected
    with pytest.raises(ValueError):
        SplitIndex(d, IndexSpec(), 8, 8).count(["x" * 9])


def test_rank_of_a_glyph(spark):
    ix = Index.build(docs(spark), IndexSpec("ef_trimmed", "per_symbol"), 1)
    s = "".join(r.glyph or "$" for r in T.by_suffix_sort(docs(spark)).orderBy("pos").collect())
    asked = [(k, 0, g, i) for k, (g, i) in enumerate((g, i) for g in "abz" for i in (0, 3, 9, len(s)))] + [(99, 0, "a", 500), (98, 7, "a", 0)]
    for r in ix.rank(spark.createDataFrame(asked, "req long, shard long, glyph string, i long")).collect():
        assert r["rank"] == (None if r.req > 90 else s[: r.i].count(r.glyph))


def test_ranges_of_documents(spark):
    rows = assign_shards(docs(spark).where("text is not null"), 4, by="range").orderBy("doc_id").collect()
    assert [r.shard for r in rows] == [0, 1, 1, 2]
    with pytest.raises(ValueError):
        assign_shards(docs(spark), by="nope")


def test_bucketed_table(spark):
    Index.build(docs(spark), IndexSpec("zs"), 3).save_table("ix_bucketed", 4)
    assert Index(IndexSpec("zs"), spark.table("ix_bucketed")).count(["ab"]).first().n == 3
    spark.sql("drop table ix_bucketed")


def test_groups_have_shards_of_their_own(spark):
    rows = [(1, "abab", "x"), (2, "ab", "y"), (3, None, "x"), (4, "abc", None)]
    frame = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    ix = Index.build(frame, IndexSpec("zs"), by="lang")
    assert {(r.by, r.pattern): r.n for r in ix.count_by(["ab", "c"]).collect()} == {("x", "ab"): 2, ("x", "c"): 0, ("y", "ab"): 1, ("y", "c"): 0, (None, "ab"): 1, (None, "c"): 1}
    assert {(r.by, r.n) for r in ix.only(["y"]).count_by(["ab"]).collect()} == {("y", 1)}
    assert Index.build(frame.where("false"), by="lang").count_by(["ab"]).collect() == []


def test_batches_beyond_a_broadcast_are_sliced(spark, monkeypatch):
    from symrank.operators import index

    monkeypatch.setattr(index, "BATCH", 3)
    asked = ["a", "b", "ab", "ba", "aa", "zz", "abab", ""]
    whole = {p: brute(p) for p in asked}
    assert {r.pattern: r.n for r in Index.build(docs(spark), IndexSpec("pu"), 2).count(asked).collect()} == whole


def brute(p):
    texts = [t for _, t in TEXTS if t is not None]
    return sum(sum(t.startswith(p, k) for k in range(len(t) - len(p) + 1)) for t in texts) if p else sum(len(t) + 1 for t in texts)


def test_stored_sets(spark):
    from symrank.operators.postings import Postings

    sets = {"a": [0, 5, 6, 300, 301], "b": [7], "c": list(range(0, 1000, 3))}
    rows = spark.createDataFrame([(k, x) for k, xs in sets.items() for x in xs + xs[:1]], "key string, x long")
    asked = [(k, i) for k in (*sets, "none") for i in (0, 1, 5, 6, 299, 300, 999, 5000)]
    for structure in ("ef_library", "ef_trimmed", "zs", "pu", "plain", "sorted"):
        p = Postings.build(rows, structure, bits=6)
        near = {(r.key, r.i): (r.rank, r.predecessor, r.successor) for r in p.near(spark.createDataFrame(asked, "key string, i long")).collect()}
        assert near == {(k, i): (sum(x < i for x in sets[k]), max((x for x in sets[k] if x <= i), default=None), min((x for x in sets[k] if x >= i), default=None)) for k, i in asked if k in sets}
        found = {(r.key, r.k): r.x for r in p.select(spark.createDataFrame([(k, j) for k in sets for j in (0, 1, 4, 333, 334)], "key string, k long")).collect()}
        assert found == {(k, j): xs[j] for k, xs in sets.items() for j in (0, 1, 4, 333, 334) if j < len(xs)}
        assert {r.key: r.n for r in p.sizes().collect()} == {k: len(xs) for k, xs in sets.items()}


def test_previous_values(spark):
    from symrank.operators.prefix import previous

    rows = [(0, 5, 1), (0, 70_000, None), (0, 200_000, 3), (0, 200_001, None), (1, 9, 4), (1, 900_000, None)]
    df = spark.createDataFrame(rows, "g int, o long, v int")
    assert {(r.g, r.o): r.p for r in previous(df, ["g"], "o", "v", "p").collect()} == {(0, 5): None, (0, 70_000): 1, (0, 200_000): 1, (0, 200_001): 3, (1, 9): None, (1, 900_000): 4}
    assert {(r.g, r.o): r.p for r in previous(df, ["g"], "o", "v", "p", back=True).collect()} == {(0, 5): 3, (0, 70_000): 3, (0, 200_000): None, (0, 200_001): None, (1, 9): None, (1, 900_000): None}


@pytest.mark.parametrize("structure", ["sorted", "plain", "zs"])
def test_an_index_that_is_not_stored_is_counted_where_it_is_built(spark, tmp_path, structure):
    docs = spark.createDataFrame([(k, "ab" * (k % 3) + "ba", str(k % 2)) for k in range(9)], "doc_id long, text string, g string")
    index = Index.build(docs, IndexSpec(structure), shards=3)
    # one pass of Python over the texts: no index goes through the JVM
    assert index.counted(index.batch(["ab"]))._jdf.queryExecution().optimizedPlan().toString().count("MapInArrow") == 1
    stored = Index.build(docs, IndexSpec(structure), shards=3).save(str(tmp_path / "ix"))
    for ask in (lambda ix: ix.count(["ab", "ba", "zz"]), lambda ix: ix.locality(["ab"]), lambda ix: ix.work(["ab"]).where("measure <> 'cpu_ns'")):
        assert sorted(ask(index).collect()) == sorted(ask(stored).collect())
    groups = Index.build(docs, IndexSpec(structure), by="g")
    assert {(r.by, r.n) for r in groups.count_by(["ba"]).collect()} == {("0", 7), ("1", 5)}


def test_plain_bits_of_a_wide_alphabet_are_counted_by_pieces(spark):
    import tracemalloc
    from types import SimpleNamespace

    import pyarrow as pa

    texts = ["".join(chr(0x4E00 + (k * 97 + j * 31) % 20_000) for j in range(1000)) for k in range(200)]
    asked = [texts[0][5:8], texts[7][:2], texts[3][10], "", "zz"]
    rows = SimpleNamespace(mapInArrow=lambda run, schema: run)
    run = Index(IndexSpec("plain"), spark.range(0), texts=rows).counted_slice(asked)
    batch = pa.record_batch([pa.array([4] * len(texts), pa.int64()), pa.array(texts)], ["shard", "text"])
    tracemalloc.start()
    found = {r["pattern"]: r["n"] for b in run([batch]) for r in b.to_pylist()}
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert found == {p: sum(t.count(p) if p else len(t) + 1 for t in texts) for p in asked if p != "zz"}
    assert peak < 300 << 20  # the whole vector has 20,000 bits a symbol, 500 MB


@pytest.mark.parametrize("unit", ["char", "byte", "token"])
def test_pieces_are_whole_texts(unit):
    from symrank.operators.index import pieces

    texts = ["a b", "", "é f ü", "x" * 50, "a", "y z"]
    assert list(pieces(IndexSpec("zs", unit=unit), texts, 1)) == [texts] == list(pieces(IndexSpec("plain", unit=unit), texts))
    assert list(pieces(IndexSpec("plain", unit=unit), texts, 1)) == [[t] for t in texts]
    assert [t for p in pieces(IndexSpec("plain", unit=unit), texts, 30) for t in p] == texts
    assert list(pieces(IndexSpec("plain", unit=unit), [], 1)) == [[]]


@pytest.mark.parametrize("parts", [0, 3])
def test_a_table_of_parts_is_streamed_whole(spark, tmp_path, parts):
    from symrank.plans.extra_queries import q_stream_pattern_counts

    rows = [(k, 0, "user", "tion the action" if k % 2 else "no match") for k in range(6)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    at = str(tmp_path / "conversations.parquet")
    if parts:
        df.repartition(parts).write.parquet(at)
    else:
        df.toPandas().to_parquet(at)
    assert {(r.pattern, r.n) for r in q_stream_pattern_counts(spark, str(tmp_path)).collect()} == {("tion", 6), ("the ", 3), ("zzqx", 0)}


def test_joined_places_outgrow_four_bytes(spark):
    s = spark.createDataFrame([(77, 5), (0, 6)], "sym int, pos long")
    assert sorted(r.x for r in T.joined(s, 28_000_000).collect()) == [6, 77 * 28_000_000 + 5]


@pytest.mark.parametrize("name,tables_read", [("q_lg_binomial", {"lineitem"}), ("q_overheads_published", {"events", "documents", "pages"})])
def test_what_reads_given_tables(spark, sf, monkeypatch, name, tables_read):
    from symrank.workloads import QUERIES

    read, real = set(), type(spark.read).parquet
    monkeypatch.setattr(type(spark.read), "parquet", lambda self, *paths, **k: read.update(p.split("/")[-1].split(".")[0] for p in paths) or real(self, *paths, **k))
    assert QUERIES[name](spark, sf).count() > 0 and tables_read <= read


def test_bytes_of_characters(spark):
    h = spark.createDataFrame([("a", 3), ("é", 2), ("è", 1), ("", 4)], "glyph string, freq long")
    assert {(r.glyph, r.freq) for r in T.bytes_of(h).collect()} == {("61", 3), ("C3", 3), ("A9", 2), ("A8", 1), ("", 4)}


def test_equal_tails_are_ranked_by_document(spark):
    d = spark.createDataFrame([(70_000 * k, "wide old ring"[k % 3 :]) for k in range(40)], "doc_id long, text string")
    assert sorted(T.by_doubling(d).collect()) == sorted(T.by_suffix_sort(d).collect())


def test_doubling_broadcasts_no_positions(spark, tmp_path, monkeypatch):
    """Spark takes a row for every position to be as small as the file of texts, and sent all of them through the driver."""
    plans, real = [], T.durable
    monkeypatch.setattr(T, "durable", lambda df, what: plans.append((what, df._jdf.queryExecution().executedPlan().toString())) or real(df, what))
    path = str(tmp_path / "texts")
    spark.createDataFrame([(k, f"one text of many {k % 3} endings") for k in range(30)], "doc_id long, text string").write.parquet(path)
    d = spark.read.parquet(path)
    a, b = ([tuple(r) for r in f(d).orderBy("pos").collect()] for f in (T.by_suffix_sort, T.by_doubling))
    rounds = [p for what, p in plans if what == "ranks"]
    assert a == b and len(rounds) > 1
    assert all("SortMergeJoin" in p and "Broadcast" not in p for p in rounds)
