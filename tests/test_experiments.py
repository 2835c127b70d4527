"""The experiments' batches: as many patterns as the workload has, over the corpora of all roles."""

import pytest

from symrank.plans import experiments as X
from symrank.workloads import QUERIES


@pytest.mark.parametrize("name", ["indexes", "agreement", "ablation", "layouts", "alphabets", "scale_out", "locality"])
def test_batches_are_whole(spark, sf, monkeypatch, name):
    asked, read = [], []
    patterns, phrases, corpus = X.patterns, X.phrases, X.corpus
    # a few patterns are drawn here; what counts is how many were asked for
    monkeypatch.setattr(X, "patterns", lambda docs, count: asked.append(count) or patterns(docs, 5))
    monkeypatch.setattr(X, "phrases", lambda docs, count: asked.append(count) or phrases(docs, 5))
    monkeypatch.setattr(X, "corpus", lambda spark, sf, name: read.append(name) or corpus(spark, sf, name))
    QUERIES[f"q_experiment_{name}"](spark, sf)
    assert asked and set(asked) == {50_000}
    if name == "indexes":
        assert set(read) == {"events", "en", "all", "pages"}


def test_phrases_are_drawn_by_hash(spark):
    docs = spark.createDataFrame([(1, "a b c d  e f\ng h"), (2, "a b c"), (3, None), (4, "x y")], "doc_id long, text string")
    every = [r.pattern for r in X.phrases(docs, 100).collect()]
    assert sorted(every) == ["a b c", "b c d", "c d e", "d e f", "e f g", "f g h"] and every != sorted(every)
    assert [r.pattern for r in X.phrases(docs, 3).collect()] == every[:3]


def test_contamination_counts_whole_items(spark, tmp_path):
    item = "the opening of forty characters is shared, the rest is not shared"
    spark.createDataFrame([(1, item), (2, "w" * 45 + " tail")], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    texts = [item[:42] + " and goes on", f"x {item} y {item}", "changed" + item[7:]]
    spark.createDataFrame([(k, t, "en") for k, t in enumerate(texts)], "doc_id long, text string, lang string").write.parquet(f"{tmp_path}/documents.parquet")
    assert {(r.item_id, r.n) for r in QUERIES["q_contamination_items"](spark, str(tmp_path)).collect()} == {(1, 2), (2, 0)}


def test_summaries_tell_what_the_comparison_is_about(spark, sf, monkeypatch):
    monkeypatch.setattr(X, "BATCH", 300)
    rows = {r["index"]: r for r in X.compare(spark, sf, ["en"], specs={k: X.INDEXES[k] for k in ("zs joined", "pu joined", "pu per_symbol", "ef_trimmed joined", "ef_trimmed joined two_select", "ef_library joined", "wt_huffman", "wt_rrr")}).collect()}
    assert len({r.occurrences for r in rows.values()}) == 1 and len({r.n for r in rows.values()}) == 1
    for r in rows.values():
        assert r.over_h0 == pytest.approx(r.bits_per_symbol - r.h0) and r.stored_per_symbol >= r.bits_per_symbol and r.times_faster > 0
    assert rows["wt_huffman"].times_faster == 1 and rows["wt_rrr"].bits_per_symbol < rows["wt_huffman"].bits_per_symbol
    # the order of sizes and steps that is published for texts
    assert rows["pu joined"].bits_per_symbol < rows["ef_trimmed joined"].bits_per_symbol <= rows["ef_library joined"].bits_per_symbol
    assert rows["ef_trimmed joined"].selects < rows["ef_trimmed joined two_select"].selects
    assert rows["ef_trimmed joined"].compared < rows["ef_library joined"].compared
    assert 0 < rows["zs joined"].pct_filled < 100 and rows["pu joined"].pct_filled == pytest.approx(rows["pu joined"].pct_filled)
    assert rows["wt_huffman"].over_h0 < 1 < rows["ef_trimmed joined"].over_h0


def test_costs_tell_one_shuffle_of_the_text(spark, sf):
    for r in X.costs(spark, sf, "conv").collect():
        assert r.shuffle_records == r.documents and r.shuffles <= 2 and 0 < r.shuffle_bytes < 2 * r.text_bytes + 100_000


def test_indexes_share_the_rounds_of_a_batch():
    """Another index of the same transform answers the first one's requests; one that errs searches by itself."""
    import numpy as np

    from symrank.kernels.bits import Work
    from symrank.kernels.shard import Asked, ShardIndex

    s, alphabet = X.transformed(["abracadabra", "banana", "", "cab"], "char")
    batch, asked = ["a", "ab", "an", "zz", "", "bra"], Asked()
    for name in ("zs", "pu", "wt_huffman", "sorted"):
        ix = ShardIndex.of_transform(s, alphabet, name)
        one, shared = Work(), Work()
        assert np.array_equal(ix.count(batch, one), ix.count(batch, shared, asked=asked))
        assert {k: v for k, v in one.items() if k != "cpu_ns"} == {k: v for k, v in shared.items() if k != "cpu_ns"}
    wrong = ShardIndex.of_transform(s, alphabet, "zs")
    wrong.before = lambda c, i, work: np.zeros(len(c), np.int64)
    assert not np.array_equal(wrong.count(batch, asked=asked), asked.counts)


def test_a_shard_of_the_scale_out_fits_a_task(spark, sf, monkeypatch):
    monkeypatch.setattr(X, "BATCH", 20)
    monkeypatch.setattr(X, "SCALED_BYTES", 10_000)
    rows = X.scale_out(spark, sf, (1, 2)).collect()
    assert rows[0].shards > 1 and rows[1].shards == 2 * rows[0].shards and rows[0].occurrences == rows[1].occurrences


@pytest.mark.parametrize("name", ["stored_sizes", "costs"])
def test_texts_are_built_once(spark, sf, monkeypatch, name):
    if name == "stored_sizes":
        plan = QUERIES["q_stored_sizes"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
        assert plan.count("MapInArrow") == 1
    else:
        ran, real = [], X.exchanges
        monkeypatch.setattr(X, "exchanges", lambda df: ran.append(df) or real(df))
        monkeypatch.setattr("pyspark.sql.classic.dataframe.DataFrame.first", lambda self: ran.append("again") if any(self is r for r in ran) else self.head())
        assert all(r.index_bytes > 0 for r in X.costs(spark, sf, "conv").collect()) and "again" not in ran
