"""The pipeline against its stages by brute force, and the registered queries."""

import pytest

from symrank.llm import queries as Q
from symrank.llm.common import table

from ..conftest import rows_of, shown
from .test_text_operators import brute_components, brute_exact, brute_matches, brute_print

pytest.importorskip("symrank._tokenizer_assets")


def test_pipeline(spark, sf):
    import corpus_pipeline

    docs = table(spark, sf, "documents")
    rows = docs.collect()
    speaks = {r.doc_id: r.lang_pred != "und" and r.score >= corpus_pipeline.LEAST_SCORE for r in Q.op1_language_id(spark, sf).collect()}
    rows = [r for r in rows if speaks[r.doc_id]]
    keep = {max(ids) for ids in brute_exact(rows).values()}
    rows = [r for r in rows if r.doc_id in keep]
    first = brute_components({r.doc_id: brute_print(r.text) for r in rows})
    rows = [r for r in rows if first[r.doc_id] == r.doc_id]
    items = [(r.item_id, r.text) for r in table(spark, sf, "benchmark").collect()]
    held = {d for d, _ in brute_matches([(r.doc_id, r.text) for r in rows if any(i[1][:30] in r.text for i in items)], items)}
    expected = {r.doc_id for r in rows} - held
    found = corpus_pipeline.run(spark, sf)
    assert {r.doc_id for r in found.collect()} == expected and held
    tokens = {r.doc_id: r for r in Q.op5_bpe(spark, sf).collect()}
    assert all(tokens[r.doc_id] == r for r in found.collect())


def test_stages_return_documents(spark, sf):
    import corpus_pipeline

    docs = table(spark, sf, "documents").limit(60)
    for _, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == docs.columns and 0 < out.count() <= 60


def test_stages_decide_row_by_row(spark, sf):
    import corpus_pipeline as P

    docs = table(spark, sf, "documents").select("doc_id", "text", "lang")
    one = docs.where("length(text) > 400").orderBy("doc_id").first()
    item = table(spark, sf, "benchmark").orderBy("item_id").first().text
    frame = lambda rows: spark.createDataFrame(rows, "doc_id long, text string")
    rows = lambda df: sorted(((r.doc_id, r.text) for r in df.collect()), key=str)
    twice = frame([(1, one.text), (1, one.text), (None, one.text)])
    assert rows(P.exact(spark, twice, sf)) == [(1, one.text)] == rows(P.near(spark, twice, sf))
    mixed = frame([(None, item), (None, "clean"), (None, "also clean"), (2, item), (2, "other")])
    assert rows(P.clean(spark, mixed, sf)) == sorted([(None, "clean"), (None, "also clean"), (2, "other")], key=str)
    more = docs.where("doc_id < 60").unionByName(spark.createDataFrame([(None, one.text, one.lang), (None, "12 34", one.lang)], docs.schema))
    assert [r.text for r in P.language_id(spark, more, sf).where("doc_id is null").collect()] == [one.text]


@pytest.mark.parametrize("name", sorted(Q.ORACLE_SQL))
def test_query(spark, sf, name):
    import duckdb

    con = duckdb.connect()
    for t in ("documents", "pages", "benchmark"):
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    cols, rows = rows_of(Q.QUERIES[name](spark, sf))
    r = con.execute(Q.ORACLE_SQL[name])
    names = [d[0] for d in r.description]
    assert sorted(names) == cols
    assert sorted(shown(tuple(x[names.index(c)] for c in cols)) for x in r.fetchall()) == rows


def edge_rows():
    long = "the quick brown fox jumps over the lazy dog and runs away from the old house at night " * 800
    some = "it was a long way to the village and nobody in the house had heard of the old man who lived there"
    return [(1, None), (2, ""), (3, " \n "), (None, some), (4, some), (4, some), (5, some + " indeed"), (6, long), (7, long + "x"), (None, None), (8, "12 34"), (9, some.upper())]


@pytest.mark.parametrize("written", [False, True])
def test_stages_on_edges(spark, sf, tmp_path, written):
    import corpus_pipeline as P
    from pyspark.sql import functions as F

    docs = spark.createDataFrame([(i, t, "en", "src", 0) for i, t in edge_rows()], "doc_id long, text string, lang string, source string, n_chars long")
    docs = docs.withColumns({n: F.lit("clash") for n in ("row_id", "keep_id", "kept", "id", "gone_id", "component_id", "item", "score", "key", "_metadata2")})
    if written:
        docs.write.parquet(str(tmp_path / "docs"))
        docs = spark.read.parquet(str(tmp_path / "docs"))
    rows = lambda df: sorted(((r.doc_id, r.text) for r in df.collect()), key=str)
    every = rows(docs)
    some = edge_rows()[3][1]
    got = {name: stage(spark, docs, sf) for name, stage in P.STAGES}
    assert all(df.columns == docs.columns for name, df in got.items() if name != "bpe")
    letters = [r for r in every if any(c.isalpha() for c in r[1] or "")]
    # a few documents of one language only: what has letters is of it
    assert rows(got["language_id"]) == letters
    # null, empty and blank texts: null is empty; blanks are a text of their own; upper case is equal
    assert rows(got["exact_dedup"]) == sorted([(2, ""), (3, " \n "), (9, some.upper()), (5, some + " indeed"), *[r for r in every if r[0] in (6, 7, 8)]], key=str)
    prints = {t: brute_print(t) for _, t in every}
    comp = brute_components(dict(enumerate(prints[t] for _, t in every)))
    groups = {}
    for k, row in enumerate(every):
        groups.setdefault(comp[k], []).append(row)
    least = sorted([min(g, key=lambda r: (r[0] is None, r[0] or 0))[0] for g in groups.values()], key=str)
    assert sorted([r[0] for r in rows(got["simhash_near_dedup"])], key=str) == least
    assert rows(got["benchmark_decontamination"]) == every
    assert got["bpe"].count() == len(every) and {r.n_tokens for r in got["bpe"].where("doc_id in (1, 2, 3)").collect()} == {0}


def test_stages_on_empty_tables(spark, sf, tmp_path):
    import corpus_pipeline as P

    docs = table(spark, sf, "documents").limit(0)
    assert all(stage(spark, docs, sf).count() == 0 for _, stage in P.STAGES)
    table(spark, sf, "benchmark").limit(0).write.parquet(str(tmp_path / "benchmark.parquet"))
    some = table(spark, sf, "documents").where("doc_id < 20")
    assert P.clean(spark, some, str(tmp_path)).count() == some.count()


def test_a_repeated_item_is_found_in_every_row(spark, sf):
    import corpus_pipeline as P

    item = table(spark, sf, "benchmark").orderBy("item_id").first().text
    docs = spark.createDataFrame([(1, item), (1, item), (None, item), (2, "clean")], "doc_id long, text string")
    assert [r.doc_id for r in P.clean(spark, docs, sf).collect()] == [2]


@pytest.mark.parametrize("name", ["op3_licenses", "op4_token_counts", "op6_decontaminate", "op8_suffix_dedup", "op9_html", "op10_simhash"])
def test_registered_queries_equal_brute_force(spark, sf, name):
    from symrank.llm import licenses, viterbi

    from .test_text_operators import brute_phrases, brute_repeats, brute_windows

    docs = [(r.doc_id, r.text) for r in table(spark, sf, "documents").collect()]
    rows = Q.QUERIES[name](spark, sf).collect()
    if name == "op3_licenses":
        scanner = licenses.Scanner()
        assert len(rows) == len(docs)
        texts = dict(docs)
        for r in rows:
            assert (r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) == brute_phrases(texts[r.doc_id])
            assert r.labels == scanner.scan(texts[r.doc_id])["labels"] and set(r.base_labels.split(",")) <= set(r.labels.split(","))
    elif name == "op4_token_counts":
        from tokenizers import Tokenizer, models, pre_tokenizers

        lib = Tokenizer(models.Unigram(viterbi.vocabulary_of(Q.vocabulary(Q.PIECES)), 0, True))
        lib.pre_tokenizer = pre_tokenizers.Metaspace(replacement="▁", prepend_scheme="always", split=True)
        assert {r.doc_id: r.n_tokens for r in rows} == {i: len(e.ids) for (i, _), e in zip(docs, lib.encode_batch([t or "" for _, t in docs], add_special_tokens=False))}
    elif name == "op6_decontaminate":
        items = [(r.item_id, r.text) for r in table(spark, sf, "benchmark").collect()]
        expected = brute_windows(docs, items)
        assert {(r.doc_id, r.item_id): (round(r.similarity, 9), r.n_windows) for r in rows} == {k: (round(max(w.values()), 9), len(w)) for k, w in expected.items()}
        assert all(expected[r.doc_id, r.item_id][r.first_word] == pytest.approx(r.similarity) for r in rows)
    elif name == "op8_suffix_dedup":
        assert {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in rows} == brute_repeats(docs)
    elif name == "op9_html":
        pages = {r.page_id: r for r in table(spark, sf, "pages").collect()}
        assert {r.page_id for r in rows} == set(pages) and all(r.n_chars == len(r.text) and r.url == pages[r.page_id].url for r in rows)
    else:
        first = brute_components({i: brute_print(t) for i, t in docs})
        assert {r.doc_id: (r.fingerprint, r.component_id) for r in rows} == {i: (f"{brute_print(t):016x}", first[i]) for i, t in docs}
