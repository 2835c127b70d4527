"""The registered queries of the text operators: thin, with production parameters, on whole tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, decontaminate, exact_dedup, html_text, language, licenses, simhash, suffix_dedup, viterbi, warc
from .common import table

#: Names of the fixed public vocabulary files.
WORD_BPE, PIECES = "word_bpe_49k.json", "piece_bpe_32k.model"


def vocabulary(name: str) -> str:
    from symrank import _tokenizer_assets

    return _tokenizer_assets.path(name)


def held_out(id_col: str = "doc_id") -> "F.Column":
    return F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")) % 5 == 0


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text", "lang")
    model = language.train(spark, docs.where(~held_out()), language.pieces_of(vocabulary(PIECES)))
    return language.identify(spark, docs, model).withColumn("held_out", held_out())


def op2_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    index = warc.write_archives(spark, table(spark, sf_dir, "pages"), warc.archive_folder(spark))
    return warc.read_records(spark, index).drop("url", "payload")


def op3_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan_licenses(table(spark, sf_dir, "documents", "doc_id", "text")).drop("spans")


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return viterbi.count_tokens(spark, table(spark, sf_dir, "documents", "doc_id", "text"), viterbi.vocabulary_of(vocabulary(PIECES)))


def op5_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode_documents(spark, table(spark, sf_dir, "documents", "doc_id", "text"), bpe.read_spec(vocabulary(WORD_BPE)))


def op6_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.benchmark_matches(spark, table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "benchmark")).drop("bits")


def op7_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_duplicates(spark, table(spark, sf_dir, "documents", "doc_id", "text"))


def op8_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.remove_repeats(spark, table(spark, sf_dir, "documents", "doc_id", "text"))


def op9_html(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.extract(spark, table(spark, sf_dir, "pages"))


def op10_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(spark, table(spark, sf_dir, "documents", "doc_id", "text"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_language_id, op2_warc, op3_licenses, op4_token_counts, op5_bpe, op6_decontaminate, op7_exact_dedup, op8_suffix_dedup, op9_html, op10_simhash, pipeline)}

_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_WORDS = r"regexp_extract_all(lower(coalesce(text, '')), '[\p{L}\p{N}]+')"
ORACLE_SQL = {
    "op6_decontaminate": f"""
        with d as (select doc_id, {_WORDS} as w from documents),
        j as (select item_id, iw, least(5, len(iw)) as k, len(iw) - least(5, len(iw)) + 1 as m from (select item_id, {_WORDS} as iw from benchmark) where len(iw) > 0),
        ig as (select item_id, k, m, g, count(*) as ci from (select item_id, k, m, unnest(list_transform(range(1, m + 1), lambda p: array_to_string(iw[p:p + k - 1], ' '))) as g from j) group by all),
        dg as (select doc_id, k, n, unnest(range(0, n)) as p, unnest(list_transform(range(1, n + 1), lambda p: array_to_string(w[p:p + k - 1], ' '))) as g from (select doc_id, w, k, len(w) - k + 1 as n from d, (select distinct k from j)) where n > 0),
        hit as (select doc_id, item_id, m, n, p, g, ci from dg join ig using (k, g)),
        pair as (select doc_id, item_id, m, n from hit group by all having count(*) >= 0.8 * m - 1e-9),
        win as (select *, unnest(range(0, greatest(1, n - m + 1))) as s from pair),
        met as (select doc_id, item_id, win.m, win.n, s, g, least(count(*), max(ci)) as x from win join hit using (doc_id, item_id) where p >= s and p < s + win.m group by all),
        sim as (select doc_id, item_id, s, sum(x) / (least(m, n) + m - sum(x)) as similarity from met group by doc_id, item_id, s, m, n)
        select doc_id, item_id, max(similarity) as similarity, arg_max(s, (similarity, -s))::bigint as first_word, count(*) as n_windows from sim where similarity >= 0.8 - 1e-12 group by doc_id, item_id
    """,
    "op8_suffix_dedup": """
        with t as (select doc_id, hex(encode(coalesce(text, ''))) as hx from documents),
        g as (select doc_id, s, substr(hx, 2 * s + 1, 100) as g from (select doc_id, hx, unnest(range(0, length(hx) // 2 - 49)) as s from t)),
        f as (select g, min(doc_id) as first_id from g group by g),
        late as (select doc_id, s, coalesce(s > lag(s) over (partition by doc_id order by s) + 50, true) as new from g join f using (g) where doc_id > first_id),
        isl as (select doc_id, min(s) as a, max(s) + 50 as b from (select doc_id, s, sum(new::int) over (partition by doc_id order by s) as k from late) group by doc_id, k),
        cut as (select doc_id, a, b, coalesce(lag(b) over (partition by doc_id order by a), 0) as pb from isl),
        kept as (select doc_id, sum(b - a)::bigint as n_removed, count(*) as n_spans, string_agg(substr(hx, 2 * pb + 1, 2 * (a - pb)), '' order by a) || max(substr(hx, 2 * last + 1)) as k
            from cut join t using (doc_id) join (select doc_id, max(b) as last from isl group by doc_id) using (doc_id) group by doc_id)
        select doc_id, (length(hx) // 2)::bigint as n_bytes, coalesce(n_removed, 0)::bigint as n_removed, coalesce(n_spans, 0)::bigint as n_spans, sha256(unhex(coalesce(k, hx))) as kept_sha256
        from t left join kept using (doc_id)
    """,
    "op2_warc": """
        with p as (select page_id, encode(coalesce(html, '')) as raw, sha256(coalesce(html, '')) as payload_digest from pages),
        f as (select payload_digest, min(page_id) as first_id from p where octet_length(raw) >= 100 group by 1)
        select page_id, octet_length(raw)::bigint as payload_bytes, p.payload_digest,
            case when page_id <> first_id then 'revisit' else 'response' end as record_type,
            case when page_id <> first_id then first_id end as refers_to
        from p left join f on p.payload_digest = f.payload_digest and octet_length(raw) >= 100
    """,
    "op7_exact_dedup": f"""
        with d as (select doc_id, sha256({_LOWER}) as text_sha256 from documents),
        g as (select text_sha256, max(doc_id) as keep_id, count(*) as group_size from d group by 1)
        select doc_id, keep_id, group_size, doc_id = keep_id as kept, text_sha256 from d join g using (text_sha256)
    """,
}
