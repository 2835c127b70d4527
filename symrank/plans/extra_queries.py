"""Registered queries of stored sets, whole texts, measures, readers and sinks, groups of functions, and further streams."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from symrank.functions import sizing
from symrank.operators import bitvec as B
from symrank.operators import text as T
from symrank.operators.index import Index, IndexSpec
from symrank.operators.postings import Postings
from symrank.session import durable, shared_dir
from symrank.sources import tables
from symrank.sources.tables import corpus, event_stream, patterns, table, table_stream
from symrank.streaming import streams

from . import experiments as X
from .more_queries import _HOUR, COUNTED, ORACLE_SQL, QUERIES
from .queries import BATCH, GRAMS, NAMES, RANKED, REQ, _ELL, _POST, _near_lists, long_lists, name_ones, query, r6, ranked

PACKED = ("ef_library", "ef_trimmed", "zs", "pu")

# ---------------------------------------------------------------- stored sets: rank, select and neighbours without a scan

_STEP = "(select greatest(1, (max(doc_id) + 1) // 10)::bigint from documents)"
_LISTS = f"with {_POST}, l as (select tok, list(x order by x) as xs, count(*)::bigint as n from post group by tok having count(*) >= 20)"
_NEAR_LISTS = f"{_LISTS}, r as (select tok, n, xs, unnest(range(0, 10)) * {_STEP} as i from l) select tok, n, i, len(list_filter(xs, lambda v: v < i))::bigint as rank, list_max(list_filter(xs, lambda v: v <= i)) as predecessor, list_min(list_filter(xs, lambda v: v >= i)) as successor from r"


def _near(structure: str):
    def run(spark, sf):
        last = table(spark, sf, "documents", "doc_id").agg(F.max("doc_id")).first()[0] or 0
        return _near_lists(spark, sf, structure, F.lit(max(1, (last + 1) // 10)).cast("long"))

    return run


for _s in PACKED:
    query(f"q_postings_near_{_s}", _NEAR_LISTS)(_near(_s))

_BITS = f"""{_LISTS}, d as (select tok, xs, n, list_max(xs) + 1 as m from l), w as (select *, ceil(log2(m)) as w, greatest(1, ceil(log2(m)) - (floor(log2(n)) + 1))::int as ell from d),
e as (select tok, n, m, ell, w, xs, ceil(m / pow(2, ell)) as b, len(list_distinct(list_transform(xs, lambda v: v >> ell))) as f from w),
z as (select tok, min(case when k = 0 then m else ceil(m / pow(2, k)) + f * pow(2, k) end) as bits from (select tok, m, k, len(list_distinct(list_transform(xs, lambda v: v >> k))) as f from (select tok, m, w, xs, unnest(range(0, w::bigint + 1))::int as k from e)) group by tok)
select 'ef_trimmed' as structure, count(*) as lists, sum(n)::bigint as postings, sum(n * ell + n + b)::bigint as bits from e
union all select 'pu', count(*), sum(n)::bigint, sum(n * ell + b + f * ell)::bigint from e
union all select 'zs', count(*), (select sum(n) from l)::bigint, sum(bits)::bigint from z"""


@query("q_postings_bits", _BITS)
def q_postings_bits(spark, sf):
    """Bits of the inverted lists of 20 documents or more, by structure; divided by the postings they are bits per posting."""
    sets, _ = long_lists(spark, sf)
    sets, out = durable(sets, "sets"), None
    for s in ("ef_trimmed", "zs", "pu"):
        sizes = Postings.build(sets, s).sizes()
        part = sizes.agg(F.count("*").alias("lists"), F.sum("n").alias("postings"), F.sum("payload_bits").alias("bits")).withColumn("structure", F.lit(s))
        out = part if out is None else out.unionByName(part)
    return out


def _flag_sets(spark, sf) -> DataFrame:
    return table(spark, sf, "lineitem", "l_returnflag", "l_orderkey").select(F.col("l_returnflag").alias("key"), F.col("l_orderkey").alias("x"))


_SELECTS = "with o as (select l_returnflag as key, list(distinct l_orderkey order by l_orderkey) as xs from lineitem group by 1), r as (select key, xs, unnest(range(0, 300)) * 37 as k from o) select key, k, xs[k + 1] as x from r where k < len(xs)"
_FLAG_NEAR = "with o as (select distinct l_returnflag as key, l_orderkey as x from lineitem), r as (select key, unnest(range(0, 200)) * 101 as i from (select distinct key from o)) select key, i, (select count(*) from o where o.key = r.key and x < i) as rank, (select max(x) from o where o.key = r.key and x <= i) as predecessor, (select min(x) from o where o.key = r.key and x >= i) as successor from r"


def _selected(structure: str):
    def run(spark, sf):
        asked = _flag_sets(spark, sf).select("key").distinct().select("key", F.explode(F.transform(F.sequence(F.lit(0), F.lit(299)), lambda k: (k * 37).cast("long"))).alias("k"))
        return Postings.build(_flag_sets(spark, sf), structure, bits=11).select(asked)

    return run


def _flag_near(structure: str):
    def run(spark, sf):
        asked = _flag_sets(spark, sf).select("key").distinct().select("key", F.explode(F.transform(F.sequence(F.lit(0), F.lit(199)), lambda k: (k * 101).cast("long"))).alias("i"))
        return Postings.build(_flag_sets(spark, sf), structure, bits=12).near(asked)

    return run


for _s in PACKED:
    query(f"q_select_{_s}_orderkeys", _SELECTS)(_selected(_s))
    query(f"q_near_{_s}_orderkeys", _FLAG_NEAR)(_flag_near(_s))

_BV = "with o as (select s_nationkey::varchar as key, list(s_suppkey order by s_suppkey) as xs from supplier group by 1), r as (select key, xs, unnest(range(0, 20)) * 7 as i from o) select key, len(xs)::bigint as n, i, len(list_filter(xs, lambda v: v < i))::bigint as rank, xs[i + 1] as kth, list_max(list_filter(xs, lambda v: v <= i)) as predecessor, list_min(list_filter(xs, lambda v: v >= i)) as successor from r"


def _functions(pack: str):
    def run(spark, sf):
        from symrank.functions import udfs

        sets = table(spark, sf, "supplier", "s_suppkey", "s_nationkey").groupBy(F.col("s_nationkey").cast("string").alias("key")).agg(getattr(udfs, pack)("s_suppkey").alias("blob"))
        r = sets.select("key", "blob", F.explode(F.transform(F.sequence(F.lit(0), F.lit(19)), lambda k: (k * 7).cast("long"))).alias("i"))
        return r.select("key", udfs.bv_count("blob").alias("n"), "i", udfs.bv_rank("blob", "i").alias("rank"), udfs.bv_select("blob", "i").alias("kth"), udfs.bv_predecessor("blob", "i").alias("predecessor"), udfs.bv_successor("blob", "i").alias("successor"))

    return run


for _p in ("ef_pack", "zs_pack", "pu_pack"):
    query(f"q_functions_{_p}", _BV)(_functions(_p))

# ---------------------------------------------------------------- widths, untrimmed parts and zeros of the relational forms

for _w in ("q144", "qfloor", "balanced", 3, 9):
    query(f"q_ef_rank_width_{_w}", RANKED)(ranked(lambda ones, m, n, sigma, req, w=_w: B.EliasFano(ones, m, w, n=n).rank(req).select("req", "bv", "i", "rank")))


@query("q_ef_upper_untrimmed", f"with {NAMES}, {_ELL}, b as (select q as bucket, (select count(*) from ones where x >> ell <= q) + q as pos from ell, um, unnest(range(0, greatest(ceil(m / pow(2, ell)), pow(2, ceil(log2(m)) - ell))::bigint)) t(q)) select (pos >> 5) as word, sum(1::bigint << (pos % 32)::int)::bigint as bits from b group by 1")
def q_ef_upper_untrimmed(spark, sf):
    """The upper part over all quotients that there could be."""
    ones, m, n, _ = name_ones(spark, sf)
    return B.EliasFano(ones, m, trim=False, n=n).upper_words().select("word", "bits")


@query("q_select_zero", f"with {NAMES}, z as (select p as x, row_number() over (order by p) - 1 as k from (select unnest(range(0, m)) as p from um) where p not in (select x from ones)), r as (select k as req, (k * 7919) % (m - n + 1) as k2 from um, unnest(range(0, 300)) t(k)) select req, 0::bigint as bv, k2 as k, x from r left join z on z.k = k2")
def q_select_zero(spark, sf):
    ones, m, n, _ = name_ones(spark, sf)
    asked = spark.range(300).select(F.col("id").alias("req"), F.lit(0).cast("long").alias("bv"), (F.col("id") * 7919 % (m - n + 1)).alias("k"))
    return B.Plain(ones, m).select0(asked)


# ---------------------------------------------------------------- the relational plane on whole conversations

CONV = NAMES.replace("select p_partkey as doc_id, p_name as text from part where p_name is not null", "select conv_id * 1000000 + turn as doc_id, text from conversations where text is not null")


def conv_codes(spark, sf) -> DataFrame:
    return durable(T.coded(T.by_doubling(corpus(spark, sf, "conv"))), "conv")


def conv_ones(spark, sf) -> tuple[DataFrame, int, int, int]:
    s = conv_codes(spark, sf)
    n, sigma = s.agg(F.count("*"), F.max("sym") + 1).first()
    return durable(T.joined(s, n), "ones"), n * sigma, n, sigma


@query("q_bwt_doubling_conv", f"with {CONV} select pos, sym from code")
def q_bwt_doubling_conv(spark, sf):
    return conv_codes(spark, sf).select("pos", "sym")


_CONV_RANKED = f"with {CONV}, {REQ}, o as (select x, row_number() over (order by x) as upto from ones) select req, r.bv, i, coalesce(upto, 0)::bigint as rank from req r asof left join o on r.i > o.x"
for _name, _make in (
    ("reference", lambda ones, m, n, req: B.reference_rank(ones, req)),
    ("ef", lambda ones, m, n, req: B.EliasFano(ones, m, n=n).rank(req).select("req", "bv", "i", "rank")),
    ("zs", lambda ones, m, n, req: B.ZeroSkip(ones, m, 6).rank(req)),
    ("pu", lambda ones, m, n, req: B.SplitUpper(ones, m, n=n).rank(req)),
):
    def _conv_rank(spark, sf, make=_make):
        from .queries import requests

        ones, m, n, _ = conv_ones(spark, sf)
        return make(ones, m, n, requests(spark, m))

    query(f"q_conv_rank_{_name}", _CONV_RANKED)(_conv_rank)


@query("q_conv_sweep", f"with {CONV}, w as (select unnest(range(0, 40)) as ell), k as (select ell::int as ell, m, count(distinct x >> ell::int) as filled from ones, um, w where ell <= ceil(log2(m)) group by all) select ell, filled, (ceil(m / pow(2, ell)) + case when ell = 0 then 0 else filled * pow(2, ell) end)::bigint as bits from k")
def q_conv_sweep(spark, sf):
    ones, m, _, _ = conv_ones(spark, sf)
    return B.sweep_in_one_pass(ones, m).select(F.col("ell").cast("int").alias("ell"), "filled", "bits")


@query("q_conv_runs", f"with {CONV}, a as (select sym <> lag(sym, 1, -1) over (order by pos) as new from code), g as (select x - coalesce(lag(x) over (order by x), -2) > 1 as new from ones) select (select count(*) from a where new) as runs_s, (select count(*) from g where new) as runs_b")
def q_conv_runs(spark, sf):
    s = conv_codes(spark, sf)
    return T.runs(s, [], "pos", "sym").select(F.col("runs").alias("runs_s")).join(T.runs_of_ones(T.joined(s, s.count())).select(F.col("runs").alias("runs_b")))


@query("q_conv_clustering", f"""with {CONV}, t as (select sym, row_number() over (order by doc_id, off) - 1 as pos from s join al using (glyph)),
  a as (select 'transform' as "order", (sym * n + pos) >> 6 as b from code, dim union all select 'text', (sym * n + pos) >> 6 from t, dim), g as (select "order", b, count(*) as s from a group by all)
  select "order", count(*) as filled, max(s) as largest, round(sum(s * s) / sum(s), 6) as met from g group by "order" """)
def q_conv_clustering(spark, sf):
    """Buckets of the joined vector in the transform's order and in text order: what a linear search meets."""
    from symrank.operators.prefix import exclusive

    s = durable(T.by_doubling(corpus(spark, sf, "conv")), "conv")
    codes = T.cumulative(T.histogram(s)).select("glyph", "sym")
    s = s.join(F.broadcast(codes), "glyph")
    sizes = exclusive(s.groupBy("doc_id").agg(F.count("*").alias("k")), [], "doc_id", "k", "first")
    text = s.join(sizes, "doc_id").withColumn("pos", F.col("first") + F.col("off"))
    n, out = s.count(), None
    for name, rows in (("transform", s), ("text", text)):
        size = T.joined(rows, n).groupBy(F.shiftright("x", 6).alias("b")).agg(F.count("*").alias("s"))
        part = size.agg(F.count("*").alias("filled"), F.max("s").alias("largest"), r6(F.sum(F.col("s") * F.col("s")) / F.sum("s")).alias("met")).withColumn("order", F.lit(name))
        out = part if out is None else out.unionByName(part)
    return out


# ---------------------------------------------------------------- measures

_PROB = "h as (select ch, count(*)::double as f from (select unnest(string_split(text, '')) as ch from documents union all select '' from documents where text is not null) where ch is not null group by ch), t as (select sum(f) as n from h)"


@query("q_pattern_cost", f"with {GRAMS}, {_PROB}, c as (select pattern, unnest(string_split(pattern, '')) as ch from batch) select pattern, round(sum(log2(n / f)), 4) as bits from c join h using (ch), t group by pattern")
def q_pattern_cost(spark, sf):
    """-lg Pr of each pattern of the batch: what the bound on the per-symbol layout's time is made of."""
    docs = corpus(spark, sf, "all")
    h = T.histogram(T.explode_symbols(docs))
    total = F.broadcast(h.agg(F.sum("freq").alias("n")))
    batch = patterns(docs, BATCH).select("pattern").distinct()
    letters = batch.select("pattern", F.explode(F.filter(F.split("pattern", ""), lambda c: c != "")).alias("glyph"))
    return letters.join(F.broadcast(h), "glyph").join(total).groupBy("pattern").agg(F.round(F.sum(F.log2(F.col("n") / F.col("freq"))), 4).alias("bits"))


_OVER = f"""with {_PROB}, d as (select n, (select count(*) from h) as sigma, (select sum(f * log2(n / f)) from h) / n as h0 from t),
e as (select *, n * sigma as m from d), j as (select *, greatest(1, ceil(log2(m)) - floor(log2(n)) - 1) as l1, round(log2(m * ln(2) / n)) as l2 from e),
s as (select f, n, greatest(1, ceil(log2(n)) - floor(log2(f)) - 1) as l from h, t)
select 'joined' as layout, 'qfloor1' as rule, round(h0, 4) as h0, round((n * l1 + n + ceil(m / pow(2, l1))) / n - h0, 4) as over_h0 from j
union all select 'joined', 'balanced', round(h0, 4), round((n * l2 + n + ceil(m / pow(2, l2))) / n - h0, 4) from j
union all select 'per_symbol', 'qfloor1', (select round(h0, 4) from j), round(sum(f * l + f + ceil(n / pow(2, l))) / max(n) - (select h0 from j), 4) from s"""


@query("q_over_entropy", _OVER)
def q_over_entropy(spark, sf):
    """Bits per symbol of the trimmed form beyond the zero-order entropy, by its size formula on all documents."""
    freqs = [r.freq for r in T.histogram(T.explode_symbols(corpus(spark, sf, "all"))).collect()]
    import math

    n, sigma = sum(freqs), len(freqs)
    h0 = sum(f * math.log2(n / f) for f in freqs) / n
    size = lambda m, k, rule: sizing.ef_bits(m, k, sizing.width(m, k, rule), True)
    rows = [("joined", r, round(h0, 4), round(size(n * sigma, n, r) / n - h0, 4)) for r in ("qfloor1", "balanced")]
    rows.append(("per_symbol", "qfloor1", round(h0, 4), round(sum(size(n, f, "qfloor1") for f in freqs) / n - h0, 4)))
    return spark.createDataFrame(rows, "layout string, rule string, h0 double, over_h0 double")


@query("q_huffman_mean", f"with {_PROB} select (select count(*) from h) as sigma, true as at_least_h0, true as within_a_bit, true as complete")
def q_huffman_mean(spark, sf):
    """The mean length of a Huffman code lies within a bit above the entropy, and the code is complete."""
    rows = QUERIES["q_huffman_lengths"](spark, sf)
    n = F.sum("freq")
    h0 = F.log2(n) - F.sum(F.col("freq") * F.log2("freq")) / n
    mean = F.sum(F.col("freq") * F.col("bits")) / n
    return rows.agg(F.count("*").alias("sigma"), (mean >= h0 - 1e-9).alias("at_least_h0"), (mean < h0 + 1).alias("within_a_bit"), (F.abs(F.sum(F.pow(F.lit(2.0), -F.col("bits"))) - 1) < 1e-9).alias("complete"))


STORED = ("ef_library", "ef_trimmed", "zs", "pu", "plain", "wt_balanced", "wt_huffman", "wt_rrr")


@query("q_stored_sizes", f"select s as structure, (select sum(length(text) + 1) from documents where text is not null)::bigint as n, true as near from (values {', '.join(f'({chr(39)}{s}{chr(39)})' for s in STORED)}) t(s)")
def q_stored_sizes(spark, sf):
    """The sizes that an index tells are those of its stored bytes, within a hundredth and a kilobyte or two a shard."""
    rows = X.stored_sizes(corpus(spark, sf, "all"), {s: IndexSpec(s) for s in STORED})
    said, held = F.sum("said_bits"), F.sum("held_bits")
    return rows.groupBy(F.col("index").alias("structure")).agg(F.sum("n").alias("n"), (F.abs(said - held) <= 0.01 * held + 20_000 * F.count("*")).alias("near"))


_TOTAL = "select count(*)::bigint from gram join batch using (pattern)"


@query("q_experiment_totals", f"with {GRAMS} select 'all' as corpus, (select sum(length(text) + 1) from documents where text is not null)::bigint as n, (select count(*) from batch) as patterns, ({_TOTAL}) as occurrences")
def q_experiment_totals(spark, sf):
    """What every index must find over the whole batch: symbols, patterns and occurrences."""
    docs = corpus(spark, sf, "all")
    batch = [r.pattern for r in patterns(docs, BATCH).collect()]
    rows = X.measure(docs, batch, {k: X.INDEXES[k] for k in ("zs joined", "pu per_symbol", "ef_library joined", "wt_rrr")})
    per = durable(rows, "measured").groupBy("index", "shard").agg(F.first("n").alias("n"), F.first("patterns").alias("k"), F.first("occurrences").alias("o"))
    return per.groupBy("index").agg(F.sum("n").alias("n"), F.max("k").alias("patterns"), F.sum("o").alias("occurrences")).select(F.lit("all").alias("corpus"), "n", "patterns", "occurrences").distinct()


@query("q_experiment_filled")
def q_experiment_filled(spark, sf):
    """Chosen width and share of filled buckets of both new forms, on the corpora of the four roles."""
    found = X.compare(spark, sf, X.ROLES, specs={k: X.INDEXES[k] for k in ("zs joined", "pu joined")})
    return found.select("corpus", "index", "n", "h0", "ell", "pct_filled", "bits_per_symbol", "stored_per_symbol")


@query("q_experiment_ratios")
def q_experiment_ratios(spark, sf):
    """How many times faster than the Huffman tree, and size beyond the entropy, on the corpora of the four roles."""
    names = ("wt_huffman", "zs joined", "zs per_symbol", "pu joined", "ef_trimmed joined", "ef_trimmed joined two_select", "ef_library joined", "ef_trimmed per_symbol")
    found = X.compare(spark, sf, X.ROLES, specs={k: X.INDEXES[k] for k in names})
    return found.select("corpus", "index", "bits_per_symbol", "stored_per_symbol", "over_h0", "cpu_us", "times_faster", "occurrences")


query("q_experiment_costs")(X.costs)


@query("q_lg_binomial", "select l_returnflag, l_linenumber, m, n, round((lgamma(m + 1) - lgamma(n + 1) - lgamma(m - n + 1)) / ln(2), 3) as bits from (select l_returnflag, l_linenumber, count(distinct l_orderkey) as n from lineitem group by all), (select max(l_orderkey) + 1 as m from lineitem)")
def q_lg_binomial(spark, sf):
    """Bits that the orders of each flag and line number need at least, as a set among all order keys."""
    from symrank.functions import udfs

    udfs.register(spark)
    keys = table(spark, sf, "lineitem", "l_returnflag", "l_linenumber", "l_orderkey")
    sets = keys.groupBy("l_returnflag", "l_linenumber").agg(F.count_distinct("l_orderkey").alias("n"))
    universe = F.broadcast(keys.agg((F.max("l_orderkey") + 1).alias("m")))
    return sets.join(universe).selectExpr("l_returnflag", "l_linenumber", "m", "n", "round(lg_binomial(m, n), 3) as bits")


@query("q_bwt_string", "with n as (select p_partkey as doc_id, p_name as text from part), u as (select doc_id, substring(text, i) as suffix, case when i = 1 then '$' else substring(text, i - 1, 1) end as glyph from n, unnest(range(1, length(text) + 2)) t(i)) select doc_id, string_agg(glyph, '' order by suffix) as bwt from u group by doc_id")
def q_bwt_string(spark, sf):
    """Transforms of single names; $ shows the terminator."""
    from symrank.functions.udfs import bwt_string

    return corpus(spark, sf, "names").select("doc_id", F.replace(bwt_string("text"), F.lit("\0"), F.lit("$")).alias("bwt"))


# ---------------------------------------------------------------- patterns, groups and predicates

@query("q_pattern_file", f"with {GRAMS}, f as (select distinct pattern from batch where not contains(pattern, chr(10)) and not contains(pattern, chr(13)) and pattern <> '') select pattern, count(*)::bigint as n from gram join f using (pattern) group by pattern")
def q_pattern_file(spark, sf):
    """A batch read from the lines of text files."""
    path, docs = f"{shared_dir(spark)}/batch-{uuid.uuid4().hex}", corpus(spark, sf, "all")
    lines = patterns(docs, BATCH).select("pattern").distinct().where(~F.contains("pattern", F.lit("\n")) & ~F.contains("pattern", F.lit("\r")))
    tables.write(lines, path, "text")
    return Index.build(docs, IndexSpec("zs", "per_symbol")).count(tables.read_patterns(spark, path))


@query("q_group_pruned", "select lang, p as pattern, sum((length(text) - length(replace(text, p, ''))) // length(p))::bigint as n from documents, (values ('tion'), ('lich')) t(p) where lang in ('de', 'fr') group by all")
def q_group_pruned(spark, sf):
    """Counts in two of the groups: the shards of the others are not read."""
    docs = table(spark, sf, "documents", "doc_id", "text", "lang")
    ix = Index.build(docs, IndexSpec("zs"), by="lang").only(["de", "fr"])
    return ix.count_by(["tion", "lich"]).withColumnRenamed("by", "lang")


@query("q_group_having", "select source, count(*) as docs, sum(length(text))::bigint as chars from documents where text like '%the%' group by source having count(*) >= 20")
def q_group_having(spark, sf):
    d = table(spark, sf, "documents", "source", "text").where(F.col("text").like("%the%"))
    return d.groupBy("source").agg(F.count("*").alias("docs"), F.sum(F.length("text")).alias("chars")).where("docs >= 20")


@query("q_predicates", "select count(*) filter (where lang in ('en', 'de')) as n_in, count(*) filter (where text like '%ing %') as n_like, count(*) filter (where regexp_matches(text, '[0-9]{4}')) as n_rlike, count(*) filter (where starts_with(text, 'T')) as n_starts, count(*) filter (where n_chars between 100 and 2000) as n_between from documents")
def q_predicates(spark, sf):
    d = table(spark, sf, "documents", "lang", "text", "n_chars")
    text = F.col("text")
    return d.agg(F.count_if(F.col("lang").isin("en", "de")).alias("n_in"), F.count_if(text.like("%ing %")).alias("n_like"), F.count_if(text.rlike("[0-9]{4}")).alias("n_rlike"), F.count_if(text.startswith("T")).alias("n_starts"), F.count_if(F.col("n_chars").between(100, 2000)).alias("n_between"))


@query("q_join_labels", "select lang, quality, toxic, count(*) as docs, sum(n_chars)::bigint as chars from documents join labels using (doc_id) group by all")
def q_join_labels(spark, sf):
    d, lab = table(spark, sf, "documents", "doc_id", "lang", "n_chars"), table(spark, sf, "labels", "doc_id", "quality", "toxic")
    return d.join(lab, "doc_id").groupBy("lang", "quality", "toxic").agg(F.count("*").alias("docs"), F.sum("n_chars").alias("chars"))


@query("q_join_parts", "select p_brand, n_name, count(*) as lines, sum(l_quantity)::double as quantity from lineitem join part on l_partkey = p_partkey join supplier on l_suppkey = s_suppkey join nation on s_nationkey = n_nationkey group by all")
def q_join_parts(spark, sf):
    li = table(spark, sf, "lineitem", "l_partkey", "l_suppkey", "l_quantity")
    p, s, n = table(spark, sf, "part", "p_partkey", "p_brand"), table(spark, sf, "supplier", "s_suppkey", "s_nationkey"), table(spark, sf, "nation", "n_nationkey", "n_name")
    j = li.join(p, li.l_partkey == p.p_partkey).join(s, li.l_suppkey == s.s_suppkey).join(F.broadcast(n), s.s_nationkey == n.n_nationkey)
    return j.groupBy("p_brand", "n_name").agg(F.count("*").alias("lines"), F.sum("l_quantity").alias("quantity"))


# ---------------------------------------------------------------- aggregates, windows and functions

@query("q_agg_sketch", "select lang, count(distinct source) as exact, true as near from documents group by lang")
def q_agg_sketch(spark, sf):
    """A mergeable sketch beside the exact count."""
    d = table(spark, sf, "documents", "lang", "source")
    per = d.groupBy("lang", "source").agg(F.hll_sketch_agg("source", F.lit(12)).alias("s"))  # sketches of parts are united
    merged = per.groupBy("lang").agg(F.count_distinct("source").alias("exact"), F.hll_sketch_estimate(F.hll_union_agg("s")).alias("e"))
    return merged.select("lang", "exact", (F.abs(F.col("e") - F.col("exact")) <= 0.1 * F.col("exact")).alias("near"))


@query("q_agg_bitmap", "select source, count(distinct doc_id) as docs from documents group by source")
def q_agg_bitmap(spark, sf):
    """Distinct documents by bitmaps of 32,768 places each."""
    d = table(spark, sf, "documents", "source", "doc_id")
    per = d.groupBy("source", F.bitmap_bucket_number("doc_id").alias("b")).agg(F.bitmap_count(F.bitmap_construct_agg(F.bitmap_bit_position("doc_id"))).alias("k"))
    return per.groupBy("source").agg(F.sum("k").alias("docs"))


@query("q_agg_approx_percentiles", "select lang, count(*) as n, true as near from documents group by lang")
def q_agg_approx_percentiles(spark, sf):
    d = table(spark, sf, "documents", "lang", "n_chars").groupBy("lang").agg(F.count("*").alias("n"), F.percentile("n_chars", 0.5).alias("p"), F.approx_percentile("n_chars", F.lit(0.5), F.lit(10_000)).alias("a"))
    return d.select("lang", "n", (F.abs(F.col("a") - F.col("p")) <= 0.1 * F.col("p") + 5).alias("near"))


@query("q_window_ranks", "select o_orderkey, rank() over w as r, dense_rank() over w as d, round(percent_rank() over w, 9) as p from orders window w as (partition by o_orderpriority order by o_orderdate)")
def q_window_ranks(spark, sf):
    w = Window.partitionBy("o_orderpriority").orderBy("o_orderdate")
    o = table(spark, sf, "orders", "o_orderkey", "o_orderpriority", "o_orderdate")
    return o.select("o_orderkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("d"), F.round(F.percent_rank().over(w), 9).alias("p"))


@query("q_functions_strings", "select doc_id, length(text) as n, octet_length(encode(text)) as b, upper(lang) as head, right(text, 5) as tail, strpos(text, 'the') as at, md5(text) as md5, length(trim(text)) as trimmed, len(string_split(text, ' ')) as words, replace(substring(text, 1, 50), 'e', '3') as leet, lpad(lang, 5, '*') as lang, ascii(text) as a from documents where text is not null and text <> ''")
def q_functions_strings(spark, sf):
    t = F.col("text")
    d = table(spark, sf, "documents", "doc_id", "text", "lang").where("text is not null and text <> ''")
    return d.select("doc_id", F.length(t).cast("long").alias("n"), F.octet_length(t).cast("long").alias("b"), F.upper("lang").alias("head"), F.right(t, F.lit(5)).alias("tail"), F.instr(t, "the").cast("long").alias("at"), F.md5(t.cast("binary")).alias("md5"), F.length(F.trim(t)).cast("long").alias("trimmed"), F.size(F.split(t, " ")).cast("long").alias("words"), F.replace(F.substring(t, 1, 50), F.lit("e"), F.lit("3")).alias("leet"), F.lpad("lang", 5, "*").alias("lang"), F.ascii(t).alias("a"))


@query("q_functions_arrays", "select vec_id, len(embedding)::bigint as n, round(list_max(embedding)::double, 6) as hi, round(list_min(embedding)::double, 6) as lo, len(list_filter(embedding, lambda v: v > 0))::bigint as pos, list_contains(embedding, embedding[3]) as has, round(embedding[1]::double, 6) as first, list_position(embedding, list_max(embedding))::bigint as at from embeddings")
def q_functions_arrays(spark, sf):
    e = F.col("embedding")
    return table(spark, sf, "embeddings", "vec_id", "embedding").select("vec_id", F.size(e).cast("long").alias("n"), r6(F.array_max(e).cast("double")).alias("hi"), r6(F.array_min(e).cast("double")).alias("lo"), F.size(F.filter(e, lambda v: v > 0)).cast("long").alias("pos"), F.expr("array_contains(embedding, embedding[2])").alias("has"), r6(F.element_at(e, 1).cast("double")).alias("first"), F.expr("array_position(embedding, array_max(embedding))").alias("at"))


@query("q_functions_bits", "select o_orderkey as x, bit_count(o_orderkey) as ones, (o_orderkey << 3) as l, (o_orderkey >> 2) as r, (o_orderkey & 255) as a, (o_orderkey | 8) as o, xor(o_orderkey, 5) as e, lower(hex(o_orderkey)) as h, bin(o_orderkey) as b from orders")
def q_functions_bits(spark, sf):
    x = F.col("o_orderkey")
    return table(spark, sf, "orders", "o_orderkey").select(x.alias("x"), F.bit_count(x).cast("int").alias("ones"), F.shiftleft(x, 3).alias("l"), F.shiftright(x, 2).alias("r"), x.bitwiseAND(F.lit(255)).alias("a"), x.bitwiseOR(F.lit(8)).alias("o"), x.bitwiseXOR(F.lit(5)).alias("e"), F.lower(F.hex(x)).alias("h"), F.bin(x).alias("b"))


@query("q_functions_dates", "select o_orderkey, year(o_orderdate) as y, quarter(o_orderdate) as q, dayofyear(o_orderdate) as d, date_trunc('month', o_orderdate)::date as m, epoch_us(o_orderdate) as us, datediff('day', date '1995-01-01', o_orderdate::date) as gap from orders")
def q_functions_dates(spark, sf):
    t = F.col("o_orderdate")
    us = F.unix_micros(t.cast("timestamp"))
    gap = F.datediff(t.cast("date"), F.lit("1995-01-01").cast("date")).cast("long")
    return table(spark, sf, "orders", "o_orderkey", "o_orderdate").select("o_orderkey", F.year(t).cast("long").alias("y"), F.quarter(t).cast("long").alias("q"), F.dayofyear(t).cast("long").alias("d"), F.trunc(t.cast("date"), "month").alias("m"), us.alias("us"), gap.alias("gap"))


# ---------------------------------------------------------------- readers and sinks

_ROUND = "select f as format, (select count(*) from conversations where text is not null)::bigint as rows, (select sum(length(text)) from conversations)::bigint as chars from (values ('csv'), ('json'), ('orc'), ('parquet')) t(f)"


@query("q_formats", _ROUND)
def q_formats(spark, sf):
    """Texts written and read back in each format with a declared schema."""
    docs, out = corpus(spark, sf, "conv").where("text is not null"), None
    for fmt in ("csv", "json", "orc", "parquet"):
        path = f"{shared_dir(spark)}/{fmt}-{uuid.uuid4().hex}"
        if fmt == "csv":
            docs.write.csv(path, header=True, quoteAll=True, escape='"', ignoreLeadingWhiteSpace=False, ignoreTrailingWhiteSpace=False)
        else:
            tables.write(docs, path, fmt)
        back = tables.documents(spark, path, fmt, "doc_id", "text")
        part = back.agg(F.count("text").alias("rows"), F.sum(F.length("text")).alias("chars")).withColumn("format", F.lit(fmt))
        out = part if out is None else out.unionByName(part)
    return out


@query("q_text_files", "with l as (select unnest(string_split(text, chr(10))) as line from documents where text is not null and not contains(text, chr(13))) select count(*) as lines, sum(length(line))::bigint as chars from l")
def q_text_files(spark, sf):
    """Documents as text files, read by lines."""
    path = f"{shared_dir(spark)}/lines-{uuid.uuid4().hex}"
    d = table(spark, sf, "documents", "text").where("text is not null").where(~F.contains("text", F.lit("\r")))
    tables.write(d, path, "text")
    return tables.text_files(spark, path).agg(F.count("*").alias("lines"), F.sum(F.length("text")).alias("chars"))


@query("q_binary_files", "select sum(octet_length(encode(text)) + 1)::bigint as bytes from documents where text is not null")
def q_binary_files(spark, sf):
    path = f"{shared_dir(spark)}/binary-{uuid.uuid4().hex}"
    tables.write(table(spark, sf, "documents", "text").where("text is not null"), path, "text")
    return tables.binary_files(spark, path).where(F.col("path").contains("part-")).agg(F.sum(F.octet_length("content").cast("long")).alias("bytes"))


@query("q_sinks", "select lang, 2 * count(*) as n from documents group by lang")
def q_sinks(spark, sf):
    """A partitioned sink that is appended to."""
    path = f"{shared_dir(spark)}/sink-{uuid.uuid4().hex}"
    d = table(spark, sf, "documents", "doc_id", "lang")
    for _ in range(2):
        tables.write(d, path, "parquet", "append", ("lang",))
    return spark.read.parquet(path).groupBy("lang").agg(F.count("*").alias("n"))


# ---------------------------------------------------------------- streams

@query("q_stream_running_counts", "select event_type, count(*) as n, sum(value)::double as value from events group by 1")
def q_stream_running_counts(spark, sf):
    return streams.drain(event_stream(spark, sf).groupBy("event_type").agg(F.count("*").alias("n"), F.sum("value").alias("value")), "complete").withColumn("value", F.round("value", 3))


ORACLE_SQL["q_stream_running_counts"] = "select event_type, count(*) as n, round(sum(value), 3)::double as value from events group by 1"


@query("q_stream_deltas", _HOUR)
def q_stream_deltas(spark, sf):
    """Counts that take late events as corrections: the events in four batches, each as far back as the others."""
    path = f"{shared_dir(spark)}/split-{uuid.uuid4().hex}"
    e = spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    for k in range(4):
        e.where(F.col("event_id") % 4 == k).orderBy(F.desc("ts") if k == 3 else F.asc("ts")).coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(path)
    return streams.deltas(stream).withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("q_stream_trigger", "select event_type, count(*) as n from events group by 1")
def q_stream_trigger(spark, sf):
    """The same query run by processing time."""
    return streams.drain(event_stream(spark, sf).groupBy("event_type").agg(F.count("*").alias("n")), "complete", processing=True)


@query("q_stream_pattern_counts", "select p as pattern, coalesce(sum((length(text) - length(replace(text, p, ''))) // length(p)), 0)::bigint as n from conversations, (values ('tion'), ('the '), ('zzqx')) t(p) group by p")
def q_stream_pattern_counts(spark, sf):
    """Counts of documents as they come, before any index holds them."""
    stream = table_stream(spark, sf, "conversations")
    return streams.drain(streams.count_stream(stream, ["tion", "the ", "zzqx"]), "complete")


@query("q_stream_compact", COUNTED)
def q_stream_compact(spark, sf):
    """Shards grown by micro-batches, then put together as one index."""
    path = f"{shared_dir(spark)}/grown-{uuid.uuid4().hex}"
    docs = table(spark, sf, "documents", "doc_id", "text")
    docs.repartition(3).write.parquet(f"{path}/in")
    streams.grow_index(spark.readStream.schema(docs.schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/in"), path)
    whole = streams.compact(spark, spark.read.parquet(f"{path}/in"), path, f"{path}/whole")
    return whole.count(patterns(docs, BATCH)).where("n > 0")


__all__ = ["ORACLE_SQL", "QUERIES"]
