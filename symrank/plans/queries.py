"""Registered queries of the rank structures and indexes, each beside its SQL twin."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from symrank.functions import sizing
from symrank.operators import bitvec as B
from symrank.operators import text as T
from symrank.operators.index import Index, IndexSpec
from symrank.session import durable
from symrank.sources.tables import corpus, patterns, table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLE_SQL[name] = sql
        return f

    return add


# ---------------------------------------------------------------- SQL shared by the twins

NAMES = """
names as (select p_partkey as doc_id, p_name as text from part where p_name is not null),
suf as (select doc_id, i - 1 as off, substring(text, i) as suffix, case when i = 1 then '' else substring(text, i - 1, 1) end as glyph
        from names, unnest(range(1, length(text) + 2)) t(i)),
s as (select row_number() over (order by suffix, doc_id) - 1 as pos, doc_id, off, glyph from suf),
al as (select glyph, row_number() over (order by glyph) - 1 as sym, count(*) as freq from s group by glyph),
code as (select pos, sym, glyph from s join al using (glyph)),
dim as (select (select count(*) from s) as n, (select count(*) from al) as sigma),
ones as (select 0::bigint as bv, sym * n + pos as x from code, dim),
um as (select n * sigma as m, n from dim)
"""
REQ = "req as (select k as req, 0::bigint as bv, case when k = 1000 then m else (k * 104729) % (m + 1) end as i from um, unnest(range(0, 1001)) t(k))"
RANKED = f"with {NAMES}, {REQ}, c as (select distinct i, (select count(*) from ones where x < i) as rank from req) select req, bv, i, rank from req join c using (i)"
BATCH = 50_000
GRAMS = f"""
chunk as (select doc_id, text, unnest(range(0, length(text) // 256 + 1)) as c from documents where text is not null),
draw as (select doc_id, text, c, unnest(range(0, (select greatest(1, ceil({2 * BATCH}.0 / count(*)))::bigint from chunk))) as d from chunk),
hashed as (select *, md5(doc_id || ':' || c || ':' || d) as h from draw),
drawn as (select h, doc_id, c, d, text, c * 256 + ('0x' || substr(h, 1, 4))::bigint % 256 as off from hashed),
batch as (select distinct pattern from (select substring(text, off + 1, 20) as pattern from drawn where off + 20 <= length(text) order by h, doc_id, c, d limit {BATCH})),
part as (select substring(text, c * 256 + 1, 275) as t from chunk),
gram as (select substring(t, j, 20) as pattern from part, unnest(range(1, least(256, length(t) - 19) + 1)) u(j) where length(t) >= 20)
"""
COUNTED = f"with {GRAMS} select pattern, count(*)::bigint as n from gram join batch using (pattern) group by pattern"


def names(spark: SparkSession, sf: str) -> DataFrame:
    return corpus(spark, sf, "names")


def name_ones(spark: SparkSession, sf: str) -> tuple[DataFrame, int, int, int]:
    """(joined vector, m, n, sigma) of the part names, whole."""
    s = durable(T.coded(T.by_suffix_sort(names(spark, sf))), "names")
    n, sigma = s.agg(F.count("*"), F.max("sym") + 1).first()
    return T.joined(s, n), n * sigma, n, sigma


def requests(spark: SparkSession, m: int) -> DataFrame:
    k = F.col("id")
    return spark.range(1001).select(k.alias("req"), F.lit(0).cast("long").alias("bv"), F.when(k == 1000, m).otherwise(k * 104729 % (m + 1)).alias("i"))


def r6(c):
    return F.round(c, 6)


# ---------------------------------------------------------------- text and transform

@query("q_alphabet", "select glyph, count(*) as freq from (select unnest(string_split(text, '')) as glyph from documents union all select '' from documents where text is not null) where glyph is not null group by glyph")
def q_alphabet(spark, sf):
    return T.histogram(T.explode_symbols(corpus(spark, sf, "all"))).where("glyph is not null")


@query("q_alphabet_cumulative", f"with {NAMES} select sym, glyph, freq, coalesce(sum(freq) over (order by glyph rows between unbounded preceding and 1 preceding), 0)::bigint as c_before from al")
def q_alphabet_cumulative(spark, sf):
    return T.cumulative(T.histogram(T.explode_symbols(names(spark, sf))))


@query("q_entropy_h0", "with h as (select lang, glyph, count(*) as f from (select lang, unnest(string_split(text, '')) as glyph from documents union all select lang, '' from documents) group by all), t as (select lang, sum(f)::double as n, count(*) as sigma from h group by lang) select h.lang, n::bigint as n, sigma, round(-sum(f / n * log2(f / n)), 6) as h0 from h join t on h.lang is not distinct from t.lang group by h.lang, n, sigma")
def q_entropy_h0(spark, sf):
    docs = table(spark, sf, "documents", "doc_id", "text", "lang").where("text is not null")
    g = docs.select("lang", F.explode(F.concat(F.filter(F.split("text", ""), lambda c: c != ""), F.array(F.lit("")))).alias("glyph"))
    return T.h0(g.groupBy("lang", "glyph").agg(F.count("*").alias("freq")), ["lang"]).withColumn("h0", r6("h0"))


def _hk_sql(k: int) -> str:
    return f"select {k} as k, n::bigint as n, round(hk, 6) as hk from (select sum(fc) as n, sum(fc * log2(fc) - s) / sum(fc) as hk from (select ctx, sum(f)::double as fc, sum(f * log2(f)) as s from (select g, substring(g, 1, {k}) as ctx, count(*)::double as f from (select substring(t, j, {k + 1}) as g from (select substring(text, c * 256 + 1, {256 + k}) as t from (select text, unnest(range(0, length(text) // 256 + 1)) as c from documents where text is not null)), unnest(range(1, greatest(1, least(256, length(t) - {k}) + 1))) u(j) where length(t) > {k}) group by 1, 2) group by ctx))"


@query("q_entropy_hk", " union all ".join(_hk_sql(k) for k in (1, 2, 3, 4)))
def q_entropy_hk(spark, sf):
    docs, out = corpus(spark, sf, "all"), None
    for k in (1, 2, 3, 4):
        part = T.hk(docs, k).select(F.lit(k).alias("k"), "n", r6("hk").alias("hk"))
        out = part if out is None else out.unionByName(part)
    return out


_BWT = f"with {NAMES} select pos, doc_id, off, glyph from s"


@query("q_bwt_suffix_sort", _BWT)
def q_bwt_suffix_sort(spark, sf):
    return T.by_suffix_sort(names(spark, sf))


@query("q_bwt_doubling", _BWT)
def q_bwt_doubling(spark, sf):
    return T.by_doubling(names(spark, sf))


@query("q_bwt_local", f"with {NAMES} select pos, glyph from s")
def q_bwt_local(spark, sf):
    from symrank.functions.udfs import bwt_rows

    return bwt_rows(names(spark, sf).withColumn("shard", F.lit(0).cast("long"))).select("pos", "glyph")


@query("q_bwt_runs", f"with {NAMES}, a as (select glyph <> lag(glyph, 1, glyph || 'x') over (order by pos) as new from s), g as (select x - coalesce(lag(x) over (order by x), -2) > 1 as new from ones) select (select count(*) from a where new) as runs_s, (select count(*) from g where new) as runs_b")
def q_bwt_runs(spark, sf):
    s = durable(T.coded(T.by_suffix_sort(names(spark, sf))), "names")
    ones = T.joined(s, s.count())
    return T.runs(s, [], "pos", "sym").select(F.col("runs").alias("runs_s")).crossJoin(T.runs_of_ones(ones).select(F.col("runs").alias("runs_b")))


@query("q_joined_positions", f"with {NAMES} select bv, x, row_number() over (order by x) - 1 as ord from ones")
def q_joined_positions(spark, sf):
    from symrank.operators.prefix import ordinal

    return ordinal(name_ones(spark, sf)[0], ["bv"], "x", "ord")


@query("q_per_symbol_positions", f"with {NAMES} select sym as bv, pos as x, row_number() over (partition by sym order by pos) - 1 as ord from code")
def q_per_symbol_positions(spark, sf):
    from symrank.operators.prefix import ordinal

    return ordinal(T.per_symbol(T.coded(T.by_suffix_sort(names(spark, sf)))), ["bv"], "x", "ord")


# ---------------------------------------------------------------- rank, select, neighbours

def ranked(make):
    def run(spark, sf):
        ones, m, n, sigma = name_ones(spark, sf)
        return make(ones, m, n, sigma, requests(spark, m))

    return run


query("q_rank_reference", RANKED)(ranked(lambda ones, m, n, sigma, req: B.reference_rank(ones, req)))
query("q_rank_plain", RANKED)(ranked(lambda ones, m, n, sigma, req: B.Plain(ones, m).rank(req)))
for _ell in (0, 2, 5, 8):
    query(f"q_zs_rank_{_ell}", RANKED)(ranked(lambda ones, m, n, sigma, req, ell=_ell: B.ZeroSkip(ones, m, ell).rank(req)))
for _rule in ("qfloor1", "balanced"):
    query(f"q_pu_rank_{_rule}", RANKED)(ranked(lambda ones, m, n, sigma, req, rule=_rule: B.SplitUpper(ones, m, rule, n=n).rank(req)))
for _trim in (True, False):
    query(f"q_ef_rank_{'trimmed' if _trim else 'library'}", RANKED)(ranked(lambda ones, m, n, sigma, req, trim=_trim: B.EliasFano(ones, m, trim=trim, n=n).rank(req, *(("binary", "select_scan") if trim else ("linear", "two_select"))).select("req", "bv", "i", "rank")))

_ELL = "ell as (select ceil(log2(m))::int - (floor(log2(n))::int + 1) as ell from um)"
_STEPS = {
    "linear": "least(less + 1, size)",
    "wide": "ceil(least(less + 1, size) / 8.0)",
    "binary": "ceil(log2(size + 1))",
    "two_level": "least(ceil(less / 16.0) + 1, ceil(size / 16.0)) + ceil(least(less - 16 * greatest(ceil(less / 16.0) - 1, 0) + 1, least(size - 16 * greatest(ceil(less / 16.0) - 1, 0), 16)) / 8.0)",
}


def _probe_sql(probe: str, bounds: str) -> str:
    return f"""with {NAMES}, {REQ}, {_ELL}, b as (select x >> ell as q, count(*) as size from ones, ell group by 1),
    c as (select req, i, coalesce(size, 0) as size, (select count(*) from ones where x < i) as rank, (select count(*) from ones where x < i and x >> ell = i >> ell) as less from req, ell left join b on q = i >> ell)
    select req, 0::bigint as bv, i, rank, ({_STEPS[probe]})::bigint as compared, {2 if bounds == 'two_select' else 1}::bigint as selects, {'0' if bounds == 'two_select' else 'size + 1'}::bigint as scanned from c"""


for _probe in _STEPS:
    for _bounds in ("two_select", "select_scan"):
        query(f"q_ef_rank_{_probe}_{_bounds}", _probe_sql(_probe, _bounds))(ranked(lambda ones, m, n, sigma, req, p=_probe, b=_bounds: B.EliasFano(ones, m, n=n).rank(req, p, b)))


@query("q_select", f"with {NAMES}, o as (select x, row_number() over (order by x) - 1 as k from ones), r as (select k as req, (k * 7919) % (n + 1) as k2 from um, unnest(range(0, 500)) t(k)) select req, 0::bigint as bv, k2 as k, x from r left join o on o.k = k2")
def q_select(spark, sf):
    ones, m, n, _ = name_ones(spark, sf)
    r = spark.range(500).select(F.col("id").alias("req"), F.lit(0).cast("long").alias("bv"), (F.col("id") * 7919 % (n + 1)).alias("k"))
    return B.Plain(ones, m).select(r)


@query("q_rank_zero", f"with {NAMES}, {REQ}, c as (select distinct i, i - (select count(*) from ones where x < i) as rank0 from req) select req, i, rank0 from req join c using (i)")
def q_rank_zero(spark, sf):
    ones, m, _, _ = name_ones(spark, sf)
    return B.Plain(ones, m).rank(requests(spark, m)).select("req", "i", (F.col("i") - F.col("rank")).alias("rank0"))


@query("q_access", f"with {NAMES} select pos, sym from code")
def q_access(spark, sf):
    """S[pos] read back from the joined vector: the symbol whose bit is set at sym * n + pos."""
    ones, m, n, _ = name_ones(spark, sf)
    w = B.words(ones, ["bv"], "x", m, B.owners_of(ones)).where("bits <> 0")
    x = w.select(F.explode(F.expr("filter(transform(sequence(0, 63), i -> if(getbit(bits, i) = 1, word * 64 + i, null)), p -> p is not null)")).alias("x"))
    return x.select((F.col("x") % n).alias("pos"), F.expr(f"x div {n}").alias("sym"))


_NEAR = "with ones as ({ones}), r as ({req}) select req, bv, i, (select max(x) from ones o where o.bv = r.bv and x <= i) as predecessor, (select min(x) from ones o where o.bv = r.bv and x >= i) as successor from r"
_FLAGS = "select distinct (case l_returnflag when 'A' then 0 when 'N' then 1 else 2 end)::bigint as bv, l_orderkey as x from lineitem"


@query("q_neighbours_orderkeys", _NEAR.format(ones=_FLAGS, req="select k as req, (k % 3)::bigint as bv, (k * 31) % 20000 as i from unnest(range(0, 600)) t(k)"))
def q_neighbours_orderkeys(spark, sf):
    keys = table(spark, sf, "lineitem", "l_returnflag", "l_orderkey")
    ones = keys.select(F.expr("case l_returnflag when 'A' then 0L when 'N' then 1L else 2L end").alias("bv"), F.col("l_orderkey").alias("x")).distinct()
    r = spark.range(600).select(F.col("id").alias("req"), (F.col("id") % 3).alias("bv"), (F.col("id") * 31 % 20000).alias("i"))
    return B.neighbours(ones, r)


_TYPES = ("click", "error", "purchase", "signup", "view")
_TYPE_SQL = " ".join(f"when '{t}' then {k}" for k, t in enumerate(_TYPES))


@query("q_neighbours_event_times", _NEAR.format(ones=f"select (case event_type {_TYPE_SQL} end)::bigint as bv, epoch_us(ts) as x from events", req="select k as req, (k % 5)::bigint as bv, (select min(epoch_us(ts)) from events) + k * 7000000000 as i from unnest(range(0, 300)) t(k)"))
def q_neighbours_event_times(spark, sf):
    e = table(spark, sf, "events", "event_type", "ts").select(F.expr(f"cast(case event_type {_TYPE_SQL} end as bigint)").alias("bv"), F.unix_micros(F.col("ts").cast("timestamp")).alias("x"))
    first = e.agg(F.min("x")).first()[0]
    r = spark.range(300).select(F.col("id").alias("req"), (F.col("id") % 5).alias("bv"), (F.col("id") * 7_000_000_000 + first).alias("i"))
    return B.neighbours(e, r, 33)  # blocks of some two hours


_POST = "post as (select distinct tok, doc_id as x from (select unnest(regexp_extract_all(lower(text), '[a-z]+')) as tok, doc_id from documents))"


def postings(spark: SparkSession, sf: str) -> DataFrame:
    """(tok, x): documents of each word."""
    d = table(spark, sf, "documents", "doc_id", "text")
    return d.select(F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit("([a-z]+)"), F.lit(1)))).alias("tok"), F.col("doc_id").alias("x"))


_SQL_LISTS = f"with {_POST}, l as (select tok, list(x order by x) as xs, count(*)::bigint as n from post group by tok having count(*) >= 20), r as (select tok, n, xs, unnest(range(0, 10)) * 97 as i from l) select tok, n, i, len(list_filter(xs, lambda v: v < i))::bigint as rank, list_aggregate(list_filter(xs, lambda v: v <= i), 'max') as predecessor, list_aggregate(list_filter(xs, lambda v: v >= i), 'min') as successor from r"


@query("q_inverted_lists", _SQL_LISTS)
def q_inverted_lists(spark, sf):
    """Rank and neighbours on inverted lists of 20 documents or more, each stored as bytes and asked all its numbers at once."""
    return _near_lists(spark, sf, "zs", F.lit(97).cast("long"))


def long_lists(spark: SparkSession, sf: str, least: int = 20) -> tuple[DataFrame, DataFrame]:
    """((key, x), (key, n)): the inverted lists of `least` documents or more; what is shorter is left out before anything is packed."""
    post = durable(postings(spark, sf).withColumnRenamed("tok", "key"), "postings")
    sizes = post.groupBy("key").agg(F.count("*").alias("n")).where(F.col("n") >= least)
    return post.join(sizes.select("key"), "key", "left_semi"), sizes


def _near_lists(spark: SparkSession, sf: str, structure: str, step) -> DataFrame:
    from symrank.operators.postings import Postings

    sets, sizes = long_lists(spark, sf)
    lists = Postings.build(sets, structure)
    asked = sizes.select("key", F.explode(F.transform(F.sequence(F.lit(0), F.lit(9)), lambda k: k * step)).alias("i"))
    return lists.near(asked).join(sizes, "key").select(F.col("key").alias("tok"), "n", "i", "rank", "predecessor", "successor")


# ---------------------------------------------------------------- parts of the structures

@query("q_ef_split", f"with {NAMES}, {_ELL} select x, x >> ell as bucket, (x & ((1::bigint << ell) - 1))::int as rem from ones, ell")
def q_ef_split(spark, sf):
    ones, m, n, _ = name_ones(spark, sf)
    return B.EliasFano(ones, m, n=n).split().select("x", "bucket", "rem")


@query("q_ef_upper_trimmed", f"with {NAMES}, {_ELL}, b as (select q as bucket, (select count(*) from ones where x >> ell <= q) + q as pos from ell, um, unnest(range(0, ((m - 1) >> ell) + 1)) t(q)) select (pos >> 5) as word, sum(1::bigint << (pos % 32)::int)::bigint as bits from b group by 1")
def q_ef_upper_trimmed(spark, sf):
    ones, m, n, _ = name_ones(spark, sf)
    return B.EliasFano(ones, m, n=n).upper_words().select("word", "bits")


@query("q_ef_directory", f"with {NAMES}, {_ELL}, b as (select x >> ell as bucket, count(*) as size from ones, ell group by 1) select bucket, size, coalesce(sum(size) over (order by bucket rows between unbounded preceding and 1 preceding), 0)::bigint as start from b")
def q_ef_directory(spark, sf):
    ones, m, n, _ = name_ones(spark, sf)
    return B.EliasFano(ones, m, n=n).directory().select("bucket", "size", "start")


_SWEEP = f"with {NAMES}, w as (select unnest(range(0, 40)) as ell), k as (select ell::int as ell, m, count(distinct x >> ell::int) as filled from ones, um, w where ell <= ceil(log2(m)) group by all) select ell, filled, (ceil(m / pow(2, ell)) + case when ell = 0 then 0 else filled * pow(2, ell) end)::bigint as bits from k"


@query("q_zs_sweep", _SWEEP)
def q_zs_sweep(spark, sf):
    ones, m, _, _ = name_ones(spark, sf)
    return B.width_sweep(ones, m).drop("bv")


@query("q_zs_sweep_one_pass", _SWEEP)
def q_zs_sweep_one_pass(spark, sf):
    ones, m, _, _ = name_ones(spark, sf)
    return B.sweep_in_one_pass(ones, m).select(F.col("ell").cast("int").alias("ell"), "filled", "bits")


@query("q_zs_best_width", f"select ell, bits, filled from ({_SWEEP}) order by bits, ell limit 1")
def q_zs_best_width(spark, sf):
    ones, m, _, _ = name_ones(spark, sf)
    return B.best_width(B.sweep_in_one_pass(ones, m)).select(F.col("ell").cast("int").alias("ell"), "bits", "filled")


@query("q_zs_upper", f"with {NAMES}, b as (select distinct x >> 5 as b from ones), w as (select unnest(range(0, (m + 31) // 32 // 64 + 1)) as word from um) select word, (select count(*) from b where b < word * 64) as before, (select count(*) from b where b // 64 = word) as filled from w")
def q_zs_upper(spark, sf):
    ones, m, _, _ = name_ones(spark, sf)
    return B.ZeroSkip(ones, m, 5).upper.select("word", "before", F.bit_count("bits").cast("long").alias("filled"))


@query("q_zs_lower", f"with {NAMES}, b as (select x >> 5 as b, sum(1::bigint << (x % 32)::int)::bigint as bits, count(*) as k from ones group by 1), o as (select row_number() over (order by b) - 1 as j, bits, coalesce(sum(k) over (order by b rows between unbounded preceding and 1 preceding), 0)::bigint as before from b) select * from o union all select count(*), null, (select count(*) from ones) from o")
def q_zs_lower(spark, sf):
    ones, m, _, _ = name_ones(spark, sf)
    return B.ZeroSkip(ones, m, 5).lower().select("j", F.try_element_at("parts", F.lit(0).cast("long")).alias("bits"), "before")


@query("q_zs_invariants", f"with w as ({_SWEEP}), v as (select *, lead(filled) over (order by ell) as more from w) select ell, filled, coalesce(2 * more >= filled, true) as halves, coalesce(ell = 0 or (more << (ell + 1)) >= (filled << ell), true) as grows, filled <= least(n, 2 * r + n / pow(2, ell)) as bounded from v, (with {NAMES} select (select count(*) from ones) as n, (select count(*) from (select x - coalesce(lag(x) over (order by x), -2) as d from ones) where d > 1) as r)")
def q_zs_invariants(spark, sf):
    """Facts on filled buckets: a width more at most halves them, their bitmaps grow, and runs of ones bound them."""
    ones, m, n, _ = name_ones(spark, sf)
    r = T.runs_of_ones(ones).first().runs
    over = Window.orderBy("ell")
    w = B.sweep_in_one_pass(ones, m).select(F.col("ell").cast("int").alias("ell"), "filled").withColumn("more", F.lead("filled").over(over))
    two = F.pow(F.lit(2.0), "ell")
    return w.select("ell", "filled", F.coalesce(2 * F.col("more") >= F.col("filled"), F.lit(True)).alias("halves"), F.coalesce((F.col("ell") == 0) | (F.col("more") * two * 2 >= F.col("filled") * two), F.lit(True)).alias("grows"), (F.col("filled") <= F.least(F.lit(float(n)), 2 * r + n / two)).alias("bounded"))


@query("q_zs_width_rules", f"with {NAMES}, r as (select count(*) as r from (select x - coalesce(lag(x) over (order by x), -2) as d from ones) where d > 1) select 'worst_case' as rule, round(log2(sigma) / 2)::int as ell from dim union all select 'clustered', ceil(log2(sigma))::int from dim union all select 'runs', round(log2(m / (2.0 * r)) / 2)::int from um, r union all select 'best', ell from (select ell from ({_SWEEP}) order by bits, ell limit 1)")
def q_zs_width_rules(spark, sf):
    ones, m, n, sigma = name_ones(spark, sf)
    r = T.runs_of_ones(ones).first().runs
    best = B.best_width(B.sweep_in_one_pass(ones, m)).first().ell
    rows = [("worst_case", sizing.zs_width_worst(sigma)), ("clustered", sizing.zs_width_clustered(sigma)), ("runs", sizing.zs_width_runs(m, r)), ("best", int(best))]
    return spark.createDataFrame(rows, "rule string, ell int")


@query("q_pu_sizes", f"with {NAMES}, {_ELL}, b as (select x >> ell as b, count(*) - 1 as z from ones, ell group by 1), o as (select row_number() over (order by b) - 1 as j, z from b), k as (select ceil(ceil(log2(n)) / ell)::bigint as k, n from um, ell), k2 as (select ceil(log2(n) / ell)::bigint as k from um, ell), g as (select j // k as seg, list(z order by j) as zs, sum(z + 1)::bigint as s from o, k2 group by 1) select seg, array_to_string(zs, ',') as sizes, coalesce(sum(s) over (order by seg rows between unbounded preceding and 1 preceding), 0)::bigint as sum_before from g union all select max(seg) + 1, '', sum(s)::bigint from g")
def q_pu_sizes(spark, sf):
    ones, m, n, _ = name_ones(spark, sf)
    return B.SplitUpper(ones, m, n=n).sizes().select("seg", F.array_join(F.transform("sizes", lambda v: v.cast("string")), ",").alias("sizes"), "sum_before")


@query("q_pu_bucket_start", f"with {NAMES}, {REQ}, {_ELL}, c as (select distinct i, i >> ell as b, (select count(*) from ones where x >> ell < i >> ell) as start, exists (select 1 from ones where x >> ell = i >> ell) as hit, (select count(distinct x >> ell) from ones where x >> ell < i >> ell) as j from req, ell) select req, i, b, j, hit, start from req join c using (i)")
def q_pu_bucket_start(spark, sf):
    ones, m, n, _ = name_ones(spark, sf)
    return B.SplitUpper(ones, m, n=n).bucket_start(requests(spark, m)).select("req", "i", "b", "j", "hit", "start")


@query("q_pu_size", f"with {NAMES}, {_ELL}, f as (select count(distinct x >> ell) as filled from ones, ell) select filled, (n * ell + ceil(m / pow(2, ell)) + filled * ell + ceil(filled / ceil(log2(n) / ell)) * ceil(log2(n)))::bigint as bits, round(100.0 * filled / ceil(m / pow(2, ell)), 6) as pct_filled from um, ell, f")
def q_pu_size(spark, sf):
    ones, m, n, _ = name_ones(spark, sf)
    v = B.SplitUpper(ones, m, n=n)
    f = v.upper.agg(F.sum(F.bit_count("bits")).alias("filled"))
    return f.select("filled", v.bits().alias("bits"), r6(100.0 * F.col("filled") / sizing.buckets(m, v.ell)).alias("pct_filled"))


@query("q_dense_buckets", f"with {NAMES}, w as (select unnest([2, 4, 6, 8]) as ell), b as (select ell, x >> ell as b, count(*) as s from ones, w group by all) select ell, count(*) as filled, count(*) filter (where s * ell >= 1 << ell) as dense, max(s) as largest from b group by ell")
def q_dense_buckets(spark, sf):
    ones, out = name_ones(spark, sf)[0], None
    for ell in (2, 4, 6, 8):
        part = B.dense_buckets(ones, ell).select(F.lit(ell).alias("ell"), "filled", "dense", "largest")
        out = part if out is None else out.unionByName(part)
    return out


@query("q_bucket_occupancy", f"with {NAMES}, {_ELL}, b as (select x >> ell as b, count(*) as size from ones, ell group by 1) select size, count(*) as buckets from b group by size")
def q_bucket_occupancy(spark, sf):
    ones, m, n, _ = name_ones(spark, sf)
    return B.occupancy(ones, sizing.width(m, n, "qfloor1")).select("size", "buckets")


# ---------------------------------------------------------------- sizes and overheads

_TEXTS = {"all": "select text from documents", "en": "select text from documents where lang = 'en'", "pages": "select html as text from pages", "conv": "select text from conversations", "events": "select string_agg(substring(event_type, 1, 1), '') as text from events group by user_id"}
_BYTES = "select b, sum(f) as f from (select f, unnest(case when ch = '' then [''] else list_transform(range(0, octet_length(encode(ch))), lambda i: substring(hex(encode(ch)), (2 * i + 1)::int, 2)) end) as b from ({})) group by b"


def _standins_sql(names: tuple[str, ...], unit: str, digits: int) -> str:
    chars = "select ch, count(*) as f from (select unnest(string_split(text, '')) as ch from ({0}) union all select '' from ({0}) where text is not null) where ch is not null group by ch"
    hist = {c: chars.format(_TEXTS[c]) if unit == "char" else _BYTES.format(chars.format(_TEXTS[c])) for c in names}
    rows = " union all ".join(f"select '{c}' as corpus, sum(f)::double as n, count(*)::double * sum(f) as m from ({h})" for c, h in hist.items())
    return f"""with b as (select *, ceil(log2(m)) as w, (lgamma(m + 1) - lgamma(n + 1) - lgamma(m - n + 1)) / ln(2) as least from ({rows})),
    r as (select corpus, 'q144' as rule, false as trim, w - ceil(log2(1.44 * n)) as ell, * exclude (corpus) from b union all select corpus, 'qfloor1', false, w - floor(log2(n)) - 1, * exclude (corpus) from b union all select corpus, 'qfloor1', true, w - floor(log2(n)) - 1, * exclude (corpus) from b union all select corpus, 'balanced', true, round(log2(m * ln(2) / n)), * exclude (corpus) from b)
    select corpus, rule, trim, ell::int as ell, round((n * ell + n + (case when trim then ceil(m / pow(2, ell)) else pow(2, w - ell) end) - least) / n, {digits}) as overhead from r"""


def _overheads(spark, sf, names: tuple[str, ...], unit: str, digits: int) -> DataFrame:
    out = None
    for name in names:
        h = T.histogram(T.explode_symbols(corpus(spark, sf, name)))
        h = (T.bytes_of(h) if unit == "byte" else h).agg(F.sum("freq").alias("n"), F.count("*").alias("sigma")).withColumn("corpus", F.lit(name))
        out = h if out is None else out.unionByName(h)
    rows = [(r.corpus, rule, trim, ell, round(o, digits)) for r in out.collect() if r.n for rule, trim, ell, o in sizing.ef_options(r.n * r.sigma, r.n)]
    return spark.createDataFrame(rows, "corpus string, rule string, trim boolean, ell int, overhead double")


_PUBLISHED = (("events", "en", "all", "pages"), "byte", 2)
_STANDINS = (("all", "pages", "conv", "events"), "char", 4)


@query("q_overheads_published", _standins_sql(*_PUBLISHED))
def q_overheads_published(spark, sf):
    """The four published combinations of width rule and trimming, by bytes and to two decimals, on the corpora of the four roles."""
    return _overheads(spark, sf, *_PUBLISHED)


@query("q_overheads_standins", _standins_sql(*_STANDINS))
def q_overheads_standins(spark, sf):
    """The same four combinations by characters."""
    return _overheads(spark, sf, *_STANDINS)


@query("q_lemma_bounds", f"with {NAMES} select n, sigma, round(n * log2(sigma), 4) as n_lg_sigma, round((select sum(-freq * log2(freq::double / n)) from al), 4) as n_h0 from dim")
def q_lemma_bounds(spark, sf):
    h = T.histogram(T.by_suffix_sort(names(spark, sf)))
    return T.h0(h).select("n", "sigma", F.round(F.col("n") * F.log2("sigma"), 4).alias("n_lg_sigma"), F.round(F.col("n") * F.col("h0"), 4).alias("n_h0"))


# ---------------------------------------------------------------- counting

def counted(spec: IndexSpec, unit_docs=None):
    def run(spark, sf):
        docs = corpus(spark, sf, "all")
        batch = durable(patterns(docs, BATCH), "patterns")
        return Index.build(docs, spec).count(batch).where("n > 0")

    return run


@query("q_patterns", f"with {GRAMS} select pattern from batch")
def q_patterns(spark, sf):
    return patterns(corpus(spark, sf, "all"), BATCH).select("pattern").distinct()


for _s in ("ef_library", "ef_trimmed", "zs", "pu", "plain", "sorted"):
    for _l in ("joined", "per_symbol"):
        if _s not in ("plain", "sorted") or _l == "joined":
            # vectors of one symbol each pick the search that suits their width
            query(f"q_count_{_s}_{_l}", COUNTED)(counted(IndexSpec(_s, _l, probe="auto" if (_s, _l) == ("ef_trimmed", "per_symbol") else None)))
for _s in ("wt_balanced", "wt_huffman", "wt_rrr"):
    query(f"q_count_{_s}", COUNTED)(counted(IndexSpec(_s)))
query("q_count_ef_wide", COUNTED)(counted(IndexSpec("ef_trimmed", probe="wide")))
query("q_count_ef_two_level", COUNTED)(counted(IndexSpec("ef_trimmed", probe="two_level", bounds="two_select")))
query("q_count_bytes", COUNTED)(counted(IndexSpec("zs", unit="byte")))

_SHORT = ["a", "an", "the ", "ll", "er the", "tion", "zzqx", "é", "the the", "aaaa", "ing and ", "Of the "]


@query("q_count_lengths", "with p as (select unnest([" + ", ".join(f"'{p}'" for p in _SHORT) + "]) as pattern) select pattern, coalesce((select sum(len(list_filter(range(1, greatest(1, length(t) - length(pattern) + 2)), lambda i: i <= 256 and substring(t, i, length(pattern)) = pattern))) from (select substring(text, c * 256 + 1, 255 + length(pattern)) as t from (select text, unnest(range(0, length(text) // 256 + 1)) as c from documents))), 0)::bigint as n from p")
def q_count_lengths(spark, sf):
    return Index.build(corpus(spark, sf, "all"), IndexSpec("pu", "per_symbol")).count(_SHORT)


@query("q_count_relational", f"with {NAMES}, p as (select unnest(['ring', 'widget', 'old', 'b', 're', 'qqq', 'small ', 't']) as pattern) select pattern, (select count(*) from suf where suffix like pattern || '%')::bigint as n from p")
def q_count_relational(spark, sf):
    from symrank.operators.search import count_relational

    return count_relational(names(spark, sf), ["ring", "widget", "old", "b", "re", "qqq", "small ", "t"])


@query("q_wavelet_relational_rank", f"with {NAMES}, r as (select k as req, (k % sigma) as sym, (k * 131) % (n + 1) as i from dim, unnest(range(0, 400)) t(k)) select req, sym, i, (select count(*) from code c where c.sym = r.sym and c.pos < r.i) as rank from r")
def q_wavelet_relational_rank(spark, sf):
    from symrank.operators.wavelet import WaveletTable

    return _wavelet(spark, sf, WaveletTable, "balanced")


@query("q_huffman_relational_rank", ORACLE_SQL["q_wavelet_relational_rank"])
def q_huffman_relational_rank(spark, sf):
    from symrank.operators.wavelet import WaveletTable

    return _wavelet(spark, sf, WaveletTable, "huffman")


def _wavelet(spark, sf, kind, shape):
    s = durable(T.coded(T.by_suffix_sort(names(spark, sf))), "names").select("pos", "sym")
    n, sigma = s.agg(F.count("*"), F.max("sym") + 1).first()
    r = spark.range(400).select(F.col("id").alias("req"), (F.col("id") % sigma).alias("sym"), (F.col("id") * 131 % (n + 1)).alias("i"))
    return kind(s, shape).rank(r)


@query("q_rrr_classes", f"with {NAMES}, b as (select x // 15 as b, count(*) as class from ones group by 1) select class, count(*) as blocks from b group by class")
def q_rrr_classes(spark, sf):
    from symrank.operators.wavelet import rrr_blocks

    return rrr_blocks(name_ones(spark, sf)[0]).groupBy("class").agg(F.count("*").alias("blocks"))


@query("q_huffman_lengths")
def q_huffman_lengths(spark, sf):
    """(glyph, freq, bits): code lengths; their weighted mean lies within a bit of the entropy."""
    from symrank.kernels.wavelet import huffman_codes

    rows = T.cumulative(T.histogram(T.explode_symbols(corpus(spark, sf, "all")))).collect()
    codes = huffman_codes({r.sym: r.freq for r in rows})
    return spark.createDataFrame([(r.glyph, r.freq, len(codes[r.sym])) for r in rows], "glyph string, freq long, bits int")

