"""Registered queries of experiments, applications, surrounding operators and streams."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from symrank.operators import bitvec as B
from symrank.operators.index import Index, IndexSpec
from symrank.session import shared_dir
from symrank.sources.tables import corpus, event_stream, table
from symrank.streaming import streams

from . import experiments as X
from .queries import NAMES, COUNTED, ORACLE_SQL, QUERIES, postings, query

# ---------------------------------------------------------------- experiments



@query("q_corpus_characteristics", "select corpus, n, sigma, h0 from (" + " union all ".join(f"select '{c}' as corpus, sum(f)::bigint as n, count(*) as sigma, round(log2(sum(f)) - sum(f * log2(f)) / sum(f), 6) as h0 from (select ch, count(*)::double as f from (select unnest(string_split({col}, '')) as ch from {t} union all select '' from {t}) group by ch)" for c, t, col in (("conv", "conversations", "text"), ("pages", "pages", "html"))) + ")")
def q_corpus_characteristics(spark, sf):
    from symrank.operators import text as T

    out = None
    for name in ("conv", "pages"):
        h = T.histogram(T.explode_symbols(corpus(spark, sf, name))).withColumn("corpus", F.lit(name))
        out = h if out is None else out.unionByName(h)
    return T.h0(out, ["corpus"]).withColumn("h0", F.round("h0", 6))


@query("q_experiment_indexes")
def q_experiment_indexes(spark, sf):
    """All indexes on the corpora of the four roles: size, steps and CPU time per pattern; occurrences must agree."""
    return X.compare(spark, sf, X.ROLES)


@query("q_experiment_agreement", "select corpus, 1::bigint as answers from (values ('events'), ('conv')) t(corpus)")
def q_experiment_agreement(spark, sf):
    """How many different totals the indexes give: one."""
    return X.compare(spark, sf, ["events", "conv"]).groupBy("corpus").agg(F.count_distinct("occurrences").alias("answers"))


@query("q_experiment_ablation")
def q_experiment_ablation(spark, sf):
    """Trimming, bounds of a bucket, and searches inside it, on the joined layout."""
    specs = {f"{s} {b} {p}": IndexSpec(s, bounds=b, probe=p) for s in ("ef_library", "ef_trimmed") for b in ("two_select", "select_scan") for p in ("linear", "binary", "wide", "two_level")}
    return X.compare(spark, sf, X.ROLES, specs=specs).select("corpus", "index", "bits_per_symbol", "selects", "scanned_bits", "compared", "cpu_us", "occurrences")


@query("q_experiment_layouts")
def q_experiment_layouts(spark, sf):
    """Joined against per symbol; there each vector of the trimmed form picks its search by its own width."""
    specs = {f"{s} {lay}": IndexSpec(s, lay, probe="auto" if (s, lay) == ("ef_trimmed", "per_symbol") else None) for s in ("ef_library", "ef_trimmed", "zs", "pu") for lay in ("joined", "per_symbol")}
    return X.compare(spark, sf, X.ROLES, specs=specs).select("corpus", "index", "bits_per_symbol", "directory_per_symbol", "over_h0", "compared", "cpu_us", "occurrences")


@query("q_experiment_widths")
def q_experiment_widths(spark, sf):
    out = None
    for name in X.ROLES:
        part = X.width_sweep(spark, sf, name).withColumn("corpus", F.lit(name))
        out = part if out is None else out.unionByName(part)
    return out


query("q_experiment_alphabets")(X.alphabets)
query("q_experiment_locality")(X.locality)
query("q_experiment_scale_out")(X.scale_out)


@query("q_cluster_ablation", f"""with {NAMES}, t as (select sym, row_number() over (order by doc_id, off) - 1 as pos from s join al using (glyph)), h as (select sym, row_number() over (order by md5(doc_id || ':' || off)) - 1 as pos from s join al using (glyph)),
  a as (select 'transform' as "order", (sym * n + pos) >> 6 as b from code, dim union all select 'text', (sym * n + pos) >> 6 from t, dim union all select 'scattered', (sym * n + pos) >> 6 from h, dim), g as (select "order", b, count(*) as s from a group by all)
  select "order", count(*) as filled, max(s) as largest, round(sum(s * s) / sum(s), 6) as met from g group by "order" """)
def q_cluster_ablation(spark, sf):
    return X.clustering(spark, sf)


# ---------------------------------------------------------------- applications

@query("q_contamination", "with p as (select item_id, substring(text, 1, 40) as pattern from benchmark) select item_id, (select coalesce(sum((length(d.text) - length(replace(d.text, pattern, ''))) / length(pattern)), 0)::bigint from documents d where contains(d.text, pattern)) as n from p")
def q_contamination(spark, sf):
    """How often the beginnings of benchmark passages occur in the documents."""
    p = table(spark, sf, "benchmark", "item_id", "text").select("item_id", F.substring("text", 1, 40).alias("pattern"))
    return p.join(Index.build(corpus(spark, sf, "all"), IndexSpec("zs")).count(p), "pattern", "left").select("item_id", F.coalesce("n", F.lit(0)).alias("n"))


@query("q_contamination_items", "select item_id, (select coalesce(sum((length(d.text) - length(replace(d.text, b.text, ''))) / length(b.text)), 0)::bigint from documents d where contains(d.text, b.text)) as n from benchmark b where b.text <> ''")
def q_contamination_items(spark, sf):
    """How often whole benchmark passages occur in the documents."""
    p = table(spark, sf, "benchmark", "item_id", "text").where("text <> ''").withColumnRenamed("text", "pattern")
    return p.join(Index.build(corpus(spark, sf, "all"), IndexSpec("zs")).count(p), "pattern", "left").select("item_id", F.coalesce("n", F.lit(0)).alias("n"))


_PHRASES = ("tion", " the ", "ment", "lich", "ción")


@query("q_phrase_by_lang", "select lang, p as pattern, coalesce(sum(len(list_filter(range(1, greatest(1, length(t) - length(p) + 2)), lambda i: i <= 256 and substring(t, i, length(p)) = p))), 0)::bigint as n from (select lang, p, substring(text, c * 256 + 1, 255 + length(p)) as t from (select lang, text, unnest(range(0, length(text) // 256 + 1)) as c from documents), (values ('tion'), (' the '), ('ment'), ('lich'), ('ción')) v(p)) group by all")
def q_phrase_by_lang(spark, sf):
    """Counts per language from one index whose shards hold one language each."""
    docs = table(spark, sf, "documents", "doc_id", "text", "lang")
    return Index.build(docs, IndexSpec("pu"), by="lang").count_by(list(_PHRASES)).withColumnRenamed("by", "lang")


@query("q_line_repeats", "select md5(line) as line, count(*) as n, count(distinct doc_id) as docs from (select doc_id, unnest(string_split(text, chr(10))) as line from documents) where length(line) >= 10 group by 1 having count(*) > 1")
def q_line_repeats(spark, sf):
    lines = table(spark, sf, "documents", "doc_id", "text").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where("length(line) >= 10")
    # partial counts by line and document first: a line of very many documents is added up where it is read
    per = lines.select("doc_id", F.md5(F.col("line").cast("binary")).alias("line")).groupBy("line", "doc_id").agg(F.count("*").alias("k"))
    return per.groupBy("line").agg(F.sum("k").alias("n"), F.count("*").alias("docs")).where("n > 1")


@query("q_phrase_toxic", "select toxic, count(*) as docs, count(*) filter (where contains(text, 'worthless')) as hits from documents join labels using (doc_id) group by toxic")
def q_phrase_toxic(spark, sf):
    d, lab = table(spark, sf, "documents", "doc_id", "text"), table(spark, sf, "labels", "doc_id", "toxic")
    return d.join(lab, "doc_id").groupBy("toxic").agg(F.count("*").alias("docs"), F.count_if(F.contains("text", F.lit("worthless"))).alias("hits"))


@query("q_lateral_occurrences", "select doc_id, c * 256 + i - 1 as start from (select doc_id, c, substring(text, c * 256 + 1, 259) as t from (select doc_id, text, unnest(range(0, length(text) // 256 + 1)) as c from documents)), unnest(range(1, 257)) u(i) where substring(t, i, 4) = 'tion'")
def q_lateral_occurrences(spark, sf):
    """A table function under LATERAL: places of a pattern."""
    from symrank.functions import udfs

    udfs.register(spark)
    name = f"docs_{uuid.uuid4().hex}"
    table(spark, sf, "documents", "doc_id", "text").createOrReplaceTempView(name)
    return spark.sql(f"select doc_id, start from {name}, lateral occurrences(text, 'tion')")


@query("q_count_source", "select 'tion' as pattern, count(*)::bigint as n from (select text, unnest(range(1, greatest(1, length(text) - 2))) as i from conversations) where substring(text, i, 4) = 'tion'")
def q_count_source(spark, sf):
    """Counts read through the data source over a saved index."""
    from symrank.sources import datasource

    datasource.register(spark)
    path = f"{shared_dir(spark)}/index-{uuid.uuid4().hex}"
    Index.build(corpus(spark, sf, "conv"), IndexSpec("ef_trimmed", probe="two_level")).save(path)
    rows = spark.read.format("fmindex").option("index", path).option("patterns", "tion").load()
    return rows.groupBy("pattern").agg(F.sum("n").alias("n"))


# ---------------------------------------------------------------- joins, aggregates, windows, sets

@query("q_join_star", "select r_name, n_name, count(*) as lines, count(distinct o_orderkey) as orders, sum(l_quantity)::double as quantity from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by all")
def q_join_star(spark, sf):
    li, o = table(spark, sf, "lineitem", "l_orderkey", "l_quantity"), table(spark, sf, "orders", "o_orderkey", "o_custkey")
    c, n, r = table(spark, sf, "customer", "c_custkey", "c_nationkey"), table(spark, sf, "nation", "n_nationkey", "n_name", "n_regionkey"), table(spark, sf, "region", "r_regionkey", "r_name")
    j = li.join(o, li.l_orderkey == o.o_orderkey).join(c, o.o_custkey == c.c_custkey).join(F.broadcast(n), c.c_nationkey == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey)
    return j.groupBy("r_name", "n_name").agg(F.count("*").alias("lines"), F.count_distinct("o_orderkey").alias("orders"), F.sum("l_quantity").alias("quantity"))


@query("q_join_semi_anti", "select 'with' as side, count(*) as n from documents d where exists (select 1 from labels l where l.doc_id = d.doc_id) union all select 'without', count(*) from documents d where not exists (select 1 from labels l where l.doc_id = d.doc_id)")
def q_join_semi_anti(spark, sf):
    d, lab = table(spark, sf, "documents", "doc_id"), table(spark, sf, "labels", "doc_id")
    return d.join(lab, "doc_id", "left_semi").select(F.lit("with").alias("side")).unionByName(d.join(lab, "doc_id", "left_anti").select(F.lit("without").alias("side"))).groupBy("side").agg(F.count("*").alias("n"))


@query("q_join_diff", "select count(*) filter (where p.p_partkey is null) as only_lines, count(*) filter (where l.k is null) as only_parts, count(*) filter (where p.p_partkey is not null and l.k is not null) as both from (select distinct l_partkey as k from lineitem where l_quantity > 45) l full join (select p_partkey from part where p_size > 10) p on p.p_partkey = l.k")
def q_join_diff(spark, sf):
    left = table(spark, sf, "lineitem", "l_partkey", "l_quantity").where("l_quantity > 45").select(F.col("l_partkey").alias("k")).distinct()
    p = table(spark, sf, "part", "p_partkey", "p_size").where("p_size > 10")
    j = left.join(p, left.k == p.p_partkey, "full_outer")
    return j.agg(F.count_if(F.col("p_partkey").isNull()).alias("only_lines"), F.count_if(F.col("k").isNull()).alias("only_parts"), F.count_if(F.col("p_partkey").isNotNull() & F.col("k").isNotNull()).alias("both"))


@query("q_join_range", "with b as (select unnest(range(0, 50)) * 1000 as lo) select lo, (select count(*) from (select distinct l_orderkey as x from lineitem) where x >= lo and x < lo + 700) as n from b")
def q_join_range(spark, sf):
    """Members in intervals: a range join as an equi-join on blocks of keys, checked inside."""
    x = table(spark, sf, "lineitem", "l_orderkey").select(F.col("l_orderkey").alias("x")).distinct().withColumn("blk", F.shiftright("x", 9))
    b = spark.range(50).select((F.col("id") * 1000).alias("lo")).withColumn("blk", F.explode(F.sequence(F.shiftright("lo", 9), F.shiftright(F.col("lo") + 699, 9))))
    hit = b.join(x, "blk", "left").groupBy("lo").agg(F.count_if((F.col("x") >= F.col("lo")) & (F.col("x") < F.col("lo") + 700)).alias("n"))
    return hit


@query("q_agg_rollup", "select lang, source, count(*) as n, sum(n_chars)::bigint as chars, grouping_id(lang, source) as gid from documents group by rollup (lang, source)")
def q_agg_rollup(spark, sf):
    return table(spark, sf, "documents", "lang", "source", "n_chars").rollup("lang", "source").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"), F.grouping_id().alias("gid"))


@query("q_agg_cube", "select l_returnflag, l_linestatus, count(*) as n, grouping_id(l_returnflag, l_linestatus) as gid from lineitem group by cube (l_returnflag, l_linestatus)")
def q_agg_cube(spark, sf):
    return table(spark, sf, "lineitem", "l_returnflag", "l_linestatus").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.grouping_id().alias("gid"))


@query("q_agg_grouping_sets", "select o_orderstatus, o_orderpriority, count(*) as n from orders group by grouping sets ((o_orderstatus), (o_orderpriority))")
def q_agg_grouping_sets(spark, sf):
    o = table(spark, sf, "orders", "o_orderstatus", "o_orderpriority")
    return o.groupingSets([["o_orderstatus"], ["o_orderpriority"]], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@query("q_agg_pivot", "select user_id % 10 as g, count(*) filter (where event_type = 'click') as click, count(*) filter (where event_type = 'view') as view from events group by 1")
def q_agg_pivot(spark, sf):
    e = table(spark, sf, "events", "user_id", "event_type")
    return e.groupBy((F.col("user_id") % 10).alias("g")).pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).select("g", F.coalesce("click", F.lit(0)).alias("click"), F.coalesce("view", F.lit(0)).alias("view"))


@query("q_agg_percentiles", "select lang, quantile_cont(n_chars, 0.5) as p50, quantile_cont(n_chars, 0.9) as p90 from documents group by lang")
def q_agg_percentiles(spark, sf):
    return table(spark, sf, "documents", "lang", "n_chars").groupBy("lang").agg(F.percentile("n_chars", 0.5).alias("p50"), F.percentile("n_chars", 0.9).alias("p90"))


@query("q_agg_distinct_estimate", "select count(distinct l_orderkey) as exact, true as near from lineitem")
def q_agg_distinct_estimate(spark, sf):
    """An estimate for a first look beside the exact count that decides."""
    k = table(spark, sf, "lineitem", "l_orderkey")
    return k.agg(F.count_distinct("l_orderkey").alias("exact"), F.approx_count_distinct("l_orderkey", 0.02).alias("e")).select("exact", (F.abs(F.col("e") - F.col("exact")) < 0.1 * F.col("exact")).alias("near"))


@query("q_window_topk", "select lang, source, n, r from (select lang, source, n, row_number() over (partition by lang order by n desc, source) as r from (select lang, source, count(*) as n from documents group by all)) where r <= 3")
def q_window_topk(spark, sf):
    n = table(spark, sf, "documents", "lang", "source").groupBy("lang", "source").agg(F.count("*").alias("n"))
    return n.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "source"))).where("r <= 3")


@query("q_window_frames", "select l_suppkey, x, count(*) over (partition by l_suppkey order by x range between 500 preceding and current row) as near, x - lag(x) over (partition by l_suppkey order by x) as gap, ntile(4) over (partition by l_suppkey order by x) as quarter, round(cume_dist() over (partition by l_suppkey order by x), 9) as part from (select distinct l_suppkey, l_orderkey as x from lineitem)")
def q_window_frames(spark, sf):
    x = table(spark, sf, "lineitem", "l_suppkey", "l_orderkey").select("l_suppkey", F.col("l_orderkey").alias("x")).distinct()
    w = Window.partitionBy("l_suppkey").orderBy("x")
    return x.select("l_suppkey", "x", F.count("*").over(w.rangeBetween(-500, 0)).alias("near"), (F.col("x") - F.lag("x").over(w)).alias("gap"), F.ntile(4).over(w).alias("quarter"), F.round(F.cume_dist().over(w), 9).alias("part"))


@query("q_sort_limit_offset", "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20 offset 5")
def q_sort_limit_offset(spark, sf):
    return table(spark, sf, "orders", "o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(20)


@query("q_setops", "select 'intersect' as op, count(*) as n from (select c_nationkey from customer intersect select s_nationkey from supplier) union all select 'except', count(*) from (select c_nationkey from customer except select s_nationkey from supplier) union all select 'except all', count(*) from (select c_nationkey from customer except all select s_nationkey from supplier) union all select 'union', count(*) from (select c_nationkey from customer union select s_nationkey from supplier)")
def q_setops(spark, sf):
    c, s = table(spark, sf, "customer", "c_nationkey"), table(spark, sf, "supplier", "s_nationkey")
    parts = {"intersect": c.intersect(s), "except": c.subtract(s), "except all": c.exceptAll(s), "union": c.union(s).distinct()}
    out = None
    for op, df in parts.items():
        part = df.agg(F.count("*").alias("n")).select(F.lit(op).alias("op"), "n")
        out = part if out is None else out.unionByName(part)
    return out


@query("q_bitmap_postings", "with t as (select distinct tok, doc_id from (select unnest(regexp_extract_all(lower(text), '[a-z]+')) as tok, doc_id from documents)) select (select count(*) from t a join t b using (doc_id) where a.tok = 'the' and b.tok = 'of') as both, (select count(distinct doc_id) from t where tok in ('the', 'of')) as any")
def q_bitmap_postings(spark, sf):
    """AND and OR of two inverted lists by words of bits."""
    p = postings(spark, sf).where(F.col("tok").isin("the", "of")).select(F.when(F.col("tok") == "the", 0).otherwise(1).cast("long").alias("bv"), "x")
    w = p.groupBy("bv", F.shiftright("x", 6).alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, int(x & 63))")).alias("bits"))
    a, b = w.where("bv = 0").select("word", F.col("bits").alias("a")), w.where("bv = 1").select("word", F.col("bits").alias("b"))
    j = a.join(b, "word", "full_outer").select(F.coalesce("a", F.lit(0)).alias("a"), F.coalesce("b", F.lit(0)).alias("b"))
    return j.agg(F.sum(F.bit_count(F.expr("a & b"))).alias("both"), F.sum(F.bit_count(F.expr("a | b"))).alias("any"))


@query("q_sample_hash", "select doc_id from documents where md5(doc_id::varchar) < '2'")
def q_sample_hash(spark, sf):
    """A sample that any engine draws alike."""
    return table(spark, sf, "documents", "doc_id").where(F.md5(F.col("doc_id").cast("string").cast("binary")) < "2")


@query("q_json_props", "select event_type, count(*) as n, count(*) filter (where json_extract_string(props, '$.k') is not null) as with_k from events group by event_type")
def q_json_props(spark, sf):
    return table(spark, sf, "events", "event_type", "props").groupBy("event_type").agg(F.count("*").alias("n"), F.count_if(F.get_json_object("props", "$.k").isNotNull()).alias("with_k"))


@query("q_contains_scan", "select doc_id, length(text) - length(replace(text, 'worthless', '')) as gone from documents where contains(text, 'worthless')")
def q_contains_scan(spark, sf):
    d = table(spark, sf, "documents", "doc_id", "text").where(F.contains("text", F.lit("worthless")))
    return d.select("doc_id", (F.length("text") - F.length(F.replace("text", F.lit("worthless"), F.lit("")))).cast("long").alias("gone"))


@query("q_rank_minutes", "with x as (select distinct event_type, (epoch_us(ts) // 60000000) as x from events), r as (select event_type, min(x) as lo, max(x) as hi, count(*) as n from x group by 1) select event_type, n, (select count(*) from x where x.event_type = r.event_type and x.x < (lo + hi) // 2) as rank_mid from r")
def q_rank_minutes(spark, sf):
    """Times as a universe: rank of the middle minute of each type."""
    x = table(spark, sf, "events", "event_type", "ts").select("event_type", F.expr("unix_micros(cast(ts as timestamp)) div 60000000").alias("x")).distinct()
    r = x.groupBy("event_type").agg(F.min("x").alias("lo"), F.max("x").alias("hi"), F.count("*").alias("n")).select("event_type", "n", F.expr("(lo + hi) div 2").alias("mid"))
    return x.join(F.broadcast(r), "event_type").groupBy("event_type", "n").agg(F.count_if(F.col("x") < F.col("mid")).alias("rank_mid"))


# ---------------------------------------------------------------- streams

_HOUR = "select time_bucket(interval '1 hour', ts::timestamp) as start, event_type, count(*) as n from events group by all"


@query("q_stream_tumbling", _HOUR)
def q_stream_tumbling(spark, sf):
    return _local(streams.drain(streams.tumbling(event_stream(spark, sf)), "complete"))


@query("q_stream_late", f"select * from ({_HOUR}) where start + interval '1 hour' <= (select max(ts)::timestamp - interval '30 minutes' from events)")
def q_stream_late(spark, sf):
    """Append mode gives a window once the watermark has passed its end."""
    return _local(streams.drain(streams.tumbling(event_stream(spark, sf))))


@query("q_stream_sliding", "with w as (select unnest([0, 30]) as back) select time_bucket(interval '30 minutes', ts::timestamp) - to_minutes(back::int) as start, event_type, count(*) as n from events, w group by all")
def q_stream_sliding(spark, sf):
    return _local(streams.drain(streams.sliding(event_stream(spark, sf)), "complete"))


@query("q_stream_session", "with o as (select event_type, ts::timestamp as ts, coalesce(ts::timestamp - lag(ts::timestamp) over (partition by event_type order by ts) >= interval '10 minutes', true) as new from events), g as (select event_type, ts, sum(new::int) over (partition by event_type order by ts) as k from o) select min(ts) as start, event_type, count(*) as n from g group by event_type, k")
def q_stream_session(spark, sf):
    return _local(streams.drain(streams.sessions(event_stream(spark, sf)), "complete"))


def _local(df):
    return df.withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("q_stream_dedup", "select count(*) as n from events")
def q_stream_dedup(spark, sf):
    """Every event twice in a stream, once in the result."""
    e = event_stream(spark, sf)
    return streams.drain(streams.replayed(e.union(event_stream(spark, sf))).select("event_id")).agg(F.count("*").alias("n"))


@query("q_stream_static_join", "select event_type, count(*) as n from events where event_type in ('click', 'view') group by 1")
def q_stream_static_join(spark, sf):
    names = spark.createDataFrame([("click",), ("view",)], "event_type string")
    return streams.drain(streams.named(event_stream(spark, sf), names).groupBy("event_type").agg(F.count("*").alias("n")), "complete")


@query("q_stream_stream_join", "select a.event_id as id_a, b.event_id as id_b from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval '10 minutes' where a.event_type = 'view' and b.event_type = 'click'")
def q_stream_stream_join(spark, sf):
    return streams.drain(streams.followed(event_stream(spark, sf).where("event_type = 'view'"), event_stream(spark, sf).where("event_type = 'click'")))


@query("q_stream_state_rank", "with x as (select distinct event_type, epoch_us(ts) // 60000000 as x from events) select event_type, count(*) as n, count(distinct x // 64) as words, max(x) as last_minute from x group by 1")
def q_stream_state_rank(spark, sf):
    return streams.whole_bits(streams.drain(streams.running_bits(event_stream(spark, sf)), "update"))


@query("q_stream_append_count", COUNTED)
def q_stream_append_count(spark, sf):
    """An index grown by micro-batches counts as one built at once."""
    from symrank.sources.tables import patterns

    path = f"{shared_dir(spark)}/grown-{uuid.uuid4().hex}"
    docs = table(spark, sf, "documents", "doc_id", "text")
    docs.repartition(3).write.parquet(f"{path}/in")
    stream = spark.readStream.schema(docs.schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/in")
    streams.grow_index(stream, path)
    return streams.grown(spark, path).count(patterns(corpus(spark, sf, "all"), 50_000)).where("n > 0")


__all__ = ["B", "ORACLE_SQL", "QUERIES"]
