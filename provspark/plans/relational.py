"""The relational surface that users of the audit need around it: scans, joins, aggregates, windows, set operations and functions, each with its DuckDB twin."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from provspark.core import query
from provspark.functions import columns as C
from provspark.sources import exchange
from provspark.sources.tables import load, stored

# --- scans, filters, projections ---------------------------------------------------------------------------------


@query("scan_prune", "select doc_id, n_chars from documents where lang = 'de' and n_chars > 1000")
def _(s, d):
    return load(s, d, "documents").filter("lang = 'de' and n_chars > 1000").select("doc_id", "n_chars")


@query("filter_docs", "select doc_id, lang, source from documents where lang in ('en', 'fr') and n_chars between 200 and 2000 and source like 'src1%' and regexp_matches(text, '[0-9]{4}')")
def _(s, d):
    return load(s, d, "documents").filter(F.col("lang").isin("en", "fr") & F.col("n_chars").between(200, 2000) & F.col("source").like("src1%") & F.col("text").rlike("[0-9]{4}")).select("doc_id", "lang", "source")


@query("filter_nullsafe", "select d.doc_id, l.quality is not distinct from 1 as good from documents d left join labels l using (doc_id)")
def _(s, d):
    return load(s, d, "documents").join(load(s, d, "labels"), "doc_id", "left").select("doc_id", F.col("quality").eqNullSafe(1).alias("good"))


for _kind in ("json", "csv", "orc", "xml"):
    query(f"io_roundtrip_{_kind}", "select doc_id, quality, toxic from labels")(lambda s, d, kind=_kind: exchange.round_trip(load(s, d, "labels"), kind))


@query("io_roundtrip_text", "select doc_id || ':' || quality as value from labels")
def _(s, d):
    return exchange.round_trip(load(s, d, "labels").select(F.concat_ws(":", "doc_id", "quality").alias("value")), "text")


@query("bank_write_read", "select lang, count(*) as n from documents where lang in ('en', 'de') group by all")
def _(s, d):
    return exchange.partitioned(load(s, d, "documents").select("doc_id", "lang"), ["lang"], 500).filter(F.col("lang").isin("en", "de")).groupBy("lang").agg(F.count(F.lit(1)).alias("n"))


# --- joins -------------------------------------------------------------------------------------------------------


@query("join_broadcast", "select n_name, count(*) as n from customer join nation on c_nationkey = n_nationkey group by all")
def _(s, d):
    return load(s, d, "customer").join(F.broadcast(load(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))


for _hint in ("merge", "shuffle_hash"):
    query(f"join_{_hint}", "select o_orderstatus, count(*) as n from lineitem join orders on l_orderkey = o_orderkey group by all")(
        lambda s, d, hint=_hint: load(s, d, "lineitem").join(load(s, d, "orders").hint(hint), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n")))


@query("join_theta_cosine", "select a.vec_id as a, b.vec_id as b from embeddings a, embeddings b where a.vec_id < b.vec_id and list_inner_product(a.embedding::double[], b.embedding::double[]) / sqrt(list_inner_product(a.embedding::double[], a.embedding::double[]) * list_inner_product(b.embedding::double[], b.embedding::double[])) > 0.3")
def _(s, d):
    e = load(s, d, "embeddings")
    a, b = e.select(F.col("vec_id").alias("a"), F.col("embedding").alias("x")), e.select(F.col("vec_id").alias("b"), F.col("embedding").alias("y"))
    return a.join(b, F.col("a") < F.col("b")).filter(C.cosine(F.col("x"), F.col("y")) > 0.3).select("a", "b")


@query("join_span_overlap", "select a.l_orderkey, a.l_linenumber as a, b.l_linenumber as b from lineitem a join lineitem b on a.l_orderkey = b.l_orderkey and a.l_linenumber < b.l_linenumber and a.l_shipdate <= b.l_shipdate + interval 3 day and b.l_shipdate <= a.l_shipdate + interval 3 day")
def _(s, d):
    x = load(s, d, "lineitem").select("l_orderkey", "l_linenumber", "l_shipdate")
    a, b = x.alias("a"), x.alias("b")
    near = (F.col("a.l_shipdate") <= F.col("b.l_shipdate") + F.expr("interval 3 day")) & (F.col("b.l_shipdate") <= F.col("a.l_shipdate") + F.expr("interval 3 day"))
    return a.join(b, (F.col("a.l_orderkey") == F.col("b.l_orderkey")) & (F.col("a.l_linenumber") < F.col("b.l_linenumber")) & near).select("a.l_orderkey", F.col("a.l_linenumber").alias("a"), F.col("b.l_linenumber").alias("b"))


@query("join_asof_events", "select e.event_id, p.event_id as last_purchase from events e asof left join (select user_id, ts, max(event_id) as event_id from events where event_type = 'purchase' group by all) p on e.user_id = p.user_id and e.ts >= p.ts")
def _(s, d):
    return as_of(load(s, d, "events"))


def as_of(events):
    """Each event with its user's last purchase at or before it: a running last value within the user's events, so no pairs are made. A user's events are one window; there are many users."""
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, 0)
    buys = F.when(F.col("event_type") == "purchase", F.struct("ts", "event_id"))
    return events.select("event_id", F.max(buys).over(w)["event_id"].alias("last_purchase"))


for _type, _duck in {"left_semi": "semi", "left_anti": "anti"}.items():
    query(f"join_{_duck}", f"select doc_id, lang from documents {_duck} join labels using (doc_id)")(lambda s, d, how=_type: load(s, d, "documents").join(load(s, d, "labels"), "doc_id", how).select("doc_id", "lang"))


@query("join_full", "select coalesce(d.doc_id, p.page_id) as id, d.doc_id is not null as in_documents, p.page_id is not null as in_pages from documents d full join pages p on d.doc_id = p.page_id")
def _(s, d):
    a, b = load(s, d, "documents").select("doc_id"), load(s, d, "pages").select("page_id")
    return a.join(b, a["doc_id"] == b["page_id"], "full").select(F.coalesce("doc_id", "page_id").alias("id"), F.col("doc_id").isNotNull().alias("in_documents"), F.col("page_id").isNotNull().alias("in_pages"))


@query("join_lateral_topk", "select c_custkey, o.o_orderkey from customer c, lateral (select o_orderkey from orders where o_custkey = c.c_custkey order by o_orderkey limit 2) o")
def _(s, d):
    load(s, d, "customer").createOrReplaceTempView("rel_customer")
    load(s, d, "orders").createOrReplaceTempView("rel_orders")
    return s.sql("select c_custkey, o.o_orderkey from rel_customer c, lateral (select o_orderkey from rel_orders where o_custkey = c.c_custkey order by o_orderkey limit 2) o")


# --- aggregates --------------------------------------------------------------------------------------------------


@query("agg_basic", "select l_returnflag, l_linestatus, count(*) as n, round(sum(l_quantity), 2) as qty, round(avg(l_discount), 6) as disc, min(l_shipdate)::date::varchar as first, max(l_shipdate)::date::varchar as last, max_by(l_orderkey, (l_extendedprice, l_orderkey, l_linenumber)) as top, count_if(l_tax > 0.04) as taxed, round(stddev_samp(l_quantity), 6) as sd, round(corr(l_quantity, l_extendedprice), 6) as r from lineitem group by all")
def _(s, d):
    return load(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(
        F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("qty"), F.round(F.avg("l_discount"), 6).alias("disc"), F.min("l_shipdate").cast("date").cast("string").alias("first"), F.max("l_shipdate").cast("date").cast("string").alias("last"),
        F.max_by("l_orderkey", F.struct("l_extendedprice", "l_orderkey", "l_linenumber")).alias("top"), F.count_if(F.col("l_tax") > 0.04).alias("taxed"), F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"))


@query("agg_distinct", "select source, count(distinct lang) as langs, count(distinct text) as texts from documents group by all")
def _(s, d):
    return load(s, d, "documents").groupBy("source").agg(F.count_distinct("lang").alias("langs"), F.count_distinct("text").alias("texts"))


@query("agg_distinct_approx")
def _(s, d):
    return load(s, d, "documents").groupBy("source").agg(F.approx_count_distinct("text").alias("texts"), F.hll_sketch_estimate(F.hll_sketch_agg(F.xxhash64("text"))).alias("texts_hll"))


@query("agg_percentile", "select lang, quantile_cont(n_chars, 0.5) as p50, quantile_cont(n_chars, 0.9) as p90 from documents group by all")
def _(s, d):
    return load(s, d, "documents").groupBy("lang").agg(F.percentile("n_chars", F.lit(0.5)).alias("p50"), F.percentile("n_chars", F.lit(0.9)).alias("p90"))


@query("agg_percentile_approx")
def _(s, d):
    return load(s, d, "documents").groupBy("lang").agg(F.percentile_approx("n_chars", 0.5).alias("p50"))


_DL = "documents join labels using (doc_id)"
for _op in ("cube", "rollup"):
    query(f"agg_{_op}", f"select lang, quality, count(*) as n from {_DL} group by {_op}(lang, quality)")(lambda s, d, op=_op: getattr(load(s, d, "documents").join(load(s, d, "labels"), "doc_id"), op)("lang", "quality").agg(F.count(F.lit(1)).alias("n")))


@query("agg_gsets", f"select lang, source, quality, count(*) as n from {_DL} group by grouping sets ((lang, quality), (source), ())")
def _(s, d):
    x = load(s, d, "documents").join(load(s, d, "labels"), "doc_id")
    return x.groupingSets([["lang", "quality"], ["source"], []], "lang", "source", "quality").agg(F.count(F.lit(1)).alias("n"))


@query("agg_pivot", "select source, count(*) filter (lang = 'en') as en, count(*) filter (lang = 'de') as de, count(*) filter (lang = 'fr') as fr, count(*) filter (lang = 'es') as es from documents group by all")
def _(s, d):
    x = load(s, d, "documents").groupBy("source").pivot("lang", ["en", "de", "fr", "es"]).agg(F.count(F.lit(1)))
    return x.na.fill(0)


@query("agg_unpivot", "select doc_id, name, value from (select doc_id, quality, toxic from labels) unpivot (value for name in (quality, toxic))")
def _(s, d):
    return load(s, d, "labels").unpivot("doc_id", ["quality", "toxic"], "name", "value")


@query("agg_lists", "select source, string_agg(doc_id::varchar, ',' order by doc_id) as ids from documents group by all")
def _(s, d):
    return load(s, d, "documents").groupBy("source").agg(F.array_join(F.transform(F.sort_array(F.collect_list("doc_id")), lambda x: x.cast("string")), ",").alias("ids"))


# --- windows, order, sets, samples -------------------------------------------------------------------------------


@query("win_rank", "select doc_id, row_number() over w as rn, rank() over v as rk, dense_rank() over v as dr, ntile(4) over w as q, round(percent_rank() over v, 9) as pr, round(cume_dist() over v, 9) as cd from documents window w as (partition by source order by n_chars desc, doc_id), v as (partition by source order by n_chars desc)")
def _(s, d):
    v = Window.partitionBy("source").orderBy(F.desc("n_chars"))
    w = Window.partitionBy("source").orderBy(F.desc("n_chars"), "doc_id")
    return load(s, d, "documents").select("doc_id", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("q"), F.round(F.percent_rank().over(v), 9).alias("pr"), F.round(F.cume_dist().over(v), 9).alias("cd"))


@query("win_analytic", "select event_id, lag(event_id) over w as before, lead(event_id) over w as after, first_value(event_id) over w as first, nth_value(event_id, 2) over (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following) as second from events window w as (partition by user_id order by ts, event_id)")
def _(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return load(s, d, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"), F.first("event_id").over(w).alias("first"), F.nth_value("event_id", 2).over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("second"))


@query("win_smooth", "select test_id, t, round(avg(gamma) over (partition by test_id order by t rows between 2 preceding and 2 following) / 1e9, 9) as smooth from gamma")
def _(s, d):
    from provspark.core import gamma

    w = Window.partitionBy("test_id").orderBy("t").rowsBetween(-2, 2)
    return gamma(s, d).select("test_id", "t", F.round(F.avg("gamma").over(w) / 1e9, 9).alias("smooth"))


@query("win_running", "select seq_id, cast(sum(mass) over (order by mass desc, seq_id rows between unbounded preceding and current row) as bigint) as upto from mass")
def _(s, d):
    from provspark.core import mass

    w = Window.orderBy(F.desc("mass"), "seq_id").rowsBetween(Window.unboundedPreceding, 0)  # over sequences that a test retrieved
    return mass(s, d).select("seq_id", F.sum("mass").over(w).alias("upto"))


@query("win_range", "select event_id, count(*) over (partition by user_id order by epoch_us(ts) range between 3600000000 preceding and current row) as last_hour from events")
def _(s, d):
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-3_600_000_000, 0)
    return load(s, d, "events").withColumn("us", F.unix_micros("ts")).select("event_id", F.count(F.lit(1)).over(w).alias("last_hour"))


@query("topk_docs", "select doc_id, n_chars from documents order by n_chars desc, doc_id limit 20")
def _(s, d):
    return load(s, d, "documents").select("doc_id", "n_chars").orderBy(F.desc("n_chars"), "doc_id").limit(20)


@query("topk_ties", "select doc_id, source from (select *, rank() over (partition by source order by n_chars desc) as r from documents) where r <= 3")
def _(s, d):
    w = Window.partitionBy("source").orderBy(F.desc("n_chars"))
    return load(s, d, "documents").withColumn("r", F.rank().over(w)).filter("r <= 3").select("doc_id", "source")


@query("limit_offset", "select doc_id from documents order by n_chars, doc_id limit 20 offset 40")
def _(s, d):
    return load(s, d, "documents").orderBy("n_chars", "doc_id").offset(40).limit(20).select("doc_id")


_SETS = {"union_all": ("union all", "unionAll"), "intersect": ("intersect", "intersect"), "intersect_all": ("intersect all", "intersectAll"), "except": ("except", "subtract"), "except_all": ("except all", "exceptAll")}
for _name, (_sql, _method) in _SETS.items():
    query(f"set_{_name}", f"select quality as x from labels {_sql} select toxic as x from labels")(lambda s, d, m=_method: getattr(load(s, d, "labels").select(F.col("quality").alias("x")), m)(load(s, d, "labels").select(F.col("toxic").alias("x"))))


@query("sample_hash", "select doc_id from documents where substr(md5('5|' || doc_id), 1, 1) < '4'")
def _(s, d):
    return load(s, d, "documents").filter(C.draw(5, "doc_id") < 0x4000).select("doc_id")


# --- functions ---------------------------------------------------------------------------------------------------


@query("fn_string", "select doc_id, upper(lang) || '/' || trim(source) as k, regexp_replace(substr(text, 1, 40), '[aeiou]', '_', 'g') as masked, regexp_extract(text, '([0-9]+)', 1) as digits, strpos(text, 'the') as at, levenshtein(lang, source) as lev, md5(text) as h, length(text) as n, translate(substr(text, 1, 10), 'abc', 'xyz') as tr, len(regexp_extract_all(text, '[A-Z]')) as caps from documents")
def _(s, d):
    t = F.col("text")
    return load(s, d, "documents").select(
        "doc_id", F.concat_ws("/", F.upper("lang"), F.trim("source")).alias("k"), F.regexp_replace(F.substring(t, 1, 40), "[aeiou]", "_").alias("masked"), F.regexp_extract(t, "([0-9]+)", 1).alias("digits"), F.instr(t, "the").alias("at"), F.levenshtein("lang", "source").alias("lev"), F.md5(t).alias("h"), F.length(t).alias("n"),
        F.translate(F.substring(t, 1, 10), "abc", "xyz").alias("tr"), F.regexp_count(t, F.lit("[A-Z]")).alias("caps"))


@query("fn_date", "select o_orderkey, date_trunc('month', o_orderdate)::date::varchar as m, date_diff('day', date '1992-01-01', o_orderdate::date) as days, (o_orderdate::date + 30)::varchar as due, epoch_us(o_orderdate) as us, year(o_orderdate) as y, dayofweek(o_orderdate) + 1 as dow from orders")
def _(s, d):
    o = F.col("o_orderdate")
    return load(s, d, "orders").select("o_orderkey", F.date_trunc("month", o).cast("date").cast("string").alias("m"), F.datediff(o, F.lit("1992-01-01")).alias("days"), F.date_add(o, 30).cast("string").alias("due"), F.unix_micros(o).alias("us"), F.year(o).alias("y"), F.dayofweek(o).alias("dow"))


@query("fn_math", "select l_orderkey, l_linenumber, round(sqrt(l_extendedprice), 6) as r, cast(floor(l_tax * 100) as bigint) as f, round(ln(l_quantity), 6) as l, round(exp(l_discount), 6) as e, greatest(l_quantity, 10) as g, least(l_quantity, 10) as s, l_orderkey % 7 as m, xor(l_partkey, l_suppkey) as b from lineitem")
def _(s, d):
    return load(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.round(F.sqrt("l_extendedprice"), 6).alias("r"), F.floor(F.col("l_tax") * 100).alias("f"), F.round(F.log("l_quantity"), 6).alias("l"), F.round(F.exp("l_discount"), 6).alias("e"), F.greatest("l_quantity", F.lit(10)).alias("g"), F.least("l_quantity", F.lit(10)).alias("s"), F.pmod("l_orderkey", F.lit(7)).alias("m"), F.col("l_partkey").bitwiseXOR(F.col("l_suppkey")).alias("b"))


@query("fn_array", "select item_id, len(ts) as n, array_to_string(list_sort(list_distinct(ts)), ' ') as words, list_aggregate(list_transform(ts, lambda x: length(x)), 'sum')::bigint as chars, array_to_string(ts[2:4], ' ') as some from (select item_id, list_filter(string_split_regex(lower(text), '[^a-z]+'), lambda x: x <> '') as ts from benchmark)")
def _(s, d):
    x = load(s, d, "benchmark").select("item_id", C.tokens(F.col("text"), "[^a-z]+").alias("ts"))
    return x.select("item_id", F.size("ts").alias("n"), F.array_join(F.sort_array(F.array_distinct("ts")), " ").alias("words"), F.aggregate("ts", F.lit(0).cast("long"), lambda a, t: a + F.length(t)).alias("chars"), F.array_join(F.slice("ts", 2, 3), " ").alias("some"))


@query("fn_map", "select doc_id, map_extract(m, 'lang')[1] as lang, cardinality(m) as n from (select doc_id, map(['lang', 'source'], [lang, source]) as m from documents)")
def _(s, d):
    m = F.map_from_arrays(F.array(F.lit("lang"), F.lit("source")), F.array("lang", "source"))
    return load(s, d, "documents").select("doc_id", F.element_at(F.map_filter(m, lambda k, v: k == "lang"), "lang").alias("lang"), F.size(m).alias("n"))


@query("fn_json", "select event_id, json_extract_string(props, '$.' || json_keys(props)[1]) as first from events")
def _(s, d):
    k = F.json_object_keys("props")[0]
    return load(s, d, "events").select("event_id", F.element_at(F.from_json("props", "map<string,string>"), k).alias("first"))


@query("fn_html_title", "select page_id, regexp_extract(html, '(?is)<title>(.*?)</title>', 1) as title from pages")
def _(s, d):
    return load(s, d, "pages").select("page_id", C.page_title(F.col("html")).alias("title"))


_HTML = "html"
for _p in (r"(?s)<!--.*?-->", r"(?is)<script.*?</script>", r"(?is)<style.*?</style>", r"(?s)<[^>]*>"):
    _HTML = f"regexp_replace({_HTML}, '{_p}', ' ', 'g')"
for _e, _c in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "''"), ("&nbsp;", " "), ("&amp;", "&")):
    _HTML = f"replace({_HTML}, '{_e}', '{_c}')"


@query("fn_html_text", f"select page_id, md5(trim(regexp_replace({_HTML}, '[ \\t\\r\\n]+', ' ', 'g'))) as h from pages")
def _(s, d):
    return load(s, d, "pages").select("page_id", F.md5(C.page_text(F.col("html"))).alias("h"))


# --- SQL, user-defined functions, quality ------------------------------------------------------------------------


@query("sql_exists", "select c_custkey from customer c where exists (select 1 from orders o where o.o_custkey = c.c_custkey and o.o_totalprice > 100000)")
def _(s, d):
    load(s, d, "customer").createOrReplaceTempView("rel_customer")
    load(s, d, "orders").createOrReplaceTempView("rel_orders")
    return s.sql("select c_custkey from rel_customer c where exists (select 1 from rel_orders o where o.o_custkey = c.c_custkey and o.o_totalprice > 100000)")


@query("sql_scalar", "select doc_id from documents where n_chars > (select avg(n_chars) from documents)")
def _(s, d):
    load(s, d, "documents").createOrReplaceTempView("rel_documents")
    return s.sql("select doc_id from rel_documents where n_chars > (select avg(n_chars) from rel_documents)")


_RECURSIVE = "r(n, total) as (select n, c from {c} where n = 1 union all select r.n + 1, r.total + x.c from r join {c} x on x.n = r.n + 1 where r.n < 50) select n, total from r"
_BY_QUANTITY = "select cast(l_quantity as int) as n, count(*) as c from lineitem group by 1"


@query("sql_recursive", f"with recursive c as ({_BY_QUANTITY}), {_RECURSIVE.format(c='c')}")
def _(s, d):
    """How many line items have a quantity of n or less, by recursion over n. The counts are stored, as every step of a recursion would count all rows again."""
    load(s, d, "lineitem").createOrReplaceTempView("lineitem_all")
    stored(s.sql(_BY_QUANTITY.replace("from lineitem", "from lineitem_all")), "quantities").createOrReplaceTempView("quantities")
    return s.sql(f"with recursive {_RECURSIVE.format(c='quantities')}")


@query("udf_cosine", "select a.vec_id, cast(floor(list_inner_product(a.embedding::double[], b.embedding::double[]) / sqrt(list_inner_product(a.embedding::double[], a.embedding::double[]) * list_inner_product(b.embedding::double[], b.embedding::double[])) * 1e6 + 0.5) as bigint) as c from embeddings a join embeddings b on b.vec_id = a.vec_id + 1")
def _(s, d):
    from provspark.functions.udfs import fp_cosine

    e = load(s, d, "embeddings")
    b = e.select((F.col("vec_id") - 1).alias("vec_id"), F.col("embedding").alias("next"))
    return e.join(b, "vec_id").select("vec_id", F.floor(fp_cosine("embedding", "next") * 1e6 + 0.5).alias("c"))


@query("udaf_vec_mean", "select label, cast(floor(sum(embedding[1]::double) / count(*) * 1e6 + 0.5) as bigint) as first from embeddings group by all")
def _(s, d):
    from provspark.functions.udfs import vec_mean

    return load(s, d, "embeddings").groupBy("label").agg(vec_mean("embedding").alias("m")).select("label", F.floor(F.col("m")[0] * 1e6 + 0.5).alias("first"))


@query("udtf_tokens", "select item_id, q.pos as pos, q.tok as tok from benchmark join q on q.seq = item_id")
def _(s, d):
    from provspark.functions.udfs import register

    register(s)
    load(s, d, "benchmark").createOrReplaceTempView("rel_benchmark")
    return s.sql("select item_id, pos, tok from rel_benchmark, lateral fp_tokens(text)")


@query("dq_duplicates", "select text, count(*) as n from documents group by text having count(*) > 1")
def _(s, d):
    return load(s, d, "documents").groupBy("text").agg(F.count(F.lit(1)).alias("n")).filter("n > 1")


@query("dq_constraints", "select count(*) filter (doc_id is null) as null_ids, count(*) filter (length(text) <> n_chars) as wrong_lengths, count(*) - count(distinct doc_id) as repeated_ids, (select count(*) from labels anti join documents using (doc_id)) as orphans from documents")
def _(s, d):
    docs, labels = load(s, d, "documents"), load(s, d, "labels")
    orphans = labels.join(docs, "doc_id", "left_anti").agg(F.count(F.lit(1)).alias("orphans"))
    return docs.agg(F.count_if(F.col("doc_id").isNull()).alias("null_ids"), F.count_if(F.length("text") != F.col("n_chars")).alias("wrong_lengths"), (F.count(F.lit(1)) - F.count_distinct("doc_id")).alias("repeated_ids")).crossJoin(orphans)
