"""URL filtering: rules given by hand, and association rules mined from URLs with a label.

Only DataFrame and SQL operations. A URL's host runs from the first `://` to `/`, `?`, `#` or the end, its path from there
to `?`, `#` or the end; a null or one without `://` has neither. A given rule (host, path, verdict) fits its host and
all subdomains where the path starts with its own; the longest that fits wins.

Tokens of a URL are its host's labels (`h:`), the last two of them (`s:`) and path segments without digits (`p:`). The given rules label URLs: those that a blocking rule decides are blocked, and all others
count as not blocked, so that a token isn't held to be bad because the only labelled URLs with it are. A mined rule is a set of at most MOST_TOKENS tokens of whose URLs, labelled or not, the share
CONFIDENCE or more is blocked, these being a share SUPPORT of all URLs or more; rules that contain another are pruned, as they add nothing. Rules meet URLs through an inverted index from
token to rules: a rule matches if as many tokens as it has are found. URLs that no rule matches are allowed.

Mining is FP-growth, once among blocked URLs and once among all, over the tokens that SUPPORT allows: a set that is frequent in the first is so in the second, which gives its confidence. As FP-growth lists
all subsets of a URL's tokens, sets are counted level by level instead where a URL has more than WIDEST of these tokens: one token more each time, a set going on only if it is frequent and no rule
yet. Both give the same rules. Where no URL is blocked, nothing is mined. Rows are kept as they are, repeated ones and nulls too, and URLs of any length are read whole; an empty table gives an empty one. Of
pages only page_id and url are read by the query; judge() keeps all columns and takes host, path, rule and verdict for its own names.
"""

from __future__ import annotations

from math import ceil

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from provspark.llm.common import durable, fresh

#: The given rules, fixed by the query's contract: host, start of path, verdict.
RULES = [("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow")]
SUPPORT, CONFIDENCE, MOST_TOKENS = 0.002, 0.9, 3
#: Frequent tokens of a URL up to which FP-growth mines: 2 ** 16 sets of one URL.
WIDEST = 16
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_and_path(url: Column) -> tuple[Column, Column]:
    text = F.coalesce(url.cast("string"), F.lit(""))
    at = F.instr(text, "://")
    rest = F.when(at > 0, F.substring(text, at + 3, F.length(text))).otherwise("")
    host = F.regexp_extract(rest, "^[^/?#]*", 0)
    return F.translate(host, _UPPER, _LOWER), F.regexp_extract(F.substring(rest, F.length(host) + 1, F.length(rest)), "^[^?#]*", 0)


def given(host: Column, path: Column, rules: list[tuple[str, str, str]]) -> tuple[Column, Column]:
    """Name (like `net/`) and verdict of the longest given rule that fits; null where none does."""
    name = verdict = F.lit(None).cast("string")
    for h, p, v in sorted(rules, key=lambda r: (len(r[0]) + len(r[1]), r)):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        name, verdict = F.when(fits, F.lit(h + p)).otherwise(name), F.when(fits, F.lit(v)).otherwise(verdict)
    return name, verdict


def tokens(host: Column, path: Column) -> Column:
    labels = F.filter(F.split(host, r"\."), lambda x: x != "")
    last = F.when(F.size(labels) >= 2, F.array(F.concat(F.lit("s:"), F.array_join(F.slice(labels, -2, 2), ".")))).otherwise(F.array().cast("array<string>"))
    parts = F.filter(F.split(path, "/"), lambda x: (x != "") & ~F.regexp_like(x, F.lit("[0-9]")))
    return F.array_distinct(F.concat(F.transform(labels, lambda x: F.concat(F.lit("h:"), x)), last, F.transform(parts, lambda x: F.concat(F.lit("p:"), x))))


def mine(labelled: DataFrame, support: float = SUPPORT, confidence: float = CONFIDENCE, most_tokens: int = MOST_TOKENS, widest: int = WIDEST) -> DataFrame:
    """(tokens, n, n_blocked) of the rules. labelled: tokens (array of distinct strings), blocked (boolean)."""
    rows = durable(labelled.select("tokens", F.coalesce("blocked", F.lit(False)).alias("blocked")), "labelled")
    total = rows.count()
    empty = rows.sparkSession.createDataFrame([], "tokens array<string>, n long, n_blocked long")
    if not total:
        return empty
    often = max(1, ceil(support * total - 1e-9))
    seen = rows.filter("blocked").select(F.explode("tokens").alias("t")).groupBy("t").agg(F.count(F.lit(1)).alias("k")).filter(F.col("k") >= often)
    known = F.broadcast(seen.agg(F.collect_list("t").alias("known")))  # tokens of a URL / support, at most
    sets = durable(rows.crossJoin(known).select("blocked", F.array_sort(F.array_intersect("tokens", "known")).alias("all")).filter("size(all) > 0"), "tokens")
    width = sets.agg(F.max(F.size("all"))).first()[0]
    if width is None:
        return empty
    rules = _grown(sets, often, confidence, most_tokens) if width <= widest else _levels(sets, often, confidence, most_tokens)
    rules = durable(rules, "rules")
    less = rules.select(F.col("tokens").alias("other"))
    return rules.join(less, (F.size("other") < F.size("tokens")) & (F.size(F.array_except("other", "tokens")) == 0), "left_anti")


def _grown(sets: DataFrame, often: int, confidence: float, most_tokens: int) -> DataFrame:
    def frequent(some: DataFrame, name: str) -> DataFrame:
        n = some.count()
        found = FPGrowth(itemsCol="all", minSupport=min(1.0, (often - 0.5) / max(n, 1))).fit(some.select("all")).freqItemsets
        return found.filter(F.size("items") <= most_tokens).select(F.array_sort("items").alias("tokens"), F.col("freq").alias(name))

    blocked = sets.filter("blocked")
    both = frequent(blocked, "n_blocked").join(frequent(sets, "n"), "tokens")
    return both.filter(F.col("n_blocked") >= confidence * F.col("n")).select("tokens", "n", "n_blocked")


def _levels(sets: DataFrame, often: int, confidence: float, most_tokens: int) -> DataFrame:
    rules = sets.sparkSession.createDataFrame([], "tokens array<string>, n long, n_blocked long")
    now = sets.groupBy("all").agg(F.count(F.lit(1)).alias("n"), F.count_if("blocked").alias("k")).withColumn("tokens", F.array().cast("array<string>"))
    for level in range(most_tokens):
        more = F.explode(F.filter("all", lambda t: F.lit(True) if not level else t > F.element_at("tokens", -1)))
        now = now.withColumn("t", more).select("all", "n", "k", F.concat("tokens", F.array("t")).alias("tokens"))
        found = now.groupBy("tokens").agg(F.sum("n").alias("n"), F.sum("k").alias("n_blocked")).filter(F.col("n_blocked") >= often)
        found = durable(found.withColumn("sure", F.col("n_blocked") >= confidence * F.col("n")), f"sets{level}")
        rules = rules.unionByName(found.filter("sure").drop("sure"))
        now = now.join(found.filter("not sure").select("tokens"), "tokens", "left_semi")
    return rules


def matched(urls: DataFrame, rules: DataFrame) -> DataFrame:
    """The distinct urls that a rule matches. urls: url, tokens."""
    index = rules.select(F.array_join("tokens", "\x01").alias("rule"), F.size("tokens").alias("need"), F.explode("tokens").alias("t"))
    hits = urls.select("url", F.explode("tokens").alias("t")).join(index, "t")
    return hits.groupBy("url", "rule", "need").agg(F.count_distinct("t").alias("n")).filter("n = need").select("url").distinct()


def judge(pages: DataFrame, rules: list[tuple[str, str, str]] = RULES, learned: DataFrame | None = None) -> DataFrame:
    """pages with host, path, rule and verdict. learned: mined rules; by default they are mined here."""
    host, path = host_and_path(F.col("url"))
    x, given_, hit_ = pages.withColumns({"host": host, "path": path}), fresh(pages, "given"), fresh(pages, "hit")
    name, verdict = given(F.col("host"), F.col("path"), rules)
    x = x.withColumns({"rule": name, given_: verdict})
    toks = tokens(F.col("host"), F.col("path"))
    if learned is None:
        learned = mine(x.filter("host <> ''").select(toks.alias("tokens"), (F.col(given_) == "block").alias("blocked")))
    free = x.filter("rule is null and host <> ''").select("url", toks.alias("tokens"))
    hit = matched(free, learned).select(F.col("url").alias(hit_))
    x = x.join(hit, (x["url"] == hit[hit_]) & x["rule"].isNull(), "left")
    return x.withColumn("verdict", F.coalesce(given_, F.when(F.col(hit_).isNotNull(), "block").otherwise("allow"))).drop(given_, hit_)


def query(pages: DataFrame) -> DataFrame:
    return judge(pages.select("page_id", "url")).select("page_id", "host", "path", "rule", "verdict")


def oracle_sql() -> str:
    """The same for DuckDB: sets of tokens counted by joins."""
    fits = lambda h, p: f"((host = '{h}' or ends_with(host, '.{h}')) and starts_with(path, '{p}'))"
    longest = sorted(RULES, key=lambda r: -len(r[0]) - len(r[1]))
    case = lambda pick: "case " + " ".join(f"when {fits(h, p)} then '{pick(h, p, v)}'" for h, p, v in longest) + " end"
    from_ = lambda k: " join ".join(f"tok t{i}" + (f" on t{i}.r = t0.r and t{i}.t > t{i - 1}.t" if i else "") for i in range(k))
    sets = " union all ".join(f"select [{', '.join(f't{i}.t' for i in range(k))}] as ts, count(*) as n, count(*) filter (t0.verdict = 'block') as k from {from_(k)} group by all" for k in range(1, MOST_TOKENS + 1))
    return f"""with cut as (select row_number() over () as r, page_id, case when strpos(url, '://') > 0 then substr(url, strpos(url, '://') + 3) else '' end as rest from pages),
h as (select r, page_id, rest, regexp_extract(rest, '^[^/?#]*') as raw from cut),
p as (select r, page_id, translate(raw, '{_UPPER}', '{_LOWER}') as host, regexp_extract(substr(rest, length(raw) + 1), '^[^?#]*') as path from h),
g as (select *, {case(lambda h, p, v: h + p)} as rule, {case(lambda h, p, v: v)} as verdict from p),
l as (select *, list_filter(string_split(host, '.'), lambda x: x <> '') as labels, list_filter(string_split(path, '/'), lambda x: x <> '' and not regexp_matches(x, '[0-9]')) as parts from g),
lists as materialized (select r, page_id, host, path, rule, verdict, list_distinct(list_concat(list_concat(list_transform(labels, lambda x: 'h:' || x), case when len(labels) >= 2 then ['s:' || labels[-2] || '.' || labels[-1]] else [] end), list_transform(parts, lambda x: 'p:' || x))) as ts from l),
n as (select count(*) as total from lists where host <> ''),
alltok as (select r, verdict, unnest(ts) as t from lists where host <> ''),
often as (select t from alltok, n where verdict = 'block' group by t, total having count(*) >= {SUPPORT} * total),
tok as materialized (select * from alltok where t in (select t from often)),
rules as materialized (select ts from ({sets}) s, n where k >= {SUPPORT} * total and k >= {CONFIDENCE} * s.n),
hit as (select distinct r from lists, rules where rule is null and host <> '' and list_has_all(lists.ts, rules.ts))
select page_id, host, path, rule, coalesce(verdict, case when hit.r is not null then 'block' else 'allow' end) as verdict from lists left join hit using (r)"""
