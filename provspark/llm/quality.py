"""Robust multivariate outliers: a minimum-covariance-determinant estimate for each language and source rejects texts whose
transformed statistics lie too far out by Mahalanobis distance.

Only DataFrame and SQL functions. Each text becomes one row of statistics in one pass without a shuffle. A statistic is a
logarithm of a rate (mean word length, and shares of symbols, capitals, other punctuation and repeated words), so texts of any length
compare, and is held as an integer in units of 1/1024; so all sums are exact and the result does not depend on their order.
The estimate starts at each group's medians and quartile ranges and then takes concentration steps: the share COVER of a
group's rows that are nearest by the last estimate give its next mean and covariance. One step is one aggregation by
(group, distance class), of a size that the number of groups bounds, then sums over those classes; a group may hold any share of
the rows. Variances have a floor (a share that is nearly always 0 would have none).

A group of (language, source) with fewer than LEAST rows is pooled with the other small ones of its language, those with
the small ones of all languages; where that too is small there is no verdict, and rows are kept. Null language or
source counts as empty. A null text has no words and so fails the base rules. Repeated rows count as often as they occur.
An empty table gives an empty one. Other columns of the input play no part.
"""

from __future__ import annotations

from collections.abc import Callable
from math import exp, lgamma, log

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from provspark.llm.common import durable

SPACES = r"[\x20\x09-\x0D]+"
SYMBOLS = "#*$%&|<>"
OTHER_MARKS = "!?;:=@~^_+/\\[]{}()\"-"
UNIT = 1024
#: Base rules of the query's contract: fewest words, and most words in repeated windows out of 100.
FEWEST_WORDS, MOST_REPEATED = 50, 50
COVER, LEAST, STEPS = 0.6, 50, 5
#: Least standard deviation of each statistic, and the squared distance beyond which a text is rejected.
FLOORS, CUTOFF = (0.12, 0.35, 0.4, 0.45, 0.9), 25.0
DIM = len(FLOORS)


def _let(x: Column, f: Callable[[Column], Column]) -> Column:
    """f(x) with x computed once for the row."""
    return F.transform(F.array(x), f)[0]


def _covered(ws: Column) -> Column:
    """Words that lie in a 3-word window found twice or more in the text."""

    def twice(s: Column) -> Column:
        return F.filter(s, lambda x, i: F.coalesce(F.get(s, i - 1)["h"] == x["h"], F.lit(False)) | F.coalesce(F.get(s, i + 1)["h"] == x["h"], F.lit(False)))

    hashed = F.sort_array(F.transform(F.sequence(F.lit(0), F.size(ws) - 3), lambda i: F.struct(F.xxhash64(F.get(ws, i), F.get(ws, i + 1), F.get(ws, i + 2)).alias("h"), i.alias("p"))))
    places = F.sort_array(F.transform(_let(hashed, twice), lambda x: x["p"]))
    zero = F.struct(F.lit(0).alias("n"), F.lit(-3).alias("last"))
    n = F.aggregate(places, zero, lambda a, p: F.struct((a["n"] + F.least(F.lit(3), p - a["last"])).alias("n"), p.alias("last")))["n"]
    return F.when(F.size(ws) >= 3, n).otherwise(0)


def with_statistics(docs: DataFrame) -> DataFrame:
    """docs with the base statistics (longs), n_capitals, n_marks and base_failed."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    count = lambda of: F.regexp_count(text, F.lit(f"[{of}]")).cast("long")
    words = F.filter(F.split(text, SPACES), lambda w: w != "")
    lines = F.filter(F.split(text, "\n"), lambda x: F.regexp_like(x, F.lit(r"[^\x20\x09-\x0D]")))
    x = docs.withColumn("_w", _let(words, lambda ws: F.struct(F.size(ws).cast("long").alias("n"), _covered(ws).cast("long").alias("r"))))
    x = x.withColumns({
        "n_words": F.col("_w.n"),
        "word_chars": F.length(text) - count(SPACES[1:-2]),
        "n_symbols": count(_of(SYMBOLS)),
        "n_dup_lines": _let(lines, lambda a: F.size(a) - F.size(F.array_distinct(a))).cast("long"),
        "n_repeat_words": F.col("_w.r"),
        "n_capitals": count("A-Z"),
        "n_marks": count(_of(OTHER_MARKS)),
    }).drop("_w")
    return x.withColumn("base_failed", (F.col("n_words") < FEWEST_WORDS) | (100 * F.col("n_repeat_words") > MOST_REPEATED * F.col("n_words")))


def _of(chars: str) -> str:
    return "".join(f"\\x{ord(c):02x}" for c in chars)


# From here on, SQL that Spark and DuckDB read alike; a step's table has a row for each group.


def _vector() -> str:
    chars, n = "greatest(word_chars, 1)", "greatest(n_words, 1)"
    rates = [f"cast({chars} as double) / {n}", *(f"1e0 + 100e0 * {c} / {d}" for c, d in (("n_symbols", chars), ("n_capitals", chars), ("n_marks", chars), ("n_repeat_words", n)))]
    return ", ".join(f"cast(floor(ln({r}) * {UNIT}e0 + 0.5e0) as bigint) as x{i}" for i, r in enumerate(rates))


def cells_sql(stats: str) -> str:
    return f"select coalesce(lang, '') as lang, coalesce(source, '') as source, count(*) as n from {stats} where not base_failed group by 1, 2"


def keys_sql(cells: str) -> str:
    return f"""select c.lang, c.source, case when c.n >= {LEAST} then concat('1', c.lang, '/', c.source) when l.n >= {LEAST} then concat('2', c.lang) else '3' end as g
from {cells} c left join (select lang, sum(n) as n from {cells} where n < {LEAST} group by lang) l on c.lang = l.lang"""


def vectors_sql(stats: str, keys: str) -> str:
    return f"select k.g, {_vector()} from {stats} s join {keys} k on coalesce(s.lang, '') = k.lang and coalesce(s.source, '') = k.source where not s.base_failed"


def _nested(select: str, levels: list[list[str]]) -> str:
    for level in levels:
        select = f"select *, {', '.join(level)} from ({select}) q"
    return select


def start_sql(vectors: str) -> str:
    """Medians, and quartile ranges over 1.349 (their ratio to the standard deviation of normal values)."""
    at = ", ".join(f"percentile_cont({q}) within group (order by x{i}) as q{i}_{int(100 * q)}" for i in range(DIM) for q in (0.25, 0.5, 0.75))
    means = ", ".join(f"q{i}_50 as m{i}, greatest((q{i}_75 - q{i}_25) / 1.349e0, {FLOORS[i] * UNIT}e0) as l{i}_{i}" for i in range(DIM))
    rest = ", ".join(f"cast(0 as double) as l{i}_{j}" for i in range(DIM) for j in range(i))
    return f"select g, n, {means}, {rest} from (select g, count(*) as n, {at} from {vectors} group by g) q"


def distance_sql(rows: str, alias: str = "d2") -> str:
    """rows (a select with x, m and l columns) with the squared Mahalanobis distance, by forward substitution."""
    levels = [[f"(x{i} - m{i}{''.join(f' - l{i}_{j} * y{j}' for j in range(i))}) / l{i}_{i} as y{i}"] for i in range(DIM)]
    return _nested(rows, [*levels, [f"{' + '.join(f'y{i} * y{i}' for i in range(DIM))} as {alias}"]])


def step_sql(vectors: str, last: str) -> str:
    """One concentration step: mean and lower triangular root of the covariance (with floor) of the nearest rows of each group."""
    sums = ", ".join([*(f"sum(x{i}) as s{i}" for i in range(DIM)), *(f"sum(x{i} * x{j}) as s{i}_{j}" for i in range(DIM) for j in range(i + 1))])
    names = [*(f"s{i}" for i in range(DIM)), *(f"s{i}_{j}" for i in range(DIM) for j in range(i + 1))]
    joined = f"select v.*, {', '.join(c for i in range(DIM) for c in (f'p.m{i}', *(f'p.l{i}_{j}' for j in range(i + 1))))} from {vectors} v join {last} p on v.g = p.g"
    classes = f"select g, cast(floor(ln(1e0 + d2) * 64) as bigint) as b, count(*) as n, {sums} from ({distance_sql(joined)}) d group by 1, 2"
    running = f"select g, b, n, {', '.join(names)}, sum(n) over (partition by g order by b) as upto, sum(n) over (partition by g) as total from ({classes}) c"
    near = f"select g, cast(max(total) as double) as n, cast(sum(n) as double) as h, {', '.join(f'cast(sum({x}) as double) as {x}' for x in names)} from ({running}) r where upto - n < {COVER} * total group by g"
    widen = consistency(DIM, COVER)
    levels = [[f"s{i} / h as m{i}" for i in range(DIM)], [f"(s{i}_{j} / h - m{i} * m{j}) * {widen}e0{f' + {(FLOORS[i] * UNIT) ** 2}e0' if i == j else ''} as c{i}_{j}" for i in range(DIM) for j in range(i + 1)]]
    for k in range(DIM):
        levels.append([f"sqrt(greatest(c{k}_{k}{''.join(f' - l{k}_{j} * l{k}_{j}' for j in range(k))}, 1.0)) as l{k}_{k}"])
        if k + 1 < DIM:
            levels.append([f"(c{i}_{k}{''.join(f' - l{i}_{j} * l{k}_{j}' for j in range(k))}) / l{k}_{k} as l{i}_{k}" for i in range(k + 1, DIM)])
    return f"select g, n, {', '.join(c for i in range(DIM) for c in (f'm{i}', *(f'l{i}_{j}' for j in range(i + 1))))} from ({_nested(near, levels)}) q"


def verdict_sql(stats: str, keys: str, last: str, columns: str) -> str:
    """columns of stats, d2 (null where a text failed the base rules or its group is too small) and kept."""
    params = ", ".join(c for i in range(DIM) for c in (f"p.m{i}", *(f"p.l{i}_{j}" for j in range(i + 1))))
    rows = f"select s.*, {_vector()}, {params} from (select *, coalesce(lang, '') as lang_, coalesce(source, '') as source_ from {stats}) s left join {keys} k on s.lang_ = k.lang and s.source_ = k.source left join (select * from {last} where n >= {LEAST}) p on k.g = p.g and not s.base_failed"
    return f"select {columns}, d2, (not base_failed and coalesce(d2 <= {CUTOFF}e0, true)) as kept from ({distance_sql(rows)}) z"


def consistency(p: int, share: float) -> float:
    """What makes the covariance of the nearest share of normal rows that of all: share over the chance that a chi-square with p + 2 degrees is below the share's quantile with p."""

    def cdf(x: float, k: int) -> float:
        term = total = 1.0
        for i in range(1, 400):
            term *= x / (k + 2 * i)
            total += term
        return exp(k / 2 * log(x / 2) - x / 2 - lgamma(k / 2 + 1)) * total

    lo, hi = 1e-9, 100.0
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if cdf(mid, p) < share else (lo, mid)
    return share / cdf(lo, p + 2)


def judge(stats: DataFrame, target: DataFrame | None = None) -> DataFrame:
    """stats: as with_statistics() gives it, from a table (it is read again in each step). Adds d2 and kept to its columns, or to those of target, rows with the same statistics and more."""
    spark = stats.sparkSession
    run = lambda sql, **frames: spark.sql(sql, **frames)
    cells = durable(run(cells_sql("{stats}"), stats=stats), "cells")
    keys = durable(run(keys_sql("{cells}"), cells=cells), "keys")
    vectors = durable(run(vectors_sql("{stats}", "{keys}"), stats=stats, keys=keys), "vectors")
    last = durable(run(start_sql("{vectors}"), vectors=vectors), "mcd")
    for _ in range(STEPS):
        last = durable(run(step_sql("{vectors}", "{last}"), vectors=vectors, last=last), "mcd")
    target = stats if target is None else target
    columns = ", ".join(f"`{c}`" for c in target.columns)
    return run(verdict_sql("{target}", "{keys}", "{last}", columns), target=target, keys=keys, last=last)


def reject_outliers(docs: DataFrame) -> DataFrame:
    """docs without the texts that the base rules or the outlier test reject; same columns. The statistics of each text are made twice, which spares a table of all texts."""
    own = {c: f"_{i}" for i, c in enumerate(docs.columns)}  # so that no name of docs clashes with a statistic
    stats = durable(with_statistics(docs.select("text", "lang", "source")).drop("text"), "quality")
    x = docs.select(*(F.col(f"`{c}`").alias(n) for c, n in own.items()), "text", "lang", "source")
    return judge(stats, with_statistics(x)).filter("kept").select(*(F.col(n).alias(c) for c, n in own.items()))


RESULT = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"]


def query(docs: DataFrame) -> DataFrame:
    stats = durable(with_statistics(docs.select("doc_id", "text", "lang", "source")).drop("text"), "quality")
    return judge(stats).select(*RESULT)


def oracle_sql() -> str:
    """The same for DuckDB: statistics by rows of words and lines, then the same steps."""
    stats = rf"""docs as (select row_number() over () as r, doc_id, lang, source, coalesce(text, '') as text from documents),
words as (select r, unnest(list_filter(string_split_regex(text, '{SPACES}'), lambda w: w <> '')) as w, generate_subscripts(list_filter(string_split_regex(text, '{SPACES}'), lambda w: w <> ''), 1) as p from docs),
triples as (select r, p, w, lead(w) over (partition by r order by p) as w2, lead(w, 2) over (partition by r order by p) as w3 from words),
twice as (select r, p from (select r, p, w3, count(*) over (partition by r, w, w2, w3) as n from triples) where n > 1 and w3 is not null),
repeated as (select r, count(distinct p + k) as n from twice, (values (0), (1), (2)) t(k) group by r),
counted as (select r, count(*) as n, sum(length(w)) as chars from words group by r),
lines as (select r, count(*) - count(distinct x) as n from (select r, unnest(string_split(text, chr(10))) as x from docs) where regexp_matches(x, '[^\x20\x09-\x0D]') group by r),
base as (select doc_id, lang, source, coalesce(c.n, 0) as n_words, cast(coalesce(c.chars, 0) as bigint) as word_chars, length(text) - length(translate(text, '{SYMBOLS}', '')) as n_symbols,
coalesce(l.n, 0) as n_dup_lines, coalesce(p.n, 0) as n_repeat_words, length(text) - length(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', '')) as n_capitals, length(text) - length(translate(text, '{OTHER_MARKS}', '')) as n_marks
from docs left join counted c using (r) left join lines l using (r) left join repeated p using (r)),
stats as materialized (select *, n_words < {FEWEST_WORDS} or 100 * n_repeat_words > {MOST_REPEATED} * n_words as base_failed from base)"""
    steps = [("cells", cells_sql("stats")), ("keys", keys_sql("cells")), ("vectors", vectors_sql("stats", "keys")), ("mcd0", start_sql("vectors")), *((f"mcd{i + 1}", step_sql("vectors", f"mcd{i}")) for i in range(STEPS))]
    chain = ",\n".join(f"{n} as materialized ({s})" for n, s in steps)
    return f"with {stats},\n{chain}\nselect {', '.join(RESULT)} from ({verdict_sql('stats', 'keys', f'mcd{STEPS}', ', '.join(RESULT[:-1]))}) f"
