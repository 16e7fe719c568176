"""DuckDB twins of the core steps, as named parts that a query's SQL puts together.

They state the same definitions in another engine: tokens by regular expression, md5 vectors, window sums, cosines in fixed point.
"""

from __future__ import annotations

import re

from provspark.models.encoder import KERNELS

K, MIN_COS = 32, 0.6
PARTS: dict[str, str] = {}


def _tokens(name: str, table: str, key: str, text: str = "text") -> None:
    PARTS[f"{name}_l"] = rf"select {key} as seq, list_filter(string_split_regex(lower(coalesce({text}, '')), '[^\p{{L}}\p{{N}}]+'), lambda x: x <> '') as ts from {table}"
    PARTS[name] = f"select seq, unnest(range(0, len(ts))) as pos, unnest(ts) as tok from {name}_l"


_tokens("d", "documents", "doc_id")
_tokens("q", "benchmark", "item_id")
_tokens("cv", "(select conv_id * 1000 + turn as conv_key, text from conversations)", "conv_key")
PARTS["vec"] = "select tok, list_transform(range(1, 33), lambda i: 2 * instr('0123456789abcdef', substr(md5(tok), i, 1)) - 17) as v from (select tok from d union select tok from q)"


def _hidden(name: str, toks: str, layer: int, vec: str = "vec") -> None:
    kernel = KERNELS[layer]
    rs = range(1, len(kernel))
    near = "".join(f", lag(v, {r}) over w as b{r}, lead(v, {r}) over w as f{r}" for r in rs)
    add = "".join(f" + {kernel[r]} * (coalesce(b{r}[i], 0) + coalesce(f{r}[i], 0))" for r in rs)
    PARTS[name] = f"select seq, pos, h, array_inner_product(h, h)::double as n2 from (select seq, pos, list_transform(range(1, 33), lambda i: {kernel[0]} * v[i]{add})::float[32] as h from (select seq, pos, v{near} from {toks} join {vec} using (tok) window w as (partition by seq order by pos)))"


for _l in KERNELS:
    _hidden(f"qh{_l}", "q", _l)
    _hidden(f"dh{_l}", "d", _l)
    PARTS[f"pairs{_l}"] = f"select * from (select a.seq as test_id, {_l} as layer, a.pos as t, b.seq as seq_id, b.pos as pos, cast(floor(array_inner_product(a.h, b.h)::double / sqrt(a.n2 * b.n2) * 1e9 + 0.5) as bigint) as cosq from qh{_l} a, dh{_l} b where a.n2 > 0 and b.n2 > 0) where cosq >= {int(MIN_COS * 10**9)}"
    # the best cosine of every token, whatever it is; equal vectors are looked at once
    PARTS[f"best{_l}"] = f"select a.seq as test_id, {_l} as layer, a.pos as t, cast(floor(max(array_inner_product(a.h, b.h)::double / sqrt(a.n2 * b.n2)) * 1e9 + 0.5) as bigint) as gamma from qh{_l} a, (select distinct h, n2 from dh{_l} where n2 > 0) b where a.n2 > 0 group by all"
    PARTS[f"five{_l}"] = f"select a.seq as test_id, a.pos as t, max(cast(floor(array_inner_product(a.h, b.h)::double / sqrt(a.n2 * b.n2) * 1e9 + 0.5) as bigint), 5) as cs from qh{_l} a, dh{_l} b where a.n2 > 0 and b.n2 > 0 group by all"
    PARTS[f"top5_{_l}"] = f"select *, row_number() over (partition by test_id, t order by cosq desc, seq_id, pos) as rank from (select a.seq as test_id, {_l} as layer, a.pos as t, b.seq as seq_id, b.pos as pos, cast(floor(array_inner_product(a.h, b.h)::double / sqrt(a.n2 * b.n2) * 1e9 + 0.5) as bigint) as cosq, list_min(f.cs) as least from qh{_l} a join five{_l} f on f.test_id = a.seq and f.t = a.pos, dh{_l} b where a.n2 > 0 and b.n2 > 0) where cosq >= least qualify rank <= 5"
    # the other way round: every document token's best cosine with the benchmark
    PARTS[f"flip{_l}"] = f"select b.seq, b.pos, floor(max(array_inner_product(a.h, b.h)::double / sqrt(a.n2 * b.n2)) * 1e9 + 0.5) as g from dh{_l} b, (select distinct h, n2 from qh{_l} where n2 > 0) a where b.n2 > 0 group by all"
    PARTS[f"nn{_l}"] = f"select *, row_number() over (partition by test_id, layer, t order by cosq desc, seq_id, pos) as rank from pairs{_l} qualify rank <= {K}"

RATES = "select n, context, tok, c / sum(c) over (partition by n, context) as r, c from (select n, context, tok, count(*) as c from (select 1 as n, '' as context, tok from d union all select 2, lag(tok) over w, tok from d window w as (partition by seq order by pos) union all select 3, lag(tok, 2) over w || ' ' || lag(tok) over w, tok from d window w as (partition by seq order by pos)) where context is not null group by all)"
PARTS["rates"] = RATES
PARTS["nn12"] = "select * from nn1 union all select * from nn2"
PARTS["best12"] = "select * from best1 union all select * from best2"
PARTS["gamma"] = "select test_id, t, gamma from best1"
# the mean over all tokens of a test
PARTS["contam"] = "select l.seq as test_id, len(ts)::bigint as n_tok, case when len(ts) > 0 then coalesce(sum(gamma)::bigint, 0) / len(ts) / 1e9 else 0 end as contam from q_l l left join gamma on test_id = l.seq group by l.seq, ts"
PARTS["mass"] = "select seq_id, sum(cosq)::bigint as mass, count(*) as n_hits, count(distinct test_id) as n_tests from nn1 group by all"


def _shingles(name: str, lists: str, n: int) -> None:
    PARTS[name] = f"select seq, unnest(range(0, len(ts) - {n - 1})) as pos, unnest(list_transform(range(1, len(ts) - {n - 2}), lambda i: array_to_string(ts[i:i + {n - 1}], ' '))) as s from {lists} where len(ts) >= {n}"


for _n in (8, 13):
    _shingles(f"qs{_n}", "q_l", _n)
    _shingles(f"ds{_n}", "d_l", _n)
PARTS["truth_pairs"] = "select distinct a.seq as test_id, b.seq as seq_id from qs13 a join ds13 b using (s)"
PARTS["truth"] = "select seq as test_id, seq in (select test_id from truth_pairs) as leaked from q_l"
PARTS["flags"] = "select test_id, t from gamma where gamma >= 990000000"
# the other way round: documents tested against the benchmark, token by token
PARTS["true_tokens"] = "select distinct b.seq as test_id, b.pos + k.k as t from qs13 a join ds13 b using (s), (select unnest(range(0, 13)) as k) k"


def _lists(name: str, lists: str) -> None:
    """Token lists (seq, ts) and their tokens."""
    PARTS[f"{name}_l"] = lists
    PARTS[name] = f"select seq, unnest(range(0, len(ts))) as pos, unnest(ts) as tok from {name}_l"


# clean items: the even half is planted, the odd half are controls
PARTS["clean_l"] = "select seq, ts from q_l where seq not in (select test_id from truth_pairs)"
PARTS["clean_truth"] = "select seq as test_id, seq % 2 = 0 as leaked from clean_l"


def _planted(name: str, corpus: str, items: str) -> None:
    """A corpus (seq, ts) with items (seq, ts) dealt round robin to the sequences whose id leaves 3 modulo 7."""
    PARTS[f"{name}_items"] = f"select ts, row_number() over (order by seq) - 1 as i from ({items}) p"
    PARTS[f"{name}_hosts"] = f"select seq, row_number() over (order by seq) - 1 as j from {corpus} where seq % 7 = 3 qualify j < (select count(*) from {name}_items)"
    PARTS[f"{name}_more"] = f"select i % (select count(*) from {name}_hosts) as j, flatten(list(ts order by i)) as more from {name}_items group by 1"
    _lists(name, f"select c.seq, case when more is null then ts else list_concat(ts, more) end as ts from {corpus} c left join (select seq, more from {name}_hosts h join {name}_more m on m.j = h.j) x on x.seq = c.seq")


def _audited(name: str, corpus: str, tests: str, layers: tuple[int, ...] = (1, 2, 3)) -> None:
    """{name}_best{layer} and {name}_contam (all layers' mean) of tests against a corpus, both names of _lists."""
    PARTS[f"{name}_vec"] = f"select tok, list_transform(range(1, 33), lambda i: 2 * instr('0123456789abcdef', substr(md5(tok), i, 1)) - 17) as v from (select tok from {corpus} union select tok from {tests})"
    for layer in layers:
        for side, toks in (("t", tests), ("c", corpus)):
            _hidden(f"{name}_{side}h{layer}", toks, layer, f"{name}_vec")
        PARTS[f"{name}_best{layer}"] = f"select a.seq as test_id, a.pos as t, cast(floor(max(array_inner_product(a.h, b.h)::double / sqrt(a.n2 * b.n2)) * 1e9 + 0.5) as bigint) as gamma from {name}_th{layer} a, (select distinct h, n2 from {name}_ch{layer} where n2 > 0) b where a.n2 > 0 group by all"
    every = " union all ".join(f"select * from {name}_best{layer}" for layer in layers)
    PARTS[f"{name}_all"] = f"select test_id, t, cast(floor(sum(gamma)::bigint / count(*) + 0.5) as bigint) as gamma from ({every}) g group by all"
    for part in ("all", *(f"best{layer}" for layer in layers)):
        PARTS[f"{name}_contam_{part}"] = f"select l.seq as test_id, case when len(ts) > 0 then coalesce(sum(gamma)::bigint, 0) / len(ts) / 1e9 else 0 end as contam from {tests}_l l left join {name}_{part} g on g.test_id = l.seq group by l.seq, ts"


def summary_of(name: str, contam: str, truth: str) -> str:
    """One row of a workload's summary."""
    pairs = f"(select contam from {contam} join {truth} using (test_id) where leaked) a, (select contam from {contam} join {truth} using (test_id) where not leaked) b"
    return f"""select '{name}' as name, round((select count(*) filter (leaked) / 10 from (select test_id from {contam} order by contam desc, test_id limit 10) join {truth} using (test_id)), 6) as p_at_10,
round((select avg(case when a.contam > b.contam then 1.0::double when a.contam = b.contam then 0.5::double else 0::double end) from {pairs}), 6) as auc,
(select round(avg(contam), 6) from {contam} join {truth} using (test_id)) as contam, (select round(avg(contam), 6) from {contam} join {truth} using (test_id) where leaked) as contam_leaked, (select round(avg(contam), 6) from {contam} join {truth} using (test_id) where not leaked) as contam_clean"""


_lists("ct", "select seq, ts from clean_l")
_planted("w1c", "d_l", "select seq, ts from clean_l where seq % 2 = 0")
_audited("w1", "w1c", "ct")
_tokens("pg", "pages", "page_id", "html")
_planted("w3c", "pg_l", "select seq, ts from clean_l where seq % 2 = 0")
_audited("w3", "w3c", "ct")
# every other token replaced
_planted("w11c", "d_l", "select seq, list_transform(range(1, len(ts) + 1), lambda i: case when (i - 1) % 2 = 1 then 'x' || substr(md5(ts[i]), 1, 6) else ts[i] end) as ts from clean_l where seq % 2 = 0")
_audited("w11", "w11c", "ct")


def likelihood(name: str, rates: str = "rates") -> str:
    """(seq, pos, p): stupid backoff over tokens of a part."""
    return f"select a.seq, a.pos, coalesce(max_by(power(0.4::double, 3 - a.n) * r.r, case when r.r is null then null else a.n end), power(0.4::double, 3) / ((select sum(c) from {rates} where n = 1) + 1)) as p from (select seq, pos, tok, 1 as n, '' as context from {name} union all select seq, pos, tok, 2, lag(tok) over w from {name} window w as (partition by seq order by pos) union all select seq, pos, tok, 3, lag(tok, 2) over w || ' ' || lag(tok) over w from {name} window w as (partition by seq order by pos)) a left join {rates} r on r.n = a.n and r.context = a.context and r.tok = a.tok where a.context is not null group by a.seq, a.pos"


# neighbouring tokens swapped
_lists("qsw", "select seq, list_transform(range(0, len(ts)), lambda i: coalesce(ts[case when i % 2 = 0 then i + 2 else i end], ts[i + 1])) as ts from q_l")
_lists("dc", "select seq, ts from d_l where seq not in (select seq_id from mass where mass > 20000000000)")
PARTS["rates_clean"] = re.sub(r"\bfrom d\b", "from dc", RATES)
# what a scalar quantiser with steps of 16 leaves of layer 2
for _s in "qd":
    PARTS[f"{_s}r2"] = f"select seq, pos, r as h, array_inner_product(r, r)::double as n2 from (select seq, pos, list_transform(h::int[], lambda x: x - floor(x / 16 + 0.5)::int * 16)::float[32] as r from {_s}h2)"
# summed vectors of layer 3, of tests and of chunks of 64 tokens
for _s, _by in (("q", "0"), ("d", "pos // 64")):
    PARTS[f"{_s}pool"] = f"select seq, piece, h, array_inner_product(h, h) as n2 from (select seq, piece, list(s order by i)::double[32] as h from (select seq, {_by} as piece, i, sum(x)::double as s from (select seq, pos, unnest(range(0, 32)) as i, unnest(h::int[]) as x from {_s}h3) group by all) group by seq, piece)"


def twin(select: str) -> str:
    """The select with all parts that it names, in order."""
    need: list[str] = []

    def visit(text: str, own: str = "") -> None:
        for name in PARTS:
            if name not in need and name != own and re.search(rf"(\b(from|join)\s|, ){name}\b", text):
                visit(PARTS[name], name)
                if name not in need:
                    need.append(name)

    visit(select)
    return f"with {', '.join(f'{n} as materialized ({PARTS[n]})' for n in need)} {select}" if need else select
