"""DuckDB SQL of the expected results, from the definitions alone."""

from __future__ import annotations

from itertools import combinations

from .functions.masks import bits, mask_of

TEXT = "'R[' || array_to_string([l[i] for i in range(1, 64) if list_contains(b, i)], ',') || '] ⊆ S[' || array_to_string([r[i] for i in range(1, 64) if list_contains(b, i)], ',') || ']'"


def _side(name: str, columns: list[str]) -> str:
    return ", ".join(f"{c} as c{k}" for k, c in enumerate(columns)) + f" from {name}"


def maxima(with_: str, left: str, right: str, pairs: list[tuple[str, str]], nulls: str = "strict", candidates: list[int] | None = None, min_arity: int = 1) -> str:
    """Every candidate subset is tested by EXCEPT; of the valid ones, those in no other stay."""
    n = len(pairs)
    masks = candidates or list(range(1, 1 << n))
    tests = []
    for m in masks:
        ks = bits(m)
        a, b = ", ".join(f"{pairs[k][0]}" for k in ks), ", ".join(f"{pairs[k][1]}" for k in ks)
        some = " and ".join(f"{pairs[k][1]} is not null" for k in ks)
        where = f" where {some}" if nulls == "strict" else ""
        tests.append(f"select {m} as m where not exists (select {a} from l_ except select {b} from r_{where})")
    text = "'R[' || " + " || ".join(f"(case when (m >> {k}) & 1 = 1 then (case when (m & {(1 << k) - 1}) = 0 then '' else ',' end) || '{pairs[k][0]}' else '' end)" for k in range(n)) + " || '] ⊆ S[' || " + " || ".join(f"(case when (m >> {k}) & 1 = 1 then (case when (m & {(1 << k) - 1}) = 0 then '' else ',' end) || '{pairs[k][1]}' else '' end)" for k in range(n)) + " || ']'"
    lefts, rights = ", ".join(dict.fromkeys(p[0] for p in pairs)), ", ".join(dict.fromkeys(p[1] for p in pairs))
    return f"""with {with_}{',' if with_ else ''} l_ as materialized (select distinct {lefts} from {left}), r_ as materialized (select distinct {rights} from {right}),
v as materialized ({' union all '.join(tests)})
select bit_count(m)::int as arity, {text} as text from v where bit_count(m) >= {min_arity} and not exists (select 1 from v w where w.m <> v.m and (w.m & v.m) = v.m)"""


def by_agreement(with_: str, left: str, right: str, names: list[str], min_arity: int = 1) -> str:
    """For small sides: a subset is valid where each left row agrees with some right row on all of it."""
    n = len(names)
    mask = " + ".join(f"(case when l_.{c} = r_.{c} then {1 << k} else 0 end)" for k, c in enumerate(names))
    cols = ", ".join(names)
    listed = lambda: " || ".join(f"(case when (m >> {k}) & 1 = 1 then (case when (m & {(1 << k) - 1}) = 0 then '' else ',' end) || '{c}' else '' end)" for k, c in enumerate(names))
    return f"""with {with_}, l_ as materialized (select row_number() over () as i, * from (select distinct {cols} from {left})), r_ as materialized (select distinct {cols} from {right}),
every as materialized (select distinct l_.i, {mask} as s from l_, r_),
a as materialized (select i, s from every e where not exists (select 1 from every f where f.i = e.i and f.s <> e.s and (f.s & e.s) = e.s)),
c as (select unnest(range(1, {1 << n})) as m),
ok as materialized (select m from (select c.m, count(distinct a.i) as k from c join a on (a.s & c.m) = c.m group by c.m) where k = (select count(*) from l_))
select bit_count(m)::int as arity, 'R[' || {listed()} || '] ⊆ S[' || {listed()} || ']' as text from ok where bit_count(m) >= {min_arity} and not exists (select 1 from ok w where w.m <> ok.m and (w.m & ok.m) = ok.m)"""


def closed(names: list[str], sets: list[list[int]]) -> str:
    """Rows that are known by construction."""
    rows = ", ".join(f"({len(s)}, 'R[{','.join(names[k] for k in s)}] ⊆ S[{','.join(names[k] for k in s)}]')" for s in sets)
    return f"select arity::int as arity, text from (values {rows}) t(arity, text)"


def largest(with_: str, left: str, right: str, pairs: list[tuple[str, str]]) -> str:
    """``maxima`` where it is known that all sets of n - 1 columns hold: only these and the set of all are tested."""
    n = len(pairs)
    full = (1 << n) - 1
    return maxima(with_, left, right, pairs, candidates=[full, *(full ^ (1 << k) for k in range(n))])


def stats(results: dict[str, tuple[int, str]]) -> str:
    """(workload, n_unary, n_maximal, n_max, n_max_count, n_min, n_min_count) from the SQL of results and their numbers of unary inclusions."""
    parts = [f"select '{name}' as workload, {n}::int as n_unary, count(*)::int as n_maximal, max(arity)::int as n_max, (count(*) filter (arity = top))::int as n_max_count, min(arity)::int as n_min, (count(*) filter (arity = low))::int as n_min_count from (select arity, max(arity) over () as top, min(arity) over () as low from ({sql}))" for name, (n, sql) in results.items()]
    return " union all ".join(parts)


def by_day(with_: str, left: str, right: str, time: str, columns: list[str]) -> str:
    """(start, end, family): the maximal valid subsets of the left rows of each day, as masks."""
    tests = []
    for m in range(1, 1 << len(columns)):
        same = " and ".join(f"r_.{columns[k]} = l_.{columns[k]}" for k in bits(m))
        tests.append(f"select start, {m} as m from days where not exists (select 1 from l_ where l_.start = days.start and not exists (select 1 from r_ where {same}))")
    cols = ", ".join(columns)
    return f"""with {with_}, l_ as materialized (select distinct date_trunc('day', {time}) as start, {cols} from {left}), r_ as materialized (select distinct {cols} from {right}),
days as (select distinct start from l_), v as materialized ({' union all '.join(tests)}),
b as (select start, m from v where not exists (select 1 from v w where w.start = v.start and w.m <> v.m and (w.m & v.m) = v.m))
select days.start::timestamp as start, (days.start + interval 1 day)::timestamp as "end", coalesce(string_agg(m::varchar, ',' order by m), '') as family from days left join b on b.start = days.start group by days.start"""


def candidates_within(n: int, known: list[list[int]]) -> list[int]:
    """All pairs and single ones of n, and all subsets of the given sets: enough where every other larger set holds an invalid pair."""
    out = {mask_of([k]) for k in range(n)} | {mask_of(c) for c in combinations(range(n), 2)}
    for s in known:
        for k in range(3, len(s) + 1):
            out |= {mask_of(c) for c in combinations(s, k)}
    return sorted(out)


RUNNING = "left_ as (select * from (values (1,'a','b','c','d','e'),(2,'f','g','i','j','k')) t(id,a1,a2,a3,a4,a5)), right_ as (select * from (values (1,'a','b','c','d',null),(2,null,null,'c','d',null),(3,null,null,'c','d','e'),(4,'f','g','i',null,null),(5,'f','g',null,'j','k')) t(id,b1,b2,b3,b4,b5))"
RUNNING_PAIRS = [(f"a{k}", f"b{k}") for k in range(1, 6)]
RUNNING_LONG = " union all ".join(f"select {k - 1} as u, l.id::bigint as i, r.id::bigint as j from left_ l join right_ r on l.a{k} = r.b{k}" for k in range(1, 6))
_FIVE = ["s_suppkey", "s_name", "s_nationkey", "round(s_acctbal * 100)::bigint", "s_acctbal < 0"]
_SHOWN = [(1, 0, (1, 2, 3, 4)), (1, 1, (3, 4)), (1, 2, (3, 4, 5)), (0, 0, (1, 2, 3)), (0, 1, (1, 2, 4, 5))]
SIGHTED = "left_ as (select s_suppkey::bigint as id, " + ", ".join(f"s_suppkey || ':' || ({c})::varchar as a{k}" for k, c in enumerate(_FIVE, 1)) + " from supplier), right_ as (" + " union all ".join(f"select id * 3 + {at} as id, " + ", ".join((f"a{k}" if k in some else "null::varchar") + f" as b{k}" for k in range(1, 6)) + f" from left_ where id % 2 = {rest}" for rest, at, some in _SHOWN) + ")"
PLACED = "sup as (select s_suppkey, s_nationkey, n_name, n_regionkey, r_name from supplier join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey), cus as (select c_custkey, c_nationkey, n_name, n_regionkey, r_name, c_mktsegment from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey)"
DENSE = "dense as (select l_shipdate, l_quantity::bigint % 4 as a1, l_linenumber % 4 as a2, l_partkey % 4 as a3, l_suppkey % 5 as a4, round(l_discount * 100)::bigint % 3 as a5, round(l_tax * 100)::bigint % 3 as a6, l_returnflag as a7, l_linestatus as a8, month(l_shipdate) % 4 as a9, day(l_shipdate) % 5 as a10, round(l_extendedprice * 100)::bigint % 5 as a11, o_orderstatus as a12, o_orderpriority as a13, o_custkey % 4 as a14, year(o_orderdate) as a15 from lineitem join orders on l_orderkey = o_orderkey)"


def unary_all(tables: dict[str, list[tuple[str, str]]]) -> str:
    """(left, right, lhs, rhs) of every valid unary inclusion; ``tables``: for each table its columns and their families."""
    items = [(t, c, f) for t, cs in tables.items() for c, f in cs]
    parts = []
    for kind in dict.fromkeys(f for _, _, f in items):
        cast = {"integer": "bigint", "double": "double", "string": "varchar", "timestamp_ntz": "timestamp", "timestamp": "timestamp"}[kind]
        parts.append(" union all ".join(f"select distinct {k} as c, ({c}::{cast})::varchar as v, '{kind}' as f from {t}" for k, (t, c, f) in enumerate(items) if f == kind))
    names = ", ".join(f"({k}, '{t}', '{c}')" for k, (t, c, _) in enumerate(items))
    return f"""with v as materialized ({' union all '.join(parts)}), n as (select c, count(*) as k from v group by c),
s as (select a.c as a, b.c as b, count(*) as k from v a join v b on a.f = b.f and a.v = b.v where a.c <> b.c group by 1, 2),
names as (select * from (values {names}) t(c, t, n))
select x.t as "left", y.t as "right", x.n as lhs, y.n as rhs from s join n on n.c = s.a and n.k = s.k join names x on x.c = s.a join names y on y.c = s.b"""
