"""DuckDB statements that the queries are held against; built from a few pieces."""

from __future__ import annotations

NETS = {
    "direct": "select event_id as iid, user_id as src, cast(json_extract_string(props, '$.k') as bigint) as dst, epoch_us(ts) as t from events",
    "thread": "select iid, src, dst, t from (select event_id as iid, lag(user_id) over (partition by json_extract_string(props, '$.k') order by ts, event_id) as src, user_id as dst, epoch_us(ts) as t from events) where src is not null",
    "succession": "select iid, src, dst, t from (select event_id as iid, lag(user_id) over (order by ts, event_id) as src, user_id as dst, epoch_us(ts) as t from events) where src is not null",
    "trade": "select row_number() over (order by t, src, dst) as iid, src, dst, t from (select o_custkey * 2 as src, l_suppkey * 2 + 1 as dst, date_diff('day', date '1970-01-01', cast(o_orderdate as date)) as t from orders join lineitem on o_orderkey = l_orderkey union select l_suppkey * 2 + 1, o_custkey * 2, date_diff('day', date '1970-01-01', cast(l_shipdate as date)) from orders join lineitem on o_orderkey = l_orderkey)",
    "dialog": "select conv_id * 10000 + turn as iid, src, dst, turn as t from (select conv_id, turn, lag(s) over (partition by conv_id order by turn) as src, s as dst from (select conv_id, turn, conv_id * 8 + case role when 'user' then 0 when 'assistant' then 1 when 'system' then 2 else 3 end as s from conversations)) where src is not null",
}


def rows(values: list[tuple], names: str) -> str:
    return f"select * from (values {', '.join(str(v) if len(v) > 1 else f'({v[0]})' for v in values)}) as v({names})"


def toy(contacts: list[tuple[int, int, int]]) -> str:
    return rows([(i + 1, *c) for i, c in enumerate(contacts)], "iid, src, dst, t")


def window(pct: float) -> str:
    return f"(select greatest(1, (max(t) - min(t) + 1) * {round(pct * 10_000)} // 1000000) from net)"


def reach(net: str, w: str, *, ties: str = "strict", where: str = "true", start: str = "true") -> str:
    """CTEs net, w, walk and pairs(src, dst, end_t); recursion with set semantics."""
    after = "c.t > r.e" if ties == "strict" else "(c.t > r.e or (c.t = r.e and c.iid > r.i))"
    return f"""with recursive net as ({net}), w as (select {w} as w),
walk(o, n, s, e, i) as (select src, dst, t, t, {'0' if ties == 'strict' else 'iid'} from net where {start} union
 select r.o, c.dst, r.s, c.t, {'0' if ties == 'strict' else 'c.iid'} from walk r join net c on c.src = r.n and {after} and c.t - r.s < (select w from w)),
pairs as (select o as src, n as dst, min(e) as end_t from walk where {where} group by o, n)"""


def hash60(col: str) -> str:
    return f"cast('0x' || substr(md5(cast({col} as varchar)), 1, 15) as bigint)"


def cell(col: str, k: int) -> str:
    return f"cast({hash60(col)} >> {60 - k} as int)"


def rank(col: str, k: int) -> str:
    rest = f"({hash60(col)} & {(1 << (60 - k)) - 1})"
    return f"cast(case when {rest} = 0 then {61 - k} else bit_count(({rest} & -{rest}) - 1) + 1 end as tinyint)"


def alpha(k: int) -> float:
    m = 1 << k
    return {16: 0.673, 32: 0.697, 64: 0.709}.get(m, 0.7213 / (1 + 1.079 / m))


def estimate(k: int) -> str:
    """An aggregate over rows with a column rank."""
    m = float(1 << k)
    raw = f"({alpha(k)!r}::double * {m * m} / (sum(pow(2.0::double, -rank)) + {m} - count(*)))"
    return f"case when {raw} <= {2.5 * m} and count(*) < {m} then {m}::double * ln({m}::double / ({m} - count(*))) else {raw} end"


def staircase(source: str) -> str:
    """Unbeaten pairs of a relation with node, cell, rank, end_t."""
    return f"select node, cell, rank, end_t from (select *, coalesce(max(rank) over (partition by node, cell order by end_t, rank desc rows between unbounded preceding and 1 preceding), 0) as best from {source}) where rank > best"


def greedy(source: str, k: int, by_size: bool = True) -> str:
    """CTE steps over a relation with src, dst; the last selects pos, node, gain, covered. Ties by larger set, then smaller id, or
    by the id alone."""
    size = "count(*)" if by_size else "0"
    ctes = [f"g as (select distinct src, dst from {source})", f"z as (select src, {size} as reach from g group by src)", "l0 as (select * from g)"]
    for i in range(1, k + 1):
        ctes.append(f"p{i} as materialized (select src, gain from (select src, count(*) as gain from l{i - 1} group by src) join z using (src) order by gain desc, reach desc, src limit 1)")
        ctes.append(f"l{i} as materialized (select * from l{i - 1} where dst not in (select dst from l{i - 1} where src = (select src from p{i})))")
    picks = " union all ".join(f"select {i} as pos, src as node, gain from p{i}" for i in range(1, k + 1))
    return ", ".join(ctes) + f", picks as ({picks}), seeds as (select pos, node, gain::double as gain, (sum(gain) over (order by pos))::double as covered from picks)"


def greedy_sketch(k: int, seeds: int) -> str:
    """CTE steps over regs(node, cell, rank)."""
    ctes = ["h0 as (select cast(null as int) as cell, cast(null as tinyint) as rank where false)", f"alone as (select node, round({estimate(k)}, 6) as alone from regs group by node)"]
    m = float(1 << k)
    for i in range(1, seeds + 1):
        before = f"coalesce((select {estimate(k)} from h{i - 1} having count(*) > 0), 0.0)"
        inv = f"(select coalesce(sum(pow(2.0::double, -rank)), 0.0) from h{i - 1})"
        cnt = f"(select count(*) from h{i - 1})"
        step = "sum(case when r.rank > coalesce(h.rank, 0) then pow(2.0::double, -r.rank) - case when h.rank is not null then pow(2.0::double, -h.rank) else 0 end else 0 end)"
        fill = "count(*) filter (where h.rank is null)"
        prev = " and ".join(["true", *[f"r.node not in (select node from q{j})" for j in range(1, i)]])
        raw = f"({alpha(k)!r}::double * {m * m} / (inv + {m} - filled))"
        ctes.append(f"m{i} as materialized (select r.node, {step} + {inv} as inv, {fill} + {cnt} as filled from regs r left join h{i - 1} h using (cell) where {prev} group by r.node)")
        est = f"case when {raw} <= {2.5 * m} and filled < {m} then {m}::double * ln({m}::double / ({m} - filled)) else {raw} end"
        ctes.append(f"q{i} as materialized (select node, round(greatest({est} - {before}, 0.0), 6) as gain from m{i} join alone using (node) order by gain desc, alone desc, node limit 1)")
        ctes.append(f"h{i} as materialized (select cell, max(rank) as rank from (select cell, rank from h{i - 1} union all select cell, rank from regs where node = (select node from q{i})) group by cell)")
    picks = " union all ".join(f"select {i} as pos, node, gain from q{i} where gain > 0" for i in range(1, seeds + 1))
    return ", ".join(ctes) + f", picks as ({picks})"


def coin(seed: int, *cols: str) -> str:
    text = " || '|' || ".join([*[f"cast({c} as varchar)" for c in cols], f"'{seed}'"])
    return f"(cast('0x' || substr(md5({text}), 1, 15) as bigint) / 1152921504606846976.0::double)"


def cascade(net: str, seeds: str, w: str, live: str, runs: int, activation: str, ties: str = "strict") -> str:
    """CTEs ending in active(run, set_id, node). seeds: a relation set_id, node."""
    iid = (lambda c: f"{c}.iid") if ties == "rank" else (lambda c: "0")
    after = "(c.t > r.e or (c.t = r.e and c.iid > r.i))" if ties == "rank" else "c.t > r.e"
    first = (
        f"select l.run, s.set_id, l.dst, l.t, l.t, {iid('l')} from live l join seedset s on s.node = l.src"
        if activation == "every"
        else "select r.run, f.set_id, f.node, f.o, f.o - 1, 0 from (select s.set_id, s.node, min(n.t) as o from seedset s join net n on n.src = s.node group by 1, 2) f cross join runs r"
    )
    return f"""with recursive net as ({net}), w as (select {w} as w), runs as (select unnest(range(1, {runs + 1})) as run), seedset as ({seeds}),
live as (select r.run, n.* from net n cross join runs r where {live}),
walk(run, set_id, n, o, e, i) as ({first} union select r.run, r.set_id, c.dst, r.o, c.t, {iid('c')} from walk r join live c on c.run = r.run and c.src = r.n and {after} and c.t - r.o <= (select w from w)),
active as (select distinct run, set_id, node from (select run, set_id, n as node from walk union select r.run, s.set_id, s.node from seedset s cross join runs r where s.node in (select src from net)))"""


def pagerank(edges: str, rounds: int, reset: float = 0.15) -> str:
    """CTEs ending in pr{rounds}(node, rank) over edges(src, dst), reversed."""
    ctes = [
        f"e as (select dst as f, src as t from ({edges}))", "o as (select f, count(*)::double as d from e group by f)",
        "v as (select f as node from e union select t from e)", "cnt as (select count(*)::double as n from v)", "pr0 as (select node, 1.0::double / n as rank from v, cnt)",
    ]
    for i in range(1, rounds + 1):
        ctes.append(
            f"pr{i} as materialized (select v.node, {reset}::double / n + {1 - reset}::double * (coalesce(s.flow, 0.0) + (select coalesce(sum(rank), 0.0) from pr{i - 1} where node not in (select f from o)) / n) as rank "
            f"from v cross join cnt left join (select e.t, sum(p.rank / o.d) as flow from e join pr{i - 1} p on p.node = e.f join o on o.f = e.f group by e.t) s on s.t = v.node)"
        )
    return "with " + ", ".join(ctes)
