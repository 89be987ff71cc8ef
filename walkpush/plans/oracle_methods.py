"""DuckDB SQL of the methods: recursive queries over the same graphs and the same hashed choices."""

from __future__ import annotations

from walkpush.plans.oracle_graphs import edges

CAP = 60
A = 0.2


def uniform(purpose: str, *parts: str, seed: int = 42) -> str:
    text = " || '|' || ".join([f"'{seed}|{purpose}'", *[f"({p})::varchar" for p in parts]])
    return f"(('0x' || substr(md5({text}), 1, 13))::bigint / {float(1 << 52)})"


def base(graph: str, dangling: str = "absorb", gamma: int = 1, eps: float = 0.5) -> str:
    """e, dg (degrees) and gp (n, m and the guarantee's scalars), as a WITH list."""
    return f"""with recursive e as materialized ({edges(graph, dangling)}),
    dg as materialized (select v, coalesce(max(deg), 0)::int as deg from (select src as v from e union select dst from e) left join e on e.src = v group by v),
    gp as materialized (select *, ceil(f * n - 1e-9)::bigint as omega, w / ceil(f * n - 1e-9) as stop from (select *, greatest(1, {gamma} * 4 * ceil((m // n) / 4.0))::bigint as w, (2 * {eps} / 3 + 2) * ln(2.0 * n) / ({eps} * {eps}) as f from (select (select count(*) from dg) as n, (select count(*) from e) as m)))"""


def listed(ids: list[int] | str) -> str:
    """A query set as a relation of one column: literals, or a query of its own."""
    return f"({ids})" if isinstance(ids, str) else f"(values {', '.join(f'({i}::bigint)' for i in ids)})"


def spaced(count: int) -> str:
    """Sources evenly spaced in the order of ids among the vertices with out-edges."""
    return f"select v from (select v, row_number() over (order by v) - 1 as k, count(*) over () as t from dg where deg > 0) where k in (select floor(i * t / {count}) from range({count}) r(i))"


def swept(ids: list[int] | str, cap: int = CAP, restart: bool = False, alpha: float = A) -> str:
    """st: the residue before each round."""
    shares = f"select st.i, st.s, e.dst as v, {1 - alpha} * r / e.deg as x from st join e on e.src = st.v where st.i < {cap}"
    if restart:
        shares += f" union all select st.i, st.s, st.s, {1 - alpha} * r from st join dg on dg.v = st.v where dg.deg = 0 and st.i < {cap}"
    return f"""st(i, s, v, r) as (select 0, q.s, q.s, 1::double from {listed(ids)} q(s)
        union all select i + 1, s, v, sum(x) from ({shares}) group by i + 1, s, v),
    mx as materialized (select i, s, max(r) as r_max, sum(r) as r_sum, count(*) as nnz from st group by i, s)"""


def stopped(condition: str = "r_max <= stop + 1e-12", restart: bool = False) -> str:
    """fin: each source's last round; rs: its reserve then; rd: its residue."""
    keep = f"{A} * r" if restart else f"case when dg.deg = 0 then r else {A} * r end"
    return f"""fin as materialized (select s, coalesce(min(i) filter (where {condition}), max(i) + 1) as i from mx cross join gp group by s),
    rs as materialized (select st.s, st.v, sum({keep}) as p from st join fin on fin.s = st.s and st.i < fin.i join dg on dg.v = st.v group by st.s, st.v),
    rd as materialized (select st.s, st.v, st.r from st join fin on fin.s = st.s and st.i = fin.i where r > 0)"""


def walked(each: str = "(select w from gp)", restart: bool = False, where: str = "true", seed: int = 42) -> str:
    """wk: start, walk_no, end, steps."""
    stop, move = uniform("stop", "start", "walk_no", "step", seed=seed), uniform("move", "start", "walk_no", "step", seed=seed)
    home = f" union all select start, walk_no, start, step + 1 from act join dg on dg.v = cur where deg = 0 and {stop} >= {A}" if restart else ""
    over = f"{stop} < {A}" if restart else f"{stop} < {A} or deg = 0"
    return f"""act(start, walk_no, cur, step) as (select v, k::int, v, 0 from dg cross join range({each}) r(k) where {where}
        union all (select start, walk_no, e.dst, step + 1 from act join e on e.src = cur and e.rank = floor({move} * e.deg) where {stop} >= {A}{home})),
    wk as materialized (select start, walk_no, cur as "end", step as steps from act join dg on dg.v = cur where {over})"""


def settled(rule: str = "guarantee", draw: str = "prefix") -> str:
    """ans: s, v, ppr."""
    if rule == "all":
        out = 'select rd.s, wk."end" as v, r / (select w from gp) as p from rd join wk on wk.start = rd.v'
    else:
        wanted = "r * (select omega from gp)" if rule == "guarantee" else "r * (select w from gp) / sum(r) over (partition by s)" if rule == "ratio" else rule
        need = f"(select s, v, r, greatest(1, ceil({wanted} - 1e-9)) as k from rd)"
        if draw == "prefix":
            out = f'select n.s, wk."end" as v, n.r / n.k as p from {need} n join wk on wk.start = n.v and wk.walk_no < n.k'
        else:
            pick = uniform("draw", "s", "v", "j")
            out = f'select n.s, wk."end" as v, n.r / n.k as p from (select s, v, r, k, floor({pick} * (select w from gp)) as pick from (select *, unnest(range(k::bigint)) as j from {need})) n join wk on wk.start = n.v and wk.walk_no = n.pick'
    return f"ans as materialized (select s, v, sum(p) as ppr from (select s, v, p from rs union all {out}) group by s, v)"


ANSWER = "select s::bigint as s, v::bigint as v, round(ppr, 9) as ppr from ans"


def single_source(graph: str, ids: list[int], dangling: str = "absorb", rule: str = "guarantee", draw: str = "prefix", last: str = ANSWER) -> str:
    r = dangling == "restart"
    return ", ".join([base(graph, dangling), swept(ids, restart=r), stopped(restart=r), walked(restart=r), settled(rule, draw)]) + " " + last


def batch(graph: str, ids: list[int], gamma: int, last: str = ANSWER) -> str:
    condition = "r_sum <= m / omega + 1e-12 and r_max <= stop + 1e-12"
    return ", ".join([base(graph, gamma=gamma), swept(ids), stopped(condition), walked(), settled()]) + " " + last


HALF = "(2 * 0.25 / 3 + 2) * ln(2.0 * n * n) / (0.25 * 0.25)"
DELTA_RULES = {"printed": f"r_max * ceil({HALF} / w - 1e-9)", "smooth": f"{HALF} * r_max / w", "integer": f"{HALF} / greatest(1, floor(w / r_max + 1e-9))"}


def counted(rule: str = "printed") -> str:
    """acc: reserves before each round; tr: r_max, delta' and how many reserves reach it."""
    return f"""acc as materialized (select mx.i, mx.s, st.v, sum(case when dg.deg = 0 then st.r else {A} * st.r end) as p from mx join st on st.s = mx.s and st.i < mx.i join dg on dg.v = st.v group by mx.i, mx.s, st.v),
    dp as materialized (select i, s, r_max, {DELTA_RULES[rule]} as delta_prime from mx cross join gp),
    tr as materialized (select dp.i, dp.s, dp.r_max, dp.delta_prime, count(acc.v) filter (where acc.p >= dp.delta_prime - 1e-12) as cnt from dp left join acc on acc.i = dp.i and acc.s = dp.s group by dp.i, dp.s, dp.r_max, dp.delta_prime)"""


def top_k(graph: str, ids: list[int] | str, k: int, gamma: int = 1, last: str | None = None) -> str:
    """Ends at the first round with k reserves of delta' or more, or at the single source's stop."""
    trace = f"""{counted()},
    fin as materialized (select tr.s, min(i) as i from tr cross join gp where r_max <= stop + 1e-12 or cnt >= {k} group by tr.s),
    rs as materialized (select acc.s, acc.v, acc.p from acc join fin on fin.s = acc.s and fin.i = acc.i),
    rd as materialized (select st.s, st.v, st.r, case when tr.r_max > stop + 1e-12 then w / tr.r_max else omega end as scale from st join fin on fin.s = st.s and st.i = fin.i join tr on tr.s = st.s and tr.i = st.i cross join gp where st.r > 0)"""
    settle = """ans as materialized (select s, v, sum(p) as ppr from (select s, v, p from rs union all select n.s, wk."end", n.r / n.k from (select s, v, r, greatest(1, ceil(r * scale - 1e-9)) as k from rd) n join wk on wk.start = n.v and wk.walk_no < n.k) group by s, v)"""
    last = last or f"select s::bigint as s, rank::int as rank, v::bigint as v, ppr from (select s, v, round(ppr, 9) as ppr, row_number() over (partition by s order by round(ppr, 9) desc, v) as rank from ans) where rank <= {k}"
    return ", ".join([base(graph, gamma=gamma), swept(ids, 40), trace, walked(), settle]) + " " + last


def top_k_rounds(graph: str, ids: list[int] | str, ks: tuple[int, ...]) -> str:
    """graph, k, s, sweeps of top-k and of the whole answer."""
    each = " union all ".join(f"select {k} as k, tr.s, min(i) filter (where r_max <= stop + 1e-12 or cnt >= {k}) as top_k_sweeps, min(i) filter (where r_max <= stop + 1e-12) as single_source_sweeps from tr cross join gp group by tr.s" for k in ks)
    return f"{base(graph)}, {swept(ids, 40)}, {counted()} select '{graph}' as graph, k::int as k, s::bigint as s, top_k_sweeps::int as top_k_sweeps, single_source_sweeps::int as single_source_sweeps from ({each})"


def probes(graph: str, ids: list[int], k: int) -> str:
    """Settles after every sweep with what the walks allow, and ends where the k-th value passes its check."""
    return f"""{base(graph)}, {swept(ids, 40)}, {walked()},
    pr as materialized (select i, s, r_max, case when r_max > stop + 1e-12 then w / r_max else omega end as scale, (2 * 0.5 / 3 + 2) * ln(2.0 * n * n * ln(n)) / 0.25 * r_max / w as delta_prime, r_max <= stop + 1e-12 as whole from mx cross join gp),
    acc as materialized (select mx.i, mx.s, st.v, sum(case when dg.deg = 0 then st.r else {A} * st.r end) as p from mx join st on st.s = mx.s and st.i < mx.i join dg on dg.v = st.v group by mx.i, mx.s, st.v),
    want as (select st.i, st.s, st.v, st.r, least((select w from gp), greatest(1, ceil(st.r * scale - 1e-9))) as k from st join pr on pr.i = st.i and pr.s = st.s),
    an as materialized (select i, s, v, round(sum(p), 9) as ppr from (select i, s, v, p from acc union all select n.i, n.s, wk."end", n.r / n.k from want n join wk on wk.start = n.v and wk.walk_no < n.k) group by i, s, v),
    rk as materialized (select *, row_number() over (partition by i, s order by ppr desc, v) as rank from an),
    fin as (select pr.s, min(pr.i) as i from pr left join rk on rk.i = pr.i and rk.s = pr.s and rk.rank = {k} where whole or ppr >= 1.5 * delta_prime group by pr.s)
    select rk.s::bigint as s, rk.rank::int as rank, rk.v::bigint as v, rk.ppr, rk.i::int as rounds from rk join fin on fin.s = rk.s and fin.i = rk.i where rk.rank <= {k}"""


def placed(parts: int) -> str:
    """it: what is placed (v, chunk, load, k); asg: v, chunk, part by longest processing time first, one by one."""
    chunks = "greatest(1, ceil(o / cap::double))::bigint"
    return f"""cp as materialized (select greatest(1, ceil(m / {parts}.0))::bigint as cap from gp),
    it as materialized (select *, row_number() over (order by load desc, v, chunk) as k from (select v, chunk, least(cap, o - chunk * cap) + i // chunks + (chunk < i % chunks)::int as load from (
        select dg.v, deg as o, coalesce(i, 0) as i, cap, {chunks} as chunks, unnest(range({chunks})) as chunk from (select v, deg, deg as o from dg) dg left join (select dst, count(*) as i from e group by dst) on dst = dg.v cross join cp))),
    fo(k, loads, part) as (select 0::bigint, [{', '.join(['0::bigint'] * parts)}], 0::bigint
        union all select fo.k + 1, list_concat(list_concat(loads[:p - 1], [loads[p] + load]), loads[p + 1:]), p from (select fo.k, fo.loads, list_position(fo.loads, list_min(fo.loads)) as p from fo) fo join it on it.k = fo.k + 1),
    asg as materialized (select v, chunk, part - 1 as part, load from it join fo on fo.k = it.k)"""


def ranked(inner_last: str, k: int) -> str:
    return f"select s::bigint as s, rank::int as rank, v::bigint as v, ppr from (select s, v, round(ppr, 9) as ppr, row_number() over (partition by s order by round(ppr, 9) desc, v) as rank from {inner_last}) where rank <= {k}"


def power(graph: str, ids: list[int], rounds: str, start: str = "source") -> str:
    """pw: s, v, ppr after so many rounds (a scalar query)."""
    if start == "zero":
        return f"{swept(ids, 124)}, pw as materialized (select st.s, st.v, sum(case when dg.deg = 0 then r else {A} * r end) as ppr from st join dg on dg.v = st.v where st.i < {rounds} group by st.s, st.v)"
    q = ", ".join(f"({i}::bigint)" for i in ids)
    return f"""qs(s) as (values {q}), pi(i, s, v, x) as (select 0, s, s, 1::double from qs
        union all select i + 1, s, v, sum(y) from (select pi.i, pi.s, e.dst as v, {1 - A} * x / e.deg as y from pi join e on e.src = pi.v where pi.i < {rounds}
            union all select distinct pi.i, pi.s, pi.s, {A}::double from pi where pi.i < {rounds}) group by i + 1, s, v),
    pw as materialized (select s, v, x as ppr from pi where i = {rounds})"""


POWER_ROUNDS = f"(select ceil(ln(0.5 / n) / ln({1 - A}) - 1e-9)::bigint from gp)"


def threshold_push(ids: list[int], r_max: str, hold: str = "", cap: int = 400) -> str:
    """tp: s, v, r, p at the end."""
    held = f" and v not in ({hold})" if hold else ""
    return f"""tp0(i, s, v, r, p) as (select 0, q.s, q.s, 1::double, 0::double from {listed(ids)} q(s)
        union all select i + 1, s, v, sum(r), sum(p) from (
            select i, s, v, case when a then 0 else r end as r, p + case when a and deg = 0 then r when a then {A} * r else 0 end as p from (select t.i, t.s, t.v, t.r, t.p, dg.deg, t.r > {r_max} * greatest(1, dg.deg){held.replace('v not', 't.v not')} as a from tp0 t join dg on dg.v = t.v where t.i < {cap})
            union all select t.i, t.s, e.dst, {1 - A} * t.r / e.deg, 0 from tp0 t join e on e.src = t.v where t.i < {cap} and t.r > {r_max} * e.deg{held.replace('v not', 't.v not')}) group by i + 1, s, v),
    tp as materialized (select s, v, r, p from tp0 where i = {cap})"""
