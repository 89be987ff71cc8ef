"""DuckDB SQL of the graphs: distinct pairs (src, dst) of each, and the numbered edges on top."""

from __future__ import annotations

_SALES = "(select o_custkey c, l_partkey p, l_suppkey s from orders join lineitem on o_orderkey = l_orderkey)"


def _undirected(pairs: str) -> str:
    return f"select src, dst from ({pairs}) union select dst, src from ({pairs})"


PAIRS: dict[str, str] = {
    "basket": _undirected(f"select distinct 2 * c as src, 2 * p + 1 as dst from {_SALES}"),
    "supplychain": f"select 3 * c as src, 3 * s + 1 as dst from {_SALES} union select 3 * s + 1, 3 * p + 2 from {_SALES} union select 3 * p + 2, 3 * c from {_SALES}",
    "handoff": "select distinct src, dst from (select user_id as src, lead(user_id) over (order by ts, event_id) as dst from events) where src <> dst",
    "activity": _undirected("select distinct 2 * user_id as src, 2 * dense_rank() over (order by event_type) + 1 as dst from events"),
    "props": _undirected("select distinct 2 * user_id as src, 2 * json_extract_string(props, '$.k')::bigint + 1 as dst from events"),
    "geo": _undirected("select 4 * c_custkey as src, 4 * c_nationkey::bigint + 2 as dst from customer union select 4 * s_suppkey + 1, 4 * s_nationkey::bigint + 2 from supplier union select 4 * n_nationkey::bigint + 2, 4 * n_regionkey::bigint + 3 from nation"),
    "docsrc": _undirected("select 3 * doc_id as src, 3 * dense_rank() over (order by source) + 1 as dst from documents union select 3 * doc_id, 3 * dense_rank() over (order by lang) + 2 from documents"),
    "cust2supp": f"select distinct 2 * c as src, 2 * s + 1 as dst from {_SALES}",
    "weblinks": "select distinct 2 * page_id as src, 2 * dense_rank() over (order by target) + 1 as dst from (select page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) as target from pages)",
    "convturn": "select distinct a.n as src, b.n as dst from (select kind, lead(kind) over (partition by conv_id order by turn) as next from (select conv_id, turn, role || ':' || turn as kind from conversations)) f join (select kind, dense_rank() over (order by kind) as n from (select distinct role || ':' || turn as kind from conversations)) a on f.kind = a.kind join (select kind, dense_rank() over (order by kind) as n from (select distinct role || ':' || turn as kind from conversations)) b on f.next = b.kind",
    "knn": "select src, dst from (select a.vec_id as src, b.vec_id as dst, row_number() over (partition by a.vec_id order by round(list_cosine_similarity(a.embedding::double[], b.embedding::double[]), 6) desc, b.vec_id) as k from embeddings a join embeddings b on a.vec_id <> b.vec_id) where k <= 10",
}


def two_cycle(n: int) -> str:
    return f"select i as src, case when i = 2 then 1 else 2 end as dst from range(1, {n + 1}) r(i)"


def pendant(n: int) -> str:
    return f"select a.i as src, b.i as dst from range(1, {n + 1}) a(i), range(1, {n + 1}) b(i) where a.i <> b.i and a.i <> 2 and b.i <> 2 union all select 1, 2 union all select 2, 1"


def edges(name: str, dangling: str = "absorb") -> str:
    """src, dst, rank, deg of a graph, its own edge added to a vertex without any under self_loop."""
    pairs = PAIRS.get(name, name)
    if dangling == "self_loop":
        pairs = f"select src, dst from ({pairs}) union select dst, dst from ({pairs}) where dst not in (select src from ({pairs}))"
    return f"select src::bigint as src, dst::bigint as dst, (row_number() over (partition by src order by dst) - 1)::int as rank, (count(*) over (partition by src))::int as deg from ({pairs})"
