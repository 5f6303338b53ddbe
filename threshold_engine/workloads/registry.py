"""All queries by name, with DuckDB oracles in unpruned form."""

from __future__ import annotations

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def workload(name: str, sql: str | None = None):
    def put(fn):
        QUERIES[name] = fn
        if sql:
            ORACLES[name] = sql
        return fn

    return put


# Derived relations in DuckDB.
FOLLOW = """(select distinct l_partkey as src, dst from (select l_partkey, l_quantity, lead(l_partkey) over (partition by l_orderkey
 order by l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice) as dst from lineitem) where dst is not null)"""
FOLLOW_HOT = FOLLOW.replace("where dst is not null", "where dst is not null and l_quantity >= 48")
TYPED = """(select distinct * from (
 select 'C' || o_custkey as src, 'placed' as label, 'O' || o_orderkey as dst from orders
 union all select 'O' || l_orderkey, 'contains', 'P' || l_partkey from lineitem
 union all select 'P' || l_partkey, 'supplied_by', 'S' || l_suppkey from lineitem
 union all select 'S' || s_suppkey, 'in_nation', 'N' || s_nationkey from supplier
 union all select 'C' || c_custkey, 'in_nation', 'N' || c_nationkey from customer
 union all select 'N' || n_nationkey, 'in_region', 'R' || n_regionkey from nation))"""


def pairs_sql(graph: str, k: int) -> str:
    """CTE text for the distinct k-hop pairs p{k}(x, y) over g(src, dst)."""
    out = f"g as materialized {graph}, p1 as (select src as x, dst as y from g)"
    for i in range(2, k + 1):
        out += f", p{i} as materialized (select distinct g.src as x, p.y from g join p{i - 1} p on g.dst = p.x)"
    return out


def bits_sql(graph: str, k: int, most: int = 20_000) -> str:
    """CTE text for b1..b{k}(x, b): the k-hop targets of x as a bit string, for whole graphs whose pairs are too many to list. Node ids go up to `most`."""
    out = f"g as materialized {graph}, b1 as materialized (select src as x, bitstring_agg(dst, 0, {most}) as b from g group by src)"
    for i in range(2, k + 1):
        out += f", b{i} as materialized (select g.src as x, bit_or(p.b) as b from g join b{i - 1} p on g.dst = p.x group by g.src)"
    return out + ", y as materialized (select distinct dst as y from g)"


def walks_sql(graph: str, k: int) -> str:
    """CTE text for w1..w{k}(x, y, c): the number of k-hop walks of each pair."""
    out = f"g as materialized {graph}, w1 as (select src as x, dst as y, 1::bigint as c from g)"
    for i in range(2, k + 1):
        out += f", w{i} as materialized (select g.src as x, w.y, sum(w.c)::bigint as c from g join w{i - 1} w on g.dst = w.x group by 1, 2)"
    return out
