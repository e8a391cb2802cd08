"""DuckDB answers: the assignment as a recursion over all pairs, with units for capacities."""

from __future__ import annotations


def recursive_pairs(a_sql: str, b_sql: str, by: str | None = None) -> str:
    """``a_id, b_id, d2``: drop pairs with an end matched in the step before, then match those ranked first on both ends."""
    k = f"{by}, " if by else ""
    on = f"a.{by} = b.{by}" if by else "true"
    ka = f"a.{by}, " if by else ""
    first = f"row_number() over (partition by {k}a_id order by d2, b_id) = 1 and row_number() over (partition by {k}b_id order by d2, a_id) = 1"
    return f"""with recursive a as ({a_sql}), b as ({b_sql}),
e as (select {ka}a.id as a_id, b.id as b_id, ((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y))::bigint as d2 from a join b on {on}),
r as (
  select 0 as step, {k}a_id, b_id, d2, {first} as hit from e
  union all
  select step + 1, {k}a_id, b_id, d2, {first} from (
    select *, bool_or(hit) over (partition by {k}a_id) as gone_a, bool_or(hit) over (partition by {k}b_id) as gone_b from r) s
  where not gone_a and not gone_b),
pairs as (select {k}a_id, b_id, d2 from r where hit)
"""


def recursive_units(a_sql: str, b_sql: str) -> str:
    """``a_id, b_id, d2, units``: the same with units, of which a pair ranked first on both ends gets as many as both still have."""
    first = "row_number() over (partition by a_id order by d2, b_id) = 1 and row_number() over (partition by b_id order by d2, a_id) = 1"
    units = f"case when {first} then least(a_left, b_left) else 0 end as units"
    return f"""with recursive a as ({a_sql}), b as ({b_sql}),
e as (select a.id as a_id, b.id as b_id, ((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y))::bigint as d2, a.cap::bigint as a_left, b.cap::bigint as b_left from a cross join b),
r as (
  select 0 as step, *, {units} from e
  union all
  select step + 1, a_id, b_id, d2, a_left, b_left, {units} from (
    select step, a_id, b_id, d2, a_left - sum(units) over (partition by a_id) as a_left, b_left - sum(units) over (partition by b_id) as b_left from r) s
  where a_left > 0 and b_left > 0),
pairs as (select a_id, b_id, d2, units::bigint as units from r where units > 0)
"""


def all_pairs(a_sql: str, b_sql: str) -> str:
    return f"""with a as ({a_sql}), b as ({b_sql}),
e as (select a.id as a_id, b.id as b_id, ((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y))::bigint as d2 from a cross join b)
"""
