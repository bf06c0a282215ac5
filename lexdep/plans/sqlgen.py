"""SQL that says what the engine computes, for an independent engine to check."""

from __future__ import annotations

from collections.abc import Iterable, Sequence

from lexdep.model import Attrs, OrderDep, ordered_pairs
from lexdep.operators.small import all_lists


def _packed(attrs: Sequence[str]) -> str:
    return "struct_pack(" + ", ".join(f"k{i} := {a}" for i, a in enumerate(attrs)) + ")"


def _agreeing(a: str, b: str, n: int) -> str:
    return "case " + " ".join(f"when {a}.k{i} is distinct from {b}.k{i} then {i}" for i in range(n)) + f" else {n} end"


def verdict_sql(relation: str, od: OrderDep) -> str:
    """One row: the dependency's verdict on a relation; rows with a null in it are left out."""
    n, x = len(od.rhs), ", ".join(od.lhs)
    known = " and ".join(f"{a} is not null" for a in (*od.lhs, *od.rhs))
    return f"""select '{od.od_id}' as od_id, coalesce(bool_and(lo = hi and coalesce(before <= lo, true)), true) as is_valid,
  coalesce(min(case when lo <> hi then {_agreeing("lo", "hi", n)} else {n} end), {n})::int as split_free_len,
  coalesce(min(case when before > lo then {_agreeing("before", "lo", n)} else {n} end), {n})::int as swap_free_len,
  count(*) filter (lo <> hi)::bigint as n_split_groups, count(*) filter (before > lo)::bigint as n_swap_pairs
from (select lo, hi, lag(hi) over (order by {x}) as before from (select {x}, min({_packed(od.rhs)}) as lo, max({_packed(od.rhs)}) as hi from {relation} where {known} group by {x}))"""


def verdicts_sql(select: str, ods: Iterable[OrderDep]) -> str:
    ods = sorted(ods)
    body = "\nunion all\n".join(verdict_sql("t", od) for od in ods)
    known = " and ".join(f"{a} is not null" for a in sorted({a for od in ods for a in (*od.lhs, *od.rhs)}))
    return f"with t as materialized (select * from ({select}) where {known})\n{body}"


def _values(rows: Iterable[tuple], columns: str) -> str:
    quoted = ", ".join("(" + ", ".join(f"'{v}'" for v in r) + ")" for r in rows)
    return f"(select * from (values {quoted}) as v({columns}))" if quoted else f"(select {', '.join(f'null::varchar as {c}' for c in columns.split(', '))} where false)"


def minimal_ctes(prefix: str, select: str, attrs: Sequence[str], strict: bool = False, listed: bool = False) -> str:
    """Common table expressions {prefix}_t .. {prefix}_minimal(od_id): the valid and minimal dependencies of a relation,
    every pair of lists judged and minimality by the definition. strict: a longer right side dominates even if it is no
    minimal list. Equal rows count once: no verdict hangs on their number. listed: one query for all pairs,
    for many attributes of one type."""
    lists = all_lists(list(attrs), len(attrs) - 1)
    pairs = [OrderDep(x, y) for x in lists for y in lists if not set(x) & set(y)]
    name = ",".join
    redundant = [(name(z), f"{name(u)}->{name(w)}") for z in lists for u, w in ordered_pairs(z)]
    sides = [(od.od_id, name(od.lhs), name(od.rhs)) for od in pairs]
    p, plain = prefix, "" if strict else f" and v.y not in (select z from {prefix}_redundant)"
    verdicts = _verdicts_of_lists(f"{p}_t", pairs, attrs) if listed else "\nunion all\n".join(f"select od_id, is_valid from ({verdict_sql(p + '_t', od)})" for od in pairs)
    return f"""{p}_t as materialized (select distinct * from ({select})),
{p}_valid as materialized (select od_id, x, y from {_values(sides, "od_id, x, y")} join (select od_id from ({verdicts}) where is_valid) using (od_id)),
{p}_redundant as materialized (select distinct z from {_values(redundant, "z, od_id")} join {p}_valid using (od_id)),
{p}_minimal as materialized (
  select s.od_id, s.x, s.y from {p}_valid s
  where s.x not in (select z from {p}_redundant) and s.y not in (select z from {p}_redundant)
    and not exists (select 1 from {p}_valid v where v.od_id <> s.od_id and starts_with(s.x || ',', v.x || ',') and starts_with(v.y || ',', s.y || ','){plain}))"""


def _verdicts_of_lists(relation: str, pairs: Iterable[OrderDep], attrs: Sequence[str]) -> str:
    """od_id and is_valid of all pairs in one grouped query: keys are lists of values, so the attributes are of one type."""
    at = lambda items: "[" + ", ".join(str(attrs.index(a) + 1) for a in items) + "]"
    asked = ", ".join(f"('{od.od_id}', {at(od.lhs)}, {at(od.rhs)})" for od in pairs)
    return f"""select od_id, bool_and(lo = hi and coalesce(before <= lo, true)) as is_valid
from (select od_id, lo, hi, lag(hi) over (partition by od_id order by kx) as before
  from (select od_id, kx, min(ky) as lo, max(ky) as hi
    from (select od_id, list_transform(x, lambda i: r[i]) as kx, list_transform(y, lambda i: r[i]) as ky
      from (values {asked}) as asked(od_id, x, y), (select [{", ".join(attrs)}] as r from {relation})) group by od_id, kx)) group by od_id"""


def discover_sql(select: str, attrs: Sequence[str]) -> str:
    return f"with {minimal_ctes('d', select, attrs)}\nselect od_id from d_minimal"


def change_sql(base: str, delta: str, attrs: Sequence[str], strict: bool = False, listed: bool = False) -> str:
    """sign and od_id of the change from a base to base and inserts."""
    cols = ", ".join(attrs)
    union = f"select {cols} from ({base}) union all select {cols} from ({delta})"
    return f"""with {minimal_ctes('b', base, attrs, strict, listed)},
{minimal_ctes('u', union, attrs, strict, listed)}
select '-' as sign, od_id from b_minimal where od_id not in (select od_id from u_minimal)
union all select '+' as sign, od_id from u_minimal where od_id not in (select od_id from b_minimal)"""


def key_list(attrs: Attrs) -> str:
    return ", ".join(attrs)
