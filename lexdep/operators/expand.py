"""Repair of broken dependencies: shorter right sides against swaps, longer left sides against splits.

A swap survives every longer left side, so the right side is cut to its swap-free prefix. A split group may be parted by
further attributes: left sides grow level by level, each level one batch of verdicts on the conflict rows alone, as a
group without a split on the right side never gains a violation. An attribute that swaps inside a conflict ends its
branch; one that parts all conflicts is a result; a list that extends a result is skipped.
"""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lexdep.functions.durable import cut
from lexdep.functions.ordering import key
from lexdep.model import Attrs, OrderDep, Verdict, is_prefix, prefixes
from lexdep.operators.small import CodedTable, gather
from lexdep.operators.verdicts import judge

#: Conflict rows up to this number are judged on the driver; more stay distributed.
LOCAL_CONFLICT_ROWS = 50_000


@dataclass
class ExpandOptions:
    instance_prune: bool = True
    longest_lhs: int | None = None
    local_conflict_rows: int = LOCAL_CONFLICT_ROWS


def conflict_rows(rows: DataFrame, lhs: Attrs, rhs: Attrs, attrs: Sequence[str]) -> DataFrame:
    """Distinct rows, over attrs, of the groups of lhs that differ on rhs."""
    split = rows.groupBy(*lhs).agg(F.min(key(rhs)).alias("_lo"), F.max(key(rhs)).alias("_hi")).where(F.col("_lo") != F.col("_hi")).select(*(F.col(a).alias(f"_x{i}") for i, a in enumerate(lhs)))
    met = None
    for i, a in enumerate(lhs):
        same = rows[a].eqNullSafe(split[f"_x{i}"])
        met = same if met is None else met & same
    return rows.join(split, met, "left_semi").select(*attrs).distinct()


def order_safe_attrs(conflicts: DataFrame, group: Attrs, attrs: Sequence[str], rhs: Attrs) -> list[str]:
    """Attributes that, sorted inside each conflict group, put no greater rhs before a smaller one."""
    found = judge(conflicts, [OrderDep((*group, a), rhs) for a in attrs])
    return [od.lhs[-1] for od, v in found.items() if v.swap_free >= len(rhs)]


def refine_conflicts(conflicts: DataFrame, group: Attrs, attr: str, rhs: Attrs) -> DataFrame:
    """Rows of the conflict groups that remain in conflict once attr parts them."""
    return conflict_rows(conflicts, (*group, attr), rhs, conflicts.columns)


def swaps_in_groups(conflicts: DataFrame, group: Attrs, attr: str, rhs: Attrs) -> DataFrame:
    """Number of neighbouring attr values, inside each conflict group, whose rhs values are inverted."""
    values = conflicts.groupBy(*group, attr).agg(F.min(key(rhs)).alias("_lo"), F.max(key(rhs)).alias("_hi"))
    inverted = F.lag("_hi").over(Window.partitionBy(*group).orderBy(attr)) > F.col("_lo")
    return values.withColumn("_bad", F.coalesce(inverted, F.lit(False))).groupBy(*group).agg(F.count_if("_bad").alias("n_swaps"))


def grow_lhs(conflicts, lhs: Attrs, rhs: Attrs, free: Sequence[str], taken: Iterable[Attrs], options: ExpandOptions) -> set[Attrs]:
    """All shortest extensions of lhs under which rhs has no violation on the conflicts (a CodedTable or a DataFrame)."""
    taken, found, front = set(taken), set(), [lhs]
    ask = conflicts.judge if isinstance(conflicts, CodedTable) else (lambda ods: judge(conflicts, ods))
    while front:
        longer = [(*u, a) for u in front for a in free if a not in u and not any(is_prefix(t, (*u, a)) for t in taken | found)]
        longer = [u for u in longer if options.longest_lhs is None or len(u) <= options.longest_lhs]
        verdicts = ask([OrderDep(u, rhs) for u in longer])
        front = []
        for u in longer:
            v = verdicts[OrderDep(u, rhs)]
            if v.is_valid:
                found.add(u)
            elif v.swap_free >= len(rhs) or not options.instance_prune:
                front.append(u)
    return found


def repair_by_expansion(rows: DataFrame, verdict: Verdict, attrs: Sequence[str], options: ExpandOptions | None = None) -> set[OrderDep]:
    """Valid dependencies from one that broke: left side grown, right side cut.

    rows: what the verdict was judged on (local data and inserts, or everything), normalised: a DataFrame or a CodedTable.
    """
    options = options or ExpandOptions()
    od = verdict.od
    rhs = od.rhs[: verdict.swap_free]
    results: set[OrderDep] = set()
    taken: set[Attrs] = set()
    whole = None  # conflicts of the longest right side hold those of all shorter ones
    while rhs:
        if verdict.split_free >= len(rhs):
            results.add(OrderDep(od.lhs, rhs))
            break
        free = [a for a in attrs if a not in od.lhs and a not in rhs]
        if isinstance(rows, CodedTable):
            whole = (rows if whole is None else whole).conflicts(od.lhs, rhs)
        else:
            whole = cut(conflict_rows(rows if whole is None else whole, od.lhs, rhs, attrs))
        count = whole.n if isinstance(whole, CodedTable) else whole.count()
        conflicts = gather(whole, list(attrs), count=count) if not isinstance(whole, CodedTable) and count <= options.local_conflict_rows else whole
        grown = grow_lhs(whole if conflicts is None else conflicts, od.lhs, rhs, free, taken, options)
        results |= {OrderDep(u, rhs) for u in grown}
        taken |= grown
        rhs = rhs[:-1]
    return results


def shortened(od: OrderDep) -> list[OrderDep]:
    """The dependency with every shorter right side."""
    return [OrderDep(od.lhs, part) for part in prefixes(od.rhs)]
