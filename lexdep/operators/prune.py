"""Minimality from the known dependencies alone, and from data."""

from __future__ import annotations

from collections.abc import Iterable

from lexdep.model import Attrs, OrderDep, ordered_pairs, prefixes


class Known:
    """Valid dependencies, asked whether one follows by prefixes."""

    def __init__(self, ods: Iterable[OrderDep], prefix_closed: bool = True):
        self.by_left: dict[Attrs, set[Attrs]] = {}
        for od in ods:
            self.by_left.setdefault(od.lhs, set()).update(prefixes(od.rhs) if prefix_closed else [od.rhs])

    def plain(self, items: Attrs) -> bool:
        """Whether no part of the list makes a later part redundant."""
        return not any(w in self.by_left.get(u, ()) for u, w in ordered_pairs(items))


def keep_minimal(valid: Iterable[OrderDep], prefix_closed: bool = True) -> set[OrderDep]:
    """Those of the valid dependencies that no other one dominates and whose sides are minimal lists.

    x -> y is dominated by x' -> y y' with x' a prefix of x, other than itself.
    """
    valid = set(valid)
    known = Known(valid, prefix_closed)
    plain = {od for od in valid if known.plain(od.lhs) and known.plain(od.rhs)}
    longest: dict[tuple[Attrs, Attrs], set[OrderDep]] = {}
    for od in plain:
        for part in prefixes(od.rhs):
            longest.setdefault((od.lhs, part), set()).add(od)
    return {od for od in plain if not any(longest.get((x, od.rhs), set()) - {od} for x in prefixes(od.lhs))}


def dominated_strictly(od: OrderDep, attrs: Iterable[str], known: Known) -> bool:
    """The strict reading: a longer right side counts even if it is no minimal list, so a redundant attribute that could
    follow the right side already dominates."""
    return any(not known.plain((*od.rhs, a)) for a in attrs if a not in od.lhs and a not in od.rhs)
