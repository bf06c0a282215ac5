"""Candidates from lists that stop being redundant once a dependency breaks. No data is touched."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from lexdep.model import Attrs, OrderDep, Verdict, places, prefixes

MAX_CANDIDATES = 20_000


@dataclass(frozen=True)
class Candidate:
    """origin: the known dependency it was made from; rule: how; needs_base: it may be invalid on the base."""

    od: OrderDep
    origin: OrderDep
    rule: str
    needs_base: bool = False


def enrich_list(items: Attrs, od: OrderDep) -> set[Attrs]:
    """items, and items with od's right side put in at every place after its left side, if that stands in items and the
    right side shares nothing with items."""
    found = {items}
    if not set(items) & set(od.rhs):
        for at in places(items, od.lhs):
            for i in range(at + len(od.lhs), len(items) + 1):
                found.add(items[:i] + od.rhs + items[i:])
    return found


def broken_prefixes(verdicts: Iterable[Verdict]) -> list[OrderDep]:
    """The broken dependencies, and each with every shorter right side that is broken too."""
    return sorted({OrderDep(v.od.lhs, part) for v in verdicts for part in prefixes(v.od.rhs) if len(part) > min(v.split_free, v.swap_free)})


def closed_list(items: Attrs, steps: Iterable[OrderDep], limit: int = MAX_CANDIDATES, held: dict | None = None) -> set[Attrs]:
    """The fixpoint of enrich_list over the steps. held: what was found for other lists under the same steps and limit."""
    held = {} if held is None else held
    if items in held:
        return held[items]
    by_left = held.setdefault("steps", {})
    if not by_left:
        for step in steps:
            by_left.setdefault(step.lhs, []).append(step)
    found, front = {items}, [items]
    while front:
        met = ((y, step) for y in front for i in range(len(y)) for j in range(i + 1, len(y) + 1) for step in by_left.get(y[i:j], ()))
        new = {z for y, step in met for z in enrich_list(y, step)} - found
        found |= new
        if len(found) > limit:
            break
        front = sorted(new)
    held[items] = found
    return found


def enrich_od(od: OrderDep, broken: Iterable[OrderDep], variant: str = "closed", limit: int = MAX_CANDIDATES, held: dict | None = None) -> tuple[list[Candidate], bool]:
    """Candidates from one dependency, itself included, and whether the limit cut them short.

    'paper': one step on each side; give the broken dependencies themselves. 'closed': the fixpoint; give broken_prefixes;
    where the sides come to
    overlap, the right one loses what the left has gained, and the result must be checked on the base. held: see closed_list.
    """
    broken = sorted(set(broken))
    if variant == "paper":
        sides = [{z for b in broken for z in enrich_list(side, b)} | {side} for side in (od.lhs, od.rhs)]
    elif variant == "closed":
        sides = [closed_list(side, broken, limit, held) for side in (od.lhs, od.rhs)]
    else:
        raise ValueError("variant is 'paper' or 'closed'")
    if max(map(len, sides)) > limit:
        return [Candidate(od, od, "self")], True
    found: dict[OrderDep, Candidate] = {}
    for u in sorted(sides[0], key=lambda z: (len(z), z)):
        for v in sorted(sides[1], key=lambda z: (len(z), z)):
            rest = tuple(a for a in v if a not in u)
            if not rest or (rest != v and variant == "paper"):
                continue
            new = OrderDep(u, rest)
            if new not in found or (found[new].needs_base and rest == v):
                found[new] = Candidate(new, od, "enrich" if new != od else "self", rest != v)
            if len(found) > limit:
                return list(found.values()), True
    return list(found.values()), False
