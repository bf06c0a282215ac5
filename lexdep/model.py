"""Order dependencies between attribute lists, and list helpers that touch no data."""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

Attrs = tuple[str, ...]


@dataclass(frozen=True, order=True)
class OrderDep:
    """Sorting by lhs also sorts by rhs, ties included."""

    lhs: Attrs
    rhs: Attrs

    @property
    def od_id(self) -> str:
        return f"{','.join(self.lhs)}->{','.join(self.rhs)}"

    @classmethod
    def of(cls, text: str) -> OrderDep:
        """From "a,b->c,d"."""
        left, right = text.split("->")
        return cls(tuple(a.strip() for a in left.split(",")), tuple(a.strip() for a in right.split(",")))


@dataclass(frozen=True)
class Verdict:
    """What the data say of one dependency.

    split_free and swap_free: length of the longest right-side prefix without a split, without a swap.
    """

    od: OrderDep
    split_free: int
    swap_free: int
    n_split_groups: int = 0
    n_swap_pairs: int = 0

    @property
    def is_valid(self) -> bool:
        return min(self.split_free, self.swap_free) >= len(self.od.rhs)

    @property
    def reason(self) -> str:
        split, swap = self.split_free < len(self.od.rhs), self.swap_free < len(self.od.rhs)
        return "both" if split and swap else "split" if split else "swap" if swap else ""


def prefixes(items: Attrs) -> list[Attrs]:
    """Non-empty prefixes, shortest first."""
    return [items[: i + 1] for i in range(len(items))]


def places(items: Attrs, part: Attrs) -> list[int]:
    """Where part stands contiguously in items."""
    return [i for i in range(len(items) - len(part) + 1) if items[i : i + len(part)] == part]


def is_prefix(part: Attrs, items: Attrs) -> bool:
    return items[: len(part)] == part


def ordered_pairs(items: Attrs) -> Iterator[tuple[Attrs, Attrs]]:
    """Disjoint contiguous sub-lists (u, w) of items with w somewhere after u."""
    n = len(items)
    for i in range(n):
        for j in range(i + 1, n):
            for k in range(j, n):
                for m in range(k + 1, n + 1):
                    yield items[i:j], items[k:m]


def by_lhs(ods: Iterable[OrderDep]) -> dict[Attrs, list[OrderDep]]:
    """Dependencies grouped by left side, in canonical order."""
    out: dict[Attrs, list[OrderDep]] = {}
    for od in sorted(set(ods), key=lambda o: (len(o.lhs), o)):
        out.setdefault(od.lhs, []).append(od)
    return out
