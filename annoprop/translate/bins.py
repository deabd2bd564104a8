"""A carry list dealt out to plain queries that fetch one companion per output."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from annoprop.lang.ast import AttrRef, Fragment
from annoprop.schemes import custom, default_all


@dataclass(frozen=True)
class SpjPlan:
    """A select-project-join query: the fragment's body, and at most one source of a set per output."""

    fragment: Fragment
    sets: tuple[tuple[str, AttrRef | None], ...]


def fill(f: Fragment) -> dict[str, list[AttrRef]]:
    """For each output, the sources of its sets."""
    bins: dict[str, list[AttrRef]] = {o: [] for o in f.outs}
    for c in custom.pairs(f):
        if c.source not in bins[c.out]:
            bins[c.out].append(c.source)
    return bins


def rounds(f: Fragment) -> list[SpjPlan]:
    """As many queries as the largest bin has entries, and one where all are empty."""
    bins = fill(f)
    n = max(1, *map(len, bins.values()))
    return [SpjPlan(f, tuple((o, b[k] if k < len(b) else None) for o, b in bins.items())) for k in range(n)]


def counts(f: Fragment, optimized: bool = True) -> tuple[int, int]:
    """(queries in the basis, plain queries run for them)."""
    members = default_all.basis(f, optimized)
    return len(members), sum(len(rounds(m)) for m in members)


def all_rounds(members: Sequence[Fragment]) -> list[SpjPlan]:
    return [p for m in members for p in rounds(m)]
