"""Whether one union of queries carries no more annotations than another."""

from __future__ import annotations

from collections.abc import Sequence

from annoprop.logic.cq import ConjunctiveQuery
from annoprop.logic.homomorphism import all_from


def ann_contained(left: Sequence[ConjunctiveQuery], right: Sequence[ConjunctiveQuery]) -> bool:
    """Every set that a left query puts into a cell is put there by the right ones.

    For each head place of each left query and each body place of its
    variable, some right query must map onto it so that the subgoal hit comes
    from a subgoal that holds the head's variable in the same column.
    """
    return all(_covered(u, i, p, j, right) for u in left for i, t in enumerate(u.head) for p, j in u.occurrences(t)) and all(
        any(next(all_from(v, u), None) for v in right) for u in left
    )


def _covered(u: ConjunctiveQuery, i: int, p: int, j: int, right: Sequence[ConjunctiveQuery]) -> bool:
    for v in right:
        for _, hit in all_from(v, u):
            if any(target == p and v.body[q].terms[j] == v.head[i] for q, target in enumerate(hit)):
                return True
    return False


def ann_equivalent(left: Sequence[ConjunctiveQuery], right: Sequence[ConjunctiveQuery]) -> bool:
    return ann_contained(left, right) and ann_contained(right, left)
