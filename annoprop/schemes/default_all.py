"""Sets come from every cell that a value could be copied from.

A finite set of queries stands for all equivalent ones: a representative that
carries from each attribute equal to an output's source, and for each such
attribute an auxiliary query that reads one more, freely chosen tuple of its
relation with the same value in it.
"""

from __future__ import annotations

from annoprop.lang.ast import AttrRef, Carry, Equal, Fragment, Scheme, UnionQuery, fragments
from annoprop.logic.equality import classes


def representative(f: Fragment, through_constants: bool = True) -> Fragment:
    found = classes(f, through_constants)
    carries = []
    for r, o in f.select:
        carries.append(Carry(r, o))
        carries += [Carry(x, o) for x in sorted(found[r]) if x != r]
    return f.with_(scheme=Scheme.CUSTOM, carries=tuple(carries))


def auxiliaries(rep: Fragment, optimized: bool = True, dedup: bool = False) -> tuple[Fragment, ...]:
    """One query for each pair of the representative.

    ``optimized``: an auxiliary carries only what the representative doesn't.
    ``dedup``: of auxiliaries that read the same attribute of the same relation
    for the same output, one stays.
    """
    made, seen = [], set()
    taken = {v for v, _ in rep.from_}
    for c in rep.carries:
        relation = rep.relation_of[c.source.var]
        triple = (relation, c.source.attr, c.out)
        if dedup and triple in seen:
            continue
        seen.add(triple)
        fresh = c.source.var + "_other"
        while fresh in taken:
            fresh += "_"
        more = AttrRef(fresh, c.source.attr)
        made.append(rep.with_(
            from_=(*rep.from_, (fresh, relation)),
            where=(*rep.where, Equal(more, c.source)),
            carries=(() if optimized else rep.carries) + (Carry(more, c.out),),
        ))
    return tuple(made)


def basis(f: Fragment, optimized: bool = True, dedup: bool = False, bag: bool = False, through_constants: bool = True) -> tuple[Fragment, ...]:
    """The representative, then the auxiliaries; as bags only the representative."""
    rep = representative(f, through_constants)
    return (rep,) if bag else (rep, *auxiliaries(rep, optimized, dedup))


def basis_union(q: UnionQuery | Fragment, **options: bool) -> tuple[Fragment, ...]:
    """The bases of all fragments that carry from everywhere, and the others as they are."""
    out: list[Fragment] = []
    for f in fragments(q):
        out += basis(f, **options) if f.scheme is Scheme.DEFAULT_ALL else (f,)
    return tuple(out)


def triples(f: Fragment, through_constants: bool = True) -> dict[str, list[tuple[str, str]]]:
    """For each output, the (relation, attribute) pairs whose values reach it."""
    rep = representative(f, through_constants)
    out: dict[str, list[tuple[str, str]]] = {o: [] for o in f.outs}
    for c in rep.carries:
        t = (rep.relation_of[c.source.var], c.source.attr)
        if t not in out[c.out]:
            out[c.out].append(t)
    return out
