"""Evaluation by brute force, for tiny tables: bindings one by one, equivalents by enumeration."""

from __future__ import annotations

import itertools
from collections.abc import Iterator

from annoprop.lang.ast import AttrRef, Const, Fragment, Query, Scheme, fragments
from annoprop.logic import cq
from annoprop.logic.cq import ConjunctiveQuery, Subgoal
from annoprop.logic.homomorphism import equivalent
from annoprop.schemes import custom, default_all

#: A relation: attribute names, and rows of (value, set) cells.
Table = tuple[tuple[str, ...], list[tuple[tuple[object, frozenset[str]], ...]]]
Answer = dict[tuple, tuple[frozenset[str], ...]]


def merged(rows: Iterator[tuple[tuple, tuple[frozenset[str], ...]]]) -> Answer:
    out: Answer = {}
    for values, sets in rows:
        old = out.get(values, tuple(frozenset() for _ in sets))
        out[values] = tuple(a | b for a, b in zip(old, sets))
    return out


def bindings(f: Fragment, tables: dict[str, Table]) -> Iterator[dict[AttrRef, tuple[object, frozenset[str]]]]:
    for rows in itertools.product(*(tables[rel][1] for _, rel in f.from_)):
        b = {AttrRef(v, a): cell for (v, rel), row in zip(f.from_, rows) for a, cell in zip(tables[rel][0], row)}
        ok = True
        for e in f.equalities:
            x = b[e.left][0]
            y = e.right.value if isinstance(e.right, Const) else b[e.right][0]
            ok &= x is not None and y is not None and x == y
        if ok:
            yield b


def naive_eval(f: Fragment, tables: dict[str, Table], bag: bool = False) -> Answer | list:
    """Custom or default carrying, read literally."""
    carries = custom.pairs(f)

    def emitted() -> Iterator[tuple[tuple, tuple[frozenset[str], ...]]]:
        for b in bindings(f, tables):
            yield tuple(b[r][0] for r, _ in f.select), tuple(frozenset().union(*(b[c.source][1] for c in carries if c.out == o)) for o in f.outs)

    return list(emitted()) if bag else merged(emitted())


def union_of(answers: list[Answer]) -> Answer:
    return merged((k, v) for a in answers for k, v in a.items())


def evaluate(q: Query, tables: dict[str, Table]) -> Answer:
    """Any query; everywhere by the basis."""
    parts = []
    for f in fragments(q):
        parts += [naive_eval(m, tables) for m in (default_all.basis(f) if f.scheme is Scheme.DEFAULT_ALL else (f,))]
    return union_of(parts)


def by_cq(q: ConjunctiveQuery, tables: dict[str, Table]) -> Answer:
    """A conjunctive query's tuples, each place with the sets of all cells of its variable."""

    def emitted() -> Iterator[tuple[tuple, tuple[frozenset[str], ...]]]:
        for rows in itertools.product(*(tables[g.relation][1] for g in q.body)):
            value: dict[object, object] = {}
            ok = True
            for g, row in zip(q.body, rows):
                for t, (x, _) in zip(g.terms, row):
                    want = t[1] if isinstance(t, tuple) else value.setdefault(t, x)
                    ok &= want == x and x is not None
            if ok:
                sets = [frozenset().union(*(rows[p][j][1] for p, j in q.occurrences(t))) for t in q.head]
                yield tuple(t[1] if isinstance(t, tuple) else value[t] for t in q.head), tuple(sets)

    return merged(emitted())


def enumerate_equivalents(f: Fragment, attrs: dict[str, tuple[str, ...]], extra: int = 1) -> Iterator[ConjunctiveQuery]:
    """Equivalent conjunctive queries with up to ``extra`` more subgoals over the same relations."""
    q = cq.of(f, attrs)
    names = sorted({t for g in q.body for t in g.terms if isinstance(t, str)})
    yield q
    for n in range(1, extra + 1):
        for relations in itertools.combinations_with_replacement(sorted(attrs), n):
            fresh = [f"w{k}" for k in range(sum(len(attrs[r]) for r in relations))]
            widths = [len(attrs[r]) for r in relations]
            for terms in itertools.product([*names, None], repeat=sum(widths)):
                free = iter(fresh)
                flat = [next(free) if t is None else t for t in terms]
                goals, at = [], 0
                for r, w in zip(relations, widths):
                    goals.append(Subgoal(r, tuple(flat[at : at + w])))
                    at += w
                more = ConjunctiveQuery(q.head, q.body + tuple(goals))
                if equivalent(more, q):
                    yield more


def default_all_by_enumeration(f: Fragment, tables: dict[str, Table], extra: int = 1) -> Answer:
    attrs = {r: t[0] for r, t in tables.items()}
    return union_of([by_cq(q, tables) for q in enumerate_equivalents(f, attrs, extra)])


def factored_eval(f: Fragment, tables: dict[str, Table]) -> Answer:
    """Tuples, and for each output the sets of all cells that hold its value."""
    pairs = default_all.triples(f)
    out: Answer = {}
    for values, own in naive_eval(default_all.representative(f), tables).items():
        sets = []
        for o, x, s in zip(f.outs, values, own):
            found = set(s)
            for rel, a in pairs[o]:
                j = tables[rel][0].index(a)
                found |= {n for row in tables[rel][1] if x is not None and row[j][0] == x for n in row[j][1]}
            sets.append(frozenset(found))
        out[values] = tuple(sets)
    return out
