"""Basis, factored form and enumeration agree on tiny databases."""

import itertools
import random

from annoprop import oracles
from annoprop.lang.ast import Scheme, eq, lit, query

ATTRS = {"r": ("a", "b"), "s": ("c",)}


def database(rng):
    ids = itertools.count()
    cell = lambda: (rng.randrange(2), frozenset(f"x{next(ids)}" for _ in range(rng.randrange(2))))
    return {n: (attrs, [tuple(cell() for _ in attrs) for _ in range(rng.randrange(1, 4))]) for n, attrs in ATTRS.items()}


def fragment(rng):
    variables = [(f"v{k}", rng.choice(list(ATTRS))) for k in range(rng.randrange(1, 3))]
    cells = [f"{v}.{a}" for v, rel in variables for a in ATTRS[rel]]
    q = query().from_(**dict(variables))
    for _ in range(rng.randrange(3)):
        a, b = rng.choice(cells), rng.choice(cells)
        if a != b:
            q.where(eq(a, b))
    return q.select(**{f"o{k}": rng.choice(cells) for k in range(rng.randrange(1, 3))})._made(Scheme.DEFAULT_ALL)


def test_basis_equals_enumeration_and_factored():
    rng = random.Random(42)
    for _ in range(60):
        f, tables = fragment(rng), database(rng)
        basis = oracles.evaluate(f, tables)
        assert basis == oracles.factored_eval(f, tables)
        assert basis == oracles.default_all_by_enumeration(f, tables, extra=1)


def test_default_within_representative_within_everywhere():
    rng = random.Random(7)
    for _ in range(40):
        f, tables = fragment(rng), database(rng)
        low = oracles.evaluate(f.with_(scheme=Scheme.DEFAULT), tables)
        high = oracles.evaluate(f, tables)
        assert low.keys() == high.keys()
        assert all(a <= b for k in low for a, b in zip(low[k], high[k]))


def test_constants_link_attributes():
    tables = {"r": (("a", "b"), [((5, frozenset("p")), (1, frozenset()))]), "s": (("c",), [((5, frozenset("q")),)])}
    f = query().from_(x="r", y="s").where(eq("x.a", lit(5)), eq("y.c", lit(5))).select(o="x.a").default_all()
    assert oracles.evaluate(f, tables) == {(5,): (frozenset("pq"),)}
