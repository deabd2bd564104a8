"""Sets come from the cell that a value is copied from."""

from __future__ import annotations

from annoprop.lang.ast import Carry, Fragment, Scheme


def to_custom(f: Fragment) -> Fragment:
    return f.with_(scheme=Scheme.CUSTOM, carries=tuple(Carry(r, o) for r, o in f.select))
