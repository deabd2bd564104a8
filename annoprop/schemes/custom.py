"""Sets go where the query says."""

from __future__ import annotations

from annoprop.lang.ast import Carry, Fragment, Scheme


def pairs(f: Fragment) -> tuple[Carry, ...]:
    """The carry list of a fragment that isn't carried from everywhere."""
    from annoprop.schemes import default

    if f.scheme is Scheme.DEFAULT:
        return default.to_custom(f).carries
    if f.scheme is Scheme.DEFAULT_ALL:
        raise ValueError("sets carried from everywhere need several queries; see default_all.basis")
    return f.carries if f.scheme is Scheme.CUSTOM else ()
