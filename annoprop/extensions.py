"""What the method leaves open; each raises until someone settles it."""

from __future__ import annotations

from annoprop.model import Unsupported


def certain_scheme(*_: object) -> None:
    raise Unsupported("sets that every equivalent query carries: no finite set of queries is known for them")


def why_provenance(*_: object) -> None:
    raise Unsupported("the source tuples that justify a tuple aren't carried; functions.provenance.reverse finds them for one tuple")


def tuple_annotations(*_: object) -> None:
    raise Unsupported("only cells carry annotations")


def relation_annotations(*_: object) -> None:
    raise Unsupported("only cells carry annotations")


def hierarchical_annotations(*_: object) -> None:
    raise Unsupported("nested data is one cell each")
