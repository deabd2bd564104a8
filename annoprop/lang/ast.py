"""Queries as values: fragments and unions of fragments."""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from enum import Enum
from typing import Any


class Scheme(Enum):
    NONE = "nothing"
    CUSTOM = "custom"
    DEFAULT = "copied"
    DEFAULT_ALL = "everywhere"


@dataclass(frozen=True, order=True)
class AttrRef:
    """An attribute of a tuple variable."""

    var: str
    attr: str

    def __str__(self) -> str:
        return f"{self.var}.{self.attr}"


def ref(text: str) -> AttrRef:
    var, _, attr = text.partition(".")
    return AttrRef(var, attr)


@dataclass(frozen=True)
class Const:
    value: Any


@dataclass(frozen=True)
class Equal:
    """``left = right``; the right side may be a constant."""

    left: AttrRef
    right: AttrRef | Const


@dataclass(frozen=True)
class Other:
    """Any other condition, as SQL text in which attributes are written ``var.attr``."""

    sql: str
    refs: tuple[AttrRef, ...]


@dataclass(frozen=True)
class Carry:
    """The set of a source cell goes to an output cell."""

    source: AttrRef
    out: str


@dataclass(frozen=True)
class Fragment:
    """One DISTINCT select block with its propagation clause."""

    select: tuple[tuple[AttrRef, str], ...]
    from_: tuple[tuple[str, str], ...]  # variable, relation
    where: tuple[Equal | Other, ...] = ()
    scheme: Scheme = Scheme.DEFAULT
    carries: tuple[Carry, ...] = ()
    distinct: bool = True

    @property
    def outs(self) -> tuple[str, ...]:
        return tuple(o for _, o in self.select)

    @property
    def relation_of(self) -> dict[str, str]:
        return dict(self.from_)

    @property
    def equalities(self) -> tuple[Equal, ...]:
        return tuple(c for c in self.where if isinstance(c, Equal))

    @property
    def others(self) -> tuple[Other, ...]:
        return tuple(c for c in self.where if isinstance(c, Other))

    def source(self, out: str) -> AttrRef:
        return next(r for r, o in self.select if o == out)

    def with_(self, **changes: Any) -> Fragment:
        return replace(self, **changes)


@dataclass(frozen=True)
class UnionQuery:
    fragments: tuple[Fragment, ...]

    @property
    def outs(self) -> tuple[str, ...]:
        return self.fragments[0].outs


Query = Fragment | UnionQuery


def fragments(q: Query) -> tuple[Fragment, ...]:
    return q.fragments if isinstance(q, UnionQuery) else (q,)


@dataclass
class Builder:
    """``query().from_(s="supplier").where(eq("s.x", "n.x")).select(name="s.s_name").default()``."""

    _from: list[tuple[str, str]] = field(default_factory=list)
    _where: list[Equal | Other] = field(default_factory=list)
    _select: list[tuple[AttrRef, str]] = field(default_factory=list)

    def from_(self, **relations: str) -> Builder:
        self._from += list(relations.items())
        return self

    def where(self, *conditions: Equal | Other) -> Builder:
        self._where += conditions
        return self

    def select(self, **outs: str) -> Builder:
        self._select += [(ref(r), o) for o, r in outs.items()]
        return self

    def _made(self, scheme: Scheme, carries: tuple[Carry, ...] = (), distinct: bool = True) -> Fragment:
        return Fragment(tuple(self._select), tuple(self._from), tuple(self._where), scheme, carries, distinct)

    def nothing(self) -> Fragment:
        return self._made(Scheme.NONE)

    def default(self) -> Fragment:
        return self._made(Scheme.DEFAULT)

    def default_all(self) -> Fragment:
        return self._made(Scheme.DEFAULT_ALL)

    def custom(self, *pairs: tuple[str, str]) -> Fragment:
        return self._made(Scheme.CUSTOM, tuple(Carry(ref(s), o) for s, o in pairs))


def query() -> Builder:
    return Builder()


def eq(left: str, right: Any, literal: bool = False) -> Equal:
    """``eq("s.a", "n.b")``, or with a constant: ``eq("s.a", lit(5))``."""
    return Equal(ref(left), right if isinstance(right, Const) else Const(right) if literal else ref(right))


def lit(value: Any) -> Const:
    return Const(value)


def pred(sql: str) -> Other:
    """A condition other than equality; every ``var.attr`` in it is an attribute."""
    import re

    bare = re.sub(r"'(?:[^']|'')*'", "", sql)
    return Other(sql, tuple(sorted({AttrRef(v, a) for v, a in re.findall(r"\b([A-Za-z_]\w*)\.([A-Za-z_]\w*)\b", bare)})))
