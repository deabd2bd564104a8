"""Which plan answers a query, and running it."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from annoprop.lang.ast import Fragment, Query, Scheme, UnionQuery, fragments
from annoprop.lang.validate import check
from annoprop.model import AnnotatedRelation, Catalog, Unsupported, ann, empty_set
from annoprop.plans import body, estimate, factored, faithful, fused, merge
from annoprop.schemes import default_all


@dataclass(frozen=True)
class Conf:
    plan: str | None = None  # plain, fused, faithful, faithful_unoptimized, factored
    bag: bool = False
    strict: bool = True
    packing: str = "zip"
    merging: str = "one_pass"
    #: Estimated rows of an auxiliary above which the published plan is refused; by default it is merged by value.
    max_faithful_rows: float | None = None
    #: For :func:`answer`: mean size of a set above which sets stay in long form.
    max_set_size: float = 10_000
    #: For :func:`answer`: annotations in all rows above which indexes aren't joined to the tuples.
    max_materialized: float = 10_000_000


@dataclass(frozen=True)
class Answer:
    """An answer in the form that its sets' sizes ask for; one of the three is given.

    ``nested``: tuples with their sets in arrays. ``long``: the tuples, and
    rows (outputs, attr, ann). ``factored``: the tuples, and an index (value,
    ann) for each output.
    """

    nested: AnnotatedRelation | None = None
    long: tuple[DataFrame, DataFrame] | None = None
    factored: factored.Factored | None = None

    @property
    def form(self) -> str:
        return "nested" if self.nested else "long" if self.long else "factored"

    def parts(self) -> dict[str, DataFrame]:
        """The tables that the answer consists of."""
        if self.nested:
            return {"tuples": self.nested.df}
        if self.long:
            return {"tuples": self.long[0], "sets": self.long[1]}
        return self.factored.parts()


def pick(f: Fragment, catalog: Catalog, conf: Conf) -> str:
    """The first rule that fits, or the plan asked for."""
    if conf.plan:
        return conf.plan
    if f.scheme is Scheme.NONE:
        return "plain"
    if conf.bag:
        return "bag"
    if f.scheme is Scheme.DEFAULT_ALL:
        return "factored"
    return "fused_without_merge" if body.key_covered(f, catalog) else "fused"


def pick_form(f: Fragment, catalog: Catalog, conf: Conf) -> str:
    """nested, long or factored, by sizes estimated from the catalog's statistics."""
    plan = pick(f, catalog, conf)
    if plan == "fused" and f.scheme is not Scheme.DEFAULT_ALL and estimate.copied_set(f, catalog) > conf.max_set_size:
        return "long"
    if plan == "factored":
        size = estimate.everywhere_set(f, catalog)
        if size > conf.max_set_size or size * estimate.tuples(f, catalog) > conf.max_materialized:
            return "factored"
    return "nested"


def run_fragment(f: Fragment, catalog: Catalog, conf: Conf) -> DataFrame:
    plan = pick(f, catalog, conf)
    if plan == "plain" or f.scheme is Scheme.NONE:
        rows = fused.plain(f, catalog, distinct=not conf.bag)
        return rows.select(*[c for o in f.outs for c in (F.col(o), empty_set().alias(ann(o)))])
    if plan == "bag":
        return fused.run_bag(default_all.representative(f) if f.scheme is Scheme.DEFAULT_ALL else f, catalog)
    if plan == "factored":
        if f.scheme is not Scheme.DEFAULT_ALL:
            raise Unsupported("the factored plan answers queries that carry from everywhere")
        return factored.run(f, catalog).materialized()
    if plan in ("faithful", "faithful_unoptimized"):
        if f.scheme is Scheme.DEFAULT_ALL:
            return faithful.run_default_all(f, catalog, plan == "faithful", conf.packing, conf.merging, conf.max_faithful_rows)
        return faithful.run((f,), catalog, conf.packing, conf.merging)
    if f.scheme is Scheme.DEFAULT_ALL:
        # the basis, each member fused, one merge
        rows = reduce(DataFrame.unionByName, [fused.emitted(m, catalog) for m in default_all.basis(f, dedup=True)])
        return merge.hash_merge(rows, f.outs)
    return fused.run(f, catalog)


def run(q: Query, catalog: Catalog, **options: object) -> AnnotatedRelation:
    """The annotated answer, nested; equal tuples of a union's fragments merge once, at the end."""
    conf = Conf(**options)
    check(q, catalog, conf.bag, conf.strict)
    parts = [run_fragment(f, catalog, conf) for f in fragments(q)]
    if isinstance(q, UnionQuery):
        rows = reduce(DataFrame.unionByName, parts)
        rows = rows if conf.bag else merge.hash_merge(rows, q.outs)
    else:
        rows = parts[0]
    return AnnotatedRelation(rows, q.outs, (), "result")


def answer(q: Query, catalog: Catalog, **options: object) -> Answer:
    """The answer in the form that fits its sets; a union's is nested.

    Relations that the query reads are measured if they weren't yet.
    """
    conf = Conf(**options)
    check(q, catalog, conf.bag, conf.strict)
    form = "nested" if isinstance(q, UnionQuery) else pick_form(q, catalog, conf)
    if form == "long":
        return Answer(long=fused.run_long(q, catalog))
    if form == "factored":
        return Answer(factored=factored.run(q, catalog))
    return Answer(nested=run(q, catalog, **options))
