"""The plan as published: plain queries over naive storage, united, sorted, merged in one pass.

An auxiliary query emits a row for each tuple and cell that holds the tuple's
value. Where those are too many, its rows are (value, annotation) instead,
merged by value before they meet the tuples: the same answer, in as many rows
as there are cells and tuples.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from annoprop.lang.ast import Fragment
from annoprop.model import Catalog, Unsupported, ann, empty_set
from annoprop.plans import body, estimate as sizes, factored, merge
from annoprop.schemes import default_all
from annoprop.sources import naive
from annoprop.translate.bins import SpjPlan, all_rounds

#: Rows before DISTINCT above which auxiliaries are merged by value.
MAX_ROWS = 20_000_000
#: Cells of an output's attributes up to which its sets are broadcast to the tuples.
SMALL_CELLS = 100_000


def naive_frames(catalog: Catalog, relations: dict[str, set[str]] | set[str], packing: str = "zip") -> dict[str, DataFrame]:
    """Relations in naive storage; with attributes given, only their companions are spread over rows."""
    wanted = relations if isinstance(relations, dict) else {r: set(catalog.attrs(r)) for r in relations}
    return {r: naive.encode(catalog[r], packing, tuple(a for a in catalog.attrs(r) if a in attrs)) for r, attrs in wanted.items()}


def carried(members: Sequence[Fragment]) -> dict[str, set[str]]:
    """For each relation, the attributes whose sets some member reads."""
    found: dict[str, set[str]] = {rel: set() for m in members for _, rel in m.from_}
    for p in all_rounds(members):
        for _, source in p.sets:
            if source is not None:
                found[p.fragment.relation_of[source.var]].add(source.attr)
    return found


def spj(plan: SpjPlan, catalog: Catalog, frames: dict[str, DataFrame]) -> DataFrame:
    f, sets = plan.fragment, dict(plan.sets)
    rows = body.build(f, catalog, [s for s in sets.values() if s is not None], frames=frames)
    return rows.select(*[c for r, o in f.select for c in (F.col(body.value(r)).alias(o), (F.col(body.companion(sets[o])) if sets[o] else F.lit(None).cast("string")).alias(ann(o)))]).distinct()


def wrapped(members: Sequence[Fragment], catalog: Catalog, packing: str = "zip", ordered: bool = True) -> DataFrame:
    """All rounds of all members, each row once, sorted by the outputs."""
    frames = naive_frames(catalog, carried(members), packing)
    rows = reduce(DataFrame.unionByName, [spj(p, catalog, frames) for p in all_rounds(members)]).distinct()
    return rows.orderBy(*members[0].outs) if ordered else rows


def merged(rows: DataFrame, outs: tuple[str, ...], merging: str = "one_pass") -> DataFrame:
    """``merging``: one_pass (rows are sorted) or hash."""
    return merge.one_pass(rows, outs, ordered=True) if merging == "one_pass" else merge.hash_merge_scalar(rows, outs)


def run(members: Sequence[Fragment], catalog: Catalog, packing: str = "zip", merging: str = "one_pass") -> DataFrame:
    return merged(wrapped(members, catalog, packing, merging == "one_pass"), members[0].outs, merging)


def estimate(f: Fragment, catalog: Catalog) -> float:
    """Rows that the largest auxiliary emits: the query's rows times how often its values stand."""
    return sizes.bindings(f, catalog) * max(1.0, sizes.fan_out(f, catalog))


def run_default_all(f: Fragment, catalog: Catalog, optimized: bool = True, packing: str = "zip", merging: str = "one_pass", max_rows: float | None = None) -> DataFrame:
    """``max_rows``: estimated rows above which the caller wants no answer."""
    rows = estimate(f, catalog)
    if max_rows is not None and rows > max_rows:
        raise Unsupported(f"about {rows:.3g} rows before DISTINCT; the factored plan answers this query")
    if rows > MAX_ROWS:
        return run_by_value(f, catalog, packing)
    return run(default_all.basis(f, optimized), catalog, packing, merging)


def run_by_value(f: Fragment, catalog: Catalog, packing: str = "zip", derive: Callable[[Column], Column] = lambda anns: anns) -> DataFrame:
    """Outputs, each with its set or what is derived from it; no auxiliary meets the query's rows.

    What the representative carries, an auxiliary carries too, but for null
    outputs. An output's sets come to its relation before the joins where that
    is much smaller than their result, else to the tuples, which are dealt out
    by the output with the most values.
    """
    pairs, rows = default_all.triples(f), sizes.bindings(f, catalog)
    frames = naive_frames(catalog, {rel: set() for _, rel in f.from_}, packing)
    found: dict[str, DataFrame] = {}
    early: dict[tuple[str, str], str] = {}
    late, small = [], []
    for r, o in f.select:
        cells = [naive_frames(catalog, {rel: {a}}, packing)[rel].select(F.col(a).alias(f"_{o}"), F.col(ann(a)).alias("_ann")) for rel, a in pairs[o]]
        held = reduce(DataFrame.unionByName, cells).filter(F.col(f"_{o}").isNotNull() & F.col("_ann").isNotNull())
        found[o] = held.groupBy(f"_{o}").agg(F.array_sort(F.collect_set("_ann")).alias("_set")).select(f"_{o}", derive(F.col("_set")).alias(ann(o)))
        place = (f.relation_of[r.var], r.attr)
        if sum(catalog.stats(rel).rows for rel, _ in pairs[o]) <= SMALL_CELLS:
            small.append(o)
        elif place not in early and 2 * catalog.stats(place[0]).rows <= rows:
            early[place] = o
        else:
            late.append(o)

    def joined(df: DataFrame, value: str, o: str, broadcast: bool = False) -> DataFrame:
        sets = F.broadcast(found[o]) if broadcast else found[o]
        return df.join(sets, F.col(value) == F.col(f"_{o}"), "left").drop(f"_{o}")

    for (rel, a), o in early.items():
        frames[rel] = joined(frames[rel], a, o).withColumnRenamed(ann(o), ann(a))
    met = body.build(f, catalog, [f.source(o) for o in early.values()], frames=frames)
    met = met.select(*[F.col(body.value(r)).alias(o) for r, o in f.select], *[F.col(body.companion(f.source(o))).alias(ann(o)) for o in early.values()])
    late.sort(key=lambda o: -sizes.values(f.source(o), f, catalog))
    if late and 2 * sizes.tuples(f, catalog) > rows:
        met = met.repartition(F.col(late[0]))
    tuples = met.distinct()
    for o in late + small:
        tuples = joined(tuples, o, o, o in small)
    tuples = tuples.select(*[c for o in f.outs for c in (F.col(o), F.coalesce(ann(o), derive(empty_set())).alias(ann(o)))])
    if not (nullable := [o for r, o in f.select if not factored.never_null(r, f, catalog)]):
        return tuples
    some = reduce(lambda a, b: a | b, (F.col(o).isNull() for o in nullable))
    nulls = run((default_all.representative(f),), catalog, packing, "hash").filter(some)
    nulls = nulls.select(*[c for o in f.outs for c in (F.col(o).alias(f"_r_{o}"), derive(F.col(ann(o))).alias(f"_r_{ann(o)}"))])
    same = reduce(lambda a, b: a & b, (F.col(o).eqNullSafe(F.col(f"_r_{o}")) for o in f.outs))
    both = tuples.join(nulls, same, "left")
    return both.select(*[c for o in f.outs for c in (F.col(o), F.when(F.col(o).isNull(), F.coalesce(f"_r_{ann(o)}", ann(o))).otherwise(F.col(ann(o))).alias(ann(o)))])
