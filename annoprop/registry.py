"""Registered queries, and the words in which their SQL is written.

SQL states the definitions, never the translation under test: which cells feed
an output that is carried from everywhere is written down by hand. Sets are
compared as text, sorted and joined by ``|``; large ones by size and md5.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from annoprop.lang.ast import Carry, Const, Equal, Fragment, Query, Scheme, fragments
from annoprop.model import AnnotatedRelation, Catalog, ann
from annoprop.plans import chooser, factored, faithful
from annoprop.sources import synth
from annoprop.sources.files import given_tables

Run = Callable[[SparkSession, str], DataFrame]
#: For each output, the (relation, attribute) pairs whose cells feed it.
Pairs = dict[str, list[tuple[str, str]]]
QUERIES: dict[str, Run] = {}
ORACLES: dict[str, str] = {}

# Attributes of the given tables in schema order.
ATTRS = {
    "region": ("r_regionkey", "r_name"), "nation": ("n_nationkey", "n_name", "n_regionkey"),
    "customer": ("c_custkey", "c_name", "c_nationkey", "c_acctbal", "c_mktsegment"), "supplier": ("s_suppkey", "s_name", "s_nationkey", "s_acctbal"),
    "part": ("p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice"),
    "orders": ("o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority"),
    "lineitem": ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"),
    "events": ("event_id", "ts", "user_id", "event_type", "value", "props"), "documents": ("doc_id", "text", "lang", "source", "n_chars"),
    "benchmark": ("item_id", "text"), "labels": ("doc_id", "quality", "toxic"), "embeddings": ("vec_id", "embedding", "label"),
    "pages": ("page_id", "url", "html"), "conversations": ("conv_id", "turn", "role", "text"),
}


def address_sql(relation: str, attr: str, alias: str) -> str:
    key = " || '-' || ".join(f"CAST({alias}.{k} AS VARCHAR)" for k in synth.KEYS[relation])
    return f"('{relation}.{attr}#' || {key})"


def ann_sql(relation: str, attr: str, alias: str, density: int = 60) -> str:
    """A cell's annotation or NULL."""
    total = " + ".join(f"CAST({alias}.{k} AS BIGINT) * {f}" for k, f in zip(synth.KEYS[relation], synth.KEY_FACTORS))
    i = ATTRS[relation].index(attr) + 1
    return f"CASE WHEN ({total} + {i * synth.ATTR_FACTOR}) % 100 < {density} THEN {address_sql(relation, attr, alias)} END"


def cell_sql(relation: str, attr: str, alias: str, density: int = 60) -> str:
    """A cell's set as text."""
    return f"coalesce({ann_sql(relation, attr, alias, density)}, '')"


def united_sql(column: str) -> str:
    """The union of a group's annotations as text."""
    return f"coalesce(string_agg(DISTINCT {column}, '|' ORDER BY {column}), '')"


def literal(v: object) -> str:
    return "'" + v.replace("'", "''") + "'" if isinstance(v, str) else str(v)


def body_sql(f: Fragment) -> str:
    conditions = [f"{c.left} = {literal(c.right.value) if isinstance(c.right, Const) else c.right}" if isinstance(c, Equal) else f"({c.sql})" for c in f.where]
    return " FROM " + ", ".join(f"{rel} {v}" for v, rel in f.from_) + (" WHERE " + " AND ".join(conditions) if conditions else "")


def digest(column: str, heavy: bool, out: str) -> str:
    text = united_sql(column)
    return f"count(DISTINCT {column}) AS {out}__n, md5({text}) AS {out}__md5" if heavy else f"{text} AS {out}__anns"


def carried_sql(q: Query, density: int = 60, heavy: bool = False) -> str:
    """Custom and default carrying, by definition: a row per binding and pair, grouped by the outputs."""
    outs = q.outs
    parts = []
    for f in fragments(q):
        values = ", ".join(f"{r} AS {o}" for r, o in f.select)
        carries = f.carries if f.scheme is Scheme.CUSTOM else tuple(Carry(r, o) for r, o in f.select) if f.scheme is Scheme.DEFAULT else ()
        parts.append(f"SELECT DISTINCT {values}, " + ", ".join(f"CAST(NULL AS VARCHAR) AS a{k}" for k in range(len(outs))) + body_sql(f))
        # pairs of different outputs share a row as far as they go
        bins = {o: [c for c in carries if c.out == o] for o in outs}
        for n in range(max((len(b) for b in bins.values()), default=0)):
            cells = [ann_sql(f.relation_of[bins[o][n].source.var], bins[o][n].source.attr, bins[o][n].source.var, density) if n < len(bins[o]) else "CAST(NULL AS VARCHAR)" for o in outs]
            parts.append(f"SELECT DISTINCT {values}, " + ", ".join(f"{x} AS a{k}" for k, x in enumerate(cells)) + body_sql(f))
    union = " UNION ALL ".join(parts)
    return f"SELECT {', '.join(outs)}, " + ", ".join(digest(f"a{k}", heavy, o) for k, o in enumerate(outs)) + f" FROM ({union}) t GROUP BY {', '.join(outs)}"


def cells_sql(pairs: list[tuple[str, str]], density: int = 60) -> str:
    """(v, a): the cells of some attributes."""
    return " UNION ALL ".join(f"SELECT x.{a} AS v, {ann_sql(rel, a, 'x', density)} AS a FROM {rel} x" for rel, a in pairs)


def everywhere_sql(f: Fragment, pairs: Pairs, density: int = 60, heavy: bool = False) -> str:
    """Carrying from everywhere, by values: all cells of ``pairs`` that hold the output's value."""
    values = ", ".join(f"{r} AS {o}" for r, o in f.select)
    ctes = [f"t AS (SELECT DISTINCT {values}{body_sql(f)})"]
    for o in f.outs:
        columns = f"count(DISTINCT a) AS n, md5({united_sql('a')}) AS s" if heavy else f"{united_sql('a')} AS s"
        ctes.append(f"i_{o} AS (SELECT v, {columns} FROM ({cells_sql(pairs[o], density)}) c GROUP BY v)")
    got = ", ".join(f"coalesce(i_{o}.n, 0) AS {o}__n, coalesce(i_{o}.s, md5('')) AS {o}__md5" if heavy else f"coalesce(i_{o}.s, '') AS {o}__anns" for o in f.outs)
    return f"WITH {', '.join(ctes)} SELECT {', '.join(f't.{o}' for o in f.outs)}, {got} FROM t " + " ".join(f"LEFT JOIN i_{o} ON i_{o}.v = t.{o}" for o in f.outs)


def values_sql(rows: list[tuple], columns: str) -> str:
    def cell(v: object) -> str:
        return str(v).lower() if isinstance(v, bool) else literal(v)

    return "SELECT * FROM (VALUES " + ", ".join("(" + ", ".join(map(cell, r)) + ")" for r in rows) + f") t({columns})"


def text_form(rel: AnnotatedRelation, heavy: bool = False) -> DataFrame:
    if not heavy:
        return rel.formatted()
    cells = [c for a in rel.attrs for c in (F.col(a), F.size(ann(a)).cast("long").alias(f"{a}__n"), F.md5(F.array_join(F.array_sort(ann(a)), "|").cast("binary")).alias(f"{a}__md5"))]
    return rel.df.select(*cells)


def factored_digest(f: Fragment, catalog: Catalog) -> DataFrame:
    return digest_of(factored.run(f, catalog))


def digest_of(got: factored.Factored) -> DataFrame:
    """Counts and md5 made once per value, then looked up: large sets move with no tuple."""
    rows = got.tuples.select(*got.outs, *[c for o in got.own for c in (F.size(ann(o)).cast("long").alias(f"{o}__n"), F.md5(F.array_join(ann(o), "|").cast("binary")).alias(f"{o}__md5"))])
    for o in got.indexes:
        d = got.dictionary(o).select(F.col("value").alias(f"_{o}"), F.size("anns").cast("long").alias(f"{o}__n"), F.md5(F.array_join("anns", "|").cast("binary")).alias(f"{o}__md5"))
        rows = rows.join(d, F.col(o) == F.col(f"_{o}"), "left").drop(f"_{o}")
    nothing = F.md5(F.lit("").cast("binary"))
    return rows.select(*[c for o in got.outs for c in (F.col(o), F.coalesce(f"{o}__n", F.lit(0).cast("long")).alias(f"{o}__n"), F.coalesce(f"{o}__md5", nothing).alias(f"{o}__md5"))])


def by_value_digest(f: Fragment, catalog: Catalog) -> DataFrame:
    """The same by the published plan with auxiliaries merged by value."""
    made = faithful.run_by_value(f, catalog, derive=lambda anns: F.struct(F.size(anns).cast("long").alias("n"), F.md5(F.array_join(anns, "|").cast("binary")).alias("md5")))
    return made.select(*[c for o in f.outs for c in (F.col(o), F.col(f"{ann(o)}.n").alias(f"{o}__n"), F.col(f"{ann(o)}.md5").alias(f"{o}__md5"))])


def tables_of(q: Query) -> tuple[str, ...]:
    return tuple(dict.fromkeys(rel for f in fragments(q) for _, rel in f.from_))


def add(name: str, q: Query, density: int = 60, heavy: bool = False, sql: str | None = None, pairs: Pairs | None = None, analyzed: bool = False, **options: object) -> None:
    """Register a query; one that carries from everywhere brings its ``pairs`` or its ``sql``.

    ``analyzed``: relations are measured first, so that plans may go by sizes.
    """

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        catalog = given_tables(spark, sf_dir, density, tables=tables_of(q))
        if analyzed:
            catalog.analyze()
        if heavy and isinstance(q, Fragment) and q.scheme is Scheme.DEFAULT_ALL and not options:
            return factored_digest(q, catalog)
        if heavy and isinstance(q, Fragment) and q.scheme is Scheme.DEFAULT_ALL and options.get("plan") == "faithful" and faithful.estimate(q, catalog) > faithful.MAX_ROWS:
            return by_value_digest(q, catalog)
        return text_form(chooser.run(q, catalog, **options), heavy)

    QUERIES[name] = run
    ORACLES[name] = sql or (everywhere_sql(q, pairs, density, heavy) if pairs else carried_sql(q, density, heavy))


def register(name: str, sql: str) -> Callable[[Run], Run]:
    def put(run: Run) -> Run:
        QUERIES[name] = run
        ORACLES[name] = sql
        return run

    return put


def given(spark: SparkSession, sf_dir: str, table: str, density: int = 60, per_cell: int = 1) -> AnnotatedRelation:
    """One given table with computed annotations."""
    return given_tables(spark, sf_dir, density, per_cell, (table,))[table]
