"""Registered queries of the annotation engine: the experiment, the schemes, storage, aggregates and provenance.

Operators and streams are registered in modules of their own.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from annoprop import measure, operator_queries, oracles, stream_queries, workloads  # noqa: F401
from annoprop.functions import levels, policy, provenance
from annoprop.lang.ast import Fragment, Scheme, UnionQuery, query
from annoprop.lang.builder import eq, lit, pred
from annoprop.lang.parser import parse, unparse
from annoprop.logic import containment, cq, homomorphism
from annoprop.model import AnnotatedRelation, Catalog, CellAddress, ann
from annoprop.operators import aggregates, base
from annoprop.plans import chooser, factored, faithful, fused, merge
from annoprop.registry import ATTRS, ORACLES, QUERIES, Pairs, add, address_sql, ann_sql, body_sql, carried_sql, cell_sql, cells_sql, everywhere_sql, given, literal, register, tables_of, text_form, united_sql, values_sql  # noqa: F401
from annoprop.schemes import default_all
from annoprop.sources import naive, separate, synth, virtual
from annoprop.sources.files import given_tables
from annoprop.translate import sqltext

# The cells that feed each output when it is carried from everywhere; no chain's output is joined.
CHAIN_PAIRS: list[Pairs] = [
    {"c_name": [("customer", "c_name")], "c_acctbal": [("customer", "c_acctbal")], "c_custkey": [("customer", "c_custkey")], "c_mktsegment": [("customer", "c_mktsegment")], "c_nationkey": [("customer", "c_nationkey")]},
    {"c_name": [("customer", "c_name")], "c_acctbal": [("customer", "c_acctbal")], "n_name": [("nation", "n_name")], "c_custkey": [("customer", "c_custkey")], "c_mktsegment": [("customer", "c_mktsegment")]},
    {"s_name": [("supplier", "s_name")], "n_name": [("nation", "n_name")], "r_name": [("region", "r_name")], "s_acctbal": [("supplier", "s_acctbal")], "s_suppkey": [("supplier", "s_suppkey")]},
    {"s_name": [("supplier", "s_name")], "n_name": [("nation", "n_name")], "r_name": [("region", "r_name")], "s_acctbal": [("supplier", "s_acctbal")], "l_extendedprice": [("lineitem", "l_extendedprice")]},
    {"o_totalprice": [("orders", "o_totalprice")], "s_name": [("supplier", "s_name")], "n_name": [("nation", "n_name")], "r_name": [("region", "r_name")], "l_extendedprice": [("lineitem", "l_extendedprice")]},
]
THREE_PAIRS: Pairs = {"id": [("lineitem", "l_suppkey"), ("supplier", "s_suppkey")], "name": [("part", "p_name")], "descr": [("supplier", "s_name")]}
NATIONKEY_PAIRS: Pairs = {"nationkey": [("nation", "n_nationkey"), ("supplier", "s_nationkey")]}
EXTRA_PAIRS: dict[str, Pairs] = {
    "joined_output": NATIONKEY_PAIRS,
    "selfjoin": {"regionkey": [("nation", "n_regionkey")], "name": [("nation", "n_name")]},
    "constant": {"nation": [("nation", "n_name")], "region": [("region", "r_name")]},
    "constant_link": {"k": [("nation", "n_nationkey"), ("supplier", "s_nationkey")], "name": [("supplier", "s_name")]},
    "redundant": {"name": [("nation", "n_name")]},
}


def heavy(j: int, k: int) -> bool:
    """Customers' market segments fan out: their sets are compared by size and md5."""
    return j < 2 and k == 5


# the experiment's queries
for _j in workloads.JOINS:
    for _k in workloads.WIDTHS:
        _everywhere = workloads.chain(_j, _k, Scheme.DEFAULT_ALL)
        add(f"default_j{_j}_k{_k}", workloads.chain(_j, _k, Scheme.DEFAULT), analyzed=True)
        add(f"defaultall_j{_j}_k{_k}", _everywhere, heavy=heavy(_j, _k), pairs=CHAIN_PAIRS[_j])
        add(f"published_all_j{_j}_k{_k}", _everywhere, heavy=heavy(_j, _k), pairs=CHAIN_PAIRS[_j], plan="faithful")
        if _k == 3:
            add(f"published_unoptimized_j{_j}_k{_k}", _everywhere, pairs=CHAIN_PAIRS[_j], plan="faithful_unoptimized")
            add(f"published_default_j{_j}_k{_k}", workloads.chain(_j, _k, Scheme.DEFAULT), plan="faithful")
        _plain = workloads.chain(_j, _k, Scheme.NONE)

        @register(f"sql_j{_j}_k{_k}", f"SELECT DISTINCT {', '.join(f'{r} AS {o}' for r, o in _plain.select)}{body_sql(_plain)}")
        def _sql(spark: SparkSession, sf_dir: str, f: Fragment = _plain) -> DataFrame:
            return fused.plain(f, given_tables(spark, sf_dir, tables=tables_of(f)))

        for _p in (30, 100):
            add(f"default_j{_j}_k{_k}_d{_p}", workloads.chain(_j, _k, Scheme.DEFAULT), _p)
            add(f"defaultall_j{_j}_k{_k}_d{_p}", _everywhere, _p, heavy=heavy(_j, _k), pairs=CHAIN_PAIRS[_j])

# the same answers by the published plans
_J2 = workloads.chain(2, 5, Scheme.DEFAULT_ALL)
add("faithful_optimized", _J2, pairs=CHAIN_PAIRS[2], plan="faithful")
add("faithful_unoptimized", _J2, pairs=CHAIN_PAIRS[2], plan="faithful_unoptimized")
add("faithful_hash_merge", _J2, pairs=CHAIN_PAIRS[2], plan="faithful", merging="hash")
add("basis_fused", _J2, pairs=CHAIN_PAIRS[2], plan="fused")
for _packing in ("zip", "sparse", "cross"):
    add(f"faithful_default_{_packing}", workloads.chain(2, 3, Scheme.DEFAULT), plan="faithful", packing=_packing)

# custom carrying
_PART = query().from_(p="part").select(partkey="p.p_partkey", name="p.p_name")
add("custom_multi_source", _PART.custom(("p.p_partkey", "partkey"), ("p.p_name", "partkey")))
add("custom_unselected_source", query().from_(p="part").select(partkey="p.p_partkey").custom(("p.p_brand", "partkey"), ("p.p_type", "partkey")))
_ORDERS = query().from_(o="orders").select(orderkey="o.o_orderkey", priority="o.o_orderpriority", total="o.o_totalprice")
add("custom_empty_output", _ORDERS.custom(("o.o_orderkey", "priority"), ("o.o_orderpriority", "priority"), ("o.o_totalprice", "total")))
add("custom_no_pairs", _ORDERS.custom())
add("custom_one_to_many", query().from_(n="nation").select(k="n.n_nationkey", name="n.n_name").custom(("n.n_name", "k"), ("n.n_name", "name")))

# unions
_FROM_S = query().from_(s="supplier").select(nationkey="s.s_nationkey").default()
_FROM_C = query().from_(c="customer").select(nationkey="c.c_nationkey").default()
add("union_default", UnionQuery((_FROM_S, _FROM_C)))
add("union_mixed_schemes", UnionQuery((_FROM_S, query().from_(n="nation").select(nationkey="n.n_nationkey").custom(("n.n_name", "nationkey")), query().from_(c="customer").select(nationkey="c.c_nationkey").nothing())))

# syntax matters to default carrying only
add("syntax_dependence_n", workloads.nation_of_supplier("n.n_nationkey", Scheme.DEFAULT))
add("syntax_dependence_s", workloads.nation_of_supplier("s.s_nationkey", Scheme.DEFAULT))
add("syntax_invariance_all", workloads.nation_of_supplier("n.n_nationkey", Scheme.DEFAULT_ALL), sql=everywhere_sql(workloads.nation_of_supplier("s.s_nationkey", Scheme.DEFAULT_ALL), NATIONKEY_PAIRS))
add("basis_three_way", workloads.three_way(), heavy=True, pairs=THREE_PAIRS)
add("default_three_way", workloads.three_way(Scheme.DEFAULT), heavy=True)
add("representative_three_way", default_all.representative(workloads.three_way()), heavy=True)
for _name, _f in workloads.extras().items():
    add(f"extra_{_name}", _f, pairs=EXTRA_PAIRS[_name])
add("range_condition", query().from_(n="nation", s="supplier").where(eq("n.n_nationkey", "s.s_nationkey"), pred("s.s_acctbal > 0 AND n.n_name LIKE '%A%'")).select(name="n.n_name").default())
add("constant_condition", query().from_(c="customer").where(eq("c.c_mktsegment", lit("BUILDING"))).select(name="c.c_name", segment="c.c_mktsegment").default())

# unions that carry from everywhere, fragment by fragment
_EVERY_S = query().from_(s="supplier").select(nationkey="s.s_nationkey").default_all()
_EVERY_C = query().from_(c="customer").select(nationkey="c.c_nationkey").default_all()
_EVERY_SQL = "SELECT v AS nationkey, {u} AS nationkey__anns FROM ({c}) t GROUP BY v"
add("everywhere_union", UnionQuery((_EVERY_S, _EVERY_C)), sql=_EVERY_SQL.format(u=united_sql("a"), c=cells_sql([("supplier", "s_nationkey"), ("customer", "c_nationkey")])))
add(
    "everywhere_union_mixed",
    UnionQuery((workloads.nation_of_supplier("s.s_nationkey", Scheme.DEFAULT_ALL), query().from_(c="customer").select(nationkey="c.c_nationkey").nothing())),
    sql=f"WITH j AS (SELECT DISTINCT s_nationkey AS k FROM supplier), i AS (SELECT v, {united_sql('a')} AS s FROM ({cells_sql(NATIONKEY_PAIRS['nationkey'])}) t WHERE v IN (SELECT k FROM j) GROUP BY v) "
    "SELECT k AS nationkey, coalesce(i.s, '') AS nationkey__anns FROM (SELECT k FROM j UNION SELECT c_nationkey FROM customer) u LEFT JOIN i ON i.v = u.k",
)

# text in, text out
_TEXT = "SELECT DISTINCT s.s_name AS name, n.n_name AS nation FROM supplier s, nation n WHERE s.s_nationkey = n.n_nationkey AND s.s_acctbal > 0 CARRY n.n_name INTO name, n.n_name INTO nation, s.s_name INTO name"


@register("parsed_text", carried_sql(query().from_(s="supplier", n="nation").where(eq("s.s_nationkey", "n.n_nationkey"), pred("s.s_acctbal > 0")).select(name="s.s_name", nation="n.n_name").custom(("n.n_name", "name"), ("n.n_name", "nation"), ("s.s_name", "name"))))
def parsed_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A query read from text, written as text and read again."""
    return chooser.run(parse(unparse(parse(_TEXT))), given_tables(spark, sf_dir, tables=("supplier", "nation"))).formatted()


@register("sql_text_translation", everywhere_sql(workloads.chain(2, 3, Scheme.DEFAULT_ALL), CHAIN_PAIRS[2]))
def sql_text_translation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The statement made for plain tables in naive storage, run as SQL text, then one pass."""
    f = workloads.chain(2, 3, Scheme.DEFAULT_ALL)
    rows = sqltext.execute(f, given_tables(spark, sf_dir, tables=tables_of(f)))
    return AnnotatedRelation(merge.one_pass(rows, f.outs, ordered=True), f.outs).formatted()


# by definition, on tables of fixed size
def _cells(rel: AnnotatedRelation) -> oracles.Table:
    return rel.attrs, [tuple((r[a], frozenset(r[ann(a)])) for a in rel.attrs) for r in rel.df.collect()]


def _answered(spark: SparkSession, found: oracles.Answer, outs: tuple[str, ...], kinds: str) -> DataFrame:
    rows = [tuple(x for v, s in zip(values, sets) for x in (v, "|".join(sorted(s)))) for values, sets in found.items()]
    return spark.createDataFrame(rows, ", ".join(f"{o} {k}, {o}__anns string" for o, k in zip(outs, kinds.split())))


_REGIONS = query().from_(r="region", t="region").where(eq("r.r_regionkey", "t.r_regionkey")).select(k="r.r_regionkey", name="r.r_name").default_all()


@register("everywhere_by_definition", everywhere_sql(_REGIONS, {"k": [("region", "r_regionkey")], "name": [("region", "r_name")]}))
def everywhere_by_definition(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The union over equivalent queries of up to one more subgoal, evaluated binding by binding."""
    found = oracles.default_all_by_enumeration(_REGIONS, {"region": _cells(given(spark, sf_dir, "region"))})
    return _answered(spark, found, _REGIONS.outs, "bigint string")


_NATIONS = query().from_(n="nation", r="region").where(eq("n.n_regionkey", "r.r_regionkey")).select(region="r.r_name", nation="n.n_name")


@register("copied_by_definition", carried_sql(_NATIONS.default()))
def copied_by_definition(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Default carrying read literally: every combination of rows is tried."""
    catalog = given_tables(spark, sf_dir, tables=("nation", "region"))
    found = oracles.evaluate(_NATIONS.default(), {t: _cells(catalog[t]) for t in ("nation", "region")})
    return _answered(spark, found, ("region", "nation"), "string string")


# symbolic results, each beside what it comes to on the given tables
_SHAPES = {
    "orders": query().from_(o="orders").select(key="o.o_orderkey"),
    "orders_twice": query().from_(o="orders", p="orders").where(eq("o.o_custkey", "p.o_custkey")).select(key="o.o_orderkey"),
    "of_customers": query().from_(o="orders", c="customer").where(eq("o.o_custkey", "c.c_custkey")).select(key="o.o_orderkey"),
    "of_customers_twice": query().from_(o="orders", c="customer", d="customer").where(eq("o.o_custkey", "c.c_custkey"), eq("o.o_custkey", "d.c_custkey")).select(key="o.o_orderkey"),
    "of_builders": query().from_(o="orders", c="customer").where(eq("o.o_custkey", "c.c_custkey"), eq("c.c_mktsegment", lit("BUILDING"))).select(key="o.o_orderkey"),
}
# What each shape is contained in on every database.
_WITHIN = {
    "orders": {"orders", "orders_twice"}, "orders_twice": {"orders", "orders_twice"},
    "of_customers": {"orders", "orders_twice", "of_customers", "of_customers_twice"}, "of_customers_twice": {"orders", "orders_twice", "of_customers", "of_customers_twice"},
    "of_builders": set(_SHAPES),
}


def beside_sql(rows: list[tuple], columns: str, sizes: dict, name: str) -> str:
    """Rows of two queries' names and verdicts, with the size of either's answer."""
    each = " UNION ALL ".join(f"SELECT {literal(q)} AS q, CAST(({n}) AS BIGINT) AS n" for q, n in sizes.items())
    return f"WITH z AS ({each}) SELECT v.*, l.n AS left_{name}, r.n AS right_{name} FROM ({values_sql(rows, columns)}) v JOIN z l ON l.q = v.left_query JOIN z r ON r.q = v.right_query"


def _beside(spark: SparkSession, rows: list[tuple], schema: str, sizes: DataFrame, name: str) -> DataFrame:
    left, right = (sizes.select(F.col("q").alias(f"{side}_query"), F.col("n").alias(f"{side}_{name}")) for side in ("left", "right"))
    return spark.createDataFrame(rows, schema).join(left, "left_query").join(right, "right_query")


@register(
    "equivalence_matrix",
    beside_sql(
        [(a, b, b in _WITHIN[a], b in _WITHIN[a] and a in _WITHIN[b]) for a in _SHAPES for b in _SHAPES], "left_query, right_query, contained, equivalent",
        {n: f"SELECT count(DISTINCT o.o_orderkey){body_sql(q.nothing())}" for n, q in _SHAPES.items()}, "tuples",
    ),
)
def equivalence_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What is contained in what on every database, and the tuples of either side on the given one."""
    forms = {n: cq.of(q.default(), ATTRS) for n, q in _SHAPES.items()}
    rows = [(a, b, homomorphism.contained(x, y), homomorphism.equivalent(x, y)) for a, x in forms.items() for b, y in forms.items()]
    catalog = given_tables(spark, sf_dir, tables=("orders", "customer"))
    sizes = [fused.plain(q.nothing(), catalog).agg(F.count_distinct("key").alias("n")).select(F.lit(n).alias("q"), "n") for n, q in _SHAPES.items()]
    return _beside(spark, rows, "left_query string, right_query string, contained boolean, equivalent boolean", reduce(DataFrame.unionByName, sizes), "tuples")


def _annotated(catalog: Catalog, places: list[tuple[str, str]]) -> DataFrame:
    """(relation, attr, n): annotated cells of some attributes, each relation read once."""
    made = []
    for t in dict.fromkeys(t for t, _ in places):
        attrs = dict.fromkeys(a for r, a in places if r == t)
        row = catalog[t].df.agg(*[F.coalesce(F.sum(F.size(ann(a))), F.lit(0)).alias(a) for a in attrs])
        made.append(row.select(F.lit(t).alias("relation"), F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(a).alias("n")) for a in attrs])).alias("c")).select("relation", "c.attr", "c.n"))
    return reduce(DataFrame.unionByName, made)


def annotated_sql(pairs: list[tuple[str, str]]) -> str:
    return " + ".join(f"(SELECT count({ann_sql(t, a, 'x')}) FROM {t} x)" for t, a in pairs)


def expected_counts() -> list[tuple]:
    """(query, basis, optimized SPJs, unoptimized SPJs) as published or derived from the classes' sizes."""
    rows = [(f"J{j}({k})", 1 + k, 1 + k, 1 + 2 * k) for j in workloads.JOINS for k in workloads.WIDTHS]
    return [*rows, ("three_way", 5, 6, 12)]


_FED = {f"J{j}({k})": [p for o in list(CHAIN_PAIRS[j])[:k] for p in CHAIN_PAIRS[j][o]] for j in workloads.JOINS for k in workloads.WIDTHS} | {"three_way": [p for o in THREE_PAIRS.values() for p in o]}


@register("basis_counts", " UNION ALL ".join(f"SELECT {literal(n)} AS query, {b} AS basis, {s} AS spj_optimized, {u} AS spj_unoptimized, CAST({annotated_sql(_FED[n])} AS BIGINT) AS cells" for n, b, s, u in expected_counts()))
def basis_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sizes of bases, and the annotated cells of the given tables that their auxiliaries carry."""
    queries = {f"J{j}({k})": workloads.chain(j, k) for j in workloads.JOINS for k in workloads.WIDTHS} | {"three_way": workloads.three_way()}
    fed = {n: [p for places in default_all.triples(f).values() for p in places] for n, f in queries.items()}
    rows = [(n, measure.basis_size(f), measure.spj_count(f), measure.spj_count(f, False), *p) for n, f in queries.items() for p in fed[n]]
    places = [p for ps in fed.values() for p in ps]
    counted = _annotated(given_tables(spark, sf_dir, tables=tuple(dict.fromkeys(t for t, _ in places))), places)
    made = spark.createDataFrame(rows, "query string, basis int, spj_optimized int, spj_unoptimized int, relation string, attr string").join(counted, ["relation", "attr"])
    return made.groupBy("query", "basis", "spj_optimized", "spj_unoptimized").agg(F.sum("n").alias("cells"))


# each unoptimized auxiliary carries all that the representative does and something of its own
_MATRIX = [(a, b, a == b or a == 0) for a in range(5) for b in range(5)]
# The cells that a member carries, the representative's and an auxiliary's own.
_MEMBERS = [("lineitem", "l_suppkey"), ("supplier", "s_suppkey"), ("part", "p_name"), ("supplier", "s_name")]


@register("containment_matrix", beside_sql(_MATRIX, "left_query, right_query, contained", {k: annotated_sql(_MEMBERS + _MEMBERS[k - 1 : k] if k else _MEMBERS) for k in range(5)}, "cells"))
def containment_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whose annotations another carries on every database, and the annotated cells of the given one that either side reads."""
    basis = default_all.basis(workloads.three_way(), optimized=False)
    members = [cq.of(f, ATTRS) for f in basis]
    # the pairs a query carries are those of its conjunctive form: each member carries its whole classes
    rows = [(a, b, containment.ann_contained([x], [y])) for a, x in enumerate(members) for b, y in enumerate(members)]
    read = [(q, f.relation_of[c.source.var], c.source.attr) for q, f in enumerate(basis) for c in f.carries]
    counted = _annotated(given_tables(spark, sf_dir, tables=("lineitem", "supplier", "part")), [p[1:] for p in read])
    sizes = spark.createDataFrame(read, "q int, relation string, attr string").join(counted, ["relation", "attr"]).groupBy("q").agg(F.sum("n").alias("n"))
    return _beside(spark, rows, "left_query int, right_query int, contained boolean", sizes, "cells")


# storage
def carried_table_sql(t: str, density: int = 60) -> str:
    cells = ", ".join(f"x.{a}, coalesce({ann_sql(t, a, 'x', density)}, '') AS {a}__anns" for a in ATTRS[t])
    return f"SELECT {cells} FROM {t} x"


def several_sql(t: str, m: int, density: int = 60) -> str:
    def cell(a: str) -> str:
        one = ann_sql(t, a, "x", density)
        return " || '|' || ".join(f"({one}) || '.{k}'" for k in range(m))

    return f"SELECT {', '.join(f'x.{a}, coalesce({cell(a)}, {chr(39) * 2}) AS {a}__anns' for a in ATTRS[t])} FROM {t} x"


for _packing in ("zip", "sparse", "cross"):

    @register(f"naive_roundtrip_{_packing}", several_sql("customer", 3))
    def _naive(spark: SparkSession, sf_dir: str, packing: str = _packing) -> DataFrame:
        rel = given(spark, sf_dir, "customer", per_cell=3)
        return naive.decode(naive.encode(rel, packing), rel.attrs).formatted()


@register("separate_roundtrip", carried_table_sql("customer"))
def separate_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    rel = given_tables(spark, sf_dir, tables=("customer",))["customer"]
    plain, locations = separate.split(rel)
    return separate.attach(plain, locations, "customer", rel.key).formatted()


@register("virtual_address", "SELECT x.o_orderkey, " + address_sql("orders", "o_orderkey", "x") + " AS o_orderkey__anns, x.o_totalprice, " + address_sql("orders", "o_totalprice", "x") + " AS o_totalprice__anns FROM orders x")
def virtual_address(spark: SparkSession, sf_dir: str) -> DataFrame:
    rel = virtual.address(spark.read.parquet(f"{sf_dir}/orders.parquet"), "orders", synth.KEYS["orders"])
    return base.keep(rel, "o_orderkey", "o_totalprice").formatted()


_J3 = workloads.chain(3, 3, Scheme.DEFAULT)


@register("post_onepass", carried_sql(_J3))
def post_onepass(spark: SparkSession, sf_dir: str) -> DataFrame:
    catalog = given_tables(spark, sf_dir, tables=tables_of(_J3))
    rows = faithful.wrapped((_J3,), catalog, ordered=False)
    return AnnotatedRelation(merge.one_pass(rows, _J3.outs), _J3.outs).formatted()


@register("post_hash", carried_sql(_J3))
def post_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    catalog = given_tables(spark, sf_dir, tables=tables_of(_J3))
    return AnnotatedRelation(merge.hash_merge_scalar(faithful.wrapped((_J3,), catalog, ordered=False), _J3.outs), _J3.outs).formatted()


@register("post_long", carried_sql(_J3))
def post_long(spark: SparkSession, sf_dir: str) -> DataFrame:
    tuples, long = fused.run_long(_J3, given_tables(spark, sf_dir, tables=tables_of(_J3)))
    return AnnotatedRelation(merge.long_to_nested(tuples, long, _J3.outs), _J3.outs).formatted()


@register("two_encodings", values_sql([(e, "a", "a1|a2", "b", "b1") for e in ("packed", "spread")], "encoding, a, a__anns, b, b__anns"))
def two_encodings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One annotated tuple, written once with two annotations in a row and once with one in each."""
    rows = {"packed": [("a", "a1", "b", "b1"), ("a", "a2", "b", None)], "spread": [("a", "a1", "b", None), ("a", "a2", "b", None), ("a", "a2", "b", "b1")]}
    decoded = [naive.decode(spark.createDataFrame(r, "a string, a__ann string, b string, b__ann string"), ("a", "b")).formatted().withColumn("encoding", F.lit(n)) for n, r in rows.items()]
    return decoded[0].unionByName(decoded[1])


# aggregates
def extreme_sql(t: str, key: str, attr: str, f: str, name: str) -> str:
    return (
        f"WITH m AS (SELECT {key} AS k, {f}({attr}) AS v FROM {t} GROUP BY {key}) SELECT m.k AS {key}, coalesce(string_agg(DISTINCT {ann_sql(t, key, 'x')}, '|' ORDER BY {ann_sql(t, key, 'x')}), '') AS {key}__anns, "
        f"m.v AS {name}, coalesce(string_agg(DISTINCT CASE WHEN x.{attr} = m.v THEN {ann_sql(t, attr, 'x')} END, '|' ORDER BY CASE WHEN x.{attr} = m.v THEN {ann_sql(t, attr, 'x')} END), '') AS {name}__anns "
        f"FROM m JOIN {t} x ON x.{key} = m.k GROUP BY m.k, m.v"
    )


@register("agg_max_ties", extreme_sql("orders", "o_orderpriority", "o_totalprice", "max", "top"))
def agg_max_ties(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregates.group(given_tables(spark, sf_dir, tables=("orders",))["orders"], ["o_orderpriority"], top=aggregates.max_("o_totalprice")).formatted()


@register("agg_min_ties", extreme_sql("lineitem", "l_returnflag", "l_quantity", "min", "least"))
def agg_min_ties(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A third of all rows is a group: its set is made as text, never as an array."""
    return aggregates.group_text(given_tables(spark, sf_dir, tables=("lineitem",))["lineitem"], ["l_returnflag"], least=aggregates.min_("l_quantity"))


@register(
    "agg_count_sum_avg",
    f"SELECT x.s_nationkey, coalesce(string_agg(DISTINCT {ann_sql('supplier', 's_nationkey', 'x')}, '|' ORDER BY {ann_sql('supplier', 's_nationkey', 'x')}), '') AS s_nationkey__anns, count(*) AS n, '' AS n__anns, "
    "sum(x.s_suppkey)::BIGINT AS s, '' AS s__anns, count(DISTINCT x.s_name) AS d, '' AS d__anns FROM supplier x GROUP BY x.s_nationkey",
)
def agg_count_sum_avg(spark: SparkSession, sf_dir: str) -> DataFrame:
    rel = given_tables(spark, sf_dir, tables=("supplier",))["supplier"]
    return aggregates.group(rel, ["s_nationkey"], n=aggregates.count(), s=aggregates.sum_("s_suppkey"), d=aggregates.count_distinct("s_name")).formatted()


@register(
    "rollup_keys",
    f"SELECT c_nationkey, c_mktsegment, CASE WHEN GROUPING(c_nationkey) = 1 THEN 0 ELSE count(DISTINCT {ann_sql('customer', 'c_nationkey', 'customer')}) END AS key_anns, count(*) AS n FROM customer GROUP BY ROLLUP (c_nationkey, c_mktsegment)",
)
def rollup_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = aggregates.rollup(given_tables(spark, sf_dir, tables=("customer",))["customer"], ["c_nationkey", "c_mktsegment"], n=aggregates.count())
    return out.df.select("c_nationkey", "c_mktsegment", F.size(ann("c_nationkey")).cast("long").alias("key_anns"), "n")


# bags
@register("bag_default", f"SELECT x.event_type, coalesce({ann_sql('events', 'event_type', 'x')}, '') AS event_type__anns FROM events x")
def bag_default(spark: SparkSession, sf_dir: str) -> DataFrame:
    f = query().from_(e="events").select(event_type="e.event_type").default()
    return chooser.run(f, given_tables(spark, sf_dir, tables=("events",)), bag=True).formatted()


@register(
    "bag_representative",
    f"SELECT n.n_nationkey AS nationkey, array_to_string(list_sort(list_filter([{ann_sql('nation', 'n_nationkey', 'n')}, {ann_sql('supplier', 's_nationkey', 's')}], lambda x: x IS NOT NULL)), '|') AS nationkey__anns FROM nation n, supplier s WHERE n.n_nationkey = s.s_nationkey",
)
def bag_representative(spark: SparkSession, sf_dir: str) -> DataFrame:
    f = workloads.nation_of_supplier("n.n_nationkey", Scheme.DEFAULT_ALL)
    return chooser.run(f, given_tables(spark, sf_dir, tables=("nation", "supplier")), bag=True).formatted()


# provenance and policies
def _two_steps(spark: SparkSession, sf_dir: str) -> AnnotatedRelation:
    catalog = provenance.address_all(given_tables(spark, sf_dir, tables=("lineitem", "supplier", "nation")))
    one = query().from_(l="lineitem", s="supplier").where(eq("l.l_suppkey", "s.s_suppkey")).select(suppkey="s.s_suppkey", nationkey="s.s_nationkey").default()
    catalog.register("step", chooser.run(one, catalog))
    two = query().from_(t="step", n="nation").where(eq("t.nationkey", "n.n_nationkey")).select(suppkey="t.suppkey", nation="n.n_name").default()
    return chooser.run(two, catalog)


_TWO_SQL = (
    f"SELECT s.s_suppkey AS suppkey, string_agg(DISTINCT {address_sql('supplier', 's_suppkey', 's')}, '|') AS suppkey__anns, n.n_name AS nation, string_agg(DISTINCT {address_sql('nation', 'n_name', 'n')}, '|') AS nation__anns "
    "FROM supplier s JOIN nation n ON n.n_nationkey = s.s_nationkey WHERE s.s_suppkey IN (SELECT l_suppkey FROM lineitem) GROUP BY 1, 3"
)


@register("provenance_two_steps", _TWO_SQL)
def provenance_two_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _two_steps(spark, sf_dir).formatted()


@register("trace_back", "SELECT DISTINCT 'suppkey' AS attr, 'supplier' AS relation, CAST(s_suppkey AS VARCHAR) AS row_key, 's_suppkey' AS source_attr FROM supplier WHERE s_suppkey = 7 UNION ALL SELECT 'nation', 'nation', CAST(s_nationkey AS VARCHAR), 'n_name' FROM supplier WHERE s_suppkey = 7")
def trace_back(spark: SparkSession, sf_dir: str) -> DataFrame:
    return provenance.trace_back(_two_steps(spark, sf_dir), "suppkey = 7")


@register("trace_forward", "SELECT s.s_suppkey AS suppkey, n.n_name AS nation, 'nation' AS reached FROM supplier s JOIN nation n ON n.n_nationkey = s.s_nationkey WHERE n.n_nationkey = 3 AND s.s_suppkey IN (SELECT l_suppkey FROM lineitem)")
def trace_forward(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = provenance.trace_forward(CellAddress("nation", (3,), "n_name"), _two_steps(spark, sf_dir))
    return got.select("suppkey", "nation", F.array_join("reached", ",").alias("reached"))


@register("reverse_query", "SELECT CAST(s.s_suppkey AS VARCHAR) AS row_key FROM supplier s JOIN nation n ON n.n_nationkey = s.s_nationkey WHERE n.n_name = (SELECT min(n_name) FROM nation)")
def reverse_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    catalog = provenance.address_all(given_tables(spark, sf_dir, tables=("supplier", "nation", "region")))
    name = catalog["nation"].df.agg(F.min("n_name")).first()[0]
    f = query().from_(s="supplier", n="nation").where(eq("s.s_nationkey", "n.n_nationkey")).select(nation="n.n_name").default()
    return provenance.reverse(f, catalog, {"nation": name})["s"]


@register(
    "labels_quality_summary",
    "SELECT d.source, coalesce(string_agg(DISTINCT m.a, '|' ORDER BY m.a), '') AS source__anns FROM documents d LEFT JOIN (SELECT doc_id, 'quality=' || quality AS a FROM labels UNION ALL SELECT doc_id, 'toxic=' || toxic FROM labels) m ON m.doc_id = d.doc_id GROUP BY d.source",
)
def labels_quality_summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    rel = levels.remarked(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return base.distinct(rel, "source").formatted()


@register("trusted_source", "SELECT nationkey, nationkey__anns FROM (SELECT nationkey, coalesce(string_agg(DISTINCT a, '|' ORDER BY a) FILTER (a LIKE 'supplier.%'), '') AS nationkey__anns FROM (" + f"SELECT s.s_nationkey AS nationkey, {ann_sql('supplier', 's_nationkey', 's')} AS a FROM supplier s UNION ALL SELECT c.c_nationkey, {ann_sql('customer', 'c_nationkey', 'c')} FROM customer c" + ") t GROUP BY nationkey)")
def trusted_source(spark: SparkSession, sf_dir: str) -> DataFrame:
    q = UnionQuery((_FROM_S, _FROM_C))
    return policy.only(chooser.run(q, given_tables(spark, sf_dir, tables=tables_of(q))), r"^supplier\.").formatted()


# the other tables
add("documents_union_benchmark", UnionQuery((query().from_(d="documents").select(text="d.text").default(), query().from_(b="benchmark").select(text="b.text").default())))
add("distinct_texts", query().from_(d="documents").select(text="d.text", lang="d.lang").default())
add("embeddings_label", query().from_(e="embeddings").select(label="e.label").default())
add("conversations_roles", query().from_(c="conversations").select(conv="c.conv_id", role="c.role").default())
add("pages_urls", query().from_(p="pages").select(url="p.url").default())
add("events_distinct", query().from_(e="events").select(event_type="e.event_type", user="e.user_id").default())


@register("density_count", " UNION ALL ".join(f"SELECT '{t}' AS relation, CAST(count(*) * {len(a)} AS BIGINT) AS cells, CAST(sum(" + " + ".join(f"CASE WHEN {ann_sql(t, x, 'x')} IS NULL THEN 0 ELSE 1 END" for x in a) + f") AS BIGINT) AS annotated FROM {t} x" for t, a in ATTRS.items()))
def density_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    catalog = given_tables(spark, sf_dir)
    out = None
    for t, rel in catalog.relations.items():
        total = sum((F.size(ann(a)) for a in rel.attrs), F.lit(0))
        row = rel.df.agg((F.count(F.lit(1)) * len(rel.attrs)).alias("cells"), F.sum(total).cast("long").alias("annotated")).select(F.lit(t).alias("relation"), "cells", "annotated")
        out = row if out is None else out.unionByName(row)
    return out


# measures
_SIZED = workloads.chain(2, 5)


def sizes_sql(f: Fragment, pairs: Pairs, density: int) -> str:
    """Tuples and the total size of each output's sets."""
    got = everywhere_sql(f, pairs, density, heavy=True)
    return "SELECT count(*) AS tuples, " + ", ".join(f"CAST(sum({o}__n) AS BIGINT) AS n_{o}" for o in f.outs) + f" FROM ({got}) t"


@register("density_series", " UNION ALL ".join(f"SELECT {p} AS density, * FROM ({sizes_sql(_SIZED, CHAIN_PAIRS[2], p)}) d{p}" for p in workloads.DENSITIES))
def density_series(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sizes of an answer's sets as more cells are annotated; the tuples stay."""
    out = None
    for p in workloads.DENSITIES:
        f = workloads.chain(2, 5, Scheme.DEFAULT_ALL)
        sizes = measure.set_sizes(chooser.run(f, given_tables(spark, sf_dir, p, tables=tables_of(f))))
        row = sizes.select(F.lit(p).alias("density"), "tuples", *[F.col(c).cast("long") for c in sizes.columns if c != "tuples"])
        out = row if out is None else out.unionByName(row)
    return out


_MERGED = workloads.chain(3, 3)


@register(
    "rows_before_merge",
    f"SELECT (SELECT count(*){body_sql(_MERGED)}) AS bindings, (SELECT count(*) FROM ({carried_sql(_MERGED)}) t) AS tuples, "
    f"(SELECT count(*) FROM (SELECT DISTINCT s.s_name, {ann_sql('supplier', 's_name', 's')} AS a, n.n_name, {ann_sql('nation', 'n_name', 'n')} AS b, r.r_name, {ann_sql('region', 'r_name', 'r')} AS c{body_sql(_MERGED)}) t) AS emitted",
)
def rows_before_merge(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bindings of a query, the plain rows that its published plan emits, and its tuples."""
    catalog = given_tables(spark, sf_dir, tables=tables_of(_MERGED))
    emitted = measure.emitted(faithful.wrapped((_MERGED,), catalog, ordered=False)).first()["rows"]
    return spark.createDataFrame([(measure.bindings(_MERGED, catalog), chooser.run(_MERGED, catalog).df.count(), emitted)], "bindings bigint, tuples bigint, emitted bigint")


def packed_sql(t: str, m: int, packing: str) -> str:
    cells = [f"(CASE WHEN {ann_sql(t, a, 'x')} IS NULL THEN 0 ELSE {m} END)" for a in ATTRS[t]]
    need = {"zip": f"greatest(1, {', '.join(cells)})", "sparse": f"greatest(1, {' + '.join(cells)})", "cross": " * ".join(f"greatest(1, {c})" for c in cells)}[packing]
    return f"SELECT '{packing}' AS packing, {m} AS per_cell, count(*) AS tuples, CAST(sum({need}) AS BIGINT) AS rows FROM {t} x"


@register("rows_per_tuple", " UNION ALL ".join(packed_sql("orders", m, p) for p in ("zip", "sparse", "cross") for m in (1, 2, 4)))
def rows_per_tuple(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of naive storage for 1, 2 and 4 annotations a cell."""
    out = None
    for packing in ("zip", "sparse", "cross"):
        for m in (1, 2, 4):
            row = measure.rows_per_tuple(given(spark, sf_dir, "orders", per_cell=m), packing).select(F.lit(packing).alias("packing"), F.lit(m).alias("per_cell"), "tuples", "rows")
            out = row if out is None else out.unionByName(row)
    return out


@register("largest_sets", f"SELECT max(v__n) AS most_v, count(*) AS tuples FROM (SELECT l_returnflag, count({ann_sql('lineitem', 'l_returnflag', 'x')}) AS v__n FROM lineitem x GROUP BY 1) t")
def largest_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The largest set of an answer whose index is counted, never gathered."""
    f = workloads.fan_outs()["most"]
    got = factored.run(f, given_tables(spark, sf_dir, tables=("lineitem",))).counted()
    return got.agg(F.max("n_v").alias("most_v"), F.count(F.lit(1)).alias("tuples"))


# sets too large for arrays
@register("large_sets_long", f"SELECT DISTINCT x.l_returnflag AS v, 'v' AS attr, {ann_sql('lineitem', 'l_returnflag', 'x')} AS ann FROM lineitem x WHERE {ann_sql('lineitem', 'l_returnflag', 'x')} IS NOT NULL")
def large_sets_long(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three values on all rows of a table: the chooser leaves their sets as rows."""
    f = workloads.fan_outs()["most"].with_(scheme=Scheme.DEFAULT)
    return chooser.answer(f, given_tables(spark, sf_dir, tables=("lineitem",)), max_set_size=100).long[1]


@register("large_sets_factored", f"SELECT x.l_returnflag AS v, count({ann_sql('lineitem', 'l_returnflag', 'x')}) AS n_v FROM lineitem x GROUP BY 1")
def large_sets_factored(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same, carried from everywhere: the chooser keeps an index, whose sets are counted."""
    return chooser.answer(workloads.fan_outs()["most"], given_tables(spark, sf_dir, tables=("lineitem",)), max_set_size=100).factored.counted()


for _name, _f in workloads.fan_outs().items():
    _rel, _attr = _f.from_[0][1], _f.select[0][0].attr

    @register(f"fan_out_{_name}", f"SELECT x.{_attr} AS v, count({ann_sql(_rel, _attr, 'x')}) AS n_v FROM {_rel} x GROUP BY 1")
    def _fan_out(spark: SparkSession, sf_dir: str, f: Fragment = _f) -> DataFrame:
        return factored.run(f, given_tables(spark, sf_dir, tables=tables_of(f))).counted()
