"""The experiment: queries of 0 to 4 joins with 1, 3 or 5 outputs, and queries beside it."""

from __future__ import annotations

from annoprop.lang.ast import Fragment, Scheme, eq, lit, query

JOINS = range(5)
WIDTHS = (1, 3, 5)
DENSITIES = (30, 60, 100)

# Relations, joins and outputs (source, name) of the chains.
CHAINS = (
    ({"c": "customer"}, [], ["c.c_name", "c.c_acctbal", "c.c_custkey", "c.c_mktsegment", "c.c_nationkey"]),
    ({"c": "customer", "n": "nation"}, [("c.c_nationkey", "n.n_nationkey")], ["c.c_name", "c.c_acctbal", "n.n_name", "c.c_custkey", "c.c_mktsegment"]),
    ({"s": "supplier", "n": "nation", "r": "region"}, [("s.s_nationkey", "n.n_nationkey"), ("n.n_regionkey", "r.r_regionkey")], ["s.s_name", "n.n_name", "r.r_name", "s.s_acctbal", "s.s_suppkey"]),
    (
        {"l": "lineitem", "s": "supplier", "n": "nation", "r": "region"},
        [("l.l_suppkey", "s.s_suppkey"), ("s.s_nationkey", "n.n_nationkey"), ("n.n_regionkey", "r.r_regionkey")],
        ["s.s_name", "n.n_name", "r.r_name", "s.s_acctbal", "l.l_extendedprice"],
    ),
    (
        {"o": "orders", "l": "lineitem", "s": "supplier", "n": "nation", "r": "region"},
        [("o.o_orderkey", "l.l_orderkey"), ("l.l_suppkey", "s.s_suppkey"), ("s.s_nationkey", "n.n_nationkey"), ("n.n_regionkey", "r.r_regionkey")],
        ["o.o_totalprice", "s.s_name", "n.n_name", "r.r_name", "l.l_extendedprice"],
    ),
)


def chain(joins: int, outputs: int, scheme: Scheme = Scheme.DEFAULT) -> Fragment:
    """J_joins(outputs)."""
    relations, conditions, outs = CHAINS[joins]
    q = query().from_(**relations).where(*[eq(a, b) for a, b in conditions]).select(**{o.split(".")[1]: o for o in outs[:outputs]})
    return q._made(scheme)


def three_way(scheme: Scheme = Scheme.DEFAULT_ALL) -> Fragment:
    """A linking relation between two others: lineitem with supplier and part."""
    q = query().from_(l="lineitem", s="supplier", p="part").where(eq("l.l_suppkey", "s.s_suppkey"), eq("l.l_partkey", "p.p_partkey")).select(id="l.l_suppkey", name="p.p_name", descr="s.s_name")
    return q._made(scheme)


def nation_of_supplier(source: str, scheme: Scheme) -> Fragment:
    """One output that could be taken from either side of a join."""
    return query().from_(n="nation", s="supplier").where(eq("n.n_nationkey", "s.s_nationkey")).select(nationkey=source)._made(scheme)


def extras() -> dict[str, Fragment]:
    """Queries the experiment leaves out: joined outputs, self-joins, constants, redundant variables."""
    all_ = Scheme.DEFAULT_ALL
    return {
        "joined_output": nation_of_supplier("s.s_nationkey", all_),
        "selfjoin": query().from_(a="nation", b="nation").where(eq("a.n_regionkey", "b.n_regionkey")).select(regionkey="a.n_regionkey", name="b.n_name")._made(all_),
        "constant": query().from_(n="nation", r="region").where(eq("n.n_regionkey", "r.r_regionkey"), eq("r.r_name", lit("ASIA"))).select(nation="n.n_name", region="r.r_name")._made(all_),
        "constant_link": query().from_(n="nation", s="supplier").where(eq("n.n_nationkey", lit(5)), eq("s.s_nationkey", lit(5))).select(k="n.n_nationkey", name="s.s_name")._made(all_),
        "redundant": query().from_(n="nation", m="nation").where(eq("n.n_regionkey", "m.n_regionkey")).select(name="n.n_name")._made(all_),
    }


def fan_outs() -> dict[str, Fragment]:
    """Single outputs whose values stand in more and more cells: an auxiliary query emits that many rows for each row."""
    outs = {"unique": ("orders", "o_orderkey"), "few": ("supplier", "s_nationkey"), "many": ("lineitem", "l_suppkey"), "most": ("lineitem", "l_returnflag")}
    return {n: query().from_(x=rel).select(v=f"x.{a}")._made(Scheme.DEFAULT_ALL) for n, (rel, a) in outs.items()}
