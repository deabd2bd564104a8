"""Operators: copied cells keep their sets, computed ones carry nothing."""

import pytest
from annoprop import extensions
from annoprop.functions import annotations, levels, policy, provenance
from annoprop.lang.ast import eq, query
from annoprop.model import AnnotatedRelation, AnnotationCatalog, Catalog, CellAddress, Unsupported, ann
from annoprop.operators import aggregates, base, joins, sets, windows
from annoprop.plans import chooser
from annoprop.sources import files, virtual
from pyspark.sql import Window
from pyspark.sql import functions as F


def rel(spark, name, attrs, rows, key=()):
    schema = ", ".join(f"{a} {k}, {ann(a)} array<string>" for a, k in attrs)
    data = [tuple(x for v, s in row for x in (v, sorted(s))) for row in rows]
    return AnnotatedRelation(spark.createDataFrame(data, schema), tuple(a for a, _ in attrs), tuple(key), name)


def answer(r):
    return {tuple(row[a] for a in r.attrs): tuple(frozenset(row[ann(a)]) for a in r.attrs) for row in r.df.collect()}


@pytest.fixture(scope="module")
def r(spark):
    return rel(spark, "r", [("g", "int"), ("a", "int")], [[(1, {"k"}), (3, {"p"})], [(1, set()), (3, {"q"})], [(1, set()), (2, {"r"})], [(2, {"m"}), (5, set())]])


@pytest.fixture(scope="module")
def s(spark):
    return rel(spark, "s", [("h", "int"), ("b", "string")], [[(1, {"h1"}), ("x", {"bx"})], [(3, {"h3"}), ("y", set())]])


def test_projection_and_values(r):
    assert answer(base.select(r, x="a", y="a"))[(5, 5)] == (frozenset(), frozenset())
    assert answer(base.with_column(r, "c", F.col("a") + 1))[(2, 5, 6)] == ({"m"}, set(), set())
    assert base.drop(r, "a").attrs == ("g",)
    assert answer(base.carry(r, {"g": ["g", "a"]}))[(1, 2)] == ({"r"}, set())
    assert answer(base.choose(r, "c", [(F.col("a") > 2, "a"), (None, "g")]))[(1, 2, 1)][2] == set()
    assert answer(base.coalesce(r, "c", "a", "g"))[(1, 2, 2)][2] == {"r"}
    assert answer(base.cast(r, "a", "bigint"))[(1, 2)][1] == {"r"} and answer(base.cast(r, "a", "string"))[(1, "2")][1] == set()
    assert answer(base.transform_values(r, {"a": F.abs}))[(1, 2)][1] == set()


def test_filters_order_limits(r):
    assert len(answer(base.where(r, "a > 2"))) == 2
    assert answer(base.where_annotated(r, "a", "^r$")) == {(1, 2): (set(), {"r"})}
    assert answer(base.limit(base.order_by(r, "a", ascending=False), 1)) == {(2, 5): ({"m"}, set())}
    assert answer(base.limit(base.order_by(r, "a"), 1, 3)) == {(2, 5): ({"m"}, set())}
    assert answer(base.top_k(r, 1, F.asc("a"))) == {(1, 2): (set(), {"r"})}
    assert base.sample(r, 1.0, 1).df.count() == 4 and base.sort_in_partitions(r, "g").df.count() == 4
    assert answer(base.distinct(r, "g")) == {(1,): ({"k"},), (2,): ({"m"},)}


def test_annotations(spark, r):
    one = base.annotate(r, "a = 5", "a", "new")
    assert answer(one)[(2, 5)][1] == {"new"} and answer(base.unannotate(one, F.col("a") == 5, "a", "new"))[(2, 5)][1] == set()
    assert {tuple(x) for x in base.explode_annotations(r).collect()} == {(1, 3, "g", "k"), (1, 3, "a", "p"), (1, 3, "a", "q"), (1, 2, "a", "r"), (2, 5, "g", "m")}
    bodies = spark.createDataFrame([("p", "remark")], "ann_id string, kind string")
    assert {x["kind"] for x in base.with_bodies(r, "a", bodies).collect()} == {"remark", None}
    got = r.df.select(annotations.cell_map(r).alias("m"), annotations.count_annotations("a").alias("n"), annotations.format_set("a").alias("t"), annotations.carries("a", "p").alias("c")).collect()
    assert got[0]["m"] == {"g": ["k"], "a": ["p"]} and got[0]["n"] == 1 and got[0]["t"] == "p" and got[0]["c"]
    assert '"annotations":["k"]' in annotations.to_json(r).first()[0]
    assert r.df.groupBy("g").agg(annotations.union_sets_py(ann("a")).alias("u")).filter("g = 1").first()["u"] == ["p", "q", "r"]


def test_python_table_function_agrees(spark, sf):
    n = files.given_tables(spark, sf, tables=("nation",))["nation"]
    got = {tuple(x) for x in annotations.explode_cells_py(n).collect()}
    want = {(str(x["n_nationkey"]), x["attr"], x["ann"]) for x in base.explode_annotations(n).collect()}
    assert got == want


def test_joins(r, s):
    assert answer(base.distinct(joins.join(r, s, [("g", "h")]))) == {(1, 3, 1, "x"): ({"k"}, {"p", "q"}, {"h1"}, {"bx"}), (1, 2, 1, "x"): (set(), {"r"}, {"h1"}, {"bx"})}
    full = answer(joins.join(r, s, [("g", "h")], "full"))
    assert full[(None, None, 3, "y")] == (set(), set(), {"h3"}, set()) and full[(2, 5, None, None)][2] == set()
    assert set(answer(joins.join(r, s, [("g", "h")], "left_semi"))) == {(1, 3), (1, 2)}
    assert set(answer(joins.join(r, s, [("g", "h")], "left_anti"))) == {(2, 5)}
    for hint in ("broadcast", "shuffle_hash", "merge"):
        assert len(answer(joins.join(r, s, [("g", "h")], hint=hint))) == 2
    assert len(answer(joins.join(r, s, F.col("a") > F.col("h")))) == 4
    assert len(answer(joins.cross(r, s))) == 6
    assert answer(joins.semi_carrying(r, s, [("g", "h")], {"b": "g"}))[(1, 2)][0] == {"bx"}
    assert joins.join(r, joins.prefixed(r, "o_"), [("g", "o_g")]).df.count() == 10


def test_range_and_asof(spark, r):
    bands = rel(spark, "bands", [("lo", "int"), ("hi", "int")], [[(0, {"z"}), (3, set())], [(3, set()), (3, set())], [(3, set()), (9, {"w"})]])
    got = answer(joins.range_join(r, bands, "a", "lo", "hi", 2))
    assert set(got) == {(1, 2, 0, 3), (1, 3, 3, 9), (2, 5, 3, 9)} and got[(1, 2, 0, 3)][2] == {"z"}
    later = rel(spark, "p", [("k", "int"), ("t", "int"), ("v", "string")], [[(1, set()), (1, set()), ("old", {"o"})], [(1, set()), (3, set()), ("new", {"n"})], [(2, set()), (9, set()), ("late", set())]])
    got = {(x["g"], x["a"]): (x["v"], x[ann("v")]) for x in joins.asof(r, later, ("g", "k"), ("a", "t")).df.collect()}
    assert got == {(1, 3): ("new", ["n"]), (1, 2): ("old", ["o"]), (2, 5): (None, [])}


def test_sets(spark, r):
    q = rel(spark, "q", [("g", "int"), ("a", "int")], [[(1, {"z"}), (3, set())], [(7, set()), (7, {"s"})]])
    assert answer(sets.union(r, q))[(1, 3)] == ({"k", "z"}, {"p", "q"}) and sets.union_all(r, q).df.count() == 6
    assert answer(sets.intersect(r, q)) == {(1, 3): ({"k"}, {"p", "q"})}
    assert answer(sets.intersect(r, q, both=True)) == {(1, 3): ({"k", "z"}, {"p", "q"})}
    assert set(answer(sets.minus(r, q))) == {(1, 2), (2, 5)}
    with pytest.raises(Unsupported):
        sets.minus(r, q, everywhere=True)


def test_aggregates(r):
    got = answer(aggregates.group(r, ["g"], m=aggregates.max_("a"), l=aggregates.min_("a"), n=aggregates.count(), s=aggregates.sum_("a"), v=aggregates.avg("a"), d=aggregates.count_distinct("a"), e=aggregates.approx_distinct("a"), x=aggregates.max_by("g", "a")))
    assert got[(1, 3, 2, 3, 8, 8 / 3, 2, 2, 1)][:3] == ({"k"}, {"p", "q"}, {"r"})
    assert got[(2, 5, 5, 1, 5, 5.0, 1, 1, 2)] == ({"m"}, set(), set(), set(), set(), set(), set(), set(), {"m"})
    assert answer(aggregates.group(r, [], m=aggregates.max_("a"))) == {(5,): (set(),)}
    assert len(answer(aggregates.having(aggregates.group(r, ["g"], n=aggregates.count()), "n > 1"))) == 1
    assert answer(aggregates.rollup(r, ["g"], n=aggregates.count())) == {(1, 3): ({"k"}, set()), (2, 1): ({"m"}, set()), (None, 4): (set(), set())}
    assert aggregates.cube(r, ["g", "a"], n=aggregates.count()).df.count() == 1 + 2 + 3 + 3
    with pytest.raises(Unsupported):
        aggregates.group(r, ["g"], everywhere=True, n=aggregates.count())


def test_large_key_sets_are_text(spark, r, monkeypatch):
    from annoprop.plans import merge

    monkeypatch.setattr(merge, "PIECE_BYTES", 1)
    odd = [(None, ["z", "a"], 1.0, ["x"]), (None, ["a"], 1.0, ["w"]), (1, [], float("nan"), ["é"]), (1, [], float("nan"), ["y", "é"]), (2, [], 2.0, [])]
    rel_ = AnnotatedRelation(spark.createDataFrame(odd, "g int, g__ann array<string>, a double, a__ann array<string>"), ("g", "a"))
    for x, keys in ((r, ["g"]), (r, ["g", "a"]), (rel_, ["g", "a"])):
        got, want = aggregates.group_text(x, keys, l=aggregates.min_("a"), n=aggregates.count()), aggregates.group(x, keys, l=aggregates.min_("a"), n=aggregates.count()).formatted()
        assert got.columns == want.columns and sorted(map(repr, got.collect())) == sorted(map(repr, want.collect()))
    # no set of a key is an array of a row
    plan = aggregates.group_text(r, ["g"], n=aggregates.count())._jdf.queryExecution().optimizedPlan().toString()
    assert "collect_set" not in plan and "MapInArrow" in plan


def test_windows(r):
    line = Window.partitionBy("g").orderBy("a", ann("a"))
    assert {tuple(x) for x in windows.rank(r, "n", line).df.select("g", "a", "n").collect()} == {(1, 2, 1), (1, 3, 2), (1, 3, 3), (2, 5, 1)}
    for kind in ("rank", "dense_rank", "percent_rank", "cume_dist", "ntile"):
        assert all(x[ann("n")] == [] for x in windows.rank(r, "n", line, kind).df.collect())
    lag = {(x["g"], tuple(x[ann("a")])): (x["b"], x[ann("b")]) for x in windows.moved(r, "b", "a", line).df.collect()}
    assert lag[(1, ("p",))] == (2, ["r"]) and lag[(2, ())] == (None, [])
    for kind in ("lead", "first", "last", "nth"):
        assert windows.moved(r, "b", "a", line, kind).df.count() == 4
    whole = Window.partitionBy("g").orderBy("a").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    assert {tuple(x[ann("m")]) for x in windows.running_extreme(r, "m", "a", whole).df.filter("g = 1").collect()} == {("p", "q")}
    assert windows.running(r, "t", "a", whole).df.filter("g = 1").first()["t"] == 8
    assert windows.top_k_per(r, 1, line).df.count() == 2


def test_policies(spark, r):
    c = AnnotationCatalog.of(spark, [("p", "remark", "ok", "ann", None, 1), ("q", "error", "bad", "bob", None, 3)])
    assert {x["level"] for x in policy.summarize(base.distinct(r), "a", c).collect()} == {3}
    assert [x["level"] for x in policy.summarize(base.distinct(r), "a", c, "all").collect()] == [[1, 3]]
    assert [x["ann"] for x in policy.only_by(r, "a", c, author="bob").collect()] == ["q"]
    assert [x["ann"] for x in policy.only_by(r, "a", c, kind="remark").collect()] == ["p"]
    assert answer(policy.only(base.distinct(r), "^p"))[(1, 3)] == (set(), {"p"})
    assert r.df.select(policy.share("a", "p").alias("s")).filter("s = 1").count() == 1
    assert sorted(x[0] for x in r.df.select(policy.udf(len)("a")).collect()) == [0.0, 1.0, 1.0, 1.0]


def test_provenance(spark, sf):
    c = provenance.address_all(files.given_tables(spark, sf, tables=("nation", "supplier", "region")))
    f = query().from_(s="supplier", n="nation").where(eq("s.s_nationkey", "n.n_nationkey")).select(name="s.s_name", nation="n.n_name").default()
    out = chooser.run(f, c)
    first = out.df.first()
    at = CellAddress.parse(first[ann("name")][0])
    assert str(at) == first[ann("name")][0] and at.relation == "supplier"
    back = provenance.trace_back(out, F.col("name") == first["name"]).collect()
    assert {(x["attr"], x["relation"], x["source_attr"]) for x in back} == {("name", "supplier", "s_name"), ("nation", "nation", "n_name")}
    assert provenance.trace_forward(at, out).count() == 1
    assert [x["row_key"] for x in provenance.reverse(f, c, {"name": first["name"]})["s"].collect()] == list(at.key)


def test_levels_and_sources(spark, sf, tmp_path):
    d = levels.remarked(spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet"))
    assert d.df.filter(F.size(ann("text")) > 0).count() == 87 and d.df.filter(F.size(ann("lang")) > 0).count() == 0
    spark.createDataFrame([(1, "a")], "k int, v string").write.mode("overwrite").option("header", True).csv(f"{tmp_path}/c")
    with pytest.raises(ValueError):
        files.load(spark, f"{tmp_path}/c", fmt="csv")
    got = files.load(spark, f"{tmp_path}/c", ("k",), "t", "csv", "k int, v string", "address", header="true")
    assert answer(got) == {(1, "a"): ({"t.k#1"}, {"t.v#1"})}
    got.values().createOrReplaceTempView("some_view")
    assert answer(files.from_view(spark, "some_view", ("k",)))[(1, "a")] == (set(), set())
    assert virtual.address(spark.table("some_view"), "v", ("k",)).df.count() == 1
    got.show(1)


def test_open_questions_are_refused():
    for f in (extensions.certain_scheme, extensions.why_provenance, extensions.tuple_annotations, extensions.relation_annotations, extensions.hierarchical_annotations):
        with pytest.raises(Unsupported):
            f()


def test_catalog(spark, r):
    c = Catalog(spark)
    c.register("r", r)
    assert "r" in c and c.attrs("r") == ("g", "a") and c.key("r") == ()


def test_group_keys_on_demand(r):
    got = aggregates.group(r, ["g"], carried=[], n=aggregates.count())
    assert answer(got) == {(1, 3): (set(), set()), (2, 1): (set(), set())}
    assert answer(aggregates.group(r, ["g"], carried=[])) == {(1,): (set(),), (2,): (set(),)}
    assert {tuple(x) for x in aggregates.key_sets(r, ["g"]).collect()} == {(1, "g", "k"), (2, "g", "m")}


def test_sample_by_key(spark, sf, r):
    rel = files.given_tables(spark, sf, tables=("orders",))["orders"]
    n = rel.df.count()
    a = {x["o_orderkey"] for x in base.sample_by_key(rel, 0.5, 1).df.collect()}
    assert a == {x["o_orderkey"] for x in base.sample_by_key(rel, 0.5, 1).df.collect()} != {x["o_orderkey"] for x in base.sample_by_key(rel, 0.5, 2).df.collect()}
    assert 0.4 * n < len(a) < 0.6 * n and base.sample_by_key(rel, 1.0, 1).df.count() == n and base.sample_by_key(rel, 0.0, 1).df.count() == 0
    with pytest.raises(ValueError):
        base.sample_by_key(r, 0.5, 1)
