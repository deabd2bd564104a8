"""Plans give one answer, whatever the storage, the merge and the basis."""

import pytest
from annoprop import measure, oracles, workloads
from annoprop.lang.ast import Scheme, UnionQuery, eq, lit, pred, query
from annoprop.lang.validate import Invalid
from annoprop.model import AnnotatedRelation, Catalog, Unsupported, ann
from annoprop.plans import chooser, factored, faithful, fused
from annoprop.schemes import default_all
from annoprop.sources import files, naive, nested, separate, valueindex


def rel(spark, name, attrs, rows, key=()):
    """rows: lists of (value, set of annotations)."""
    schema = ", ".join(f"{a} {k}, {ann(a)} array<string>" for a, k in attrs)
    data = [tuple(x for v, s in row for x in (v, sorted(s))) for row in rows]
    return AnnotatedRelation(spark.createDataFrame(data, schema), tuple(a for a, _ in attrs), tuple(key), name)


def answer(r):
    return {tuple(row[a] for a in r.attrs): tuple(frozenset(row[ann(a)]) for a in r.attrs) for row in r.df.collect()}


@pytest.fixture(scope="module")
def catalog(spark, sf):
    return files.given_tables(spark, sf)


@pytest.fixture(scope="module")
def tiny(spark):
    c = Catalog(spark)
    c.register("l", rel(spark, "l", [("v", "string")], [[("AB", {"a2"})], [("CC", {"a4"})], [("ED", {"a6"})]]))
    c.register("r", rel(spark, "r", [("v", "string")], [[("AB", {"a12"})], [("CC", {"a14"})]]))
    c.register("n", rel(spark, "n", [("x", "int")], [[(None, {"p"})], [(1, {"q"})], [(1, {"r"})]]))
    c.register("e", rel(spark, "e", [("x", "int")], []))
    return c


def test_union_of_two_sources(tiny):
    q = UnionQuery((query().from_(a="l").select(v="a.v").default(), query().from_(b="r").select(v="b.v").default()))
    assert answer(chooser.run(q, tiny)) == {("AB",): ({"a2", "a12"},), ("CC",): ({"a4", "a14"},), ("ED",): ({"a6"},)}


def test_null_outputs_keep_their_own_sets(tiny):
    f = query().from_(a="n").select(x="a.x").default_all()
    want = {(None,): ({"p"},), (1,): ({"q", "r"},)}
    for plan in ("factored", "fused", "faithful"):
        assert answer(chooser.run(f, tiny, plan=plan)) == want


def test_empty_relations_and_no_pairs(tiny):
    assert answer(chooser.run(query().from_(a="e").select(x="a.x").default_all(), tiny)) == {}
    assert answer(chooser.run(query().from_(a="n").select(x="a.x").custom(), tiny)) == {(None,): (frozenset(),), (1,): (frozenset(),)}


def test_cross_product_and_bag(tiny):
    f = query().from_(a="l", b="r").select(x="a.v", y="b.v").default()
    assert len(answer(chooser.run(f, tiny))) == 6
    b = chooser.run(query().from_(a="n").select(x="a.x").default(), tiny, bag=True)
    assert sorted((r["x"] or 0, tuple(r[ann("x")])) for r in b.df.collect()) == [(0, ("p",)), (1, ("q",)), (1, ("r",))]


@pytest.mark.parametrize("name", ["joined_output", "selfjoin", "constant", "constant_link", "redundant"])
def test_plans_agree(catalog, name):
    f = workloads.extras()[name]
    want = answer(chooser.run(f, catalog, plan="fused"))
    for plan in ("factored", "faithful", "faithful_unoptimized"):
        assert answer(chooser.run(f, catalog, plan=plan)) == want


def test_packings_and_merges_agree(spark, sf):
    c = files.given_tables(spark, sf, 60, 2, ("supplier", "nation", "region"))
    f = workloads.chain(2, 3)
    want = answer(chooser.run(f, c))
    for packing in ("zip", "sparse", "cross"):
        for merging in ("one_pass", "hash"):
            assert answer(chooser.run(f, c, plan="faithful", packing=packing, merging=merging)) == want


def test_golden_sizes(catalog):
    sizes = lambda f, **o: tuple(measure.set_sizes(chooser.run(f, catalog, **o)).first())
    assert sizes(workloads.three_way()) == (614, 222771, 1196, 370)
    assert sizes(workloads.three_way(Scheme.DEFAULT)) == (614, 3621, 1152, 370)
    assert sum(sizes(workloads.chain(0, 5, Scheme.DEFAULT_ALL))[1:]) == 3812
    assert [sizes(workloads.nation_of_supplier(s, x))[1] for s, x in (("n.n_nationkey", Scheme.DEFAULT), ("s.s_nationkey", Scheme.DEFAULT), ("n.n_nationkey", Scheme.DEFAULT_ALL))] == [4, 7, 11]


def test_densities_are_nested(spark, sf):
    answers = [answer(chooser.run(workloads.chain(2, 5), files.given_tables(spark, sf, d, tables=("supplier", "nation", "region")))) for d in (30, 60, 100)]
    for low, high in zip(answers, answers[1:]):
        assert low.keys() == high.keys() and all(a <= b for k in low for a, b in zip(low[k], high[k]))


def test_against_bindings_one_by_one(spark, catalog):
    small = Catalog(spark)
    tables = {}
    for t in ("supplier", "nation", "region"):
        small.register(t, catalog[t], catalog[t].attrs)
        tables[t] = (catalog[t].attrs, [tuple((r[a], frozenset(r[ann(a)])) for a in catalog[t].attrs) for r in catalog[t].df.collect()])
    f = query().from_(n="nation", r="region").where(eq("n.n_regionkey", "r.r_regionkey")).select(k="n.n_regionkey", name="r.r_name")
    for made in (f.default(), f.default_all()):
        assert answer(chooser.run(made, small)) == {k: tuple(map(set, v)) for k, v in oracles.evaluate(made, tables).items()}


def test_factored_result_stays_factored(catalog, tmp_path):
    got = factored.run(workloads.three_way(), catalog)
    assert set(got.counted().columns) == {"id", "name", "descr", "n_id", "n_name", "n_descr"}
    got.save(f"{tmp_path}/f")
    assert (tmp_path / "f" / "sets" / "id").exists()


def test_guard_refuses_fan_out(catalog):
    f = query().from_(l="lineitem").select(flag="l.l_returnflag").default_all()
    with pytest.raises(Unsupported):
        chooser.run(f, catalog, plan="faithful", max_faithful_rows=1e6)


@pytest.mark.parametrize("small", [100_000, 10])
def test_many_auxiliary_rows_are_merged_by_value(catalog, tiny, monkeypatch, small):
    def never(*_):
        raise AssertionError("an auxiliary has met the query's rows")

    chains = [workloads.chain(1, 3, Scheme.DEFAULT_ALL), workloads.chain(3, 5, Scheme.DEFAULT_ALL), workloads.chain(4, 5, Scheme.DEFAULT_ALL), workloads.extras()["selfjoin"], workloads.extras()["constant_link"], workloads.extras()["redundant"]]
    nulls = query().from_(a="n").select(x="a.x").default_all()
    cases = [(c, q, answer(chooser.run(q, c, plan="factored"))) for c, qs in ((catalog, chains), (tiny, [nulls])) for q in qs]
    monkeypatch.setattr(faithful, "MAX_ROWS", 0)
    monkeypatch.setattr(faithful, "SMALL_CELLS", small)
    monkeypatch.setattr(default_all, "basis", never)
    for c, q, want in cases:
        assert answer(chooser.run(q, c, plan="faithful")) == want


@pytest.mark.parametrize("name", ["published_all_j0_k5", "published_all_j1_k5"])
def test_published_plan_refuses_no_registered_query(spark, sf, monkeypatch, name):
    from annoprop import queries

    want = sorted(map(repr, queries.QUERIES[name](spark, sf).collect()))
    monkeypatch.setattr(faithful, "MAX_ROWS", 0)
    assert sorted(map(repr, queries.QUERIES[name](spark, sf).collect())) == want


def test_plan_shapes(catalog):
    f = workloads.chain(3, 1)
    plan = fused.emitted(f, catalog)._jdf.queryExecution().optimizedPlan().toString()
    # lineitem and region give nothing and hang on one relation each
    assert plan.count("Join LeftSemi") == 2 and plan.count("Join Inner") == 1 and "Cartesian" not in plan
    two = query().from_(c="customer", n="nation").where(eq("c.c_nationkey", "n.n_nationkey")).select(name="c.c_name").default()
    text = fused.emitted(two, catalog)._jdf.queryExecution().optimizedPlan().toString()
    assert "LeftSemi" in text and "c_acctbal" not in text.split("Relation")[0]
    keyed = query().from_(s="supplier").select(k="s.s_suppkey", name="s.s_name").default()
    assert measure.exchanges(fused.run(keyed, catalog)) == 0


def test_validation(catalog):
    with pytest.raises(Invalid):
        chooser.run(query().from_(s="nowhere").select(x="s.x").default(), catalog)
    with pytest.raises(Invalid):
        chooser.run(query().from_(s="supplier").select(x="s.s_name").custom(("s.s_name", "y")), catalog)
    with pytest.raises(Invalid):
        chooser.run(query().from_(s="supplier", n="nation").where(eq("s.s_name", "n.n_nationkey")).select(x="s.s_name").default(), catalog)
    f = query().from_(s="supplier").where(pred("s.s_acctbal > 0")).select(x="s.s_name").default_all()
    with pytest.raises(Unsupported):
        chooser.run(f, catalog)
    assert answer(chooser.run(f, catalog, strict=False))
    with pytest.raises(Invalid):
        chooser.run(query().from_(s="supplier").where(eq("s.s_name", lit("x"))).select(x="s.s_name").default().with_(distinct=False), catalog)


def test_storages(spark, sf, tmp_path):
    r = files.given_tables(spark, sf, 60, 3, ("nation",))["nation"]
    want = answer(r)
    naive.save(r, f"{tmp_path}/naive", "sparse")
    assert answer(naive.read(spark, f"{tmp_path}/naive", r.attrs)) == want
    nested.save(nested.canonical(r), f"{tmp_path}/nested")
    assert answer(nested.read(spark, f"{tmp_path}/nested")) == want
    separate.save(r, f"{tmp_path}/base", f"{tmp_path}/where")
    assert answer(separate.read(spark, f"{tmp_path}/base", f"{tmp_path}/where", "nation", r.key)) == want
    valueindex.save(r, "n_regionkey", f"{tmp_path}/index")
    valueindex.save(r, "n_regionkey", f"{tmp_path}/index", "append")
    got = {x["value"]: set(x["anns"]) for x in valueindex.read(spark, f"{tmp_path}/index", "nation", "n_regionkey").collect()}
    assert got == {x["value"]: set(x["anns"]) for x in valueindex.index(r, "n_regionkey").collect()}


def test_two_encodings_decode_alike(spark):
    one = spark.createDataFrame([("a", "a1", "b", "b1"), ("a", "a2", "b", None)], "A string, A__ann string, B string, B__ann string")
    two = spark.createDataFrame([("a", "a1", "b", None), ("a", "a2", "b", None), ("a", "a2", "b", "b1")], one.schema)
    assert answer(naive.decode(one, ("A", "B"))) == answer(naive.decode(two, ("A", "B"))) == {("a", "b"): ({"a1", "a2"}, {"b1"})}


def test_sql_text_runs(spark, catalog):
    from annoprop.plans import merge
    from annoprop.translate import sqltext

    f = workloads.chain(2, 3, Scheme.DEFAULT_ALL)
    for t, df in faithful.naive_frames(catalog, {"supplier", "nation", "region"}).items():
        df.createOrReplaceTempView(t)
    rows = spark.sql(sqltext.to_sql(f))
    got = AnnotatedRelation(merge.one_pass(rows, f.outs, ordered=True), f.outs)
    assert answer(got) == answer(chooser.run(f, catalog))


def test_every_option_of_the_chooser_is_read():
    import dataclasses
    import inspect

    from annoprop.plans import chooser

    source = inspect.getsource(chooser)
    assert all(f"conf.{f.name}" in source for f in dataclasses.fields(chooser.Conf))


def test_lean_merge_agrees(spark, tiny, catalog, monkeypatch):
    from annoprop.plans import merge

    monkeypatch.setattr(fused, "LEAN_ROWS", 0)

    rows = [((1, "a"), ({"p"}, {"q", "o"})), ((1, "a"), ({"r"}, {"q"})), ((None, "a"), (set(), {"z", "y"})), ((None, "a"), ({"n"}, set())), ((2, None), ({"x", "w"}, set()))]
    df = rel(spark, "m", [("x", "int"), ("y", "string")], [[(v[0], s[0]), (v[1], s[1])] for v, s in rows]).df
    key = lambda d: sorted(map(repr, d.collect()))
    assert key(merge.lean_merge(df, ("x", "y"))) == key(merge.hash_merge(df, ("x", "y")))
    f = workloads.chain(3, 5)
    want = answer(chooser.run(f, catalog))
    measured = Catalog(spark, dict(catalog.relations), dict(catalog.not_null)).analyze("lineitem", "supplier", "nation", "region")
    assert "_n" in chooser.run(f, measured).df._jdf.queryExecution().logical().toString()
    assert answer(chooser.run(f, measured)) == want


def test_forms_follow_sizes(catalog):
    flag = workloads.fan_outs()["most"]
    assert chooser.answer(flag, catalog).form == "nested"
    assert chooser.answer(flag, catalog, max_set_size=100).form == "factored"
    assert chooser.answer(flag, catalog, max_materialized=100).form == "factored"
    long = chooser.answer(flag.with_(scheme=Scheme.DEFAULT), catalog, max_set_size=100)
    assert long.form == "long" and set(long.parts()) == {"tuples", "sets"} and long.long[0].count() == 3
    assert chooser.answer(workloads.chain(2, 3), catalog, max_set_size=100).form == "nested"


def test_keys_need_no_index(catalog):
    got = factored.run(workloads.chain(2, 5, Scheme.DEFAULT_ALL), catalog)
    assert got.own == ("s_suppkey",) and "s_suppkey" not in got.indexes
    # a key that is joined with another relation's plain attribute is looked up
    assert factored.run(workloads.nation_of_supplier("n.n_nationkey", Scheme.DEFAULT_ALL), catalog).own == ()


def test_estimates(catalog):
    from annoprop.plans import estimate

    f = workloads.chain(3, 3)
    exact = measure.bindings(f, catalog)
    assert exact / 2 < estimate.bindings(f, catalog) < exact * 2
    assert estimate.fan_out(workloads.fan_outs()["most"], catalog) > 1000 > estimate.fan_out(workloads.chain(2, 5), catalog)


def test_spans_and_emitted_rows(spark, catalog):
    f = workloads.chain(2, 3, Scheme.DEFAULT_ALL)
    one, other = measure.spans(f, catalog), measure.spans(f, catalog, optimized=False)
    assert one.emitted == faithful.wrapped(measure.members(f), catalog, ordered=False).count() and one.emitted_bytes > 0
    assert other.emitted >= one.emitted and one.total >= one.merge > 0
    assert measure.spans(workloads.chain(2, 3), catalog, plan="fused").emitted == measure.bindings(workloads.chain(2, 3), catalog)
    assert measure.shuffled_bytes(spark, lambda: measure.sink(spark.range(1000).repartition(3))) > 0


def test_only_carried_companions_are_spread(catalog):
    frames = faithful.naive_frames(catalog, faithful.carried(measure.members(workloads.chain(2, 1, Scheme.DEFAULT_ALL))))
    assert ann("s_name") in frames["supplier"].columns and ann("s_acctbal") not in frames["supplier"].columns and ann("n_name") not in frames["nation"].columns


def test_shared_folder_is_asked_for(spark, monkeypatch):
    from annoprop import shared

    assert shared.root(spark).startswith("file:")
    monkeypatch.setattr(type(spark.conf), "get", lambda *_: None)
    assert shared.root(spark) == shared.ONE_PROCESS

    class Far:
        conf = spark.conf

        class sparkContext:  # noqa: N801
            master = "spark://somewhere:7077"

    with pytest.raises(RuntimeError):
        shared.root(Far)


def test_temporary_folders_go(spark):
    from annoprop import shared

    path = shared.temporary(spark, "gone")
    spark.range(3).write.parquet(path)
    assert path in shared.standing() and spark.read.parquet(path).count() == 3
    shared.remove(path)
    assert path not in shared.standing()
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        spark.read.parquet(path)
    shared.remove(path)  # again: nothing to do
