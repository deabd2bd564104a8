"""Times of the experiment's queries: one JSON line.

Without arguments: each query of 0 to 4 joins with 1, 3 and 5 outputs, without
annotations, with default carrying, and carried from everywhere (the plans that
the chooser takes, in the form it takes), and the published plan for up to two
joins. Each runs to its last row into a sink that keeps nothing; the better of
two runs counts. Relations are measured before, as a database's tables are.

    bench.py NAME...      only these queries
    bench.py --grid       SQL, default and default-all at 30, 60 and 100 percent, and
                          the published plan with the optimized and unoptimized basis
    bench.py --spans      translation, execution and merge of the published plan
    bench.py --ablations  merges, packings with 1, 2 and 4 annotations a cell, fan-out

BENCH_SF_DIR, BENCH_CPUS and BENCH_DENSITY choose the tables, cores and density;
BENCH_RUNS the number of runs.
"""

from __future__ import annotations

import json
import os
import sys
import time
from collections.abc import Callable

from pyspark.sql import SparkSession

from annoprop import measure, workloads
from annoprop.lang.ast import Scheme
from annoprop.model import Catalog
from annoprop.plans import chooser, faithful, fused
from annoprop.schemes import default_all
from annoprop.sources.files import given_tables

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
DENSITY = int(os.environ.get("BENCH_DENSITY", "100"))
RUNS = int(os.environ.get("BENCH_RUNS", "2"))
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem")
GRID = [(j, k) for j in workloads.JOINS for k in workloads.WIDTHS]
Job = Callable[[], None]


def session() -> SparkSession:
    return (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench")
        .config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g").config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.adaptive.enabled", "true")
        .getOrCreate()
    )


def answered(q, catalog: Catalog) -> Job:
    """All parts of the answer in its form."""
    return lambda: measure.sink_all(chooser.answer(q, catalog).parts().values())


def published(f, catalog: Catalog, optimized: bool = True) -> Job:
    return lambda: measure.sink(faithful.run(measure.members(f, optimized), catalog))


def headline(catalog: Catalog) -> dict[str, Job]:
    jobs: dict[str, Job] = {}
    for j, k in GRID:
        jobs[f"sql_j{j}_k{k}"] = lambda j=j, k=k: measure.sink(fused.plain(workloads.chain(j, k, Scheme.NONE), catalog))
        jobs[f"default_j{j}_k{k}"] = answered(workloads.chain(j, k), catalog)
        jobs[f"defaultall_j{j}_k{k}"] = answered(workloads.chain(j, k, Scheme.DEFAULT_ALL), catalog)
    jobs["defaultall_three_way"] = answered(workloads.three_way(), catalog)
    for k in workloads.WIDTHS:
        jobs[f"published_all_j2_k{k}"] = published(workloads.chain(2, k, Scheme.DEFAULT_ALL), catalog)
        jobs[f"published_unoptimized_j2_k{k}"] = published(workloads.chain(2, k, Scheme.DEFAULT_ALL), catalog, False)
    return jobs


def grid(spark: SparkSession) -> dict[str, Job]:
    jobs: dict[str, Job] = {}
    for p in workloads.DENSITIES:
        catalog = given_tables(spark, SF_DIR, p, tables=TABLES).analyze()
        for j, k in GRID:
            default, everywhere = workloads.chain(j, k), workloads.chain(j, k, Scheme.DEFAULT_ALL)
            if p == 30:
                jobs[f"sql_j{j}_k{k}"] = lambda f=workloads.chain(j, k, Scheme.NONE), c=catalog: measure.sink(fused.plain(f, c))
            jobs[f"default_j{j}_k{k}_d{p}"] = answered(default, catalog)
            jobs[f"defaultall_j{j}_k{k}_d{p}"] = answered(everywhere, catalog)
            jobs[f"published_default_j{j}_k{k}_d{p}"] = published(default, catalog)
            if faithful.estimate(everywhere, catalog) <= faithful.MAX_ROWS:
                jobs[f"published_all_j{j}_k{k}_d{p}"] = published(everywhere, catalog)
                if p == 100:
                    jobs[f"published_unoptimized_j{j}_k{k}_d{p}"] = published(everywhere, catalog, False)
    return jobs


def timed(jobs: dict[str, Job], only: list[str]) -> dict[str, float]:
    seconds = {}
    for name, job in jobs.items():
        if only and name not in only:
            continue
        runs = []
        for _ in range(RUNS):
            begun = time.perf_counter()
            job()
            runs.append(time.perf_counter() - begun)
        seconds[name] = round(min(runs), 4)
        print(name, seconds[name], file=sys.stderr, flush=True)
    return seconds


def ratios(seconds: dict[str, float], default: str, everywhere: str) -> dict[str, dict[str, float]]:
    """Slowdowns for each query whose three times are there; ``{q}`` stands for it."""
    found = {}
    for j, k in GRID:
        q = f"j{j}_k{k}"
        names = (f"sql_{q}", default.format(q=q), everywhere.format(q=q))
        if all(n in seconds for n in names):
            found[q] = {n: round(v, 2) for n, v in measure.ratios(dict(zip(("sql", "default", "default_all"), map(seconds.__getitem__, names)))).items()}
    return found


def means(found: dict[str, dict[str, float]]) -> dict[str, float]:
    return {n: round(measure.mean(r[n] for r in found.values()), 2) for n in next(iter(found.values()), {})}


def spans(spark: SparkSession) -> dict[str, object]:
    catalog = given_tables(spark, SF_DIR, DENSITY, tables=TABLES).analyze()
    out: dict[str, object] = {}
    for j, k in GRID:
        for name, f in (("default", workloads.chain(j, k)), ("all", workloads.chain(j, k, Scheme.DEFAULT_ALL))):
            if name == "all" and faithful.estimate(f, catalog) > faithful.MAX_ROWS:
                continue
            measure.spans(f, catalog)
            s = measure.spans(f, catalog)
            out[f"{name}_j{j}_k{k}"] = {"translate": round(s.translate, 3), "execute": round(s.execute, 3), "merge": round(s.merge, 3), "emitted": s.emitted, "emitted_mb": round(s.emitted_bytes / 1e6, 2)}
    return out


def ablations(spark: SparkSession) -> dict[str, object]:
    catalog = given_tables(spark, SF_DIR, DENSITY, tables=TABLES).analyze()
    out: dict[str, object] = {}
    j3, j2 = workloads.chain(3, 5), workloads.chain(2, 5)
    for merging in ("one_pass", "hash"):
        s = min((measure.spans(j3, catalog, merging=merging) for _ in range(RUNS)), key=lambda s: s.merge)
        out[f"merge_{merging}_j3_k5"] = {"execute": round(s.execute, 3), "merge": round(s.merge, 3), "emitted": s.emitted}
    s = min((measure.spans(j3, catalog, plan="fused") for _ in range(RUNS)), key=lambda s: s.merge)
    out["merge_nested_j3_k5"] = {"execute": round(s.execute, 3), "merge": round(s.merge, 3), "emitted": s.emitted}
    for m in (1, 2, 4):
        several = given_tables(spark, SF_DIR, DENSITY, m, TABLES)
        for packing in ("zip", "sparse", "cross"):
            # the product of five cells' sets is beside the point from four annotations a cell on
            if packing == "cross" and m == 4:
                continue
            s = min((measure.spans(j2, several, packing=packing) for _ in range(RUNS)), key=lambda s: s.total)
            out[f"packing_{packing}_{m}_j2_k5"] = {"seconds": round(s.total, 3), "emitted": s.emitted}
        out[f"packing_nested_{m}_j2_k5"] = {"seconds": timed({"x": lambda c=several: measure.sink(fused.run(j2, c))}, [])["x"]}
    for name, f in workloads.fan_outs().items():
        rows = faithful.estimate(f, catalog)
        item = {"expected_rows": round(rows), "factored": timed({"x": answered(f, catalog)}, [])["x"]}
        if rows <= 20_000_000:
            item["published"] = timed({"x": published(f, catalog)}, [])["x"]
        out[f"fan_out_{name}"] = item
    for name, f in (("j2_k5", workloads.chain(2, 5, Scheme.DEFAULT_ALL)),):
        for optimized in (True, False):
            parts = measure.members(f, optimized)
            out[f"basis_{'optimized' if optimized else 'unoptimized'}_{name}"] = {"spj": measure.spj_count(f, optimized), "queries": len(parts), "shuffle_mb": round(measure.shuffled_bytes(spark, published(f, catalog, optimized)) / 1e6, 2)}
        out[f"basis_factored_{name}"] = {"shuffle_mb": round(measure.shuffled_bytes(spark, answered(f, catalog)) / 1e6, 2), "queries": len(default_all.triples(f)) + 1}
    return out


def main() -> None:
    spark = session()
    spark.sparkContext.setLogLevel("ERROR")
    options, only = [x for x in sys.argv[1:] if x.startswith("--")], [x for x in sys.argv[1:] if not x.startswith("--")]
    sf = {"sf": SF_DIR.rsplit("sf", 1)[-1], "density": DENSITY}
    if "--spans" in options:
        print(json.dumps({"metric": "spans", "queries": spans(spark)} | sf))
        return
    if "--ablations" in options:
        print(json.dumps({"metric": "ablations", "queries": ablations(spark)} | sf))
        return
    catalog = given_tables(spark, SF_DIR, DENSITY, tables=TABLES).analyze()
    measure.sink(catalog["lineitem"].values())
    if "--grid" in options:
        seconds = timed(grid(spark), only)
        found = {p: ratios(seconds, f"default_{{q}}_d{p}", f"defaultall_{{q}}_d{p}") for p in workloads.DENSITIES}
        held = {p: ratios(seconds, f"published_default_{{q}}_d{p}", f"published_all_{{q}}_d{p}") for p in workloads.DENSITIES}
        print(json.dumps({"metric": "grid", "queries": seconds, "ratios": found, "published_ratios": held, "mean_ratios": {p: means(r) for p, r in found.items()}, "published_mean_ratios": {p: means(r) for p, r in held.items()}} | sf))
        return
    seconds = timed(headline(catalog), only)
    found = ratios(seconds, "default_{q}", "defaultall_{q}")
    forms = {f"defaultall_j{j}_k{k}": chooser.answer(workloads.chain(j, k, Scheme.DEFAULT_ALL), catalog).form for j, k in GRID}
    print(json.dumps({"metric": "experiment_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "ratios": found, "mean_ratios": means(found), "factored_answers": [n for n, form in forms.items() if form == "factored"]} | sf))


if __name__ == "__main__":
    main()
