"""Registered queries against DuckDB on the smallest tables."""

import pytest
from ridsets import registry

SF = "/root/testdata/sf0.001"

SLOW = {n for n in registry.queries() if n.startswith("report_")} | {"workload_space", "workload_answers"}
SAMPLE = [n for n in registry.queries() if n not in SLOW and not n.startswith(("decode_", "or_", "formula_"))]


def plain(v):
    return round(v, 6) if isinstance(v, float) else v


@pytest.mark.parametrize("name", SAMPLE)
def test_query(spark, duck, name):
    df = registry.queries()[name](spark, SF)
    columns = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in columns) for r in df.collect()), key=str)
    sql = registry.oracle_sql().get(name)
    if sql:
        found = duck.execute(sql)
        names = [d[0] for d in found.description]
        assert sorted(names) == columns
        assert got == sorted((tuple(plain(r[names.index(c)]) for c in columns) for r in found.fetchall()), key=str)


def test_layouts_on_workloads(spark, duck):
    """Answers and sizes of all layouts on some workloads, against SQL."""
    from ridsets.plans import layouts

    names = ["ssb_q34_wide", "climate", "gene", "web"]
    cost = layouts.layout_costs(spark, SF, names, timed=False).persist()
    for query, metrics in (("workload_answers", ["lists", "members", "answers", "union_answers"]), ("workload_space", ["bytes"])):
        got = {(r["workload"], r["codec"]): tuple(r[m] for m in metrics) for r in layouts.wide(cost, metrics).collect()}
        found = duck.execute(f"select workload, codec, {', '.join(metrics)} from ({registry.oracle_sql()[query]})").fetchall()
        want = {tuple(r[:2]): tuple(r[2:]) for r in found if r[0] in names}
        assert {k: v for k, v in got.items() if k in want} == want and len(want) >= 17 * len(names)
    assert {r["workload"]: r["queries"] for r in layouts.query_counts(spark, SF, names).collect()}["gene"] == 2
    timed = layouts.wide(layouts.layout_costs(spark, SF, ["gene"], ["chunk16", "vb"], 1), ["decode_ns", "query_ns", "union_ns"]).collect()
    assert len(timed) == 2 and all(r["query_ns"] > 0 for r in timed)
    cost.unpersist()


def test_import_needs_no_session():
    import subprocess
    import sys
    from pathlib import Path

    run = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()) > 150, len(e.oracle_sql()) > 150)"], cwd=Path(__file__).resolve().parent.parent, capture_output=True, text=True)
    assert run.stdout.split() == ["True", "True"], run.stderr


def test_space_claims(spark):
    from ridsets import measure

    rows = measure.claims(spark, 1 << 22, 0).collect()
    points = [c for c in measure.CLAIMS if c.metric == "space_bytes"]
    assert len(rows) == sum(len(c.laws) * len(c.densities) for c in points)
    assert all(r["holds"] for r in rows if not r["usual"]), [r for r in rows if not r["holds"]]
    # What is published for most points: the published tables have their exceptions too, and these are ours.
    missed = {(r["claim"], r["workload"]) for r in rows if not r["holds"]}
    assert missed == {
        ("lists take less space than bitmaps on runs", "markov"), ("lists take less space on skewed members", "zipf"), *(("chunk16 is the smallest bitmap", law) for law in ("uniform", "zipf", "markov")),
        ("bbc is nearly the smallest run-length bitmap", "markov"), ("byte7 takes more space than bbc", "markov"), ("varseg is smaller than wah", "uniform"), ("varseg is smaller than wah", "zipf"),
    }


def test_workload_claims_need_costs_only(spark):
    from ridsets import measure

    cost = spark.createDataFrame([("chunk16", "tpch_q12", "bytes", 30.0), ("vb", "tpch_q12", "bytes", 20.0), ("wah", "tpch_q12", "bytes", 10.0)], "codec string, workload string, metric string, value double")
    rows = {r["claim"]: r["holds"] for r in measure.workload_claims(spark, cost).collect()}
    assert rows == {"chunk16 takes more space than lists on the sparse tree": True, "lists take less space on tpch_q12": False}


def test_flagship(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() == 155
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
