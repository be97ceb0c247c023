from ridsets import measure, registry
from ridsets.sources import synth


def test_reports_use_the_scaled_grid(monkeypatch):
    grids, domains = [], []
    monkeypatch.setattr(measure, "synthetic_costs", lambda spark, grid, *_, **__: grids.append(grid))
    monkeypatch.setattr(measure, "claims", lambda spark, d, *_: domains.append(d))
    for name in ("report_synthetic", "report_size_ratio", "report_skips", "report_claims"):
        registry.queries()[name](None, "")
    assert len(grids) == 3 and all(g["d"] >= 1 << 22 for grid in grids for g in grid)
    assert domains[0] >= 1 << 22


def test_ratio_is_true():
    for law in synth.LAWS:
        for p in synth.DENSITIES:
            long, short = measure.pair(law, round(p * (1 << 22)), 1 << 22, 1000)
            assert len(short) >= 2 and len(long) == 1000 * len(short)
            assert 0.95 < len(long) / (p * (1 << 22)) < 1.05
            assert long[0] >= 0 and long[-1] < 1 << 22 and (long[1:] > long[:-1]).all()


def test_config_holds_the_real_ratio(spark):
    rows = measure.synthetic_costs(spark, [{"law": "uniform", "density": 0.0466, "d": 1 << 12}], ["plain_list"], 1).collect()
    assert {r["config"].split(";")[1] for r in rows} == {"ratio=191"}


def test_groups_of_layout_costs_are_tasks_of_their_own(spark):
    from ridsets.plans import layouts

    cost = layouts.layout_costs(spark, "/root/testdata/sf0.001", ["web", "climate", "gene", "physics", "netlog", "pages"], ["plain_list"], timed=False)
    plan = cost._jdf.queryExecution().optimizedPlan().toString()
    tasks = max(int(line.rsplit(",", 1)[1].strip(" ]")) for line in plan.replace("\n", " \n").splitlines() if "RepartitionByExpression" in line and line.rsplit(",", 1)[1].strip(" ]").isdigit())
    assert tasks > int(spark.conf.get("spark.sql.shuffle.partitions"))
