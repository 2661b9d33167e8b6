from dirtyspj import workloads
from dirtyspj.plans.metrics import Prices, counted_cost, time_breakdown
from dirtyspj.plans.strategies import run


def test_counted_cost_and_breakdown(spark, sf_dir):
    q = workloads.synth_query(spark, sf_dir, 1000, size=100)
    lazy, first = (run(q, s, count_tests=True, measure=True) for s in ("lazy", "clean_first"))
    assert lazy.resolves == first.resolves == {"R": 10 * 4950, "S": 10 * 4950}
    dear, cheap = Prices(resolve=1.0, bb=0, bo=0, oo=0), Prices(resolve=0, bb=1.0, bo=1.0, oo=0)
    assert counted_cost(lazy, dear) == counted_cost(first, dear) == 99_000
    assert counted_cost(first, cheap) == 0 < counted_cost(lazy, cheap, "physical") <= counted_cost(lazy, cheap)
    for strategy in ("lazy", "clean_first"):
        parts = time_breakdown(q, strategy)
        assert parts["total"] > 0 and abs(parts["total"] - sum(v for k, v in parts.items() if k != "total")) < 1e-6
        assert (parts["block-block"] > 0) == (strategy == "lazy") and parts["object-object"] > 0


def test_adaptive_goes_with_the_cheaper_strategy(spark, sf_dir):
    got = {(r["factor"], r["strategy"]): r for r in workloads.queries()["factor_report"](spark, sf_dir).collect()}
    assert got["block test cost", "clean_first"]["direction"] == "flat" and got["block test cost", "lazy"]["direction"] == "up"
    assert got["block pass fraction", "clean_first"]["direction"] == "flat" and got["block pass fraction", "lazy"]["direction"] == "up"
    base = {s: got["resolve cost", s]["before"] for s in ("clean_first", "lazy", "adaptive")}
    assert base["adaptive"] <= base["lazy"] * 1.05 < base["clean_first"]
    dear = {s: got["dear block tests", s]["after"] for s in ("clean_first", "lazy", "adaptive")}
    assert dear["adaptive"] <= dear["clean_first"] * 1.05 < dear["lazy"]
