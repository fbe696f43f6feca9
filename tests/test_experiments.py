"""Settings of the registered experiments against the blueprint."""

import inspect

import pytest

from fuzzygram.plans import experiments as x

SF = "/root/testdata/sf0.01"


def default(f, name):
    return tuple(inspect.signature(f).parameters[name].default)


def test_sweeps_vary_and_cover_the_blueprint():
    assert default(x.time_vs_size, "shares") == (20, 40, 60, 80, 100) and default(x.time_vs_size, "ks") == default(x.compare_builders_k, "ks") == (1, 2, 3)
    for f in (x.q_min_vs_sample, x.q_min_vs_workload):
        assert default(f, "candidates") == tuple(range(2, 9)) and inspect.signature(f).parameters["collection"].default == "sentences"
    for f in (x.compare_builders_size, x.compare_builders_k):
        assert inspect.signature(f).parameters["collection"].default == "sentences"
    for f in ("accuracy_vs_workload", "quality_vs_sample", "quality_vs_workload", "build_vs_sample", "build_vs_workload", "compare_orders", "fixed_q_sweep", "compare_merges"):
        assert {f"x_{f}", f"x_{f}_sentences", f"x_{f}_titles_synth"} <= set(x.EXPERIMENTS)


def test_workload_and_samples_grow_with_the_tables(spark):
    lab = x.Lab(spark, SF)
    assert lab.w2.count() == 200
    assert min(lab.ratios([0.01, 0.04])) * lab.n >= 499 and lab.ratios([0.3]) == [0.3]


def test_workloads_of_a_lab_are_disjoint_and_nested(spark):
    lab = x.Lab(spark, SF.replace("0.01", "0.001"))
    ids = lambda df: {r.qid for r in df.collect()}
    assert not ids(lab.w2) & ids(lab.pool) and ids(lab.w1) < ids(lab.pool)


@pytest.mark.parametrize("name", ["toy_examples", "bound_tightness", "time_vs_enlarged", "brute_trace", "fixed_q_sweep", "compare_merges", "compare_orders", "stress_duplicates", "accuracy_vs_sample"])
def test_experiments_run(spark, name):
    rows = x.EXPERIMENTS[f"x_{name}"](spark, SF.replace("0.01", "0.001"))
    assert rows.count() > 3


def test_summaries(spark):
    rows = x.bound_tightness(spark, SF.replace("0.01", "0.001"), ks=(1, 2))
    assert x.summarise(rows).where("method is null and k is null").count() == 1
    from fuzzygram.operators import metrics

    whole = metrics.latency_summary(rows).where("experiment is null and method is null and k is null").first()
    assert whole.n == 4 and whole.p50 is not None


def test_bounds_behave_as_published(spark):
    """The tighter bound never has a lower threshold, and thresholds fall with k."""
    rows = {(r.k, r.method): r.value for r in x.bound_tightness(spark, SF.replace("0.01", "0.001"), ks=(1, 2, 3)).collect()}
    assert all(rows[k, "dp"] >= rows[k, "topk"] for k in (1, 2, 3)) and rows[1, "dp"] > rows[2, "dp"] > rows[3, "dp"]


@pytest.mark.parametrize("name", ["accuracy_vs_workload", "build_vs_workload", "build_vs_sample"])
def test_traces_stay_tables(spark, monkeypatch, name):
    """A row for each tried gram would fill the driver: experiments count and compare decisions without receiving them."""
    from fuzzygram.operators.builder import BuildResult

    monkeypatch.setattr(BuildResult, "trace", property(lambda self: pytest.fail("the trace came to the driver")))
    rows = x.EXPERIMENTS[f"x_{name}"](spark, SF.replace("0.01", "0.001")).collect()
    assert len(rows) in (8, 12) and all(r.value > 0 for r in rows if r.metric == "evaluated")


def test_tables_agree_as_frames_do(spark):
    import pandas as pd

    from fuzzygram.operators import metrics

    a = pd.DataFrame({"g": ["abc", "abd", "x", "y", "z"], "accepted": [True, False, True, True, True]})
    b = pd.DataFrame({"g": ["abc", "abd", "x", "w"], "accepted": [True, True, False, True]})
    tables = [spark.createDataFrame(t, "g string, accepted boolean") for t in (a, b)]
    assert metrics.decision_agreement(*tables) == metrics.decision_accuracy(a, b)
    assert metrics.decision_agreement(tables[0].where("false"), tables[1]) == metrics.decision_accuracy(a[:0], b) == 100.0
