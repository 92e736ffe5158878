"""A sweep whose samples have no answer still returns its row."""

from tollpath.plans import workload


def test_measures_without_samples_are_null(spark, sf_small, monkeypatch):
    row = {"form": "sequential", "seconds": 1.0, "exact_seconds": 1.0, "candidates": 0, "groups": 0, "pieces": 0, "ratio_mean": None, "ratio_min": None, "ratio_max": None, "covered": 0, "samples": 0, "capped": 0, "uncovered": 1.0}
    monkeypatch.setattr(workload, "pick_queries", lambda *a, **k: None)
    monkeypatch.setattr(workload, "run_forms", lambda *a, **k: [row])
    got = workload.sweep(spark, sf_small, "d_s", [2], side=4).first()
    assert got["ratio_mean"] is None and got["value"] == 2.0
