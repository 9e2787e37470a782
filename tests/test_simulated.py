"""The simulator on trees of very many rows."""

from treegrow.plans import catalogue, growth
from treegrow.sources import workloads


def test_counts_of_very_many_rows(spark, sf, monkeypatch):
    s = workloads.train_schema()
    row = {"attr": None, "kind": None, "threshold": None, "subset": None, "score": None}
    split = {"attr": 0, "kind": 0, "threshold": 1.0, "subset": None, "score": 0.1}
    n = 10**9
    rows = {"T": {"path": "T", "depth": 0, "counts": [n, n], **split}, "TL": {"path": "TL", "depth": 1, "counts": [n, 0], **row}, "TR": {"path": "TR", "depth": 1, "counts": [0, n], **row}}
    monkeypatch.setattr(catalogue, "model", lambda *a: growth.TreeModel(s, rows))
    for scheme in ("per_test_exchange", "level_barrier"):
        got = catalogue.REGISTRY[f"sim_{scheme}"][0](spark, sf).collect()
        assert len(got) == 8
        assert scheme != "per_test_exchange" or max(max(r["barriers"], r["locks"], r["waits"], r["queue_checks"]) for r in got) > 2**31
