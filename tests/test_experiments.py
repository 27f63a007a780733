"""What the experiments ask of their methods."""

from types import SimpleNamespace

import pytest

from rulediv.functions.metrics import t_test
from rulediv.workloads import experiments


def test_significance_is_of_100_samples_and_rules_of_two_predicates(spark, sf_dir, monkeypatch):
    asked, sizes = [], []

    def run_method(spark, sf_dir, method, space, k, sigma, eta, lam, max_len):
        asked.append((method, k, max_len))
        return [space.frame.count()], 0, 0.0

    def counted_space(spark, sf_dir, frame):
        space = SimpleNamespace(frame=frame, rows=lambda: 1, cells=frame)
        space.again = lambda: space
        return space, 0.0

    def prf(frame, lists, own):
        sizes.append(lists["full"][0])
        return {m: {"f1": lists[m][0] + (m == "full")} for m in lists}

    for name, stub in (("run_method", run_method), ("counted_space", counted_space), ("_prf", prf), ("relevance_model", lambda *a: None), ("subjective", lambda *a: None)):
        monkeypatch.setattr(experiments, name, stub)
    row = experiments.QUERIES["q_exp_significance"](spark, sf_dir).first()
    assert sorted(asked) == sorted([("full", 10, 2), ("relevance only", 10, 2)] * 100)
    # The samples differ, have about a fifth of the 165 tuples, and all count.
    assert len(set(sizes)) > 5 and 25 < sum(sizes) / 100 < 41
    t, p = t_test([x + 1 for x in sizes], sizes)
    assert row["samples"] == 100 and (row["t"], row["p"]) == (pytest.approx(t), pytest.approx(p))
