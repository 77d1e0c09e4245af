"""Lists in one task, and the degrees that they are made from."""

import numpy as np
import pytest

from graphletlab.operators.compact import Places
from graphletlab.plans import workloads as wl


@pytest.mark.parametrize("ids", [[], [5], range(0, 9000, 3), [*range(300), *range(10**7, 10**7 + 5000)], [-(1 << 63), 0, (1 << 63) - 1], range(0, 10**9, 999_983)])
def test_places_are_those_of_a_search(ids):
    ids = np.array(ids, np.int64)
    asked = np.random.default_rng(1).permutation(np.concatenate([ids, ids]))
    assert Places(ids).of(asked).tolist() == np.searchsorted(ids, asked).tolist()
    assert (Places(ids).page is not None) == (ids.tolist() in ([5], [*range(0, 9000, 3)], [*range(300), *range(10**7, 10**7 + 5000)]))


def test_degrees_are_worked_out_once_for_a_measure(spark, sf_dir, monkeypatch):
    """What sizes the cases and fills the lists is read from one table."""
    seen = []
    monkeypatch.setattr(wl, "run_cases", lambda g, cases: seen.append((g.vertices, g.with_degrees().vertices)) or spark.createDataFrame([], "case int"))
    wl.measured(spark, sf_dir, "w5", "part_supp", wl.budgeted_by_eps)
    first, again = seen[0]
    assert first is again and all("/vertices-" in f for f in first.inputFiles()) and first.inputFiles()
