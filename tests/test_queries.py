"""Every query of the methods against its SQL twin, or that it runs, on the smallest tables."""

import pytest
from compare import connect, rows_of, sql_rows

from logsift import registry

registry.load()
#: Run, with what they must show, in test_experiments.py.
EXPERIMENTS = {"whole_chain", "ablation", "predictor", "predictor_mixture", "states_sweep", "background_sweep", "cluster_methods", "hsmm_train_each", "hsmm_train_groups", "st_state"}


@pytest.fixture(scope="module")
def duck(small):
    return connect(small)


@pytest.mark.parametrize("name", sorted(set(registry.QUERIES) - EXPERIMENTS))
def test_query(spark, duck, small, name):
    got = rows_of(registry.QUERIES[name](spark, small))
    if name in registry.ORACLES:
        assert got == sql_rows(duck, registry.ORACLES[name])
    else:
        assert len(got[0]) == len(set(got[0]))
