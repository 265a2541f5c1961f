import pytest
from compare import differences, duck

import __spark_entry__ as entry
from blockbudget.oracle.texts import ORACLES
from blockbudget.plans import surround
from blockbudget.plans.queries import QUERIES

TEXTS = ORACLES | surround.ORACLES
ALL = QUERIES | surround.QUERIES


@pytest.fixture(scope="module")
def con(small):
    return duck(small)


@pytest.mark.parametrize("name", sorted(TEXTS))
def test_twin(spark, con, small, name):
    assert not differences(spark, con, name, ALL[name], TEXTS[name], small)


@pytest.mark.parametrize("name", sorted(set(ALL) - set(TEXTS)))
def test_runs(spark, small, name):
    assert ALL[name](spark, small).count() > 0


def test_entry(spark):
    assert entry.entry(spark).count() == 500
    assert set(entry.oracle_sql()) <= set(entry.queries())
