"""Every query against its DuckDB oracle on the smallest tables; those without one must run and give rows."""

import pytest

from tests.conftest import duck, rows_of
from versiondelta import registry

Q, S = registry.queries(), registry.oracle_sql()
#: Unions of many whole runs: several times the time of any other; left to the driver, which compares them at sf0.01.
HEAVY = {"w06_xref_gain", "w04_submeasures", "w20_mark_audit", "w07_sweep", "w08_replicas", "w06_document_gain"}


@pytest.mark.parametrize("key", [k for k in Q if k not in HEAVY])
def test_query(spark, sf, key):
    got = rows_of(Q[key](spark, sf))
    if key in S:
        assert got == rows_of(duck(sf).sql(S[key]))
    else:
        assert got[1]


def test_every_oracle_has_a_query():
    assert set(S) <= set(Q)
