"""Every query against its SQL, or at least run, on the smallest tables."""

import pytest

from recordseam import queries
from recordseam.operators import relational
from recordseam.streaming import run as streams
from tests.conftest import SMALL, same

ALL = {**queries.QUERIES, **relational.OPS, **streams.QUERIES}
SQL = {**queries.SQL, **relational.SQL, **streams.SQL}


@pytest.mark.parametrize("name", sorted(ALL))
def test_query(name, spark, duck):
    frame = ALL[name](spark, SMALL)
    if name in SQL:
        same(frame, SQL[name], duck)
    else:
        assert frame.count() > 0


def test_every_sql_has_a_query():
    assert set(SQL) <= set(ALL)


@pytest.mark.parametrize("name", ["cte_recursive", "deep_listing", "join_cross_grid", "miner_cost", "noisy_first_page", "noisy_first_page_signals"])
def test_the_query_reads_a_given_table(name, spark):
    assert ALL[name](spark, SMALL).inputFiles()
