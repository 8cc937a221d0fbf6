"""Every query with an oracle gives the oracle's rows."""

import pytest
from conftest import rows

from tagkin import catalog

#: Slow folds in the oracle or the query; the driver compares these.
SLOW = {"pair_d_fold", "pair_d_general", "bound_check", "bound_tightness", "nearest_center"}


@pytest.mark.parametrize("name", sorted(set(catalog.oracle_sql()) - SLOW))
def test_oracle(spark, sf, duck, name):
    mine = catalog.queries()[name](spark, sf).toPandas()
    other = duck.sql(catalog.oracle_sql()[name]).df()
    assert sorted(mine.columns) == sorted(other.columns)
    assert len(mine) == len(other)
    numeric = {c for c in mine.columns if mine[c].dtype.kind in "if"}
    for c in numeric:
        mine[c], other[c] = mine[c].astype(float), other[c].astype(float)
    assert rows(mine) == rows(other)
