"""Every registered query of the core against its DuckDB twin at the smallest scale."""

import pandas as pd
import pytest

from evalpipe.plans.catalogue import ORACLES, QUERIES

SF = "/root/testdata/sf0.001"


def cells(frame):
    def one(v):
        if pd.isna(v):
            return "null"
        if isinstance(v, bool):
            return str(v)
        return repr(round(float(v), 6) + 0.0) if isinstance(v, (int, float)) else str(v)

    return sorted(tuple(map(one, r)) for r in frame[sorted(frame.columns)].astype(object).itertuples(index=False))


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query(spark, duck, name):
    got = QUERIES[name](spark, SF).toPandas()
    if name in ORACLES:
        want = duck.sql(ORACLES[name]).df()
        assert sorted(got.columns) == sorted(want.columns)
        assert cells(got) == cells(want)
    else:
        assert list(got.columns)
