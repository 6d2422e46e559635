"""Every query that SQL can express, against DuckDB on the small tables."""

import pytest

from strtrend import experiments, workloads

D = "/root/testdata/sf0.001"


def key(v):
    return "~" if v is None else f"{v:.9g}" if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", sorted(experiments.workloads.ORACLE))
def test_query(spark, duck, name):
    df = workloads.QUERIES[name](spark, D)
    got = duck.execute(workloads.ORACLE[name])
    at = {c[0]: i for i, c in enumerate(got.description)}
    assert sorted(at) == sorted(df.columns)
    cols = sorted(at)
    want = sorted("|".join(key(r[at[c]]) for c in cols) for r in got.fetchall())
    assert sorted("|".join(key(r[c]) for c in cols) for r in df.collect()) == want
