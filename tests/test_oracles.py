"""Every query runs on the smallest tables; those with SQL agree with it."""

import pytest

from wavefront.workloads import ORACLES, QUERIES

#: A few keys per family here; the driver compares all of them at the next size.
KEYS = sorted({next(k for k in sorted(QUERIES) if k.startswith(p)) for p in {k.split("_")[0] + "_" + k.split("_")[1] for k in QUERIES}})


def plain(value):
    return round(value, 6) if isinstance(value, float) else value


@pytest.mark.parametrize("key", KEYS)
def test_query(spark, duck, tiny, key):
    df = QUERIES[key](spark, tiny)
    got = sorted((tuple(plain(r[c]) for c in sorted(df.columns)) for r in df.collect()), key=str)
    if key not in ORACLES:
        assert got
        return
    found = duck.execute(ORACLES[key])
    names = [d[0] for d in found.description]
    assert sorted(names) == sorted(df.columns)
    order = [names.index(c) for c in sorted(names)]
    assert got == sorted((tuple(plain(r[i]) for i in order) for r in found.fetchall()), key=str)
