import numpy as np
import pytest
from pyspark.sql import functions as F

from roamzone.functions.sweep import least_of_rivals
from roamzone.operators import skyline
from roamzone.sources import tables


@pytest.mark.parametrize("d", [1, 2, 3, 4])
def test_least_of_rivals_equals_all_pairs(d):
    rng = np.random.default_rng(d)
    for n in (0, 1, 2, 7, 40, 61):
        a, v = rng.integers(0, 4, (n, d)).astype(float), rng.integers(0, 9, n).astype(float)
        twin, strict = least_of_rivals(a, v)
        for i in range(n):
            weak, same = (a <= a[i]).all(axis=1), (a == a[i]).all(axis=1)
            assert twin[i] == v[same].min() and strict[i] == v[weak & ~same].min(initial=np.inf)


@pytest.mark.parametrize("method", [skyline.by_rivals, skyline.by_nearest_rival])
def test_rival_methods_make_no_pair_rows(spark, method):
    """Twins, equal places and many objects, by the anti join and without any join in the plan."""
    key = F.col("id")
    objs = spark.range(1500).select(key.alias("oid"), (key * 37 % 40 * 100.0).alias("x"), (key * 53 % 40 * 100.0).alias("y"), F.array((key * 7 % 9).cast("double"), (key * 11 % 13).cast("double")).alias("a"), F.lit("").alias("category"))
    found = method(objs, tables.fixed_queries(spark))
    assert "Join" not in found._jdf.queryExecution().executedPlan().toString()
    want = skyline.definitional(objs, tables.fixed_queries(spark))
    assert sorted(map(tuple, found.collect())) == sorted(map(tuple, want.collect()))
