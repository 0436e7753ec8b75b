import random

import pytest

from tessera.functions.tables import register_product


def views(spark, rows, inner, cols, top):
    rng = random.Random(3)
    a = [(i, k, rng.randrange(-top, top + 1)) for i in range(rows) for k in range(inner)]
    b = [(k, j, rng.randrange(-top, top + 1)) for k in range(inner) for j in range(cols)]
    for name, data in (("sql_left", a), ("sql_right", b)):
        spark.createDataFrame(data, "row bigint, col bigint, val bigint").createOrReplaceTempView(name)
    at = {(k, j): v for k, j, v in b}
    want = {(i, j): sum(v * at[k, j] for x, k, v in a if x == i) for i in range(rows) for j in range(cols)}
    return {p: v for p, v in want.items() if v}


def test_the_product_in_sql_holds_large_entries(spark):
    for top in (10**5, 3 * 10**8):
        want = views(spark, 5, 6, 4, top)
        assert max(map(abs, want.values())) > 1 << 31
        register_product(spark, "large_product", "sql_left", "sql_right", (5, 6, 4), "dual_fold", (2, 2, 3), 14, (0, 4))
        assert {(r.row, r.col): r.val for r in spark.sql("SELECT * FROM large_product()").collect()} == want


def test_the_product_in_sql_refuses_what_it_cant_hold(spark):
    views(spark, 2, 6, 2, 10**9)
    register_product(spark, "too_large_product", "sql_left", "sql_right", (2, 6, 2), "dual_fold", (2, 1, 2), 5)
    with pytest.raises(Exception, match="too large"):
        spark.sql("SELECT * FROM too_large_product()").collect()
