import re

import pytest
from conftest import same

from mfilter import catalogue

SHORT = [n for n in catalogue.ORACLES if not re.match(r"sweep_(gamma|k_|skew|occ)|table2|counter_bits_(user|supp|odate|cust)|ms_one_sided_(order|user|odate)", n)]


@pytest.mark.parametrize("name", SHORT)
def test_query_equals_its_sql(spark, sf, duck, name):
    same(catalogue.QUERIES[name](spark, sf), duck, catalogue.ORACLES[name])


@pytest.mark.parametrize("name", ["sweep_delete", "sweep_window"])
def test_shapes_of_ordered_experiments(spark, sf, name):
    rows = {(r["cfg"], r["method"]): r for r in catalogue.QUERIES[name](spark, sf).collect()}
    cfgs = {c for c, _ in rows}
    assert all(not rows[c, "ms"]["false_negative_share"] for c in cfgs)
    bad = [rows[c, "mi"]["additive_error"] > rows[c, "ms"]["additive_error"] for c in cfgs]
    assert sum(bad) >= len(bad) / 2


def test_builds_neither_cross_join_nor_collect_all_rows_in_one_task(spark, sf):
    from mfilter.operators import apps
    from mfilter.plans import methods

    r, s, p = methods._join_sides(spark, sf)
    plan = apps.join_counts(r, s, "o_orderkey", "l_orderkey", p, 8)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
    build = methods.filters.build(s, p, "l_orderkey")._jdf.queryExecution().executedPlan().toString()
    assert build.count("Exchange hashpartitioning") == 2 and "SinglePartition" not in build and "ReadSchema: struct<l_orderkey:bigint>" in build


def test_entry(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() > 0
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
