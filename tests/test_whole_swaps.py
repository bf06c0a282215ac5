"""All witnesses, without a limit."""

from lexdep.model import OrderDep
from lexdep.operators import verdicts


def test_all_swaps_are_told(spark):
    rows = spark.createDataFrame([(i, -i) for i in range(150)], "a int, b int")
    assert verdicts.violations(rows, OrderDep.of("a->b"), "a", "swap", None).count() == 149
