import bisect
import random

import numpy as np

from lexdep.model import OrderDep
from lexdep.operators import inversions, verdicts


def test_pairs_are_counted_beyond_the_former_bound(spark, monkeypatch):
    rnd = random.Random(5)
    for size, ranges, xs, ys in ((7_000, 1_500, 25, 4_000), (900, 40, 6, 5), (900, 40, 400, 400), (300, 20_000, 1, 50), (0, 5, 1, 1)):
        monkeypatch.setattr(inversions, "RANGE_POINTS", ranges)
        rows = [(rnd.randrange(xs), rnd.randrange(ys) / 4) for _ in range(size)]
        found = verdicts.pairs_in_violation(spark.createDataFrame([*rows, (None, 1.0)], "x int, y double"), OrderDep(("x",), ("y",))).first()
        splits = sum(a[0] == b[0] and a[1] < b[1] for a in rows for b in rows) if size < 1_000 else None
        swaps, seen = 0, []
        for x in sorted({x for x, _ in rows}):
            own = [y for u, y in rows if u == x]
            swaps += sum(len(seen) - bisect.bisect_right(seen, y) for y in own)
            seen = sorted(seen + own)
        assert found["n_swap"] == swaps and (splits is None or found["n_split"] == splits)


def test_weights_beyond_a_long_do_not_overflow():
    n = np.array([1 << 40, 1 << 40], np.int64)
    assert inversions.weighted_inversions(np.array([1, 0]), n) == 1 << 80 and inversions.weighted_inversions(np.array([0, 1]), n) == 0
