"""Maintenance beyond the limit of candidates."""

import pytest

from lexdep.operators import maintain
from lexdep.operators.small import SmallTable
from tests.test_dependencies import enumerate_minimal, frame, random_rows


@pytest.mark.parametrize("seed", [687, 1033])
def test_maintenance_beyond_the_candidate_limit(spark, seed):
    rows = random_rows(seed, 4, 7)
    base, delta = rows[:5], rows[5:]
    sess = maintain.Session(frame(spark, base, "abcd"), tuple("abcd"), enumerate_minimal(SmallTable(base, "abcd")))
    changes = maintain.maintain_ods(sess, frame(spark, delta, "abcd"), max_candidates=0)
    after = (sess.sigma - {c.od for c in changes if c.sign == "-"}) | {c.od for c in changes if c.sign == "+"}
    assert after == enumerate_minimal(SmallTable(rows, "abcd"))
