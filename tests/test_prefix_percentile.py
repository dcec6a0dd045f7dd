import math
import random

import pytest

from chronopane.operators import clock

HOUR = 3_600_000_000


@pytest.mark.parametrize("q", [0.1, 0.5, 0.9, 1.0])
def test_prefix_quantile_as_sorted(spark, q):
    rng = random.Random(7)
    rows = [(t := rng.randrange(40 * HOUR), t + rng.randrange(1 + rng.choice([HOUR // 9, 30 * HOUR]))) for _ in range(600)]
    ends = [k * HOUR // 3 for k in range(1, 125, 4)]
    got = clock.Percentile(q, "prefix").pass_times(spark.createDataFrame(rows, "event_time long, arrival_time long"), spark.createDataFrame([(x,) for x in ends], "win_end long"))
    want = {}
    for x in ends:
        a = sorted(y for t, y in rows if t < x)
        want[x] = a[max(1, math.ceil(q * len(a) - 1e-9)) - 1] if a else None
    assert {r["win_end"]: r["pass_time"] for r in got.collect()} == want
