"""Workers return what they have freed."""

import re
import sys
from pathlib import Path

import pytest

from chronopane.llm.common import give_back


def own_mb() -> float:
    return sum(map(int, re.findall(r"\nPss_Anon:\s+(\d+)", Path("/proc/self/smaps_rollup").read_text()))) / 1024


@pytest.mark.skipif(sys.platform != "linux", reason="reads /proc")
def test_freed_memory_goes_back():
    held = [bytes(2000) for _ in range(50_000)]
    pins = held[::500]  # among them, so that the heap can't shrink from its end
    most = own_mb()
    del held
    give_back()
    assert own_mb() < most - 60 and len(pins) == 100
