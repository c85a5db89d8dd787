"""What the driver's JVM has freed goes back to the system."""

from pathlib import Path

import pytest

from edgeveil.functions.driver import give_back
from edgeveil.llm.common import settle


def _mb(pid: int) -> float:
    return int(Path(f"/proc/{pid}/statm").read_text().split()[1]) * 4096 / 1e6


def test_freed_native_memory_goes_back(spark):
    """Freed blocks between blocks in use stay with the process unless they are handed back."""
    if not give_back(spark):
        pytest.skip("this JVM has no such command")
    jvm = spark.sparkContext._jvm
    made = [jvm.java.util.zip.Deflater() for _ in range(600)]
    held = _mb(pid := jvm.java.lang.ProcessHandle.current().pid())
    for i, x in enumerate(made):
        if i % 20:
            x.end()
    settle(spark)
    assert _mb(pid) < held - 40
    assert not made[0].finished()
