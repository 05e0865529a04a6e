"""How many parts data is cut into, from the bytes that the planner knows of."""

from __future__ import annotations

from pyspark.sql import DataFrame

#: Bytes of input, as the planner estimates them, that one range of an order is made of.
RANGE_BYTES = 128 << 20


def ranges_for(df: DataFrame, least: int = 8, each: int = RANGE_BYTES) -> int:
    """How many ranges an order of ``df`` is cut into: by the bytes of all its inputs as the planner knows them from their files."""
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    sizes = [int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size())]
    size = sum(s for s in sizes if s < 1 << 60)  # inputs of unknown size report the greatest number there is
    return max(least, min(1 << 20, -(-size // each)))
