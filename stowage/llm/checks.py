"""Checks that the training-data operators share."""

from __future__ import annotations

from pyspark.sql import DataFrame


def refuse(df: DataFrame, *reserved: str) -> None:
    """Raises, by name, when ``df`` has a column that an operator would write or use within (names compare without case, as in Spark)."""
    taken = {c.lower() for c in df.columns}
    clash = [c for c in reserved if c.lower() in taken]
    if clash:
        raise ValueError(f"the input has columns that the operator adds: {', '.join(clash)}; rename them first")
