"""Fixed schemas, checked on entry."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql.types import LongType

PAIRS = ("a", "b")
EDGES = ("src", "dst")
TREE = ("vertex", "level", "parent")
MAX_ID_BITS = 40


def checked_pairs(df: DataFrame) -> DataFrame:
    """The first two columns as BIGINT a, b; loud about anything that is no integer."""
    if len(df.columns) < 2:
        raise ValueError("a pair needs two columns")
    out = []
    for name, column in zip(PAIRS, df.columns[:2]):
        kind = df.schema[column].dataType
        if kind.typeName() not in ("long", "integer", "short", "byte"):
            raise TypeError(f"{column} is {kind.simpleString()}; vertex ids are integers (see the dictionary operator)")
        out.append(df[column].cast(LongType()).alias(name))
    return df.select(*out)
