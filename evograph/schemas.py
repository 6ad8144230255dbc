"""Schemas of the relations; the workflow checks what it is given and what its models make."""

from __future__ import annotations

from pyspark.sql import DataFrame

TOPIC = {"topic_id": "bigint", "period": "int"}
TOPIC_TERM = {"topic_id": "bigint", "term": "string", "weight": "double"}
SIM = {"t1": "bigint", "t2": "bigint", "sim": "double"}
GRAPH = SIM
CLOSURE = {"t1": "bigint", "t2": "bigint", "d": "int"}
EDGES = {"pivot": "bigint", "x": "bigint", "y": "bigint", "rs": "double", "ps": "double", "d": "int"}

#: A topic's id holds its period above this many bits, so that the period of any id is a shift.
PERIOD_BITS = 32


def require(df: DataFrame, schema: dict[str, str], what: str) -> DataFrame:
    """The table itself, if it has the schema's columns in their types."""
    found = dict(df.dtypes)
    for name, kind in schema.items():
        if name not in found:
            raise ValueError(f"{what} needs a column {name}; it has {', '.join(found)}")
        if found[name] != kind:
            raise ValueError(f"{what}.{name} is {found[name]}, not {kind}")
    return df
