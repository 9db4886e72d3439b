"""Fixed schemas of the frames that pass between operators, and their check."""

from __future__ import annotations

from pyspark.sql import DataFrame

INTERACTIONS = {"item_id": "bigint", "user": "string", "ts": "timestamp", "kind": "string"}
AUDIENCE = {"item_id": "bigint", "user": "string"}
EDGES = {"lo": "string", "hi": "string", "weight": "bigint"}
MEMBERSHIP = {"user": "string", "community": "int"}
HISTOGRAM = {"item_id": "bigint", "community": "int", "cnt": "bigint"}
FRAMES = {"item_id": "bigint", "frame_no": "int", "rows": "int", "cols": "int", "intensity": "array<double>"}
CUBOIDS = {"item_id": "bigint", "sig_no": "int", "v": "bigint", "mu_num": "bigint"}
QUERIES = {"query_id": "int", "item_id": "bigint"}
RUN = {"scheme": "string", "query_id": "int", "rank": "int", "item_id": "bigint", "score": "double"}
RATINGS = {"query_id": "int", "item_id": "bigint", "evaluator": "int", "rating": "int"}


def require(df: DataFrame, schema: dict[str, str], what: str = "input") -> DataFrame:
    """df cut to the columns of schema; an error names what is missing or of another type."""
    have = dict(df.dtypes)
    wrong = [f"{c}: wants {t}, has {have.get(c, 'none')}" for c, t in schema.items() if have.get(c) != t]
    if wrong:
        raise TypeError(f"{what}: " + "; ".join(wrong))
    return df.select(*schema)
