"""The data model: node ids, schemas, and a graph as two DataFrames.

Weights and distances are whole thousandths (BIGINT), so sums are the same in any order and in any engine.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SPAN = 10**15
#: Fixed: the code of each kind of node; an id is code * SPAN + key.
KINDS = {"region": 1, "nation": 2, "customer": 3, "supplier": 4, "part": 5, "order": 6, "lineitem": 7, "document": 8, "page": 9, "host": 10, "link": 11, "turn": 12, "user": 13, "event": 14, "vector": 15, "benchmark": 16, "source": 17, "line": 18}

NODES = "node_id long, kind string, key long, text string"
EDGES = "src long, dst long, w long, etype string"
DIST = "src long, dst long, d long, pred long, hops int"


def node_id(kind: str, key: Column | str) -> Column:
    key = F.col(key) if isinstance(key, str) else key
    return F.lit(KINDS[kind] * SPAN) + key.cast("long")


@dataclass(frozen=True)
class Graph:
    """nodes(node_id, kind, key, text) and edges(src, dst, w, etype) in both directions."""

    nodes: DataFrame
    edges: DataFrame


def answer_columns(l: int) -> list[str]:  # noqa: E741
    return [f"v{i}" for i in range(1, l + 1)]
