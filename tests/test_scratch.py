"""What searches over relations leave in the shared folder."""

import os

from closeset import queries
from closeset.plans.stages import stage_path


def test_a_search_leaves_its_results_only(spark, sf):
    """Frontiers, half balls and edges between them are deleted when the pairs are written."""
    at = os.path.dirname(stage_path(spark, "x").removeprefix("file:").replace("///", "/"))
    before = set(os.listdir(at)) if os.path.isdir(at) else set()
    _, q = queries.near_brands(spark, sf, 2, 10_000)
    left = sorted(x.rsplit("-", 1)[0] for x in set(os.listdir(at)) - before if not x.startswith("."))
    assert left == ["content", "degrees", "pairs"] and q.pairs.count() > 0
