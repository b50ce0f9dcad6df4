"""Large tables and large half balls go step by step, so that no two large shuffles lie on the disk side by side."""

from closeset import graphs, relations
from closeset.operators import keywords
from closeset.plans.stages import cut


def test_steps_give_the_same(spark, sf, monkeypatch):
    """Degrees counted in passes over the lines, and pairs met in two steps, are those of one."""
    rows = lambda df: sorted(map(tuple, df.collect()))
    one = graphs.trade_relations(spark, sf)
    content = cut(keywords.search(one.nodes, ["Brand#1"]), "content")
    deg, near = rows(one.deg), rows(one.between(content, 11_000))
    assert near
    monkeypatch.setattr(graphs, "LINES", 0)
    monkeypatch.setattr(relations, "BROADCAST", 0)
    written = []
    monkeypatch.setattr("closeset.plans.stages.cut", lambda df, name, own=cut: written.append(name) or own(df, name))
    steps = graphs.trade_relations(spark, sf)
    assert rows(steps.deg) == deg and rows(steps.between(content, 11_000)) == near
    assert written.count("counts") == graphs.PASSES and {"left", "met"} <= set(written)
