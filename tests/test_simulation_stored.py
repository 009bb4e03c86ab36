"""The rounds of the simulation read relations that were written once."""

from rulegrove.operators import topology
from rulegrove.plans.graph_queries import QUERIES
from tests.conftest import SMALL


def test_simulation_reads_stored_relations(spark, monkeypatch):
    asked, stored = [], topology.stored
    monkeypatch.setattr(topology, "stored", lambda g, relations=(): asked.append(tuple(relations)) or stored(g, relations))
    assert QUERIES["m_simulation"](spark, SMALL).count() > 0
    assert asked == [("follows", "prefers")]
