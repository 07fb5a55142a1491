"""A call builds its own chain from the given tables, whatever an earlier query of the session has stored."""

import pytest

from prefrank import registry

NAMES = ["clustering_cost", "context_similarity", "mined_preferences", "order_walk", "preference_classes", "signature_counts", "zero_sim_pruning"]


class OwnChain(Exception):
    pass


class Chain:
    def __init__(self, *_):
        raise OwnChain

    @staticmethod
    def shared(*_, **__):
        raise AssertionError("took the chain of another query")


@pytest.mark.parametrize("name", NAMES)
def test_a_call_builds_its_own_chain(monkeypatch, name):
    monkeypatch.setattr(registry, "Chain", Chain)
    with pytest.raises(OwnChain):
        registry.queries()[name](None, "")
