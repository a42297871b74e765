"""A Python worker gives its tables back once it is idle, and makes them again when it needs them."""

import time

from spellgraph.llm import batches as B
from spellgraph.llm import tokens


def test_an_idle_worker_drops_its_tables(monkeypatch):
    monkeypatch.setattr(B, "IDLE_SECONDS", 0.1)
    monkeypatch.setattr(tokens, "_encoders", {"file": object()})
    up, down = (x.copy() for x in B.powers(100))

    def run(stream):
        yield from stream

    assert list(B.resting(run)(iter([1, 2]))) == [1, 2]
    assert tokens._encoders
    going = B.resting(run)(iter([3, 4]))
    assert next(going) == 3  # a task that has begun keeps them
    time.sleep(0.3)
    assert tokens._encoders and len(B._powers["up"]) >= 100
    assert list(going) == [4]
    time.sleep(0.5)
    assert not tokens._encoders and len(B._powers["up"]) == 1
    assert all((a == b).all() for a, b in zip(B.powers(100), (up, down)))
