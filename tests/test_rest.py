"""The driver's JVM gives native memory back while tables are written."""

import sys

import pytest

from spellgraph import session


def test_rests_between_tables(spark, monkeypatch):
    monkeypatch.setattr(session, "_rested", float("-inf"))
    assert session.materialize(spark.range(3), "rest").count() == 3
    assert session._rested > 0 and not session.rest(spark)  # it has just rested


def test_rest_reaches_the_command(spark, monkeypatch):
    jvm = spark.sparkContext._jvm
    if sys.platform != "linux" or jvm.java.lang.Runtime.version().feature() < 17:
        pytest.skip("a JVM without the command")
    monkeypatch.setattr(session, "_rested", float("-inf"))
    assert session.rest(spark)
