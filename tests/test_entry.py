"""The driver contract."""

from __future__ import annotations

import __spark_entry__ as entry
from cohesion import queries


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_names_stay_apart():
    assert not any(name.startswith("op") or name == "pipeline" for name in queries.QUERIES)
