"""Single lanes: as arrays in one task up to the limit of edges, relaxed as tables beyond it."""

import pytest

from densecore import queries
from densecore.peel import frames

from tests.test_index import rows


@pytest.mark.parametrize("direction,fixed", [("A", 3), ("B", 3), ("K", 0)])
def test_a_lane_takes_no_rounds_of_tables_within_the_limit(spark, sf, monkeypatch, direction, fixed):
    want = rows(queries._lane(spark, sf, direction, fixed, 2, limit=0)) if direction == "B" else None
    monkeypatch.setattr(frames, "relaxed", lambda *_: pytest.fail("relaxed as tables"))
    got = rows(queries._lane(spark, sf, direction, fixed, 2))
    assert got and (want is None or got == want)


def test_the_reaches_of_a_lane_are_those_of_its_rows(spark, sf, monkeypatch):
    monkeypatch.setattr(frames, "relaxed", lambda *_: pytest.fail("relaxed as tables"))
    assert rows(queries.QUERIES["lane_B"](spark, sf)) == rows(queries._lane(spark, sf, "B", 3, 2).drop("layer"))
