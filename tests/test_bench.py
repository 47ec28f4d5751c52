"""The bench's headline figure."""

import bench


def test_no_total_of_a_part():
    assert bench.total({"a": 1.25, "b": 2.0}, []) == 3.25 and bench.total({"a": 1.25}, ["b"]) is None
