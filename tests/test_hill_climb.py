"""The registered hill climb ends when the grid is tested."""

from clustertune.plans import contract


def test_whole_grid(spark):
    got = contract.QUERIES["hill_climb_trace"](spark, "/root/testdata/sf0.001").select("d", "k").collect()
    assert sorted(map(tuple, got)) == [(d, k) for d in (2, 3, 4, 5) for k in (4, 6, 8, 10)]
