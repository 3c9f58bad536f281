from graphlattice.plans import workloads


def test_separate_tests_are_counted(spark):
    shape = {1: [("b", "a"), ("b", "a")], 2: [("b", "a"), ("c", "a")], 3: [("a", "c")]}
    assert tuple(workloads.w11_shared_occurrences(spark, shape=shape).first()) == (5, 5 + 3, 2)
