from lcroute import workloads as W


def test_timed_build_forces_and_keeps_the_rows(spark):
    seconds, built = W.timed_build(lambda: spark.range(5).toDF("v"))
    assert seconds > 0 and sorted(r.v for r in built.collect()) == [0, 1, 2, 3, 4]
    assert W.speedup(6.0, 1.5) == 4.0
