from ringscan.detect import rings


def test_hierarchy_goes_on_until_no_component_is_left(spark):
    e = spark.createDataFrame([(1, 2, 65), (2, 3, 65)], "u1 long, u2 long, w long")
    assert {(r.level, r.user) for r in rings.hierarchy(e, m=2, t_start=63).collect()} == {(t, u) for t in (63, 64, 65) for u in (1, 2, 3)}
