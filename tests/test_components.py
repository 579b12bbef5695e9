import random

from ringscan.components import star


def test_shuffled_chain_is_one_component(spark):
    ids = list(range(1, 3001))
    random.Random(3).shuffle(ids)
    e = spark.createDataFrame(list(zip(ids, ids[1:], strict=False)) + [(9001, 9000)], "u1 long, u2 long")
    got = {r.user: r.comp for r in star.run(e).collect()}
    assert got == dict.fromkeys(ids, 1) | {9000: 9000, 9001: 9000}
