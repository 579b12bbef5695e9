import math
import random
import zlib
from collections import Counter

from ringscan.llm import toxicity


def test_lexicon_counts_are_sums_over_all_parts(spark):
    rng = random.Random(4)
    words = ["".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(8)) for _ in range(300)]
    docs = [[] for _ in range(200)]  # the first 100 are toxic
    for w in words:
        for i in rng.sample(range(100), 12) + rng.sample(range(100, 200), 18):
            docs[i].append(w)
    for d in docs[:100]:
        d.append("plainlytoxic")
    texts = spark.createDataFrame([(i, " ".join(d)) for i, d in enumerate(docs)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, 0, int(i < 100)) for i in range(200)], "doc_id long, quality int, toxic int")
    seen = (Counter(), Counter())
    for i, d in enumerate(docs):
        if zlib.crc32(str(i).encode()) % 5 > 1:
            seen[i < 100].update(set(d) | {w[:k] + "*" for w in d for k in toxicity.STEMS})
    want = {t: round(math.log((p + 0.5) / (seen[0][t] + 0.5)), 9) for t, p in seen[1].items() if p >= 5 and p > 3 * seen[0][t]}
    assert {t: round(v, 9) for t, v in toxicity.fitted(texts, labels)[0].items()} == want


def test_every_hit_near_you_counts():
    rng = random.Random(5)
    for n in (0, 1, 30, 400):
        hits, you = sorted(rng.sample(range(4000), 300)), sorted(rng.sample(range(4000), n))
        assert toxicity.close(hits, you) == sum(any(abs(i - j) <= 5 for j in you) for i in hits)
    assert toxicity.features("bad " * 300 + "you bad", {"bad": 1.0})[5] == 6
