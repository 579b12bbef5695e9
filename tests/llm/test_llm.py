import itertools
import random
from collections import Counter

import numpy as np

from ringscan.llm import decontaminate, neardup, packing, pages, quality, substrings, tokens, toxicity, wordpiece
from ringscan.llm.fmindex import FMIndex

SCHEMA = "doc_id long, text string, hits string"  # a clashing extra column


def test_fm_index_counts_all_windows():
    rng = np.random.default_rng(0)
    segs = [rng.integers(1, 4, rng.integers(5, 12)) for _ in range(40)]
    size = np.array([len(s) for s in segs])
    ends = np.cumsum(size + 1) - 1
    text = np.zeros(size.sum() + len(size), np.int64)
    for s, e in zip(segs, ends, strict=True):
        text[e - len(s) : e] = s
    found = FMIndex(text, np.ones(len(text), np.int64), 5).window_weights(text, ends - 1, size - 4, 5)
    want = Counter(tuple(s[i : i + 5]) for s in segs for i in range(len(s) - 4))
    assert all(found[k][j] == want[tuple(s[len(s) - 5 - k :][:5])] for j, s in enumerate(segs) for k in range(len(s) - 4))


def test_substrings_against_brute_force(spark):
    rng = random.Random(1)
    word = lambda n: " ".join(rng.choice("abcdefghij") + str(rng.randrange(50)) for _ in range(n))
    common = word(40)
    rows = [(1, word(20) + " " + common, "x"), (2, common + "\n" + word(9), None), (3, None, "x"), (4, "", "x"), (5, "a b " * 60, "x"), (6, word(80), "x")]
    got = {r.doc_id: (r.n_words, r.n_removed) for r in substrings.removed(spark.createDataFrame(rows, SCHEMA)).collect()}
    assert got == {1: (60, 40), 2: (49, 40), 3: (0, 0), 4: (0, 0), 5: (120, 120), 6: (80, 0)}
    assert substrings.removed(spark.createDataFrame([], SCHEMA)).count() == 0


def test_neardup(spark):
    base = [f"w{i}" for i in range(100)]
    near = base[:50] + ["x"] + base[51:]
    rows = [(1, " ".join(base), ""), (2, " ".join(near), ""), (3, None, ""), (4, "", ""), (5, "ONE two", ""), (6, "one TWO", ""), (7, "w " * 30, "")]
    got = {r.doc_id: r.component_id for r in neardup.components(spark.createDataFrame(rows, SCHEMA)).collect()}
    assert got == {1: 1, 2: 1, 3: 3, 4: 4, 5: 5, 6: 5, 7: 7}


def test_decontamination(spark):
    item = " ".join(f"q{i}" for i in range(15))
    docs = spark.createDataFrame([(1, "a " + item.upper() + " b", ""), (2, None, ""), (3, "clean", ""), (4, "tiny item", "")], SCHEMA)
    bench = spark.createDataFrame([(7, item), (8, "tiny"), (9, None)], "item_id long, text string")
    assert {r.doc_id: (r.n_words, r.n_hit, r["items"]) for r in decontaminate.scan(docs, bench).collect()} == {1: (17, 15, [7]), 2: (0, 0, []), 3: (1, 0, []), 4: (2, 1, [8])}


def test_word_pieces_equal_greedy():
    first, inner = [b"a", b"ab", b"abc", b"b"], [b"a", b"b", b"c", b"bc", b"cab"]
    own = wordpiece.Automaton(first, inner)

    def greedy(w):
        n, at = 0, 0
        while at < len(w):
            size = max((len(p) for p in (inner if at else first) if w.startswith(p, at)), default=0)
            if not size:
                return 1
            at, n = at + size, n + 1
        return n

    for k in range(1, 8):
        for t in itertools.product(b"abcx", repeat=k):
            assert own.length(bytes(t)) == greedy(bytes(t)), bytes(t)


def test_packing_plan_covers_everything():
    rng = random.Random(2)
    counts = Counter(rng.randrange(1, 65) for _ in range(3000))
    plan = packing.plan(dict(counts), 64, 1)
    total = Counter()
    for own, times in plan:
        assert sum(k * a for k, a in own.items()) <= 64
        total.update({k: a * times for k, a in own.items()})
    assert total == counts
    assert sum(t for _, t in plan) <= 1.02 * sum(k * v for k, v in counts.items()) / 64 + 1


def test_shards_round_trip(spark, tmp_path):
    docs = spark.createDataFrame([(5, "hello world", ""), (-2, None, ""), (5, "again", ""), (9, "x" * 5000, "")], SCHEMA)
    shards = tokens.write_shards(docs, str(tmp_path / "s"))
    got = sorted((r.doc_id, r.start, r.n_tokens) for r in tokens.read_shards(shards, str(tmp_path / "s")).collect())
    assert [d for d, _, _ in got] == [-2, 5, 5, 9] and got[0] == (-2, 0, 1)
    assert all(a[1] + a[2] == b[1] for a, b in itertools.pairwise(got))


def test_pages():
    page = "<nav><a>Menu</a></nav><article><h1>T &amp; U</h1><p>One\n two.<p>Three</article><footer>f</footer>"
    assert pages.main_text(pages.blocks(page), None) == "T & U One two. Three"
    a, b = [(False, "top"), (False, "a long text of its own")], [(False, "top"), (False, "another text, also long")]
    assert pages.main_text(a, b) == "a long text of its own"
    assert pages.shared(list("abcbdab"), list("bdcaba")).__len__() == 4


def test_quality_base_measures(spark):
    line = " ".join(f"w{i}" for i in range(10))
    docs = spark.createDataFrame([(1, line + "\n" + line, ""), (2, None, ""), (3, "a# [b]\n\n", "")], SCHEMA)
    got = {r.doc_id: (r.n_words, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in quality.judged(docs).collect()}
    assert got == {1: (20, 0, 1, 20, True), 2: (0, 0, 0, 0, True), 3: (2, 1, 0, 0, True)}


def test_toxicity_without_labels(spark):
    docs = spark.createDataFrame([(1, "x", ""), (2, None, "")], SCHEMA)
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert {r.score for r in toxicity.scored(docs, labels).collect()} == {0.0}
