"""The operators on whole given tables, against plain Python versions."""

import math
import zlib
from collections import Counter, defaultdict

import numpy as np
from ringscan import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from ringscan.llm import decontaminate, kernels, licenses, neardup, packing, pages, quality, substrings, tokens, toxicity, wordpiece
from ringscan.llm.common import table

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def fresh():
    """The library as it comes."""
    return Tokenizer.from_file(str(_tokenizer_assets.path("byte_bpe_50k.json")))


@pytest.fixture(scope="module")
def docs(spark):
    own = table(spark, SF, "documents")
    return own.unionByName(spark.createDataFrame([(10**6, "a<|endoftext|>b  <|endoftext|> it's", "en", "x", 30), (10**6 + 1, None, "en", "x", None)], own.schema))


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


def test_shards_hold_the_ids_of_the_library(spark, docs, fresh, tmp_path):
    got = {r.doc_id: r for r in tokens.read_shards(tokens.write_shards(docs, str(tmp_path)), str(tmp_path)).collect()}
    start = 0
    for r in sorted(docs.collect(), key=lambda r: r.doc_id):
        ids = [*fresh.encode(r.text or "", add_special_tokens=False).ids, 0]
        assert (got[r.doc_id].start, got[r.doc_id].n_tokens, got[r.doc_id].ids_crc32) == (start, len(ids), crc(ids))
        start += len(ids)


def test_lookup_in_a_shard(spark, docs, fresh, tmp_path):
    import pyarrow.fs as pafs

    shards = tokens.write_shards(docs.coalesce(1), str(tmp_path)).collect()
    assert len(shards) == 1
    with pafs.LocalFileSystem().open_input_file(shards[0].path) as source:
        shard = tokens.Shard(source)
        for r in docs.limit(20).collect():
            assert [x.tolist() for x in shard.get(r.doc_id)] == [[*fresh.encode(r.text or "", add_special_tokens=False).ids, 0]]
        assert shard.get(-5) == [] and shard.get(None) == []


def test_wide_ids_are_written_whole():
    import io

    out = io.BytesIO()
    writer = tokens.ShardWriter(out, 4)
    writer.add(5, np.array([1, 70_000], np.uint32))
    writer.close()
    size = len(out.getvalue())
    out.size = lambda: size
    assert [x.tolist() for x in tokens.Shard(out).get(5)] == [[1, 70_000]]
    with pytest.raises(ValueError):
        tokens.ShardWriter(io.BytesIO()).add(5, np.array([70_000], np.uint32))


def test_pieces_hold_every_id_once_and_sequences_have_no_gaps(docs, fresh):
    got = packing.packed(docs).collect()
    by = defaultdict(list)
    for r in got:
        by[r.doc_id].append(r)
    for d in docs.collect():
        ids = [*fresh.encode(d.text or "", add_special_tokens=False).ids, 1]
        at = 0
        for r in sorted(by[d.doc_id], key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(ids) and r.ids_crc32 == crc(ids[at : at + r.length])
            at += r.length
        assert at == len(ids)
    sequences = defaultdict(list)
    for r in got:
        sequences[r.sequence_id].append((r.offset, r.length))
    for own in sequences.values():
        at = 0
        for offset, length in sorted(own):
            assert offset == at
            at += length
        assert at <= 2048
    total = sum(r.length for r in got)
    assert len(sequences) * 2048 <= 1.05 * total + 2 * 2048


def test_token_counts_equal_greedy_matching(docs):
    own = wordpiece.automaton()
    import json

    with open(_tokenizer_assets.path("byte_bpe_50k.json"), encoding="utf-8") as f:
        vocab = json.load(f)["model"]["vocab"]
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    byte = {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in plain)}
    raw = [bytes(byte[c] for c in t) for t in vocab if all(c in byte for c in t)]
    first, inner = {t[1:] for t in raw if t[:1] == b" " and len(t) > 1} | {bytes([b]) for b in range(256)}, {t for t in raw if t[:1] != b" "}
    longest = max(map(len, first | inner))

    def greedy(word):
        at = n = 0
        while at < len(word):
            size = next((k for k in range(min(longest, len(word) - at), 0, -1) if word[at : at + k] in (inner if at else first)), 0)
            if not size:
                return 1
            at, n = at + size, n + 1
        return n

    assert own.length(b"hello") == greedy(b"hello")
    got = {r.doc_id: (r.n_words, r.n_tokens) for r in wordpiece.counted(docs).collect()}
    for d in docs.collect():
        words = [w for w in "".join(" " if c in " \t\n\x0b\x0c\r" else c for c in d.text or "").split(" ") if w]
        assert got[d.doc_id] == (len(words), sum(greedy(w.encode()) for w in words))


def plain_em(patterns, rounds, rules):
    """Expectation-maximisation over all votes, one by one."""
    prior, acc = 0.8, [0.8] * rules
    odds = None
    for r in range(rounds + 1):
        post = {}
        for v in patterns:
            a, b = prior, 1 - prior
            for j, x in enumerate(v):
                if x is not None:
                    a *= acc[j] if x == 1 else 1 - acc[j]
                    b *= acc[j] if x == 0 else 1 - acc[j]
            post[v] = a / (a + b)
        odds = post
        if r == rounds:
            break
        n = sum(patterns.values())
        prior = min(0.95, max(0.05, sum(c * post[v] for v, c in patterns.items()) / n))
        acc = [min(0.99, max(0.55, (sum(c * (post[v] if v[j] == 1 else 1 - post[v]) for v, c in patterns.items() if v[j] is not None) + 1) / (sum(c for v, c in patterns.items() if v[j] is not None) + 2))) for j in range(rules)]
    return odds


def test_quality_verdicts_equal_plain_expectation_maximisation(docs):
    measures = quality.voted(quality.measured(docs)).collect()
    votes = {r.doc_id: tuple(r.votes) for r in measures}
    post = plain_em(Counter(votes.values()), quality.ROUNDS, len(quality.RULES))
    for r in quality.judged(docs).collect():
        assert math.isclose(r.p_good, post[votes[r.doc_id]], rel_tol=1e-6, abs_tol=1e-9)
        assert r.kept == (not r.base_failed and r.p_good >= 0.5)


def test_quality_measures_equal_plain_python(docs):
    got = {r.doc_id: r for r in quality.judged(docs).collect()}
    for d in docs.collect():
        gap = " \t\n\x0b\x0c\r"
        cut = lambda t: [w for w in "".join(" " if c in gap else c for c in t).split(" ") if w]
        text = d.text or ""
        words = cut(text)
        grams = Counter(tuple(words[i : i + 8]) for i in range(len(words) - 7))
        hit = {p for i in range(len(words) - 7) if grams[tuple(words[i : i + 8])] > 1 for p in range(i, i + 8)}
        lines = [x for x in text.split("\n") if cut(x)]
        r = got[d.doc_id]
        want = (len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(hit))
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == want


def test_toxicity_does_not_depend_on_partitions_and_finds_held_out_rows(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = table(spark, sf, "documents"), table(spark, sf, "labels")
    a = {r.doc_id: round(r.score, 9) for r in toxicity.scored(docs.repartition(3), labels).collect()}
    b = {r.doc_id: round(r.score, 9) for r in toxicity.scored(docs.repartition(13, "text"), labels.repartition(5)).collect()}
    assert a == b
    held = [(a[r.doc_id] >= 0.5, r.toxic == 1) for r in labels.collect() if zlib.crc32(str(r.doc_id).encode()) % 5 == 0 and r.doc_id in a]
    right = sum(x and y for x, y in held)
    assert right >= 0.8 * sum(y for _, y in held) and sum(x and not y for x, y in held) <= 0.01 * len(held)


def test_pages_do_not_depend_on_partitions(spark):
    own = table(spark, "/root/testdata/sf0.01", "pages")
    runs = [sorted((r.page_id, r.text) for r in pages.extracted(own, parts).collect()) for parts in (1, 2, 7, 40)]
    assert len(runs[0]) == own.count() and all(r == runs[0] for r in runs)


def test_pages_equal_a_plain_walk_in_order(spark):
    import re

    own = [(r.page_id, r.url, r.html) for r in table(spark, "/root/testdata/sf0.01", "pages").collect()]
    cut = lambda u: re.match(r"[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)([^?#]*)", u or "").groups()
    rows = sorted((cut(u)[0].lower(), cut(u)[1], i, u, h) for i, u, h in own)
    want = {}
    for k, (host, _, i, _, h) in enumerate(rows):
        near = [pages.blocks(rows[j][4]) if 0 <= j < len(rows) and rows[j][0] == host else None for j in (k - 1, k + 1)]
        want[i] = pages.main_text(pages.blocks(h), *near)
    got = {r.page_id: r.text for r in pages.extracted(spark.createDataFrame(own, "page_id long, url string, html string"), 5).collect()}
    assert got == want


def test_benchmark_in_blocks_gives_the_same(spark, docs):
    bench = table(spark, SF, "benchmark")
    whole, parts = (sorted(map(str, decontaminate.scan(docs, bench, cut=True, block=b).collect())) for b in (None, 200))
    assert whole == parts


def test_licences_by_bands_equal_all_windows(spark):
    """Every window compared with every notice, without bands."""
    import re

    def cut(text):  # a full stop inside a word belongs to it
        return [w for w in re.split(r"(?:[^a-z0-9.]|[.](?![a-z0-9])|(?<![a-z0-9])[.])+", text.lower()) if w]

    own = table(spark, "/root/testdata/sf0.01", "documents")
    notices = []
    for name, some in licenses.TEMPLATES.items():
        for notice in some:
            words = cut(notice)
            k = licenses.SHORT if len(words) <= licenses.UP_TO else licenses.LONG
            notices.append((name, 1 << (len(words) - 1).bit_length(), k, {tuple(words[i : i + k]) for i in range(len(words) - k + 1)}))
    near = [[s2 for n2, _, k2, s2 in notices if n2 != n and k2 == k and len(s & s2) >= 0.8 * len(s) and s - s2] for n, _, k, s in notices]
    got = {r.doc_id: r.licenses for r in licenses.scan(own).collect()}
    some = 0
    for d in own.collect():
        words = cut(d.text or "")
        found = set()
        for (name, width, k, sh), like in zip(notices, near, strict=True):
            grams = [tuple(words[i : i + k]) for i in range(len(words) - k + 1)]
            if not sh & set(grams):
                continue
            for j in range(0, len(words), width):
                held = set(grams[j : j + 2 * width - k + 1])
                if len(held & sh) >= 0.8 * len(sh) and all((sh - s2) & held for s2 in like):
                    found.add(name)
        assert got[d.doc_id] == ",".join(sorted(found))
        some += bool(found)
    assert some


def test_near_copies_are_all_found(spark):
    """Texts at similarities around the bound, and a large group whose members are mostly below it, against all pairs."""
    import random

    pick = random.Random(9)
    word = lambda: "".join(pick.choices("abcdefghijklmnopqrstuvwxyz", k=6))
    base = [word() for _ in range(120)]
    texts = []
    for _ in range(250):
        own = list(base)
        for _ in range(pick.randrange(0, 9)):
            at = pick.randrange(len(own))
            match pick.randrange(3):
                case 0:
                    own[at] = word()
                case 1:
                    del own[at]
                case _:
                    own.insert(at, word())
        texts.append(" ".join(own))
    for _ in range(60):
        own = [word() for _ in range(pick.randrange(5, 60))]
        texts += [" ".join(own), " ".join([*own[: len(own) // 2], word(), *own[len(own) // 2 + 1 :]])]
    sets = [{tuple(w[i : i + 5]) for i in range(len(w) - 4)} or {tuple(w)} for t in texts for w in [t.split()]]
    root = list(range(len(texts)))

    def find(i):
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    for i in range(len(texts)):
        for j in range(i):
            n = len(sets[i] & sets[j])
            if 100 * n >= 75 * (len(sets[i]) + len(sets[j]) - n):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    got = {r.doc_id: r.component_id for r in neardup.components(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert got == {i: find(i) for i in range(len(texts))}


@pytest.mark.parametrize(("shard", "hot"), [(20_000, 50_000), (3, 50_000), (3, 4), (20_000, 0)])
def test_substrings_equal_brute_force_on_a_table(docs, monkeypatch, shard, hot):
    monkeypatch.setattr(substrings, "SHARD", shard)
    monkeypatch.setattr(substrings, "HOT", hot)
    cut = lambda t: [w for w in "".join(" " if c in " \t\n\x0b\x0c\r" else c for c in t or "").split(" ") if w]
    words = {d.doc_id: cut(d.text) for d in docs.collect()}
    seen = Counter(tuple(w[i : i + 35]) for w in words.values() for i in range(len(w) - 34))
    got = {r.doc_id: (r.n_words, r.n_removed) for r in substrings.removed(docs).collect()}
    for d, w in words.items():
        hit = {p for i in range(len(w) - 34) if seen[tuple(w[i : i + 35])] > 1 for p in range(i, i + 35)}
        assert got[d] == (len(w), len(hit))


def test_word_hashes_differ_for_different_words(docs):
    text = " ".join(r.text for r in docs.collect() if r.text)
    import pyarrow as pa

    words = kernels.Words(*kernels.flat(pa.array([text], pa.large_string())))
    raw = words.data.tobytes()
    assert len(set(words.hash.tolist())) == len({raw[s:e] for s, e in zip(words.start.tolist(), words.end.tolist(), strict=True)})
