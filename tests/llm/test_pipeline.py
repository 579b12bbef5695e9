"""The pipeline against plain Python versions of its stages, each on what its predecessor kept."""

import re
from collections import Counter

import corpus_pipeline
from ringscan import _tokenizer_assets
from ringscan.llm import common, toxicity
from tokenizers import Tokenizer

SF = "/root/testdata/sf0.001"


def cut(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


def lower(text):
    return "".join(c.lower() if c.isascii() else c for c in text or "")


def near_kept(docs):
    sets = {}
    for i, t in docs.items():
        w = cut(lower(t))
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    root = {i: i for i in docs}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in docs:
        for j in docs:
            if j < i and sets[i] and sets[j]:
                n = len(sets[i] & sets[j])
                if 100 * n >= 75 * (len(sets[i]) + len(sets[j]) - n):
                    a, b = find(i), find(j)
                    root[max(a, b)] = min(a, b)
    return {i: t for i, t in docs.items() if find(i) == i}


def without_repeats(docs):
    words = {i: cut(t) for i, t in docs.items()}
    seen = Counter(tuple(w[k : k + 35]) for w in words.values() for k in range(len(w) - 34))
    out = {}
    for i, w in words.items():
        gone = {p for k in range(len(w) - 34) if seen[tuple(w[k : k + 35])] > 1 for p in range(k, k + 35)}
        if not gone:
            out[i] = docs[i]
        elif len(gone) < len(w):
            out[i] = " ".join(x for p, x in enumerate(w) if p not in gone)
    return out


def uncontaminated(docs, items):
    pattern = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
    grams = set()
    for t in items:
        w = re.findall(pattern, lower(t))
        n = min(13, len(w))
        grams |= {tuple(w[k : k + n]) for k in range(len(w) - n + 1)} if w else set()
    out = {}
    for i, t in docs.items():
        w = re.findall(pattern, lower(t))
        hit = {p for n in {len(g) for g in grams} for k in range(len(w) - n + 1) if tuple(w[k : k + n]) in grams for p in range(k, k + n)}
        if not (hit and 20 * len(hit) >= len(w)):
            out[i] = t
    return out


def test_stages_and_pieces(spark):
    own = common.table(spark, SF, "documents")
    scores = {r.doc_id: r.score for r in toxicity.scored(own, common.table(spark, SF, "labels")).collect()}
    docs = {r.doc_id: r.text for r in own.collect()}
    docs = {i: t for i, t in docs.items() if scores[i] < 0.5}
    docs = uncontaminated(without_repeats(near_kept(docs)), [r.text for r in common.table(spark, SF, "benchmark").collect()])
    ids = Tokenizer.from_file(str(_tokenizer_assets.path("byte_bpe_50k.json")))
    got = corpus_pipeline.run(spark, SF).collect()
    assert {r.doc_id for r in got} == set(docs)
    assert {r.doc_id: r.doc_tokens for r in got} == {i: len(ids.encode(t or "", add_special_tokens=False).ids) + 1 for i, t in docs.items()}
    assert [name for name, _ in corpus_pipeline.STAGES] == ["toxicity", "near_dedup", "substring_dedup", "decontaminate", "packing"]
