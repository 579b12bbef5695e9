"""Token counts by a linear longest-match automaton.

Vocabulary: word-initial pieces and continuation pieces (marked).  A trie holds both; a failure
link leads from a node to where matching goes on after the pieces that the node's string begins
with are popped, and the number of pieces popped is stored with it, so a word's greedy length is a
sum of numbers and no piece is built.  Distinct words only are run.

Defined results: null and empty texts have 0 tokens; a word with no cover is one unknown token;
repeated rows count alike; an empty table gives no rows.
"""

from __future__ import annotations

import functools
import json
from collections import deque
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from . import kernels as K
from .common import keyed, table

VOCABULARY = "byte_bpe_50k.json"


class Automaton:
    def __init__(self, initial: list[bytes], inner: list[bytes]):
        self.next: list[dict[int, int]] = [{}, {}]  # 0: word start, 1: after a piece
        self.final = [False, False]
        for root, pieces in ((0, initial), (1, inner)):
            for p in pieces:
                node = root
                for b in p:
                    if b not in self.next[node]:
                        self.next[node][b] = len(self.next)
                        self.next.append({})
                        self.final.append(False)
                    node = self.next[node][b]
                if p:
                    self.final[node] = True
        self.fail, self.pops = [-1] * len(self.next), [0] * len(self.next)
        todo = deque([0, 1])
        while todo:
            u = todo.popleft()
            for b, v in self.next[u].items():
                todo.append(v)
                if self.final[v]:
                    self.fail[v], self.pops[v] = 1, 1
                    continue
                z, popped = self.fail[u], self.pops[u]
                while z >= 0 and b not in self.next[z]:
                    popped += self.pops[z]
                    z = self.fail[z]
                if z >= 0:
                    self.fail[v], self.pops[v] = self.next[z][b], popped

    def length(self, word: bytes) -> int:
        """Pieces of the word; 1 where it has no cover (an unknown token)."""
        node, n = 0, 0
        for b in word:
            while b not in self.next[node]:
                if self.fail[node] < 0:
                    return 1
                n += self.pops[node]
                node = self.fail[node]
            node = self.next[node][b]
        while node != 1:
            if self.fail[node] < 0:
                return 1
            n += self.pops[node]
            node = self.fail[node]
        return n


@functools.lru_cache(maxsize=1)
def automaton(name: str = VOCABULARY) -> Automaton:
    """Pieces of a byte-level vocabulary: those with a leading space are word-initial, the others go on."""
    from ringscan import _tokenizer_assets

    with open(name if "/" in name else _tokenizer_assets.path(name), encoding="utf-8") as f:
        vocab = json.load(f)["model"]["vocab"]
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    other = [b for b in range(256) if b not in plain]
    byte = {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(other)}
    raw = [bytes(byte[c] for c in t) for t in vocab if all(c in byte for c in t)]
    return Automaton([t[1:] for t in raw if t[:1] == b" " and len(t) > 1] + [bytes([b]) for b in range(256)], [t for t in raw if t[:1] != b" "])


def counted(docs: DataFrame, name: str = VOCABULARY) -> DataFrame:
    """(doc_id, n_words, n_tokens)."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, known = automaton(name), {}
        for batch in K.slices(batches):
            words = K.Words(*K.flat(batch.column(1)))
            raw = words.data.tobytes()
            _, first, back = np.unique(words.hash, return_index=True, return_inverse=True)
            if len(known) > 500_000:
                known.clear()
            sizes = np.zeros(len(first), np.int64)
            for i, (a, b) in enumerate(zip(words.start[first].tolist(), words.end[first].tolist(), strict=True)):
                n = known.get(raw[a:b])
                if n is None:
                    n = known[raw[a:b]] = own.length(raw[a:b])
                sizes[i] = n
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(words.counts, pa.int64()), pa.array(K.per_row(sizes[back], words.first, words.last), pa.int64())], names=["doc_id", "n_words", "n_tokens"])

    return keyed(docs).mapInArrow(count, "doc_id long, n_words long, n_tokens long")


def op7_token_counts(spark, sf_dir: str) -> DataFrame:
    return counted(table(spark, sf_dir, "documents"))
