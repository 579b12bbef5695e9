"""Token ids of a public byte-level BPE, and sorted-string-table shards of token ids.

Token ids: texts are cut into units at white space, and a task's distinct units only are encoded.  A shard is one file: blocks of documents
in ascending key order, a sparse block index, a Bloom filter and a footer.  In a block every key
is stored as the count of its leading bytes shared with the key before it and the rest (keys are
9 bytes: 0 for null or 1, then 8 big-endian bytes), with the number of ids and the ids as little-endian
integers of 2 bytes, or of 4 where the vocabulary has more than 65,536 ids.

Layout: blocks | index | Bloom bits | footer.  Index entry: first key (9 bytes), offset (8),
length (4).  Footer (fixed): documents, tokens, index offset, index entries, Bloom offset, Bloom
bytes, bytes of an id, magic.  A lookup reads the footer, the Bloom filter and index, and one block.

Defined results: null texts are empty texts; an empty text has the end id alone; repeated rows
are kept, next to each other; rows with a null id are kept and come first; an empty table gives
no shards and no rows.
"""

from __future__ import annotations

import functools
import itertools
import os
import re
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .common import keyed, scratch, table

#: The default vocabulary file; a parameter everywhere.
VOCABULARY = "byte_bpe_50k.json"
FOOTER, MAGIC, BLOCK_BYTES, BLOOM_BITS = struct.Struct("<qqqqqqq8s"), b"SSTOKEN2", 1 << 16, 10
KEY, ENTRY = 9, 21


@functools.lru_cache(maxsize=2)
def tokenizer(name: str = VOCABULARY):
    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # tasks are parallel already
    from ringscan import _tokenizer_assets
    from tokenizers import Tokenizer

    return Tokenizer.from_file(name if "/" in name else _tokenizer_assets.path(name))


#: White space as the pre-tokenizer's pattern has it (fixed values).
_WHITE = "\t-\r \\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000"
#: A unit: a run of white space and the run of other characters after it, cut again between a letter and
#: a full stop or the like.  The pattern of a byte-level BPE never joins characters across a unit's end,
#: so the ids of units, one after the other, are the ids of the text.
_UNIT = re.compile(f"[{_WHITE}]*[^{_WHITE}.,;:!?]*[A-Za-z\xdf-\xf6\xf8-\xff](?![^{_WHITE}.,;:!?])|[{_WHITE}]*[^{_WHITE}]+|[{_WHITE}]+")
#: Units that a task keeps with their ids before it starts anew, and units encoded in one call.
KEPT_UNITS, TOGETHER = 1 << 20, 1000


class _Units(dict):
    """Places of units in the table of ids; new ones are noted."""

    def __missing__(self, unit: str) -> int:
        self[unit] = place = len(self)
        return place


class Encoder:
    """Encodes texts of a byte-level BPE by their distinct units."""

    def __init__(self, name: str):
        self.own = tokenizer(name)
        added = self.own.get_added_tokens_decoder()
        # the library finds added tokens before it cuts a text: texts that hold one are encoded whole
        self.added = re.compile("|".join(re.escape(t.content) for t in added.values())) if added else None
        # and one that takes nothing of what is beside it parts many units in one call
        self.part = next(((t.content, i) for i, t in added.items() if t.special and not (t.lstrip or t.rstrip or t.single_word)), None)
        self._clear()

    def _clear(self) -> None:
        self.place, self.known = _Units(), 0
        self.ids, self.first = np.zeros(0, np.uint32), np.zeros(1, np.int64)

    def _learn(self) -> None:
        new = list(itertools.islice(self.place, self.known, None))
        if self.part:
            text, part = self.part
            got = self.own.encode_batch_fast([text.join(new[i : i + TOGETHER]) + text for i in range(0, len(new), TOGETHER)], add_special_tokens=False)
            ids = np.concatenate([np.array(x.ids, np.uint32) for x in got])
            ends = np.flatnonzero(ids == part)
            ids, sizes = ids[ids != part], np.diff(ends, prepend=-1) - 1
        else:
            own = [x.ids for x in self.own.encode_batch_fast(new, add_special_tokens=False)]
            ids, sizes = np.fromiter(itertools.chain.from_iterable(own), np.uint32), np.fromiter(map(len, own), np.int64, len(own))
        self.ids = np.concatenate([self.ids, ids])
        self.first = np.concatenate([self.first, self.first[-1] + np.cumsum(sizes, dtype=np.int64)])
        self.known = len(self.place)

    def __call__(self, texts: list[str]) -> list[np.ndarray]:
        whole = {i: self.own.encode(t, add_special_tokens=False).ids for i, t in enumerate(texts) if self.added and self.added.search(t)}
        at = [np.fromiter(map(self.place.__getitem__, () if i in whole else _UNIT.findall(t)), np.int64) for i, t in enumerate(texts)]
        if len(self.place) > self.known:
            self._learn()
        out = []
        for i, a in enumerate(at):
            if i in whole:
                out.append(np.array(whole[i], np.uint32))
                continue
            first, n = self.first[a], self.first[a + 1] - self.first[a]
            out.append(self.ids[np.arange(int(n.sum())) + np.repeat(first - np.cumsum(n) + n, n)])
        if self.known > KEPT_UNITS or len(self.ids) > 4 * KEPT_UNITS:
            self._clear()
        return out


@functools.lru_cache(maxsize=2)
def encoder(name: str = VOCABULARY) -> Encoder:
    return Encoder(name)


def encoded(texts: list[str], name: str = VOCABULARY) -> list[np.ndarray]:
    """Ids of each text."""
    return encoder(name)(texts)


def _key(doc_id: int | None) -> bytes:
    return bytes(KEY) if doc_id is None else b"\x01" + struct.pack(">Q", doc_id + (1 << 63))


def _id(key: bytes) -> int | None:
    return struct.unpack(">Q", key[1:])[0] - (1 << 63) if key[0] else None


def _width(name: str) -> int:
    """Bytes of an id in a shard."""
    return 2 if tokenizer(name).get_vocab_size() <= 1 << 16 else 4


def _bloom(keys: np.ndarray, bits: int) -> np.ndarray:
    """Four bit places of each key."""
    h = K.mix(keys.astype(np.uint64))
    return np.stack([K.mix(h + np.uint64(i)) % np.uint64(bits) for i in range(4)])


class ShardWriter:
    def __init__(self, out, width: int = 2):
        self.out, self.at, self.index, self.block, self.before, self.keys, self.tokens = out, 0, [], bytearray(), b"", [], 0
        self.width = width

    def add(self, doc_id: int | None, ids: np.ndarray) -> None:
        if len(ids) and int(ids.max()) >> (8 * self.width):
            raise ValueError(f"an id above {self.width} bytes")
        key = _key(doc_id)
        if not self.block:
            self.index.append((key, self.at))
            self.before = b""
        shared = next((i for i, (a, b) in enumerate(zip(key, self.before, strict=False)) if a != b), min(len(key), len(self.before)))
        self.block += bytes([shared]) + key[shared:] + struct.pack("<I", len(ids)) + ids.astype(f"<u{self.width}").tobytes()
        self.before, self.tokens = key, self.tokens + len(ids)
        self.keys.append(doc_id or 0)
        if len(self.block) >= BLOCK_BYTES:
            self.flush()

    def flush(self) -> None:
        if self.block:
            self.out.write(bytes(self.block))
            self.at += len(self.block)
            self.block = bytearray()

    def close(self) -> None:
        self.flush()
        ends = [*[a for _, a in self.index[1:]], self.at][: len(self.index)]
        where = self.at
        self.out.write(b"".join(k + struct.pack("<qI", a, e - a) for (k, a), e in zip(self.index, ends, strict=True)))
        bits = max(64, len(self.keys) * BLOOM_BITS // 8 * 8 + 8)
        flags = np.zeros(bits, np.uint8)
        flags[_bloom(np.array(self.keys, np.int64), bits).ravel()] = 1
        bloom = np.packbits(flags).tobytes()
        self.out.write(bloom)
        self.out.write(FOOTER.pack(len(self.keys), self.tokens, where, len(self.index), where + ENTRY * len(self.index), len(bloom), self.width, MAGIC))


class Shard:
    """Reads one shard by ranges."""

    def __init__(self, source):
        self.source, size = source, source.size()
        source.seek(size - FOOTER.size)
        self.n_docs, self.n_tokens, at, n, self._bloom_at, self._bloom_size, self.width, magic = FOOTER.unpack(source.read(FOOTER.size))
        if magic != MAGIC:
            raise ValueError("not a token shard")
        source.seek(at)
        raw = source.read(ENTRY * n)
        self.index = [(raw[i : i + KEY], *struct.unpack("<qI", raw[i + KEY : i + ENTRY])) for i in range(0, len(raw), ENTRY)]

    def _block(self, i: int) -> Iterator[tuple[int | None, np.ndarray]]:
        _, at, size = self.index[i]
        self.source.seek(at)
        raw, p, key = self.source.read(size), 0, b""
        while p < size:
            shared = raw[p]
            key = key[:shared] + raw[p + 1 : p + 1 + KEY - shared]
            p += 1 + KEY - shared
            (n,) = struct.unpack_from("<I", raw, p)
            yield _id(key), np.frombuffer(raw, f"<u{self.width}", n, p + 4)
            p += 4 + self.width * n

    def __iter__(self) -> Iterator[tuple[int | None, np.ndarray]]:
        for i in range(len(self.index)):
            yield from self._block(i)

    def get(self, doc_id: int | None) -> list[np.ndarray]:
        """The ids of every row with this key."""
        self.source.seek(self._bloom_at)
        bits = np.unpackbits(np.frombuffer(self.source.read(self._bloom_size), np.uint8))
        if not bits[_bloom(np.array([doc_id or 0], np.int64), len(bits)).ravel()].all():
            return []
        import bisect

        key, out = _key(doc_id), []
        i = max(0, bisect.bisect_left([k for k, _, _ in self.index], key) - 1)
        while i < len(self.index) and self.index[i][0] <= key:
            out += [x for d, x in self._block(i) if d == doc_id]
            i += 1
        return out


def _files(folder: str) -> tuple[pafs.FileSystem, str]:
    """The file system of a folder.  One without a scheme is on this machine: only tasks of a local session may use it."""
    return pafs.FileSystem.from_uri(folder if ":" in folder else f"file://{folder}")


def write_shards(docs: DataFrame, folder: str, name: str = VOCABULARY, end: int = 0) -> DataFrame:
    """Writes shards of ascending document ranges; returns (shard, path, n_docs, n_tokens), materialised as small Parquet.

    Each task writes under a name of its own and then moves the file to the shard's name, so a
    task that runs again leaves the same shard.
    """
    parts = max(1, docs.rdd.getNumPartitions())

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import uuid

        from pyspark import TaskContext

        shard = TaskContext.get().partitionId()
        fs, base = _files(folder)
        fs.create_dir(base, recursive=True)
        own, path, writer = f"{base}/.part-{uuid.uuid4().hex}", f"{base}/shard-{shard:06d}.sst", None
        out = fs.open_output_stream(own)
        writer = ShardWriter(out, _width(name))
        for batch in K.slices(batches):
            for d, ids in zip(batch.column(0).to_pylist(), encoded([t or "" for t in batch.column(1).to_pylist()], name), strict=True):
                writer.add(d, np.append(ids, np.uint32(end)))
        writer.close()
        out.close()
        fs.move(own, path)
        yield pa.RecordBatch.from_pydict({"shard": [shard], "path": [path], "n_docs": [len(writer.keys)], "n_tokens": [writer.tokens]})

    made = keyed(docs).repartitionByRange(parts, "doc_id").sortWithinPartitions("doc_id", "text").mapInArrow(write, "shard long, path string, n_docs long, n_tokens long")
    made.write.parquet(f"{folder}/_shards")
    return docs.sparkSession.read.parquet(f"{folder}/_shards")


def read_shards(shards: DataFrame, folder: str) -> DataFrame:
    """Per document: start (tokens of all documents before it), n_tokens, ids_crc32.  One row per shard comes to the driver."""
    spark, starts, at = shards.sparkSession, [], 0
    for r in shards.orderBy("shard").collect():
        if r.n_docs:
            starts.append((r.path, at))
        at += r.n_tokens
    if not starts:
        return spark.createDataFrame([], "doc_id long, start long, n_tokens long, ids_crc32 long")

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, _ = _files(folder)
        for batch in batches:
            for path, start in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                rows = []
                with fs.open_input_file(path) as source:
                    for d, ids in Shard(source):
                        rows.append((d, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes())))
                        start += len(ids)
                yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*rows, strict=True)], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    todo = spark.createDataFrame(starts, "path string, start long").repartition(len(starts))
    return todo.mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long")


def op2_token_shards(spark, sf_dir: str) -> DataFrame:
    folder = scratch(spark, "sst")
    return read_shards(write_shards(table(spark, sf_dir, "documents"), folder), folder)
