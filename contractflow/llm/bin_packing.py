"""Operator 4: packing token sequences with the least slack per window.

Texts become token ids (plus an end id) and are cut at CAPACITY; the rests are packed in
shards, each a bounded number of bytes of the table, dealt by a hash of id and tokens. The longest rest opens a window. A subset-sum
table over the multiset of all remaining lengths, kept as one integer of bits per distinct
length, tells which totals can be reached with it; the one closest to capacity is taken and
its counts are read back from the table. Only if that falls short, one rest is cut to fill the
window. What a shard has left at the end is cut at powers of two, which need no padding.

Defined cases: a null or empty text has its end id alone; rows that repeat an id are packed as
documents of their own; equal rows are dealt apart by their number among equals of their task, so a task that is run again,
in whatever order, deals the same; a null doc_id stays null; other columns are ignored.
"""

from __future__ import annotations

import os
import re
from binascii import crc32
from collections import Counter
from collections.abc import Callable, Iterator
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from contractflow.llm import common

CAPACITY = 2048
END_ID = 1
#: Bytes of the table's files that a shard gets, on average.
SHARD_BYTES = 8 << 20
#: Distinct words whose ids a worker remembers.
REMEMBERED = 1_000_000

#: Line feed, ASCII from the space on, and the letters of Latin-1.
_PLAIN = bytes([10, *range(32, 127), *(c for c in range(0xC0, 0x100) if c not in (0xD7, 0xF7))])
#: A full stop or comma beside another mark: one piece of text for the tokenizer.
_MARKS = re.compile(r"[.,](?:(?<=[^\w\s].)|(?<=_.)|(?=[^\w\s]|_))")
_TOKENS: dict[str, "WordTokens"] = {}


class WordTokens:
    """Token ids of words by a tokenizer that drops white space, with a memory of frequent words."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        vocabulary = self.tokenizer.get_vocab()
        self.kind = np.uint16 if max(vocabulary.values()) < 65536 else np.uint32
        self.known: dict[str, bytes] = {}
        self.ends = np.zeros(max(vocabulary.values()) + 1, bool)
        self.ends[[i for w, i in vocabulary.items() if w.endswith("</w>")]] = True

    def look_up(self, words: list[str], simple: bool) -> dict[str, bytes]:
        """Ids of unknown words; simple: Latin text in lower case."""
        found: dict[str, bytes] = {}
        whole = [w for w in words if simple and w.isalpha()]
        other = [w for w in words if not (simple and w.isalpha())]
        if whole:  # one token with the end mark ends each of these words
            ids = np.array(self.tokenizer.encode_batch_fast([" ".join(whole)], add_special_tokens=False)[0].ids)
            ends = (np.flatnonzero(self.ends[ids]) + 1).tolist()
            if len(ends) == len(whole):
                body, start, size = ids.astype(self.kind).tobytes(), 0, np.dtype(self.kind).itemsize
                for w, end in zip(whole, ends, strict=True):
                    found[w] = body[start * size : end * size]
                    start = end
            else:
                other += whole
        if other:
            for w, e in zip(other, self.tokenizer.encode_batch_fast(other, add_special_tokens=False), strict=True):
                found[w] = np.array(e.ids, self.kind).tobytes()
        return found

    def encode(self, text: str) -> bytes:
        """White space is a border of words for this tokenizer, so the ids of a text are those of its words.

        In a text of _PLAIN characters alone, lower case and a mark that stands alone commute with the tokenizer's own
        steps, so they are done first and fewer words differ; other text and control strings keep the plain way.
        """
        simple = "<|" not in text
        if simple:
            try:
                simple = not text.encode("latin-1").translate(None, _PLAIN)
            except UnicodeEncodeError:
                simple = False
        if simple:
            text = text.lower()
            if not _MARKS.search(text):
                text = text.replace(".", " . ").replace(",", " , ")
        words = text.replace("\n", " ").split(" ")
        found = list(map(self.known.get, words))
        gaps, at = [], -1
        for _ in range(found.count(None)):
            at = found.index(None, at + 1)
            gaps.append(at)
        if gaps:
            new = self.look_up(list({words[i] for i in gaps}), simple)
            if len(self.known) < REMEMBERED:  # the first words met are mostly the frequent ones
                self.known.update(new)
            for i in gaps:
                found[i] = new[words[i]]
        return b"".join(found)


def tokens(path: str) -> WordTokens:
    if path not in _TOKENS:
        _TOKENS[path] = WordTokens(path)
    return _TOKENS[path]


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from contractflow import _tokenizer_assets

    return _tokenizer_assets.path(name)


def encode(path: str, end_id: int, shards: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = tokens(path)
        end = np.array([end_id], coder.kind).tobytes()
        task = TaskContext.get().partitionId()
        met: Counter[bytes] = Counter()
        for batch in batches:
            for low in range(0, batch.num_rows, 256):
                part = batch.slice(low, 256)
                ids = [coder.encode(t) + end if t else end for t in part.column("text").to_pylist()]
                shard = []
                for doc, x in zip(part.column("doc_id").to_pylist(), ids, strict=True):
                    key = blake2b(x, digest_size=8, key=repr(doc).encode()).digest()
                    met[key] += 1
                    if met[key] > 1:
                        key = blake2b(key + repr((task, met[key])).encode(), digest_size=8).digest()
                    shard.append(int.from_bytes(key, "little") % shards)
                yield pa.record_batch([part.column("doc_id"), pa.array(shard, pa.int64()), pa.array(ids, pa.binary())], names=["doc_id", "shard", "ids"])

    return run


def best_counts(lengths: list[int], counts: list[int], capacity: int) -> list[int]:
    """How many of each length fill capacity best.

    reach[k] has bit t set if t is a sum of the first k lengths; a length's copies enter in
    doubling bundles, so a table costs the logarithm of the counts.
    """
    mask = (1 << (capacity + 1)) - 1
    bundles: list[tuple[int, int]] = []
    reach = [1]
    for i, (length, count) in enumerate(zip(lengths, counts, strict=True)):
        left, size = min(count, capacity // length), 1
        while left and not reach[-1] >> capacity & 1:
            take = min(size, left)
            bundles.append((i, take))
            reach.append((reach[-1] | reach[-1] << take * length) & mask)
            left, size = left - take, size * 2
        if reach[-1] >> capacity & 1:
            break
    total = reach[-1].bit_length() - 1
    out = [0] * len(lengths)
    for k in range(len(bundles), 0, -1):
        if not reach[k - 1] >> total & 1:
            i, take = bundles[k - 1]
            out[i] += take
            total -= take * lengths[i]
    return out


def fill(sizes: list[int], capacity: int) -> list[list[tuple[int, int, int]]]:
    """Windows of pieces (item, start, length) that hold every item of the given size once."""
    left: dict[int, list[tuple[int, int]]] = {}
    for item, size in enumerate(sizes):
        for start in range(0, size - size % capacity, capacity):
            left.setdefault(capacity, []).append((item, start))
        if size % capacity:
            left.setdefault(size % capacity, []).append((item, size - size % capacity))
    total = sum(k * len(v) for k, v in left.items())
    windows = []
    while total >= capacity:
        order = sorted(left, reverse=True)
        # The longest rest opens the window: what is left for the end is short and easy to place.
        lead, room = order[0], capacity - order[0]
        window = [(*left[lead].pop(), lead)]
        if not left[lead]:
            del left[lead]
        fitting = [k for k in sorted(left, reverse=True) if k <= room]
        if room and fitting:
            for length, n in zip(fitting, best_counts(fitting, [len(left[k]) for k in fitting], room), strict=True):
                for _ in range(n):
                    window.append((*left[length].pop(), length))
                if not left[length]:
                    del left[length]
        slack = capacity - sum(p[2] for p in window)
        if slack:  # cut the shortest rest that is longer
            longer = min((k for k in left if k > slack), default=None)
            if longer is not None:
                item, start = left[longer].pop()
                if not left[longer]:
                    del left[longer]
                window.append((item, start, slack))
                left.setdefault(longer - slack, []).append((item, start + slack))
        windows.append(window)
        total -= sum(p[2] for p in window)
    rest = [(item, start, k) for k in sorted(left, reverse=True) for item, start in left[k]]
    while rest:  # less than a window: sequences of powers of two
        room = 1 << (sum(p[2] for p in rest).bit_length() - 1)
        window = []
        while room:
            item, start, k = rest.pop()
            take = min(k, room)
            window.append((item, start, take))
            if take < k:
                rest.append((item, start + take, k - take))
            room -= take
        windows.append(window)
    return windows


_PIECES = pa.schema([(n, pa.int64()) for n in ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")] + [("ids", pa.binary())])
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, ids binary"


def pack(width: int, capacity: int, with_ids: bool) -> Callable[[pa.Table], pa.Table]:
    """Sequences of one shard; sequence_id is the shard's number times 2**32 plus the place in it."""
    kind = np.uint16 if width == 2 else np.uint32

    def run(table: pa.Table) -> pa.Table:
        ids = [np.frombuffer(x, kind) for x in table.column("ids").to_pylist()]
        doc = table.column("doc_id").to_pylist()
        order = sorted(range(len(ids)), key=lambda i: (len(ids[i]), ids[i].tobytes(), doc[i] is None, doc[i] or 0))
        if not ids:
            return _PIECES.empty_table()
        shard = table.column("shard")[0].as_py()
        rows: dict[str, list] = {n: [] for n in _PIECES.names}
        for number, window in enumerate(fill([len(ids[i]) for i in order], capacity)):
            offset = 0
            for item, start, length in window:
                own = ids[order[item]]
                piece = own[start : start + length].astype("<u4").tobytes()
                for name, v in zip(_PIECES.names, (doc[order[item]], start, length, crc32(piece), len(own), (shard << 32) + number, offset, piece if with_ids else None), strict=True):
                    rows[name].append(v)
                offset += length
        return pa.table([pa.array(rows[f.name], f.type) for f in _PIECES], schema=_PIECES)

    return run


def bin_packing(docs: DataFrame, path: str | None = None, capacity: int = CAPACITY, end_id: int = END_ID, with_ids: bool = True) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, ids (little-endian uint32; null unless asked for)."""
    path = path or tokenizer_path()
    shards = max(1, -(-common.known_bytes(docs) // SHARD_BYTES))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    coded = rows.mapInArrow(encode(path, end_id, shards), "doc_id long, shard long, ids binary")
    width = np.dtype(tokens(path).kind).itemsize
    return coded.groupBy("shard").applyInArrow(pack(width, capacity, with_ids), PIECES)


def op4_bin_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return bin_packing(docs, with_ids=False).drop("ids")
