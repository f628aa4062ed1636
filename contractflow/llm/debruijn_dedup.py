"""Operator 8: removal of long repeated word spans, by a compacted de Bruijn graph.

The windows of LENGTH words are the edges of a de Bruijn graph whose nodes are the windows of one word less. Texts stay at
their homes; edges, known by hash, are joined in buckets (parcels.py):

1. edges: which ones stand in two places;
2. neighbours of these: an edge and the next one are contracted where all occurrences of the first are followed by
   the second and all of the second preceded by the first, that is where their node does not branch. A nonbranching path lies whole
   in every document that holds an edge of it, so it is put together there, and needs no rounds of joins;
3. paths: a digest (BLAKE2, 128 bits) of the words at the source coordinates of every occurrence; a path is repeated if
   all occurrences that begin with its first edge agree in it, and there are two;
4. where they do not, hashes have collided somewhere: every window of these occurrences is compared by its own digest;
5. the coordinates of a document's repeated paths are joined into maximal spans, and these are removed.

Nothing is removed by hash alone. A bucket gets one row per home and distinct edge, however many copies there are.

Defined cases: null or wordless texts have no word; texts under LENGTH words keep all; rows that
repeat id and text are one document and each get its result; rows that share an id
but not the text are told apart by the text's sha256; other columns of the input are ignored.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from hashlib import blake2b

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from contractflow.llm import common, parcels

LENGTH = 35
#: Neighbours of an edge are told apart by 40 bits of their hashes; these stand for none, and for more than one.
_NONE, _MIXED = 0, 1

_EDGES, _MANY, _REPEATED, _NEXT, _SINGLE, _PLACES, _PATHS, _AGREED, _SPANS, _WINDOWS, _OWN, _FOUND = range(12)


@dataclass
class Graph:
    """The documents of a home with their words and edges."""

    home: int
    rows: pa.Table
    document: np.ndarray  # of each row of the home
    data: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    woffsets: np.ndarray
    at: np.ndarray  # first word of each window
    row: np.ndarray  # document of each window
    edge: np.ndarray
    unique: np.ndarray  # sorted edges
    which: np.ndarray  # of them, that of each window

    @staticmethod
    def of(texts: pa.Table, length: int) -> Graph:
        rows, document = parcels.distinct_documents(texts)
        data, offsets = common.utf8(rows.column("text"))
        starts, ends, woffsets = common.word_bounds(data, offsets)
        each = np.maximum(np.diff(woffsets) - length + 1, 0)
        at = np.arange(each.sum()) + np.repeat(woffsets[:-1] - (np.cumsum(each) - each), each)
        edge = np.zeros(0, np.uint64)
        if len(at):
            edge = common.window_hashes(common.word_hashes(data, starts, ends), length)[at]
        unique, which = np.unique(edge, return_inverse=True)
        return Graph(texts.column("home")[0].as_py(), rows, document, data, starts, ends, woffsets, at, np.repeat(np.arange(len(each)), each), edge, unique, which)

    def spread(self, of_windows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Of each distinct edge: the least and the greatest of its windows' values."""
        order = np.argsort(self.which, kind="stable")
        first = np.searchsorted(self.which[order], np.arange(len(self.unique)))
        values = of_windows[order]
        return np.minimum.reduceat(values, first), np.maximum.reduceat(values, first)

    def beside(self) -> np.ndarray:
        """Whether a window is followed by another of its document."""
        follows = np.zeros(len(self.at), bool)
        if len(self.at) > 1:
            follows[:-1] = self.row[1:] == self.row[:-1]
        return follows

    def digests(self, first: np.ndarray, last: np.ndarray) -> np.ndarray:
        """Of each run of words: BLAKE2 of them with one space between, as two numbers."""
        inside = np.zeros(len(self.data) + 1, np.int8)
        np.add.at(inside, self.starts, 1)
        np.subtract.at(inside, self.ends, 1)
        word = np.cumsum(inside[:-1]).astype(bool)
        gap = np.zeros(len(self.data), bool)
        after = self.ends[self.ends < len(self.data)]
        gap[after[~word[after]]] = True
        keep = word | gap
        flat = np.where(word, self.data, 32)[keep].astype(np.uint8)
        place = np.concatenate([[0], np.cumsum(keep)])
        a, b = place[self.starts[first]], place[self.ends[last - 1]]
        view = memoryview(flat.tobytes())
        made = b"".join(blake2b(view[i:j], digest_size=16).digest() for i, j in zip(a.tolist(), b.tolist(), strict=True))
        return np.frombuffer(made, np.uint64).reshape(-1, 2)


def send_edges(length: int, buckets: int) -> Callable[[pa.Table], pa.Table]:
    def run(texts: pa.Table) -> pa.Table:
        g = Graph.of(texts, length)
        if not len(g.edge):
            return parcels.table([])
        many = (np.bincount(g.which, minlength=len(g.unique)) > 1).astype(np.uint8)
        return parcels.table(parcels.to_buckets(g.home, _EDGES, buckets, g.unique, many))

    return run


def _any_of_key(first: np.ndarray, total: int, flags: np.ndarray) -> np.ndarray:
    """Of sorted rows: whether a key has two rows or a row with the flag."""
    size = np.diff(np.concatenate([first, [total]]))
    return np.repeat((size > 1) | (np.maximum.reduceat(flags, first) > 0), size)


def stand_twice(order: np.ndarray, first: np.ndarray, columns: list[np.ndarray]) -> np.ndarray:
    out = np.empty(len(order), np.uint8)
    out[order] = _any_of_key(first, len(order), columns[1][order])
    return out


def send_neighbours(length: int, buckets: int) -> Callable[[pa.Table, pa.Table], pa.Table]:
    def run(texts: pa.Table, notes: pa.Table) -> pa.Table:
        said = parcels.of_kind(notes, _MANY)
        if not said or not texts.num_rows:
            return parcels.table([])
        g = Graph.of(texts, length)
        many = parcels.answers(said, parcels.cuts(g.unique, buckets)).astype(bool)
        follows = g.beside()
        after = np.where(follows, np.roll(g.edge, -1), np.uint64(0))
        before = np.where(np.roll(follows, 1), np.roll(g.edge, 1), np.uint64(0))
        columns = []
        for beside in (after, before):
            low, high = (x[many] for x in g.spread(np.where(beside == 0, np.uint64(_NONE), np.maximum(beside >> np.uint64(24), np.uint64(_MIXED + 1)))))
            value = np.where(low == high, low, np.uint64(_MIXED))
            columns += [value.astype(np.uint32), (value >> np.uint64(32)).astype(np.uint8)]
        rows = parcels.to_buckets(g.home, _NEXT, buckets, g.unique[many], *columns)
        return parcels.table([*rows, parcels.to_home_rows(g.home, _REPEATED, buckets, np.packbits(many))])

    return run


def do_not_branch(order: np.ndarray, first: np.ndarray, columns: list[np.ndarray]) -> np.ndarray:
    """1: one edge follows all occurrences, 2: one stands before all."""
    size = np.diff(np.concatenate([first, [len(order)]]))
    found = np.zeros(len(first), np.uint8)
    for bit, (low, high) in ((1, columns[1:3]), (2, columns[3:5])):
        values = (low | high.astype(np.uint64) << np.uint64(32))[order]
        one = (np.minimum.reduceat(values, first) == np.maximum.reduceat(values, first)) & (values[first] > _MIXED)
        found |= np.where(one, np.uint8(bit), np.uint8(0))
    out = np.empty(len(order), np.uint8)
    out[order] = np.repeat(found, size)
    return out


def send_paths(length: int, buckets: int) -> Callable[[pa.Table, pa.Table], pa.Table]:
    def run(texts: pa.Table, notes: pa.Table) -> pa.Table:
        known = parcels.of_kind(notes, _REPEATED)
        if not known or not texts.num_rows:
            return parcels.table([])
        g = Graph.of(texts, length)
        many = np.unpackbits(parcels.unpacked(known[0][1], "u1")[0], count=len(g.unique)).astype(bool)
        single = np.zeros(len(g.unique), np.uint8)
        single[many] = parcels.answers(parcels.of_kind(notes, _SINGLE), parcels.cuts(g.unique[many], buckets))
        many, single = many[g.which], single[g.which]
        tied = np.zeros(len(g.at), bool)  # to the window after it
        tied[:-1] = g.beside()[:-1] & many[:-1] & many[1:] & (single[:-1] & 1).astype(bool) & (single[1:] & 2).astype(bool)
        first = np.flatnonzero(many & ~np.concatenate([[False], tied[:-1]]))
        last = np.flatnonzero(many & ~tied)
        digest = g.digests(g.at[first], g.at[last] + length)
        # One row for each distinct path of the home; those of one first edge must agree.
        order = np.lexsort((digest[:, 1], digest[:, 0], g.edge[first]))
        key, d = g.edge[first][order], digest[order]
        new = np.concatenate([[True], (key[1:] != key[:-1]) | (d[1:] != d[:-1]).any(axis=1)])
        kind = np.empty(len(first), np.uint32)
        kind[order] = np.cumsum(new) - 1
        count = np.bincount(kind)
        rows = parcels.to_buckets(g.home, _PATHS, buckets, key[new], d[new, 0], d[new, 1], (count > 1).astype(np.uint8))
        return parcels.table([*rows, parcels.to_home_rows(g.home, _PLACES, buckets, g.at[first], g.at[last] + length, kind, key[new])])

    return run


def agree(order: np.ndarray, first: np.ndarray, columns: list[np.ndarray]) -> np.ndarray:
    """1: all paths of one first edge have one digest and stand in two places, 2: not so."""
    a, b = columns[1][order], columns[2][order]
    size = np.diff(np.concatenate([first, [len(order)]]))
    one = (np.minimum.reduceat(a, first) == np.maximum.reduceat(a, first)) & (np.minimum.reduceat(b, first) == np.maximum.reduceat(b, first))
    twice = (size > 1) | (np.maximum.reduceat(columns[3][order], first) > 0)
    out = np.empty(len(order), np.uint8)
    out[order] = np.repeat(np.where(one & twice, np.uint8(1), np.uint8(2)), size)
    return out


def send_windows(length: int, buckets: int) -> Callable[[pa.Table, pa.Table], pa.Table]:
    """Spans of the paths that agree, and the windows of the others."""

    def run(texts: pa.Table, notes: pa.Table) -> pa.Table:
        known = parcels.of_kind(notes, _PLACES)
        if not known or not texts.num_rows:
            return parcels.table([])
        home = texts.column("home")[0].as_py()
        first, last, kind, key = parcels.unpacked(known[0][1], "i8", "i8", "u4", "u8")
        agreed = parcels.answers(parcels.of_kind(notes, _AGREED), parcels.cuts(key, buckets))[kind] == 1
        rows = [parcels.to_home_rows(home, _SPANS, buckets, first[agreed], last[agreed])]
        if not agreed.all():
            g = Graph.of(texts, length)
            each = (last - first - length + 1)[~agreed]
            at = np.arange(each.sum()) + np.repeat(first[~agreed] - (np.cumsum(each) - each), each)
            digest = g.digests(at, at + length)
            order = np.lexsort((digest[:, 1], digest[:, 0]))
            d = digest[order]
            new = np.concatenate([[True], (d[1:] != d[:-1]).any(axis=1)])
            own = np.empty(len(at), np.uint32)
            own[order] = np.cumsum(new) - 1
            rows += parcels.to_buckets(home, _WINDOWS, buckets, d[new, 0], d[new, 1], (np.bincount(own) > 1).astype(np.uint8))
            rows.append(parcels.to_home_rows(home, _OWN, buckets, at, own, d[new, 0]))
        return parcels.table(rows)

    return run


def stand_twice_whole(order: np.ndarray, first: np.ndarray, columns: list[np.ndarray]) -> np.ndarray:
    by = np.lexsort((columns[1], columns[0]))
    a, b = columns[0][by], columns[1][by]
    begins = np.flatnonzero(np.concatenate([[True], (a[1:] != a[:-1]) | (b[1:] != b[:-1])]))
    out = np.empty(len(by), np.uint8)
    out[by] = _any_of_key(begins, len(by), columns[2][by])
    return out


OUTPUT = "doc_id long, did long, dh binary, n_words long, spans array<struct<start:long,end:long>>, kept string"
_SPAN = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
_OUTPUT = pa.schema([("doc_id", pa.int64()), ("did", pa.int64()), ("dh", pa.binary()), ("n_words", pa.int64()), ("spans", _SPAN), ("kept", pa.string())])


def remove(length: int, buckets: int) -> Callable[[pa.Table, pa.Table], pa.Table]:
    def run(texts: pa.Table, notes: pa.Table) -> pa.Table:
        if not texts.num_rows:
            return _OUTPUT.empty_table()
        rows, document = parcels.distinct_documents(texts)
        data, offsets = common.utf8(rows.column("text"))
        _, _, woffsets = common.word_bounds(data, offsets)
        first, last = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for _, payload in parcels.of_kind(notes, _SPANS):
            a, b = parcels.unpacked(payload, "i8", "i8")
            first.append(a)
            last.append(b)
        for _, payload in parcels.of_kind(notes, _OWN):
            at, own, key = parcels.unpacked(payload, "i8", "u4", "u8")
            found = parcels.answers(parcels.of_kind(notes, _FOUND), parcels.cuts(key, buckets))[own].astype(bool)
            first.append(at[found])
            last.append(at[found] + length)
        first, last = np.concatenate(first), np.concatenate(last)
        row = np.searchsorted(woffsets, first, side="right") - 1
        row, first, last = parcels.merged(row, first - woffsets[row], last - woffsets[row])
        bounds = np.searchsorted(row, np.arange(rows.num_rows + 1))
        spans, kept = [], []
        for i in range(rows.num_rows):
            words = data[offsets[i] : offsets[i + 1]].tobytes().split()
            own = list(zip(first[bounds[i] : bounds[i + 1]].tolist(), last[bounds[i] : bounds[i + 1]].tolist(), strict=True))
            for a, b in reversed(own):
                del words[a:b]
            spans.append([{"start": a, "end": b} for a, b in own])
            kept.append(b" ".join(words))
        take = pa.array(document)
        return pa.table([*(texts.column(c) for c in ("doc_id", "did", "dh")), pa.array(np.diff(woffsets)).take(take), pa.array(spans, _SPAN).take(take), pa.array(kept, pa.binary()).cast(pa.string()).take(take)], schema=_OUTPUT)

    return run


def debruijn_dedup(docs: DataFrame, length: int = LENGTH) -> DataFrame:
    """doc_id, did and dh (a row's identity), n_words, spans (start and end of each removed run, in words), kept (words left, joined by one space)."""
    homes, n = parcels.counts_for(docs)
    texts = parcels.at_home(docs, homes)

    def asked(df: DataFrame, ask: int, tell: int, kinds: tuple[str, ...], join: parcels.Join) -> DataFrame:
        return parcels.dealt(df, n).mapInArrow(parcels.joined_on_key(ask, tell, kinds, join), parcels.PARCEL)

    def home_step(notes: DataFrame, step: Callable[[pa.Table, pa.Table], pa.Table], schema: str = parcels.PARCEL) -> DataFrame:
        return texts.groupBy("home").cogroup(notes.groupBy("home")).applyInArrow(parcels.beside(step), schema)

    edges = texts.groupBy("home").applyInArrow(parcels.alone(send_edges(length, n)), parcels.PARCEL)
    repeated = asked(edges, _EDGES, _MANY, ("u1",), stand_twice)
    branches = asked(home_step(repeated, send_neighbours(length, n)), _NEXT, _SINGLE, ("u4", "u1", "u4", "u1"), do_not_branch)
    paths = asked(home_step(branches, send_paths(length, n)), _PATHS, _AGREED, ("u8", "u8", "u1"), agree)
    rest = asked(home_step(paths, send_windows(length, n)), _WINDOWS, _FOUND, ("u8", "u1"), stand_twice_whole)
    return home_step(rest, remove(length, n), OUTPUT)


def op8_debruijn_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = debruijn_dedup(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    removed = F.aggregate("spans", F.lit(0).cast("long"), lambda total, s: total + s["end"] - s["start"])
    return found.select("doc_id", "n_words", removed.alias("n_removed"), F.sha2(F.col("kept").cast("binary"), 256).alias("kept_sha256"))
