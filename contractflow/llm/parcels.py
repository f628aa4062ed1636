"""Packed rows between homes, which hold whole texts, and buckets, which hold what many homes ask about one hash.

A home sends each bucket one parcel of sorted keys; the bucket joins the parcels of all homes on the key and sends an
answer for each key back, in the order in which they came. So neither side ships coordinates: a home knows them.
"""

from __future__ import annotations

import contextlib
import ctypes
from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from contractflow.llm import common

PARCEL = "place long, home long, kind int, sender long, payload binary"
SCHEMA = pa.schema([("place", pa.int64()), ("home", pa.int64()), ("kind", pa.int32()), ("sender", pa.int64()), ("payload", pa.binary())])
#: Bytes of a table's files whose texts share a home.
HOME_BYTES = 3 << 20
#: Keys that a bucket joins at a time.
KEYS = 200_000


def packed(*arrays: np.ndarray) -> bytes:
    """Arrays one behind the other, after their sizes in bytes."""
    return np.array([len(arrays), *(a.nbytes for a in arrays)], np.int64).tobytes() + b"".join(np.ascontiguousarray(a).tobytes() for a in arrays)


def unpacked(payload: bytes, *kinds: str) -> list[np.ndarray]:
    n = int(np.frombuffer(payload, np.int64, 1)[0])
    sizes, at, out = np.frombuffer(payload, np.int64, n, 8).tolist(), 8 * (n + 1), []
    for kind, size in zip(kinds, sizes, strict=True):
        out.append(np.frombuffer(payload, kind, size // np.dtype(kind).itemsize, at))
        at += size
    return out


def planes(numbers: np.ndarray) -> np.ndarray:
    """The first bytes of all numbers, then the second ones: what is alike stands together, and the shuffle's compression finds it."""
    return np.ascontiguousarray(numbers).view(np.uint8).reshape(len(numbers), -1).T.copy().ravel()


def from_planes(flat: np.ndarray, kind: str) -> np.ndarray:
    size = np.dtype(kind).itemsize
    return np.ascontiguousarray(flat.reshape(size, -1).T).view(kind).ravel()


def coded(keys: np.ndarray) -> np.ndarray:
    """Sorted keys by their differences, whose high bytes are zeros."""
    return planes(np.diff(keys, prepend=np.uint64(0)))


def decoded(flat: np.ndarray) -> np.ndarray:
    return np.cumsum(from_planes(flat, "u8"), dtype=np.uint64)


def table(rows: Sequence[tuple[int, int, int, int, bytes]]) -> pa.Table:
    """Parcels as a table of small batches."""
    made = [pa.record_batch([pa.array(c, f.type) for c, f in zip(zip(*rows[low : low + 64], strict=True), SCHEMA, strict=True)], schema=SCHEMA) for low in range(0, len(rows), 64)]
    return pa.Table.from_batches(made, SCHEMA)


def cuts(keys: np.ndarray, buckets: int) -> np.ndarray:
    """Where the keys (sorted uint64) of each bucket begin; buckets are ranges of keys, as even as hashes are."""
    first = [-(-(b << 64) // buckets) for b in range(1, buckets)]
    return np.concatenate([[0], np.searchsorted(keys, np.array(first, np.uint64)), [len(keys)]])


def to_buckets(home: int, kind: int, buckets: int, keys: np.ndarray, *columns: np.ndarray) -> list[tuple[int, int, int, int, bytes]]:
    """Sorted keys and what goes with each, as one parcel for each bucket."""
    at = cuts(keys, buckets)
    return [(b, home, kind, home, packed(coded(keys[at[b] : at[b + 1]]), *(planes(c[at[b] : at[b + 1]]) for c in columns))) for b in np.flatnonzero(np.diff(at)).tolist()]


def answers(rows: Sequence[tuple[int, bytes]], at: np.ndarray) -> np.ndarray:
    """The answers (sender, payload) to sorted keys whose cuts are given, 0 where a bucket had nothing to say."""
    out = np.zeros(int(at[-1]), np.uint8)
    for sender, payload in rows:
        out[at[sender] : at[sender + 1]] = unpacked(payload, "u1")[0]
    return out


def trim() -> None:
    """Gives what this worker holds but does not use back to the system: it may idle beside others."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # only glibc has it
        ctypes.CDLL(None).malloc_trim(0)


def alone(step: Callable[[pa.Table], pa.Table]) -> Callable[[pa.Table], pa.Table]:
    """A step of a home that gives its memory back when it is done."""

    def run(texts: pa.Table) -> pa.Table:
        made = step(texts)
        trim()
        return made

    return run


def beside(step: Callable[[pa.Table, pa.Table], pa.Table]) -> Callable[[pa.Table, pa.Table], pa.Table]:
    """The same for a step that reads notes too."""

    def run(texts: pa.Table, notes: pa.Table) -> pa.Table:
        made = step(texts, notes)
        trim()
        return made

    return run


Join = Callable[[np.ndarray, np.ndarray, list[np.ndarray]], np.ndarray]


def joined_on_key(asked: int, told: int, kinds: Sequence[str], join: Join) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Joins the parcels of kind `asked` (keys and columns of `kinds`) on their keys, KEYS at a time; other rows pass on to their homes.

    join gets the rows' order by key, the first of each key in that order, and the columns, whose rows stand
    in the order of their homes; it returns an answer (one byte) for each row.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[tuple[int, list[np.ndarray]]]] = {}
        for batch in batches:
            own = batch.column("kind").to_numpy() == asked
            place, home, payload = batch.column("place").to_numpy(), batch.column("home").to_numpy(), batch.column("payload")
            others = np.flatnonzero(~own)
            for low in range(0, len(others), 64):  # in small batches, as a large one costs both sides its size again
                yield batch.take(pa.array(others[low : low + 64]))
            for i in np.flatnonzero(own).tolist():
                keys, *columns = unpacked(payload[i].as_buffer(), *["u1"] * (len(kinds) + 1))
                held.setdefault(int(place[i]), []).append((int(home[i]), [decoded(keys), *(from_planes(c, k) for c, k in zip(columns, kinds, strict=True))]))
            del batch, payload
        for place, parcels in held.items():
            parcels.sort(key=lambda p: p[0])
            replies = [np.zeros(len(p[0]), np.uint8) for _, p in parcels]
            total = sum(map(len, replies))
            width = len(parcels[0][1])
            steps = max(1, total // KEYS)
            low, high = min(p[0][0] for _, p in parcels), max(p[0][-1] for _, p in parcels)
            edges = [int(low) + (int(high) - int(low) + 1) * k // steps for k in range(steps)]
            bounds = [np.concatenate([np.searchsorted(p[0], np.array(edges, np.uint64)), [len(p[0])]]) for _, p in parcels]
            for k in range(steps):
                parts = [(i, slice(b[k], b[k + 1])) for i, b in enumerate(bounds) if b[k + 1] > b[k]]
                if not parts:
                    continue
                columns = [np.concatenate([parcels[i][1][c][s] for i, s in parts]) for c in range(width)]
                order = np.argsort(columns[0], kind="stable")
                keys = columns[0][order]
                first = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
                said = join(order, first, columns)
                ends = np.cumsum([s.stop - s.start for _, s in parts])
                for (i, s), a in zip(parts, np.split(said, ends[:-1]), strict=True):
                    replies[i][s] = a
            for low_row in range(0, len(parcels), 200):
                some = [(h, h, told, place, packed(r)) for (h, _), r in zip(parcels[low_row : low_row + 200], replies[low_row : low_row + 200], strict=True) if r.any()]
                if some:
                    yield from table(some).to_batches()
        held.clear()
        trim()

    return run


def to_home_rows(home: int, kind: int, buckets: int, *arrays: np.ndarray) -> tuple[int, int, int, int, bytes]:
    """A note of a home to itself; it travels by way of a bucket, as the other parcels do."""
    return (home % buckets, home, kind, home, packed(*arrays))


def dealt(df: DataFrame, buckets: int) -> DataFrame:
    """Each parcel in the task of its bucket."""
    return df.repartitionById(buckets, F.pmod("place", F.lit(buckets)).cast("int"))


def at_home(docs: DataFrame, homes: int) -> DataFrame:
    """home, doc_id, did, dh and text (binary) of every row; copies of a row share a home."""
    rows = common.identified(docs)
    return rows.select(F.pmod(F.xxhash64("did", "dh"), F.lit(homes)).alias("home"), "doc_id", "did", "dh", F.col("text").cast("binary").alias("text"))


def counts_for(docs: DataFrame) -> tuple[int, int]:
    """Homes and buckets for docs, by their bytes and the session's tasks."""
    n = common.parts(docs)
    return max(n, -(-common.known_bytes(docs) // HOME_BYTES)), n


def of_kind(notes: pa.Table, kind: int) -> list[tuple[int, bytes]]:
    """Senders and payloads of the parcels of one kind."""
    some = notes.filter(pc.equal(notes.column("kind"), kind))
    return list(zip(some.column("sender").to_pylist(), some.column("payload").to_pylist(), strict=True))


def distinct_documents(texts: pa.Table) -> tuple[pa.Table, np.ndarray]:
    """The rows of a home that are documents of their own, by did and dh, and the document of each row."""
    order = pc.sort_indices(texts.select(["did", "dh"]), [("did", "ascending"), ("dh", "ascending")])
    sorted_rows = texts.select(["did", "dh"]).take(order)
    did, dh = sorted_rows.column("did").to_numpy(), sorted_rows.column("dh").to_pylist()
    new = np.ones(len(did), bool)
    new[1:] = (did[1:] != did[:-1]) | np.array([a != b for a, b in zip(dh[1:], dh[:-1], strict=True)], bool)
    document = np.empty(len(did), np.int64)
    document[order.to_numpy()] = np.cumsum(new) - 1
    return texts.take(order.filter(pa.array(new))), document


def merged(row: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Overlapping or touching spans of each document, joined into maximal runs."""
    if not len(row):
        return row, start, end
    order = np.lexsort((start, row))
    row, start, end = row[order], start[order], end[order]
    wide = np.int64(max(1, int(end.max()) + 1))
    reach = np.maximum.accumulate(end + row * (2 * wide)) - row * (2 * wide)
    new = np.ones(len(row), bool)
    new[1:] = (start[1:] > reach[:-1]) | (row[1:] != row[:-1])
    first = np.flatnonzero(new)
    return row[first], start[first], reach[np.concatenate([first[1:] - 1, [len(row) - 1]])]
