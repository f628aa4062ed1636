"""Operator 7: removal of bytes that stand earlier in the corpus, by prefix-free parsing.

A rolling hash of GRAM bytes picks the triggers: the least hash in each window of LENGTH bytes, so that equal windows have
equal triggers at equal places. The windows of one trigger, side by side, form a phrase; its text is an entry of the dictionary,
and a document is parsed into the entries that it is made of. Texts stay at their homes, and entries meet
in the buckets of their triggers (parcels.py):

1. parse: each home's distinct entries, known by trigger and digest (BLAKE2 of the entry's bytes), with their least place. All places of an entry but
   the least of the corpus are settled: every window of theirs stands earlier.
2. order: the entries of one trigger that differ. What stands before the trigger (the suffixes of the dictionary that end there) and what follows it (the
   parse from there on) are each put in order, with the lengths that neighbours share. The pair of ranks is the place of a window in the order of
   the corpus: equal windows are neighbours, and all but the least are settled.
   The order needs no more of the parse than LENGTH bytes, so it is had by one sort of these bytes, not by doubling ranks.
3. hot triggers, with more than HOT entries, or more than HOT_AT_HOME in one home: their windows are dealt one by one, by their own digests
   of 128 bits, to all buckets. A home sends a bucket at most HOT_AT_HOME entries of one trigger.
4. the settled windows of a document are joined into maximal runs, and these are removed.

Defined cases: a null text is empty; texts under LENGTH bytes keep all; a null doc_id
comes before all others; rows that repeat id and text are one document and each get its
result; rows that share an id but not the text are ordered by the first four bytes of their text's sha256, then by home; other columns of the input are ignored.
A very long text is parsed CHUNK bytes at a time; its windows are the same.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from contractflow.llm import common, parcels

LENGTH = 100
GRAM = 32
#: Entries of a trigger that are ordered in one task; windows of triggers with more are dealt by themselves.
HOT = 256
HOT_AT_HOME = 32
CHUNK = 1 << 18

_ENTRIES, _SAID, _PARSE, _SPANS, _DIFFERENT, _WINDOWS, _EARLIER, _OWN = range(8)
_EARLIER_ENTRY, _DIFFERS, _IS_HOT = 1, 2, 4


def phrases(data: np.ndarray, offsets: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, ...]:
    """Of each phrase: document, first window, number of windows, bytes left of the trigger, trigger hash."""
    n, lengths = len(data), np.diff(offsets)
    if n < length or lengths.max() < length:
        return tuple(np.zeros(0, t) for t in (np.int64, np.int64, np.int64, np.int64, np.uint64))
    hashes = common.range_hash(common.prefix_sums(common.byte_symbols(data)), np.arange(n - gram + 1), np.arange(gram, n + 1))
    bits = np.uint64(max(20, n.bit_length()))
    least = (hashes >> bits << bits) | np.arange(n - gram + 1).astype(np.uint64)
    wide, width = length - gram + 1, 1
    while 2 * width <= wide:
        least = np.minimum(least[:-width], least[width:])
        width *= 2
    if width < wide:
        least = np.minimum(least[: len(least) - (wide - width)], least[wide - width :])
    place = (least & ((np.uint64(1) << bits) - np.uint64(1))).astype(np.int64)
    each = np.maximum(lengths - length + 1, 0)
    window = np.arange(each.sum()) + np.repeat(offsets[:-1] - (np.cumsum(each) - each), each)
    row = np.repeat(np.arange(len(lengths)), each)
    place = place[window]
    first = np.flatnonzero(np.concatenate([[True], (np.diff(place) != 0) | (np.diff(row) != 0)]))
    count = np.diff(np.concatenate([first, [len(window)]]))
    start, place, row = window[first], place[first], row[first]
    return row, start, count, place - start, hashes[place]


def parse(data: np.ndarray, offsets: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, ...]:
    """Of each phrase of all documents: document, first window and number of windows, bytes left of the trigger, trigger, digest; in the order of the text."""
    made: list[tuple[np.ndarray, ...]] = []
    view = memoryview(data.tobytes())

    def add(low: int, at: np.ndarray, first_row: int, one: bool) -> None:
        row, start, count, left, trigger = phrases(data[low : low + int(at[-1])], at, length, gram)
        start = start + low
        ends = start + count + (length - 1)
        digest = b"".join(blake2b(view[a:b], digest_size=8, salt=d.to_bytes(2, "little")).digest() for a, b, d in zip(start.tolist(), ends.tolist(), left.tolist(), strict=True))
        made.append((first_row + (0 * row if one else row), start, count, left, trigger, np.frombuffer(digest, np.uint64)))

    for a, b, part, at in common.chunks(data, offsets, CHUNK):
        if len(part) <= 2 * CHUNK:
            add(int(offsets[a]), at, a, False)
        else:  # one long document: windows that begin in each chunk
            for low in range(0, len(part) - length + 1, CHUNK):
                size = min(CHUNK + length - 1, len(part) - low)
                add(int(offsets[a]) + low, np.array([0, size]), a, True)
    return tuple(np.concatenate(c) for c in zip(*made, strict=True)) if made else tuple(np.zeros(0, t) for t in (np.int64,) * 4 + (np.uint64,) * 2)


def new_of(*keys: np.ndarray) -> np.ndarray:
    """True where a row of sorted keys differs from the one before."""
    new = np.ones(len(keys[0]), bool)
    if len(new) > 1:
        new[1:] = np.logical_or.reduce([k[1:] != k[:-1] for k in keys])
    return new


def document_keys(rows: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """What orders documents: did, and the first bytes of dh."""
    return rows.column("did").to_numpy(), np.array([int.from_bytes(d[:4], "big") for d in rows.column("dh").to_pylist()], np.uint32)


def send_entries(length: int, gram: int, buckets: int, hot_at_home: int) -> Callable[[pa.Table], pa.Table]:
    def run(texts: pa.Table) -> pa.Table:
        home = texts.column("home")[0].as_py()
        rows, _ = parcels.distinct_documents(texts)
        data, offsets = common.utf8(rows.column("text"))
        row, start, count, left, trigger, digest = parse(data, offsets, length, gram)
        if not len(row):
            return parcels.table([])
        order = np.lexsort((np.arange(len(row)), digest, trigger))
        new = new_of(trigger[order], digest[order])
        least, again = order[new], order[~new]
        _, low, high = parcels.merged(row[again], start[again], start[again] + count[again] + (length - 1))
        did, dh = document_keys(rows)
        # Of a trigger that is hot here, the first entry tells its bucket so.
        begins = np.flatnonzero(new_of(trigger[least]))
        size = np.diff(np.concatenate([begins, [len(least)]]))
        hot = np.repeat(size > hot_at_home, size)
        asks = ~hot
        asks[begins] = True
        some = least[asks]
        sent = parcels.to_buckets(home, _ENTRIES, buckets, trigger[some], digest[some], did[row[some]], dh[row[some]], (start - offsets[row])[some].astype(np.uint32), hot[asks].astype(np.uint8))
        notes = [
            parcels.to_home_rows(home, _SPANS, buckets, low, high),
            parcels.to_home_rows(home, _PARSE, buckets, parcels.cuts(trigger[some], buckets), asks, hot, *(parcels.planes(x) for x in (start[least], count[least].astype(np.uint16), left[least].astype(np.uint16)))),
        ]
        return parcels.table([*sent, *notes])

    return run


def order_entries(hot: int) -> parcels.Join:
    def join(_: np.ndarray, __: np.ndarray, columns: list[np.ndarray]) -> np.ndarray:
        trigger, digest, did, dh, start, hot_there = columns
        order = np.lexsort((start, dh, did, digest, trigger))
        t, d = trigger[order], digest[order]
        new_entry, new_trigger = new_of(t, d), new_of(t)
        begins, of_trigger = np.flatnonzero(new_trigger), np.cumsum(new_trigger) - 1
        entries = np.add.reduceat(new_entry.astype(np.int64), begins)[of_trigger]
        is_hot = (entries > hot) | (np.maximum.reduceat(hot_there[order], begins)[of_trigger] > 0)
        said = np.where(~new_entry, _EARLIER_ENTRY, np.where(is_hot, _IS_HOT, np.where(entries == 1, 0, _DIFFERS))).astype(np.uint8)
        out = np.empty(len(order), np.uint8)
        out[order] = said
        return out

    return join


def spread(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """All places of ranges, one range behind the other."""
    return np.arange(size.sum()) + np.repeat(start - (np.cumsum(size) - size), size)


def gram_hashes(data: np.ndarray, at: np.ndarray, gram: int) -> np.ndarray:
    """The rolling hash of the bytes at some places."""
    flat = data[spread(at, np.full(len(at), gram))]
    ends = np.arange(1, len(at) + 1) * gram
    return common.range_hash(common.prefix_sums(common.byte_symbols(flat)), ends - gram, ends)


def send_different(length: int, gram: int, buckets: int) -> Callable[[pa.Table, pa.Table], pa.Table]:
    """Settled entries as spans; of those that differ from others of their trigger, their bytes; of hot triggers, their windows."""

    def run(texts: pa.Table, notes: pa.Table) -> pa.Table:
        known = parcels.of_kind(notes, _PARSE)
        if not known or not texts.num_rows:
            return parcels.table([])
        home = texts.column("home")[0].as_py()
        at, asks, hot, *flat = parcels.unpacked(known[0][1], "i8", "?", "?", "u1", "u1", "u1")
        start, count, left = (parcels.from_planes(x, k).astype(np.int64) for x, k in zip(flat, ("i8", "u2", "u2"), strict=True))
        said = np.zeros(len(asks), np.uint8)
        said[asks] = parcels.answers(parcels.of_kind(notes, _SAID), at)
        said[hot] = _IS_HOT
        out = [(home % buckets, home, _SPANS, home, p) for _, p in parcels.of_kind(notes, _SPANS)]
        gone = said == _EARLIER_ENTRY
        out.append(parcels.to_home_rows(home, _SPANS, buckets, start[gone], (start + count)[gone] + (length - 1)))
        if (said > _EARLIER_ENTRY).any():
            rows, _ = parcels.distinct_documents(texts)
            data, offsets = common.utf8(rows.column("text"))
            did, dh = document_keys(rows)
            some = np.flatnonzero(said == _DIFFERS)
            if len(some):
                trigger = gram_hashes(data, start[some] + left[some], gram)
                order = np.argsort(trigger, kind="stable")
                some, trigger = some[order], trigger[order]
                row = np.searchsorted(offsets, start[some], side="right") - 1
                size = count[some] + (length - 1)
                ends = np.concatenate([[0], np.cumsum(size)])
                flat = data[spread(start[some], size)]
                cut = parcels.cuts(trigger, buckets)
                for b in np.flatnonzero(np.diff(cut)).tolist():
                    s = slice(cut[b], cut[b + 1])
                    out.append((b, home, _DIFFERENT, home, parcels.packed(trigger[s], did[row[s]], dh[row[s]], (start[some] - offsets[row])[s].astype(np.uint32), start[some[s]], count[some[s]].astype(np.uint16), left[some[s]].astype(np.uint16), flat[ends[cut[b]] : ends[cut[b + 1]]])))
            some = np.flatnonzero(said == _IS_HOT)
            if len(some):
                window = np.sort(spread(start[some], count[some]))
                view = memoryview(data.tobytes())
                digest = np.frombuffer(b"".join(blake2b(view[i : i + length], digest_size=16).digest() for i in window.tolist()), np.uint64).reshape(-1, 2)
                order = np.lexsort((window, digest[:, 1], digest[:, 0]))
                a, b, window = digest[order, 0], digest[order, 1], window[order]
                new = new_of(a, b)
                out.append(parcels.to_home_rows(home, _SPANS, buckets, *parcels.merged(np.zeros(int((~new).sum()), np.int64), window[~new], window[~new] + length)[1:]))
                a, b, window = a[new], b[new], window[new]
                row = np.searchsorted(offsets, window, side="right") - 1
                out += parcels.to_buckets(home, _WINDOWS, buckets, a, b, did[row], dh[row], (window - offsets[row]).astype(np.uint32))
                out.append(parcels.to_home_rows(home, _OWN, buckets, parcels.cuts(a, buckets), window))
        return parcels.table(out)

    return run


def in_order(trigger: np.ndarray, symbols: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order of rows by trigger and bytes, and how many bytes each shares with the one before (-1: other trigger)."""
    n, width = symbols.shape
    whole = np.ascontiguousarray(np.concatenate([trigger.astype(">u8").view(np.uint8).reshape(n, 8), symbols], axis=1))
    order = np.argsort(whole.view(f"S{whole.shape[1]}").ravel(), kind="stable")
    same = np.zeros(n, np.int64) - 1
    t, s = trigger[order], symbols[order]
    differs = s[1:] != s[:-1]
    shared = np.where(differs.any(axis=1), differs.argmax(axis=1), width)
    same[1:] = np.where(t[1:] == t[:-1], shared, -1)
    return order, same


def later_windows(length: int, trigger: np.ndarray, count: np.ndarray, left: np.ndarray, begin: np.ndarray, symbols: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Entry, first and last (exclusive) byte of the runs of windows that an entry before it, of the same trigger, holds too.

    Entries are sorted by trigger and place. A window that begins d bytes left of the trigger is a suffix of d bytes of what stands before it,
    and a prefix of length - d bytes of the parse after it; neighbours in either order that share as much are of one class.
    """
    n, span = len(trigger), count + (length - 1)
    low, deep = left - count + 1, int(left.max()) + 1
    mark = np.zeros((n, deep), bool)

    def side(width: int, at: np.ndarray, room: np.ndarray, sign: int) -> tuple[np.ndarray, np.ndarray]:
        step = np.arange(width)
        cells = symbols[np.clip(at[:, None] + sign * step, 0, len(symbols) - 1)]
        cells[step[None, :] >= room[:, None]] = 0
        return in_order(trigger, cells)

    suffix_order, suffix_shared = side(max(1, deep - 1), begin + left - 1, left, -1)
    parse_order, parse_shared = side(length, begin + left, span - left, 1)
    suffix, following = np.empty(n, np.int64), np.empty(n, np.int64)
    for d in range(deep):
        valid = np.flatnonzero((low <= d) & (d <= left))
        if len(valid) < 2:
            continue
        suffix[suffix_order] = np.cumsum(suffix_shared < d)
        following[parse_order] = np.cumsum(parse_shared < length - d)
        key = suffix[valid] * (n + 1) + following[valid]
        by = np.argsort(key, kind="stable")
        mark[valid[by[~new_of(key[by])]], d] = True
    padded = np.zeros((n, deep + 2), np.int8)
    padded[:, 1:-1] = mark
    change = np.diff(padded, axis=1)
    entry, near = np.nonzero(change == 1)
    far = np.nonzero(change == -1)[1]
    return entry, left[entry] - (far - 1), left[entry] - near + length


def order_different(length: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The entries of a bucket that differ, trigger by trigger; other rows pass on."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[int, list[np.ndarray]]] = []
        for batch in batches:
            own = batch.column("kind").to_numpy() == _DIFFERENT
            yield batch.filter(pa.array(~own))
            held += [(r["home"], parcels.unpacked(r["payload"], "u8", "i8", "u4", "u4", "i8", "u2", "u2", "u1")) for r in batch.filter(pa.array(own)).to_pylist()]
        if not held:
            return
        held.sort(key=lambda h: h[0])
        home = np.repeat([h for h, _ in held], [len(c[0]) for _, c in held])
        trigger, did, dh, place, start, count, left, flat = (np.concatenate([c[k] for _, c in held]) for k in range(8))
        count, left = count.astype(np.int64), left.astype(np.int64)
        size = count + (length - 1)
        begin = np.cumsum(size) - size
        order = np.lexsort((place + left, home, dh, did, trigger))
        firsts = np.flatnonzero(new_of(trigger[order]))
        at = 0
        while at < len(order):  # whole triggers, about 20,000 entries at a time
            end = firsts[firsts >= at + 20_000]
            end = int(end[0]) if len(end) else len(order)
            some, at = order[at:end], end
            symbols = flat[spread(begin[some], size[some])]
            entry, low, high = later_windows(length, trigger[some], count[some], left[some], np.cumsum(size[some]) - size[some], symbols)
            owner, low, high = home[some[entry]], start[some[entry]] + low, start[some[entry]] + high
            by = np.argsort(owner, kind="stable")
            cut = np.flatnonzero(np.diff(owner[by])) + 1
            rows = [(int(owner[p[0]]), int(owner[p[0]]), _SPANS, -1, parcels.packed(low[p], high[p])) for p in np.split(by, cut) if len(p)]
            if rows:
                yield from parcels.table(rows).to_batches()

    return run


def first_windows(_: np.ndarray, __: np.ndarray, columns: list[np.ndarray]) -> np.ndarray:
    """1: a window stands earlier elsewhere."""
    a, b, did, dh, start = columns
    order = np.lexsort((start, dh, did, b, a))
    out = np.empty(len(order), np.uint8)
    out[order] = ~new_of(a[order], b[order])
    return out


OUTPUT = "doc_id long, did long, dh binary, n_bytes long, spans array<struct<start:long,end:long>>, kept binary"
_SPAN = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
_OUTPUT = pa.schema([("doc_id", pa.int64()), ("did", pa.int64()), ("dh", pa.binary()), ("n_bytes", pa.int64()), ("spans", _SPAN), ("kept", pa.binary())])


def remove(length: int) -> Callable[[pa.Table, pa.Table], pa.Table]:
    def run(texts: pa.Table, notes: pa.Table) -> pa.Table:
        if not texts.num_rows:
            return _OUTPUT.empty_table()
        rows, document = parcels.distinct_documents(texts)
        data, offsets = common.utf8(rows.column("text"))
        low, high = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for _, payload in parcels.of_kind(notes, _SPANS):
            a, b = parcels.unpacked(payload, "i8", "i8")
            low.append(a)
            high.append(b)
        for _, payload in parcels.of_kind(notes, _OWN):
            at, window = parcels.unpacked(payload, "i8", "i8")
            found = parcels.answers(parcels.of_kind(notes, _EARLIER), at).astype(bool)
            low.append(window[found])
            high.append(window[found] + length)
        low, high = np.concatenate(low), np.concatenate(high)
        row = np.searchsorted(offsets, low, side="right") - 1
        row, low, high = parcels.merged(row, low - offsets[row], high - offsets[row])
        bounds = np.searchsorted(row, np.arange(rows.num_rows + 1))
        spans, kept = [], []
        for i in range(rows.num_rows):
            part = data[offsets[i] : offsets[i + 1]].tobytes()
            own = list(zip(low[bounds[i] : bounds[i + 1]].tolist(), high[bounds[i] : bounds[i + 1]].tolist(), strict=True))
            spans.append([{"start": a, "end": b} for a, b in own])
            borders = [0, *(x for s in own for x in s), len(part)]
            kept.append(b"".join(part[a:b] for a, b in zip(borders[::2], borders[1::2], strict=True)))
        take = pa.array(document)
        return pa.table([*(texts.column(c) for c in ("doc_id", "did", "dh")), pa.array(np.diff(offsets)).take(take), pa.array(spans, _SPAN).take(take), pa.array(kept, pa.binary()).take(take)], schema=_OUTPUT)

    return run


def prefix_free_dedup(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, hot: int = HOT) -> DataFrame:
    """doc_id, did and dh (a row's identity), n_bytes, spans (start and end of each removed run, in bytes), kept (binary)."""
    homes, n = parcels.counts_for(docs)
    texts = parcels.at_home(docs, homes)

    def home_step(notes: DataFrame, step: Callable[[pa.Table, pa.Table], pa.Table], schema: str = parcels.PARCEL) -> DataFrame:
        return texts.groupBy("home").cogroup(notes.groupBy("home")).applyInArrow(parcels.beside(step), schema)

    entries = texts.groupBy("home").applyInArrow(parcels.alone(send_entries(length, gram, n, min(hot, HOT_AT_HOME))), parcels.PARCEL)
    known = parcels.dealt(entries, n).mapInArrow(parcels.joined_on_key(_ENTRIES, _SAID, ("u8", "i8", "u4", "u4", "u1"), order_entries(hot)), parcels.PARCEL)
    different = parcels.dealt(home_step(known, send_different(length, gram, n)), n)
    entries_in_order, windows = order_different(length), parcels.joined_on_key(_WINDOWS, _EARLIER, ("u8", "i8", "u4", "u4"), first_windows)

    def settle(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from windows(entries_in_order(batches))  # in one Python worker

    settled = different.mapInArrow(settle, parcels.PARCEL)
    return home_step(settled, remove(length), OUTPUT)


def op7_prefix_free_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = prefix_free_dedup(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return found.select(
        "doc_id",
        "n_bytes",
        (F.col("n_bytes") - F.length("kept")).cast("long").alias("n_removed"),
        F.size("spans").cast("long").alias("n_spans"),
        F.sha2("kept", 256).alias("kept_sha256"),
    )
