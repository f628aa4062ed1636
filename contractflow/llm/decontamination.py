"""Operator 5: benchmark decontamination by canonical templates.

Words of documents and benchmark items are stripped of punctuation and case; numbers, units and
names (capitals inside a sentence) become typed placeholders. Windows of WINDOW such
words are joined by hash, so a question asked again with other numbers or names still
meets its template. What stood in the slots must then be consistent along one alignment of document and
item: one value of the item has one value in the document, and for names the other way round too.

A capital where a sentence begins stands both for a literal word and for a name.

The same windows are also joined by the words as they stand, without punctuation and case, so a literal copy is found
whatever it is made of; its own slots need not be consistent with anything.

Documents send only the windows that a bit table of fixed size, made of the benchmark's windows, lets
through; Spark joins these with the benchmark's windows and picks the join by their size.

A document is contaminated by an item if consistent windows of one alignment cover at
least MIN_WORDS words, or the whole item where it is shorter. Items under
WINDOW words have one window, of all their words; as a template only if they have at least SHORTEST words.

Defined cases: null or wordless texts match nothing; templates with fewer than half
their words literal are left out; an item of one word is found in every document that has the word; repeated rows of
documents or items give the same pair once, a document being an id and a text; null ids are kept as they are; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import groupby

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from contractflow.llm import common

WINDOW = 8
SHORTEST = 4
MIN_WORDS = 13
#: log2 of the bits of the table that documents' windows are held against.
TABLE_BITS = 24
# Units of measure that become placeholders after a number.
UNITS = ("mm", "cm", "m", "km", "mg", "g", "kg", "t", "ml", "l", "s", "sec", "seconds", "min", "minutes", "h", "hours", "days", "weeks", "months", "years", "percent", "%", "dollars", "euros", "usd", "eur", "miles", "feet", "inches", "pounds", "kmh", "mph", "watts", "volts", "degrees")

_LITERAL, _NUMBER, _UNIT, _NAME = 0, 1, 2, 3
_PLACEHOLDER = common.splitmix(np.arange(1, 5, dtype=np.uint64) * np.uint64(0x51A2C3D4E5F60718))
_KEEP = np.zeros(256, bool)
_KEEP[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True
_DIGIT = np.zeros(256, bool)
_DIGIT[48:58] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_ENDS = np.zeros(256, bool)
_ENDS[[ord(c) for c in ".!?:"]] = True


def _word_value(word: str) -> np.uint64:
    data = np.frombuffer(word.encode(), np.uint8)
    return canonical(data, np.array([0, len(data)]))[3][0]


def canonical(data: np.ndarray, offsets: np.ndarray, units: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of each word: template symbol and kind; the words' offsets by document; the words' values (hash without punctuation and case); and which literals may be names, as a sentence begins with them.

    Words of punctuation alone are no words here.
    """
    starts, ends, _ = common.word_bounds(data, offsets)
    kept = _KEEP[data]
    count = np.concatenate([[0], np.cumsum(kept)])
    solid = count[ends] > count[starts]
    last_end = data[ends - 1] if len(ends) else np.zeros(0, np.uint8)
    stop_before = np.ones(len(starts), bool)  # a sentence or line begins here
    if len(starts) > 1:
        lines = np.concatenate([[0], np.cumsum(data == 10)])
        stop_before[1:] = _ENDS[last_end[:-1]] | (lines[starts[1:]] > lines[starts[:-1]])
    doc_first = np.searchsorted(starts, offsets[:-1])
    stop_before[doc_first[doc_first < len(starts)]] = True
    starts, ends, stop_before = starts[solid], ends[solid], stop_before[solid]
    squeezed = _LOWER[data[kept]]
    accents = np.flatnonzero((squeezed[:-1] == 0xC3) & (squeezed[1:] >= 0x80) & (squeezed[1:] <= 0x9E) & (squeezed[1:] != 0x97)) + 1
    squeezed[accents] += 32
    a, b = count[starts], count[ends]
    value = common.word_hashes(squeezed, a, b)
    digits = np.concatenate([[0], np.cumsum(_DIGIT[data[kept]])])
    number = (digits[b] > digits[a]) & (2 * (digits[b] - digits[a]) >= b - a)
    first = data[kept][a] if len(a) else np.zeros(0, np.uint8)
    second = data[kept][np.minimum(a + 1, max(0, len(squeezed) - 1))] if len(a) else first
    capital = ((first >= 65) & (first <= 90)) | ((first == 0xC3) & (second >= 0x80) & (second <= 0x9E))
    small = np.concatenate([[0], np.cumsum((data[kept] >= 97) & (data[kept] <= 122))])
    capital &= small[b] > small[a]  # a text all in capitals has no names
    kind = np.where(number, _NUMBER, np.where(capital & ~stop_before, _NAME, _LITERAL)).astype(np.int8)
    if units is not None and len(value):
        after = np.zeros(len(value), bool)
        after[1:] = number[:-1]
        kind[after & np.isin(value, units) & ~number] = _UNIT
    symbol = np.where(kind == _LITERAL, value, _PLACEHOLDER[kind])
    return symbol, kind, np.searchsorted(starts, offsets), value, (kind == _LITERAL) & capital


def unit_values() -> np.ndarray:
    return np.array([_word_value(u) for u in UNITS if u != "%"], np.uint64)


def window_starts(woffsets: np.ndarray, size: int) -> np.ndarray:
    """First word of each window of size words within a document."""
    each = np.maximum(np.diff(woffsets) - size + 1, 0)
    return np.arange(each.sum()) + np.repeat(woffsets[:-1] - (np.cumsum(each) - each), each)


def templates_of(symbol: np.ndarray, kind: np.ndarray, either: np.ndarray, woffsets: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """First word, hash and names of each window, half of its words literal at least; one for every choice of the words that may be literal or a name, those taken as names a bit each."""
    at = window_starts(woffsets, size)
    literal = np.concatenate([[0], np.cumsum(kind == _LITERAL)])
    left = literal[at + size] - literal[at]
    good = 2 * left >= size
    at, left = at[good], left[good]
    sums = common.prefix_sums(symbol)
    plain, inverse = common.powers(len(sums), 0)
    h = (sums[at + size] - sums[at]) * inverse[at]
    names = np.zeros(len(at), np.int64)
    for j in range(size):
        some = np.flatnonzero(either[at + j] & (2 * (left - 1) >= size))
        if len(some):
            flipped = h[some] + (_PLACEHOLDER[_NAME] - symbol[at[some] + j]) * plain[j]
            h, names = np.concatenate([h, flipped]), np.concatenate([names, names[some] | 1 << j])
            at, left = np.concatenate([at, at[some]]), np.concatenate([left, left[some] - 1])
    return at, common.splitmix(h + np.uint64(size)), names


def literal_windows(value: np.ndarray, woffsets: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """First word and hash of each window's own words, whatever their kinds."""
    at = window_starts(woffsets, size)
    return at, common.splitmix(common.range_hash(common.prefix_sums(value), at, at + size) + np.uint64(0x2545F4914F6CDD1D))


_WINDOWS = pa.schema([("id", pa.int64()), ("dh", pa.binary()), ("hash", pa.int64()), ("at", pa.int64()), ("size", pa.int64()), ("literal", pa.bool_()), ("varied", pa.bool_()), ("words", pa.int64()), ("kinds", pa.binary()), ("values", pa.binary())])


def window_rows(sizes: tuple[int, ...] | None, table: Callable[[], np.ndarray] | None) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Windows of documents (those of the sizes that the table lets through) or of items (no sizes: WINDOW, or all words of a short item): their templates and their own words."""
    units = unit_values()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = table() if table else None
        for batch in batches:
            ids, dh = batch.column("id"), batch.column("dh")
            for a, _, part, offsets in common.chunks(*common.utf8(batch.column("text"))):
                symbol, kind, woffsets, value, either = canonical(part, offsets, units)
                lengths = np.diff(woffsets)
                if sizes is None:
                    todo = {(k, w) for k in (WINDOW, *(int(n) for n in lengths if 0 < n < WINDOW)) for w in (False, True) if w or k >= SHORTEST}
                else:
                    todo = set(sizes)
                for size, literal in sorted(todo):
                    if literal:
                        at, digest = literal_windows(value, woffsets, size)
                        names = np.zeros(len(at), np.int64)
                    else:
                        at, digest, names = templates_of(symbol, kind, either, woffsets, size)
                    row = np.searchsorted(woffsets, at, side="right") - 1
                    if bits is not None:
                        keep = bits[(digest >> np.uint64(64 - TABLE_BITS)).astype(np.int64)]
                    elif size < WINDOW:
                        keep = lengths[row] == size
                    else:
                        keep = np.ones(len(at), bool)
                    at, digest, row, names = at[keep], digest[keep], row[keep], names[keep]
                    if literal and size < WINDOW and len(at):  # one place of a short item is enough
                        first = np.unique(np.stack([row, digest.view(np.int64)], axis=1), axis=0, return_index=True)[1]
                        at, digest, row, names = at[first], digest[first], row[first], names[first]
                    if len(at):
                        place = np.arange(size)
                        kinds = np.where(names[:, None] >> place & 1, _NAME, kind[at[:, None] + place]).astype(np.int8)
                        yield pa.record_batch(
                            [
                                ids.take(pa.array(a + row)),
                                dh.take(pa.array(a + row)),
                                pa.array(digest.view(np.int64)),
                                pa.array(at - woffsets[row]),
                                pa.array(np.full(len(at), size, np.int64)),
                                pa.array(np.full(len(at), literal)),
                                pa.array(names > 0),
                                pa.array(lengths[row]),
                                pa.array([k.tobytes() for k in kinds], pa.binary()),
                                pa.array([value[i : i + size].tobytes() for i in at], pa.binary()),
                            ],
                            schema=_WINDOWS,
                        )

    return run


def consistent_run(matches: list[tuple[int, int, bytes, bytes, bytes]], need: int) -> int:
    """Most words covered by windows of one alignment whose slots agree; each match: place in document, size, kinds, values in item and in document."""
    best = 0
    covered, reach = 0, -1
    forward: dict[tuple[int, int], int] = {}
    backward: dict[int, int] = {}
    # Of the matches at one place, those with the fewest slots ask for least.
    order = sorted(matches, key=lambda m: (m[0], m[1], sum(k != _LITERAL for k in m[2]), m))
    for (at, size), choices in groupby(order, key=lambda m: m[:2]):
        if reach < at:  # a gap: the run starts anew, the slots' values stay
            covered = 0
        for _, _, kinds, item, doc in choices:
            own_f, own_b, fits = {}, {}, True
            for kind, x, y in zip(kinds, np.frombuffer(item, np.uint64).tolist(), np.frombuffer(doc, np.uint64).tolist(), strict=True):
                if kind == _LITERAL:
                    if x != y:  # a hash of two windows
                        fits = False
                        break
                    continue
                if forward.get((kind, x), own_f.get((kind, x), y)) != y or kind == _NAME and backward.get(y, own_b.get(y, x)) != x:
                    fits = False
                    break
                own_f[kind, x] = y
                if kind == _NAME:
                    own_b[y] = x
            if fits:
                break
        if not fits:
            covered, reach, forward, backward = 0, -1, {}, {}
            continue
        forward.update(own_f)
        backward.update(own_b)
        covered += at + size - max(at, reach if covered else at)
        reach = at + size
        best = max(best, covered)
        if best >= need:
            return best
    return best


_FOUND = pa.schema([("doc_id", pa.int64()), ("dh", pa.binary()), ("item_id", pa.int64()), ("words", pa.int64()), ("item_words", pa.int64())])


def contaminated(table: pa.Table, min_words: int) -> pa.RecordBatch:
    """The contaminated pairs among matches that are sorted by document and item."""
    same = [pc.equal(table.column(c).slice(1), table.column(c).slice(0, table.num_rows - 1)).fill_null(False) for c in ("dh", "item_id")]
    ids = table.column("doc_id").fill_null(common.NULL_ID).to_numpy()
    new = np.ones(table.num_rows, bool)
    new[1:] = (ids[1:] != ids[:-1]) | ~same[0].to_numpy(zero_copy_only=False) | ~same[1].to_numpy(zero_copy_only=False)
    pair = np.cumsum(new)
    along = table.column("at").to_numpy() - table.column("item_at").to_numpy()
    # Alignments whose windows are too few to cover what is asked, as those of a phrase that many texts share, are left out at once.
    order = np.lexsort((along, pair))
    first = np.flatnonzero(np.concatenate([[True], (np.diff(pair[order]) != 0) | (np.diff(along[order]) != 0)]))
    words = np.add.reduceat(table.column("size").to_numpy()[order], first)
    enough = np.empty(len(order), bool)
    enough[order] = np.repeat(words, np.diff(np.concatenate([first, [len(order)]]))) >= np.minimum(min_words, table.column("item_words").to_numpy())
    table, pair = table.filter(pa.array(enough)), pair[enough]
    pairs: dict[int, tuple[tuple, dict[tuple[int, int], set]]] = {}
    names = ("doc_id", "dh", "item_id", "item_words", "at", "item_at", "size", "literal", "varied", "kinds", "item_values", "doc_values")
    for k, d, c, i, n, at, item_at, size, literal, varied, kinds, x, y in zip(pair.tolist(), *(table.column(k).to_pylist() for k in names), strict=True):
        pairs.setdefault(k, ((d, c, i, n), {}))[1].setdefault((at - item_at, 2 if literal else int(varied)), set()).add((at, size, kinds, x, y))
    out = []
    for (d, c, i, n), alignments in pairs.values():
        best = 0
        for place in {p for p, _ in alignments}:
            plain, varied, own = (alignments.get((place, k), set()) for k in range(3))
            best = max(best, consistent_run([(at, size, bytes(size), x, y) for at, size, _, x, y in own], 1 << 60))
            # More windows also ask for more of the slots, so each selection counts for itself.
            for some in (plain, plain | varied, plain | varied | own):
                best = max(best, consistent_run(list(some), 1 << 60))
        if best >= min(min_words, n):
            out.append((d, c, i, best, n))
    return pa.RecordBatch.from_pylist([dict(zip(_FOUND.names, r, strict=True)) for r in out], schema=_FOUND)


def judge(min_words: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Matches sorted by document and item, a few pairs at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for batch in batches:
            if not batch.num_rows:
                continue
            last = batch.num_rows - 1
            pair = [batch.column(c)[last] for c in ("doc_id", "dh", "item_id")]
            here = [pc.is_null(batch.column(c)) if v.as_py() is None else pc.fill_null(pc.equal(batch.column(c), v), False) for c, v in zip(("doc_id", "dh", "item_id"), pair, strict=True)]
            begins = pc.index(pc.and_(pc.and_(*here[:2]), here[2]), True).as_py()
            if begins:  # all that stands before the last pair is whole
                yield contaminated(pa.Table.from_batches([*held, batch.slice(0, begins)]), min_words)
                held = []
            held.append(batch.slice(begins))
        if held:
            yield contaminated(pa.Table.from_batches(held), min_words)

    return run


def decontamination(docs: DataFrame, items: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """doc_id, dh (sha256 of the text), item_id, words (of the document that consistent windows cover), item_words: one row per contaminated document and item."""
    spark = docs.sparkSession
    kinds = "id long, dh binary, hash long, at long, size long, literal boolean, varied boolean, words long, kinds binary, values binary"
    templates = common.checkpointed(items.select(F.col("item_id").cast("long").alias("id"), F.lit(b"").alias("dh"), F.coalesce("text", F.lit("")).alias("text")).mapInArrow(window_rows(None, None), kinds).distinct())
    sizes = tuple(sorted((r["size"], r["literal"]) for r in templates.select("size", "literal").distinct().collect()))
    # The table has 2**TABLE_BITS bits however many windows there are; a fuller one only lets more through to the join.
    slots = templates.select(F.shiftrightunsigned("hash", 64 - TABLE_BITS).cast("int").alias("slot")).distinct().toArrow().column("slot").to_numpy()
    bits = np.zeros(1 << TABLE_BITS, bool)
    bits[slots.astype(np.int64)] = True
    shared = spark.sparkContext.broadcast(np.packbits(bits))
    found = docs.select(F.col("doc_id").cast("long").alias("id"), common.identity(F.col("text")).alias("dh"), F.coalesce("text", F.lit("")).alias("text")).mapInArrow(window_rows(sizes, lambda: np.unpackbits(shared.value).view(bool)), kinds)
    d, t = found.alias("d"), templates.alias("t")
    matched = d.join(t, (F.col("d.hash") == F.col("t.hash")) & (F.col("d.size") == F.col("t.size")) & (F.col("d.literal") == F.col("t.literal"))).select(
        F.col("d.id").alias("doc_id"),
        F.col("d.dh").alias("dh"),
        F.col("t.id").alias("item_id"),
        F.col("t.words").alias("item_words"),
        F.col("d.at").alias("at"),
        F.col("t.at").alias("item_at"),
        F.col("d.size").alias("size"),
        F.col("d.literal").alias("literal"),
        (F.col("d.varied") | F.col("t.varied")).alias("varied"),
        F.col("d.kinds").alias("kinds"),
        F.col("t.values").alias("item_values"),
        F.col("d.values").alias("doc_values"),
    )
    pair = ("doc_id", "dh", "item_id")
    return matched.repartition(*pair).sortWithinPartitions(*pair).mapInArrow(judge(min_words), "doc_id long, dh binary, item_id long, words long, item_words long")


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontamination(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet")).drop("dh")
