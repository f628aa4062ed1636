"""Shared kernels of the corpus operators: checkpoints, row identity, text chunks, word, window and range hashes.

All numpy kernels work on a few MB of text at a time, so an executor's Python
worker needs the same memory whatever the size of its partition.
"""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import blake2b

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Stands for a null doc_id inside the operators.
NULL_ID = -(2**63)
#: Separators of words: space and the control characters 9 to 13.
WORD_PATTERN = r"[^\x20\x09-\x0D]+"
CHUNK_BYTES = 1 << 20

_SPACE = np.zeros(256, bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True
_MULTIPLIERS = (0x9E3779B97F4A7C15, 0xD1342543DE82EF95)
_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def checkpointed(df: DataFrame) -> DataFrame:
    """Cut the lineage through the shared folder of spark.checkpoint.dir; only a local master may do without that setting."""
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        folder = df.sparkSession.conf.get("spark.checkpoint.dir", None)
        if folder is None and not context.master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        context.setCheckpointDir(folder or "/tmp/contractflow-checkpoints")
    return df.checkpoint(eager=True)


def unestimated(df: DataFrame) -> DataFrame:
    """A checkpointed df without Catalyst's estimate of its size: that of a join is the product of both sides', so in a loop its digits would double each round, until the driver cannot hold them."""
    made = df.sparkSession._jsparkSession.internalCreateDataFrame(df._jdf.queryExecution().toRdd(), df._jdf.schema(), False)
    return DataFrame(made, df.sparkSession)


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def known_bytes(df: DataFrame) -> int:
    """Bytes of df as Catalyst knows them: file sizes for tables, an estimate behind other steps; 0 where it knows none."""
    known = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return known if known < 1 << 60 else 0


def parts(df: DataFrame, each: int = 64 << 20) -> int:
    """Tasks to deal df to: those of the session, or more where one would get over `each` bytes of it."""
    return max(shuffle_partitions(df.sparkSession), -(-known_bytes(df) // each))


def identity(text: Column) -> Column:
    """dh: sha256 of a text (null: of the empty one)."""
    return F.unhex(F.sha2(F.coalesce(text, F.lit("")).cast("binary"), 256))


def row_identity(docs: DataFrame) -> DataFrame:
    """docs with did (doc_id, null: NULL_ID) and dh (sha256 of the text): rows that agree in both are one document."""
    return docs.withColumns({"did": F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID)), "dh": identity(F.col("text"))})


def identified(docs: DataFrame, *more: str) -> DataFrame:
    """doc_id, text plus the identity of a row: did (null id: NULL_ID) and dh (sha256 of the text).

    Rows that repeat both id and text count as one document, reported once per row.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID)).alias("did"),
        identity(F.col("text")).alias("dh"),
        text.alias("text"),
        *more,
    )


def splitmix(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every input bit over a 64-bit word; works in place on uint64."""
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


_BYTE_CODE = splitmix((np.arange(256, dtype=np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15))


def byte_symbols(data: np.ndarray) -> np.ndarray:
    return _BYTE_CODE[data]


def powers(n: int, which: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of a multiplier and of its inverse modulo 2**64, at least n of each."""
    if which not in _powers or len(_powers[which][0]) < n:
        size = 1 << max(16, int(n).bit_length())
        base = _MULTIPLIERS[which]
        made = []
        for b in (base, pow(base, -1, 2**64)):
            p = np.full(size, b, np.uint64)
            p[0] = 1
            made.append(np.cumprod(p, dtype=np.uint64))
        _powers[which] = (made[0], made[1])
    return _powers[which]


def prefix_sums(symbols: np.ndarray, which: int = 0) -> np.ndarray:
    """Running polynomial sums; range_hash() reads the hash of any range from them."""
    sums = np.zeros(len(symbols) + 1, np.uint64)
    np.cumsum(symbols * powers(len(symbols), which)[0][: len(symbols)], out=sums[1:])
    return sums


def range_hash(sums: np.ndarray, start: np.ndarray, end: np.ndarray, which: int = 0) -> np.ndarray:
    inverse = powers(len(sums), which)[1]
    h = (sums[end] - sums[start]) * inverse[start]
    h += (end - start).astype(np.uint64) * np.uint64(0xA0761D6478BD642F)
    return splitmix(h)


def utf8(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string or binary column (null: empty)."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks() if column.num_chunks != 1 else column.chunk(0)
    if isinstance(column, pa.ChunkedArray):
        column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], column.type)
    if column.null_count:
        empty = b"" if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type) else ""
        column = pc.fill_null(column, empty)
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offsets = np.frombuffer(column.buffers()[1], np.int64 if wide else np.int32)
    offsets = offsets[column.offset : column.offset + len(column) + 1].astype(np.int64)
    buffer = column.buffers()[2]
    data = np.frombuffer(buffer, np.uint8) if buffer is not None and buffer.size else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def chunks(data: np.ndarray, offsets: np.ndarray, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Runs of whole documents of about limit bytes: first and last row, their bytes and offsets."""
    row, rows = 0, len(offsets) - 1
    while row < rows:
        end = max(row + 1, int(np.searchsorted(offsets, offsets[row] + limit, side="right")) - 1)
        yield row, end, data[offsets[row] : offsets[end]], offsets[row : end + 1] - offsets[row]
        row = end


def word_bounds(data: np.ndarray, offsets: np.ndarray, separator: np.ndarray = _SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end of each word, and the words' offsets by document."""
    inside = ~separator[data]
    first, last = inside.copy(), inside.copy()
    first[1:] &= ~inside[:-1]
    last[:-1] &= ~inside[1:]
    edges = offsets[1:-1]
    edges = edges[(edges > 0) & (edges < len(data))]
    first[edges] = inside[edges]
    last[edges - 1] = inside[edges - 1]
    starts = np.flatnonzero(first)
    ends = np.flatnonzero(last) + 1
    return starts, ends, np.searchsorted(starts, offsets)


#: Words over so many bytes are hashed whole by BLAKE2.
_LONG = 64
_BYTES = np.array([0, *((1 << 8 * k) - 1 for k in range(1, 9))], np.uint64)


def eights(data: np.ndarray) -> np.ndarray:
    """The eight bytes that start at each byte, as numbers (zeros behind the end)."""
    padded = np.concatenate([data, np.zeros(8, np.uint8)])
    return np.ndarray((len(data) + 1,), "<u8", padded.data, strides=(1,))


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A hash of each word, mixed eight bytes at a time, so that no pattern of letters makes two words agree."""
    view, size = eights(data), ends - starts
    out = splitmix(size.astype(np.uint64) * np.uint64(0xA0761D6478BD642F) + np.uint64(0xE7037ED1A0B428DB))
    out ^= view[starts] & _BYTES[np.minimum(size, 8)]
    splitmix(out)
    rows, at = np.flatnonzero(size > 8), 8
    while len(rows) and at < _LONG:
        step = out[rows] + np.uint64(0x8EBC6AF09C88C6E3)
        step ^= view[starts[rows] + at] & _BYTES[np.minimum(size[rows] - at, 8)]
        out[rows] = splitmix(step)
        at += 8
        rows = rows[size[rows] > at]
    for i in rows.tolist():
        out[i] = int.from_bytes(blake2b(data[starts[i] : ends[i]].tobytes(), digest_size=8).digest(), "little")
    return out


def joined(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Hash of a sequence from those of its two parts."""
    out = a * np.uint64(0x9E3779B97F4A7C15)
    out += b * np.uint64(0xD1342543DE82EF95)
    out += np.uint64(0x589965CC75374CC3)
    return splitmix(out)


def window_hashes(symbols: np.ndarray, size: int) -> np.ndarray:
    """Hash of the size symbols from each place on, as a tree of halves."""
    n = len(symbols) - size + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out, done, level, width, rest = None, 0, symbols, 1, size
    while rest:
        if rest & 1:
            part = level[done : done + n]
            out = joined(np.full(n, size, np.uint64) if out is None else out, part)
            done += width
        rest >>= 1
        if rest:
            level, width = joined(level[:-width], level[width:]), 2 * width
    return out


def shingles(words: np.ndarray, woffsets: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the n-word shingles by document, and their offsets.

    A document of 1 to n - 1 words has one shingle, of all its words; one without words has none.
    """
    counts = np.diff(woffsets)
    each = np.where(counts >= n, counts - n + 1, (counts > 0).astype(counts.dtype))
    soffsets = np.concatenate([[0], np.cumsum(each)])
    start = np.arange(soffsets[-1]) - np.repeat(soffsets[:-1] - woffsets[:-1], each)
    whole = window_hashes(words, n)
    out = whole[np.minimum(start, len(whole) - 1)] if len(whole) else np.zeros(len(start), np.uint64)
    for size in range(1, n):
        short = np.flatnonzero(counts == size)
        if len(short):
            out[soffsets[short]] = window_hashes(words, size)[woffsets[short]]
    return out, soffsets
