"""Operator 2: language identification with bit-sliced Bloom filters.

The filters of all languages lie side by side: a slot holds one bit per language, so the
conjunction of an n-gram's slots is the set of all languages that contain it. A text's n-grams are
looked up, set bits are counted per language, the counts expected from false positives at each
language's own fill are taken off, and the language with most remaining hits is predicted.

n-grams are 4 bytes of the text with letters in lower case and everything else in ASCII as a
space. A language contains an n-gram that makes up at least MIN_RATE of all its n-grams
and at least MIN_SHARE of the highest such rate: so at most 1 / MIN_RATE n-grams a language
reach the driver, whatever the corpus. All learning rows are counted.

Defined cases: a null text or one without a letter is `und` with score 0; letters without
any known n-gram give the most frequent language with score 0; ties go to the more frequent, then the first
language by name; rows with a null lang teach nothing; a null doc_id counts as the empty text; without
learning rows all is `und`; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from contractflow.llm import common

MIN_RATE = 2e-5
MIN_SHARE = 0.2
HASHES = 3
SLOTS_PER_GRAM = 8
MAX_LANGUAGES = 1024

_FOLD = np.full(256, 32, np.uint8)
_FOLD[97:123] = np.arange(97, 123)
_FOLD[65:91] = np.arange(97, 123)
_FOLD[128:] = np.arange(128, 256)
_ASCII_LETTER = np.zeros(256, bool)
_ASCII_LETTER[[*range(65, 91), *range(97, 123)]] = True


def grams(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Codes of the 4-byte n-grams, and the row of each."""
    folded = _FOLD[data]
    if len(folded) < 4:
        return np.zeros(0, np.uint32), np.zeros(0, np.int64)
    second = np.flatnonzero((folded[:-1] == 0xC3) & (folded[1:] >= 0x80) & (folded[1:] <= 0x9E) & (folded[1:] != 0x97)) + 1
    folded[second] += 32  # capital letters with accents
    wide = folded.astype(np.uint32)
    code = (wide[:-3] << np.uint32(24)) | (wide[1:-2] << np.uint32(16)) | (wide[2:-1] << np.uint32(8)) | wide[3:]
    blank = folded == 32
    double = blank[:-1] & blank[1:]
    good = ~(double[:-2] | double[1:-1] | double[2:])
    for k in (1, 2, 3):
        edge = offsets[1:-1] - k
        good[edge[(edge >= 0) & (edge < len(good))]] = False
    at = np.flatnonzero(good)
    row = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
    return code[at], row[at]


def _sum(keys: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    unique, at = np.unique(keys, return_inverse=True)
    return unique, np.bincount(at, counts, len(unique)).astype(np.int64)


def count(languages: list[str], buckets: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    place = {x: i for i, x in enumerate(languages)}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, counts = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        held: list[tuple[np.ndarray, np.ndarray]] = []
        for batch in batches:
            lang = np.array([place[x] for x in batch.column("lang").to_pylist()], np.uint64)
            for a, _, part, at in common.chunks(*common.utf8(batch.column("text"))):
                code, row = grams(part, at)
                key = np.sort((lang[a + row] << np.uint64(32)) | code)
                first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, np.int64)
                held.append((key[first], np.diff(np.concatenate([first, [len(key)]]))))
                if sum(len(h[0]) for h in held) > 1_000_000:
                    keys, counts = _sum(np.concatenate([keys, *(h[0] for h in held)]), np.concatenate([counts, *(h[1] for h in held)]))
                    held = []
        keys, counts = _sum(np.concatenate([keys, *(h[0] for h in held)]), np.concatenate([counts, *(h[1] for h in held)]))
        code = keys & np.uint64(0xFFFFFFFF)
        bucket = (common.splitmix(code.copy()) % np.uint64(buckets)).astype(np.int64)
        order = np.argsort(bucket, kind="stable")
        cut = np.flatnonzero(np.diff(bucket[order])) + 1
        for p in np.split(order, cut):
            if len(p):
                yield pa.record_batch([pa.array([int(bucket[p[0]])]), pa.array([keys[p].tobytes()], pa.binary()), pa.array([counts[p].tobytes()], pa.binary())], names=["bucket", "keys", "counts"])

    return run


def add_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """All rows of a partition: counts by language and n-gram, as columns."""
    keys, counts = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)]
    for batch in batches:
        keys += [np.frombuffer(k, np.uint64) for k in batch.column("keys").to_pylist()]
        counts += [np.frombuffer(c, np.int64) for c in batch.column("counts").to_pylist()]
    k, c = _sum(np.concatenate(keys), np.concatenate(counts))
    for i in range(0, len(k), 100_000):
        p = k[i : i + 100_000]
        yield pa.record_batch([pa.array((p >> np.uint64(32)).astype(np.int32)), pa.array((p & np.uint64(0xFFFFFFFF)).astype(np.int64)), pa.array(c[i : i + 100_000])], names=["lang", "gram", "n"])


@dataclass(frozen=True)
class Filters:
    languages: tuple[str, ...]
    default: int
    slots: np.ndarray  # slots x words of 64 languages
    false_rate: np.ndarray

    @staticmethod
    def positions(code: np.ndarray, slots: int) -> list[np.ndarray]:
        h = common.splitmix(code.astype(np.uint64) + np.uint64(0x9E3779B97F4A7C15))
        step = (h >> np.uint64(32)) | np.uint64(1)
        return [((h + np.uint64(i) * step) & np.uint64(slots - 1)).astype(np.int64) for i in range(HASHES)]

    def masks(self, code: np.ndarray) -> np.ndarray:
        """Bit sets of all languages that contain each n-gram."""
        first, *rest = self.positions(code, len(self.slots))
        out = self.slots[first]
        for p in rest:
            out &= self.slots[p]
        return out

    def hits(self, code: np.ndarray, row: np.ndarray, rows: int) -> np.ndarray:
        """Corrected number of n-grams of each row in each language."""
        n = np.bincount(row, minlength=rows)
        out = np.zeros((rows, len(self.languages)))
        if len(code):
            first = np.flatnonzero(np.concatenate([[True], row[1:] != row[:-1]]))
            masks = self.masks(code)
            for i in range(len(self.languages)):
                bit = ((masks[:, i // 64] >> np.uint64(i % 64)) & np.uint64(1)).astype(np.int64)
                out[row[first], i] = np.add.reduceat(bit, first)
        return np.maximum(0, (out - n[:, None] * self.false_rate) / (1 - self.false_rate))


def build(languages: list[str], sizes: list[int], lang: np.ndarray, gram: np.ndarray) -> Filters:
    slots = 1 << max(10, int(SLOTS_PER_GRAM * max(1, len(np.unique(gram)))).bit_length())
    table = np.zeros((slots, (len(languages) + 63) // 64), np.uint64)
    bit = np.uint64(1) << (lang % 64).astype(np.uint64)
    for p in Filters.positions(gram.astype(np.uint32), slots):
        np.bitwise_or.at(table, (p, lang // 64), bit)
    fill = np.array([((table[:, i // 64] >> np.uint64(i % 64)) & np.uint64(1)).mean() for i in range(len(languages))])
    default = min(range(len(languages)), key=lambda i: (-sizes[i], languages[i]))
    return Filters(tuple(languages), default, table, fill**HASHES)


def learn(docs: DataFrame) -> Filters | None:
    """From text and lang of docs."""
    spark = docs.sparkSession
    n = common.shuffle_partitions(spark)
    found = docs.where("lang is not null").groupBy("lang").count().orderBy("lang").limit(MAX_LANGUAGES + 1).collect()
    if len(found) > MAX_LANGUAGES:
        raise ValueError(f"more than {MAX_LANGUAGES} languages")
    if not found:
        return None
    languages = [r["lang"] for r in found]
    made = docs.where("lang is not null and text is not null").mapInArrow(count(languages, 4 * n), "bucket long, keys binary, counts binary")
    counts = common.checkpointed(made.repartition(n, "bucket").mapInArrow(add_up, "lang int, gram long, n long"))
    totals = {r["lang"]: r["total"] for r in counts.groupBy("lang").agg(F.sum("n").alias("total")).collect()}
    if not totals:
        return build(languages, [r["count"] for r in found], np.zeros(0, np.int64), np.zeros(0, np.int64))
    rate = counts.withColumn("rate", F.col("n") / F.element_at(F.create_map(*(F.lit(x) for kv in totals.items() for x in kv)), F.col("lang")))
    best = rate.groupBy("gram").agg(F.max("rate").alias("best"))
    chosen = rate.where(F.col("rate") >= MIN_RATE).join(best, "gram").where(F.col("rate") >= MIN_SHARE * F.col("best")).select("lang", "gram").toArrow()
    return build(languages, [r["count"] for r in found], chosen.column("lang").to_numpy().astype(np.int64), chosen.column("gram").to_numpy())


def identify(docs: DataFrame, filters: Filters | None) -> DataFrame:
    """Columns of docs, lang_pred and score (columns of these names are replaced); only text is read."""
    docs = docs.drop("lang_pred", "score")
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields)
    shared = docs.sparkSession.sparkContext.broadcast(filters)  # bounded: see the module's text

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        for batch in batches:
            names: list[str] = []
            scores: list[float] = []
            data, offsets = common.utf8(batch.column("text"))
            for _, _, part, at in common.chunks(data, offsets):
                rows = len(at) - 1
                letters = np.diff(np.concatenate([[0], np.cumsum(_ASCII_LETTER[part])])[at]) > 0
                for i in np.flatnonzero(~letters & (np.diff(at) > 0)):
                    letters[i] = any(map(str.isalpha, part[at[i] : at[i + 1]].tobytes().decode("utf-8", "ignore")))
                if model is None:
                    names += ["und"] * rows
                    scores += [0.0] * rows
                    continue
                hits = model.hits(*grams(part, at), rows)
                hits[:, model.default] += 1e-9  # the most frequent language wins ties
                pick, total = hits.argmax(axis=1), hits.sum(axis=1)
                share = np.where(total > 1e-6, hits.max(axis=1) / np.maximum(total, 1e-6), 0.0)
                names += [model.languages[p] if ok else "und" for p, ok in zip(pick, letters, strict=True)]
                scores += np.where(letters, np.clip(share, 0, 1), 0.0).tolist()
            yield pa.record_batch([*batch.columns, pa.array(names, pa.string()), pa.array(scores, pa.float64())], names=[*batch.schema.names, "lang_pred", "score"])

    return docs.mapInArrow(run, f"{kinds}, lang_pred string, score double")


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    fold = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))) % 3
    filters = learn(docs.where(fold != 1).select("text", "lang"))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), (fold == 1).alias("held_out"), "text")
    return identify(rows, filters).select("doc_id", "held_out", "lang_pred", "score")
