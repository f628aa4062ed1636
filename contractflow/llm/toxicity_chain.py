"""Operator 9: toxicity by a chain of linear classifiers.

Categories are predicted in a fixed order: low quality, which is a label of its own; KINDS kinds of toxic texts; and toxic, the label that
decides. The model of a category reads the presence of its words and the probabilities of all earlier categories; in
training, those probabilities are out of fold, so that later models learn how far earlier ones can be trusted.

The kinds are learned: the labelled toxic texts are parted by the words that tell them from others, by k-means from the texts that lie
farthest apart. The models are logistic with a ridge penalty, over up to MAX_WORDS words and stems of words that tell a category's two classes best apart.

Training reads at most MAX_LABELLED labelled rows (those with the least hash of doc_id), near copies once. Their words are counted and looked up
in Spark; the driver gets sketches and bits of these rows only, so its memory does not depend on how long the texts are. Every text is scored whole.

Defined cases: a null or wordless text has no feature and gets the models' intercepts; labels that are null, of unknown
documents or repeated with different values are left out, each label by itself; without labels of both kinds
a category's probability is 0; case is folded for ASCII letters; columns of the input that have the name of a result are replaced, all others kept.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from contractflow.llm import common

MAX_LABELLED = 4000
MAX_WORDS = 128
#: First bytes of a longer word that count as a word of their own: inflected words share them.
STEMS = (4, 5, 6)
FOLDS = 5
RIDGE = 0.3
#: Cuts to choose from: the one with the best F-score out of fold, precision counting twice, the highest of equals.
CUTS = tuple(c / 20 for c in range(10, 1, -1))
#: Least score (root of the likelihood ratio) and least texts of a word.
MIN_SCORE, MIN_TEXTS = 4.5, 4
KINDS = 2
NAMES = ("low_quality", *(f"kind_{k + 1}" for k in range(KINDS)), "toxic")
#: MinHash values of a labelled text, and how many of them near copies share.
SKETCH, SHARED = 16, 12

_NOT_WORD = np.ones(256, bool)
_NOT_WORD[[*range(65, 91), *range(97, 123), *range(128, 256)]] = False
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


@dataclass(frozen=True)
class Chain:
    names: tuple[str, ...]
    vocabulary: np.ndarray  # sorted word hashes
    columns: tuple[np.ndarray, ...]  # per category: its words' places in the vocabulary
    weights: tuple[np.ndarray, ...]  # per category: intercept, words, earlier categories
    cut: float = CUTS[0]

    def predict(self, present: np.ndarray) -> np.ndarray:
        out = np.zeros((len(present), len(self.names)))
        for j, (c, w) in enumerate(zip(self.columns, self.weights, strict=True)):
            out[:, j] = sigmoid(design(present[:, c], out[:, :j]) @ w)
        return out


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -35, 35)))


def design(present: np.ndarray, earlier: np.ndarray) -> np.ndarray:
    return np.concatenate([np.ones((len(present), 1)), present, earlier], axis=1)


def words_of(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the letter words, ASCII case folded, and of their stems (0: none): a column each; and their offsets by document."""
    data = _LOWER[data]
    starts, ends, woffsets = common.word_bounds(data, offsets, _NOT_WORD)
    out = np.zeros((len(starts), 1 + len(STEMS)), np.uint64)
    out[:, 0] = common.word_hashes(data, starts, ends)
    for j, size in enumerate(STEMS, 1):
        long = np.flatnonzero(ends - starts > size)
        out[long, j] = common.splitmix(common.word_hashes(data, starts[long], starts[long] + size) + np.uint64(1))
    return out, woffsets


def presence(hashes: np.ndarray, woffsets: np.ndarray, vocabulary: np.ndarray) -> np.ndarray:
    width = hashes.shape[1]
    hashes, woffsets = hashes.ravel(), woffsets * width
    out = np.zeros((len(woffsets) - 1, len(vocabulary)))
    if len(vocabulary) and len(hashes):
        at = np.minimum(np.searchsorted(vocabulary, hashes), len(vocabulary) - 1)
        hit = np.flatnonzero(vocabulary[at] == hashes)
        out[np.searchsorted(woffsets, hit, side="right") - 1, at[hit]] = 1
    return out


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = RIDGE) -> np.ndarray:
    """Newton steps; the intercept (column 0) bears no penalty."""
    w = np.zeros(x.shape[1])
    penalty = np.full(x.shape[1], ridge)
    penalty[0] = 1e-6
    for _ in range(30):
        p = sigmoid(x @ w)
        curve = np.maximum(p * (1 - p), 1e-6)
        step = np.linalg.solve((x.T * curve) @ x + np.diag(penalty), x.T @ (y - p) - penalty * w)
        w += step
        if np.abs(step).max() < 1e-6:
            break
    return w


_SEEDS = common.splitmix(np.arange(1, SKETCH + 1, dtype=np.uint64)) | np.uint64(1)


def _sketches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of each text: MinHash values of its five-word shingles; none for a text without words."""
    for batch in batches:
        made = []
        for _, _, part, at in common.chunks(*common.utf8(batch.column("text")), 1 << 18):
            hashes, woffsets = words_of(part, at)
            grams, soffsets = common.shingles(np.ascontiguousarray(hashes[:, 0]), woffsets, 5)
            for i in range(len(at) - 1):
                own = grams[soffsets[i] : soffsets[i + 1]]
                made.append(np.array([(own * s).min() for s in _SEEDS], np.uint64).tobytes() if len(own) else b"")
        yield pa.record_batch([batch.column("doc_id"), batch.column("dh"), batch.column("toxic"), batch.column("quality"), pa.array(made, pa.binary())], names=["doc_id", "dh", "toxic", "quality", "sketch"])


def _distinct_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        toxic, quality = batch.column("toxic"), batch.column("quality")
        for a, b, part, at in common.chunks(*common.utf8(batch.column("text")), 1 << 18):
            hashes, woffsets = words_of(part, at)
            own = [np.unique(hashes[woffsets[i] : woffsets[i + 1]]) for i in range(b - a)]
            row = pa.array(np.repeat(np.arange(a, b), [len(x) for x in own]))
            yield pa.record_batch([pa.array(np.concatenate(own).view(np.int64)), toxic.take(row), quality.take(row)], names=["word", "toxic", "quality"])


def _bits(vocabulary: np.ndarray) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Of each text: which words of the vocabulary it holds, a bit each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = []
            for _, _, part, at in common.chunks(*common.utf8(batch.column("text")), 1 << 18):
                made += [x.tobytes() for x in np.packbits(presence(*words_of(part, at), vocabulary) > 0, axis=1)]
            yield pa.record_batch([batch.column("doc_id"), batch.column("dh"), pa.array(made, pa.binary())], names=["doc_id", "dh", "bits"])

    return run


def telling_words(words: DataFrame, label: str, yes: int, no: int) -> np.ndarray:
    """Up to MAX_WORDS words and stems, of those in texts of the class, whose share of such texts differs most surely from the rest; words: one row per text and word."""
    seen = words.where(F.col(label).isNotNull() & (F.col("word") != 0)).groupBy("word").agg(F.sum(label).cast("double").alias("y"), F.count(F.lit(1)).cast("double").alias("all"))

    def gain(count: Column, expected: Column) -> Column:
        return count * F.ln(F.greatest(count, F.lit(1e-12)) / F.greatest(expected, F.lit(1e-12)))

    n, share, y, both = yes + no, yes / (yes + no), F.col("y"), F.col("all")
    terms = gain(y, both * share) + gain(both - y, both * (1 - share)) + gain(yes - y, (n - both) * share) + gain(no - (both - y), (n - both) * (1 - share))
    scored = seen.withColumn("score", F.round(F.sqrt(F.greatest(F.lit(0.0), 2 * terms)), 9)).where((F.col("score") >= MIN_SCORE) & (both >= MIN_TEXTS) & (y >= 2))
    rows = scored.orderBy(F.desc("score"), "word").limit(MAX_WORDS).select("word").toArrow()
    return np.sort(rows.column("word").to_numpy().view(np.uint64))


def without_near_copies(sketches: list[bytes]) -> np.ndarray:
    """The rows that agree with no earlier one of these in SHARED of their MinHash values."""
    seen: dict[tuple[int, int], list[int]] = {}
    values = [np.frombuffer(s, np.uint64) for s in sketches]
    kept = []
    for i, own in enumerate(values):
        near: dict[int, int] = {}
        for key in enumerate(own.tolist()):
            for j in seen.get(key, ()):
                near[j] = near.get(j, 0) + 1
        if max(near.values(), default=0) < SHARED:
            kept.append(i)
            for key in enumerate(own.tolist()):
                seen.setdefault(key, []).append(i)
    return np.array(kept, np.int64)


def kinds_of(present: np.ndarray) -> np.ndarray:
    """Part of each row, by k-means on the words that it holds; the first centre is the mean, the next ones the rows farthest from all before."""
    centres = [present.mean(axis=0)]
    for _ in range(KINDS):
        centres.append(present[np.min([((present - c) ** 2).sum(axis=1) for c in centres], axis=0).argmax()])
    centres, part = np.array(centres[1:]), np.zeros(len(present), np.int64)
    for _ in range(20):
        part = ((present[:, None] - centres[None]) ** 2).sum(axis=2).argmin(axis=1)
        centres = np.array([present[part == k].mean(axis=0) if (part == k).any() else centres[k] for k in range(KINDS)])
    return part


def best_cut(p: np.ndarray, y: np.ndarray) -> float:
    def measure(cut: float) -> float:
        hit = (y * (p >= cut)).sum()
        return 1.25 * hit / max(1.25 * hit + 0.25 * (y.sum() - hit) + ((p >= cut).sum() - hit), 1e-9)

    return max(CUTS, key=lambda c: (measure(c), c))


def fit_chain(ids: np.ndarray, truth: list[np.ndarray], known: list[np.ndarray], present: np.ndarray, columns: tuple[np.ndarray, ...], vocabulary: np.ndarray) -> Chain:
    """truth, known: of each category, the labels and where they are known; a category without both classes is never predicted."""
    fold = (common.splitmix(ids.astype(np.uint64)) % np.uint64(FOLDS)).astype(np.int64)
    outside = np.zeros((len(ids), len(truth)))
    weights = []
    for j, (y, has) in enumerate(zip(truth, known, strict=True)):
        x = design(present[:, columns[j]], outside[:, :j])
        never = np.zeros(x.shape[1])
        never[0] = -35.0

        def fitted(rows: np.ndarray, x: np.ndarray = x, y: np.ndarray = y, never: np.ndarray = never) -> np.ndarray:
            return fit_logistic(x[rows], y[rows]) if 0 < y[rows].sum() < rows.sum() else never

        weights.append(fitted(has))
        for k in range(FOLDS):
            if (fold == k).any():
                outside[fold == k, j] = sigmoid(x[fold == k] @ fitted(has & (fold != k)))
    return Chain(NAMES, vocabulary, columns, tuple(weights), best_cut(outside[:, -1], truth[-1]))


def train(docs: DataFrame, labels: DataFrame, max_labelled: int = MAX_LABELLED) -> Chain:
    if "quality" not in labels.columns:
        labels = labels.withColumn("quality", F.lit(None).cast("int"))

    def clear(name: str) -> Column:
        return F.when(F.min(name) == F.max(name), (F.min(name) > 0).cast("int")).alias(name)

    one = labels.where("doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(clear("toxic"), clear("quality")).where("toxic is not null")
    found = docs.select(F.col("doc_id").cast("long").alias("doc_id")).where("doc_id is not null")  # labels of documents that are gone would use up the bound
    some = one.join(found, "doc_id", "left_semi").orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_labelled)
    rows = docs.where("text is not null").select(F.col("doc_id").cast("long").alias("doc_id"), common.identity(F.col("text")).alias("dh"), "text").join(F.broadcast(some), "doc_id")  # at most max_labelled ids
    rows = common.checkpointed(rows.dropDuplicates(["doc_id", "dh"]))
    sketched = rows.mapInArrow(_sketches, "doc_id long, dh binary, toxic int, quality int, sketch binary").toArrow().sort_by([("doc_id", "ascending"), ("dh", "ascending")])
    sketched = sketched.take(pa.array(without_near_copies(sketched.column("sketch").to_pylist())))
    kept = docs.sparkSession.createDataFrame(sketched.select(["doc_id", "dh"]))
    rows = rows.join(F.broadcast(kept), ["doc_id", "dh"], "left_semi").withColumn("quality", 1 - F.col("quality"))  # from here on 1 is low
    toxic = sketched.column("toxic").to_numpy().astype(float)
    low = 1 - sketched.column("quality").cast(pa.float64()).to_numpy()
    words = rows.mapInArrow(_distinct_words, "word long, toxic int, quality int")
    empty = np.zeros(0, np.uint64)
    has_low, has = ~np.isnan(low), np.ones(len(toxic), bool)
    telling = [telling_words(words, name, int(y.sum()), int((1 - y).sum())) if 0 < y.sum() < len(y) else empty for name, y in (("quality", low[has_low]), ("toxic", toxic))]
    vocabulary = np.union1d(*telling)
    columns = tuple(np.searchsorted(vocabulary, t) for t in (telling[0], *[telling[1]] * (KINDS + 1)))
    packed = rows.mapInArrow(_bits(vocabulary), "doc_id long, dh binary, bits binary").toArrow().sort_by([("doc_id", "ascending"), ("dh", "ascending")])
    bits = np.frombuffer(b"".join(packed.column("bits").to_pylist()), np.uint8).reshape(len(toxic), -(-len(vocabulary) // 8))
    present = np.unpackbits(bits, axis=1, count=len(vocabulary)).astype(float) if len(vocabulary) else np.zeros((len(toxic), 0))
    part = np.full(len(toxic), -1)
    if toxic.any():
        part[toxic > 0] = kinds_of(present[toxic > 0][:, columns[-1]])
    truth = [np.where(has_low, low, 0), *(((part == k) * 1.0) for k in range(KINDS)), toxic]
    return fit_chain(sketched.column("doc_id").to_numpy(), truth, [has_low, *[has] * (KINDS + 1)], present, columns, vocabulary)


def score(chain: Chain) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for _, _, part, at in common.chunks(*common.utf8(batch.column("text"))):
                out.append(chain.predict(presence(*words_of(part, at), chain.vocabulary)))
            p = np.concatenate(out) if out else np.zeros((0, len(chain.names)))
            yield pa.record_batch([*batch.columns, *(pa.array(p[:, j]) for j in range(p.shape[1]))], names=[*batch.schema.names, *(f"p_{n}" for n in chain.names)])

    return run


def toxicity_chain(docs: DataFrame, chain: Chain) -> DataFrame:
    """Columns of docs, then the probability of each category."""
    docs = docs.drop(*(f"p_{n}" for n in chain.names))
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields)
    return docs.mapInArrow(score(chain), ", ".join([kinds, *(f"p_{n} double" for n in chain.names)]))


def op9_toxicity_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    chain = train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return toxicity_chain(docs, chain).select("doc_id", *(f"p_{n}" for n in chain.names), (F.col("p_toxic") >= chain.cut).alias("toxic"))
