"""Operator 6: document scores by masked pseudo-likelihood.

A window network predicts every token from SIDE tokens on each side. Its input is the one-hot code of each neighbour's place; its output has two
levels, the token's class and the token within the class, each a softmax over a bias and the sum of the neighbours' weights, times the
level's gate. A document's score is the sum of the log-probabilities of all its tokens.

Every word of the corpus, of any length, is counted by its hash, and the table of counts stays in Spark, so it
grows with the corpus. The network's tokens are the FREQUENT most frequent words and, for all other words, SHARED tokens that
their hashes deal them to. A word's probability is that of its token, times its share of the count
of the words that have the token: each word is scored by its own count. Words above HOT_RATE are looked
up where the document is; for the others a chunk's words travel to their bucket of the table, and their sums back.

Training reads all documents. The weights of a place are the logarithms of how much more often a class (or a token of its class) stands beside a
neighbour than elsewhere, smoothed by SMOOTH counts: the likeliest ones where the place is the only input. Together they count too
much, as neighbours depend on each other; so the two gates are trained by Newton's method on the likelihood of all tokens of the corpus, ROUNDS
steps. Counts and derivatives are sums over tasks, so the result does not depend on how the rows are dealt. Only these
sums and the words above HOT_RATE reach the driver, so its memory does not depend on the corpus.

Defined cases: a null or wordless text has no token, score 0 and a null mean; rows that repeat an id are scored each; a
corpus without words scores nothing; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from contractflow.llm import common

SIDE = 2
#: Classes, and tokens of each.
CLASSES, MEMBERS = 32, 32
SHARED = 64
FREQUENT = CLASSES * MEMBERS - SHARED
TOKENS = FREQUENT + SHARED  # the border of a text is one more, of a class of its own
#: Words of at least this share of all words, so at most its inverse, are known to every task; the counts of all others are asked from their buckets.
HOT_RATE = 1e-5
SMOOTH = 20.0
ROUNDS = 1
START, MOST = 0.5, 1.5
#: Counts of all tables that travel together when they are added up.
BLOCK = 4096
#: Tokens of one step.
STEP = 16384


def token_words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words, offsets by document."""
    starts, ends, woffsets = common.word_bounds(data, offsets)
    return common.word_hashes(data, starts, ends), woffsets


def bucket_of(words: np.ndarray, buckets: int) -> np.ndarray:
    return (common.splitmix(words.copy()) % np.uint64(buckets)).astype(np.int64)


def count_words(buckets: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Counts of a task's words, packed by bucket."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def packed(held: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
            words, counts = np.unique(np.concatenate(held), return_counts=True)
            bucket = bucket_of(words, buckets)
            order = np.argsort(bucket, kind="stable")
            for p in np.split(order, np.flatnonzero(np.diff(bucket[order])) + 1):
                if len(p):
                    yield pa.record_batch([pa.array([int(bucket[p[0]])]), pa.array([words[p].tobytes()], pa.binary()), pa.array([counts[p].astype(np.int64).tobytes()], pa.binary())], names=["bucket", "words", "counts"])

        held: list[np.ndarray] = []
        for batch in batches:
            for _, _, part, at in common.chunks(*common.utf8(batch.column("text"))):
                held.append(token_words(part, at)[0])
                if sum(map(len, held)) > 4_000_000:
                    yield from packed(held)
                    held = []
        if held:
            yield from packed(held)

    return run


def add_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One row per bucket: its distinct words, sorted, and their counts."""
    held: dict[int, tuple[list[np.ndarray], list[np.ndarray]]] = {}
    for batch in batches:
        for b, w, c in zip(*(batch.column(k).to_pylist() for k in ("bucket", "words", "counts")), strict=True):
            words, counts = held.setdefault(b, ([], []))
            words.append(np.frombuffer(w, np.uint64))
            counts.append(np.frombuffer(c, np.int64))
    for b, (words, counts) in held.items():
        unique, at = np.unique(np.concatenate(words), return_inverse=True)
        total = np.zeros(len(unique), np.int64)
        np.add.at(total, at, np.concatenate(counts))
        yield pa.record_batch([pa.array([b], pa.int64()), pa.array([unique.tobytes()], pa.binary()), pa.array([total.tobytes()], pa.binary())], names=["bucket", "words", "counts"])


_COUNTS = "bucket long, words binary, counts binary"


def word_counts(docs: DataFrame) -> DataFrame:
    """Every distinct word (its hash) and its count over all documents, packed by bucket."""
    n = common.shuffle_partitions(docs.sparkSession)
    made = docs.select("text").mapInArrow(count_words(n), _COUNTS)
    return common.checkpointed(made.repartition(n, "bucket").mapInArrow(add_counts, _COUNTS))


def _unpacked(keep: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The rows word, n of the words of each bucket that keep picks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for w, c in zip(batch.column("words").to_pylist(), batch.column("counts").to_pylist(), strict=True):
                words, counts = np.frombuffer(w, np.uint64), np.frombuffer(c, np.int64)
                some = keep(words, counts)
                yield pa.record_batch([pa.array(words[some].view(np.int64)), pa.array(counts[some])], names=["word", "n"])

    return run


def frequent_words(counts: DataFrame) -> np.ndarray:
    """The FREQUENT most frequent words, most frequent first."""
    # The most frequent of all are among each bucket's most frequent.
    made = counts.mapInArrow(_unpacked(lambda words, n: np.lexsort((words, -n))[:FREQUENT]), "word long, n long")
    rows = made.orderBy(F.desc("n"), "word").limit(FREQUENT).toArrow()
    return rows.column("word").to_numpy().view(np.uint64)


def vocabulary(docs: DataFrame) -> np.ndarray:
    return frequent_words(word_counts(docs))


def _class_sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    sums = np.zeros(SHARED, np.int64)
    for batch in batches:
        for w, c in zip(batch.column("words").to_pylist(), batch.column("counts").to_pylist(), strict=True):
            np.add.at(sums, (np.frombuffer(w, np.uint64) % np.uint64(SHARED)).astype(np.int64), np.frombuffer(c, np.int64))
    yield pa.record_batch([pa.array(np.arange(SHARED)), pa.array(sums)], names=["shared", "n"])


@dataclass
class Shares:
    """What a task needs to know of the counts: those of the words above HOT_RATE, and how many words that are not frequent share each token."""

    words: np.ndarray
    counts: np.ndarray
    shared: np.ndarray

    @staticmethod
    def of(counts: DataFrame, frequent: np.ndarray) -> Shares:
        shared = np.zeros(SHARED, np.int64)
        for r in counts.mapInArrow(_class_sums, "shared long, n long").groupBy("shared").agg(F.sum("n").alias("n")).collect():
            shared[r["shared"]] = r["n"]
        floor = max(1, int(np.ceil(HOT_RATE * shared.sum())))
        rows = counts.mapInArrow(_unpacked(lambda words, n: (n >= floor) | np.isin(words, frequent)), "word long, n long").toArrow()
        words, n = rows.column("word").to_numpy().view(np.uint64), rows.column("n").to_numpy()
        own = np.isin(words, frequent)
        np.subtract.at(shared, (words[own] % np.uint64(SHARED)).astype(np.int64), n[own])
        order = np.argsort(words)
        return Shares(words[order], n[order], shared)


_PLACES = (*range(-SIDE, 0), *range(1, SIDE + 1))


@dataclass
class Network:
    words: np.ndarray  # sorted hashes of the frequent words
    token: np.ndarray  # their tokens: ranks by frequency
    class_weights: np.ndarray  # places x (tokens and border) x classes
    member_weights: np.ndarray  # places x (classes and border) x classes x members
    class_bias: np.ndarray
    member_bias: np.ndarray  # classes x members
    gates: tuple[float, float] = (START, START)

    @staticmethod
    def of(words: np.ndarray, beside: np.ndarray, near: np.ndarray) -> Network:
        """From the frequent words and counts: beside (places x tokens and border x classes), near (places x classes and border x tokens)."""
        order = np.argsort(words)
        seen = near[0].sum(axis=0).reshape(CLASSES, MEMBERS)
        of_class = seen.sum(axis=1) + 1.0
        of_class /= of_class.sum()
        of_member = (seen + 1.0) / (seen + 1.0).sum(axis=1, keepdims=True)
        near = near.reshape(len(_PLACES), CLASSES + 1, CLASSES, MEMBERS)
        class_weights = np.log((beside + SMOOTH * of_class) / (beside.sum(axis=2, keepdims=True) + SMOOTH)) - np.log(of_class)
        member_weights = np.log((near + SMOOTH * of_member) / (near.sum(axis=3, keepdims=True) + SMOOTH)) - np.log(of_member)
        small = [x.astype(np.float32) for x in (class_weights, member_weights, np.log(of_class), np.log(of_member))]
        return Network(words[order], order, *small)

    @staticmethod
    def untrained(words: np.ndarray) -> Network:
        return Network.of(words, np.zeros((len(_PLACES), TOKENS + 1, CLASSES)), np.zeros((len(_PLACES), CLASSES + 1, TOKENS)))

    def tokens(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Tokens with SIDE borders around each document, places of the words among them, offsets by document."""
        digest, woffsets = token_words(data, offsets)
        padded, place = self.padded(digest, woffsets)
        return padded, place, woffsets

    def padded(self, digest: np.ndarray, woffsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        token = (FREQUENT + (digest % np.uint64(SHARED))).astype(np.int64)
        if len(self.words):
            at = np.minimum(np.searchsorted(self.words, digest), len(self.words) - 1)
            token = np.where(self.words[at] == digest, self.token[at], token)
        row = np.repeat(np.arange(len(woffsets) - 1), np.diff(woffsets))
        place = np.arange(len(token)) + (row + 1) * SIDE
        padded = np.full(len(token) + len(woffsets) * SIDE, TOKENS, np.int64)
        padded[place] = token
        return padded, place

    def levels(self, padded: np.ndarray, place: np.ndarray) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """Of class and member: bias, sum of the neighbours' weights, and the true one's place."""
        own_class, member = np.divmod(padded[place], MEMBERS)
        by_class, by_member = np.zeros((len(place), CLASSES), np.float32), np.zeros((len(place), MEMBERS), np.float32)
        for k, d in enumerate(_PLACES):
            beside = padded[place + d]
            by_class += self.class_weights[k][beside]
            by_member += self.member_weights[k][beside // MEMBERS, own_class]
        return [(self.class_bias, by_class, own_class), (self.member_bias[own_class], by_member, member)]

    def log_probabilities(self, padded: np.ndarray, place: np.ndarray) -> np.ndarray:
        out = np.zeros(len(place), np.float64)
        for i in range(0, len(place), STEP):
            rows = np.arange(min(STEP, len(place) - i))
            for gate, (bias, weights, own) in zip(self.gates, self.levels(padded, place[i : i + STEP]), strict=True):
                z = bias + np.float32(gate) * weights
                out[i : i + STEP] += z[rows, own] - np.log(np.exp(z).sum(axis=1))
        return out

    def derivatives(self, padded: np.ndarray, place: np.ndarray) -> np.ndarray:
        """First and (negative) second derivative of the log-likelihood by each gate, summed over the tokens."""
        out = np.zeros((2, 2))
        for i in range(0, len(place), STEP):
            rows = np.arange(min(STEP, len(place) - i))
            for level, (gate, (bias, weights, own)) in enumerate(zip(self.gates, self.levels(padded, place[i : i + STEP]), strict=True)):
                p = np.exp(bias + np.float32(gate) * weights)
                p /= p.sum(axis=1, keepdims=True)
                mean = np.einsum("ij,ij->i", p, weights)
                spread = np.einsum("ij,ij,ij->i", p, weights, weights) - mean * mean
                out[level] += (weights[rows, own] - mean).sum(dtype=np.float64), spread.sum(dtype=np.float64)
        return out


def count_neighbours(network: Network) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """A task's counts of classes beside tokens and of tokens beside classes, in blocks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        beside, near = np.zeros((len(_PLACES), (TOKENS + 1) * CLASSES)), np.zeros((len(_PLACES), (CLASSES + 1) * TOKENS))
        for batch in batches:
            for _, _, part, at in common.chunks(*common.utf8(batch.column("text"))):
                padded, place, _ = network.tokens(part, at)
                own = padded[place]
                for k, d in enumerate(_PLACES):
                    other = padded[place + d]
                    beside[k] += np.bincount(other * CLASSES + own // MEMBERS, minlength=beside.shape[1])
                    near[k] += np.bincount(other // MEMBERS * TOKENS + own, minlength=near.shape[1])
        flat = np.concatenate([beside.ravel(), near.ravel()])
        for k in range(0, len(flat), BLOCK):
            if flat[k : k + BLOCK].any():
                yield pa.record_batch([pa.array([k // BLOCK], pa.int64()), pa.array([flat[k : k + BLOCK].tobytes()], pa.binary())], names=["block", "sums"])

    return run


def _add_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    sums: dict[int, np.ndarray] = {}
    for batch in batches:
        for b, s in zip(*(batch.column(c).to_pylist() for c in ("block", "sums")), strict=True):
            sums[b] = sums.get(b, 0) + np.frombuffer(s, np.float64)
    for b, s in sums.items():
        yield pa.record_batch([pa.array([b], pa.int64()), pa.array([s.tobytes()], pa.binary())], names=["block", "sums"])


def derive(network: Network) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((2, 2))
        for batch in batches:
            for _, _, part, at in common.chunks(*common.utf8(batch.column("text"))):
                padded, place, _ = network.tokens(part, at)
                total += network.derivatives(padded, place)
        yield pa.record_batch([pa.array([0, 1]), pa.array(total[:, 0]), pa.array(total[:, 1])], names=["level", "first", "second"])

    return run


def train(docs: DataFrame, rounds: int = ROUNDS, counts: DataFrame | None = None) -> Network:
    words = vocabulary(docs) if counts is None else frequent_words(counts)
    n = common.shuffle_partitions(docs.sparkSession)
    made = docs.select("text").mapInArrow(count_neighbours(Network.untrained(words)), "block long, sums binary")
    # Two levels, so that no task adds up the blocks of more than about n tasks' worth at once.
    some = made.repartition(n, "block", F.pmod(F.xxhash64("sums"), F.lit(max(1, n // 8)))).mapInArrow(_add_blocks, "block long, sums binary")
    beside = len(_PLACES) * (TOKENS + 1) * CLASSES
    flat = np.zeros(beside + len(_PLACES) * (CLASSES + 1) * TOKENS)
    for r in some.repartition(n, "block").mapInArrow(_add_blocks, "block long, sums binary").toArrow().to_pylist():
        flat[r["block"] * BLOCK : (r["block"] + 1) * BLOCK] = np.frombuffer(r["sums"], np.float64)
    network = Network.of(words, flat[:beside].reshape(len(_PLACES), TOKENS + 1, CLASSES), flat[beside:].reshape(len(_PLACES), CLASSES + 1, TOKENS))
    for _ in range(rounds):
        sums = docs.select("text").mapInArrow(derive(network), "level long, first double, second double").groupBy("level").agg(F.sum("first").alias("first"), F.sum("second").alias("second"))
        gates = list(network.gates)
        for r in sums.collect():
            if r["second"] > 0:  # the sums' last digits depend on the order of tasks, the gates' do not
                gates[r["level"]] = round(min(MOST, max(0.0, gates[r["level"]] + r["first"] / r["second"])), 6)
        network = replace(network, gates=tuple(gates))
    return network


_BASE, _ASKED, _KNOWN, _PART = 0, 1, 2, 3
_ROWS = pa.schema([("bucket", pa.int64()), ("chunk", pa.int64()), ("kind", pa.int32()), ("a", pa.binary()), ("b", pa.binary()), ("c", pa.binary())])
_ROW_KINDS = "bucket long, chunk long, kind int, a binary, b binary, c binary"
_ID = np.dtype([("doc", "i8"), ("null", "u1")])


def _row(bucket: int, chunk: int, kind: int, *arrays: np.ndarray) -> pa.RecordBatch:
    return pa.record_batch([pa.array([bucket], pa.int64()), pa.array([chunk], pa.int64()), pa.array([kind], pa.int32()), *(pa.array([x.tobytes()], pa.binary()) for x in arrays)], schema=_ROWS)


def ask(network: Network, shares: Shares, buckets: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Of each chunk of documents: ids, numbers of tokens and sums of what is known here; and to each bucket the other words, with the place of the word and of the document of each occurrence."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        chunk = TaskContext.get().partitionId() << 32
        logs = np.log(np.maximum(shares.shared, 1))
        for batch in batches:
            doc, null = batch.column("doc_id").fill_null(0).to_numpy(), batch.column("doc_id").is_null().to_numpy(zero_copy_only=False)
            for a, b, part, at in common.chunks(*common.utf8(batch.column("text"))):
                digest, woffsets = token_words(part, at)
                padded, place = network.padded(digest, woffsets)
                known = network.log_probabilities(padded, place)
                rare = np.flatnonzero(padded[place] >= FREQUENT)
                words = digest[rare]
                known[rare] -= logs[padded[place[rare]] - FREQUENT]
                if len(shares.words):
                    hot = np.minimum(np.searchsorted(shares.words, words), len(shares.words) - 1)
                    hit = shares.words[hot] == words
                    known[rare[hit]] += np.log(shares.counts[hot[hit]])
                    rare, words = rare[~hit], words[~hit]
                sums = np.concatenate([[0.0], np.cumsum(known)])
                ids = np.zeros(b - a, _ID)
                ids["doc"], ids["null"] = doc[a:b], null[a:b]
                yield _row(chunk % buckets, chunk, _BASE, ids, np.diff(woffsets).astype(np.int64), np.diff(sums[woffsets]))
                if len(words):
                    unique, inverse = np.unique(words, return_inverse=True)
                    home = bucket_of(unique, buckets)
                    order = np.argsort(home, kind="stable")
                    rank = np.empty(len(order), np.int64)
                    rank[order] = np.arange(len(order))
                    cuts = np.searchsorted(home[order], np.arange(buckets + 1)) if buckets < len(order) else np.concatenate([[0], np.flatnonzero(np.diff(home[order])) + 1, [len(order)]])
                    own = rank[inverse]
                    by = np.argsort(own, kind="stable")
                    own, row = own[by], (np.searchsorted(woffsets, rare[by], side="right") - 1).astype(np.uint32)
                    ends = np.searchsorted(own, cuts)
                    for k in np.flatnonzero(np.diff(cuts)):
                        lo, hi, first = ends[k], ends[k + 1], cuts[k]
                        yield _row(int(home[order[first]]), chunk, _ASKED, unique[order[first : cuts[k + 1]]], (own[lo:hi] - first).astype(np.uint32), row[lo:hi])
                chunk += 1

    return run


def answer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sums of the logarithms of the words' counts by chunk and document; a word that was never counted counts as met once."""
    held: list[tuple] = []
    known: dict[int, tuple[np.ndarray, np.ndarray]] = {}
    for batch in batches:
        kind = batch.column("kind").to_numpy()
        yield batch.filter(pa.array(kind == _BASE))
        for r in batch.filter(pa.array(kind != _BASE)).to_pylist():
            if r["kind"] == _KNOWN:
                known[r["bucket"]] = np.frombuffer(r["a"], np.uint64), np.log(np.frombuffer(r["b"], np.int64))
            else:
                held.append((r["bucket"], r["chunk"], r["a"], r["b"], r["c"]))
    for bucket, chunk, a, b, c in held:
        asked = np.frombuffer(a, np.uint64)
        value = np.zeros(len(asked))
        if bucket in known:
            words, logs = known[bucket]
            at = np.minimum(np.searchsorted(words, asked), len(words) - 1)
            value = np.where(words[at] == asked, logs[at], 0.0)
        rows, at = np.unique(np.frombuffer(c, np.uint32), return_inverse=True)
        yield _row(bucket, chunk, _PART, rows, np.bincount(at, value[np.frombuffer(b, np.uint32)], len(rows)), np.zeros(0))


def finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    base: dict[int, tuple] = {}
    parts: dict[int, list[tuple]] = {}
    for batch in batches:
        for r in batch.to_pylist():
            if r["kind"] == _BASE:
                base[r["chunk"]] = r["a"], r["b"], r["c"]
            else:
                parts.setdefault(r["chunk"], []).append((r["bucket"], r["a"], r["b"]))
    for chunk, (a, b, c) in base.items():
        ids, total = np.frombuffer(a, _ID), np.frombuffer(c, np.float64).copy()
        for _, rows, sums in sorted(parts.pop(chunk, [])):  # in one order, so that sums are the same in each run
            total[np.frombuffer(rows, np.uint32)] += np.frombuffer(sums, np.float64)
        yield pa.record_batch([pa.array(ids["doc"].copy(), mask=ids["null"].astype(bool)), pa.array(np.frombuffer(b, np.int64)), pa.array(total)], names=["doc_id", "n_tokens", "log_likelihood"])


def pseudo_likelihood(docs: DataFrame, network: Network, counts: DataFrame | None = None) -> DataFrame:
    """doc_id, n_tokens, log_likelihood, mean_log_likelihood of every row; counts: of word_counts(), or None to count docs."""
    counts = word_counts(docs) if counts is None else counts
    n = common.shuffle_partitions(docs.sparkSession)
    asked = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(ask(network, Shares.of(counts, network.words), n), _ROW_KINDS)
    known = counts.select("bucket", F.lit(0).cast("long").alias("chunk"), F.lit(_KNOWN).alias("kind"), F.col("words").alias("a"), F.col("counts").alias("b"), F.lit(None).cast("binary").alias("c"))
    parts = asked.union(known).repartition(n, "bucket").mapInArrow(answer, _ROW_KINDS)
    rows = parts.repartition(n, "chunk").mapInArrow(finish, "doc_id long, n_tokens long, log_likelihood double")
    return rows.withColumn("mean_log_likelihood", F.when(F.col("n_tokens") > 0, F.col("log_likelihood") / F.col("n_tokens")))


def op6_pseudo_likelihood(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    counts = word_counts(docs)
    return pseudo_likelihood(docs, train(docs, counts=counts), counts)
