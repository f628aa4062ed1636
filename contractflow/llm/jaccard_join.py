"""Operator 1: n-gram Jaccard self-join with Bayesian candidate pruning.

Documents are sets of five-word shingles. Texts with equal sets are one class. Classes
whose MinHash values agree in a band are candidates; a candidate pair's MinHash values are
then compared a few at a time, the pair is dropped once the posterior probability
(uniform prior) that its similarity reaches the threshold falls below the tolerance,
and what is left is verified on the whole sets. Bands miss a pair at
similarity 0.8 with probability 5e-6, less above.

Buckets of a band are never expanded into pairs of rows. Every task first finds how its own
members hang together and links them as a tree of bounded degree, so a bucket gets one row per task; the
components of these links are what one task compares, or, above BLOCK classes, what a
grid of tasks compares block by block, each returning one row per class: its number of links and
a class that it hangs together with. In a component of over GIANT classes, which texts of one template may form though few of them are
similar, only members of one bucket are compared, large buckets block by block, a pair in its first common band;
so a class travels BANDS times at most per block that it meets, and a component's size squared costs nothing.

Defined cases: words are `[^\\x20\\x09-\\x0D]+`, unchanged; a text of 1 to 4 words has one
shingle; a text without words (null, empty) links to nothing and is its own class; rows
that repeat id and text count as copies; a null doc_id is allowed and gives a null class_id only
where no member has an id; other columns of the input are ignored.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from fractions import Fraction
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from contractflow.llm import common

WORDS = 5
THRESHOLD = 0.8
BANDS, ROWS = 40, 6
STEP = 24
#: Neighbours of a class in the trees that stand for what hangs together, so that no class has a join to itself.
ARITY = 64
TOLERANCE = 1e-7
#: Classes that one task compares with as many others.
BLOCK = 512
#: Classes of a component beyond which a class travels less by its bands than by the blocks of the component.
GIANT = BLOCK * BANDS

_PACKED = pa.schema([("bucket", pa.int64()), ("kind", pa.int32()), ("payload", pa.binary())])
_IDS, _KEYS, _LINKS = 0, 1, 2
_ID = np.dtype([("doc", "i8"), ("null", "u1"), ("dh", "V32"), ("class", "i8"), ("n", "u4")])
_KEY = np.dtype([("key", "u8"), ("class", "i8")])
_LINK = np.dtype([("a", "i8"), ("b", "i8")])
_SEEDS = common.splitmix(np.arange(1, BANDS * ROWS + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)


def signatures(shingles: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """MinHash values (documents x BANDS * ROWS, uint32); every document must have a shingle."""
    out = np.empty((len(_SEEDS), len(offsets) - 1), np.uint32)
    mixed = np.empty_like(shingles)
    for i, seed in enumerate(_SEEDS):
        np.multiply(shingles, seed, out=mixed)
        out[i] = np.minimum.reduceat(mixed, offsets[:-1]) >> np.uint64(32)
    return np.ascontiguousarray(out.T)


def band_keys(signature: np.ndarray) -> np.ndarray:
    """One 64-bit key per document and band."""
    grouped = signature.reshape(len(signature), BANDS, ROWS).astype(np.uint64)
    key = np.full(grouped.shape[:2], 0x243F6A8885A308D3, np.uint64) + np.arange(BANDS, dtype=np.uint64)
    for r in range(ROWS):
        key = common.splitmix((key ^ grouped[:, :, r]) * np.uint64(0x9E3779B97F4A7C15))
    return key


def class_hashes(shingles: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A hash of each document's set of shingles and the size of the set."""
    row = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
    order = np.lexsort((shingles, row))
    s, r = shingles[order], row[order]
    new = np.ones(len(s), bool)
    new[1:] = (s[1:] != s[:-1]) | (r[1:] != r[:-1])
    mixed = np.where(new, common.splitmix(s + np.uint64(0x632BE59BD9B4E019)), np.uint64(0))
    sums = np.add.reduceat(mixed, offsets[:-1])
    sizes = np.add.reduceat(new.astype(np.int64), offsets[:-1])
    return common.splitmix(sums + sizes.astype(np.uint64)).view(np.int64), sizes


def _packed(rows: np.ndarray, bucket: np.ndarray, kind: int) -> Iterator[pa.RecordBatch]:
    if len(rows):
        order = np.argsort(bucket, kind="stable")
        rows, bucket = rows[order], bucket[order]
        cut = np.flatnonzero(np.diff(bucket)) + 1
        firsts = np.concatenate([[0], cut])
        yield pa.record_batch([pa.array(bucket[firsts].astype(np.int64)), pa.array([kind] * len(firsts), pa.int32()), pa.array([p.tobytes() for p in np.split(rows, cut)], pa.binary())], schema=_PACKED)


def tree(label: np.ndarray) -> np.ndarray:
    """The rows of each label as a tree in their order: the row above each, itself for the first. No row has over ARITY below it."""
    order = np.argsort(label, kind="stable")
    begins = np.flatnonzero(np.concatenate([[True], np.diff(label[order]) != 0])) if len(order) else order
    place = np.arange(len(order)) - np.repeat(begins, np.diff(np.concatenate([begins, [len(order)]])))
    above = np.empty(len(order), np.int64)
    above[order] = order[np.arange(len(order)) - place + np.maximum(place - 1, 0) // ARITY]
    return above


def _forest(rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of rows (key, class): the classes that hang together as a tree under the least, and one row per key with that least class."""
    if not len(rows):
        return np.zeros(0, _LINK), rows
    rows = rows[np.argsort(rows["key"], kind="stable")]
    new = np.ones(len(rows), bool)
    new[1:] = rows["key"][1:] != rows["key"][:-1]
    first = np.flatnonzero(new)
    key = np.cumsum(new) - 1
    classes, node = np.unique(rows["class"], return_inverse=True)
    label = np.arange(len(classes))
    while True:
        best = np.minimum.reduceat(label[node], first)
        near = label.copy()
        np.minimum.at(near, node, best[key])
        near = near[near]
        if (near == label).all():
            break
        label = near
    above = tree(label)
    below = np.flatnonzero(above != np.arange(len(classes)))
    links = np.empty(len(below), _LINK)
    links["a"], links["b"] = classes[below], classes[above[below]]
    rows = rows[first]
    rows["class"] = classes[best]
    return links, rows


def sketch(buckets: int, n_words: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def flush(ids: list[np.ndarray], keys: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        if ids:
            rows = np.concatenate(ids)
            yield from _packed(rows, np.zeros(len(rows), np.int64), _IDS)
        if keys:
            links, firsts = _forest(np.concatenate(keys))
            yield from _packed(firsts, (firsts["key"] % np.uint64(buckets)).astype(np.int64), _KEYS)
            yield from _packed(links, np.zeros(len(links), np.int64), _LINKS)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids: list[np.ndarray] = []
        keys: list[np.ndarray] = []
        for batch in batches:
            data, offsets = common.utf8(batch.column("text"))
            did, dh = batch.column("did").to_numpy(), np.frombuffer(b"".join(batch.column("dh").to_pylist()), "V32")
            null = batch.column("doc_id").is_null().to_numpy(zero_copy_only=False)
            for a, b, part, at in common.chunks(data, offsets, 1 << 19):
                starts, ends, woffsets = common.word_bounds(part, at)
                grams, soffsets = common.shingles(common.word_hashes(part, starts, ends), woffsets, n_words)
                made = np.zeros(b - a, _ID)
                made["doc"], made["dh"], made["null"] = did[a:b], dh[a:b], null[a:b]
                full = np.flatnonzero(np.diff(soffsets))
                if len(full):
                    edges = np.concatenate([soffsets[full], soffsets[-1:]])
                    made["class"][full], made["n"][full] = class_hashes(grams, edges)
                    classes, first = np.unique(made["class"][full], return_index=True)
                    if len(classes) < len(full):  # sketch each class once
                        grams = np.concatenate([grams[edges[i] : edges[i + 1]] for i in first])
                        edges = np.concatenate([[0], np.cumsum((edges[1:] - edges[:-1])[first])])
                    else:
                        classes = made["class"][full]
                    k = band_keys(signatures(grams, edges))
                    pairs = np.empty(k.size, _KEY)
                    pairs["key"], pairs["class"] = k.ravel(), np.repeat(classes, BANDS)
                    keys.append(pairs)
                ids.append(made)
                if sum(map(len, keys)) > 800_000:
                    yield from flush(ids, keys)
                    ids, keys = [], []
        yield from flush(ids, keys)

    return run


def _read_ids(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for payload in batch.column("payload").to_pylist():
            r = np.frombuffer(payload, _ID)
            empty = r["n"] == 0
            yield pa.record_batch(
                [pa.array(r["doc"].copy(), mask=r["null"].astype(bool)), pa.array(r["doc"].copy()), pa.array([x.tobytes() for x in r["dh"]], pa.binary()), pa.array(r["class"].copy(), mask=empty), pa.array(r["n"].astype(np.int64))],
                names=["doc_id", "did", "dh", "cls", "n"],
            )


def _read_links(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    keys, links = [], []
    for batch in batches:
        for kind, payload in zip(batch.column("kind").to_pylist(), batch.column("payload").to_pylist(), strict=True):
            if kind == _KEYS:
                keys.append(np.frombuffer(payload, _KEY))
            else:
                links.append(np.frombuffer(payload, _LINK))
    if keys:
        links.append(_forest(np.concatenate(keys))[0])
    for r in links:
        yield pa.record_batch([pa.array(r["a"].copy()), pa.array(r["b"].copy())], names=["a", "b"])


def components(links: DataFrame) -> DataFrame:
    """node, root (least node) of each connected component; links: a, b, few of a node. Least labels spread along links and jump along themselves; each round is checkpointed."""
    both = links.union(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct()
    both = common.checkpointed(both)
    labels = common.checkpointed(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("root")))
    while True:
        nothing = F.lit(None).cast("long").alias("old")
        own = labels.select("node", F.col("root").alias("old"), "root")
        near = both.join(labels.withColumnRenamed("node", "b"), "b").select(F.col("a").alias("node"), nothing, "root")
        far = labels.join(labels.select(F.col("node").alias("root"), F.col("root").alias("far")), "root").select("node", nothing, F.col("far").alias("root"))
        new = common.unestimated(common.checkpointed(own.union(near).union(far).groupBy("node").agg(F.max("old").alias("old"), F.min("root").alias("root"))))
        if new.where("old <> root").isEmpty():
            return new.select("node", "root")
        labels = new.select("node", "root")


def needed_matches(threshold: float, tolerance: float) -> np.ndarray:
    """Least number of equal values among the first n at which P(similarity >= threshold) is not below tolerance."""
    out = []
    for n in range(STEP, BANDS * ROWS + 1, STEP):
        below, least = 0.0, n
        for m in range(n + 1):  # P(similarity >= t | m of n) under a uniform prior is P(Binomial(n + 1, t) <= m)
            below += comb(n + 1, m) * threshold**m * (1 - threshold) ** (n + 1 - m)
            if below >= tolerance:
                least = m
                break
        out.append(least)
    return np.array(out)


def prune(sig_a: np.ndarray, sig_b: np.ndarray, a: np.ndarray, b: np.ndarray, needed: np.ndarray) -> np.ndarray:
    """Which of the pairs (a, b) survive the incremental comparison."""
    alive = np.arange(len(a))
    matches = np.zeros(len(a), np.int32)
    for k, least in enumerate(needed):
        cols = slice(k * STEP, (k + 1) * STEP)
        matches = matches + (sig_a[a[alive], cols] == sig_b[b[alive], cols]).sum(axis=1, dtype=np.int32)
        keep = matches >= least
        alive, matches = alive[keep], matches[keep]
        if not len(alive):
            break
    return alive


def overlaps(sets: list[np.ndarray], a: np.ndarray, b: np.ndarray, rows_a: np.ndarray, rows_b: np.ndarray) -> np.ndarray:
    """Exact sizes of the intersections of sets[rows_a[a]] and sets[rows_b[b]]."""
    if len(a) <= 8 * (len(rows_a) + len(rows_b)):
        return np.array([len(np.intersect1d(sets[rows_a[i]], sets[rows_b[j]], assume_unique=True)) for i, j in zip(a, b, strict=True)], np.int64)
    used = np.union1d(rows_a, rows_b)
    flat = np.concatenate([sets[i] for i in used])
    owner = np.repeat(used, [len(sets[i]) for i in used])
    order = np.argsort(flat, kind="stable")
    flat, owner = flat[order], owner[order]
    new = np.ones(len(flat), bool)
    new[1:] = flat[1:] != flat[:-1]
    column = np.cumsum(new) - 1
    shared = np.bincount(column)[column] > 1
    owner = owner[shared]
    column = np.unique(column[shared], return_inverse=True)[1]
    place_a, place_b = np.full(len(sets), -1), np.full(len(sets), -1)
    place_a[rows_a], place_b[rows_b] = np.arange(len(rows_a)), np.arange(len(rows_b))
    total = np.zeros((len(rows_a), len(rows_b)), np.float32)
    for low in range(0, int(column.max()) + 1 if len(column) else 0, 4096):
        lo, hi = np.searchsorted(column, [low, low + 4096])  # columns are sorted
        sides = []
        for place, rows in ((place_a, rows_a), (place_b, rows_b)):
            at = place[owner[lo:hi]]
            m = np.zeros((len(rows), 4096), np.float32)
            m[at[at >= 0], column[lo:hi][at >= 0] - low] = 1
            sides.append(m)
        total += sides[0] @ sides[1].T
    return total[a, b].astype(np.int64)


_FOUND = pa.schema([("cls", pa.int64()), ("links", pa.int64()), ("above", pa.int64())])


def compare_cell(cls: np.ndarray, copies: np.ndarray, sets: list[np.ndarray], block: np.ndarray, cell: tuple[int, int], only: int, threshold: float, tolerance: float) -> tuple[np.ndarray, np.ndarray]:
    """Links (weighted by copies) of each class of one cell, and the class above it in the tree of those that it hangs together with; only: the band that must be a pair's first common one, or -1."""
    share = Fraction(str(threshold))
    rows_a, rows_b = np.flatnonzero(block == cell[0]), np.flatnonzero(block == cell[1])
    offsets = np.concatenate([[0], np.cumsum([len(s) for s in sets])])
    sig = signatures(np.concatenate(sets), offsets)
    keys = band_keys(sig)
    sig_a, sig_b, key_a, key_b = sig[rows_a], sig[rows_b], keys[rows_a], keys[rows_b]
    sizes = np.diff(offsets)
    needed = needed_matches(threshold, tolerance)
    links, above = np.zeros(len(cls), np.int64), np.arange(len(cls))
    pairs_a, pairs_b = [], []
    for low in range(0, len(rows_a), 256):
        some = np.zeros((min(256, len(rows_a) - low), len(rows_b)), bool)
        for band in range(BANDS) if only < 0 else [only]:
            some |= key_a[low : low + 256, band][:, None] == key_b[:, band][None, :]
        for band in range(only):
            some &= key_a[low : low + 256, band][:, None] != key_b[:, band][None, :]
        a, b = np.nonzero(some)
        a += low
        if cell[0] == cell[1]:
            a, b = a[a < b], b[a < b]
        for i in range(0, len(a), 200_000):
            alive = prune(sig_a, sig_b, a[i : i + 200_000], b[i : i + 200_000], needed)
            pairs_a.append(a[i : i + 200_000][alive])
            pairs_b.append(b[i : i + 200_000][alive])
    a, b = (np.concatenate(p) if p else np.zeros(0, np.int64) for p in (pairs_a, pairs_b))
    if len(a):
        common_size = overlaps(sets, a, b, rows_a, rows_b)
        a, b = rows_a[a], rows_b[b]
        union = sizes[a] + sizes[b] - common_size
        real = common_size * share.denominator >= union * share.numerator
        a, b = a[real], b[real]
        np.add.at(links, a, copies[b])
        np.add.at(links, b, copies[a])
        label = np.arange(len(cls))
        while True:
            before = label.copy()
            np.minimum.at(label, a, label[b])
            np.minimum.at(label, b, label[a])
            label = label[label]
            if (label == before).all():
                break
        above = tree(label)
    return links, cls[above]


def verify(threshold: float, tolerance: float) -> Callable[[pa.Table], pa.Table]:
    def run(table: pa.Table) -> pa.Table:
        comp, low, high, block, cls, copies, band = (table.column(c).to_numpy() for c in ("comp", "low", "high", "block", "cls", "copies", "band"))
        payload = table.column("grams")
        order = np.lexsort((cls, high, low, band, comp))
        key = np.stack([comp, band, low, high, cls], axis=1)[order]
        fresh = np.ones(len(order), bool)
        fresh[1:] = (key[1:] != key[:-1]).any(axis=1)  # a class may come from a repeated row
        order, key = order[fresh], key[fresh]
        cut = np.flatnonzero((key[1:, :4] != key[:-1, :4]).any(axis=1)) + 1
        out = []
        for rows in np.split(order, cut):
            sets = [np.frombuffer(payload[int(i)].as_py(), np.uint64) for i in rows]
            links, above = compare_cell(cls[rows], copies[rows], sets, block[rows], (int(low[rows[0]]), int(high[rows[0]])), int(band[rows[0]]), threshold, tolerance)
            out.append(pa.table([pa.array(cls[rows]), pa.array(links), pa.array(above)], schema=_FOUND))
        return pa.concat_tables(out) if out else _FOUND.empty_table()

    return run


_SETS = "comp long, size long, cls long, copies long, grams binary"


def _grams(n_words: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = common.utf8(batch.column("text"))
            for a, b, part, at in common.chunks(data, offsets):
                starts, ends, woffsets = common.word_bounds(part, at)
                grams, soffsets = common.shingles(common.word_hashes(part, starts, ends), woffsets, n_words)
                made = [np.unique(grams[soffsets[i] : soffsets[i + 1]]).tobytes() for i in range(b - a)]
                yield pa.record_batch([*(batch.column(c).slice(a, b - a) for c in ("comp", "size", "cls", "copies")), pa.array(made, pa.binary())], names=["comp", "size", "cls", "copies", "grams"])

    return run


def _bands(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Each set's bucket in each band."""
    for batch in batches:
        sets = [np.frombuffer(g, np.uint64) for g in batch.column("grams").to_pylist()]
        for i in range(0, len(sets), 256):
            some = sets[i : i + 256]
            keys = band_keys(signatures(np.concatenate(some), np.concatenate([[0], np.cumsum([len(s) for s in some])])))
            yield pa.record_batch([pa.array(np.repeat(batch.column("cls").to_numpy()[i : i + 256], BANDS)), pa.array(np.tile(np.arange(BANDS, dtype=np.int32), len(some))), pa.array(keys.ravel().view(np.int64))], names=["cls", "band", "key"])


def _cells(members: DataFrame) -> DataFrame:
    """members (group, band, size of the group, cls) in the cells of their group's blocks: a block meets every block, itself included, in the cell of the two."""
    placed = members.withColumn("blocks", F.ceil(F.col("size") / BLOCK).cast("long")).withColumn("block", F.pmod(F.xxhash64("cls"), "blocks"))
    spread = placed.withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)))
    return spread.withColumns({"low": F.least("block", "other"), "high": F.greatest("block", "other")}).drop("other", "size")


def jaccard_classes(docs: DataFrame, threshold: float = THRESHOLD, n_words: int = WORDS, tolerance: float = TOLERANCE) -> DataFrame:
    """doc_id, did, dh, class_id (least doc_id of the connected component), root (its least class hash, null without words), n_links (documents of at least the threshold, copies included), n_shingles."""
    n = common.parts(docs)
    rows = common.identified(docs)
    made = common.checkpointed(rows.mapInArrow(sketch(16 * n, n_words), "bucket long, kind int, payload binary"))
    ids = made.where(F.col("kind") == _IDS).select("payload").mapInArrow(_read_ids, "doc_id long, did long, dh binary, cls long, n long")
    links = made.where(F.col("kind") != _IDS).repartition(n, F.when(F.col("kind") == _KEYS, F.col("bucket")).otherwise(F.xxhash64("payload"))).mapInArrow(_read_links, "a long, b long")
    classes = ids.where("cls is not null").groupBy("cls").agg(F.count(F.lit(1)).alias("copies"), F.min("doc_id").alias("least"), F.min(F.struct("did", "dh")).alias("first"))

    near = components(links)
    sizes = near.groupBy("root").agg(F.count(F.lit(1)).alias("size"))
    sized = near.join(sizes, "root")
    asked = sized.join(classes, sized["node"] == classes["cls"]).select("first.did", "first.dh", "cls", "copies", F.col("root").alias("comp"), "size")

    def sets_of(some: DataFrame) -> DataFrame:
        found = rows.select("did", "dh", "text").join(some, ["did", "dh"]).select("comp", "size", "cls", "copies", "text")
        return found.mapInArrow(_grams(n_words), _SETS)

    cells = _cells(sets_of(asked.where(F.col("size") <= GIANT)).withColumn("band", F.lit(-1)))
    if not sizes.where(F.col("size") > GIANT).isEmpty():
        sets = common.checkpointed(sets_of(asked.where(F.col("size") > GIANT)))
        buckets = sets.select("cls", "grams").mapInArrow(_bands, "cls long, band int, key long").select("cls", "band", F.xxhash64("band", "key").alias("comp"))
        shared = buckets.groupBy("comp").agg(F.count(F.lit(1)).alias("size")).where("size > 1")
        cells = cells.unionByName(_cells(buckets.join(shared, "comp")).join(sets.select("cls", "copies", "grams"), "cls"))
    group = F.when(F.col("blocks") == 1, F.pmod(F.xxhash64("comp"), F.lit(16 * n))).otherwise(F.xxhash64("comp", "low", "high"))
    found = common.checkpointed(cells.withColumn("group", group).drop("blocks").groupBy("group").applyInArrow(verify(threshold, tolerance), "cls long, links long, above long"))

    linked = found.groupBy("cls").agg(F.sum("links").alias("links"))
    final = components(found.where("cls <> above").select(F.col("cls").alias("a"), F.col("above").alias("b")))
    by_class = classes.join(linked, "cls", "left").join(final.withColumnRenamed("node", "cls"), "cls", "left")
    by_class = by_class.select("cls", "least", F.coalesce("root", "cls").alias("root"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"))
    heads = by_class.groupBy("root").agg(F.min("least").alias("class_id"))
    by_class = by_class.join(heads, "root").select("cls", "root", "class_id", "n_links")
    return ids.join(by_class, "cls", "left").select("doc_id", "did", "dh", F.when(F.col("cls").isNull(), F.col("doc_id")).otherwise(F.col("class_id")).alias("class_id"), "root", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.col("n").alias("n_shingles"))


def op1_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = jaccard_classes(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return found.select("doc_id", "class_id", "n_links", "n_shingles")
