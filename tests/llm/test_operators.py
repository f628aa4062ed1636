"""Each operator against brute force, on small fixtures with nulls, empty texts, ties, repeated rows and extra columns."""

import random
import re
import time
from collections import Counter
from hashlib import sha256
from zlib import crc32

import duckdb
import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pytest
from pyspark.sql import functions as F

from contractflow.llm import common, jaccard_join
from contractflow.llm.bin_packing import best_counts, bin_packing, fill, tokenizer_path, tokens
from contractflow.llm.chat_format import OP10_SQL, chat_format, op10_chat_format, read_back
from contractflow.llm.debruijn_dedup import debruijn_dedup
from contractflow.llm.decontamination import decontamination
from contractflow.llm.language_id import identify, learn
from contractflow.llm.prefix_free_dedup import prefix_free_dedup
from contractflow.llm.pseudo_likelihood import pseudo_likelihood, train as train_network
from contractflow.llm.quality_divergence import _BETWEEN, common_words, jensen_shannon, quality_divergence
from contractflow.llm.toxicity_chain import toxicity_chain, train as train_chain

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, class string, bucket int, words string"


@pytest.fixture(scope="module")
def texts():
    rng = np.random.default_rng(5)
    words = ["".join(rng.choice(list("abcdeé"), rng.integers(1, 7))) for _ in range(300)]
    make = lambda n: " ".join(rng.choice(words, n))
    passage = make(60)
    near = make(120).split()
    out = {1: None, 2: "", 3: "one", 4: " \n\t ", 5: make(400), 8: passage, 9: passage + "\n" + make(30), 10: make(20) + " " + passage + " " + make(9), 11: "x " * 300, 12: make(3000)}
    out[6] = out[5]
    for i in range(20, 32):
        copy = list(near)
        copy[rng.integers(0, 120)] = "changed"
        out[i] = " ".join(copy)
    out[40] = passage + " " + passage
    out[41] = "a b c"
    out[42] = "a b c"
    return out


@pytest.fixture(scope="module")
def docs(spark, texts):
    rows = [(i, t, "en" if i % 2 else None, "s", len(t or ""), "x", 1, "y") for i, t in texts.items()]
    rows += [rows[4], (None, texts[8], "en", None, None, None, None, None), (None, None, None, None, None, None, None, None), (5, "other text of the same id", "en", "s", 1, "x", 1, "y")]
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def unique_rows(docs):
    return sorted({(r["doc_id"], r["text"] or "") for r in docs.collect()}, key=lambda r: (r[0] is not None, r[0] or 0, dh_of(r[1])[:4]))


def dh_of(text):
    return sha256((text or "").encode()).digest()


@pytest.mark.parametrize("hot", [256, 1])
def test_bytes_that_stand_earlier_go(docs, empty, hot):
    found = prefix_free_dedup(docs, hot=hot).collect()
    got = {(r["doc_id"], bytes(r["dh"])): r for r in found}
    assert len(found) == docs.count()
    seen = set()
    for i, text in unique_rows(docs):
        b = text.encode()
        gone = bytearray(len(b))
        for p in range(len(b) - 99):
            if b[p : p + 100] in seen:
                gone[p : p + 100] = b"\1" * 100
            seen.add(b[p : p + 100])
        r = got[i, dh_of(text)]
        assert (r["n_bytes"], bytes(r["kept"])) == (len(b), bytes(c for c, g in zip(b, gone, strict=True) if not g)), i
        assert len(r["spans"]) == len(re.findall(rb"\x01+", bytes(gone)))
    assert prefix_free_dedup(empty).count() == 0


def test_repeated_word_windows_go(docs, empty):
    rows = unique_rows(docs)
    words = {r: WORD.findall(r[1]) for r in rows}
    count = Counter(tuple(w[p : p + 35]) for w in words.values() for p in range(len(w) - 34))
    got = {(r["doc_id"], bytes(r["dh"])): r for r in debruijn_dedup(docs).collect()}
    removed = 0
    for r, w in words.items():
        gone = [False] * len(w)
        for p in range(len(w) - 34):
            if count[tuple(w[p : p + 35])] > 1:
                gone[p : p + 35] = [True] * 35
        removed += sum(gone)
        assert got[r[0], dh_of(r[1])]["kept"] == " ".join(x for x, g in zip(w, gone, strict=True) if not g)
    assert removed > 500
    assert debruijn_dedup(empty).count() == 0


def test_a_long_text_is_parsed_in_parts(monkeypatch):
    """Each window has the same trigger, in whatever parts a text is read."""
    from contractflow.llm import prefix_free_dedup as op7

    rng = np.random.default_rng(6)
    data = rng.integers(97, 103, 9000).astype(np.uint8)
    data[4000:5500] = data[500:2000]
    offsets = np.array([0, 50, 50, 7000, 7120, 9000])

    def triggers(chunk):
        monkeypatch.setattr(op7, "CHUNK", chunk)
        row, start, count, left, _, digest = op7.parse(data, offsets, 100, 32)
        assert (np.diff(row) >= 0).all() and len(digest) == len(row)
        return {(r, w): s + d for r, s, n, d in zip(row.tolist(), start.tolist(), count.tolist(), left.tolist(), strict=True) for w in range(s, s + n)}

    whole = triggers(1 << 18)
    assert set(whole) == {(r, w) for r, (a, b) in enumerate(zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)) for w in range(a, b - 99)}
    assert triggers(300) == whole


@pytest.mark.parametrize(("block", "giant"), [(512, 20480), (3, 20480), (3, 1)])
def test_jaccard_classes_and_links(docs, empty, block, giant, monkeypatch):
    monkeypatch.setattr(jaccard_join, "BLOCK", block)
    monkeypatch.setattr(jaccard_join, "GIANT", giant)  # 1: every component is compared band by band
    rows = [(r["doc_id"], r["text"] or "") for r in docs.collect()]
    sets = []
    for _, text in rows:
        w = WORD.findall(text)
        sets.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} or ({tuple(w)} if w else set()))
    near = [{j for j, b in enumerate(sets) if j != i and a and b and 5 * len(a & b) >= 4 * len(a | b)} for i, a in enumerate(sets)]
    root = {}
    for i in range(len(rows)):
        stack = [i]
        while stack:
            k = stack.pop()
            if k not in root:
                root[k] = i
                stack += near[k]
    ids = {i: min((rows[k][0] for k in root if root[k] == root[i] and rows[k][0] is not None), default=None) for i in root}
    want = Counter((rows[i][0], dh_of(rows[i][1]), ids[i] if sets[i] else rows[i][0], len(near[i])) for i in root)
    got = Counter((r["doc_id"], bytes(r["dh"]), r["class_id"], r["n_links"]) for r in jaccard_join.jaccard_classes(docs).collect())
    assert got == want
    assert jaccard_join.jaccard_classes(empty).count() == 0


def test_needed_matches_follow_the_posterior():
    needed = jaccard_join.needed_matches(0.8, 1e-7)
    assert (np.diff(needed) > 0).all() and needed[-1] < 0.8 * jaccard_join.BANDS * jaccard_join.ROWS


def test_pieces_hold_every_token_once(docs, texts, empty):
    got = bin_packing(docs).collect()
    coder = tokens(tokenizer_path()).tokenizer
    wanted = sorted((i if i is not None else -1, tuple(coder.encode(t or "", add_special_tokens=False).ids) + (1,)) for i, t in [(r["doc_id"], r["text"]) for r in docs.collect()])
    by = {}
    for r in got:
        piece = np.frombuffer(r["ids"], "<u4")
        assert crc32(piece.tobytes()) == r["ids_crc32"] and len(piece) == r["length"]
        by.setdefault((r["doc_id"] if r["doc_id"] is not None else -1, r["doc_tokens"]), []).append((r["start"], tuple(piece)))
    flat = sorted(x for parts in by.values() for _, p in parts for x in p)
    assert flat == sorted(x for _, ids in wanted for x in ids)
    for (i, n), parts in by.items():
        if sum(w[0] == i and len(w[1]) == n for w in wanted) == 1:
            assert sum((p for _, p in sorted(parts)), ()) == next(w[1] for w in wanted if w[0] == i and len(w[1]) == n)
    ends = {}
    for r in sorted(got, key=lambda r: (r["sequence_id"], r["offset"])):
        assert r["offset"] == ends.get(r["sequence_id"], 0)
        ends[r["sequence_id"]] = r["offset"] + r["length"]
    assert all(e <= 2048 and (e == 2048 or e & (e - 1) == 0) for e in ends.values())
    assert bin_packing(empty).count() == 0


def test_word_tokens_are_the_tokenizers_for_any_text():
    coder, rng = tokens(tokenizer_path()), random.Random(3)
    pools = [[chr(i) for i in range(256)], list(" .,'\n_-ab1é²\x1c\x1f\x85\xa0"), [chr(rng.choice([rng.randrange(32, 0x3000), rng.randrange(0x3000, 0xD800), rng.randrange(0xE000, 0x1FFFF)])) for _ in range(400)] + list(" .,a")]
    for pool in pools:
        for text in ("".join(rng.choices(pool, k=rng.randrange(1, 14))) for _ in range(2000)):
            assert np.frombuffer(coder.encode(text), coder.kind).tolist() == coder.tokenizer.encode(text, add_special_tokens=False).ids, repr(text)


@pytest.mark.parametrize("text", ["It's 3.5, don't... <|endoftext|> A,.b _,x", "Ünïcode ΑΣ. İx ﬁ", "a  b\n\nc\t d,e.f", "x\x1cy\x85z\xa0w", ",", ". ."])
def test_word_tokens_are_the_tokenizers(text):
    coder = tokens(tokenizer_path())
    assert np.frombuffer(coder.encode(text), coder.kind).tolist() == coder.tokenizer.encode(text, add_special_tokens=False).ids


def test_subset_sums_are_best():
    rng = np.random.default_rng(1)
    for _ in range(60):
        lengths = sorted({int(x) for x in rng.integers(2, 40, 5)})
        counts = [int(x) for x in rng.integers(1, 4, len(lengths))]
        best = {0}
        for length, n in zip(lengths, counts, strict=True):
            best = {b + k * length for b in best for k in range(n + 1) if b + k * length <= 97}
        got = best_counts(lengths, counts, 97)
        assert all(g <= n for g, n in zip(got, counts, strict=True))
        assert sum(g * x for g, x in zip(got, lengths, strict=True)) == max(best)
    sizes = [int(x) for x in rng.integers(1, 300, 200)]
    windows = fill(sizes, 128)
    assert sum(p[2] for w in windows for p in w) == sum(sizes)
    assert all(sum(p[2] for p in w) == 128 for w in windows[: sum(sizes) // 128])


def test_windows_are_filled_as_well_as_whole_rests_can():
    rng = np.random.default_rng(4)
    sizes = [int(x) for x in rng.integers(30, 100, 60) * 2]
    left = Counter((i, s) for i, s in enumerate(sizes))
    for window in fill(sizes, 255):
        if any(start or length != sizes[item] for item, start, length in window[:-1]) or sum(p[2] for p in window) < 255:
            break  # from here on rests have been cut
        lead, *others = window
        assert lead[2] == max(s for _, s in left)  # the longest opens the window
        left -= Counter([(lead[0], lead[2])])
        best = {0}
        for _, s in left:
            best |= {b + s for b in best if b + s <= 255 - lead[2]}
        whole = [p for p in others if p[2] == sizes[p[0]]]
        assert sum(p[2] for p in whole) == max(best)  # even sizes never fill an odd window, so the last piece is a cut one
        left -= Counter((p[0], p[2]) for p in whole)
        for item, _, length in others:
            if length != sizes[item]:
                left -= Counter([(item, sizes[item])])
                left[item, sizes[item] - length] += 1
        break


def test_texts_of_equal_sums_stay_apart(spark):
    """Words that a polynomial modulo 2**64 cannot tell apart, and texts of one crc32 without an id."""
    one = "".join("ab"[i.bit_count() % 2] for i in range(1024))
    other = one.translate(str.maketrans("ab", "ba"))
    rest = " ".join(f"w{i}" for i in range(34))
    docs = spark.createDataFrame([(1, f"{one} {rest}"), (2, f"{other} {rest}")], "doc_id long, text string")
    assert all(not r["spans"] for r in debruijn_dedup(docs).collect())
    passage = " ".join(f"p{i}" for i in range(40))
    seen, pair = {}, None
    for i in range(400_000):
        text = f"{'x ' * (i % 4)}{i} {passage}"
        if (before := seen.setdefault(crc32(text.encode()), text)) != text:
            pair = (before, text)
            break
    pair = pair or (f"1 {passage}", f"x 2 {passage}")
    docs = spark.createDataFrame([(None, t) for t in pair], "doc_id long, text string")
    got = debruijn_dedup(docs).collect()
    assert sorted(r["kept"] for r in got) == sorted(t[: t.index(" p0")] for t in pair)


def test_paths_survive_colliding_hashes(texts, monkeypatch):
    """With hashes of a few bits most paths do not agree, and their windows are compared by themselves."""
    from contractflow.llm import debruijn_dedup as op8
    from contractflow.llm import parcels

    def weak(data, starts, ends):
        sizes = (ends - starts).astype(np.uint64)
        return common.splitmix(np.minimum(sizes, np.uint64(3)) + data[starts].astype(np.uint64) % np.uint64(2))

    monkeypatch.setattr(common, "word_hashes", weak)
    rows = [(i, t) for i, t in texts.items() if t]
    homes, n = 3, 2
    tables = {}
    for h in range(homes):
        some = [r for r in rows if r[0] % homes == h]
        ids = pa.array([r[0] for r in some])
        tables[h] = pa.table([pa.array([h] * len(some)), ids, ids, pa.array([dh_of(r[1]) for r in some]), pa.array([r[1].encode() for r in some])], names=["home", "doc_id", "did", "dh", "text"])

    def at_buckets(sent, ask, tell, kinds, join):
        made = []
        for b in range(n):
            rows = pa.concat_tables(sent).filter(pc.equal(pa.concat_tables(sent).column("place"), b))
            made += list(parcels.joined_on_key(ask, tell, kinds, join)(iter(rows.to_batches())))
        return pa.Table.from_batches(made, parcels.SCHEMA)

    def at_homes(step, notes):
        return [step(t, notes.filter(pc.equal(notes.column("home"), h))) for h, t in tables.items()]

    notes = at_buckets([op8.send_edges(35, n)(t) for t in tables.values()], op8._EDGES, op8._MANY, ("u1",), op8.stand_twice)
    notes = at_buckets(at_homes(op8.send_neighbours(35, n), notes), op8._NEXT, op8._SINGLE, ("u4", "u1", "u4", "u1"), op8.do_not_branch)
    notes = at_buckets(at_homes(op8.send_paths(35, n), notes), op8._PATHS, op8._AGREED, ("u8", "u8", "u1"), op8.agree)
    asked = at_homes(op8.send_windows(35, n), notes)
    assert any(op8._WINDOWS in t.column("kind").to_pylist() for t in asked)
    notes = at_buckets(asked, op8._WINDOWS, op8._FOUND, ("u8", "u1"), op8.stand_twice_whole)
    got = {r["doc_id"]: r["kept"] for t in at_homes(op8.remove(35, n), notes) for r in t.to_pylist()}
    words = {i: WORD.findall(t) for i, t in rows}
    count = Counter(tuple(w[p : p + 35]) for w in words.values() for p in range(len(w) - 34))
    for i, w in words.items():
        gone = [False] * len(w)
        for p in range(len(w) - 34):
            if count[tuple(w[p : p + 35])] > 1:
                gone[p : p + 35] = [True] * 35
        assert got[i] == " ".join(x for x, g in zip(w, gone, strict=True) if not g)


def test_templates_catch_other_numbers_and_names(spark, empty):
    item = "A train travels 120 km in 2 hours and the driver called Anna Miller stops at the old bridge for 15 minutes before it goes on"
    other = item.replace("120", "300").replace("Anna", "Berta")
    mixed = item.replace("in 2 hours", "in 7 hours") + " while 120 km away"
    rows = [(1, item), (2, "Before it all began we had read this. " + other + " and then more"), (3, "nothing of the kind stands here at all today my friend"), (4, None), (5, ""), (6, item.upper()), (2, "Before it all began we had read this. " + other + " and then more"), (7, mixed)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    items = spark.createDataFrame([(10, item), (11, None), (12, "too short"), (10, item)], "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]) for r in decontamination(docs, items).collect()}
    assert {(1, 10), (2, 10), (6, 10), (7, 10)} >= got >= {(1, 10), (2, 10), (7, 10)}
    twisted = "A train travels 120 km in 2 hours and the driver sees 120 cows for 2 minutes"
    changed = twisted.replace("sees 120 cows", "sees 130 cows")
    docs = spark.createDataFrame([(1, twisted), (2, changed)], "doc_id long, text string")
    items = spark.createDataFrame([(1, twisted)], "item_id long, text string")
    got = {r["doc_id"]: r["words"] for r in decontamination(docs, items, 17).collect()}
    assert got == {1: 17}
    assert decontamination(empty, items).count() == 0 and decontamination(docs, items.where("false")).count() == 0


def test_quality_counts(docs, empty):
    rows = Counter()
    for r in docs.collect():
        x = r["text"] or ""
        w = WORD.findall(x)
        g = Counter(zip(w, w[1:], w[2:], strict=False))
        covered = {j for i in range(len(w) - 2) if g[w[i], w[i + 1], w[i + 2]] > 1 for j in (i, i + 1, i + 2)}
        lines = [y for y in x.split("\n") if WORD.search(y)]
        rows[r["doc_id"], len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", x)), len(lines) - len(set(lines)), len(covered), len(w) < 50 or 100 * len(covered) > 50 * len(w)] += 1
    got = quality_divergence(docs).collect()
    assert Counter((r["doc_id"], r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"], r["base_failed"]) for r in got) == rows
    assert all(0 <= r["char_distance"] <= 1 and 0 <= r["word_distance"] <= 1 and not (r["base_failed"] and r["kept"]) for r in got)
    assert quality_divergence(empty).count() == 0


def test_divergence_of_odd_documents(spark):
    plain = [(i, " ".join(["the of and to cat dog house garden river"] * 12) + f" {' '.join(f'w{k}x{i}' for k in range(120))}") for i in range(30)]
    odd = [(99, "#%$ &&& ***" * 60 + " the of " + " ".join(f"&{k}%%$$##*" for k in range(200)))]
    got = {r["doc_id"]: r for r in quality_divergence(spark.createDataFrame(plain + odd, "doc_id long, text string").withColumn("lang", F.lit("en"))).collect()}
    assert got[99]["char_distance"] > 2 * max(got[i]["char_distance"] for i in range(30))


def test_separators_cost_no_more_than_three_marks(spark, small):
    """A class given as ranges took several times a listed one on the same texts."""
    docs = spark.read.parquet(f"{small}/documents.parquet").select("text").crossJoin(spark.range(60)).repartition(4).cache()
    docs.count()

    def seconds(inside):
        start = time.perf_counter()
        docs.select(F.regexp_count("text", F.lit(f"[^{inside}]++"))).write.format("noop").mode("overwrite").save()
        return time.perf_counter() - start

    own, listed = zip(*[(seconds(_BETWEEN), seconds("., ")) for _ in range(5)], strict=True)
    assert min(own) < 2.5 * min(listed), (own, listed)
    docs.unpersist()


def test_every_ascii_character_separates_or_not(spark):
    texts = [(f"{chr(c)}Ab{chr(c)}cd{chr(c)}\U0001d538bcde ab abcdef é", f"{c}") for c in range(1, 128)]
    got = {r["lang"]: r["reference"] for r in common_words(spark.createDataFrame(texts, "text string, lang string")).collect()}
    for text, lang in texts:
        count = Counter(w for w in re.findall(r"[^\x20\x09-\x0D!-/:-@\[-`{-~]+", text.lower()) if len(w) <= 5)
        assert got[lang] == sorted(count, key=lambda w: (-count[w], w.encode()))[:24], lang


def test_divergence_of_histograms(spark):
    rows = [([1.0, 2.0, 0.0], [3.0, 0.0, 5.0]), ([0.0, 0.0, 0.0], [1.0, 2.0, 3.0]), ([1.0, 1.0, 2.0], [2.0, 2.0, 4.0]), ([4.0, 0.0, 0.0], [0.0, 7.0, 0.0]), ([1.0, 0.0, 0.0], [0.0, 0.0, 0.0])]
    got = spark.createDataFrame(rows, "p array<double>, q array<double>").select("p", "q", jensen_shannon(F.col("p"), F.col("q")).alias("d")).collect()
    for r in got:
        p, q = np.array(r["p"]), np.array(r["q"])
        want = 0.0
        if p.sum() and q.sum():
            p, q = p / p.sum(), q / q.sum()
            want = np.sqrt(max(0.0, sum(x * np.log2(2 * x / (x + y)) for a, b in ((p, q), (q, p)) for x, y in zip(a, b, strict=True) if x) / 2))
        assert abs(r["d"] - want) < 1e-12


def test_languages_are_told_apart(spark, small, empty):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    fold = F.crc32(F.col("doc_id").cast("string")) % 3
    extra = spark.createDataFrame([(-1, None), (-2, "123 !?"), (-3, ""), (-4, "ж")], "doc_id long, text string")
    rows = docs.where(fold == 1).select("doc_id", "text").union(extra)
    got = {r["doc_id"]: r for r in identify(rows, learn(docs.where(fold != 1))).collect()}
    truth = {r["doc_id"]: r["lang"] for r in docs.where(fold == 1).collect()}
    assert np.mean([got[i]["lang_pred"] == x for i, x in truth.items()]) > 0.95
    assert all(got[i]["lang_pred"] == "und" and got[i]["score"] == 0 for i in (-1, -2, -3)) and got[-4]["lang_pred"] in set(truth.values())
    assert learn(empty) is None and identify(rows, None).where("lang_pred <> 'und'").count() == 0


def test_languages_are_those_of_exact_sets(spark, small):
    """The bit-sliced filters against sets of n-grams without false positives."""
    from contractflow.llm import language_id as op2

    docs = spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text", "lang").withColumn("score", F.lit("taken"))
    rows = docs.collect()

    def grams_of(text):
        b = bytes(c if 97 <= c <= 122 or c >= 128 else c + 32 if 65 <= c <= 90 else 32 for c in (text or "").encode())
        b = re.sub(rb"\xc3[\x80-\x96\x98-\x9e]", lambda m: bytes([0xC3, m[0][1] + 32]), b)
        return [b[i : i + 4] for i in range(len(b) - 3) if b"  " not in b[i : i + 4]]

    counts = {}
    for r in rows:
        if r["lang"] is not None:
            counts.setdefault(r["lang"], Counter()).update(grams_of(r["text"]))
    rates = {x: {g: n / sum(c.values()) for g, n in c.items()} for x, c in counts.items()}
    best = {}
    for c in rates.values():
        for g, v in c.items():
            best[g] = max(best.get(g, 0), v)
    sets = {x: {g for g, v in c.items() if v >= op2.MIN_RATE and v >= op2.MIN_SHARE * best[g]} for x, c in rates.items()}
    got = {r["doc_id"]: r for r in identify(docs, learn(docs)).collect()}
    clear = 0
    for r in rows:
        found = grams_of(r["text"])
        hits = sorted(((sum(g in s for g in found), x) for x, s in sets.items()), reverse=True)
        if found and hits[0][0] > 1.1 * hits[1][0] + 3:
            clear += 1
            assert got[r["doc_id"]]["lang_pred"] == hits[0][1]
            assert abs(got[r["doc_id"]]["score"] - hits[0][0] / sum(h for h, _ in hits)) < 0.02
    assert clear > 0.8 * len(rows)


def test_literal_contamination_is_the_brute_force_one(spark):
    rng = np.random.default_rng(21)
    words = ["".join(rng.choice(list("bdfghkmnprtvz"), 6)) for _ in range(3000)]
    items = {k: rng.choice(words, n, replace=False).tolist() for k, n in enumerate([1, 2, 5, 7, 8, 9, 12, 13, 14, 20, 40, 40])}
    texts = {}
    for i in range(150):
        line = rng.choice(words, 40).tolist()
        own = items[int(rng.integers(0, len(items)))]
        n = min(len(own), int(rng.integers(1, 20)))
        at, place = int(rng.integers(0, len(own) - n + 1)), int(rng.integers(0, 40))
        texts[i] = line[:place] + own[at : at + n] + line[place:]

    def run_of(a, b):
        best, row = 0, [0] * (len(b) + 1)
        for x in a:
            row = [0] + [row[j] + 1 if x == y else 0 for j, y in enumerate(b)]
            best = max(best, *row)
        return best

    want = {(i, k) for i, t in texts.items() for k, w in items.items() if run_of(t, w) >= min(13, len(w))}
    docs = spark.createDataFrame([(i, " ".join(t)) for i, t in texts.items()], "doc_id long, text string")
    made = decontamination(docs, spark.createDataFrame([(k, " ".join(w)) for k, w in items.items()], "item_id long, text string"))
    assert {(r["doc_id"], r["item_id"]) for r in made.collect()} == want and len(want) > 30


def test_pseudo_likelihood_learns_the_same_however_rows_are_dealt(spark, small, empty):
    """Well above the unigram model on documents that it has not read, whatever the partitions."""
    from contractflow.llm import pseudo_likelihood as op6

    docs = spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text")
    known, held_out = docs.where("doc_id % 5 <> 0"), docs.where("doc_id % 5 = 0")
    found = []
    for n in (1, 7, 64):
        net = train_network(known.repartition(n))
        rows = pseudo_likelihood(held_out.repartition(3), net, op6.word_counts(known)).collect()
        found.append(sum(r["log_likelihood"] for r in rows) / sum(r["n_tokens"] for r in rows))
    alone = pseudo_likelihood(held_out, op6.replace(net, gates=(0.0, 0.0)), op6.word_counts(known)).collect()
    unigram = sum(r["log_likelihood"] for r in alone) / sum(r["n_tokens"] for r in alone)
    assert max(found) - min(found) < 1e-4 and found[0] > unigram + 0.05
    assert all((r["n_tokens"] == 0) == (r["mean_log_likelihood"] is None) for r in rows)
    assert pseudo_likelihood(empty, train_network(empty)).count() == 0


def _own_network(rng):
    from contractflow.llm import pseudo_likelihood as op6

    return op6.Network.of(np.sort(rng.integers(0, 2**63, 5).astype(np.uint64)), rng.integers(0, 9, (4, op6.TOKENS + 1, op6.CLASSES)) * 1.0, rng.integers(0, 9, (4, op6.CLASSES + 1, op6.TOKENS)) * 1.0)


def test_pseudo_likelihood_is_the_networks_own():
    from contractflow.llm import pseudo_likelihood as op6

    net = _own_network(np.random.default_rng(3))
    data = np.frombuffer(b"one two three onetwo", np.uint8)
    padded, place, woffsets = net.tokens(data, np.array([0, 13, 20]))
    got = net.log_probabilities(padded, place)
    row = padded[place].tolist()
    for first, own in ((0, row[:3]), (3, row[3:])):
        line = [op6.TOKENS] * 2 + own + [op6.TOKENS] * 2
        for i, t in enumerate(own):
            around = [line[i + 2 + d] for d in (-2, -1, 1, 2)]
            c, m = divmod(t, op6.MEMBERS)
            z = net.class_bias + 0.5 * sum(net.class_weights[k][a] for k, a in enumerate(around))
            y = net.member_bias[c] + 0.5 * sum(net.member_weights[k][a // op6.MEMBERS, c] for k, a in enumerate(around))
            assert abs(got[first + i] - (z[c] - np.log(np.exp(z).sum()) + y[m] - np.log(np.exp(y).sum()))) < 1e-4


def test_the_gates_derivatives_are_those_of_the_likelihood():
    from dataclasses import replace

    rng = np.random.default_rng(8)
    net = _own_network(rng)
    data = np.frombuffer(" ".join(f"w{i}" for i in rng.integers(0, 50, 400)).encode(), np.uint8)
    padded, place, _ = net.tokens(data, np.array([0, len(data)]))
    made = net.derivatives(padded, place)
    for level in range(2):
        up, down = (replace(net, gates=tuple(0.5 + (e if k == level else 0) for k in range(2))).log_probabilities(padded, place).sum() for e in (0.01, -0.01))
        middle = net.log_probabilities(padded, place).sum()
        assert abs((up - down) / 0.02 - made[level, 0]) < 0.01 * abs(made[level, 0]) + 0.05
        assert abs((2 * middle - up - down) / 1e-4 - made[level, 1]) < 0.05 * made[level, 1]


@pytest.mark.parametrize("rate", [1e-5, 1.0])
def test_rare_words_are_scored_by_their_own_counts(spark, rate, monkeypatch):
    from contractflow.llm import pseudo_likelihood as op6

    monkeypatch.setattr(op6, "HOT_RATE", rate)  # 1.0: every count is asked from its bucket
    common_words = [f"common{i}" for i in range(op6.FREQUENT)]
    rare = [f"предложение{i}" for i in range(400)]
    texts = [" ".join(common_words)] * 20 + [f"{w} {w}" if i % 3 else w for i, w in enumerate(rare)] + [None, ""]
    rows = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    net = op6.Network.untrained(op6.vocabulary(rows))
    got = {r["doc_id"]: r for r in pseudo_likelihood(rows, net).collect()}
    count = Counter(w for t in texts if t for w in t.split())
    data = np.frombuffer(" ".join(count).encode(), np.uint8)
    padded, place, _ = net.tokens(data, np.array([0, len(data)]))
    token = dict(zip(count, padded[place].tolist(), strict=True))
    assert {w for w, k in token.items() if k < op6.FREQUENT} == set(common_words)
    shared = Counter()
    for w in rare:
        shared[token[w]] += count[w]
    assert len(got) == len(texts)
    for i, t in enumerate(texts):
        data = np.frombuffer((t or "").encode(), np.uint8)
        padded, place, _ = net.tokens(data, np.array([0, len(data)]))
        want = net.log_probabilities(padded, place).sum() + sum(np.log(count[w] / shared[token[w]]) for w in (t or "").split() if w in rare)
        assert abs(got[i]["log_likelihood"] - want) < 1e-3, i


def test_toxic_documents_are_told(spark, small, empty):
    rng = np.random.default_rng(3)
    words = ["".join(rng.choice(list("bdfghkmnprtvz"), 7)) for _ in range(400)]
    rows = []
    for i in range(400):
        text = rng.choice(words, 80).tolist()
        if i % 5 == 0:
            for w in rng.choice(["idiot", "scum", "moron", "worthless"], 3, replace=False):
                text.insert(rng.integers(0, 80), w.capitalize() + ".")
        if i % 3 == 0:
            text += ["click", "here", "now"]
        rows.append((i, " ".join(text)))
    docs = spark.createDataFrame(rows + [(-1, None), (-2, "")], "doc_id long, text string").withColumn("p_toxic", F.lit("taken"))
    labels = spark.createDataFrame([(i, 1 if i % 5 == 0 else 0, 0 if i % 3 == 0 else 1) for i in range(0, 400)][:300] + [(900, 1, 1), (7, None, None)], "doc_id long, toxic int, quality int")
    chain = train_chain(docs, labels)
    got = {r["doc_id"]: r for r in toxicity_chain(docs, chain).collect()}
    assert all((got[i]["p_toxic"] >= chain.cut) == (i % 5 == 0) for i in range(300, 400)) and not any(got[i]["p_toxic"] >= chain.cut for i in (-1, -2))
    assert np.mean([(got[i]["p_low_quality"] >= 0.5) == (i % 3 == 0) for i in range(300, 400)]) > 0.95
    assert all(max(got[i]["p_kind_1"], got[i]["p_kind_2"]) < 0.5 for i in range(300, 400) if i % 5)
    none = train_chain(docs, labels.where("false"))
    assert toxicity_chain(docs, none).where("p_toxic > 0.01").count() == 0
    assert toxicity_chain(empty.select("doc_id", "text"), chain).count() == 0
    only_toxic = train_chain(docs, labels.drop("quality"))
    assert {r["doc_id"] for r in toxicity_chain(docs, only_toxic).where(F.col("p_toxic") >= only_toxic.cut).collect()} == {i for i in range(400) if i % 5 == 0}


def test_the_chain_is_the_brute_force_one():
    """Each link is fitted on earlier links' probabilities, out of fold."""
    from contractflow.llm import toxicity_chain as op9

    rng = np.random.default_rng(2)
    present = rng.integers(0, 2, (120, 6)).astype(float)
    truth = [(present[:, 0] + rng.random(120) > 1).astype(float), (present[:, 1] * present[:, 2]).astype(float)]
    columns = (np.arange(3), np.arange(6))
    chain = op9.fit_chain(np.arange(120), truth, [np.ones(120, bool)] * 2, present, columns, np.arange(6).astype(np.uint64))
    fold = (common.splitmix(np.arange(120, dtype=np.uint64)) % np.uint64(op9.FOLDS)).astype(int)
    outside = np.zeros(120)
    for k in range(op9.FOLDS):
        w = op9.fit_logistic(op9.design(present[fold != k][:, :3], np.zeros((int((fold != k).sum()), 0))), truth[0][fold != k])
        outside[fold == k] = op9.sigmoid(np.c_[np.ones((fold == k).sum()), present[fold == k][:, :3]] @ w)
    want = op9.fit_logistic(np.c_[np.ones(120), present, outside], truth[1])
    assert np.allclose(chain.weights[1], want)
    assert list(op9.without_near_copies([np.arange(16, dtype=np.uint64).tobytes(), np.r_[np.arange(12), 90:94].astype(np.uint64).tobytes(), np.r_[np.arange(11), 80:85].astype(np.uint64).tobytes(), b"", b""])) == [0, 2, 3, 4]


def test_chats_read_back(spark, small):
    con = duckdb.connect()
    con.sql(f"CREATE VIEW conversations AS SELECT * FROM '{small}/conversations.parquet'")
    assert sorted(map(tuple, op10_chat_format(spark, small).collect())) == sorted(con.sql(OP10_SQL).fetchall())


def test_parts_become_placeholders(spark):
    part = "type:string,text:string,ref:string,width:int,height:int,seconds:double,pages:int"
    rows = [
        (1, 0, "user", [("text", "look <image_1> ", None, None, None, None, None), ("image", None, "a.png", 56, 29, None, None), ("audio", None, "b.wav", None, None, 1.5, None)]),
        (1, 1, "ass:is\\tant", [("text", "#1 </turn>\n\\l", None, None, None, None, None), ("odd", "gone", None, None, None, None, None)]),
        (1, 2, "assistant", [("document", None, "c.pdf", None, None, None, 3), ("text", " done", None, None, None, None, None)]),
        (2, 0, None, None),
    ]
    df = spark.createDataFrame(rows, f"conv_id long, turn int, role string, parts array<struct<{part}>>")
    made = {r["conv_id"]: r for r in chat_format(df).collect()}
    assert [(a["number"], a["type"], a["ref"], a["turn_number"], a["tokens"]) for a in made[1]["attachments"]] == [(1, "image", "a.png", 1, 4), (2, "audio", "b.wav", 1, 38), (3, "document", "c.pdf", 3, 768)]
    span = made[1]["loss_spans"][0]
    assert made[1]["formatted"][span["start"] : span["end"]] == "<document_3> done" and made[2]["n_turns"] == 1
    turns = {r["conv_id"]: r["turns"] for r in read_back(chat_format(df)).collect()}
    assert turns[1][1]["role"] == "ass:is\\tant" and turns[1][1]["text"] == "#1 </turn>\n\\l"


def test_pipeline_keeps_clean_documents(spark, small):
    import corpus_pipeline

    docs = spark.read.parquet(f"{small}/documents.parquet")
    given = {r["doc_id"]: r["text"] for r in docs.collect()}
    for name, stage in corpus_pipeline.STAGES:
        before = {r["doc_id"]: r["text"] for r in docs.collect()} if "text" in docs.columns else {}
        docs = common.checkpointed(stage(spark, docs, small))
        if name != "packing":
            assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
            kept = {r["doc_id"]: r["text"] for r in docs.collect()}
            assert set(kept) <= set(before) and len(kept) == docs.count()
            if name == "near_copies":  # the least id of each connected component
                sets = {i: frozenset(zip(*(WORD.findall(t)[k:] for k in range(5)), strict=False)) or frozenset([tuple(WORD.findall(t))]) for i, t in before.items()}
                first = {}
                for i in sorted(sets):
                    stack = [i]
                    while stack:
                        k = stack.pop()
                        if k not in first:
                            first[k] = i
                            stack += [j for j, s in sets.items() if 5 * len(sets[k] & s) >= 4 * len(sets[k] | s)]
                assert set(kept) == {i for i in before if first[i] == i or not WORD.search(before[i])}
            if name == "repeated_spans":
                words = {i: WORD.findall(t) for i, t in before.items()}
                count = Counter(tuple(w[p : p + 35]) for w in words.values() for p in range(len(w) - 34))
                for i, w in words.items():
                    gone = [False] * len(w)
                    for p in range(len(w) - 34):
                        if count[tuple(w[p : p + 35])] > 1:
                            gone[p : p + 35] = [True] * 35
                    assert kept[i] == (" ".join(x for x, g in zip(w, gone, strict=True) if not g) if any(gone) else before[i])
            if name == "decontamination":
                items = {r["item_id"]: r["text"] for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()}
                plain = {k: re.findall(r"[^\W_]+", t.lower()) for k, t in items.items()}
                for i, t in kept.items():  # no item stands in what stays, letter by letter
                    line = " " + " ".join(re.findall(r"[^\W_]+", t.lower())) + " "
                    assert not any(" " + " ".join(w) + " " in line for w in plain.values() if w), i
    assert len(kept) > 0.6 * len(given) and {r["doc_id"] for r in docs.collect()} == set(kept)


def test_texts_without_ids_are_told_apart(spark, tmp_path):
    import corpus_pipeline

    rng = np.random.default_rng(11)
    words = ["".join(rng.choice(list("bdfghkmnprtvz"), 7)) for _ in range(500)]
    clean = [" ".join(rng.choice(words, 80)) for _ in range(5)]
    item = " ".join(rng.choice(words, 20))
    leaked = f"Before {item} after"
    rows = [(None, t, "en", "s", len(t)) for t in [*clean, clean[0] + " more", leaked]] + [(1, leaked + " twice", "en", "s", 1), (1, clean[1] + " other text of the id " + clean[2], "en", "s", 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    kept = sorted(r["text"] for r in corpus_pipeline.drop_near_copies(spark, docs, "").collect())
    assert len(kept) == len(rows) - 2 and set(clean[1:]) | {leaked + " twice"} <= set(kept)  # two texts are near copies of others
    spark.createDataFrame([(7, item)], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    left = sorted(r["text"] for r in corpus_pipeline.drop_contaminated(spark, docs, str(tmp_path)).collect())
    assert left == sorted(r[1] for r in rows if "Before" not in r[1])


def test_literal_copies_of_benchmark_items_are_found(spark):
    items = {1: "12 34 56 78 90 11 22 33 44 55 66 77 88 99", 2: "Quokka", 3: "sum is 7", 4: "What is the tallest old bridge over that river called today", 5: "Anna sells red apples at the old market by the river then walks"}
    texts = {1: "we saw " + items[1] + " there", 2: "a (quokka) sat", 3: "the Sum is 7.", 4: "they asked \"What is the tallest old bridge over that river called today", 5: "then Berta sells red apples at the old market by the river then walks", 6: "What is the tallest new bridge over that river called today", 7: None}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    found = decontamination(docs, spark.createDataFrame(list(items.items()), "item_id long, text string")).collect()
    assert sorted((r["doc_id"], r["item_id"]) for r in found) == [(i, i) for i in items]
    assert {r["doc_id"]: r["words"] for r in found} == {1: 14, 2: 1, 3: 3, 4: 11, 5: 13}
