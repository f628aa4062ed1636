"""Operator 3: quality rules by divergence from language references, in DataFrame functions only.

Two histograms of a document are compared with those of all documents of the language by the Jensen-Shannon distance (base 2, so at
most 1): one over character classes, and one over the language's common words and all others. A distance counts only above a
minimum length of the document: MIN_CHARS characters, MIN_TOKENS words. It is too large beyond a cut that the language's own documents
set: the third quartile of those that the base rules keep and the guard lets count, and FENCE times the distance of the quartiles more, but
never below MIN_DISTANCES. Quartiles are read from a histogram of STEPS steps, so they are the same however the rows are dealt. A language with fewer than MIN_DOCS
such documents has no cut.

Here words are what stands between white space and ASCII punctuation, in lower case. Common words are the COMMON most frequent ones of at most SHORT
characters of a language, counted over all documents; ties go to the first by spelling.

Base rules come first: fewer than MIN_WORDS words, or more than half the words in repeated windows of three.

Defined cases: a null text has no word and fails; a null lang is a language of its own, and so is an empty one; a
language whose documents have no common word gives word distance 0; rows that repeat an id are each judged; other columns are ignored.
More than MAX_LANGUAGES languages raise an error, as their references are broadcast.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from contractflow.llm import common

MIN_WORDS, MAX_REPEAT_PERCENT = 50, 50
SHORT, COMMON = 5, 24
MIN_CHARS, MIN_TOKENS = 200, 100
FENCE, STEPS, MIN_DOCS = 2.5, 1000, 20
#: Distances of characters and of words that lists, tables and short texts may well have.
MIN_DISTANCES = {"char": 0.29, "word": 0.35}
MAX_LANGUAGES = 1024
#: Bytes of a small table's files for each task; such a table often is one file that only one task can read.
TASK_BYTES = 4 << 20
#: Classes of characters are listed one by one: Java then looks each up in a table of bits, and goes through ranges one after the other.
_BREAK, _WORD = r"[\x20\x09\x0A\x0B\x0C\x0D]+", r"[^\x20\x09\x0A\x0B\x0C\x0D]"
#: White space and ASCII punctuation.
_BETWEEN = "".join(f"\\x{c:02X}" for low, high in ("\x20\x20", "\t\r", "!/", ":@", "[`", "{~") for c in range(ord(low), ord(high) + 1))
#: One letter for each common word.
_CODES = "abcdefghijklmnopqrstuvwx"
CLASSES = ("lower_space", "upper", "digit", "break", "mark", "symbol", "other")


def _array_sum(a: Column) -> Column:
    return F.aggregate(a, F.lit(0.0), lambda s, x: s + x)


def jensen_shannon(p: Column, q: Column) -> Column:
    """Distance of two histograms of one length (arrays of doubles); 0 where one is empty."""

    def part(x: Column, y: Column) -> Column:
        return F.when(x > 0, x * F.log2(x / ((x + y) / 2))).otherwise(F.lit(0.0))

    def distance(total: Column) -> Column:
        shares = F.zip_with(p, q, lambda x, y: F.struct((x / total["n"]).alias("p"), (y / total["m"]).alias("q")))
        terms = F.transform(shares, lambda s: (part(s["p"], s["q"]) + part(s["q"], s["p"])) / 2)
        return F.when((total["n"] > 0) & (total["m"] > 0), F.sqrt(F.greatest(_array_sum(terms), F.lit(0.0)))).otherwise(F.lit(0.0))

    # The totals are bound once by an array of one element; named in the inner function they would be summed again for each bin.
    return F.transform(F.array(F.struct(_array_sum(p).alias("n"), _array_sum(q).alias("m"))), distance)[0]


def _words(text: Column) -> Column:
    return F.array_remove(F.split(text, _BREAK), "")


def _alone(pattern: Column) -> Column:
    """A pattern of whole words: nothing but white space, punctuation or an end of the text beside them."""
    return F.concat(F.lit(f"(?<![^{_BETWEEN}])("), pattern, F.lit(f")(?![^{_BETWEEN}])"))


def common_words(docs: DataFrame) -> DataFrame:
    """lang, reference: the COMMON most frequent words of each language, most frequent first."""
    words = F.split(F.lower(F.coalesce("text", F.lit(""))), f"[{_BETWEEN}]+")
    rows = docs.select("lang", F.explode(words).alias("word")).where(F.length("word").between(1, SHORT))
    counts = rows.groupBy("lang", "word").count()
    place = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("count"), "word"))
    top = counts.withColumn("place", place).where(F.col("place") <= COMMON)
    return top.groupBy("lang").agg(F.transform(F.sort_array(F.collect_list(F.struct("place", "word"))), lambda x: x["word"]).alias("reference"))


def _known(languages: DataFrame) -> DataFrame:
    """A table of one row per language, small enough to pass through the driver and to broadcast."""
    rows = languages.limit(MAX_LANGUAGES + 1).collect()
    if len(rows) > MAX_LANGUAGES:
        raise ValueError(f"more than {MAX_LANGUAGES} languages")
    return F.broadcast(languages.sparkSession.createDataFrame(rows, languages.schema).coalesce(1).withColumnRenamed("lang", "own_lang"))


def _of_language(rows: DataFrame, languages: DataFrame) -> DataFrame:
    return rows.join(_known(languages), F.col("lang").eqNullSafe(F.col("own_lang")), "left").drop("own_lang")


def measured(docs: DataFrame) -> DataFrame:
    """Counts and both histograms of every row."""
    text = F.coalesce("text", F.lit(""))
    rows = _of_language(docs.select("doc_id", "text", "lang"), common_words(docs)).select(
        F.col("doc_id").cast("long").alias("doc_id"),
        "lang",
        "reference",
        F.lower(text).alias("lowered"),
        _words(text).alias("words"),
        F.length(text).alias("chars"),
        F.regexp_replace(text, "[a-z ]+", "").alias("odd"),
        F.filter(F.split(text, "\n"), lambda x: F.rlike(x, F.lit(_WORD))).alias("lines"),
    )
    # The windows' hashes, and only where two agree their places: each array is used more than once and so made once.
    size = F.size("words")
    rows = rows.withColumn("windows", F.when(size >= 3, F.transform(F.sequence(F.lit(0), size - 3), lambda i: F.xxhash64(F.get("words", i), F.get("words", i + 1), F.get("words", i + 2)))).otherwise(F.array().cast("array<bigint>")))
    repeats = F.size(F.array_distinct("windows")) < F.size("windows")
    rows = rows.withColumn("placed", F.when(repeats, F.sort_array(F.transform("windows", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))))

    def beside(i: Column, d: int) -> Column:
        return F.coalesce(F.get("placed", i + d)["h"] == F.get("placed", i)["h"], F.lit(False))

    starts = F.filter(F.transform(F.sequence(F.lit(0), F.size("placed") - 1), lambda i: F.when(beside(i, -1) | beside(i, 1), F.get("placed", i)["i"])), lambda x: x.isNotNull())
    rows = rows.withColumn("starts", F.when(F.col("placed").isNotNull(), F.sort_array(starts)))
    covered = F.aggregate(
        F.sequence(F.lit(0), F.size("starts") - 1),
        F.lit(0).cast("long"),
        lambda total, i: total + F.least(F.lit(3), F.coalesce(F.get("starts", i + 1) - F.get("starts", i), F.lit(3))),
    )
    n_tokens = F.size(F.array_remove(F.split("lowered", f"[{_BETWEEN}]+"), "")).cast("double")
    # The common words alone, picked by one pattern; they hold no character that means something in it.
    picked = F.regexp_extract_all("lowered", _alone(F.array_join("reference", "|")), F.lit(1))
    codes = F.transform(picked, lambda w: F.substring(F.lit(_CODES), F.array_position("reference", w).cast("int"), F.lit(1)))
    rows = rows.withColumn("picked", F.coalesce(F.array_join(codes, ""), F.lit("")))

    def count_of(k: int) -> Column:
        return (F.length("picked") - F.length(F.replace("picked", F.lit(_CODES[k]), F.lit("")))).cast("double")

    rows = rows.withColumns({"hits": F.array(*(count_of(k) for k in range(COMMON))), "n_tokens": n_tokens})

    def in_odd(pattern: str) -> Column:
        return F.length("odd") - F.length(F.regexp_replace("odd", pattern, ""))

    upper, digit, gap, mark, symbol = (in_odd(p) for p in ("[A-Z]+", "[0-9]+", r"[\x09-\x0D]+", "[.,;:!?'\"()-]+", r"[#*$%&|<>+=/\\\\@^_`~{}\[\]]+"))
    classes = [F.col("chars") - F.length("odd"), upper, digit, gap, mark, symbol, F.length("odd") - upper - digit - gap - mark - symbol]
    return rows.select(
        "doc_id",
        "lang",
        F.size("words").cast("long").alias("n_words"),
        F.length(F.array_join("words", "")).cast("long").alias("word_chars"),
        in_odd("[#*$%&|<>]+").cast("long").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        F.coalesce(F.when(F.col("starts").isNotNull(), covered), F.lit(0)).cast("long").alias("n_repeat_words"),
        F.array(*(c.cast("double") for c in classes)).alias("classes"),
        F.array_append("hits", F.col("n_tokens") - _array_sum(F.col("hits"))).alias("words"),
    )


def cuts(rows: DataFrame) -> DataFrame:
    """lang, char_cut, word_cut: the distances beyond which a document is odd, from those that count."""
    kinds = F.array(*(F.struct(F.lit(k).alias("kind"), F.col(f"{k}_distance").alias("d"), F.col(f"{k}_counts").alias("counts"), F.lit(floor).alias("floor")) for k, floor in MIN_DISTANCES.items()))
    each = rows.where(~F.col("base_failed")).select("lang", F.explode(kinds).alias("x")).where("x.counts")
    steps = each.groupBy("lang", "x.kind", "x.floor", F.floor(F.col("x.d") * STEPS).alias("step")).count()
    by = Window.partitionBy("lang", "kind")
    steps = steps.withColumns({"below": F.sum("count").over(by.orderBy("step")), "n": F.sum("count").over(by)}).where(F.col("n") >= MIN_DOCS)
    low, high = (F.min(F.when(4 * F.col("below") >= q * F.col("n"), F.col("step"))) for q in (1, 3))
    found = steps.groupBy("lang", "kind", "floor").agg(low.alias("low"), high.alias("high"))
    found = found.withColumn("cut", F.greatest((F.col("high") + FENCE * (F.col("high") - F.col("low"))) / STEPS, F.col("floor")))
    return found.groupBy("lang").agg(*(F.max(F.when(F.col("kind") == k, F.col("cut"))).alias(f"{k}_cut") for k in MIN_DISTANCES))


def quality_divergence(docs: DataFrame) -> DataFrame:
    """doc_id, lang, counts, base_failed, char_distance, word_distance, kept of every row."""
    tasks = docs.sparkSession.sparkContext.defaultParallelism
    if 0 < common.known_bytes(docs) < tasks * TASK_BYTES:
        docs = docs.repartition(tasks)
    rows = common.checkpointed(measured(docs))
    sums = rows.groupBy("lang").agg(
        F.array(*(F.sum(F.get("classes", F.lit(i))) for i in range(len(CLASSES)))).alias("class_reference"),
        F.array(*(F.sum(F.get("words", F.lit(i))) for i in range(COMMON + 1))).alias("word_reference"),
    )
    n = F.col("n_words")
    failed = (n < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * n)
    hits = _array_sum(F.slice("word_reference", 1, COMMON))
    rows = _of_language(rows, sums).withColumns(
        {
            "base_failed": failed,
            "char_distance": jensen_shannon(F.col("classes"), F.col("class_reference")),
            "word_distance": F.when(hits > 0, jensen_shannon(F.col("words"), F.col("word_reference"))).otherwise(F.lit(0.0)),
            "char_counts": _array_sum(F.col("classes")) >= MIN_CHARS,
            "word_counts": _array_sum(F.col("words")) >= MIN_TOKENS,
        }
    )
    rows = _of_language(rows, cuts(rows))
    odd = [F.col(f"{kind}_counts") & F.coalesce(F.col(f"{kind}_distance") > F.col(f"{kind}_cut"), F.lit(False)) for kind in ("char", "word")]
    return rows.select("doc_id", "lang", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "char_distance", "word_distance", (~F.col("base_failed") & ~odd[0] & ~odd[1]).alias("kept"), "char_cut", "word_cut")


def op3_quality_divergence(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = quality_divergence(spark.read.parquet(f"{sf_dir}/documents.parquet")).drop("lang", "char_cut", "word_cut")
    return found.withColumns({c: F.round(c, 6) for c in ("char_distance", "word_distance")})
