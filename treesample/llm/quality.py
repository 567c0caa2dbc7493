"""Quality rules: a hashed n-gram log-likelihood ratio between a trusted target and the raw corpus.

Words and word pairs are hashed to ``features`` buckets. Two multinomials over the buckets are counted over all
documents: one of trusted documents, one of the whole corpus. A document's score is the sum of the log ratios
of its n-grams divided by their number; documents below ``threshold`` are rejected, as are those that fail the
base rules (too few words, or too many words in repeated three-word windows). Everything is made of built-in
functions: texts never leave the JVM and are never shuffled.

Array functions bind intermediate arrays as lambda variables (``let``), because an expression that a lambda
refers to would be computed again for each element.

Defined cases: null or empty text has no words and fails the base rules; without trusted documents the
scores are 0 and the base rules decide; ids that are repeated among the trusted ones count once.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common

SPACE = " \t\n\x0b\f\r"
SYMBOLS = "#*$%&|<>"
#: Up to this many trusted ids are sent to all executors; more are joined by shuffle.
BROADCAST_IDS = 2_000_000
#: Mean log ratio of an n-gram below which a document is rejected.
THRESHOLD = -0.08


def let(value: Column, use) -> Column:
    """``use`` of a value that is computed once."""
    return F.transform(F.array(value), use)[0]


def words_of(text: Column) -> Column:
    """Runs of characters other than white space."""
    return let(F.btrim(F.coalesce(text, F.lit("")), F.lit(SPACE)), lambda t: F.when(t == "", F.array().cast("array<string>")).otherwise(F.split(t, "[\\x20\\x09-\\x0D]+")))


def _covered(places: Column) -> Column:
    """Words in windows of three that begin at the given ascending places."""
    return let(places, lambda d: F.aggregate(F.transform(d, lambda x, i: F.least(F.coalesce(F.get(d, i + 1) - x, F.lit(3).cast("long")), F.lit(3).cast("long"))), F.lit(0).cast("long"), lambda a, x: a + x))


def repeat_words(hashes: Column) -> Column:
    """Number of words inside three-word windows that occur more than once; hashes: of the words in order."""
    windows = F.transform(F.slice(hashes, 1, F.greatest(F.size(hashes) - 2, F.lit(0))), lambda x, i: F.xxhash64(x, F.get(hashes, i + 1), F.get(hashes, i + 2)))

    def count(w: Column) -> Column:
        pairs = F.sort_array(F.transform(w, lambda x, i: F.struct(x.alias("h"), i.cast("long").alias("p"))))
        equal = lambda x, y: F.coalesce(x["h"] == y["h"], F.lit(False))
        places = let(pairs, lambda s: F.sort_array(F.transform(F.filter(s, lambda x, i: equal(x, F.get(s, i - 1)) | equal(x, F.get(s, i + 1))), lambda x: x["p"])))
        return F.when(F.size(F.array_distinct(w)) == F.size(w), F.lit(0).cast("long")).otherwise(_covered(places))

    return let(windows, count)


def buckets(hashes: Column, features: int) -> Column:
    """Feature numbers of all words and word pairs."""
    single = F.transform(hashes, lambda x: F.pmod(x, F.lit(features)).cast("int"))
    double = F.transform(F.slice(hashes, 2, F.greatest(F.size(hashes) - 1, F.lit(0))), lambda x, i: F.pmod(F.xxhash64(F.get(hashes, i), x), F.lit(features)).cast("int"))
    return F.concat(single, double)


def hashes_of(words: Column) -> Column:
    return F.transform(words, lambda x: F.xxhash64(x))


def log_ratios(docs: DataFrame, trusted_ids: DataFrame, features: int, smoothing: float) -> DataFrame:
    """One row: the log ratio of each bucket, as an array of ``features`` values."""
    ids = trusted_ids.toDF("_trusted").where("_trusted is not null").distinct()
    if ids.count() <= BROADCAST_IDS:
        ids = F.broadcast(ids)
    flagged = docs.select("doc_id", "text").join(ids, F.col("doc_id") == F.col("_trusted"), "left")
    grams = flagged.select(F.col("_trusted").isNotNull().cast("long").alias("t"), F.explode(let(hashes_of(words_of(F.col("text"))), lambda h: buckets(h, features))).alias("b"))
    counts = grams.groupBy("b").agg(F.count("*").alias("raw"), F.sum("t").alias("target"))
    none = docs.sparkSession.range(features).select(F.col("id").cast("int").alias("b"), F.lit(0).cast("long").alias("raw"), F.lit(0).cast("long").alias("target"))
    dense = counts.unionByName(none).groupBy("b").agg(F.sum("raw").alias("raw"), F.sum("target").alias("target"))
    one = dense.agg(F.array_sort(F.collect_list(F.struct("b", "raw", "target"))).alias("c"), F.sum("raw").alias("raw_all"), F.sum("target").alias("target_all"))
    share = lambda n, total: F.log((n + smoothing) / (total + smoothing * features))
    ratio = F.transform("c", lambda x: F.when(F.col("target_all") > 0, share(x["target"], F.col("target_all")) - share(x["raw"], F.col("raw_all"))).otherwise(F.lit(0.0)))
    return one.select(ratio.alias("ratios"))


def judge(docs: DataFrame, trusted_ids: DataFrame, result: str = "quality", features: int = 1 << 15, smoothing: float = 1.0, threshold: float = THRESHOLD, min_words: int = 50, max_repeat_percent: int = 50) -> DataFrame:
    """``docs`` with one more column, a struct of the counts, the score and the verdict ``kept``."""
    name, held = common.free_name(docs, result), common.free_name(docs, "_ratios")
    rated = docs.withColumn(held, log_ratios(docs, trusted_ids, features, smoothing).scalar())
    ratios = F.col(held)
    text = F.coalesce(F.col("text"), F.lit(""))
    chars = lambda drop: F.length(F.translate(text, drop, ""))
    lines = F.filter(F.split(text, "\n"), lambda x: F.btrim(x, F.lit(SPACE)) != "")

    def measures(h: Column) -> Column:
        total = let(buckets(h, features), lambda b: F.aggregate(b, F.lit(0.0), lambda a, x: a + F.get(ratios, x)) / F.greatest(F.size(b), F.lit(1)))
        return F.struct(F.size(h).cast("long").alias("n_words"), repeat_words(h).alias("n_repeat_words"), total.alias("score"))

    m = let(hashes_of(words_of(F.col("text"))), measures)
    found = let(
        m,
        lambda x: F.struct(
            x["n_words"].alias("n_words"),
            chars(SPACE).cast("long").alias("word_chars"),
            (F.length(text) - chars(SYMBOLS)).cast("long").alias("n_symbols"),
            let(lines, lambda v: F.size(v) - F.size(F.array_distinct(v))).cast("long").alias("n_dup_lines"),
            x["n_repeat_words"].alias("n_repeat_words"),
            x["score"].alias("score"),
            ((x["n_words"] < min_words) | (100 * x["n_repeat_words"] > max_repeat_percent * x["n_words"])).alias("base_failed"),
        ),
    )
    out = let(found, lambda x: x.withField("kept", ~x["base_failed"] & (x["score"] >= threshold)))
    return rated.withColumn(name, out).drop(held)


def keep_good(docs: DataFrame, trusted_ids: DataFrame, **options) -> DataFrame:
    """The documents that pass, with their own columns."""
    judged = judge(docs, trusted_ids, **options)
    c = judged.columns[-1]
    return judged.where(F.col(f"`{c}`.kept")).drop(c)


def trusted(labels: DataFrame) -> DataFrame:
    """Ids of the documents that are labelled as good."""
    return labels.where("quality = 1").select("doc_id")


def report(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """One row for each document."""
    judged = judge(docs.select("doc_id", "text"), trusted(labels))
    fields = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "score"]
    return judged.select(F.col("doc_id").cast("long").alias("doc_id"), *(F.col(f"quality.{f}").alias(f) for f in fields))
