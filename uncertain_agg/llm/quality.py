"""Quality rules: base rules, and a hashed n-gram log-likelihood ratio of trusted text to the raw corpus.

DataFrame functions only.  Words and pairs of words are hashed to ``buckets``.  The target multinomial is counted over
trusted documents (labels.quality = 1; at most ``sample`` of them, the smallest hashes of doc_id: a documented bound),
the raw multinomial over every n-gram of all documents, both smoothed by one count per bucket.  A document's verdict is
the mean log ratio of its n-grams against a fixed threshold; no sampling, so reruns agree.

Defined results: null and empty texts have no words, a ratio of 0 and fail the base rules; without trusted labels the
target equals the raw corpus and all ratios are 0; a doc_id with several labels is trusted if one says so; repeated rows
are judged alike; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE

#: Characters that count as symbols, and as white space.
SYMBOLS, BLANKS = "#*$%&|<>", " \t\n\x0b\x0c\r"


def _parts(docs: DataFrame, *more: str) -> DataFrame:
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"), F.array_remove(F.split(text, SPACE), "").alias("w"), *more)


def _features(buckets: int) -> Column:
    """Buckets of words and pairs: w is an array column."""
    one = F.transform("w", lambda x: F.pmod(F.xxhash64(x), F.lit(buckets)).cast("int"))
    two = F.transform("w", lambda x, i: F.pmod(F.xxhash64(x, F.get("w", i + 1)), F.lit(buckets)).cast("int"))
    return F.concat(one, F.slice(two, 1, F.greatest(F.size("w") - 1, F.lit(0))))


def log_ratios(docs: DataFrame, labels: DataFrame, buckets: int, sample: int) -> DataFrame:
    """One row: array of ``buckets`` log ratios."""
    trusted = labels.where("quality = 1 AND doc_id IS NOT NULL").select(F.col("doc_id").cast("long").alias("good")).distinct().orderBy(F.xxhash64("good"), "good").limit(sample)
    # at most `sample` rows of 8 bytes: a proven bound for this broadcast
    marked = _parts(docs.select("doc_id", "text").join(F.broadcast(trusted), F.col("doc_id").cast("long") == F.col("good"), "left"), F.col("good").isNotNull().cast("long").alias("good"))
    seen = marked.select("good", F.explode(_features(buckets)).alias("bucket")).groupBy("bucket").agg(F.count("*").alias("raw"), F.sum("good").alias("target"))
    every = docs.sparkSession.range(buckets).select(F.col("id").cast("int").alias("bucket")).join(seen, "bucket", "left").fillna(0)
    total = every.groupBy().agg(F.sum("raw").alias("raw_all"), F.sum("target").alias("target_all"), F.array_sort(F.collect_list(F.struct("bucket", "raw", "target"))).alias("all"))  # `buckets` rows
    ratio = F.transform("all", lambda x: F.log((x["target"] + 1) / (F.col("target_all") + buckets)) - F.log((x["raw"] + 1) / (F.col("raw_all") + buckets)))
    return total.select(F.when(F.col("target_all") > 0, ratio).otherwise(F.transform("all", lambda x: F.lit(0.0))).alias("ratios"), F.lit(0).alias("k"))


def _n_repeat_words() -> Column:
    """Words in 3-word windows that occur twice or more: h3 (hashes of the windows) and placed (sorted by hash) are columns."""
    twin = F.filter("placed", lambda x, i: (x["h"] == F.get("placed", i - 1)["h"]) | (x["h"] == F.get("placed", i + 1)["h"]))
    starts = F.array_sort(F.transform(twin, lambda x: x["i"]))
    return F.aggregate(starts, F.struct(F.lit(-3).alias("last"), F.lit(0).alias("n")), lambda acc, i: F.struct(i.alias("last"), (acc["n"] + F.least(F.lit(3), i - acc["last"])).alias("n")), lambda acc: acc["n"])


def base_counts(docs: DataFrame) -> DataFrame:
    """doc_id, w, and the base counts."""
    lines = F.filter(F.split("text", "\n"), lambda x: F.translate(x, BLANKS, "") != "")
    p = _parts(docs.select("doc_id", "text")).select(
        "doc_id", "w", F.size("w").alias("n_words"),
        F.length(F.translate("text", BLANKS, "")).cast("long").alias("word_chars"),
        (F.length("text") - F.length(F.translate("text", SYMBOLS, ""))).cast("long").alias("n_symbols"),
        lines.alias("lines"),
    )
    p = p.withColumn("n_dup_lines", (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long")).drop("lines")
    h3 = F.slice(F.transform("w", lambda x, i: F.xxhash64(x, F.get("w", i + 1), F.get("w", i + 2))), 1, F.greatest(F.size("w") - 2, F.lit(0)))
    p = p.withColumn("h3", h3)
    p = p.withColumn("placed", F.when(F.size("h3") > F.size(F.array_distinct("h3")), F.array_sort(F.transform("h3", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))))
    return p.withColumn("n_repeat_words", F.coalesce(_n_repeat_words(), F.lit(0)).cast("long")).drop("h3", "placed")


def quality(docs: DataFrame, labels: DataFrame, buckets: int = 8192, threshold: float = -0.1, sample: int = 20_000) -> DataFrame:
    """doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, mean_ratio."""
    # one row of `buckets` doubles: a proven bound for this broadcast
    ratios = F.broadcast(log_ratios(docs, labels, buckets, sample))
    p = base_counts(docs).withColumn("k", F.lit(0)).join(ratios, "k")
    total = F.aggregate("w", F.lit(0.0), lambda s, x: s + F.get("ratios", F.pmod(F.xxhash64(x), F.lit(buckets)).cast("int")))
    pair = F.transform("w", lambda x, i: F.when(i + 1 < F.size("w"), F.get("ratios", F.pmod(F.xxhash64(x, F.get("w", i + 1)), F.lit(buckets)).cast("int"))).otherwise(0.0))
    mean = (total + F.aggregate(pair, F.lit(0.0), lambda s, x: s + x)) / F.greatest(2 * F.col("n_words") - 1, F.lit(1))
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return p.select("doc_id", F.col("n_words").cast("long").alias("n_words"), "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), mean.alias("mean_ratio")).withColumn("kept", ~F.col("base_failed") & (F.col("mean_ratio") >= threshold))


def kept_docs(docs: DataFrame, labels: DataFrame, **parameters) -> DataFrame:
    """doc_ids that are kept."""
    return quality(docs, labels, **parameters).where("kept").select("doc_id")
