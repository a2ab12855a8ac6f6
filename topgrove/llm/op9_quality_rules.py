"""Quality rules by distribution divergence, DataFrame functions only.

Each text gets two histograms: character classes and common function words.
Both are compared with the reference of the text's language by the
Jensen-Shannon distance.  References are the histograms of all documents of a
language together, so they are counted over the whole corpus; languages outside
`LANGUAGES` (null too) share the reference of all documents.  Texts below the
minimum lengths are not judged by divergence.

Features are counted once, in one narrow pass, and settled as a few numbers a
document; the references are at most len(LANGUAGES) + 1 rows.

Edge cases: null text counts as no words (base_failed); repeated rows are
judged each; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from topgrove.llm.common import settle, table

LANGUAGES = ("en", "de", "fr", "es")
#: Frequent function words of four languages.
COMMON_WORDS = (
    "the of and to in a is that for it as was with be on not this are by from at or have an they which you "
    "der die und den von zu das mit sich des auf für ist im dem nicht ein eine als auch "
    "de la le et les du un une que est pour qui dans par sur pas au plus avec "
    "el y los se las por con una su para es al lo como más pero"
).split()
#: The classes of characters that are told apart; the rest of a text's characters is the last class.
CLASSES = ("[a-z]", "[A-Z]", "[0-9]", "[.,;:?'\"()-]", "[#*$%&|<>!@^~_=+/\\\\{}\\[\\]]", "[ \\t-\\r]")
MAX_CLASS_DISTANCE, MAX_WORD_DISTANCE = 0.30, 0.80
MIN_CHARS, MIN_COMMON_WORDS, MIN_WORDS = 200, 20, 50
SPACE = " \t\n\x0b\x0c\r"


def _without(text: Column, pattern: str) -> Column:
    return F.length(text) - F.length(F.regexp_replace(text, pattern, ""))


def features(docs: DataFrame) -> DataFrame:
    """doc_id, lang, n_words, the four base measures, chars (histogram) and common (histogram)."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("lang").cast("string").alias("lang"), text.alias("t"))
    base = base.withColumn("bare", F.btrim("t", F.lit(SPACE)))
    base = base.withColumn("w", F.when(F.col("bare") == "", F.array().cast("array<string>")).otherwise(F.split("bare", "[ \\t-\\r]+"))).drop("bare")
    n = F.size("w")
    hashed = base.withColumn("h", F.transform("w", lambda x: F.xxhash64(x)))
    h = F.col("h")
    grams = F.when(n < 5, F.array().cast("array<bigint>")).otherwise(
        F.transform(F.sequence(F.lit(0), n - 5), lambda i: F.xxhash64(*[F.get(h, i + d) for d in range(5)]))
    )
    grams = hashed.withColumn("g", grams)
    ordered = F.when(F.size(F.array_distinct("g")) == F.size("g"), F.array().cast("array<struct<g:bigint,i:int>>")).otherwise(
        F.sort_array(F.transform("g", lambda x, i: F.struct(x.alias("g"), i.alias("i"))))
    )
    sorted_grams = grams.withColumn("s", ordered)
    s = F.col("s")
    twice = F.filter(s, lambda x, i: (F.get(s, i - 1)["g"] == x["g"]) | (F.get(s, i + 1)["g"] == x["g"]))
    found = sorted_grams.withColumn("p", F.sort_array(F.transform(twice, lambda x: x["i"])))
    p = F.col("p")
    covered = F.aggregate(F.transform(p, lambda x, i: F.least(F.lit(5), F.coalesce(F.get(p, i + 1) - x, F.lit(5)))), F.lit(0), lambda a, x: a + x)
    lines = F.filter(F.split("t", "\n"), lambda x: F.btrim(x, F.lit(SPACE)) != "")
    simple = F.transform("w", lambda x: F.rtrim(F.lower(x), F.lit(".,;:!?")))
    counted = found.select(
        "doc_id", "lang",
        n.cast("long").alias("n_words"),
        _without(F.col("t"), "[#*$%&|<>]+").cast("long").alias("n_symbols"),
        lines.alias("lines"),
        covered.cast("long").alias("n_repeat_words"),
        F.length("t").cast("long").alias("n_chars"),
        F.array(*[_without(F.col("t"), c + "+").cast("double") for c in CLASSES]).alias("c"),
        F.filter(simple, lambda x: x.isin(COMMON_WORDS)).alias("k"),
    )
    return counted.select(
        "doc_id", "lang", "n_words",
        (F.col("n_chars") - F.get("c", F.lit(len(CLASSES) - 1))).cast("long").alias("word_chars"),
        "n_symbols",
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        "n_repeat_words", "n_chars",
        F.array_append("c", F.col("n_chars") - F.aggregate("c", F.lit(0.0), lambda a, x: a + x)).alias("chars"),
        F.array(*[(F.size("k") - F.size(F.array_remove("k", w))).cast("double") for w in COMMON_WORDS]).alias("common"),
    )


def _histogram(name: str, size: int, weight: Column) -> Column:
    return F.array(*[F.sum(F.get(F.col(name), F.lit(i)) * weight) for i in range(size)])


def _share(counts: Column) -> Column:
    total = F.aggregate(counts, F.lit(0.0), lambda a, x: a + x)
    return F.transform(counts, lambda x: F.when(total > 0, x / total).otherwise(F.lit(0.0)))


def js_distance(counts: Column, total: Column, q: Column) -> Column:
    """Square root of the Jensen-Shannon divergence (base 2) of counts with their total from shares `q`; total is a stored
    column, so it isn't summed anew for each entry."""

    def part(x: Column, y: Column) -> Column:
        return F.when(x > 0, x * F.log2(2 * x / (x + y))).otherwise(0.0)

    terms = F.zip_with(counts, q, lambda x, y: (part(x / total, y) + part(y, x / total)) / 2)
    return F.sqrt(F.greatest(F.lit(0.0), F.aggregate(terms, F.lit(0.0), lambda a, x: a + x)))


def quality_rules(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, class_distance, word_distance."""
    group = F.when(F.col("lang").isin(*LANGUAGES), F.col("lang")).otherwise(F.lit("*"))
    n_common_words = F.aggregate("common", F.lit(0.0), lambda a, x: a + x)
    rows = settle(features(docs).withColumn("of", group).withColumn("n_common", n_common_words))
    n_classes, n_common = len(CLASSES) + 1, len(COMMON_WORDS)
    one = F.lit(1.0)
    sums = [_histogram("chars", n_classes, one).alias("rc"), _histogram("common", n_common, one).alias("rk")]
    own = rows.groupBy("of").agg(*sums).where(F.col("of") != "*")
    every = rows.agg(*sums).select(F.lit("*").alias("of"), "rc", "rk")
    reference = own.unionByName(every).select("of", _share(F.col("rc")).alias("rc"), _share(F.col("rk")).alias("rk"))
    joined = rows.join(F.broadcast(reference), "of", "left")  # at most len(LANGUAGES) + 1 rows
    judged = joined.withColumn("class_distance", F.when(F.col("n_chars") >= MIN_CHARS, js_distance(F.col("chars"), F.col("n_chars"), F.col("rc"))))
    judged = judged.withColumn("word_distance", F.when((F.col("n_common") >= MIN_COMMON_WORDS) & (F.col("n_words") >= MIN_WORDS), js_distance(F.col("common"), F.col("n_common"), F.col("rk"))))
    failed = (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))
    near = reduce(lambda a, b: a & b, [F.coalesce(F.col(c) <= most, F.lit(True)) for c, most in (("class_distance", MAX_CLASS_DISTANCE), ("word_distance", MAX_WORD_DISTANCE))])
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), (~failed & near).alias("kept"), "class_distance", "word_distance")


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules(table(spark, sf_dir, "documents")).drop("class_distance", "word_distance")
