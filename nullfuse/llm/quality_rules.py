"""Quality rules: lines that too many documents of a host share, and base measures.

DataFrame functions only. Lines are normalised (lower case, numbers as 0, white
space as one blank) and hashed; a document counts once per line and host, and
equal documents count once. Lines above the limits go; a document of which too
little is left is rejected.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import SPACE, documents, materialize

#: A line is common on its host if more than this share and this number of the host's distinct documents hold it.
MAX_SHARE = 0.002
MAX_DOCUMENTS = 10
#: A document is depleted if less than this share of its words stays.
LEAST_LEFT = 0.3
MIN_WORDS = 50
MAX_REPEATED = 50


def word_array(text: Column) -> Column:
    return F.filter(F.split(text, SPACE), lambda w: w != "")


def _repeated_words(words: str) -> Column:
    """Words covered by three-word windows that occur twice or more in the text."""
    hashed = F.zip_with(F.zip_with(F.col(words), F.slice(words, 2, 1 << 30), lambda a, b: F.struct(a.alias("a"), b.alias("b"))), F.slice(words, 3, 1 << 30), lambda p, c: F.when(c.isNotNull(), F.xxhash64(p["a"], p["b"], c)))
    return hashed


def with_measures(docs: DataFrame) -> DataFrame:
    """docs (doc_id, source, text) and n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words."""
    text = F.coalesce("text", F.lit(""))
    base = docs.select("doc_id", "source", text.alias("text"), word_array(text).alias("words"))
    # windows sort by hash, ties by place; those equal to a neighbour are repeated
    base = base.withColumn("windows", F.when(F.size("words") > 3, F.slice(_repeated_words("words"), F.lit(1), F.size("words") - 2)))
    base = base.withColumn("sorted", F.when(F.size(F.array_distinct("windows")) < F.size("windows"), F.sort_array(F.transform("windows", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))))
    last = F.size("sorted") - 1
    twice = F.transform(
        "sorted",
        lambda x, i: F.when(
            ((i > 0) & (F.get("sorted", i - 1)["h"] == x["h"])) | ((i < last) & (F.get("sorted", i + 1)["h"] == x["h"])), x["i"]
        ),
    )
    base = base.withColumn("places", F.sort_array(F.filter(twice, lambda p: p.isNotNull())))
    start = F.struct(F.lit(0).cast("long").alias("n"), F.lit(-3).alias("at"))
    covered = F.aggregate("places", start, lambda s, p: F.struct((s["n"] + F.least(F.lit(3), p - s["at"])).cast("long").alias("n"), p.alias("at")))["n"]
    lines = F.filter(F.split("text", "\n", -1), lambda x: x.rlike("[^ \t-\r]"))
    base = base.withColumn("lines", lines)
    return base.select(
        "doc_id", "source", "text", "lines",
        F.size("words").cast("long").alias("n_words"),
        F.length(F.array_join("words", "")).cast("long").alias("word_chars"),
        F.regexp_count("text", F.lit("[#*$%&|<>]")).cast("long").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        F.coalesce(covered, F.lit(0)).cast("long").alias("n_repeat_words"),
    )


def normalised(line: Column) -> Column:
    return F.trim(F.regexp_replace(F.regexp_replace(F.lower(line), "[0-9]+", "0"), SPACE, " "))


def rated(docs: DataFrame, max_share: float = MAX_SHARE, max_documents: int = MAX_DOCUMENTS, least_left: float = LEAST_LEFT, spare_first: bool = False) -> DataFrame:
    """doc_id, the base measures, base_failed, n_removed_lines, left_share, kept for every row.

    Null text has no words, so it fails the base rule; a null source is a host of
    its own; a text without words has left_share 1; repeated rows and equal texts
    count as one document for a line's frequency and get a row each; extra columns
    are not read; an empty table gives an empty result. A hot host or line is
    counted by partial sums before the shuffle. With ``spare_first`` a line stays in
    the document of its host with the smallest doc_id.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.concat(F.lit("="), F.col("source").cast("string")), F.lit("")).alias("source"), F.col("text").cast("string").alias("text"))
    measured = with_measures(rows).withColumn("version", F.xxhash64("text"))
    weighed = F.transform("lines", lambda x: F.struct(F.xxhash64(normalised(x)).alias("line"), F.size(F.split(F.trim(F.regexp_replace(x, SPACE, " ")), " ")).alias("words")))
    kept = ("doc_id", "source", "version", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
    table = materialize(measured.select(*kept, weighed.alias("lines")))
    once = table.groupBy("source", "version").agg(F.min("doc_id").alias("doc_id"))
    hosts = once.groupBy("source").agg(F.count("*").alias("n_host"))
    lines = table.select("doc_id", "source", "version", F.explode("lines").alias("l")).groupBy("source", F.col("l.line").alias("line"), "version").agg(F.min("doc_id").alias("doc_id"))
    counts = lines.groupBy("source", "line").agg(F.count("*").alias("n"), F.min("doc_id").alias("first")).where(F.col("n") > max_documents)
    common = counts.join(hosts, "source").where(F.col("n") > F.col("n_host") * max_share).select("source", "line", "first")
    each = table.dropDuplicates(["doc_id", "source", "version"]).select("doc_id", "source", "version", F.explode("lines").alias("l")).groupBy("doc_id", "source", "version", F.col("l.line").alias("line")).agg(F.count("*").alias("times"), F.sum("l.words").alias("words"))
    held = each.join(common, ["source", "line"])
    gone = (held.where(~F.col("doc_id").eqNullSafe(F.col("first"))) if spare_first else held).groupBy("doc_id", "version", "source").agg(F.sum("times").alias("n_removed_lines"), F.sum("words").alias("gone"))
    joined = table.alias("t").join(gone.alias("g"), F.col("t.doc_id").eqNullSafe(F.col("g.doc_id")) & (F.col("t.version") == F.col("g.version")) & (F.col("t.source") == F.col("g.source")), "left")
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEATED * F.col("n_words"))
    left = F.when(F.col("n_words") > 0, F.greatest(F.lit(0.0), 1 - F.coalesce("gone", F.lit(0)) / F.col("n_words"))).otherwise(1.0)
    return joined.select(
        "t.doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"),
        F.coalesce("n_removed_lines", F.lit(0)).cast("long").alias("n_removed_lines"), left.alias("left_share"),
        (~failed & (left >= least_left)).alias("kept"),
    )


def op1_line_frequency(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rated(documents(spark, sf_dir))
