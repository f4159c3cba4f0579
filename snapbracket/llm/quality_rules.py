"""Quality rules by hashed n-gram likelihood ratio, in DataFrame functions only.

Two multinomials over hashed word unigrams and bigrams are counted: one over trusted texts, one over the whole raw
corpus. A text's score is the mean over its n-grams of log(p_trusted / p_raw). A text is kept if plain rules pass it
and its score reaches a threshold that the trusted texts' own scores fix (mean less `spread` deviations, not above
`ceiling`), so the same corpus always gives the same decisions.

Defined results: a null text has no words; a text without words scores 0 and fails the base rules; repeated rows each
get the same answer; a null doc_id is a key like any other; without trusted texts all ratios are 0 and only the base
rules decide; columns other than doc_id and text are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from snapbracket.llm.common import cut, table

BLANKS = " \t\n\x0b\f\r"
BUCKETS = 1 << 16


def words(text: Column) -> Column:
    trimmed = F.btrim(F.coalesce(text, F.lit("")), F.lit(BLANKS))
    return F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, "[ \\t-\\r]+"))


#: So many trusted ids are broadcast at most; beyond that they are joined by key.
BROADCAST_IDS = 1_000_000


def keyed(docs: DataFrame) -> DataFrame:
    """doc_id and text with a hash of the text: rows that agree in both have the same answers."""
    return docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).alias("text")).withColumn("th", F.xxhash64("text"))


def grams(keyed_docs: DataFrame, buckets: int = BUCKETS, *extra: str) -> DataFrame:
    """One row for each word: the word, its bucket and that of the word pair it begins (null at the end). A text without
    words gives one row whose word is null. buckets is a power of two."""
    w = keyed_docs.select("doc_id", "th", *extra, words(F.col("text")).alias("w"))
    e = w.select("doc_id", "th", *extra, F.posexplode_outer("w").alias("pos", "a"), "w")
    b = F.get("w", F.col("pos") + 1)
    low = F.lit(buckets - 1).cast("long")
    return e.select("doc_id", "th", *extra, "a", F.xxhash64("a").bitwiseAND(low).alias("uni"), F.when(b.isNotNull(), F.xxhash64("a", b).bitwiseAND(low) + buckets).alias("bi"))


def trusted_marks(trusted_ids: DataFrame) -> DataFrame:
    return trusted_ids.select(F.col("doc_id").alias("trusted_id")).where("trusted_id is not null").distinct()


def fit_ratios(docs: DataFrame, trusted_ids: DataFrame, buckets: int = BUCKETS) -> DataFrame:
    """(bucket, ratio) for the at most 2 * buckets hashed n-grams; counts cover all texts, smoothed by one a bucket."""
    marks = cut(trusted_marks(trusted_ids))
    marks = F.broadcast(marks) if marks.count() <= BROADCAST_IDS else marks.hint("shuffle_hash")
    k = keyed(docs).join(marks, F.col("doc_id") == F.col("trusted_id"), "left").withColumn("good", F.col("trusted_id").isNotNull().cast("long"))
    each = grams(k, buckets, "good").where("a is not null").select("good", F.explode(F.array("uni", "bi")).alias("bucket")).where("bucket is not null")
    c = each.groupBy("bucket").agg(F.sum("good").alias("t"), F.count("*").alias("r"))
    half = (F.col("bucket") >= buckets).cast("int")
    tot = c.groupBy(half.alias("half")).agg(F.sum("t").alias("tt"), F.sum("r").alias("rr"))
    j = c.withColumn("half", half).join(F.broadcast(tot), "half")
    ratio = F.log((F.col("t") + 1) / (F.col("tt") + buckets)) - F.log((F.col("r") + 1) / (F.col("rr") + buckets))
    return j.select("bucket", F.when(F.col("tt") > 0, ratio).otherwise(0.0).alias("ratio"))


def base_and_scores(docs: DataFrame, ratios: DataFrame, buckets: int = BUCKETS) -> DataFrame:
    """(doc_id, th, n_words, word_chars, n_symbols, n_dup_lines, score) of every row; score is the mean ratio over the
    n-grams of the text. ratios has 2 * buckets rows at most, so it is broadcast."""
    lines = F.filter(F.split("text", "\n", -1), lambda x: F.btrim(x, F.lit(BLANKS)) != "")
    k = keyed(docs).withColumns({"one": F.monotonically_increasing_id(), "n_symbols": F.regexp_count("text", F.lit("[#*$%&|<>]")).cast("long"), "l": lines})
    k = k.withColumn("n_dup_lines", (F.size("l") - F.size(F.array_distinct("l"))).cast("long")).drop("l")
    own = ("one", "n_symbols", "n_dup_lines")
    g = grams(k, buckets, *own)
    u, b = ratios.toDF("uni", "ru"), ratios.toDF("bi", "rb")
    j = g.join(F.broadcast(u), "uni", "left").join(F.broadcast(b), "bi", "left")
    sums = [F.sum(F.coalesce("ru", F.lit(0.0)) + F.coalesce("rb", F.lit(0.0))).alias("s"), F.count("a").alias("n_words"), F.sum(F.coalesce(F.length("a"), F.lit(0))).alias("word_chars")]
    per_row = j.groupBy("doc_id", "th", *own).agg(*sums)
    score = F.when(F.col("n_words") > 0, F.col("s") / (2 * F.col("n_words") - 1)).otherwise(0.0)
    return per_row.select("doc_id", "th", "n_words", "word_chars", "n_symbols", "n_dup_lines", score.alias("score"))


def repeated_words(docs: DataFrame) -> DataFrame:
    """(doc_id, th, n_repeat_words): word positions inside three-word windows that the text holds twice or more.

    Texts are dealt by doc_id once; all that follows stays in those partitions. k hashes row and window, so equal
    windows of a row meet in one run of a sort by a single long.
    """
    k = keyed(docs).repartition("doc_id").withColumn("row", F.monotonically_increasing_id())
    w = k.select("doc_id", "th", "row", words(F.col("text")).alias("w")).where(F.size("w") > 3)
    e = w.select("doc_id", "th", "row", F.posexplode("w").alias("pos", "a"), "w").where(F.col("pos") + 2 < F.size("w"))
    e = e.select("doc_id", "th", "pos", F.xxhash64("row", "a", F.get("w", F.col("pos") + 1), F.get("w", F.col("pos") + 2)).alias("k"))
    e = e.withColumn("c", F.count("*").over(Window.partitionBy("k", "doc_id")))
    p = e.where("c > 1").groupBy("doc_id", "th").agg(F.collect_set("pos").alias("p"))
    covered = F.array_distinct(F.concat("p", F.transform("p", lambda x: x + 1), F.transform("p", lambda x: x + 2)))
    return p.select("doc_id", "th", F.size(covered).cast("long").alias("n_repeat_words"))


def judge(docs: DataFrame, trusted_ids: DataFrame, buckets: int = BUCKETS, spread: float = 6.0, ceiling: float = -0.1) -> DataFrame:
    """One row a document: base counts, base_failed, score, threshold and kept."""
    ratios = cut(fit_ratios(docs, trusted_ids, buckets))
    scores = cut(base_and_scores(docs, ratios, buckets))
    own = scores.where("n_words > 0").join(trusted_marks(trusted_ids), F.col("doc_id") == F.col("trusted_id"), "left_semi")
    limit = own.agg(F.least(F.coalesce(F.avg("score") - spread * F.coalesce(F.stddev_pop("score"), F.lit(0.0)), F.lit(-1e9)), F.lit(ceiling)).alias("threshold")).first()[0]
    r = repeated_words(docs).toDF("r_id", "r_th", "n_rep")
    j = scores.join(r, F.expr("doc_id <=> r_id and th = r_th"), "left").withColumn("n_repeat_words", F.coalesce("n_rep", F.lit(0)).cast("long")).drop("r_id", "r_th", "n_rep")
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return j.withColumn("base_failed", failed).withColumn("threshold", F.lit(float(limit))).withColumn("kept", ~F.col("base_failed") & (F.col("score") >= F.col("threshold")))


def keep(docs: DataFrame, trusted_ids: DataFrame) -> DataFrame:
    """The documents that judge() keeps, with their columns."""
    bad = judge(docs, trusted_ids).where(~F.col("kept")).select(F.col("doc_id").alias("bad_id"), F.col("th").alias("bad_th")).distinct()
    return docs.join(bad, docs["doc_id"].eqNullSafe(bad["bad_id"]) & (F.xxhash64(F.coalesce(docs["text"], F.lit(""))) == bad["bad_th"]), "left_anti")


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    trusted = table(spark, sf_dir, "labels").where("quality = 1").select("doc_id")
    return judge(table(spark, sf_dir, "documents"), trusted).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "score", "threshold")
