"""Quality rules: plain counts of a text, and a likelihood ratio of hashed n-grams.

A trusted set and the whole corpus each give a multinomial over ``BUCKETS``
hashed word n-grams (one and two words), both counted over all their
documents. A document's score is the mean log ratio of its n-grams under the
two; every document is kept or not by one fixed threshold. DataFrame and SQL
functions only.

The counts of both sets are whole numbers added up by Spark, the table of log
ratios has ``BUCKETS`` entries whatever the data, and a document's sum runs in
the order of its words: reruns agree.

Defined results: null, empty and blank texts have no words and fail
(``base_failed``). Without a trusted set all ratios are 0 and the base rules
decide. Rows that repeat a doc_id are judged each by itself; as training text
a labelled doc_id counts once for each of its rows. Labels that are null or
name no document count for nothing.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WORD_RE, settle, table

BUCKETS = 1 << 14
SMOOTH = 1.0
#: Documents whose mean log ratio is below this are dropped.
THRESHOLD = -0.15
MIN_WORDS = 10
#: Trusted ids up to this number are sent to every executor; more are joined by shuffle.
BROADCAST_ROWS = 1_000_000
REPEAT_PERCENT = 20
WINDOW = 5


def words_of(text):
    return F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(WORD_RE), 0)


def base_columns(docs: DataFrame) -> DataFrame:
    """``docs(text)`` with words, n_words, word_chars, n_symbols, n_dup_lines and n_repeat_words."""
    text = F.coalesce("text", F.lit(""))
    out = docs.withColumn("words", words_of(F.col("text"))).withColumn("n_words", F.size("words").cast("long"))
    out = out.withColumn("word_chars", F.length(F.translate(text, " \t\n\x0b\x0c\r", "")).cast("long"))
    out = out.withColumn("n_symbols", (F.length(text) - F.length(F.translate(text, "#*$%&|<>", ""))).cast("long"))
    out = out.withColumn("lines", F.expr(r"filter(split(coalesce(text, ''), '\n'), x -> x rlike '[^\\x20\\x09-\\x0D]')"))
    out = out.withColumn("n_dup_lines", (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long"))
    parts = ", ".join(f"get(h, i + {j})" for j in range(WINDOW))
    out = out.withColumn("h", F.expr("transform(words, w -> xxhash64(w))"))
    out = out.withColumn("g", F.expr(f"case when n_words >= {WINDOW} then transform(sequence(0, size(h) - {WINDOW}), i -> xxhash64({parts})) else cast(array() as array<bigint>) end"))
    # places of windows that occur twice, found by sorting only where there are any
    paired = "array_sort(transform(g, (x, i) -> named_struct('x', x, 'i', i)))"
    out = out.withColumn("s", F.expr(f"case when size(array_distinct(g)) < size(g) then {paired} else cast(array() as array<struct<x: bigint, i: int>>) end"))
    twice = "filter(s, (e, k) -> e.x = get(s, k - 1).x or e.x = get(s, k + 1).x)"
    out = out.withColumn("p", F.expr(f"array_sort(transform({twice}, e -> e.i))"))
    covered = f"aggregate(zip_with(p, slice(p, 2, greatest(size(p) - 1, 0)), (a, b) -> least({WINDOW}, coalesce(b - a, {WINDOW}))), 0L, (t, x) -> t + x)"
    out = out.withColumn("n_repeat_words", F.expr(f"case when size(p) > 0 then {covered} else 0L end"))
    return out.drop("lines", "h", "g", "s", "p")


def grams(words: str) -> str:
    """SQL: buckets of all words and word pairs of an array column."""
    one = f"transform({words}, w -> cast(pmod(xxhash64(w), {BUCKETS}) as int))"
    two = (f"case when size({words}) > 1 then transform(sequence(0, size({words}) - 2), i -> cast(pmod(xxhash64(get({words}, i), get({words}, i + 1)), {BUCKETS}) as int)) "
           "else cast(array() as array<int>) end")
    return f"concat({one}, {two})"


def log_ratios(docs: DataFrame, trusted: DataFrame) -> DataFrame:
    """One row: ``ratios``, the log ratio of every bucket.

    ``trusted(doc_id)`` names the trusted documents; they are marked by a
    left join and both multinomials come of one pass."""
    named = settle(trusted.select("doc_id").distinct().withColumn("good", F.lit(1)), "trusted")
    if named.count() <= BROADCAST_ROWS:
        named = F.broadcast(named)
    marked = docs.select("doc_id", "text").join(named, "doc_id", "left")
    hashed = marked.select(F.coalesce("good", F.lit(0)).alias("good"), F.lower("text").alias("text"))
    hashed = hashed.select("good", words_of(F.col("text")).alias("words")).select("good", F.explode(F.expr(grams("words"))).alias("b"))
    counts = hashed.groupBy("b").agg(F.count("*").alias("raw"), F.sum("good").alias("target"))
    counts = settle(counts, "buckets")
    full = docs.sparkSession.range(BUCKETS).select(F.col("id").cast("int").alias("b")).join(counts, "b", "left").fillna(0, ["raw", "target"])
    total = counts.agg(F.coalesce(F.sum("raw"), F.lit(0)).alias("n"), F.coalesce(F.sum("target"), F.lit(0)).alias("m"))
    n, m = total.first()
    ratio = F.when(F.lit(m) == 0, F.lit(0.0)).otherwise(
        F.log((F.col("target") + SMOOTH) / (m + SMOOTH * BUCKETS)) - F.log((F.col("raw") + SMOOTH) / (n + SMOOTH * BUCKETS)))
    # BUCKETS rows at most, whatever the corpus
    table_row = full.select("b", ratio.alias("r")).groupBy().agg(F.array_sort(F.collect_list(F.struct("b", "r"))).alias("a"))
    return settle(table_row.select(F.col("a.r").alias("ratios")), "ratios")


def judge(docs: DataFrame, trusted: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, the base columns, ``ratio`` and ``kept`` for each row of ``docs(doc_id, text)``."""
    spark = docs.sparkSession
    ratios = log_ratios(docs, trusted)
    name = f"ratios_{id(ratios)}"
    ratios.createOrReplaceTempView(name)
    rows = base_columns(docs.select("doc_id", "text"))
    rows = rows.withColumn("words", F.expr("transform(words, w -> lower(w))")).withColumn("b", F.expr(grams("words"))).drop("words", "text")
    view = f"judged_{id(rows)}"
    rows.createOrReplaceTempView(view)
    held = spark.sql(f"select *, (select ratios from {name}) as ratios from {view}")
    scored = held.withColumn("ratio", F.expr("aggregate(b, 0D, (t, x) -> t + get(ratios, x)) / greatest(size(b), 1)"))
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > REPEAT_PERCENT * F.col("n_words"))
    scored = scored.withColumn("base_failed", failed)
    return scored.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed",
                         (~F.col("base_failed") & (F.col("ratio") >= threshold)).alias("kept"), "ratio")


def op5_quality(spark, sf_dir: str) -> DataFrame:
    labels = table(spark, sf_dir, "labels").where("quality = 1 and toxic = 0")
    return judge(table(spark, sf_dir, "documents"), labels)


QUERIES = {"op5_quality": op5_quality}
