"""Benchmark decontamination by winnowing, with DataFrame functions only.

Training and test words are hashed into k-grams; of every sliding window of
``WINDOW - K + 1`` k-grams the smallest hash (the rightmost of equals) is a
fingerprint. Equal spans of ``WINDOW`` words pick the same fingerprint at the
same place, so a join on fingerprints meets every shared span. Each hit is
then extended: the windows of test items that hold the fingerprint are laid
over the document there and compared word by word.

An item with fewer words than a window is itself one window; spans of each
such length are hashed and compared whole, only where the test set has such
items.

Defined results: null and wordless documents have no hit; null and wordless
items never occur. Rows that repeat a doc_id are told apart by a row number
made of their place in the scan and each gives its own row. Items are counted
by distinct item_id.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lower_ascii, settle, table

WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
WINDOW = 10
K = 5
SPAN = WINDOW - K + 1
#: Test windows up to this size are sent to every executor; a larger test set is joined by shuffle.
BROADCAST_ROWS = 200_000


def words_of(text):
    return F.regexp_extract_all(lower_ascii(F.coalesce(text, F.lit(""))), F.lit(WORD), 0)


def _gram_sql(k: int) -> str:
    """Hashes of all ``k``-grams of the word hashes ``h``, in place order."""
    parts = ", ".join(f"get(h, i + {j})" for j in range(k))
    return f"case when size(h) >= {k} then transform(sequence(0, size(h) - {k}), i -> xxhash64({parts})) else cast(array() as array<bigint>) end"


def _minima_sql() -> str:
    """The least hash of each sliding window of ``SPAN`` k-grams ``g``."""
    low = ", ".join(f"get(g, i + {j})" for j in range(SPAN))
    return f"case when size(g) >= {SPAN} then transform(sequence(0, size(g) - {SPAN}), i -> least({low})) else cast(array() as array<bigint>) end"


def _places_sql() -> str:
    """(place, hash) of the fingerprints: ``g[p]`` is one if a window that starts
    at p-SPAN+1 .. p has it as its rightmost minimum."""
    tests = []
    for j in range(SPAN):
        later = "".join(f" and get(g, p + {d}) > get(g, p)" for d in range(1, SPAN - j))
        tests.append(f"(p >= {j} and p - {j} < size(m) and get(m, p - {j}) = get(g, p){later})")
    return (f"case when size(m) > 0 then transform(filter(sequence(0, size(g) - 1), p -> {' or '.join(tests)}), p -> named_struct('place', p, 'hash', get(g, p))) "
            "else cast(array() as array<struct<place: int, hash: bigint>>) end")


def hashed(df: DataFrame) -> DataFrame:
    """``df(words)`` with word hashes h, k-gram hashes g and window minima m."""
    return (df.withColumn("h", F.expr("transform(words, w -> xxhash64(w))"))
            .withColumn("g", F.expr(_gram_sql(K))).withColumn("m", F.expr(_minima_sql())))


def _windows(items: DataFrame) -> DataFrame:
    """(item_id, len, key): every window of every item, its words joined by a blank."""
    rows = items.select("item_id", words_of(F.col("text")).alias("words")).where(F.size("words") > 0)
    rows = rows.select("item_id", "words", F.least(F.size("words"), F.lit(WINDOW)).alias("len"))
    rows = rows.select("item_id", "words", "len", F.explode(F.expr("sequence(1, size(words) - len + 1)")).alias("s"))
    return rows.select("item_id", "len", F.expr("concat_ws(' ', slice(words, s, len))").alias("key")).distinct()


def _checked(small: DataFrame, rows: int) -> DataFrame:
    """``small`` marked for broadcast if its counted rows are within the bound."""
    return F.broadcast(small) if rows <= BROADCAST_ROWS else small


def decontaminate(docs: DataFrame, items: DataFrame) -> DataFrame:
    """One row for each row of ``docs(doc_id, text)``: doc_id, n_words, n_hit,
    n_items, items_sha256 and contaminated, against ``items(item_id, text)``."""
    docs = docs.select("doc_id", "text")
    items = items.select("item_id", "text")
    windows = settle(_windows(items), "windows")
    short = sorted(r["len"] for r in windows.where(F.col("len") < WINDOW).select("len").distinct().collect())
    keys = settle(windows.select("len", "key").distinct(), "keys")
    n_keys = keys.count()

    # fingerprints of the test set: minima of its windows, and whole short items
    of_keys = hashed(keys.select("len", F.split("key", " ").alias("words")))
    marks = of_keys.where(F.col("len") == WINDOW).select(F.explode("m").alias("hash"))
    for k in short:
        marks = marks.union(of_keys.where(F.col("len") == k).select(F.explode(F.expr(_gram_sql(k))).alias("hash")))
    marks = settle(marks.distinct(), "marks")
    n_marks = marks.count()

    def words(df: DataFrame) -> DataFrame:
        return df.withColumn("words", words_of(F.col("text"))).drop("text")

    own = hashed(words(docs))
    every = ["array_distinct(m)"] + [f"array_distinct({_gram_sql(k)})" for k in short]
    met = own.select("doc_id", F.explode(F.expr(f"concat({', '.join(every)})")).alias("hash"))
    hit_ids = settle(met.join(_checked(marks, n_marks), "hash", "left_semi").select("doc_id").distinct(), "hit_ids")
    hit_ids = _checked(hit_ids.withColumnRenamed("doc_id", "hit_id"), hit_ids.count())
    same = F.col("doc_id").eqNullSafe(F.col("hit_id"))

    near = settle(words(docs.join(hit_ids, same, "left_semi")).withColumn("row", F.monotonically_increasing_id()), "near")
    # the hits extended: every window of the document that holds the fingerprint, word by word
    spots = hashed(near).select("row", F.explode(F.expr(_places_sql())).alias("f")).select("row", "f.place", "f.hash")
    spots = spots.join(_checked(marks, n_marks), "hash", "left_semi")
    starts = spots.groupBy("row").agg(F.collect_set("place").alias("places"))
    laid = near.select("row", "words").join(starts, "row").select("row", "words", F.expr(
        f"array_distinct(flatten(transform(places, p -> sequence(greatest(p - {SPAN - 1}, 0), least(p, size(words) - {WINDOW})))))").alias("at"))
    laid = laid.select("row", F.lit(WINDOW).alias("len"), "words", F.explode("at").alias("s"))
    for k in short:
        laid = laid.union(near.where(F.size("words") >= k).select(
            "row", F.lit(k).alias("len"), "words", F.explode(F.expr(f"sequence(0, size(words) - {k})")).alias("s")))
    laid = laid.select("row", "len", "s", F.expr("concat_ws(' ', slice(words, s + 1, len))").alias("key"))
    matched = settle(laid.join(_checked(keys, n_keys), ["len", "key"]), "matched")

    covered = matched.select("row", F.explode(F.expr("sequence(s, s + len - 1)")).alias("p")).distinct().groupBy("row").agg(F.count("*").alias("n_hit"))
    found = matched.select("row", "len", "key").distinct().join(_checked(windows, n_keys), ["len", "key"]).select("row", "item_id").distinct()
    found = found.groupBy("row").agg(F.count("*").alias("n_items"), F.concat_ws(",", F.sort_array(F.collect_list(F.col("item_id").cast("string")))).alias("ids"))
    hits = near.select("row", "doc_id", F.size("words").cast("long").alias("n_words")).join(covered, "row", "left").join(found, "row", "left")
    clean = docs.join(hit_ids, same, "left_anti").select(
        F.lit(None).cast("long").alias("row"), "doc_id", F.size(words_of(F.col("text"))).cast("long").alias("n_words"),
        F.lit(0).cast("long").alias("n_hit"), F.lit(0).cast("long").alias("n_items"), F.lit("").alias("ids"))
    every_row = hits.union(clean)
    return every_row.select(
        "doc_id", "n_words", F.coalesce("n_hit", F.lit(0)).alias("n_hit"), F.coalesce("n_items", F.lit(0)).alias("n_items"),
        F.sha2(F.coalesce("ids", F.lit("")), 256).alias("items_sha256"), (F.coalesce("n_hit", F.lit(0)) > 0).alias("contaminated"))


def op9_decontamination(spark, sf_dir: str) -> DataFrame:
    return decontaminate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


QUERIES = {"op9_decontamination": op9_decontamination}

ORACLES = {
    "op9_decontamination": f"""
with d as (select doc_id, row_number() over () as row, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '{WORD}') as w from documents),
b as (select item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '{WORD}') as w from benchmark),
bw as (select distinct item_id, n, array_to_string(w[s : s + n - 1], ' ') as key from (select item_id, w, n, unnest(range(1, len(w) - n + 2)) as s from (select item_id, w, least(len(w), 10) as n from b where len(w) > 0))),
dw as (select row, n, s, array_to_string(w[s : s + n - 1], ' ') as key from (select row, w, n, unnest(range(1, len(w) - n + 2)) as s from d, (select distinct n from bw) where len(w) >= n)),
hit as (select dw.row, dw.s, dw.n, bw.item_id from dw join bw on dw.n = bw.n and dw.key = bw.key),
cov as (select row, count(*) as n_hit from (select distinct row, unnest(range(s, s + n)) as p from hit) group by row),
its as (select row, count(*) as n_items, string_agg(i, ',' order by i) as ids from (select distinct row, cast(item_id as varchar) as i from hit) group by row)
select doc_id, cast(len(w) as bigint) as n_words, cast(coalesce(n_hit, 0) as bigint) as n_hit, cast(coalesce(n_items, 0) as bigint) as n_items, sha256(coalesce(ids, '')) as items_sha256, coalesce(n_hit, 0) > 0 as contaminated
from d left join cov using (row) left join its using (row)""",
}
