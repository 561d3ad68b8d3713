"""Repeated passages of lines, found by winnowing and deleted but for the first.

Only lines with a word count. From each line of a document starts a unit: the
shortest run of lines with ``UNIT_WORDS`` words or ``UNIT_LINES`` lines. The
least line hash of a unit is its fingerprint, so equal units have equal
fingerprints at the same place: every passage that holds a unit is met. A join
on fingerprints that occur at two places leaves the candidates. Each match is
extended both ways around the shared line: to the left and right by the units
that hold it, compared by a digest of their lines (a unit starts at every line,
so a run is followed to its first line), and beyond its last unit line by line,
as long as the lines are those that follow the unit's first place. A line is
deleted if it lies in a unit that also occurs at an earlier place, by (doc_id,
text hash, line), or in that extension.

No pairs of places are made: each digest has one first place, and hot digests
and fingerprints are counted map-side and joined back by joins that can be
split. DataFrame functions only.

Defined results: null and empty texts have no lines to delete; null stays
null. Rows that repeat both doc_id and text are treated alike (neither is the
earlier one). A null doc_id sorts first. Lines without a word always stay.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bitmap_filter, settle, table

UNIT_WORDS = 50
UNIT_LINES = 12
#: Deletions of up to so many bytes are sent to every executor; more are joined by shuffle.
BROADCAST_BYTES = 32 << 20


def _lines(docs: DataFrame) -> DataFrame:
    """Lines with a word, their hashes and word counts.

    Arrays that a lambda looks into are named more than once on purpose: the
    optimizer inlines what is named once, and would compute it for each element.
    For the same reason ``explode`` gets an expression, not a plain column: from
    a column it infers a size filter and pushes that down, inlined."""
    out = docs.withColumn("lines", F.expr(r"split(coalesce(text, ''), '\n')"))
    out = out.withColumn("own", F.expr(r"filter(lines, x -> x rlike '[^\\x20\\x09-\\x0D]')"))
    out = out.withColumn("h", F.expr("transform(own, x -> xxhash64(x))"))
    return out.withColumn("w", F.expr(r"transform(own, x -> regexp_count(x, '[^\\x20\\x09-\\x0D]+'))"))


def _units(docs: DataFrame) -> DataFrame:
    """``docs`` with ``units``: first line, lines, fingerprint and its place."""
    out = _lines(docs)
    # one line, and one more for each k of the next lines whose first k have too few words together
    def words(k: int) -> str:
        return " + ".join(f"get(w, i + {j})" for j in range(k))

    size = " + ".join(["1", *(f"case when i + {k} < size(w) and {words(k)} < {UNIT_WORDS} then 1 else 0 end" for k in range(1, UNIT_LINES))])
    out = out.withColumn("len", F.expr(f"case when size(w) > 0 then transform(sequence(0, size(w) - 1), i -> {size}) else cast(array() as array<int>) end"))
    total = " + ".join(f"case when {j} < get(len, i) then get(w, i + {j}) else 0 end" for j in range(UNIT_LINES))
    whole = f"(get(len, i) = {UNIT_LINES} or {total} >= {UNIT_WORDS})"
    out = out.withColumn("starts", F.expr(f"case when size(w) > 0 then filter(sequence(0, size(w) - 1), i -> {whole}) else cast(array() as array<int>) end"))
    unit = "named_struct('i', i, 'len', get(len, i), 'fp', array_min(slice(h, i + 1, get(len, i))), 'place', i + array_position(slice(h, i + 1, get(len, i)), array_min(slice(h, i + 1, get(len, i)))))"
    return out.withColumn("units", F.expr(f"transform(starts, i -> {unit})"))


def dedup_lines(docs: DataFrame) -> DataFrame:
    """(doc_id, n_lines, n_removed, text) for each row of ``docs(doc_id, text)``; text without the deleted lines."""
    docs = docs.select("doc_id", "text").withColumn("th", F.xxhash64("text"))
    units = _units(docs)
    places = units.select(F.explode(F.expr("array_distinct(transform(units, u -> named_struct('fp', u.fp, 'place', u.place)))")).alias("u"))
    shared = settle(places.groupBy("u.fp").count().where("count > 1").select("fp"), "shared")

    key = F.expr("unhex(md5(concat_ws('\n', slice(own, u.i + 1, u.len))))")
    laid = units.select("doc_id", "th", "own", "h", F.explode(F.expr("filter(units, u -> u is not null)")).alias("u"))
    laid = laid.select("doc_id", "th", "own", "h", "u", F.col("u.fp").alias("fp"))
    laid = bitmap_filter(laid, "fp", shared, "fp").select(
        "doc_id", "th", F.col("u.i").alias("i"), F.col("u.len").alias("len"), "fp", key.alias("key"), F.expr(f"slice(h, u.i + u.len + 1, {UNIT_LINES - 1})").alias("next"))
    met = settle(laid.join(shared, "fp").select("key", "doc_id", "th", "i", "len", "next"), "met")
    first = met.groupBy("key").agg(F.min(F.struct("doc_id", "th", "i", "next")).alias("first"), F.count("*").alias("n")).where("n > 1")
    first = settle(first.select("key", "first"), "first")
    # beyond the last unit of a run fewer lines than a unit has can follow
    differs = f"array_position(transform(sequence(0, {UNIT_LINES - 1}), t -> coalesce(get(next, t) = get(first.next, t), false)), false)"
    later = met.join(first, "key").where(F.struct("doc_id", "th", "i") > F.struct("first.doc_id", "first.th", "first.i")).withColumn("len", F.col("len") + F.expr(f"cast({differs} as int) - 1"))
    gone = later.groupBy("doc_id", "th").agg(F.collect_set(F.struct("i", "len")).alias("runs"))  # at most one a line of the document
    gone = settle(gone.select(F.col("doc_id").alias("gone_id"), F.col("th").alias("gone_th"), "runs"), "gone")
    if (gone.agg(F.sum(32 + 24 * F.size("runs"))).first()[0] or 0) <= BROADCAST_BYTES:
        gone = F.broadcast(gone)

    out = docs.join(gone, F.col("doc_id").eqNullSafe(F.col("gone_id")) & (F.col("th") == F.col("gone_th")), "left")
    out = out.withColumn("lines", F.expr(r"split(coalesce(text, ''), '\n')"))
    out = out.withColumn("at", F.expr(r"filter(transform(case when runs is null then array() else lines end, (x, k) -> case when x rlike '[^\\x20\\x09-\\x0D]' then k else -1 end), k -> k >= 0)"))
    hit = "array_distinct(flatten(transform(runs, r -> sequence(r.i, r.i + r.len - 1))))"
    out = out.withColumn("dead", F.expr(f"case when runs is null or size(at) = 0 then cast(array() as array<int>) else transform({hit}, p -> get(at, p)) end"))
    out = out.withColumn("alive", F.expr("array_except(sequence(0, size(lines) - 1), dead)"))
    kept = F.when(F.col("runs").isNull(), F.col("text")).otherwise(F.expr("concat_ws('\n', transform(alive, k -> get(lines, k)))"))
    n_lines = F.when(F.col("text").isNull(), 0).otherwise(F.size("lines"))
    return out.select("doc_id", n_lines.cast("long").alias("n_lines"), F.size("dead").cast("long").alias("n_removed"), kept.alias("text"))


def op6_line_dedup(spark, sf_dir: str) -> DataFrame:
    out = dedup_lines(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


QUERIES = {"op6_line_dedup": op6_line_dedup}

ORACLES = {
    "op6_line_dedup": r"""
with d as (select doc_id, coalesce(text, '') as text, text is null as missing from documents),
l as (select doc_id, missing, unnest(string_split(text, chr(10))) as line, unnest(range(len(string_split(text, chr(10))))) as k from d),
c as (select doc_id, k, line, len(regexp_extract_all(line, '[^\x20\x09-\x0D]+')) as w, row_number() over (partition by doc_id order by k) - 1 as i from l where regexp_matches(line, '[^\x20\x09-\x0D]')),
s as (select a.doc_id, a.i, b.i - a.i + 1 as n, sum(b.w) over p as words, string_agg(b.line, chr(10)) over p as key from c a join c b on a.doc_id = b.doc_id and b.i between a.i and a.i + 11 window p as (partition by a.doc_id, a.i order by b.i rows unbounded preceding)),
u as (select doc_id, i, n, key from s where words >= 50 or n = 12 qualify row_number() over (partition by doc_id, i order by n) = 1),
f as (select doc_id, i, n, row_number() over w as k, first_value(doc_id) over w as d0, first_value(i) over w as i0 from u window w as (partition by key order by doc_id, i)),
e as (select f.doc_id, f.i, f.n, min(t.t) as more from f, range(12) t(t) left join c a on a.doc_id = f.doc_id and a.i = f.i + f.n + t.t left join c b on b.doc_id = f.d0 and b.i = f.i0 + f.n + t.t where f.k > 1 and (t.t = 11 or a.line is null or b.line is null or a.line <> b.line) group by all),
r as (select doc_id, i, n + more as n from e),
g as (select distinct doc_id, unnest(range(i, i + n)) as i from r),
x as (select l.doc_id, l.missing, l.k, l.line, g.i is not null as gone from l left join c using (doc_id, k) left join g on c.doc_id = g.doc_id and c.i = g.i)
select doc_id, cast(case when any_value(missing) then 0 else count(*) end as bigint) as n_lines, cast(count(*) filter (gone) as bigint) as n_removed, sha256(coalesce(string_agg(line, chr(10) order by k) filter (not gone), '')) as kept_sha256
from x group by doc_id""",
}
