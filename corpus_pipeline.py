"""A corpus pipeline of five stages, each one an operator of ``blockrank.llm``.

Each stage takes (spark, docs, sf_dir) and keeps the columns of ``documents``,
but for the last, which returns what was read back from the token store.
"""

from __future__ import annotations

from functools import wraps

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blockrank.llm.common import discard, recorded, release, settle, table
from blockrank.llm.decontaminate import decontaminate
from blockrank.llm.language_id import UND, identify, learn
from blockrank.llm.mixing import mix, sized
from blockrank.llm.ngram_join import near_duplicates
from blockrank.llm.token_store import stored


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents whose language cannot be told (``und``: null text or no
    letter). The model learns from the labelled part of ``documents``."""
    model = learn(table(spark, sf_dir, "documents").select("doc_id", "text", "lang"))
    renamed = {c: f"_own_{c}" for c in docs.columns if c.lower() in ("lang_pred", "score")}
    judged = identify(docs.withColumnsRenamed(renamed), model)
    return judged.where(F.col("lang_pred") != UND).select(*(F.col(renamed.get(c, c)).alias(c) for c in docs.columns))


#: What the stage before has written for itself; the next stage, whose ``docs`` are its result written and reread, deletes it.
_left: list[str] = []


def _alone(stage):
    """``stage``, with what the one before it has left behind deleted first (but for what ``docs`` still reads)."""

    @wraps(stage)
    def run_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        discard(spark, _left, docs)
        with recorded(_left):
            return stage(spark, docs, sf_dir)

    return run_stage


def _keyed(docs: DataFrame) -> DataFrame:
    """``docs`` with ``_row``, a key of its own for each row, as ids may be null or
    repeat: a hash of the row's file and its place in it. Rows that do not come
    straight from files are numbered and written down, as a number worked out
    twice may differ."""
    try:
        return docs.withColumn("_row", F.xxhash64("_metadata.file_path", "_metadata.row_index"))
    except AnalysisException:
        return settle(docs.withColumn("_row", F.monotonically_increasing_id()), "keyed")


@_alone
def near_duplicate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one row of each class of near duplicates, that of the smallest
    doc_id (a null id only where there is no other). Rows are told apart by
    themselves: rows that share a doc_id but not their text all stay."""
    keyed = _keyed(docs)
    classes = near_duplicates(keyed.select(F.col("_row").alias("doc_id"), "text")).where("component_id is not null").select(F.col("doc_id").alias("_row"), F.col("component_id").alias("_class"))
    shared = settle(classes, "classes")
    many = shared.groupBy("_class").count().where("count > 1").select("_class")
    rows = shared.join(many, "_class").join(keyed.select("_row", "doc_id"), "_row")
    first = rows.groupBy("_class").agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "_row"))["_row"].alias("_first"))
    dropped = settle(rows.join(first, "_class").where("_row <> _first").select("_row"), "dropped")
    return keyed.join(dropped, "_row", "left_anti").select(*docs.columns)


@_alone
def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the rows that hold a passage of the benchmark, each by its own text."""
    keyed = _keyed(docs)
    judged = decontaminate(keyed.select(F.col("_row").alias("doc_id"), "text"), table(spark, sf_dir, "benchmark"))
    hit = settle(judged.where("contaminated").select(F.col("doc_id").alias("_row")), "hit")
    return keyed.join(hit, "_row", "left_anti").select(*docs.columns)


@_alone
def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Gives each row as often as the mix takes it: not at all, once or twice.
    Rows go through the mix with all their columns, so no text is joined back;
    ties of a null or repeated doc_id are told apart by the rows themselves.
    An empty table stays empty."""
    whole = docs.select("doc_id", "text", "source", F.struct(*docs.columns).alias("_doc"))
    taken = mix(sized(whole, "_doc")).where("taken > 0")
    rows = taken.select("_doc", F.explode(F.expr("sequence(1, cast(taken div size as int))")).alias("_copy"))
    return rows.select(*(F.col("_doc")[c].alias(c) for c in docs.columns))


@_alone
def token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Writes the documents to a token store and reads it back."""
    return stored(docs.select("doc_id", "text"))


STAGES = [
    ("language_id", language),
    ("ngram_join", near_duplicate),
    ("decontamination", decontaminated),
    ("mixing", mixed),
    ("token_store", token_ids),
]

#: No SQL form: the language model and the tokenizer are not expressible; see tests/llm/test_pipeline.py.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, before = table(spark, sf_dir, "documents"), None
    for name, stage in STAGES[:-1]:
        docs = settle(stage(spark, docs, sf_dir), name)
        if before is not None:  # nothing reads the stage before any more
            release(spark, before)
        before = docs
    return STAGES[-1][1](spark, docs, sf_dir)
