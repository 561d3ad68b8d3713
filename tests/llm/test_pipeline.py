"""Stages of the corpus pipeline on rows whose ids are null or repeat."""

import corpus_pipeline
import pytest

PASSAGE = " ".join(f"item{i}" for i in range(40))
TEXTS = [" ".join(f"w{k}x{i}" for i in range(60)) for k in range(5)]
SCHEMA = "doc_id long, text string, source string"


@pytest.fixture
def folder(spark, tmp_path):
    spark.createDataFrame([(1, PASSAGE)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    return str(tmp_path)


def run(spark, stage, rows, folder):
    return sorted(((r[0], r[1]) for r in stage(spark, spark.createDataFrame(rows, SCHEMA), folder).collect()), key=str)


def test_near_duplicate_keeps_rows_of_one_id(spark, folder):
    a, b, c, d, e = TEXTS
    rows = [(None, a, "s"), (None, b, "s"), (None, c, "s"), (7, d, "s"), (7, e, "s"), (3, a, "s"), (9, d, "s"), (9, d, "s"), (4, None, "s"), (4, "", "s")]
    want = [(None, b), (None, c), (7, d), (7, e), (3, a), (4, None), (4, "")]
    assert run(spark, corpus_pipeline.near_duplicate, rows, folder) == sorted(want, key=str)


def test_decontaminated_keeps_clean_rows_of_one_id(spark, folder):
    a, b, c, *_ = TEXTS
    rows = [(None, a, "s"), (None, f"{b} {PASSAGE}", "s"), (7, c, "s"), (7, PASSAGE, "s"), (8, None, "s")]
    assert run(spark, corpus_pipeline.decontaminated, rows, folder) == sorted([(None, a), (7, c), (8, None)], key=str)


def test_mixed_takes_each_row_by_itself(spark, folder):
    from blockrank.llm.mixing import mix, sized

    rows = [(None if i % 2 else 7, " ".join(["w"] * (i + 1)), "ab"[i % 3 == 0]) for i in range(12)]
    taken = {r["size"]: r["taken"] // r["size"] for r in mix(sized(spark.createDataFrame(rows, SCHEMA))).collect()}
    want = [(i, text) for i, text, _ in rows for _ in range(taken[len(text.split())])]
    assert run(spark, corpus_pipeline.mixed, rows, folder) == sorted(want, key=str) and len(set(taken.values())) > 1


def test_language_rejects_what_has_no_letter(spark, folder):
    a, b, *_ = TEXTS
    labelled = [(i, f"{t} und so", "de") for i, t in enumerate(TEXTS)] + [(9, "the cat sat", "en")]
    spark.createDataFrame(labelled, "doc_id long, text string, lang string").write.parquet(f"{folder}/documents.parquet")
    rows = [(None, a, "s"), (None, None, "s"), (7, "", "s"), (7, b, "s"), (8, "12 34 !", "s"), (8, b, "s")]
    assert run(spark, corpus_pipeline.language, rows, folder) == sorted([(None, a), (7, b), (8, b)], key=str)
    extra = spark.createDataFrame([(1, a, "s", 0.5, "x")], SCHEMA + ", score double, lang_pred string")
    assert [tuple(r) for r in corpus_pipeline.language(spark, extra, folder).collect()] == [(1, a, "s", 0.5, "x")]


def test_stages_take_empty_tables_and_extra_columns(spark, folder):
    spark.createDataFrame([(1, TEXTS[0], "en")], "doc_id long, text string, lang string").write.parquet(f"{folder}/documents.parquet")
    none = spark.createDataFrame([], SCHEMA)
    names = "size long, taken long, sources string, pattern string, row long, contaminated boolean"
    some = spark.createDataFrame([(1, TEXTS[0], "s", 1, 2, "x", "y", 3, True), (2, TEXTS[1], "t", 1, 2, "x", "y", 3, None)], f"{SCHEMA}, {names}")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, none, folder).count() == 0
        got = stage(spark, some, folder)
        assert got.columns == some.columns and {tuple(r) for r in got.collect()} <= {tuple(r) for r in some.collect()}
    assert corpus_pipeline.token_ids(spark, none, folder).count() == 0 and corpus_pipeline.token_ids(spark, some, folder).count() == 2


def test_run_against_brute_force(spark):
    """The five stages of a given table, each worked out plainly on what the plain stage before it keeps."""
    import re
    import zlib

    import duckdb
    import numpy as np
    import pandas as pd
    from test_brute import classes
    from tokenizers import Tokenizer

    from blockrank.llm import mixing, token_store

    sf_dir = "/root/testdata/sf0.001"
    docs = {r["doc_id"]: r for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}
    kept = [i for i, r in docs.items() if r["text"] and any(c.isalpha() for c in r["text"])]
    kept = [i for i, (_, c) in classes([(i, docs[i]["text"]) for i in kept]).items() if i == c]

    def words(text):
        return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m.group().lower(), text or ""))

    items = [words(r["text"]) for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()]
    windows = {tuple(w[i : i + 10]) for w in items for i in range(max(1, len(w) - 9)) if w}
    sizes = {len(w) for w in windows}
    kept = [i for i in kept if not any(tuple(w[j : j + n]) in windows for w in [words(docs[i]["text"])] for n in sizes for j in range(len(w) - n + 1))]
    con = duckdb.connect()
    con.register("documents", pd.DataFrame([(i, docs[i]["text"], docs[i]["source"]) for i in kept], columns=["doc_id", "text", "source"]))
    times = {i: taken // size for i, size, taken in con.execute("select doc_id, size, taken from (" + mixing.ORACLES["op3_mixing"] + ") where taken > 0").fetchall()}
    tokenizer = Tokenizer.from_file(token_store.tokenizer_path(token_store.TOKENIZER))
    want, start = [], 0
    for i in sorted(times):
        ids = np.array([*tokenizer.encode(docs[i]["text"], add_special_tokens=False).ids, 2], "<u4")
        for _ in range(times[i]):
            want.append((i, start, len(ids), zlib.crc32(ids.tobytes())))
            start += len(ids)
    got = sorted(tuple(r[c] for c in ("doc_id", "start", "n_tokens", "ids_crc32")) for r in corpus_pipeline.run(spark, sf_dir).collect())
    assert got == sorted(want) and len(set(times.values())) > 1
