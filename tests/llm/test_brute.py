"""Operators against brute force: on given tables, on fuzzed texts, and on inputs that once were slow."""

import itertools
import random
import re
import time
import zlib
from collections import Counter, defaultdict

import pytest

from blockrank.llm import common, language_id, line_dedup, lm_score, mixing, ngram_join, pii, quality, token_store

DATA = "/root/testdata"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def load(spark, sf, name="documents"):
    return spark.read.parquet(f"{DATA}/{sf}/{name}.parquet")


# --- words -------------------------------------------------------------------


def test_split_words_as_python_does():
    rng = random.Random(4)
    texts = ["".join(rng.choice(" \t\n\x0b\x0c\r\x1c\x85 aBé中.") for _ in range(rng.randint(0, 30))).encode() for _ in range(500)]
    words, at, n = common.split_words(texts)
    assert [words[i] for i in at] == [w for t in texts for w in t.lower().split()]
    assert n.tolist() == [len(t.split()) for t in texts] and len(set(words)) == len(words)
    assert common.split_words([])[0] == [] and common.split_words([b"", b"  "])[2].tolist() == [0, 0]


# --- personal data -----------------------------------------------------------

PLAIN = {
    "email": re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), "ip": re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"),
    "card": re.compile(r"[0-9]([\x20-]?[0-9])+"), "phone": re.compile(r"\+[0-9][\x20().0-9-]+[0-9]"),
}


def plain(text):
    out = []
    for kind, pattern in PLAIN.items():
        for m in pattern.finditer(text):
            digits = re.sub("[^0-9]", "", m.group())
            odd = sum(int(c) for c in digits[-1::-2]) + sum(sum(divmod(2 * int(c), 10)) for c in digits[-2::-2])
            fine = {"email": True, "ip": kind == "ip" and all(int(x) <= 255 for x in m.group().split(".")), "card": 12 <= len(digits) <= 19 and odd % 10 == 0, "phone": 9 <= len(digits) <= 15}
            if fine[kind]:
                out.append((kind, m.start(), m.end()))
    return sorted(out)


def test_plain_spans_of_random_texts():
    rng = random.Random(7)
    parts = [*"ab@@..-_%+ 0123456789()٣é", "255.", "1.2.3.4", "+49 ", "4111 1111 1111 1111"]
    for _ in range(6000):
        text = "".join(rng.choice(parts) for _ in range(rng.randint(0, 40)))
        assert sorted(pii.plain_spans(text)) == plain(text)


@pytest.mark.parametrize("text", [
    "0" * 5000 + "1.2.3.4", "1" * 200_000, "1." * 100_000, "a" + "-dot-bb" * 20_000 + " dot ", "x dot " * 20_000, "a_" * 50_000 + " dot ", " " * 200_000 + "[", "(at) " * 20_000,
    "1 dot " * 20_000, "a@" * 50_000, "one two " + ". " * 50_000, "- " * 50_000 + " at b dot com",
])
def test_pii_takes_linear_time(text):
    chain, began = pii.Deobfuscator(), time.time()
    spans = pii.plain_spans(text)
    chain.added(text, spans)
    assert time.time() - began < 5  # a second on an idle machine
    assert text[:4] != "0000" or spans == [("ip", 0, len(text))]


def test_pii_empty_and_clashing(spark):
    none = spark.createDataFrame([], "doc_id long, text string, spans string")
    assert pii.find_pii(none).count() == 0
    rows = spark.createDataFrame([(None, None, "mine"), (1, "", "mine"), (1, "a@b.co", "mine"), (1, "a@b.co", "mine")], "doc_id long, text string, spans string")
    got = sorted((r["n_email"], r["spans"]) for r in pii.find_pii(rows).collect())
    assert got == [(0, ""), (0, ""), (1, "email:0:6"), (1, "email:0:6")]


# --- n-gram join -------------------------------------------------------------


def shingles(text):
    w = (text or "").encode().lower().split()
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()


def classes(rows):
    """(n_shingles, component) of every id, by all pairs that share a shingle."""
    sets = {i: shingles(t) for i, t in rows}
    node = {}
    for i, s in sorted(sets.items()):
        node.setdefault(frozenset(s), []).append(i)
    parent = {i: i for i in sets}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    def join(a, b):
        a, b = sorted((root(a), root(b)))
        parent[b] = a

    met = defaultdict(list)
    for s, ids in node.items():
        if s:
            for i in ids[1:]:
                join(ids[0], i)
            for g in s:
                met[g].append(ids[0])
    common_ = Counter(p for ids in met.values() if len(ids) < 400 for p in itertools.combinations(ids, 2))
    assert max(map(len, met.values()), default=0) < 400
    for (a, b), c in common_.items():
        if 100 * c >= 75 * (len(sets[a]) + len(sets[b]) - c):
            join(a, b)
    return {i: (len(s), root(i)) for i, s in sets.items()}


@pytest.mark.parametrize("sf", ["sf0.001", "sf0.01"])
def test_ngram_join_of_tables(spark, sf):
    docs = load(spark, sf).select("doc_id", "text")
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in ngram_join.near_duplicates(docs).collect()}
    assert got == classes([tuple(r) for r in docs.collect()])


def test_ngram_join_of_copies_with_edits(spark):
    """Copies of one text with edits of their own: some link to it, some only to each other, some to nothing."""
    rng, rows = random.Random(6), []
    base = [f"w{i}" for i in range(90)]
    for i in range(160):
        text = list(base)
        for _ in range(rng.randint(0, 9)):
            text[rng.randrange(90)] = f"e{rng.randint(0, 400)}"
        rows.append((i, " ".join(text[: rng.randint(70, 90)])))
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in ngram_join.near_duplicates(docs).collect()}
    want = classes(rows)
    assert got == want and 1 < len({c for _, c in want.values()}) < 160


# --- language, quality, lines, tokens ------------------------------------------


def test_language_of_held_out_rows(spark):
    got = language_id.op4_language_id(spark, f"{DATA}/sf0.01").collect()
    lang = {r["doc_id"]: r["lang"] for r in load(spark, "sf0.01").collect()}
    held = [r for r in got if r["held_out"] and lang[r["doc_id"]] is not None and r["lang_pred"] != "und"]
    assert len(held) > 100 and sum(r["lang_pred"] == lang[r["doc_id"]] for r in held) >= 0.97 * len(held)
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) for r in got)


def test_quality_columns(spark):
    got = {r["doc_id"]: r for r in quality.op5_quality(spark, f"{DATA}/sf0.001").collect()}
    for r in load(spark, "sf0.001").collect():
        text, own = r["text"] or "", got[r["doc_id"]]
        w = WORD.findall(text)
        seen, dup = set(), 0
        for line in text.split("\n"):
            if WORD.search(line):
                dup += line in seen
                seen.add(line)
        c = Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
        repeat = len({j for i in range(len(w) - 4) if c[tuple(w[i : i + 5])] > 1 for j in range(i, i + 5)})
        assert (own["n_words"], own["word_chars"], own["n_symbols"], own["n_dup_lines"], own["n_repeat_words"]) == (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text)), dup, repeat)
        assert own["base_failed"] == (len(w) < 10 or 100 * repeat > 20 * len(w)) and not (own["base_failed"] and own["kept"])


def test_quality_follows_labels(spark):
    kept = {r["doc_id"]: r["kept"] for r in quality.op5_quality(spark, f"{DATA}/sf0.01").collect()}
    share = {q: [kept[r["doc_id"]] for r in load(spark, "sf0.01", "labels").collect() if r["quality"] == q and r["doc_id"] in kept] for q in (0, 1)}
    assert sum(share[1]) / len(share[1]) > sum(share[0]) / len(share[0])


def run(prefix, n):
    return " ".join(f"{prefix}{i}" for i in range(n))


def test_line_runs_are_removed_to_their_ends(spark):
    shared = [run("a", 20), run("b", 20), run("c", 12), run("d", 3)]
    rows = [(1, "\n".join([run("x", 9), *shared, run("y", 7)])), (2, "\n".join([run("z", 5), "p q", *shared, run("v", 7)])), (3, "\n".join(["q", *shared[:3]])), (4, "\n".join(["r", *shared, "", "s"]))]
    got = {r["doc_id"]: r for r in line_dedup.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert [got[i]["n_removed"] for i in (1, 2, 3, 4)] == [0, 4, 3, 4]
    assert got[2]["text"] == "\n".join([run("z", 5), "p q", run("v", 7)]) and got[4]["text"] == "r\n\ns"


def test_token_store_of_one_id(spark):
    """Rows of one id, and of none, are dealt to many parts and come back whole."""
    import numpy as np
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(token_store.tokenizer_path(token_store.TOKENIZER))
    rows = [(None if i % 3 else 5, f"text {i % 40} | of <|endoftext|> Number {i}!") for i in range(600)]
    got = token_store.stored(spark.createDataFrame(rows, "doc_id long, text string").repartition(7)).orderBy("start").collect()
    want = Counter()
    for i, t in rows:
        ids = np.array([*tokenizer.encode(t, add_special_tokens=False).ids, 2], "<u4")
        want[i, len(ids), zlib.crc32(ids.tobytes())] += 1
    assert Counter((r["doc_id"], r["n_tokens"], r["ids_crc32"]) for r in got) == want
    assert [r["doc_id"] for r in got] == [None] * 400 + [5] * 200
    assert all(b["start"] == a["start"] + a["n_tokens"] for a, b in itertools.pairwise(got))


def test_blocks_with_any_exceptions():
    import numpy as np

    rng = np.random.default_rng(2)
    for percentile in (1, 50, 98, 100):
        for high in (1, 2, 255, 2**17, 2**32 - 1):
            ids = np.where(rng.random(777) < 0.1, rng.integers(0, high, 777, dtype=np.uint64), rng.integers(0, 1 + high // 9, 777, dtype=np.uint64)).astype(np.uint32)
            assert (token_store.unpack(b"pad" + token_store.pack(ids, percentile), 3) == ids).all()


# --- mixing --------------------------------------------------------------------


def test_flow_routes_overlapping_sources():
    """Shared documents go where the quotas need them, and as little as possible is repeated."""
    patterns, quota = [(["a"], 4), (["a", "b"], 6), (["b", "c"], 5), (["c"], 3)], {"a": 9, "b": 4, "c": 8}
    got = mixing.route(patterns, quota, 2)
    used = [sum(x.values()) for x in got]
    assert {s: sum(x.get(s, 0) for x in got) for s in quota} == quota and all(u <= 2 * n for u, (_, n) in zip(used, patterns, strict=True))
    cost = sum(max(0, u - n) for u, (_, n) in zip(used, patterns, strict=True))
    best = min(
        sum(max(0, u - n) for u, (_, n) in zip((x, y1 + y2, z1 + z2, v), patterns, strict=True))
        for x in range(9) for y1 in range(13) for y2 in range(13 - y1) for z1 in range(11) for z2 in range(11 - z1) for v in range(7)
        if x + y1 == 9 and y2 + z1 == 4 and z2 + v == 8
    )
    assert cost == best > 0 and got[1]["a"] and len({bool(x) for x in (got[1]["b"], got[2]["b"])}) >= 1


def test_mix_of_overlapping_sources(spark):
    rows = [(i, 1 + i % 7, ["a", "b", "c"][i % 3 : i % 3 + 1 + i % 2]) for i in range(300)]
    got = mixing.mix(spark.createDataFrame(rows, "doc_id long, size long, sources array<string>")).collect()
    assert len(got) == 300 and all(r["taken"] in (0, r["size"], 2 * r["size"]) for r in got)
    patterns = Counter()
    for _, n, sources in rows:
        patterns[tuple(sources)] += n
    sizes = Counter()
    for sources, n in patterns.items():
        sizes.update(dict.fromkeys(sources, n))
    listed = [(list(p), n) for p, n in sorted(patterns.items())]
    routed = mixing.route(listed, mixing.targets(list(sizes.items())))
    taken = Counter()
    for r in got:
        taken[tuple(r["sources"])] += r["taken"]
    for (sources, _), words in zip(listed, routed, strict=True):  # whole documents come within one of what is routed
        assert sum(words.values()) - 7 < taken[tuple(sources)] <= sum(words.values())


# --- language model --------------------------------------------------------------


def test_lm_base_scores(spark):
    import math

    rows = [tuple(r) for r in load(spark, "sf0.001").select("doc_id", "text").collect()]
    held = {i for i, _ in rows if zlib.crc32(str(i).encode()) % 7 == 2}
    count = Counter(w for i, t in rows if i not in held for w in [*(t or "").encode().lower().split(), None])
    n, v = sum(count.values()), len(count)
    for r in lm_score.op1_lm_score(spark, f"{DATA}/sf0.001").collect():
        tokens = [*(dict(rows)[r["doc_id"]] or "").encode().lower().split(), None]
        want = sum(math.log10((count[w] + 1) / (n + v + 1)) for w in tokens)
        assert r["base_score"] == pytest.approx(want, abs=1e-6 * len(tokens)) and r["held_out"] == (r["doc_id"] in held)
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (len(tokens), sum(w in count for w in tokens), n) and r["score"] < 0


def test_lm_beats_the_base_on_held_out_texts(spark):
    from pyspark.sql import functions as F

    got = lm_score.op1_lm_score(spark, f"{DATA}/sf0.1").where("held_out").agg(F.sum("score"), F.sum("base_score")).first()
    assert got[0] > got[1]


def test_lm_share_of_documents(spark, monkeypatch):
    """The documents that move the weights are a share of all, each read to its end."""
    rows = [(i, " ".join(f"w{(i * j) % 13}" for j in range(40 + i))) for i in range(200)]
    train = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    own = lm_score.Words(lm_score.MODEL)
    counts = lm_score._counts(train, own.size).groupBy("kind", "key", "first").sum("n").withColumnRenamed("sum(n)", "n").cache()
    monkeypatch.setattr(lm_score, "SHARE", 4)
    from pyspark.sql import functions as F

    chosen = {r["doc_id"] for r in train.where(F.pmod(F.xxhash64("doc_id", "text"), F.lit(4)) == 0).collect()}
    _, sizes = own.pieces(*own.read([t.encode() for i, t in rows if i in chosen]))
    assert 20 < len(chosen) < 80 and lm_score.fit(train, counts, own.size).trained == [(sizes - 1).sum()] * lm_score.EPOCHS


def test_copies_are_counted():
    import numpy as np

    again, so_far = lm_score._copies(np.array([3, 1, 3, 3, 1, 1]), np.array([4, 0, 2]))
    assert again.tolist() == [0, 0, 1, 2, 0, 0, 0, 1, 0] and so_far.tolist() == [0, 1, 2, 3, 4, 0, 0, 1, 2]
