"""Every operator on a small table with nulls, empty and long texts, repeated rows, ties and clashing columns."""

import re
import zlib
from collections import Counter

import pytest

from blockrank.llm import decontaminate, language_id, line_dedup, lm_score, mixing, ngram_join, pii, quality, token_count, token_store

PROSE = "the cat sat on the mat and looked at the moon over the quiet river while birds sang in old trees near home"
ROWS = [
    (1, PROSE, "en", "a"), (2, PROSE + " again", "en", "b"), (3, None, None, None), (4, "", "en", "a"), (5, " \n\t ", None, "b"),
    (6, "eins zwei drei vier und noch ein langer satz über die straße und den fluss", "de", "a"), (7, "one two", "en", None), (8, PROSE, "en", "a"),
    (9, "word " * 3000, "en", "c"), (9, "word " * 3000, "en", "c"), (10, "!!! ??? 123", "xx", "c"), (11, "x" * 70000, None, "a"), (None, "a null id has text too", "en", "a"),
]
SCHEMA = "doc_id long, text string, lang string, source string"


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(ROWS, SCHEMA)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def words(text):
    return (text or "").encode().lower().split()


def test_language(spark, docs, none):
    got = language_id.identify(docs.withColumn("score", docs["lang"]), language_id.learn(docs)).collect()
    assert len(got) == len(ROWS)
    assert {r["doc_id"] for r in got if r["lang_pred"] == "und"} >= {3, 4, 5, 10}
    assert all(0 <= r["score"] <= 1 for r in got)
    assert language_id.identify(none, language_id.learn(none)).count() == 0
    assert {r["lang_pred"] for r in language_id.identify(docs, language_id.learn(none)).collect()} == {"und"}


def test_ngram_join(spark, docs, none):
    got = ngram_join.near_duplicates(docs.select("doc_id", "text")).collect()
    assert len(got) == len(ROWS)
    comp = {r["doc_id"]: r["component_id"] for r in got}
    assert comp[1] == comp[2] == comp[8] == 1
    assert comp[3] == 3 and comp[4] == 4 and comp[5] == 5 and comp[9] == 9
    assert {r["n_shingles"] for r in got if r["doc_id"] in (7, 9, 11)} == {1}
    assert ngram_join.near_duplicates(none.select("doc_id", "text")).count() == 0


def test_near_copies_chain(spark):
    base = [f"w{i}" for i in range(60)]
    rows, text = [], list(base)
    for i in range(12):
        rows.append((i, " ".join(text)))
        text[5 * i % 60] = f"new{i}"
    got = {r["doc_id"]: r["component_id"] for r in ngram_join.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    sets = {i: {tuple(t.split()[j : j + 5]) for j in range(56)} for i, t in rows}
    parent = {i: i for i in sets}
    for _ in sets:
        for i in sets:
            for j in sets:
                if 100 * len(sets[i] & sets[j]) >= 75 * len(sets[i] | sets[j]):
                    parent[i] = parent[j] = min(parent[i], parent[j])
    assert got == parent


def test_decontaminate(spark, docs, none):
    items = spark.createDataFrame([(1, " ".join(PROSE.split()[4:16])), (2, "One, TWO"), (3, None), (4, "..."), (5, "not there at all")], "item_id long, text string")
    got = {r["doc_id"]: r for r in decontaminate.decontaminate(docs, items).collect()}
    assert got[1]["n_hit"] == 12 and got[1]["n_items"] == 1 and got[7]["n_hit"] == 2 and not got[6]["contaminated"] and got[3]["n_words"] == 0
    assert decontaminate.decontaminate(docs, items).count() == len(ROWS)
    assert decontaminate.decontaminate(none, items).count() == 0
    assert decontaminate.decontaminate(docs, items.limit(0)).where("contaminated").count() == 0


def test_mixing(spark, docs, none):
    got = mixing.mix(mixing.sized(docs)).collect()
    assert len(got) == len(ROWS) and all(0 <= r["taken"] <= 2 * r["size"] for r in got)
    for target in {r["target"] for r in got}:
        own = [r for r in got if r["target"] == target]
        assert abs(sum(r["taken"] for r in own) - target) <= max(r["size"] for r in own)
    assert mixing.mix(mixing.sized(none)).count() == 0


def test_flow_prefers_first_passes():
    routed = mixing.route([(["a"], 10), (["a", "b"], 10), (["b"], 10)], {"a": 15.0, "b": 25.0})
    assert sum(routed[0].values()) + sum(routed[1].values()) + sum(routed[2].values()) == 40
    assert all(sum(r.values()) <= 20 for r in routed)


def test_targets_stop_at_twice():
    got = mixing.targets([("a", 10), ("b", 100), (None, 1000)])
    assert got["a"] == 20 and abs(sum(got.values()) - 1665) < 1e-6 and all(got[s] <= 2 * n for s, n in [("a", 10), ("b", 100), (None, 1000)])


def test_token_store(spark, docs, none):
    import numpy as np
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(token_store.tokenizer_path(token_store.TOKENIZER))
    rows = sorted(ROWS, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or ""))
    want, start = [], 0
    for i, text, *_ in rows:
        ids = np.array([*tokenizer.encode(text or "", add_special_tokens=False).ids, 2], "<u4")
        want.append((i, start, len(ids), zlib.crc32(ids.tobytes())))
        start += len(ids)
    got = [tuple(r) for r in token_store.stored(docs.select("doc_id", "text")).orderBy("start").collect()]
    assert got == want
    assert token_store.stored(none.select("doc_id", "text")).count() == 0


@pytest.mark.parametrize("n,high", [(0, 1), (1, 1), (4096, 2), (5000, 50000), (300, 2**32 - 1)])
def test_blocks_round_trip(n, high):
    import numpy as np

    ids = np.random.default_rng(n).integers(0, high, n, dtype=np.uint64).astype(np.uint32)
    assert (token_store.unpack(token_store.pack(ids)) == ids).all()


def test_token_count(spark, docs):
    from blockrank import _tokenizer_assets
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path(token_count.MODEL))
    for r in token_count.count_tokens(docs).collect():
        assert r["n_tokens"] == len(sp.encode(r["text"] or ""))


def test_token_count_chunks(monkeypatch):
    from blockrank import _tokenizer_assets
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path(token_count.MODEL))
    monkeypatch.setattr(token_count, "CHUNK", 7)
    own = token_count.counter(token_count.MODEL)
    for text in [PROSE, "a  b\n\n c ", "▁x ▁▁y é日🙂", " " * 50, "ab" * 40, "\n \n"]:
        assert own.count(text) == len(sp.encode(text))


def test_pii(spark, docs):
    chain = pii.Deobfuscator()
    for text, kind in [("mail jo.doe [at] example [dot] com", "email"), ("jo dot doe at example dot com", "email"), ("４１１１ １１１１ １１１１ １１１１", "card"), ("plus one five five five one two three four five six", "phone"), ("192 dot 168 dot 1 dot 7", "ip")]:
        plain = pii.plain_spans(text)
        assert [s[0] for s in chain.added(text, plain)] == [kind] and not plain
    for text in [PROSE, "look at example.com today", "two three times one of them"]:
        assert chain.added(text, pii.plain_spans(text)) == []
    assert pii.find_pii(docs).count() == len(ROWS)


def test_quality(spark, docs, none):
    trusted = spark.createDataFrame([(1,), (1,), (None,), (99,)], "doc_id long")
    got = quality.judge(docs, trusted).collect()
    assert len(got) == len(ROWS)
    for r in got:
        texts = [t for i, t, *_ in ROWS if i == r["doc_id"]]
        w = re.findall(r"[^\x20\x09-\x0D]+", texts[0] or "")
        c = Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
        covered = {j for i in range(len(w) - 4) if c[tuple(w[i : i + 5])] > 1 for j in range(i, i + 5)}
        assert (r["n_words"], r["word_chars"], r["n_repeat_words"]) == (len(w), sum(map(len, w)), len(covered))
        assert r["base_failed"] == (len(w) < 10 or 100 * len(covered) > 20 * len(w)) and not (r["base_failed"] and r["kept"])
    assert quality.judge(none, trusted).count() == 0


def test_line_dedup(spark, docs, none):
    passage = " ".join(f"p{i}" for i in range(55))
    rows = [(1, f"own first\n{passage}\nown last"), (2, f"{passage}\n\nother"), (3, f"x\n{passage} changed"), (4, None), (5, "")]
    got = {r["doc_id"]: r for r in line_dedup.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[1]["n_removed"] == 0 and got[2]["text"] == "\nother" and got[2]["n_removed"] == 1 and got[3]["n_removed"] == 0 and got[4]["text"] is None
    assert line_dedup.dedup_lines(docs).count() == len(ROWS)
    assert line_dedup.dedup_lines(none).count() == 0


def test_lm_score(spark, docs, none):
    from pyspark.sql import functions as F

    got = lm_score.score(docs, F.col("doc_id") == 7).collect()
    assert len(got) == len(ROWS)
    train = Counter(w for i, t, *_ in ROWS if i != 7 for w in words(t))
    ends = sum(i != 7 for i, *_ in ROWS)
    assert {r["train_tokens"] for r in got} == {sum(train.values()) + ends}
    for r in got:
        text = next(t for i, t, *_ in ROWS if i == r["doc_id"])
        assert r["n_tokens"] == len(words(text)) + 1 and r["n_known"] == sum(w in train for w in words(text)) + 1 and r["score"] < 0
    assert lm_score.score(none, F.lit(False)).count() == 0


def test_lm_score_of_long_words(spark, monkeypatch):
    """What a long unbroken word holds counts to its end, whether words are looked up or joined."""
    import random

    from pyspark.sql import functions as F

    rng = random.Random(5)
    long = {i: "".join(rng.choice("abcdefghijklmnopqrstuvwxyz0123456789") for _ in range(n)) for i, n in ((101, 1000), (102, 4000))}
    rows = [(i, PROSE) for i in range(20)] + list(long.items())
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r["score"] for r in lm_score.score(docs, F.col("doc_id") > 100).collect()}
    monkeypatch.setattr(lm_score, "FREQUENT", 1)
    assert {r["doc_id"]: r["score"] for r in lm_score.score(docs, F.col("doc_id") > 100).collect()} == pytest.approx(got, rel=1e-5)
    assert got[101] < -600 and 3.5 < got[102] / got[101] < 4.5


def test_lm_score_attends_inside_words():
    """Every piece of one unbroken word is predicted from the pieces before it, near and far."""
    import numpy as np

    own = lm_score.Words(lm_score.MODEL)
    at, n = own.read([("qzx" * 60).encode(), b"two words"])
    before, after, sizes = lm_score._steps(*own.pieces(at, n))
    assert sizes[0] > 60 and len(before) == len(after) == sizes.sum() and own.starts(at, n)[:2].tolist() == [0, sizes[0] - 1]
    model = lm_score.Model.__new__(lm_score.Model)
    rng = np.random.default_rng(1)
    model.cls, model.attention = np.arange(own.size) % lm_score.CLASSES, lm_score.Attention()
    model.vector, model.prior = rng.standard_normal((own.size, lm_score.WIDTH)).astype("f4"), np.zeros((own.size, lm_score.CLASSES), "f4")
    model.attention.w["o"] = rng.standard_normal((lm_score.WIDTH, lm_score.CLASSES)).astype("f4")
    whole = model.chances(before, after, sizes)
    before[20] = 5  # a piece inside the word
    changed = whole != model.chances(before, after, sizes)
    assert not changed[:20].any() and changed[20:60].all() and not changed[sizes[0] :].any() and lm_score.CLASSES == 128


def test_lm_score_trains_on_whole_texts(spark, monkeypatch):
    """Every piece of every training document is trained on in every round, and late words have classes of their company."""
    rows = [(i, f"{PROSE} " * 80 + "zebra quilt " * 60 + "walrus quilt " * 60) for i in range(7)] + [(7, None), (None, "a b")]
    train = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    own = lm_score.Words(lm_score.MODEL)
    counts = lm_score._counts(train, own.size).groupBy("kind", "key").sum("n").withColumnRenamed("sum(n)", "n").cache()
    monkeypatch.setattr(lm_score, "GROUP", 3)
    monkeypatch.setattr(lm_score, "SHARE", 1)  # all documents; the share itself is tested in test_brute.py
    model = lm_score.fit(train, counts, own.size)
    _, sizes = own.pieces(*own.read([(t or "").encode() for _, t in rows]))
    assert model.trained == [(sizes - 1).sum()] * lm_score.EPOCHS and abs(model.attention.w["o"]).max() > 0
    monkeypatch.setattr(lm_score, "OWN_CLASS", 0)
    monkeypatch.setattr(lm_score, "CLASSES", 2)
    import numpy as np

    near = np.zeros((9, 2))
    near[:8] = [[9, 1], [1, 9], [1, 9], [9, 1], [9, 1], [1, 9], [1, 0], [1, 8]]  # one was seen once
    cls = lm_score.Model(near.sum(1), np.zeros(0, int), near).cls
    assert cls[0] == cls[3] == cls[4] and cls[1] == cls[2] == cls[5] == cls[7] != cls[0] and cls[6] == cls[0]


@pytest.mark.parametrize("text,kind,want", [
    ("to j\u043ehn@example.com now", "email", "j\u043ehn@example.com"), ("to ann@example.c\u043em now", "email", "ann@example.c\u043em"),
    ("call +1 202 555 01\uff14\uff12 now", "phone", "+1 202 555 01\uff14\uff12"), ("call plus one five five five 0123 now", "phone", None), ("call plus one two five five five 0123 4 now", "phone", "plus one two five five five 0123 4"),
    ("call two zero two five five five 0123 now", "phone", "two zero two five five five 0123"), ("to john.doe at example.com now", "email", "john.doe at example.com"), ("to john at gmail.com now", "email", "john at gmail.com"),
    ("stay at example.com", "email", None), ("version 2.0 at example.com", "email", None), ("in two 2019 and 2020", "phone", None),
])
def test_pii_spans_beyond_fragments(text, kind, want):
    plain = pii.plain_spans(text)
    got = pii.Deobfuscator().added(text, plain)
    assert [(k, text[a:b]) for k, a, b in got] == ([(kind, want)] if want else [])
    assert not set(got) & set(plain)


def test_closing_punctuation_is_found_as_by_the_plain_pattern():
    import random
    import re

    plain = re.compile(rb"(?:(?<=[a-z0-9])|(?<=\xc3[\x80-\x96\x98-\xb6\xb8-\xbf]))[.,!?;:#%&$*]+(?=[\x20\x09-\x0D]|\Z)")
    rng, letters = random.Random(4), ["a", "7", ".", ",", "*", "!", " ", "\n", "\t", "é", "×", "÷", "一", "-", "<", "%"]
    texts = ["".join(rng.choices(letters, k=rng.randint(0, 12))).encode() for _ in range(20000)]
    assert [token_store.WordEncoder._close.sub(rb" \g<0>", t) for t in texts] == [plain.sub(rb" \g<0>", t) for t in texts]


def test_lm_score_trains_on_every_document(spark):
    """With the settings as they are, every piece of every training document moves the weights."""
    rows = [(i, " ".join(f"w{(i * j) % 13}" for j in range(10 + i))) for i in range(90)]
    train = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    own = lm_score.Words(lm_score.MODEL)
    counts = lm_score._counts(train, own.size).groupBy("kind", "key").sum("n").withColumnRenamed("sum(n)", "n").cache()
    _, sizes = own.pieces(*own.read([t.encode() for _, t in rows]))
    assert lm_score.fit(train, counts, own.size).trained == [(sizes - 1).sum()] * lm_score.EPOCHS


def test_workers_keep_few_words_and_give_memory_back():
    """A worker's word table starts anew before it fills the memory, with the same ids, and freed memory goes back."""
    import re
    from pathlib import Path

    import numpy as np

    from blockrank.llm import common

    def held():
        return int(re.search(r"Pss_Anon:\s+(\d+)", Path("/proc/self/smaps_rollup").read_text())[1]) / 1024

    encoder = token_store.WordEncoder(token_store.tokenizer_path(token_store.TOKENIZER))
    first, _ = encoder.encode([b"a river runs"], 2)
    for a in range(0, 400_000, 50_000):
        encoder.encode([" ".join(f"w{i}" for i in range(a, a + 50_000)).encode()], 2)
    again, _ = encoder.encode([b"a river runs"], 2)
    assert len(encoder.index.ids) < 310_000 and (first == again).all()
    before = held()
    many = [np.ones(10_000) for _ in range(1000)]  # 80 MB of the heap, with something that stays at its end
    stays = np.ones(10_000)
    del many
    common.give_back()
    assert held() < before + 20 and stays.all()


def test_lm_score_attention_in_blocks():
    """Blocks leave out what no scored place reads, and give the output and the slopes of plain attention."""
    import numpy as np

    rng, own = np.random.default_rng(2), lm_score.Attention()
    own.w["o"] = rng.standard_normal(own.w["o"].shape).astype("f4") / 4
    x = rng.standard_normal((3, lm_score.WINDOW, lm_score.WIDTH)).astype("f4")
    t = np.arange(lm_score.WINDOW)
    scored = np.stack([t >= 0, t >= lm_score.OVERLAP, (t >= lm_score.OVERLAP) & (t < 33)])
    target, chance = rng.integers(0, lm_score.CLASSES, scored.sum()), rng.random((scored.sum(), lm_score.CLASSES)).astype("f4") + 0.1

    def plain(w):
        q, k, v = (x.astype(float) @ w[c] for c in "qkv")
        s = q @ k.transpose(0, 2, 1) / lm_score.WIDTH**0.5 + np.where(t[:, None] >= t, -lm_score.RECENCY * (t[:, None] - t), -1e9)
        s = np.exp(s - s.max(2, keepdims=True))
        out = (s / s.sum(2, keepdims=True) @ v)[scored]
        z = out @ w["o"] + w["b"] + np.log(chance)
        return out, (np.log(np.exp(z).sum(1)) - z[np.arange(len(z)), target]).sum()

    for scale in (1, 40):  # with large scores too, whose bare exponentials would overflow
        own.w["q"] *= scale
        w = {c: a.astype(float) for c, a in own.w.items()}
        out, loss = plain(w)
        assert np.allclose(own.read(x, scored)[:, :-1], out, atol=2e-3)
        g, got = own.slope(x, chance, target, scored)
        assert got == pytest.approx(loss, rel=1e-3)
        for c in "obqkv" if scale == 1 else "ob":
            i = tuple(rng.integers(0, n) for n in w[c].shape)
            some = [plain({**w, c: w[c] + d * (np.indices(w[c].shape).T == i).all(-1).T})[1] for d in (1e-4, -1e-4)]
            assert g[c][i] == pytest.approx((some[0] - some[1]) / 2e-4, rel=2e-2, abs=2e-2)
    q, k, _ = own.inputs(x)
    assert sum(s.size for _, _, _, s in own.blocks(q, k, scored)) < 0.7 * 3 * lm_score.WINDOW**2
