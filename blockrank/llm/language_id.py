"""Language identification by cross-parsing entropy.

For each language a suffix automaton of labelled text is built. A text is cut,
greedily from the left, into the longest phrases that occur in that language's
training text; the language that needs the fewest phrases (normalised by the
length of text and training text) wins.

All texts of a batch are parsed in lock-step: the automaton is a dense table,
one numpy gather advances every text by one symbol. A long text is cut into
stretches of ``STRETCH`` symbols that are parsed side by side, which costs at
most one phrase a stretch, the same for every language.

Defined results: null text, empty text and text without a letter give ``und``
and score 0. Ties go to the language that sorts first. Rows are never dropped
or merged; a column of the input named ``lang_pred`` or ``score`` is replaced.
With nothing to learn from, every text is ``und``.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import append_columns, crc_mod, kept, runs_of, table

#: The bound of the labelled sample: rows of a language, code points of a row, and code points of all languages.
ROWS_PER_LANGUAGE = 200
ROW_CHARS = 4_000
LANGUAGE_CHARS = 40_000
ALL_CHARS = 1_000_000
STRETCH = 256
#: Code points parsed side by side, about; some thirty bytes each while they are.
PARSED = 500_000
UND = "und"


def char_tables() -> tuple[np.ndarray, np.ndarray]:
    """For every code point: its lower-case form, and whether it is a letter."""
    tables = kept("language_id")
    if "chars" not in tables:
        lower = np.arange(0x110000, dtype=np.uint32)
        letter = np.zeros(0x110000, bool)
        for i in range(0x110000):
            c = chr(i)
            if c.isalpha():
                letter[i] = True
                low = c.lower()
                if len(low) == 1:
                    lower[i] = ord(low)
        tables["chars"] = lower, letter
    return tables["chars"]


def normalise(points: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Lower-cased letters, every other run as one 0; and the places kept."""
    lower, letter = char_tables()
    ok = letter[points]
    out = np.where(ok, lower[points], 0)
    keep = np.ones(len(out), bool)
    keep[1:] = ok[1:] | ok[:-1]
    return out[keep], keep


class SuffixAutomaton:
    """Minimal automaton of all substrings of a sequence, built online."""

    def __init__(self, symbols):
        self.next: list[dict] = [{}]
        self.link, self.length = [-1], [0]
        last = 0
        for s in symbols:
            cur = self._state(self.length[last] + 1, {}, -1)
            p = last
            while p != -1 and s not in self.next[p]:
                self.next[p][s] = cur
                p = self.link[p]
            if p == -1:
                self.link[cur] = 0
            else:
                q = self.next[p][s]
                if self.length[p] + 1 == self.length[q]:
                    self.link[cur] = q
                else:
                    twin = self._state(self.length[p] + 1, dict(self.next[q]), self.link[q])
                    while p != -1 and self.next[p].get(s) == q:
                        self.next[p][s] = twin
                        p = self.link[p]
                    self.link[q] = self.link[cur] = twin
            last = cur

    def _state(self, length: int, out: dict, link: int) -> int:
        self.next.append(out)
        self.length.append(length)
        self.link.append(link)
        return len(self.next) - 1

    def dense(self, alphabet: int) -> np.ndarray:
        """Flat table: entry (state, symbol) is twice the row offset of the
        state to go to, plus one where a phrase ends before the symbol."""
        at = np.full((len(self.next), alphabet), -1, np.int32)
        for i, out in enumerate(self.next):
            for s, j in out.items():
                at[i, s] = j
        fresh = np.maximum(at[0], 0)
        missed = at < 0
        np.copyto(at, fresh[None, :], where=missed)
        at *= 2 * alphabet
        at += missed
        return at.ravel()


def training_sample(docs: DataFrame) -> DataFrame:
    """(lang, text): the bounded labelled sample, picked by a hash of the id."""
    held = crc_mod(F.col("doc_id"), 3) == 1
    rows = docs.where(~held & F.col("lang").isNotNull() & F.col("text").isNotNull()).select(
        "lang", F.substring("text", 1, ROW_CHARS).alias("text"), (F.length("text") > ROW_CHARS).alias("cut"),
        F.xxhash64("doc_id").alias("h"), F.crc32(F.col("text").cast("binary")).alias("t"),
    )
    order = Window.partitionBy("lang").orderBy("cut", "h", "t")
    picked = rows.where(F.length("text") >= 20).withColumn("n", F.row_number().over(order)).where(F.col("n") <= ROWS_PER_LANGUAGE)
    return picked.select("lang", "n", "text")


class CrossParser:
    """What is learned: training symbols of each language; tables are built where they are used."""

    def __init__(self, sample: list[tuple[str, str]]):
        texts: dict[str, list[str]] = {}
        for lang, text in sample:
            texts.setdefault(lang, []).append(text)
        self.langs = sorted(texts)
        room = max(500, min(LANGUAGE_CHARS, ALL_CHARS // max(1, len(self.langs))))
        self.points = {}
        for lang in self.langs:
            raw = np.frombuffer("\n".join(texts[lang]).encode("utf-32-le", "surrogatepass"), np.uint32)
            self.points[lang] = normalise(raw)[0][:room]
        seen = np.unique(np.concatenate([*self.points.values(), np.zeros(1, np.uint32)])) if self.langs else np.zeros(1, np.uint32)
        self.seen = seen
        self.key = hash((tuple(self.langs), *(p.tobytes() for p in self.points.values())))

    def tables(self):
        tables = kept("language_id")
        if ("model", self.key) not in tables:
            classes = np.full(0x110000, len(self.seen), np.int32)  # one class more, for letters never seen
            classes[self.seen] = np.arange(len(self.seen))
            size = len(self.seen) + 1
            dense = [SuffixAutomaton(classes[self.points[lang]].tolist()).dense(size) for lang in self.langs]
            tables["model", self.key] = classes, dense
        return tables["model", self.key]

    def phrases(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Phrases (texts x languages), symbols of each text, letters of each text."""
        classes, dense = self.tables()
        lower, letter = char_tables()
        points = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)
        n = np.fromiter(map(len, texts), np.int64, len(texts))
        doc = np.repeat(np.arange(len(texts)), n)
        symbols, keep = normalise(points)
        letters = np.bincount(doc[letter[points]], minlength=len(texts))
        size = np.bincount(doc[keep], minlength=len(texts))
        symbols = classes[symbols]
        pieces = -(-size // STRETCH)
        owner = np.repeat(np.arange(len(texts)), pieces)
        first = np.cumsum(size) - size
        number = np.arange(len(owner)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        begin = first[owner] + number * STRETCH
        length = np.minimum(STRETCH, first[owner] + size[owner] - begin)
        order = np.argsort(-length, kind="stable")
        begin, length, owner = begin[order], length[order], owner[order]
        active = np.searchsorted(-length, -np.arange(STRETCH), side="left")
        found = np.zeros((len(texts), len(self.langs)), np.int64)
        for k, flat in enumerate(dense):
            at = np.zeros(len(begin), np.int32)
            count = np.ones(len(begin), np.int32)
            for step in range(STRETCH):
                m = active[step]
                if not m:
                    break
                got = flat[at[:m] + symbols[begin[:m] + step]]
                count[:m] += got & 1
                at[:m] = got >> 1
            found[:, k] = np.bincount(owner, weights=count, minlength=len(texts))
        return found, size, letters

    def predict(self, texts: list[str]) -> tuple[list[str], np.ndarray]:
        if not self.langs:
            return [UND] * len(texts), np.zeros(len(texts))
        found, size, letters = self.phrases(texts)
        trained = np.array([max(2, len(self.points[x])) for x in self.langs])
        bits = found * np.log2(trained)[None, :]  # a phrase is a pointer into the training text
        best = bits.argmin(axis=1)
        gap = (bits - bits.min(axis=1, keepdims=True)) / math.log2(math.e) / 8
        score = 1 / np.exp(-np.minimum(gap, 700)).sum(axis=1)
        none = letters == 0
        names = [UND if x else self.langs[b] for x, b in zip(none, best, strict=True)]
        return names, np.where(none, 0.0, score)


def learn(docs: DataFrame) -> CrossParser:
    return CrossParser([(r["lang"], r["text"]) for r in training_sample(docs).orderBy("lang", "n").collect()])


def identify(docs: DataFrame, model: CrossParser, text: str = "text") -> DataFrame:
    """``docs`` with ``lang_pred`` and ``score``; only ``text`` is read for them."""
    at = docs.columns.index(text)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def make():
        import pyarrow as pa

        parser = shared.value

        def add(batch):
            names, scores = [], []
            for row in range(0, batch.num_rows, 1000):
                texts = [x or "" for x in batch.column(at).slice(row, 1000).cast(pa.string()).to_pylist()]
                for a, b in runs_of(list(map(len, texts)), PARSED):
                    got, score = parser.predict(texts[a:b])
                    names += got
                    scores.append(score)
            return [pa.array(names, pa.string()), pa.array(np.concatenate(scores), pa.float64())]

        return add

    return append_columns(docs, make, [T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])


def op4_language_id(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    model = learn(docs)
    rows = docs.select("doc_id", "text", (crc_mod(F.col("doc_id"), 3) == 1).alias("held_out"))
    return identify(rows, model).select("doc_id", "held_out", "lang_pred", "score")


QUERIES = {"op4_language_id": op4_language_id}
