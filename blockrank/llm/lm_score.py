"""Language-model scoring by a small causal self-attention model on subword ids.

The model. A word (ASCII lower case) is its subword pieces by a public
vocabulary. One causal attention layer over the vectors of all pieces of a
text, those inside words too, reads a window and corrects the logits of the
class of the next piece, whose starting point is the log probability of a
class after the piece before; a class's pieces follow by their counts. So the
spelling of a word is the product of its pieces, each scored by attention.
A copy head looks at all words of the text so far, each with the same weight,
and gives a word the share it has among them; it counts for little at first
and for ``COPY`` of the probability in a long text.
A word also has its share of the training words that open with its first
piece, less the share of those seen once, which goes to spelling: so the score
is one of the text's words, and a word never seen still has the probability of
its pieces. All counts (words, pieces, class after piece) cover every training
document.

Training. One pass counts words, pieces and pairs of pieces; the classes come
from the pair counts of the whole training text. Then ``EPOCHS`` rounds go over
all training documents, each read at full length. They
are dealt into groups of about ``GROUP``, each task takes optimiser steps of
falling size through its group from the weights of the round before, and the
weights of all groups are averaged by the pieces they have seen. Neither groups nor their
order depend on how the files are split. The driver gets the pair counts by
class only: at most 32,000 pieces times 128 numbers, whatever the input.

Scoring. A text is cut into windows of ``WINDOW`` pieces that overlap by
``OVERLAP``; windows of many texts are batched and masked, and each piece is
scored once, in the first window that holds it.

The word unigram beside it: words of high count are looked up in each task;
the others are joined by their hash, so no task holds the whole vocabulary.

Defined results: null and empty texts have the end token alone. Rows that
repeat a doc_id are scored each by itself. With nothing to train on, all
counts are zero and the model is uniform. A word of which the vocabulary keeps nothing
is one unknown piece.
"""

from __future__ import annotations

import copy

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Growing, WordIndex, crc_mod, ragged, runs_of, settle, ship, split_words, table, text_bytes

MODEL = "piece_bpe_32k.model"
CLASSES, OWN_CLASS, WIDTH = 128, 80, 16
WINDOW, OVERLAP = 80, 20  # about 32 and 8 words of prose
RECENCY = 0.012
EPOCHS, BATCH, RATE = 1, 64, 0.01
#: Optimiser steps of a group after which their size has halved.
SLOWER = 200
#: Windows worked on at a time: few, so that their scores stay in a core's cache.
SCORED = 32
#: Places of a window that are worked out together, with the keys up to their end.
BLOCKS = ((0, OVERLAP), (OVERLAP, 50), (50, WINDOW))
#: Share of the copy head in a long text, and the words after which it has half of that.
COPY, COPY_AFTER = 0.2, 30
#: One training document in so many moves the attention weights: every one does. Only tests set another share.
SHARE = 1
#: Documents of a training group, and pairs of pieces a counting task holds.
GROUP, PAIRS = 6_000, 2_000_000
#: Words looked up in each task, most frequent first; all others are joined.
FREQUENT = 200_000
UNKNOWN, BEGIN, END = 0, 1, 2
PIECE_SMOOTH, CLASS_SMOOTH = 0.05, 8.0


class Words:
    """Words of a task: hash and piece ids, worked out once for each."""

    def __init__(self, model: str, limit: int = 400_000):
        from blockrank import _tokenizer_assets
        import sentencepiece
        import xxhash

        sp = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path(model))
        self.size = sp.vocab_size()
        self.hash, self.flat, self.start, self.count = Growing(np.uint64), Growing(np.int32), Growing(np.int64), Growing(np.int64)

        def learn(words, first):
            if first:
                for x in (self.hash, self.flat, self.start, self.count):
                    x.clear()
            for i in range(0, len(words), 5000):
                part = words[i : i + 5000]
                got = [ids or [UNKNOWN] for ids in sp.encode([w.decode("utf-8", "replace") for w in part], num_threads=1)]
                n = np.fromiter(map(len, got), np.int64, len(got))
                self.start.extend(self.flat.n + np.cumsum(n) - n)
                self.count.extend(n)
                self.flat.extend(np.fromiter((x for ids in got for x in ids), np.int32, int(n.sum())))
                self.hash.extend(np.fromiter(map(xxhash.xxh3_64_intdigest, part), np.uint64, len(part)))

        self.index = WordIndex(learn, limit)

    def read(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Word numbers of all texts, and the words of each text."""
        words, at, n = split_words(texts)
        return self.index(words)[at], n

    def pieces(self, at: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Piece ids of all texts, each with begin and end, and their number in each text."""
        counts = self.count.view()[at] if len(at) else np.empty(0, np.int64)
        ids = self.flat.view()[ragged(self.start.view()[at], counts)] if len(at) else np.empty(0, np.int32)
        upto = np.concatenate([[0], np.cumsum(counts)])
        ends = np.cumsum(n)
        sizes = upto[ends] - upto[ends - n]
        tail = np.cumsum(sizes)
        both = np.insert(ids, np.stack([tail - sizes, tail], 1).ravel(), np.tile(np.array([BEGIN, END], ids.dtype), len(n)))
        return both, sizes + 2

    def first(self, at: np.ndarray) -> np.ndarray:
        """First piece of every word."""
        return self.flat.view()[self.start.view()[at]] if len(at) else np.empty(0, np.int32)

    def starts(self, at: np.ndarray, n: np.ndarray) -> np.ndarray:
        """Places, among the pieces after the begin ids, where the words and the end ids of all texts start."""
        counts = np.insert(self.count.view()[at] if len(at) else np.empty(0, np.int64), np.cumsum(n), 1)
        return np.cumsum(counts) - counts


def _steps(ids: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For every piece of every text but its begin id: the piece before it, and itself; and their number in each text."""
    last = np.cumsum(sizes) - 1
    return np.delete(ids, last), np.delete(ids, last + 1 - sizes), sizes - 1


def _windows(sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """For every window: first input (in all ids), inputs, its text, and the inputs already scored before it."""
    inputs = sizes
    step = WINDOW - OVERLAP
    count = np.maximum(1, -(-(inputs - OVERLAP) // step))
    owner = np.repeat(np.arange(len(sizes)), count)
    number = np.arange(len(owner)) - np.repeat(np.cumsum(count) - count, count)
    first = np.cumsum(sizes) - sizes
    begin = number * step
    return first[owner] + begin, np.minimum(WINDOW, inputs[owner] - begin), owner, np.where(number > 0, OVERLAP, 0)


class Attention:
    """Weights of the layer; forward and backward passes in numpy.

    The places of a window are worked out in blocks, each with the keys up to
    its own end and only where some place of it is scored. A weight is kept as
    the bare exponential of its score: what recency adds belongs to the key
    alone, so it goes into the values, and what is normalised is the output.
    """

    def __init__(self, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.w = {k: (rng.standard_normal((WIDTH, WIDTH)) / 4).astype(np.float32) for k in "qkv"}
        self.w["o"] = np.zeros((WIDTH, CLASSES), np.float32)
        self.w["b"] = np.zeros(CLASSES, np.float32)

    def inputs(self, x: np.ndarray):
        """Queries, keys and values of windows ``x`` (windows, WINDOW, WIDTH); the values with a 1 behind, times what recency gives."""
        near = np.exp(RECENCY * np.arange(WINDOW, dtype=np.float32))
        v = np.empty((*x.shape[:2], WIDTH + 1), np.float32)
        np.multiply(x @ self.w["v"], near[:, None], out=v[..., :WIDTH])
        v[..., WIDTH] = near
        return x @ (self.w["q"] * np.float32(WIDTH**-0.5)), x @ self.w["k"], v

    def blocks(self, q: np.ndarray, k: np.ndarray, scored: np.ndarray):
        """The windows that need a block, its places, and its weights before they are normalised."""
        for a, b in BLOCKS:
            pick = np.flatnonzero(scored[:, a:b].any(1))
            if not len(pick):
                continue
            pick = slice(None) if len(pick) == len(q) else pick
            s = q[pick, a:b] @ k[pick, :b].transpose(0, 2, 1)
            past = np.tri(b - a, dtype=np.float32)
            if s.max() > 60 or s.min() < -60:  # the exponentials might overflow, or all be nothing
                s[..., a:] += np.where(past > 0, np.float32(0), np.float32(-1e9))
                s -= s.max(axis=2, keepdims=True)
            np.exp(s, out=s)
            s[..., a:] *= past
            yield pick, a, b, s

    def read(self, x: np.ndarray, scored: np.ndarray) -> np.ndarray:
        """Attention output at the ``scored`` places."""
        q, k, v = self.inputs(x)
        out = np.zeros(v.shape, np.float32)
        for pick, a, b, s in self.blocks(q, k, scored):
            out[pick, a:b] = s @ v[pick, :b]
        out = out.reshape(-1, WIDTH + 1).take(np.flatnonzero(scored), 0)
        out /= out[:, WIDTH:]  # the 1 behind stays, for the bias of the classes
        return out

    def classes(self, seen: np.ndarray) -> np.ndarray:
        """What is added to the log chances of the classes, up to a number for each place."""
        w = np.vstack([self.w["o"], self.w["b"]])
        out = seen @ w
        if out.max(initial=0) > 60 or out.min(initial=0) < -60:
            out -= out.max(axis=1, keepdims=True)
        return out

    def slope(self, x: np.ndarray, chance: np.ndarray, target: np.ndarray, scored: np.ndarray) -> tuple[dict, float]:
        """Gradients of the cross entropy, summed over the ``scored`` places of
        windows ``x``, and that sum; ``chance`` (of a class before attention) and ``target`` hold those places alone."""
        q, k, v = self.inputs(x)
        kept, mixed = [], np.zeros(v.shape, np.float32)
        for pick, a, b, s in self.blocks(q, k, scored):
            mixed[pick, a:b] = s @ v[pick, :b]
            kept.append((pick, a, b, s))
        places = np.flatnonzero(scored)
        seen = mixed.reshape(-1, WIDTH + 1).take(places, 0)
        weight = seen[:, WIDTH:].copy()
        seen /= weight
        p = self.classes(seen)
        np.exp(p, out=p)
        p *= chance
        whole = (p @ np.ones(CLASSES, np.float32))[:, None]
        at = np.arange(len(target))
        loss = float(np.log(whole[:, 0] / np.maximum(p[at, target], np.float32(1e-30))).sum())
        p[at, target] -= whole[:, 0]
        g = {"o": (p.T @ (seen[:, :WIDTH] / whole)).T, "b": (1 / whole[:, 0]) @ p}
        dm = p @ self.w["o"].T
        dm /= whole
        back = np.empty((len(dm), WIDTH + 1), np.float32)
        back[:, WIDTH] = -(dm * seen[:, :WIDTH]).sum(1)
        back[:, :WIDTH] = dm
        back /= weight
        mixed[:] = 0
        mixed.reshape(-1, WIDTH + 1)[places] = back
        dq, dk, dv = np.zeros_like(q), np.zeros_like(k), np.zeros_like(k)
        for pick, a, b, s in kept:
            part = mixed[pick, a:b]
            dv[pick, :b] += s.transpose(0, 2, 1) @ part[..., :WIDTH]
            s *= part @ v[pick, :b].transpose(0, 2, 1)
            dq[pick, a:b] = s @ k[pick, :b]
            dk[pick, :b] += s.transpose(0, 2, 1) @ q[pick, a:b]
        dq *= np.float32(WIDTH**-0.5)
        dv *= v[..., WIDTH:]
        flat = x.reshape(-1, WIDTH).T
        for c, grad in (("q", dq), ("k", dk), ("v", dv)):
            g[c] = flat @ grad.reshape(-1, WIDTH)
        return g, loss

    def step(self, g: dict, state: dict, rate: float) -> None:
        """One optimiser step along gradients ``g``."""
        state["t"] += 1
        norm = np.sqrt(sum(float((x * x).sum()) for x in g.values()))
        for c, grad in g.items():
            grad = grad * np.float32(min(1.0, 1.0 / (norm + 1e-9)))
            m, s = state.setdefault(c, [np.zeros_like(grad), np.zeros_like(grad)])
            m += 0.1 * (grad - m)
            s += 0.01 * (grad * grad - s)
            self.w[c] -= (rate * (m / (1 - 0.9 ** state["t"])) / (np.sqrt(s / (1 - 0.99 ** state["t"])) + 1e-8)).astype(np.float32)


class Model:
    """Classes, count tables and attention weights; what scoring needs."""

    def __init__(self, uni: np.ndarray, top: np.ndarray, near: np.ndarray):
        """Classes, from the counts of all pieces and, for each piece, how often
        each of the ``top`` pieces (or another) comes before and after it."""
        self.size = len(uni)
        rest = CLASSES - OWN_CLASS
        self.cls = (OWN_CLASS + np.arange(self.size) % rest).astype(np.int64)  # pieces the text does not have: nothing tells them apart
        self.cls[top] = np.arange(len(top))
        seen = np.setdiff1d(np.flatnonzero(near.sum(1)), top)
        if len(seen) <= rest:
            self.cls[seen] = OWN_CLASS + np.arange(len(seen))
            return
        f = np.sqrt(near[seen] / near[seen].sum(1, keepdims=True))
        centre = f[np.random.default_rng(3).choice(len(seen), rest, replace=False)]
        for _ in range(12):
            own = (f @ centre.T * 2 - (centre**2).sum(1)).argmax(1)
            for c in range(rest):
                if (own == c).any():
                    centre[c] = f[own == c].mean(0)
        self.cls[seen] = OWN_CLASS + own

    def take(self, uni: np.ndarray, pair: np.ndarray) -> None:
        """Take in the counts of pieces, and of classes after pieces."""
        per_class = np.bincount(self.cls, weights=uni, minlength=CLASSES)
        members = np.bincount(self.cls, minlength=CLASSES)
        self.in_class = np.log((uni + PIECE_SMOOTH) / (per_class + PIECE_SMOOTH * members)[self.cls]).astype(np.float32)
        base = (per_class + 1) / (per_class.sum() + CLASSES)
        self.prior = np.log((pair + CLASS_SMOOTH * base) / (pair.sum(1, keepdims=True) + CLASS_SMOOTH)).astype(np.float32)
        gram = self.prior - np.log(base)
        weight = np.sqrt(np.minimum(pair.sum(1), 1e4))[:, None]
        _, vectors = np.linalg.eigh((gram * weight).T @ (gram * weight))
        x = gram @ vectors[:, ::-1][:, :WIDTH]
        spread = x.std() + 1e-6
        self.vector = (x / spread).astype(np.float32)
        self.attention = Attention()
        # it starts as what the mean vector of the window says of the next class, and learns from there
        w = self.attention.w
        w["v"], w["o"] = np.eye(WIDTH, dtype=np.float32), (0.5 * spread * vectors[:, ::-1][:, :WIDTH].T).astype(np.float32)
        w["q"], w["k"] = w["q"] * np.float32(0.1), w["k"] * np.float32(0.1)

    def learn(self, before: np.ndarray, after: np.ndarray, sizes: np.ndarray, state: dict, rate: float) -> None:
        """Optimiser steps through all windows of some texts, each piece once."""
        begin, length, _, skip = _windows(sizes)
        t = np.arange(WINDOW)
        order = np.random.default_rng(11).permutation(len(begin))
        before, target, open_ = before.astype(np.int64), self.cls[after], self.opening()
        for i in range(0, len(order), BATCH):
            total, n = {}, 0
            for j in range(i, min(i + BATCH, len(order)), SCORED):
                w = order[j : min(j + SCORED, i + BATCH)]
                at = np.minimum(begin[w][:, None] + t, len(before) - 1)
                scored = (t >= skip[w][:, None]) & (t < length[w][:, None])
                x, at = self.vector.take(before[at], 0), at[scored]
                g, _ = self.attention.slope(x, open_.take(before[at], 0), target[at], scored)
                n += len(at)
                total = {c: total[c] + grad if c in total else grad for c, grad in g.items()}
            self.attention.step({c: total[c] / np.float32(n) for c in "obqkv"}, state, rate)

    def opening(self) -> np.ndarray:
        """Chances of the classes after each piece, before attention."""
        if not hasattr(self, "_opening"):
            self._opening = np.exp(self.prior)
        return self._opening

    def chances(self, before: np.ndarray, after: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Log probability of the class of every piece ``after``, by attention over all pieces before it in its window."""
        begin, length, owner, skip = _windows(sizes)
        out = np.zeros(len(before))
        t = np.arange(WINDOW)
        order = np.argsort(length, kind="stable")
        before, open_, cls = before.astype(np.int64), self.opening(), self.cls[after]
        for i in range(0, len(order), SCORED):
            pick = order[i : i + SCORED]
            at = np.minimum(begin[pick][:, None] + t, len(before) - 1)
            scored = (t >= skip[pick][:, None]) & (t < length[pick][:, None])
            logits = self.attention.classes(self.attention.read(self.vector.take(before[at], 0), scored))
            at = at[scored]
            first, target = before[at], cls[at]
            got = logits[np.arange(len(at)), target] + self.prior[first, target]
            np.exp(logits, out=logits)
            out[at] = got - np.log(np.einsum("ij,ij->i", logits, open_.take(first, 0)))
        return out


def _copies(at: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For every word and end of every text: how often the word has come in its text before, and how many words have."""
    doc = np.repeat(np.arange(len(n)), n + 1)
    word = np.zeros(len(doc), np.int64)
    last = np.cumsum(n + 1) - 1
    inner = np.ones(len(doc), bool)
    inner[last] = False
    word[inner] = at + 1
    key = doc.astype(np.int64) << 32 | word
    by = np.argsort(key, kind="stable")
    begin = np.flatnonzero(np.diff(key[by], prepend=-1))
    again = np.empty(len(doc), np.int64)
    again[by] = np.arange(len(doc)) - np.repeat(begin, np.diff(begin, append=len(doc)))
    return again, np.arange(len(doc)) - np.repeat(last - n, n + 1)


def _slices(batches, at: int, words: Words, before_reset=lambda: None):
    for batch in batches:
        for i in range(0, batch.num_rows, 500):
            texts = text_bytes(batch.column(at).slice(i, 500))
            for a, b in runs_of(list(map(len, texts)), 500_000):
                if len(words.index.ids) > words.index.limit:
                    before_reset()
                    words.index.start_batch()
                yield batch, i + a, i + b, texts[a:b]


def _counts(docs: DataFrame, size: int) -> DataFrame:
    """(kind, key, n, first): words 0 (by hash, with their first piece), pieces 1, pairs of pieces 2 (first * size + second), documents 3, pieces that open a word 4, of training text."""

    def run(batches):
        import pyarrow as pa

        words = Words(MODEL)
        uni, opened = np.zeros(size, np.int64), np.zeros(size, np.int64)
        seen, n_docs, out = np.zeros(0, np.int64), 0, []
        held, n_held = [], 0

        def rows(kind, keys, n, first=None):
            first = np.zeros(len(keys), np.int32) if first is None else first
            return pa.RecordBatch.from_arrays([pa.array(np.full(len(keys), kind, np.int32)), pa.array(keys), pa.array(n), pa.array(first, pa.int32())], names=["kind", "key", "n", "first"])

        def flush():
            nonlocal seen
            k = len(seen)
            some = np.flatnonzero(seen)
            out.append(rows(0, words.hash.view()[:k][some].view(np.int64), seen[some], words.first(some)))
            seen = np.zeros(0, np.int64)

        def merge():
            nonlocal held, n_held
            key, inverse = np.unique(np.concatenate([k for k, _ in held]), return_inverse=True)
            held = [(key, np.bincount(inverse, weights=np.concatenate([n for _, n in held]), minlength=len(key)).astype(np.int64))]
            n_held = len(key)

        for _, _, _, texts in _slices(batches, 0, words, flush):
            at, n = words.read(texts)
            more = np.bincount(at, minlength=len(words.index.ids))
            more[: len(seen)] += seen
            seen = more
            n_docs += len(texts)
            ids, sizes = words.pieces(at, n)
            uni += np.bincount(ids, minlength=size)
            opened += np.bincount(words.first(at), minlength=size)
            before, after, _ = _steps(ids, sizes)
            held.append(np.unique(before.astype(np.int64) * size + after, return_counts=True))
            n_held += len(held[-1][0])
            if n_held > PAIRS:
                merge()
                if n_held > PAIRS // 2:
                    out.append(rows(2, *held[0]))
                    held, n_held = [], 0
            yield from out
            out.clear()
        flush()
        yield from out
        if held:
            merge()
            yield rows(2, *held[0])
        opened[END] += n_docs
        for kind, n in ((1, uni), (4, opened)):
            some = np.flatnonzero(n)
            yield rows(kind, some, n[some])
        yield rows(3, np.zeros(1, np.int64), np.array([n_docs], np.int64))

    return docs.select("text").mapInArrow(run, "kind int, key long, n long, first int")


def _round(dealt: DataFrame, shared, rate: float) -> tuple[dict, int]:
    """Weights after one round over all groups, averaged by pieces seen, and their number."""
    shapes = {c: w.shape for c, w in shared.value.attention.w.items()}

    def run(batches):
        import pyarrow as pa

        m, words, state, n_seen = copy.copy(shared.value), Words(MODEL), {"t": 0}, 0
        m.attention = copy.copy(m.attention)
        m.attention.w = {c: w.copy() for c, w in m.attention.w.items()}  # a worker's tasks share what was sent
        for _, _, _, texts in _slices(batches, 0, words):
            steps = _steps(*words.pieces(*words.read(texts)))
            n_seen += len(steps[0])
            m.learn(*steps, state, rate / (1 + state["t"] / SLOWER))
        flat = np.concatenate([w.ravel() for w in m.attention.w.values()]).astype(float) * n_seen
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(flat) + 1)), pa.array(np.append(flat, n_seen))], names=["i", "w"])

    merged = dealt.mapInArrow(run, "i long, w double").groupBy("i").agg(F.sum("w").alias("w")).toPandas().sort_values("i")["w"].to_numpy()
    flat, n = merged[:-1] / max(merged[-1], 1), int(merged[-1])
    out = {}
    for c, shape in shapes.items():
        k = int(np.prod(shape))
        out[c], flat = flat[:k].reshape(shape).astype(np.float32), flat[k:]
    return out, n


def fit(train: DataFrame, counts: DataFrame, size: int) -> Model:
    """The model of ``train(doc_id, text)``, whose ``counts`` are given."""
    spark = train.sparkSession
    found = {k: counts.where(f"kind = {k}").select("key", "n").toPandas() for k in (1, 3)}
    uni = np.zeros(size)
    uni[found[1]["key"].to_numpy(np.int64)] = found[1]["n"].to_numpy(float)
    n_docs = int(found[3]["n"].sum())
    pairs = counts.where("kind = 2").selectExpr(f"cast(key div {size} as int) as a", f"cast(key % {size} as int) as b", "n")

    def summed(piece, other, group):
        """Pair counts by ``piece`` and the group of the other one; of fixed size: pieces by groups."""
        of = spark.createDataFrame([(i, int(g)) for i, g in enumerate(group)], f"{other} int, g int")
        got = pairs.join(F.broadcast(of), other).groupBy(piece, "g").agg(F.sum("n").alias("n")).toPandas()
        out = np.zeros((size, int(group.max()) + 1), np.float32 if piece == "b" else float)
        out[got[piece].to_numpy(np.int64), got["g"].to_numpy(np.int64)] = got["n"].to_numpy()
        return out

    top = np.argsort(-uni, kind="stable")[:OWN_CLASS]
    slot = np.full(size, OWN_CLASS)
    slot[top] = np.arange(OWN_CLASS)
    model = Model(uni, top, np.concatenate([summed("b", "a", slot), summed("a", "b", slot)], 1))
    model.take(uni, summed("a", "b", model.cls))
    model.trained = []
    if n_docs:
        h = F.xxhash64("doc_id", "text")
        dealt = train.select("text", h.alias("h")).where(F.pmod("h", F.lit(SHARE)) == 0).repartition(1 + n_docs // SHARE // GROUP, "h").sortWithinPartitions("h", "text").select("text")
        for epoch in range(EPOCHS):
            shared = spark.sparkContext.broadcast(model)
            weights, n = _round(dealt, shared, RATE / 2**epoch)
            model.attention.w = weights
            model.trained.append(n)
            shared.unpersist()
    return model


def score(docs: DataFrame, held_out) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score and score
    for each row of ``docs(doc_id, text)``; rows where ``held_out`` is true are not learned from."""
    spark = docs.sparkSession
    ship(spark)
    docs = docs.select("doc_id", "text", F.coalesce(held_out, F.lit(False)).alias("held_out"))
    train = docs.where("not held_out")
    size = Words(MODEL).size
    counts = settle(_counts(train, size).groupBy("kind", "key", "first").agg(F.sum("n").alias("n")), "counts")
    words = counts.where("kind = 0").select(F.col("key").alias("h"), F.col("n").alias("c"))
    total = counts.where("kind in (0, 3)").agg(F.sum("n"), F.count_if((F.col("kind") == 0) | (F.col("n") > 0)), F.sum(F.when(F.col("kind") == 3, F.col("n")))).first()
    n_train, distinct, ends = (int(x or 0) for x in total)
    model = fit(train, counts, size)
    frequent = words.orderBy(F.desc("c"), "h").limit(FREQUENT).toPandas()
    by = np.argsort(frequent["h"].to_numpy(np.int64))
    known = frequent["h"].to_numpy(np.int64)[by], frequent["c"].to_numpy(np.int64)[by]
    shared = spark.sparkContext.broadcast((model, known))
    room = n_train + distinct + 1
    found = counts.where("kind = 4").select("key", "n").toPandas()  # a row for each piece of the vocabulary, at most
    opened, once = np.zeros(size), np.zeros(size)
    opened[found["key"].to_numpy(np.int64)] = found["n"].to_numpy(float)
    found = counts.where("kind = 0 and n = 1").groupBy("first").agg(F.count("*").alias("n")).toPandas()
    once[found["first"].to_numpy(np.int64)] = found["n"].to_numpy(float)
    novel = np.clip((once + 0.5) / (opened + 1), 1e-4, 0.9)  # share of a first piece's words that are new: those seen once
    novel[opened == 0] = 1.0
    novel[END] = 1e-4
    log_novel = np.log(novel)
    log_each = np.log1p(-np.minimum(novel, 1 - 1e-9)) - np.log(np.maximum(opened, 1))  # what one training occurrence weighs among them

    def run(batches):
        import pyarrow as pa

        m, (hashes, seen) = shared.value
        own = Words(MODEL)
        for batch, a, b, texts in _slices(batches, 1, own):
            at, n = own.read(texts)
            before, after, sizes = _steps(*own.pieces(at, n))
            chance = m.chances(before, after, sizes)
            starts = own.starts(at, n)
            spelled = np.add.reduceat(chance + m.in_class[after], starts)
            opens, sizes = after[starts], n + 1
            chance = chance[starts] + m.in_class[opens]
            h = own.hash.view()[at].view(np.int64) if len(at) else np.empty(0, np.int64)
            if len(hashes):
                place = np.minimum(np.searchsorted(hashes, h), len(hashes) - 1)
                hit = hashes[place] == h
                count = np.where(hit, seen[place], 0)
            else:
                hit, count = np.zeros(len(h), bool), np.zeros(len(h), np.int64)
            part = np.where(hit, np.log10((count + 1) / room), 0.0)
            last = np.zeros(len(opens), bool)
            last[np.cumsum(sizes) - 1] = True
            occurs = np.full(len(opens), ends, float)
            occurs[~last] = count
            again, so_far = _copies(at, n)
            share = COPY * so_far / (so_far + COPY_AFTER)
            log_weight = (chance + log_each[opens] + np.log1p(-share)) / np.log(10)
            with np.errstate(divide="ignore"):
                copied = np.log(share) + np.log(again) - np.log(np.maximum(so_far, 1))
                log_spelled = np.logaddexp(log_novel[opens] + spelled + np.log1p(-share), copied) / np.log(10)
                got = np.logaddexp((log_weight + np.log10(occurs)) * np.log(10), log_spelled * np.log(10)) / np.log(10)
            place_doc = np.repeat(np.arange(len(texts)), sizes)
            sure = np.ones(len(opens), bool)
            sure[~last] = hit
            got = np.bincount(place_doc, weights=np.where(sure, got, 0.0), minlength=len(texts))
            doc = np.repeat(np.arange(len(texts)), n)
            rare = h[~hit]
            left = np.bincount(doc[~hit], minlength=len(texts))
            offsets = np.concatenate([[0], np.cumsum(left)]).astype(np.int32)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).slice(a, b - a), batch.column(2).slice(a, b - a), pa.array(n + 1), pa.array(np.bincount(doc[hit], minlength=len(texts)).astype(np.int64)),
                 pa.array(np.bincount(doc, weights=part, minlength=len(texts)).astype(float)), pa.array(got), 
                 pa.ListArray.from_arrays(pa.array(offsets), pa.StructArray.from_arrays([pa.array(rare), pa.array(log_weight[~sure].astype(np.float32)), pa.array(log_spelled[~sure])], names=["h", "a", "s"]))],
                names=["doc_id", "held_out", "n_tokens", "known", "part", "sure", "rare"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    scored = docs.mapInArrow(run, f"doc_id {kind}, held_out boolean, n_tokens long, known long, part double, sure double, rare array<struct<h: long, a: float, s: double>>")
    scored = settle(scored.withColumn("row", F.monotonically_increasing_id()), "scored")
    rest = scored.select("row", F.explode(F.expr("filter(rare, x -> x is not null)")).alias("x")).select("row", "x.h", "x.a", "x.s").join(words, "h", "left")
    c = F.coalesce("c", F.lit(0))
    whole, spelt = F.col("a").cast("double") + F.log10(c), F.col("s")  # in log space: a long spelling is far below what 10**s can hold
    either = F.when(c > 0, F.greatest(whole, spelt) + F.log10(1 + F.pow(F.lit(10.0), -F.abs(whole - spelt)))).otherwise(spelt)
    rest = rest.groupBy("row").agg(F.sum(F.log10((c + 1) / F.lit(float(room)))).alias("more"), F.count("c").alias("also"), F.sum(either).alias("model"))
    out = scored.drop("rare").join(rest, "row", "left")
    end = float(np.log10((ends + 1) / room))
    return out.select(
        "doc_id", "held_out", "n_tokens", (F.col("known") + F.coalesce("also", F.lit(0)) + (1 if ends else 0)).alias("n_known"), F.lit(n_train).cast("long").alias("train_tokens"),
        (F.col("part") + F.coalesce("more", F.lit(0.0)) + end).alias("base_score"), (F.col("sure") + F.coalesce("model", F.lit(0.0))).alias("score"))


def op1_lm_score(spark, sf_dir: str) -> DataFrame:
    return score(table(spark, sf_dir, "documents"), crc_mod(F.col("doc_id"), 7) == 2)


QUERIES = {"op1_lm_score": op1_lm_score}
