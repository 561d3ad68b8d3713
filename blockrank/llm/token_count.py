"""Token counts by a tokenizer compiled to a deterministic transducer.

A byte-pair vocabulary with ranked pieces is read as an automaton over
characters. Whether a piece may follow another is a fact of the pair alone,
and the pieces of a text are the one chain in which every neighbour may; so
the last piece of each prefix, for the few prefixes where a piece still
running could have begun, is all that the future depends on. Such a tuple is a
state. A transition is annotated with the tokens it emits: what the count of
the longer prefix is above that of the shorter (it may be negative when pieces
fuse). States and transitions are made when first met and thrown away when
there are too many, as lazy automata are.

The automaton falls back to its start wherever no piece reaches across:
before a blank that follows a word, and around a character outside all
pieces. A chunk of text therefore acts on the counter as (what stands before
its first such place, tokens of what is complete inside, what stands after
its last), and two such chunk maps compose associatively: a long text is cut
into chunks whose maps are combined in a parallel prefix scan, pair by pair.

Defined results: null and empty texts have 0 bytes and 0 tokens. Strings that
look like control pieces are plain text, as the library has it.
"""

from __future__ import annotations

import re
from functools import lru_cache

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import append_columns, kept, table

MODEL = "piece_bpe_32k.model"
LIMIT = 4096
CHUNK = 1 << 16
MAX_TRANSITIONS = 800_000
MAX_WORDS = 500_000
BLANK = "▁"


class Vocabulary:
    """Ranked pieces of a byte-pair model with byte fallback."""

    def __init__(self, path: str):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        self.rank: dict = {}
        self._halves: dict = {}
        for i in range(model.vocab_size()):
            if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i) or model.is_unused(i)):
                self.rank[model.id_to_piece(i)] = (-model.get_score(i), i)
        self.prefixes = {p[:k] for p in self.rank for k in range(1, len(p))}
        self.longest = max(map(len, self.rank), default=1)
        crossing = [p for p in self.rank if BLANK in p.lstrip(BLANK)]
        if crossing:
            raise ValueError(f"pieces reach across blanks: {crossing[:3]}")

    def halves(self, piece: str) -> tuple[str, str] | None:
        """The two pieces whose merge makes ``piece``; None for one character."""
        if piece not in self._halves:
            got: list = []
            self.merge(piece, got)
            self._halves[piece] = got[-1] if got else None
        return self._halves[piece]

    def adjacent(self, a: str, b: str) -> bool:
        """Whether ``b`` may follow ``a``: no merge across the border comes
        before the merges that make the two. The two sides are taken apart from
        the latest merge backwards; at each step the pair at the border must not
        fuse earlier than the merge just undone. (Of equal merges the left one
        comes first.)"""
        bound: tuple = ((float("inf"), 0), 0)  # the rank of the merge just undone; 1: an equal one across the border comes before it
        while True:
            across = self.rank.get(a + b)
            if across is not None and (across < bound[0] if not bound[1] else across <= bound[0]):
                return False
            half_a, half_b = self.halves(a), self.halves(b)
            if half_a is None and half_b is None:
                return True
            if half_b is None or (half_a is not None and self.rank[a] > self.rank[b]):
                bound, a = ((self.rank[a], 0), half_a[1])
            else:
                bound, b = ((self.rank[b], 1), half_b[0])

    def merge(self, text: str, made: list | None = None) -> list[str]:
        """The pieces of a short text by repeated best merge; the definition.
        ``made`` gets the pair of each merge."""
        parts = list(text)
        while len(parts) > 1:
            best = None
            for i in range(len(parts) - 1):
                r = self.rank.get(parts[i] + parts[i + 1])
                if r is not None and (best is None or r < best[0]):
                    best = (r, i)
            if best is None:
                break
            i = best[1]
            if made is not None:
                made.append((parts[i], parts[i + 1]))
            parts[i : i + 2] = [parts[i] + parts[i + 1]]
        return parts


class CountTransducer:
    """Deterministic transducer from characters to emitted-token counts."""

    def __init__(self, vocabulary: Vocabulary, max_transitions: int = MAX_TRANSITIONS):
        self.v, self.max_transitions = vocabulary, max_transitions
        self.follows = lru_cache(maxsize=300_000)(self._follows)
        self._reset()

    def _reset(self) -> None:
        #: A state: (characters a running piece may hold, {length: (last piece before it, count relative to now)}).
        self.states: list = [("", ((0, "", 0),))]
        self.number = {self.states[0]: 0}
        self.arcs: list[dict] = [{}]
        self.n_arcs = 0

    def _follows(self, a: str, b: str) -> bool:
        return self.v.adjacent(a, b) if a else self.v.merge(b) == [b]

    def _make(self, state: int, c: str) -> tuple[int, int]:
        """The transition from ``state`` on ``c``: where to, tokens emitted."""
        running, cuts = self.states[state]
        text = running + c
        if c not in self.v.rank and c not in self.v.prefixes:
            emitted, last = len(c.encode()), ""  # bytes; nothing fuses with them
            cuts = ()
        else:
            for length, before, offset in reversed(cuts):  # the longest piece first
                piece = text[len(running) - length :]
                if piece in self.v.rank and self.follows(before, piece):
                    emitted, last = offset + 1, piece
                    break
            else:  # a character that only begins pieces
                emitted, last, cuts = len(c.encode()), "", ()
        kept = [(0, last, 0)]
        for length, before, offset in cuts:
            if text[len(running) - length :] in self.v.prefixes:
                kept.append((length + 1, before, offset - emitted))
        key = (text[len(text) - kept[-1][0] :] if kept[-1][0] else "", tuple(kept))
        at = self.number.get(key)
        if at is None:
            at = self.number[key] = len(self.states)
            self.states.append(key)
            self.arcs.append({})
        arc = self.arcs[state][c] = (at, emitted)
        self.n_arcs += 1
        return arc

    def count(self, segment: str) -> int:
        """Tokens of a segment that begins at a place where the automaton is at its start."""
        if self.n_arcs > self.max_transitions:
            self._reset()
        state = total = 0
        arcs = self.arcs
        for c in segment:
            arc = arcs[state].get(c) or self._make(state, c)
            state = arc[0]
            total += arc[1]
        return total


_PARTS = re.compile(r"\n| *[^ \n]+| +")


class TokenCounter:
    """Counts tokens of texts; words met before are one macro transition each."""

    def __init__(self, vocabulary: Vocabulary):
        self.transducer = CountTransducer(vocabulary)
        self.newline = self.transducer.count("\n")
        self.alone = "\n" not in {c for p in vocabulary.rank for c in p}
        counter = self

        class Known(dict):
            def __init__(self, lead: str):
                self.lead = lead

            def __missing__(self, word: str) -> int:
                if len(self) > MAX_WORDS:
                    self.clear()
                n = counter.transducer.count(self.lead + word)
                if len(word) <= 64:
                    self[word] = n
                return n

        self.bare, self.led = Known(""), Known(BLANK)

    def span(self, text: str, start: bool) -> int:
        """Tokens of a span between two places where the automaton restarts.
        ``start``: the span opens the text and gets the leading blank."""
        if not self.alone:
            return self.transducer.count((BLANK if start else "") + text.replace(" ", BLANK))
        total = 0
        for i, line in enumerate(text.split("\n")):
            total += self.newline if i else 0
            lead = start and i == 0
            if "  " in line or line[:1] == " " or line[-1:] == " ":
                for part in _PARTS.findall((" " if lead else "") + line):
                    total += self.bare[part.replace(" ", BLANK)]
                continue
            words = line.split(" ")
            if words == [""]:
                total += self.led[""] if lead else 0
                continue
            total += (self.led if lead else self.bare)[words[0]]
            total += sum(map(self.led.__getitem__, words[1:]))
        return total

    def chunk_map(self, chunk: str) -> tuple:
        """(head, tokens, tail) of a chunk, or (chunk,) if it never restarts inside."""
        first = re.search(r"(?<=[^ ]) |\n", chunk)
        if not first or not self.alone:
            return (chunk,)
        a = first.start()
        b = max(chunk.rfind("\n") + 1, max((m.start() for m in re.finditer(r"(?<=[^ ]) ", chunk)), default=0), a)
        return (chunk[:a], self.span(chunk[a:b], False), chunk[b:])

    def compose(self, x: tuple, y: tuple) -> tuple:
        if len(x) == 1 and len(y) == 1:
            return (x[0] + y[0],)
        if len(x) == 1:
            return (x[0] + y[0], y[1], y[2])
        if len(y) == 1:
            return (x[0], x[1], x[2] + y[0])
        return (x[0], x[1] + self.span(x[2] + y[0], False) + y[1], y[2])

    def count(self, text: str) -> int:
        if not text:
            return 0
        text = text.replace(BLANK, " ")
        if len(text) <= CHUNK:
            return self.span(text, True)
        maps = [self.chunk_map(text[i : i + CHUNK]) for i in range(0, len(text), CHUNK)]
        while len(maps) > 1:  # the scan's up-sweep; only the last prefix is asked for
            maps = [self.compose(*maps[i : i + 2]) if i + 1 < len(maps) else maps[i] for i in range(0, len(maps), 2)]
        last = maps[0]
        if len(last) == 1:
            return self.span(last[0], True)
        return self.span(last[0], True) + last[1] + self.span(last[2], False)


def counter(model: str) -> TokenCounter:
    """The compiled tokenizer of this worker."""
    counters = kept("token_count")
    if model not in counters:
        from blockrank import _tokenizer_assets

        counters[model] = TokenCounter(Vocabulary(_tokenizer_assets.path(model)))
    return counters[model]


def count_tokens(docs: DataFrame, model: str = MODEL, text: str = "text") -> DataFrame:
    """``docs`` with ``n_tokens``, a column of that name is replaced."""
    at = docs.columns.index(text)

    def make():
        import pyarrow as pa

        own = counter(model)

        def add(batch):
            out = []
            for i in range(0, batch.num_rows, 1000):
                out += [own.count(x or "") for x in batch.column(at).slice(i, 1000).to_pylist()]
            return [pa.array(out, pa.int64())]

        return add

    return append_columns(docs, make, [T.StructField("n_tokens", T.LongType())])


def op8_token_count(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", F.octet_length(F.coalesce("text", F.lit(""))).cast("long").alias("n_bytes"), "text")
    return count_tokens(docs).select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > LIMIT).alias("over_limit"))


QUERIES = {"op8_token_count": op8_token_count}
