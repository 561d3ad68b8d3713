"""Personal data in plain and disguised form, as spans of the source text.

Plain identifiers (e-mail, IPv4, card, phone) are found by fixed patterns.
Disguised ones are found in a normalised text: three transducers, one after
the other, rewrite look-alike characters, spelled digits, and at/dot
disguises. Each carries along, for every character of its output, the source
span it came from, so whatever is detected in the end maps back to exact
source positions. A span is added only if something in it was rewritten and it
does not lie inside a plain span of its kind; plain spans always stay, also
where they are a fragment of an added one.

A text with none of the triggers (look-alike characters, runs of digit words,
at/dot words in a disguising place) is left as found by the plain patterns.

Defined results: null and empty texts have no spans. Offsets are code points,
end exclusive. Identical spans are reported once.
"""

from __future__ import annotations

import hashlib
import re
import unicodedata

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import append_columns, table

KINDS = ("email", "ip", "card", "phone")

_LOCAL = re.compile(r"[A-Za-z0-9._%+-]+")
_MAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
# a match never begins inside a run of digits, as it would then begin further left: said here, so that long runs are read once
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_LOCAL_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")

# Letters of other scripts that look like Latin ones.
LOOK_ALIKE = {
    "а": "a", "в": "b", "е": "e", "к": "k", "м": "m", "н": "h", "о": "o", "р": "p", "с": "c", "т": "t", "у": "y", "х": "x",
    "і": "i", "ј": "j", "ѕ": "s", "ԁ": "d", "ɡ": "g", "һ": "h", "ӏ": "l", "ԛ": "q", "ԝ": "w", "ѵ": "v",
    "А": "A", "В": "B", "Е": "E", "К": "K", "М": "M", "Н": "H", "О": "O", "Р": "P", "С": "C", "Т": "T", "У": "Y", "Х": "X",
    "І": "I", "Ј": "J", "Ѕ": "S",
    "α": "a", "ο": "o", "ρ": "p", "ν": "v", "υ": "u", "ι": "i", "κ": "k", "τ": "t", "χ": "x", "γ": "y",
    "Α": "A", "Β": "B", "Ε": "E", "Ζ": "Z", "Η": "H", "Ι": "I", "Κ": "K", "Μ": "M", "Ν": "N", "Ο": "O", "Ρ": "P", "Τ": "T", "Υ": "Y", "Χ": "X",
    "ı": "i", "ⅼ": "l", "ℓ": "l",
}
# Characters that are not seen, and strokes that stand for a hyphen.
UNSEEN = "­​‌‍⁠﻿"
STROKES = "‐‑‒–—―−﹣－"
# Digit words of four languages, at- and dot-words.
DIGIT_WORDS = {
    "zero": 0, "oh": 0, "one": 1, "two": 2, "three": 3, "four": 4, "five": 5, "six": 6, "seven": 7, "eight": 8, "nine": 9,
    "null": 0, "eins": 1, "zwei": 2, "zwo": 2, "drei": 3, "vier": 4, "fünf": 5, "sechs": 6, "sieben": 7, "acht": 8, "neun": 9,
    "zéro": 0, "un": 1, "deux": 2, "trois": 3, "quatre": 4, "cinq": 5, "sept": 7, "huit": 8, "neuf": 9,
    "cero": 0, "uno": 1, "dos": 2, "tres": 3, "cuatro": 4, "cinco": 5, "seis": 6, "siete": 7, "ocho": 8, "nueve": 9,
}
AT_WORDS = ("at", "arroba", "arobase", "klammeraffe")
DOT_WORDS = ("dot", "punto", "point", "punkt")
MAIL_HOSTS = ("gmail.com", "googlemail.com", "hotmail.com", "outlook.com", "yahoo.com", "icloud.com", "aol.com", "gmx.de", "gmx.net", "web.de", "proton.me", "protonmail.com")
PLUS_WORDS = ("plus", "más")
MANY_WORDS = {"double": 2, "triple": 3}


def _look_alikes() -> dict[str, str]:
    """Look-alikes by table, and by compatibility form where that is plain ASCII."""
    out = dict(LOOK_ALIKE) | dict.fromkeys(UNSEEN, "") | dict.fromkeys(STROKES, "-")
    for i in (*range(0xA0, 0x3000), *range(0x3000, 0x3100), *range(0xA600, 0xAC00), *range(0xFE00, 0x10000), *range(0x10100, 0x20000)):
        c = chr(i)
        if c in out:
            continue
        if c.isdecimal():
            out[c] = str(unicodedata.decimal(c))
        else:
            flat = unicodedata.normalize("NFKC", c)
            if flat != c and flat.isascii() and len(flat) == 1:
                out[c] = flat
    return out


def _char_class(chars) -> str:
    points, parts = sorted(map(ord, chars)), []
    for p in points:
        if parts and parts[-1][1] == p - 1:
            parts[-1][1] = p
        else:
            parts.append([p, p])
    return "".join(re.escape(chr(a)) if a == b else f"{re.escape(chr(a))}-{re.escape(chr(b))}" for a, b in parts)


def _any(words) -> str:
    return "|".join(sorted(map(re.escape, words), key=len, reverse=True))


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = 2 * d - 9 * (d > 4)
        total += d
    return total % 10 == 0


def plain_spans(text: str) -> list[tuple[str, int, int]]:
    """Spans of the fixed patterns, leftmost and non-overlapping within a kind."""
    out = []
    at, done = text.find("@"), 0
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL_CHARS:
            start -= 1
        m = _MAIL.match(text, start) if start < at else None
        if m:
            out.append(("email", start, m.end()))
            done = m.end()
        at = text.find("@", max(at + 1, done))
    for m in _IP.finditer(text):
        if all(len(x) <= 3 and int(x or "0") <= 255 for x in (part.lstrip("0") for part in m.group().split("."))):
            out.append(("ip", m.start(), m.end()))
    for m in _CARD.finditer(text):
        if 12 <= m.end() - m.start():
            digits = m.group().replace(" ", "").replace("-", "")
            if 12 <= len(digits) <= 19 and luhn(digits):
                out.append(("card", m.start(), m.end()))
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 9 <= sum(c in "0123456789" for c in m.group()) <= 15:
                out.append(("phone", m.start(), m.end()))
    return out


class Traced:
    """A text with, for each character, the source span it stands for, and whether it was rewritten."""

    def __init__(self, text: str):
        self.text = text
        self.start = np.arange(len(text), dtype=np.int32)
        self.end = self.start + np.int32(1)
        self.new = np.zeros(len(text), bool)

    def rewrite(self, pattern: re.Pattern, output) -> None:
        """Replace every match by ``output(match)``: pieces of (text, place, end
        place), places in the text before; None keeps the match."""
        parts, take, ends, new, upto = [], [], [], [], 0

        def keep(stop):
            if stop > upto:
                at = np.arange(upto, stop, dtype=np.int32)
                parts.append(self.text[upto:stop])
                take.append(at)
                ends.append(at)
                new.append(self.new[upto:stop])

        for m in pattern.finditer(self.text):
            pieces = output(m)
            if pieces is None or m.start() < upto:
                continue
            keep(m.start())
            pieces = [x for x in pieces if x[0]]
            n = [len(piece) for piece, _, _ in pieces]
            parts += [piece for piece, _, _ in pieces]
            take.append(np.repeat(np.array([a for _, a, _ in pieces], np.int32), n))
            ends.append(np.repeat(np.array([b - 1 for _, _, b in pieces], np.int32), n))
            new.append(np.ones(sum(n), bool))
            upto = m.end()
        if upto:
            keep(len(self.text))
            self.text = "".join(parts)
            self.start, self.end = self.start[np.concatenate(take)], self.end[np.concatenate(ends)]
            self.new = np.concatenate(new)


class Deobfuscator:
    """The chain of transducers and the detection on its output."""

    def __init__(self):
        self.alike = _look_alikes()
        self.alike_re = re.compile(f"[{_char_class(self.alike)}]")
        # unseen characters and accents of ordinary text alone are no reason to look closer
        words = _any(DIGIT_WORDS)
        unit = rf"(?:(?:{_any(MANY_WORDS)})[ \t]+)?(?:{words}|[0-9]+)"
        gap = r"(?:[ \t]*[-,/][ \t]*|[ \t]+|[ \t]*\.[ \t]*)"
        dotted = rf"(?:[ \t]+(?:{_any(DOT_WORDS)})[ \t]+|{gap})"
        self.run_re = re.compile(rf"(?<!\w)(?:(?:{_any(PLUS_WORDS)})[ \t]+|\+[ \t]*)?{unit}(?:{dotted}{unit}){{2,}}(?!\w)", re.I)
        self.word_re = re.compile(rf"(?P<plus>{_any(PLUS_WORDS)}|\+)|(?:(?P<many>{_any(MANY_WORDS)})[ \t]+)?(?:(?P<word>{words})|(?P<digit>[0-9]+))|(?P<dot>{_any(DOT_WORDS)})", re.I)
        self.pair_re = re.compile(rf"\b(?:{words})\b[ \t,.\-/]+(?:{words}|{_any(MANY_WORDS)})\b|\b(?:{words})\b[ \t,.\-/]+[0-9]|[0-9][ \t,.\-/]+(?:{words}|{_any(MANY_WORDS)})\b")
        box = r"[ \t]{{0,8}}[\[({{<][ \t]{{0,8}}(?:{})[ \t]{{0,8}}[\])}}>][ \t]{{0,8}}"
        self.boxed_at = re.compile(box.format(_any(AT_WORDS) + "|@"), re.I)
        self.boxed_dot = re.compile(box.format(_any(DOT_WORDS) + r"|\."), re.I)
        # Every place of an address is read in one way only: a said at or dot is never part of a name. That, bounded
        # runs (64 and 63 characters are the most a name and a label may have) and possessive repeats keep it linear.
        said = r"[ \t_-]{{1,8}}+(?:{})[ \t_-]{{1,8}}+"
        said_at, said_dot = said.format(_any(AT_WORDS)), said.format(_any(DOT_WORDS))
        dot = rf"(?:\.|[ \t]{{1,8}}+\.[ \t]{{1,8}}+|{said_dot})"
        at = rf"(?:@|[ \t]{{1,8}}+@[ \t]{{1,8}}+|{said_at})"
        name = rf"(?:(?!{said_dot}|{said_at})[A-Za-z0-9_%+-]){{1,64}}+(?<=[A-Za-z0-9])"
        part = rf"[A-Za-z0-9](?:(?!{said_dot})-{{0,8}}[A-Za-z0-9]){{0,62}}+"
        self.mail_re = re.compile(rf"(?<![A-Za-z0-9._%+-]){name}(?:{dot}{name}){{0,8}}+{at}{part}(?:{dot}{part}){{1,8}}+", re.I)
        self.joint_re = re.compile(rf"(?P<at>[ \t]*@[ \t]*|{said_at})|(?P<dot>[ \t]*\.[ \t]*|{said_dot})", re.I)
        self.said_ip = re.compile(rf"(?<![0-9.])[0-9]{{1,3}}(?:[ \t]{{0,8}}(?:{_any(DOT_WORDS)}|\.)[ \t]{{0,8}}[0-9]{{1,3}}){{3}}(?![0-9.])", re.I)
        self.mail_hint = re.compile(rf"\b(?:{_any(DOT_WORDS)})\b|[_-](?:{_any(DOT_WORDS)})[_-]|[ \t]@|@[ \t]|[a-z0-9][ \t_-]+(?:{_any(AT_WORDS)})[ \t_-]+[a-z0-9-]+\.")
        # a said "at" between plain dots: the local part has a letter and a joint or digit, or the domain is one of mail
        self.shape_re = re.compile(rf"(?:(?=[^@]*[a-z])[^@]*[a-z0-9][._+0-9][^@]*@[^@]*\.[a-z]{{2,}}|[^@]+@(?:{_any(MAIL_HOSTS)}))", re.I)

    def _digits(self, m: re.Match):
        units = [x for x in self.word_re.finditer(m.group()) if x["word"] or x["digit"]]
        said = sum(1 for x in units if x["word"])
        length = sum(len(x["digit"] or "0") * MANY_WORDS.get((x["many"] or "").lower(), 1) for x in units)
        # three words, or one and a number long enough to be an identifier
        if not said or said < 3 and length < 7 or len(units) < 4 and length < 7:
            return None
        pieces = []
        for x in self.word_re.finditer(m.group()):
            a, b = m.start() + x.start(), m.start() + x.end()
            if x["plus"]:
                pieces.append(("+", a, b))
            elif x["dot"]:
                pieces.append((".", a, b))
            else:
                d = str(DIGIT_WORDS[x["word"].lower()]) if x["word"] else x["digit"]
                pieces.append((d * MANY_WORDS.get((x["many"] or "").lower(), 1), a, b))
        return pieces

    def _ip(self, m: re.Match):
        if not re.search(r"[^0-9.]", m.group()):
            return None
        return [(x.group() if x.group().isdigit() else ".", m.start() + x.start(), m.start() + x.end()) for x in re.finditer(r"[0-9]+|[^0-9]+", m.group())]

    def _mail(self, m: re.Match):
        if self.joint_re.sub("", m.group()) == m.group() or " " not in m.group() and "_" not in m.group() and "-" not in m.group() and "\t" not in m.group():
            return None
        at_said = dot_said = ats = 0
        pieces, upto = [], m.start()
        for x in self.joint_re.finditer(m.group()):
            a, b = m.start() + x.start(), m.start() + x.end()
            pieces += [(self.now[i], i, i + 1) for i in range(upto, a)]
            pieces.append(("@" if x["at"] else ".", a, b))
            ats += bool(x["at"])
            at_said += bool(x["at"]) and x.group() != "@"
            dot_said += bool(x["dot"]) and x.group() != "."
            upto = b
        if ats != 1 or not (dot_said or at_said):
            return None
        pieces += [(self.now[i], i, i + 1) for i in range(upto, m.end())]
        if at_said and "@" not in m.group() and not dot_said and not self.shape_re.fullmatch("".join(p for p, _, _ in pieces)):
            return None  # "look at example.com" is ordinary prose
        return pieces

    def added(self, text: str, plain: list[tuple[str, int, int]]) -> list[tuple[str, int, int]]:
        alike = not text.isascii() and self.alike_re.search(text) is not None
        low = text.lower()
        spoken = alike or self.pair_re.search(low) is not None
        joined = alike or self.mail_hint.search(low) is not None or self.boxed_at.search(low) is not None or self.boxed_dot.search(low) is not None
        if not (alike or spoken or joined):
            return []
        traced = Traced(text)
        if alike:
            traced.rewrite(self.alike_re, lambda m: [(self.alike[m.group()], m.start(), m.end())])
        if spoken:
            traced.rewrite(self.run_re, self._digits)
        if joined:
            traced.rewrite(self.boxed_at, lambda m: [("@", m.start(), m.end())])
            traced.rewrite(self.boxed_dot, lambda m: [(".", m.start(), m.end())])
            traced.rewrite(self.said_ip, self._ip)
            self.now = traced.text
            traced.rewrite(self.mail_re, self._mail)
        if traced.text == text:
            return []
        found = plain_spans(traced.text)
        if spoken:  # a number dictated digit by digit is a phone number without its plus
            for m in re.finditer(r"(?<![0-9+])[0-9]{9,15}(?![0-9])", traced.text):
                s, e = int(traced.start[m.start()]), int(traced.end[m.end() - 1])
                said = e - s >= 3 * (m.end() - m.start()) or sum(1 for x in self.word_re.finditer(text, s, e) if x["word"]) >= 3
                if said and traced.new[m.start() : m.end()].all() and not luhn(m.group()):
                    found.append(("phone", m.start(), m.end()))
        out = []
        for kind, a, b in found:
            s, e = int(traced.start[a]), int(traced.end[b - 1])
            if traced.new[a:b].any() or e - s != b - a:
                if not any(k == kind and x <= s and e <= y for k, x, y in plain):
                    out.append((kind, s, e))
        return out


def joined(spans) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in sorted(set(spans), key=lambda x: (x[1], KINDS.index(x[0]), x[2])))


def find_pii(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with n_email, n_ip, n_card, n_phone (plain spans), base_sha256,
    spans (all) and n_added; columns of those names are replaced."""
    at = docs.columns.index(text)

    def make():
        import pyarrow as pa

        chain = Deobfuscator()

        def add(batch):
            counts, shas, spans, more = {k: [] for k in KINDS}, [], [], []
            for i in range(0, batch.num_rows, 1000):
                for x in batch.column(at).slice(i, 1000).to_pylist():
                    plain = plain_spans(x or "")
                    extra = chain.added(x, plain) if x else []
                    for k in KINDS:
                        counts[k].append(sum(s[0] == k for s in plain))
                    shas.append(hashlib.sha256(joined(plain).encode()).hexdigest())
                    spans.append(joined(plain + extra))
                    more.append(len(set(extra)))
            return [*(pa.array(counts[k], pa.int64()) for k in KINDS), pa.array(shas, pa.string()), pa.array(spans, pa.string()), pa.array(more, pa.int64())]

        return add

    fields = [T.StructField(f"n_{k}", T.LongType()) for k in KINDS]
    fields += [T.StructField("base_sha256", T.StringType()), T.StructField("spans", T.StringType()), T.StructField("n_added", T.LongType())]
    return append_columns(docs, make, fields)


def op2_pii(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return find_pii(docs).select("doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans", "n_added")


QUERIES = {"op2_pii": op2_pii}
