"""Personal data by candidate gradient boosting.

Generators of high recall propose spans that may overlap each other and the base spans: the base patterns without
their checks, looser forms of them (written-out addresses, numbers without a plus sign, other separators), every long
number as an account, and every run of mixed letters and digits, or value given to a key, as a secret. Boosted trees score
each candidate by its format and its context; scores are calibrated on held-out examples, and a threshold per kind,
the least that reaches ``PRECISION`` there, selects what is redacted. Spans of the base patterns that pass their own checks
always stay; of candidates that overlap, the base span stays, then the likelier. The trees are trained
on the driver on seeded examples made from templates, a fixed number, as no table marks personal data.

Two kinds go beyond the base patterns: ``account`` (12 to 19 digits that are no card number) and ``secret`` (tokens, keys).

Null and empty texts have no spans. Repeated rows are scanned one by one. Offsets count code points,
ends are exclusive. Texts of any length are scanned whole, in time linear in their length. Other columns are ignored
by :func:`find` and kept by :func:`redact`. An empty table gives an empty result.
"""

from __future__ import annotations

import bisect
import hashlib
import math
import random
import re
import string
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cache
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ordermine.llm import boost
from ordermine.llm.text import documents
from ordermine.storage import shipped

BASE = ("email", "ip", "card", "phone")
KINDS = (*BASE, "account", "secret")
PRECISION = 0.99
EXAMPLES = 6000

_LOCAL = frozenset(string.ascii_letters + string.digits + "._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
# A run of digits that fails at its start fails inside too, so the look-behind changes nothing but the time.
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_CUE = re.compile(r"[0-9@:=]|[\[(]at[\])]| dot ", re.IGNORECASE)


def luhn(digits: str) -> bool:
    total = 0
    for k, d in enumerate(reversed(digits)):
        n = int(d) << (k & 1)
        total += n - 9 if n > 9 else n
    return total % 10 == 0


def _digits(text: str) -> str:
    return "".join(c for c in text if "0" <= c <= "9")


def _octets(text: str) -> bool:
    """Whether every part is at most 255; parts may be of any length, so only short ones become numbers."""
    parts = [x.lstrip("0") or "0" for x in text.split(".")]
    return all(len(x) <= 3 and int(x) <= 255 for x in parts)


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """``start``, ``end``, ``kind`` of the base patterns that pass their checks."""
    out, last, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > last and text[start - 1] in _LOCAL:
            start -= 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            last = m.end()
            out.append((start, last, "email"))
        else:
            last = max(last, at + 1)
        at = text.find("@", at + 1)
    for m in _IP.finditer(text):
        if _octets(m[0]):
            out.append((m.start(), m.end(), "ip"))
    for m in _CARD.finditer(text):
        if 12 <= len(d := _digits(m[0])) <= 19 and luhn(d):
            out.append((m.start(), m.end(), "card"))
    for m in _PHONE.finditer(text):
        if 9 <= len(_digits(m[0])) <= 15:
            out.append((m.start(), m.end(), "phone"))
    return out


#: Loose forms of numbers. All start and end near a digit, so they are looked for in stretches around digits only.
_NUMBERS = (
    ("ip", re.compile(r"(?<![\w.:])(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}(?![\w:])", re.ASCII)),
    ("ip", re.compile(r"(?<![\w.])[0-9]{1,3}(?:\.[0-9]{1,3}){3}(?![\w]|\.[0-9])", re.ASCII)),
    ("card", re.compile(r"(?<![\w.-])[0-9]{4}([._/]| {2}| - )[0-9]{4}\1[0-9]{4}\1[0-9]{1,7}(?![\w-])", re.ASCII)),
    ("phone", re.compile(r"(?<![\w+.-])(?:\([0-9]{2,4}\)|[0-9]{2,4})[ ./-]{1,2}[0-9]{3,4}[ ./-][0-9]{3,4}(?:[ ./-][0-9]{2,4})?(?![\w-])", re.ASCII)),
    ("phone", re.compile(r"(?<![\w+.-])00[1-9][0-9]{0,2}[ ./-][0-9 ()./-]{5,16}[0-9](?![\w-])", re.ASCII)),
    ("account", re.compile(r"(?<![\w.+-])[0-9](?:[ -]?[0-9])*+(?![\w-])", re.ASCII)),
    ("account", re.compile(r"(?<![\w.+-])[0-9]{12,19}(?![\w-])", re.ASCII)),
)
_STRETCH = re.compile(r"[0-9](?:[^0-9]{0,48}[0-9])*+")
_RUN, _TOKEN_END = re.compile(r"[A-Za-z0-9+/_-]++"), re.compile(r"={0,2}+(?![\w=])", re.ASCII)
_TOKEN_PART = frozenset(string.ascii_letters + string.digits + "+/_-")
#: Addresses written out, each looked for only where one of its own words is.
_WRITTEN = (
    (("(at)", "[at]"), re.compile(r"(?<![\w.%+-])[A-Za-z0-9][\w.%+-]{0,63} ?[\[(]at[\])] ?[A-Za-z0-9-]{1,63}(?: ?(?:\.|[\[(]dot[\])]) ?[A-Za-z0-9-]{1,63}){1,4}", re.IGNORECASE | re.ASCII)),
    ((" dot ",), re.compile(r"(?<![\w.%+-])[A-Za-z0-9][\w.%+-]{0,63} at [A-Za-z0-9-]{1,63}(?: dot [A-Za-z0-9-]{2,63}){1,4}(?![\w-])", re.IGNORECASE | re.ASCII)),
)
_GIVEN = re.compile(r"[:=] ?[\"']?([^\s\"',;]{6,128})")
_NAMED = re.compile(r"(?:key|token|secret|passwd|password|pwd)[\"']? ?$", re.IGNORECASE)
_WORDS = {
    "email": ("mail", "contact", "write", "reach"),
    "ip": ("ip", "host", "server", "address", "from"),
    "card": ("card", "visa", "pay", "credit", "debit"),
    "phone": ("call", "tel", "phone", "fax", "mobile", "ring", "dial"),
    "account": ("account", "acct", "iban", "customer", "member", "card", "konto", "compte", "cuenta"),
    "secret": ("key", "token", "secret", "pass", "pwd", "auth", "bearer"),
}
_AGAINST = (
    "version", "order", "isbn", "ref", "no.", "id", "date", "page", "sku", "score", "serial", "part", "time", "total", "sum",
    "commit", "sha", "md5", "checksum", "hash", "build", "http", "file",
)


def _tokens(text: str, start: int, end: int) -> Iterator[tuple[int, int]]:
    """Runs of 16 or more letters and digits, both, around the digits of a stretch."""
    last = 0
    for m in _DIGITS.finditer(text, start, end):
        if m.start() < last:
            continue
        a = m.start()
        while a > last and text[a - 1] in _TOKEN_PART:
            a -= 1
        last = _RUN.match(text, a).end()
        if last - a >= 16 and (tail := _TOKEN_END.match(text, last)) and _LETTER.search(text, a, last):
            yield a, tail.end()


_LETTER, _DIGITS = re.compile("[A-Za-z]"), re.compile("[0-9]+")


def candidates(text: str) -> list[tuple[int, int, str]]:
    """What the generators propose, each span and kind once; spans overlap."""
    out = {}
    lower = text.lower()
    for words, form in _WRITTEN:
        if any(w in lower for w in words):
            out.update(((*m.span(), "email"), None) for m in form.finditer(text))
    for part in _STRETCH.finditer(text):
        start, end = max(0, part.start() - 24), part.end() + 24
        for kind, form in _NUMBERS:
            for m in form.finditer(text, start, end):
                if kind != "account" or 12 <= len(_digits(m[0])) <= 19:
                    out[*m.span(), kind] = None
        out.update(((*span, "secret"), None) for span in _tokens(text, *part.span()))
    for m in _GIVEN.finditer(text):
        if _NAMED.search(text[max(0, m.start() - 12) : m.start()]):
            out[*m.span(1), "secret"] = None
    return list(out)


def _free(spans: list[tuple[int, int, str]], held: list[tuple[int, int, str]]) -> list[tuple[int, int, str]]:
    """The spans that overlap none of ``held``."""
    starts = sorted(s for s, _, _ in held)
    ends = sorted(e for _, e, _ in held)
    # Of the held spans, those that start before this one ends must all have ended before it starts.
    return [x for x in spans if bisect.bisect_left(starts, x[1]) == bisect.bisect_right(ends, x[0])]


def features(text: str, start: int, end: int, kind: str) -> list[float]:
    """Numbers that describe the format of a span and the words around it."""
    span = text[start:end]
    before, after = text[max(0, start - 32) : start].lower(), text[end : end + 12].lower()
    digits = _digits(span)
    groups = re.findall(r"[0-9]+", span)
    near = [len(before) - before.rfind(w) if w in before else 40 for w in _WORDS[kind]]
    against = [len(before) - before.rfind(w) if w in before else 40 for w in _AGAINST]
    marks = re.findall(r"[^0-9A-Za-z]+", span)
    ahead = before[-1:]
    return [
        float(KINDS.index(kind)),
        float(len(span)),
        float(len(digits)),
        float(len(groups)),
        float(max(map(len, groups), default=0)),
        float(len(groups[-1]) if groups else 0),
        float(len(groups[0]) if groups else 0),
        float(luhn(digits)) if digits else 0.0,
        float(len(set(marks))),
        float(span.count("(")),
        float("/" in span),
        float("." in span),
        float("-" in span),
        float(span.count(" ")),
        float(len(set(digits))),
        float(digits.startswith("00")),
        float(digits[:2] in ("19", "20")),
        float(min(near)),
        float(min(against)),
        float(ahead in ("=", "#", "$", "€", "£", "%", "*")),
        float(after[:1] in ("%", "*", "/", "=")),
        float(ahead.isalnum()),
        float("dot" in span.lower()),
        float(sum(c.isalpha() for c in span)),
        float(_octets(span)) if kind == "ip" and ":" not in span else -1.0,
        float(sum(x in "0123456789abcdef" for x in span.lower()) == len(span)),
        _surprise(span),
        float(sum(a.isdigit() != b.isdigit() for a, b in zip(span, span[1:], strict=False))) / len(span),
        float(before.rstrip("\"' ")[-1:] in ("=", ":")),
        float(span.lower() != span and span.upper() != span),
        float(max((len(list(g)) for _, g in groupby(span)), default=0)),
        float(sum(ord(b) - ord(a) == 1 for a, b in zip(digits, digits[1:], strict=False))) / max(1, len(digits)),
    ]


def _surprise(span: str) -> float:
    """Bits a character, by the span's own frequencies."""
    n = len(span)
    return -sum(c / n * math.log2(c / n) for c in Counter(span).values())


def _example(draw: random.Random, kind: str, real: bool) -> tuple[str, int, int]:
    """A text and the place of a span in it, made from templates."""
    d = lambda n: "".join(draw.choice(string.digits) for _ in range(n))
    w = lambda n=3, m=8: "".join(draw.choice(string.ascii_lowercase) for _ in range(draw.randint(n, m)))
    contradicted = False
    if kind == "email":
        at, dot = draw.choice([("(at)", "(dot)"), ("[at]", "[dot]"), (" at ", " dot "), ("[at]", "."), (" (at) ", ".")])
        end = draw.choice(["com", "org", "net", "io", "de", "fr", "es", "co.uk".replace(".", dot)])
        span = f"{w()}{draw.choice(['', '.', '_'])}{w()}{at}{w()}{dot}{end}" if real else f"{w()} at {w()} dot {w(2, 9)}"
        cue, off = ("mail me:", "contact", "write to", "e-mail"), ("look", "we met", "the point", "standing")
    elif kind == "ip":
        x = lambda: format(draw.randrange(1 << 16), "x")
        four = ".".join(str(draw.randrange(256 if real else 1000)) for _ in range(3)) + f".{draw.randrange(256) if real else draw.randrange(256, 1000)}"
        span = four if draw.random() < 0.5 else ":".join(x() for _ in range(8)) if real else ":".join(d(2) for _ in range(8))
        cue, off = ("ip", "host", "server", "from"), ("laps", "score", "splits", "id")
    elif kind == "card":
        sep = draw.choice([".", "_", "/", "  ", " - "])
        body = d(15)
        last = next(c for c in string.digits if luhn(body + c) == real)
        full = body + last
        span = sep.join(full[k : k + 4] for k in range(0, 16, 4))
        cue, off = ("card", "visa", "pay with", "credit"), ("serial", "part", "order", "ref")
    elif kind == "account":
        n = draw.choice([12, 13, 14, 15, 16, 16, 16, 16, 17, 18, 19])
        same = draw.choice(string.digits)
        up = "".join(str((int(same) + k) % 10) for k in range(n))
        when = f"20{draw.randrange(30):02}{draw.randrange(1, 13):02}{draw.randrange(1, 29):02}{d(6)}"
        plain = draw.choice("123456789") + d(n - 1)
        span = (" ".join(plain[k : k + 4] for k in range(0, n, 4)) if draw.random() < 0.2 else plain) if real else draw.choice([same * n, up, when, "0" * (n - 4) + d(4), plain])
        if not real and span == plain:  # a plain number is one only by what is said before it
            contradicted = True
        cue, off = ("account", "customer", "member", "iban", "konto"), ("order", "isbn", "serial", "sku", "total", "time", "part", "no.")
    elif kind == "secret":
        n = draw.choice([16, 20, 24, 32, 32, 40, 40, 64])
        hexed = "".join(draw.choice("0123456789abcdef") for _ in range(n))
        mixed = "".join(draw.choice(string.ascii_letters + string.digits) for _ in range(n))
        plain = draw.choice([hexed, hexed, hexed.upper(), mixed, draw.choice(["sk_", "pk-", "AK"]) + mixed])
        tame = [f"{w(5, 9)}-{w(4, 9)}-{w(4, 9)}-{d(4)}", f"{w(4, 9)}_{w(4, 9)}_{w(4, 9)}{d(2)}", w(1, 1) * 12 + d(1) * 8, f"{w(12, 16)}{d(4)}", f"{w(4, 8)}/{w(4, 8)}/{w(4, 8)}{d(2)}", f"20{d(2)}-{d(2)}-{d(2)}T{d(2)}{d(2)}{d(2)}"]
        span = plain if real else draw.choice([*tame, plain])
        if not real and span == plain:
            contradicted = True
        cue, off = ("key =", "token =", "secret:", 'token = "', 'api_key="', "password:", "bearer"), ("commit", "sha256", "md5", "checksum", "file", "build", "hash")
    else:
        sep = draw.choice([" ", "-", "."])
        if real:
            span = draw.choice([f"({d(3)}) {d(3)}{draw.choice('-. ')}{d(4)}", f"{d(3)}{sep}{d(3)}{sep}{d(4)}", f"00{draw.randint(1, 99)} {d(3)} {d(7)}"])
        else:
            span = draw.choice([f"20{d(2)}-{d(3)}-{d(4)}", f"{d(2)}.{d(3)}.{d(3)}", f"{d(2)}/{d(3)}/{d(4)}", f"{d(4)} {d(4)} {d(4)}", f"{d(2)} {d(3)} {d(3)}", f"19{d(2)}/20{d(2)}/{d(4)}"])
        cue, off = ("call", "tel.", "phone", "mobile", "fax"), ("order", "isbn", "ref", "total", "date", "sku", "no.")
    # A candidate of the right form without a word that says so is often real, one that is contradicted seldom.
    lead = draw.choice(cue if real else off) if contradicted or draw.random() < 0.7 else w()
    mark = draw.choice(["", "", "", "!!", "###", "%%%", "***", "$$$"])
    head = f"{w()}{mark} {w()}{mark} {lead}" + ("" if lead.endswith('"') else " ")
    text = head + span + draw.choice([mark, ".", ",", ""]) + draw.choice([f" {w()}{mark} {w()}", ""])
    return text if draw.random() < 0.8 else text.upper(), len(head), len(head) + len(span)


@dataclass
class Redactor:
    """The trees and a threshold per kind."""

    model: boost.Boosted
    cuts: dict[str, float]

    def spans(self, text: str) -> tuple[list[tuple[int, int, str]], list[tuple[int, int, str]]]:
        """Base spans, and base and selected spans, both by start and then kind."""
        if not _CUE.search(text):
            return [], []
        rank = lambda s: (s[0], KINDS.index(s[2]))
        base = sorted(base_spans(text), key=rank)
        loose = _free(candidates(text), base)
        if not loose:
            return base, base
        p = self.model.probability(np.array([features(text, *s) for s in loose]))
        cut = np.array([self.cuts[s[2]] for s in loose])
        chosen: list[tuple[int, int, str]] = []
        # Candidates that hang together by overlaps are settled among themselves: the likeliest first, then the longest.
        able = sorted(((s, q) for s, q, c in zip(loose, p, cut, strict=True) if q >= c), key=lambda x: x[0][:2])
        knot: list = []
        reach = -1
        for s, q in [*able, ((len(text) + 1, len(text) + 1, ""), 0.0)]:
            if s[0] >= reach:
                taken: list[tuple[int, int, str]] = []
                for one, _ in sorted(knot, key=lambda x: (-x[1], x[0][0] - x[0][1], x[0])):
                    taken += _free([one], taken)
                chosen += taken
                knot = []
            knot.append((s, q))
            reach = max(reach, s[1])
        return base, sorted(base + chosen, key=rank)


@cache
def train(examples: int = EXAMPLES, seed: int = 9) -> Redactor:
    """Fit on two thirds of the examples; calibrate and set thresholds on the rest."""
    draw = random.Random(seed)
    x, y, kinds = [], [], []
    for k in range(examples):
        kind, real = KINDS[k % len(KINDS)], draw.random() < 0.5
        text, start, end = _example(draw, kind, real)
        x.append(features(text, start, end, kind))
        y.append(real)
        kinds.append(kind)
    x, y, kinds = np.array(x), np.array(y, float), np.array(kinds)
    held = np.arange(examples) // len(KINDS) % 3 == 0
    model = boost.calibrate(boost.fit(x[~held], y[~held]), x[held], y[held])
    p = model.probability(x)
    cuts = {k: max(0.5, boost.threshold(p[held & (kinds == k)], y[held & (kinds == k)], PRECISION)) for k in KINDS}
    return Redactor(model, cuts)


def _joined(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{kind}:{start}:{end}" for start, end, kind in spans)


def find(docs: DataFrame, redactor: Redactor | None = None) -> DataFrame:
    """Per row: ``doc_id``, the base spans' counts and ``base_sha256``, all ``spans``, and ``n_added`` of them by the trees."""
    get = shipped(docs.sparkSession, redactor or train())
    kind = ", ".join([*(f"n_{k} bigint" for k in BASE), "base_sha256 string", "spans string", "n_added bigint"])

    @F.arrow_udf(kind)
    def run(texts: pa.Array) -> pa.Array:
        r, counts, hashes, spans = get(), [], [], []
        for x in texts:
            base, every = r.spans(x.as_py() or "")
            counts.append([*(sum(s[2] == k for s in base) for k in BASE), len(every) - len(base)])
            hashes.append(hashlib.sha256(_joined(base).encode()).hexdigest())
            spans.append(_joined(every))
        *columns, added = [pa.array(c, pa.int64()) for c in np.array(counts, np.int64).reshape(-1, len(BASE) + 1).T]
        return pa.StructArray.from_arrays(
            [*columns, pa.array(hashes, pa.string()), pa.array(spans, pa.string()), added],
            names=[*(f"n_{k}" for k in BASE), "base_sha256", "spans", "n_added"],
        )

    return documents(docs, "doc_id", "text").withColumn("_p", run(F.col("text"))).select("doc_id", "_p.*")


def redact(docs: DataFrame, redactor: Redactor | None = None) -> DataFrame:
    """``docs`` with every selected span of ``text`` replaced by its kind in brackets; a null text stays null."""
    get = shipped(docs.sparkSession, redactor or train())

    @F.arrow_udf("string")
    def run(texts: pa.Array) -> pa.Array:
        out = []
        for x in texts:
            text = x.as_py()
            if text is not None:
                parts, last = [], 0
                for start, end, kind in get().spans(text)[1]:
                    if start >= last:
                        parts += [text[last:start], f"[{kind}]"]
                    last = max(last, end)
                text = "".join([*parts, text[last:]])
            out.append(text)
        return pa.array(out, pa.string())

    return docs.withColumn("text", run(F.col("text")))
