"""Personal data by a semi-Markov conditional random field.

Segments are whole spans: a candidate is a run of tokens with a type, and its score is
linear in features of the whole span (shape, digit count, check sum, separators,
neighbours).  A text is cut into islands around digits, ``@`` and spelled-out addresses;
in each island dynamic programming over token positions chooses boundaries and types
together, with entities of at most MAX_TOKENS tokens and single tokens outside.
Weights maximise the conditional likelihood (forward-backward over the same
segments) of generated, labelled sentences, from a fixed seed.

The base rules come first and their spans always stay: the chain is conditioned on them
as fixed segments, and decodes what an island has left and right of them (spelled-out or
broken-up addresses and numbers).

Defined results: null and empty texts have no spans; repeated rows each get their
row; ties go to the earlier start, then the longer span; other columns are ignored;
counts and ``base_sha256`` are of the base spans alone, ``spans`` holds all.
"""

from __future__ import annotations

import hashlib
import math
import random
import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import documents_of

KINDS = ("email", "ip", "card", "phone")
#: Longest entity, in tokens.
MAX_TOKENS = 24
#: Generated sentences for training, and passes over them.
TRAIN_SENTENCES, TRAIN_PASSES, SEED = 240, 12, 7
#: Kinds that sentences are drawn from; of cards and their look-alikes there are CARD_SENTENCES besides.
MIXED, CARDS = ("email", "phone", "ip", "none", "none", "none"), ("card", "no_card")
CARD_SENTENCES = 80

#: A text without any of these can hold neither a base span nor a candidate.
TRIGGER = r"[0-9@]|(?i:\bdot\b|\(dot\)|\[dot\])"

_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL_END = re.compile(r"[A-Za-z0-9._%+-]+\Z")
# digits are taken whole, so a failed start inside a run of digits need not be tried again
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = d * 2 - 9 if d > 4 else d * 2
        total += d
    return total % 10 == 0


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) by kind as listed, then start."""
    out: list[tuple[str, int, int]] = []
    at, end = text.find("@"), 0
    local = set("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
    while at >= 0:
        begin = at
        while begin > end and text[begin - 1] in local:
            begin -= 1
        m = _DOMAIN.match(text, at + 1) if begin < at else None
        if m:
            out.append(("email", begin, m.end()))
            end = m.end()
        at = text.find("@", max(at + 1, end))
    for m in _IP.finditer(text):
        if all(len(p) < 4 and int(p or "0") <= 255 for p in (q.lstrip("0") for q in m.group().split("."))):
            out.append(("ip", m.start(), m.end()))
    for m in _CARD.finditer(text):
        digits = re.sub(r"[^0-9]", "", m.group())
        if 16 <= len(digits) <= 19 and luhn(digits):
            out.append(("card", m.start(), m.end()))
    for m in _PHONE.finditer(text):
        if 8 <= sum(c.isdigit() for c in m.group()) <= 15:
            out.append(("phone", m.start(), m.end()))
    return out


# --- candidates ---------------------------------------------------------------

_TOKEN = re.compile(r"[0-9]+|[A-Za-z]+|[^\S\n]|\n|[^0-9A-Za-z\s]")
#: Runs in which an entity without a base span could lie, of bounded length.
_ISLAND = re.compile(
    r"(?:[+(]{0,2}[0-9][0-9\x20().\-/]{5,60}[0-9])"
    r"|(?:[A-Za-z0-9._%+-]{1,40}\x20?[\[(]?(?:@|\bat\b)[\])]?\x20?[A-Za-z0-9-]{1,30}(?:\x20?[\[(]?\b(?i:dot)\b[\])]?\x20?[A-Za-z0-9-]{1,20}){1,3})"
)


def span_features(text: str, a: int, b: int, kind: str) -> list[tuple[str, float]]:
    """Named features of the whole span text[a:b] as an entity of this kind."""
    s = text[a:b]
    digits = re.sub(r"[^0-9]", "", s)
    n = len(digits)
    left, right = text[a - 1 : a], text[b : b + 1]
    out = [("bias", 1.0), ("open_left", float(left.isalnum())), ("open_right", float(right.isalnum())), ("edge", float(not (s[0].isalnum() or s[0] in "+(")) + float(not s[-1].isalnum()))]
    letters = sum(c.isalpha() for c in s)
    if kind == "email":
        out += [
            ("spelled", float(bool(re.fullmatch(r"\S+\x20?[\[(]?(?:@|at)[\])]?\x20?[A-Za-z0-9-]+(?:\x20?[\[(]?(?i:dot)[\])]?\x20?[A-Za-z0-9-]+)+", s)))),
            ("no_letters", float(letters == 0)),
            ("whole_local", float(not re.search(r"[A-Za-z0-9._%+-]\Z", text[max(0, a - 1) : a]))),
        ]
    elif kind == "ip":
        parts = re.split(r"[^0-9]+", s)
        good = len(parts) == 4 and all(p and len(p) <= 3 and int(p) <= 255 for p in parts)
        out += [("four_parts", float(good)), ("letters", float(letters > 0)), ("dotted", float(len(re.findall(r"\(?\.\)?", s)) == 3))]
    elif kind == "card":
        out += [("luhn", float(16 <= n <= 19 and luhn(digits))), ("letters", float(letters > 0)), ("length", float(16 <= n <= 19)), ("dots", float("." in s or "(" in s))]
    else:
        out += [
            ("length", float(10 <= n <= 13)), ("letters", float(letters > 0)), ("plus", float(s[0] == "+")), ("area", float(bool(re.match(r"\+?[0-9]{0,3}[\x20-]?\([0-9]{3}\)", s)))),
            ("grouped", float(bool(re.search(r"(?<![0-9])[0-9]{3}[\x20.-][0-9]{4}\Z", s)))), ("dots", float(s.count(".") == 3)), ("run", float(bool(re.fullmatch(r"[0-9]+", s)))),
        ]
    return [(f"{kind}:{k}", v) for k, v in out if v]


def segments(text: str, lo: int, hi: int) -> tuple[list[int], list[tuple[int, int, str]]]:
    """Token boundaries of an island and its candidate segments (token from, token to, kind)."""
    cuts = [m.start() for m in _TOKEN.finditer(text, lo, hi)] + [hi]
    has_digit = [text[cuts[i]].isdigit() for i in range(len(cuts) - 1)]
    at_word = any(text[cuts[i] : cuts[i + 1]].lower() == "dot" for i in range(len(cuts) - 1))
    out = []
    for i in range(len(cuts) - 1):
        if text[cuts[i]].isspace():
            continue
        for j in range(i + 1, min(len(cuts), i + MAX_TOKENS + 1)):
            if text[cuts[j] - 1].isspace():
                continue
            n = sum(cuts[k + 1] - cuts[k] for k in range(i, j) if has_digit[k])
            if at_word and j - i >= 5:
                out.append((i, j, "email"))
            if has_digit[j - 1] and (has_digit[i] or text[cuts[i]] in "+("):
                if 7 <= n <= 15:
                    out.append((i, j, "phone"))
                if 4 <= n <= 12 and j - i >= 7:
                    out.append((i, j, "ip"))
                if 16 <= n <= 19:
                    out.append((i, j, "card"))
    return cuts, out


def _score(weights: dict[str, float], text: str, cuts: list[int], seg: tuple[int, int, str]) -> float:
    return sum(weights.get(k, 0.0) * v for k, v in span_features(text, cuts[seg[0]], cuts[seg[1]], seg[2]))


def decode(weights: dict[str, float], text: str, lo: int, hi: int) -> list[tuple[str, int, int]]:
    """Best segmentation of an island."""
    cuts, segs = segments(text, lo, hi)
    ends: dict[int, list[tuple[int, int, str]]] = {}
    for s in segs:
        ends.setdefault(s[1], []).append(s)
    best: list[tuple[float, tuple[int, int, str] | None]] = [(0.0, None)]
    for j in range(1, len(cuts)):
        top: tuple[float, tuple[int, int, str] | None] = (best[j - 1][0], None)
        for s in ends.get(j, ()):
            v = best[s[0]][0] + _score(weights, text, cuts, s)
            if v > top[0] + 1e-12:
                top = (v, s)
        best.append(top)
    out, j = [], len(cuts) - 1
    while j > 0:
        s = best[j][1]
        if s:
            out.append((s[2], cuts[s[0]], cuts[s[1]]))
            j = s[0]
        else:
            j -= 1
    return out[::-1]


def _logsum(values: list[float]) -> float:
    m = max(values)
    return m + math.log(sum(math.exp(v - m) for v in values))


def likelihood_step(weights: dict[str, float], text: str, lo: int, hi: int, gold: set[tuple[str, int, int]], rate: float) -> None:
    """One gradient step on log p(gold segmentation | island)."""
    cuts, segs = segments(text, lo, hi)
    score = [_score(weights, text, cuts, s) for s in segs]
    n = len(cuts)
    forward, backward = [0.0] * n, [0.0] * n
    by_end: dict[int, list[int]] = {}
    by_start: dict[int, list[int]] = {}
    for i, s in enumerate(segs):
        by_end.setdefault(s[1], []).append(i)
        by_start.setdefault(s[0], []).append(i)
    for j in range(1, n):
        forward[j] = _logsum([forward[j - 1], *(forward[segs[i][0]] + score[i] for i in by_end.get(j, ()))])
    for j in range(n - 2, -1, -1):
        backward[j] = _logsum([backward[j + 1], *(backward[segs[i][1]] + score[i] for i in by_start.get(j, ()))])
    for i, s in enumerate(segs):
        a, b = cuts[s[0]], cuts[s[1]]
        delta = float((s[2], a, b) in gold) - math.exp(min(0.0, forward[s[0]] + score[i] + backward[s[1]] - forward[-1]))
        if abs(delta) > 1e-4:
            for k, v in span_features(text, a, b, s[2]):
                weights[k] = weights.get(k, 0.0) + rate * (delta * v - 0.002 * weights.get(k, 0.0))


def generated(rng: random.Random, kinds: tuple[str, ...] = MIXED) -> tuple[str, set[tuple[str, int, int]]]:
    """A sentence with at most one entity that the base rules miss, and often a look-alike."""
    word = lambda: "".join(rng.choice("abcdefghilmnoprstu") for _ in range(rng.randint(2, 8)))
    d = lambda k: "".join(rng.choice("0123456789") for _ in range(k))
    kind = rng.choice(kinds)
    if kind == "email":
        at, dot = rng.choice([(" at ", " dot "), (" [at] ", " [dot] "), ("(at)", "(dot)"), ("@", " dot "), (" (at) ", " (dot) ")])
        s = f"{word()}.{d(2)}{at}{word()}{dot}{word()}"
    elif kind == "phone":
        s = rng.choice([f"({d(3)}) {d(3)}-{d(4)}", f"1 ({d(3)}) {d(3)}-{d(4)}", f"{d(3)}-{d(3)}-{d(4)}", f"({d(3)}) {d(3)} {d(4)}"])
    elif kind == "ip":
        dot = rng.choice(["(.)", " . "])
        s = dot.join(str(rng.randint(1, 255)) for _ in range(4))
    elif kind in ("card", "no_card"):
        digits = d(rng.choice([15, 15, 15, 16, 17, 18]))
        check = next(c for c in "0123456789" if luhn(digits + c))
        digits += check if kind == "card" else rng.choice([c for c in "0123456789" if c != check])
        s = rng.choice([".", "/", "  ", " - "]).join(digits[i : i + 4] for i in range(0, len(digits), 4))
    else:
        year = f"{rng.randint(1900, 2030)}"
        s = rng.choice([f"{year}-{d(2)}-{d(2)}", f"{d(3)}.{d(2)}", f"{d(rng.randint(5, 20))}", f"{d(2)}/{d(2)}/{year}", f"{d(1)}.{d(2)}.{d(1)}", f"{d(4)} {d(4)}", f"{d(3)} {d(3)} {d(2)}", f"{d(2)} - {d(2)}, {year}", f"{word()} at {word()} dot"])
    before, after = f"{word()} {word()} ", rng.choice(["", ".", ","]) + f" {word()} {word()}"
    gold = set() if kind in ("none", "no_card") else {(kind, len(before), len(before) + len(s))}
    return before + s + after, gold


@lru_cache(maxsize=1)
def trained_weights() -> dict[str, float]:
    rng = random.Random(SEED)
    data = [generated(rng) for _ in range(TRAIN_SENTENCES)] + [generated(rng, CARDS) for _ in range(CARD_SENTENCES)]
    weights: dict[str, float] = {f"{k}:bias": -2.0 for k in KINDS}
    for turn in range(TRAIN_PASSES):
        for text, gold in data:
            for m in _ISLAND.finditer(text):
                likelihood_step(weights, text, m.start(), m.end(), gold, 0.5 / (1 + 0.3 * turn))
    return weights


def open_parts(lo: int, hi: int, taken: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """What the sorted spans leave of [lo, hi)."""
    out = []
    for a, b in taken:
        if a < hi and lo < b:
            if lo < a:
                out.append((lo, a))
            lo = max(lo, b)
    return [*out, (lo, hi)] if lo < hi else out


def all_spans(text: str, weights: dict[str, float]) -> tuple[list[tuple[str, int, int]], list[tuple[str, int, int]]]:
    """(base spans, base and added spans), by kind as listed, then start."""
    base = base_spans(text)
    taken = sorted((a, b) for _, a, b in base)
    added = []
    for m in _ISLAND.finditer(text):
        for lo, hi in open_parts(*m.span(), taken):
            added += decode(weights, text, lo, hi)
    if not added:
        return base, base
    order = {k: i for i, k in enumerate(KINDS)}
    return base, sorted([*base, *added], key=lambda s: (order[s[0]], s[1], s[2]))


def _digest(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def _finder(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weights = shared.value
        nothing = hashlib.sha256(b"").hexdigest()
        for batch in batches:
            rows = []
            for text in batch.column("text").to_pylist():
                base, every = all_spans(text, weights) if text else ([], [])
                n = [sum(s[0] == k for s in base) for k in KINDS] if base else [0, 0, 0, 0]
                rows.append((*n, hashlib.sha256(_digest(base).encode()).hexdigest() if base else nothing, _digest(every) if every else ""))
            columns = list(zip(*rows, strict=True)) if rows else [()] * 6
            types = [pa.int64()] * 4 + [pa.string()] * 2
            arrays = [batch.column("doc_id"), *(pa.array(c, t) for c, t in zip(columns, types, strict=True))]
            yield pa.RecordBatch.from_arrays(arrays, ["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans"])

    return run


def find_personal_data(docs: DataFrame) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans for every document."""
    src = documents_of(docs)
    # texts that cannot hold anything need not travel to Python
    narrow = src.select("doc_id", F.when(F.col("text").rlike(TRIGGER), F.col("text")).otherwise("").alias("text"))
    shared = docs.sparkSession.sparkContext.broadcast(trained_weights())
    counts = ", ".join(f"n_{k} long" for k in KINDS)
    return narrow.mapInArrow(_finder(shared), f"doc_id {dict(src.dtypes)['doc_id']}, {counts}, base_sha256 string, spans string")
