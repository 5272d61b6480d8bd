"""Toxicity by a support vector machine on a gap-weighted subsequence kernel.

The kernel compares two strings by their common subsequences of three letters, each
weighted by DECAY to the power of the stretch it spans, so insults with gaps or inserted
characters stay close to the plain form.  Stretches are limited to SPAN characters.
Landmarks give a Nyström space in which a linear machine is trained; because its
decision is a weighted sum of kernels with landmarks, it folds into one weight per
letter triple, and scoring a string costs a few look-ups per character.

Labels belong to documents: a toxic document vouches for some string in it.  Which ones follows from
fragments of 4 to 6 letters: those that toxic documents hold far more often than chance and clean
documents allow (a Chernoff bound, corrected for the number of fragments looked at).  Strings around
such fragments are the positive examples, strings of clean documents the negative ones; the machine
then adds the clean documents' highest strings as further negatives (two rounds).  A document's
score is a logistic function of its highest string scores.

Sampling bound: the machine is fitted on TRAIN_DOCS labelled documents and TRAIN_BYTES bytes of text
at most, those with the lowest hash of doc_id, all outside the held-out fold, in one task on an
executor; only the weights come to the driver.

Defined results: null and empty texts score what a text without any hit scores; rows
without a label are scored too; repeated rows each get a row; if a label occurs in no
training row, or only one class does, the score is the training rate of label 1 (0 without
rows); letters of any script count; lang, source, labels and doc_id are no inputs of a score.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import documents_of, forget, free_name, through_table

#: Documented parameters of the fit.
TRAIN_DOCS, TRAIN_BYTES, LANDMARKS, NEGATIVES, ROUNDS = 5000, 24_000_000, 192, 6000, 2
#: Lengths of fragments, and how many times as frequent a telling one is in toxic documents.
FRAGMENTS, RATIO, LEAST_SHARE = (4, 5, 6), 12.0, 0.01
DECAY, SPAN = 0.7, 6
#: Lengths of the stretches of a string that are scored; a shorter string is scored whole.
STRETCHES = (5, 8, 12)
THRESHOLD = 0.3

LETTERS = 27  # a to z, and one for all else, which only widens gaps
PAIRS = [(j, k) for k in range(2, SPAN + 1) for j in range(1, k)]
#: Strings whose score a worker remembers.
CACHE_STRINGS = 600_000


def _letter_table() -> np.ndarray:
    """Class of every code point: a letter by its base letter, one of another script by a fixed spread over the classes."""
    import unicodedata

    out = np.full(0x110000, LETTERS - 1, np.uint8)
    for c in range(0x30000):
        letter = chr(c)
        if letter.isalpha():
            base = unicodedata.normalize("NFD", letter.lower())[:1]
            out[c] = ord(base) - 97 if "a" <= base <= "z" else ord(base) * 2654435761 % 2**32 % (LETTERS - 1)
    return out


_TABLE = _letter_table()
#: Norm of a stretch of n letters: the mass of its subsequences; fewer than four letters do not make it smaller.
_NORM = np.array([max(1e-9, sum(DECAY ** (2 * (k + 1)) for i in range(max(n, 4)) for _, k in PAIRS if i + k < max(n, 4))) ** 0.5 for n in range(STRETCHES[-1] + 1)])


def coded(strings: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Letters of all strings with SPAN blanks after each, first position and length of each."""
    joined = ("\0" * SPAN).join(strings) + "\0" * SPAN
    points = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32)
    letters = _TABLE[points].astype(np.int32)
    sizes = np.fromiter(map(len, strings), np.int64, len(strings))
    ends = np.cumsum(sizes + SPAN)
    return letters, ends - sizes - SPAN, sizes


def occurrences(letters: np.ndarray) -> Iterator[tuple[np.ndarray, float, int]]:
    """Triple codes by first position (those that hold a blank are 0), their weight, and how far they reach."""
    n = len(letters) - SPAN
    blank = letters == LETTERS - 1
    for j, k in PAIRS:
        code = (letters[:n] * LETTERS + letters[j : j + n]) * LETTERS + letters[k : k + n]
        yield np.where(blank[:n] | blank[j : j + n] | blank[k : k + n], 0, code + 1), DECAY ** (k + 1), k


def stretch_scores(strings: list[str], weights: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Best normalised kernel machine output over the stretches of every string, and where that stretch begins and ends."""
    if not strings:
        return np.empty(0), np.empty(0, np.int64), np.empty(0, np.int64)
    letters, first, sizes = coded(strings)
    n = len(letters) - SPAN
    gained = {k: np.zeros(n + 1) for _, k in PAIRS}  # by reach: sum over first positions before each place
    for code, w, k in occurrences(letters):
        gained[k][1:] += w * weights[code]
    for k in gained:
        np.cumsum(gained[k], out=gained[k])
    real = np.concatenate([[0], np.cumsum(letters != LETTERS - 1)])
    # whole strings, up to the longest stretch
    length = np.minimum(sizes, STRETCHES[-1])
    whole = sum(g[np.minimum(first + np.maximum(length - k, 0), n)] - g[np.minimum(first, n)] for k, g in gained.items())
    count = real[first + length] - real[first]
    best = np.where(count < 3, 0.0, whole / _NORM[count])
    begin, end = np.zeros(len(strings), np.int64), length.copy()
    room = np.repeat(first + sizes, sizes + SPAN)[:n]  # end of the string at each place
    for w in STRETCHES:
        m = n - w
        if m <= 0:
            break
        value = sum(g[w - k : w - k + m] - g[:m] for k, g in gained.items() if w > k)
        count = real[w : w + m] - real[:m]
        value = np.where((count >= 3) & (np.arange(m) + w <= room[:m]), value / _NORM[count], -np.inf)
        inner = np.nonzero(sizes > w)[0]
        inner = inner[first[inner] < m]
        if not len(inner):
            continue
        stop = np.minimum(first[inner] + sizes[inner] - w + 1, m)
        cuts = np.stack([first[inner], stop], axis=1).ravel()
        top = np.maximum.reduceat(np.append(value, -np.inf), cuts)[::2]
        better = top > best[inner]
        for i in inner[better].tolist() if len(inner) < 20_000 else ():
            a = int(first[i])
            begin[i] = int(np.argmax(value[a : a + int(sizes[i]) - w + 1]))
            end[i] = begin[i] + w
        best[inner] = np.maximum(best[inner], top)
    return best, begin, end


def string_scores(strings: list[str], weights: np.ndarray) -> np.ndarray:
    return stretch_scores(strings, weights)[0]


def best_scores(strings: list[str], weights: np.ndarray) -> np.ndarray:
    """Scores of strings, where those with other characters between letters may also count without them."""
    out = string_scores(strings, weights)
    mixed = [i for i, s in enumerate(strings) if not s.isalpha()]
    if mixed:
        bare = ["".join(c for c in strings[i] if c.isalpha()) for i in mixed]
        out[mixed] = np.maximum(out[mixed], string_scores(bare, weights))
    return out


def features(strings: list[str]) -> np.ndarray:
    """Explicit kernel features, one row a stretch."""
    letters, first, sizes = coded(strings)
    owner = np.repeat(np.arange(len(strings)), sizes + SPAN)[: len(letters) - SPAN]
    out = np.zeros((len(strings), LETTERS**3 + 1), np.float32)
    for code, w, _ in occurrences(letters):
        np.add.at(out, (owner, code), np.float32(w))
    out[:, 0] = 0
    real = np.add.reduceat((letters != LETTERS - 1).astype(np.int64), first) if len(strings) else np.zeros(0, np.int64)
    return out / _NORM[np.minimum(real, STRETCHES[-1])][:, None]


def train_machine(vouched: dict[str, float], negative: list[str], seed: int = 3) -> np.ndarray:
    """Squared-hinge machine in the Nyström space of landmarks, folded into triple weights.

    A positive example counts as much as the evidence for it; those with the most are landmarks.
    """
    rng = np.random.default_rng(seed)
    half = LANDMARKS * 2 // 3
    positive = sorted(vouched, key=lambda s: (-vouched[s], s))
    evidence = np.array([vouched[s] for s in positive])
    pick = lambda xs, k: [xs[i] for i in sorted(rng.permutation(len(xs))[:k])]
    # the latest negatives come first: half of those landmarks are taken from them
    land = features(positive[:half] + pick(negative[: len(positive) * 4], (LANDMARKS - half) // 2) + pick(negative, LANDMARKS - half - (LANDMARKS - half) // 2))
    values, vectors = np.linalg.eigh((land @ land.T).astype(np.float64))
    keep = values > 1e-6 * values.max()
    root = vectors[:, keep] / np.sqrt(values[keep])
    x = np.concatenate([features(part[i : i + 500]) @ land.T for part in (positive, negative) for i in range(0, len(part), 500)]) @ root
    y = np.concatenate([np.ones(len(positive)), -np.ones(len(negative))])
    cost = np.concatenate([0.5 * evidence / evidence.sum(), np.full(len(negative), 0.5 / len(negative))])
    xb = np.column_stack([x, np.full(len(x), 0.3)])
    w = np.zeros(xb.shape[1])
    for _ in range(25):  # Newton steps on the strings inside the margin
        inside = y * (xb @ w) < 1
        a = xb[inside] * cost[inside][:, None]
        step = np.linalg.solve(a.T @ xb[inside] + 1e-4 * np.eye(len(w)), a.T @ y[inside])
        if np.abs(step - w).max() < 1e-6:
            break
        w = step
    fold = land.T @ (root @ w[:-1])
    # the bias is kept apart: scores are compared, and the logistic function has its own
    fold[0] = 0.0
    return fold.astype(np.float32)


@dataclass(frozen=True)
class Model:
    weights: np.ndarray
    logistic: np.ndarray  # of (1, best, second best, number above the margin)
    margin: float


def split_strings(texts: list[str]) -> tuple[np.ndarray, np.ndarray, list[str]]:
    """Offsets per text, string number at each place, and the distinct strings.

    Strings are separated by blanks; four or more single characters in a row, as in a spaced-out
    word, also count as one string, appended to its text.
    """
    lists = pc.utf8_split_whitespace(pa.array(texts, pa.large_string()))
    offsets = np.asarray(lists.offsets)[: len(texts) + 1].astype(np.int64)
    coded_ = lists.values.dictionary_encode()
    index = np.asarray(coded_.indices)
    words = coded_.dictionary.to_pylist()
    single = np.fromiter((len(w) == 1 for w in words), bool, len(words))[index] if len(index) else np.zeros(0, bool)
    if single.any():
        breaks = np.zeros(len(index) + 1, bool)
        breaks[offsets] = True
        edge = np.diff(np.concatenate([[0], single.view(np.int8), [0]]))
        extra: dict[int, list[int]] = {}
        number = {w: i for i, w in enumerate(words)}
        for a, b in zip(np.nonzero(edge == 1)[0], np.nonzero(edge == -1)[0], strict=True):
            cuts = [a, *(i for i in range(a + 1, b) if breaks[i]), b] if b - a >= 4 else []
            for lo, hi in zip(cuts, cuts[1:], strict=False):
                if hi - lo >= 4:
                    w = "".join(words[i] for i in index[lo:hi])
                    if w not in number:
                        number[w] = len(words)
                        words.append(w)
                    extra.setdefault(int(np.searchsorted(offsets, lo, side="right")) - 1, []).append(number[w])
        if extra:
            where = [offsets[d + 1] for d, ws in sorted(extra.items()) for _ in ws]
            index = np.insert(index, where, [w for _, ws in sorted(extra.items()) for w in ws])
            grown = np.zeros(len(texts) + 1, np.int64)
            for d, ws in extra.items():
                grown[d + 1] = len(ws)
            offsets = offsets + np.cumsum(grown)
    return offsets, index, words


def document_inputs(offsets: np.ndarray, at: np.ndarray, margin: float) -> np.ndarray:
    """(1, best, second best, log of 1 + number above the margin) of every text."""
    n = len(offsets) - 1
    out = np.zeros((n, 4))
    out[:, 0] = 1.0
    full = np.nonzero(offsets[1:] > offsets[:-1])[0]
    if len(full):
        begin = offsets[:-1][full]
        best = np.maximum.reduceat(at, begin)
        owner = np.repeat(np.arange(len(full)), (offsets[1:] - offsets[:-1])[full])
        top = np.nonzero(at == best[owner])[0]
        first = np.full(len(full), len(at))
        np.minimum.at(first, owner[top], top)
        rest = at.copy()
        rest[first] = -1.0
        out[full, 1] = np.maximum(best, -1.0)
        out[full, 2] = np.maximum(np.maximum.reduceat(rest, begin), -1.0)
        out[full, 3] = np.log1p(np.add.reduceat((at > margin).astype(np.float64), begin))
    return out


def stretches_of(strings: list[str]) -> list[str]:
    """What of each string is scored: all of it if it is short, else stretches of every length that overlap by half."""
    out: dict[str, None] = {}
    for s in strings:
        if len(s) <= STRETCHES[-1]:
            out[s] = None
        for w in STRETCHES:
            if len(s) > w:
                for a in range(0, len(s) - w + 1, max(1, w // 2)):
                    out[s[a : a + w]] = None
    return list(out)


class Fragments:
    """Letter fragments of one length of every string, as numbers, and where each stands."""

    def __init__(self, strings: list[str], length: int):
        letters, first, sizes = coded(strings)
        n = len(letters) - SPAN
        code, whole = np.zeros(n, np.int64), np.ones(n, bool)
        for k in range(length):
            code = code * LETTERS + letters[k : k + n]
            whole &= letters[k : k + n] != LETTERS - 1
        at = np.nonzero(whole)[0]
        self.code = code[at]
        self.owner = np.searchsorted(first, at, side="right") - 1
        self.place = at - first[self.owner]
        self.begin = np.searchsorted(self.owner, np.arange(len(strings) + 1))

    def of(self, strings: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Fragments of some strings, and whether they stand there at least twice."""
        sizes = self.begin[strings + 1] - self.begin[strings]
        ends = np.cumsum(sizes)
        code, times = np.unique(self.code[np.repeat(self.begin[strings] - ends + sizes, sizes) + np.arange(int(sizes.sum()))], return_counts=True)
        return code, times > 1


def beyond_chance(pos: np.ndarray, neg: np.ndarray, n_pos: int, n_neg: int) -> np.ndarray:
    """How surely each fragment is no chance; nothing where its share is not RATIO times that of clean documents."""
    expected = (neg + 0.5) / (n_neg + 1) * n_pos
    some = np.maximum(pos, 0.5)
    sure = some * np.log(some / expected) - (some - expected) - np.log(max(1, 2 * len(pos)))
    return np.where((pos >= max(2, LEAST_SHARE * n_pos)) & (pos >= RATIO * expected), sure, -np.inf)


def telling_fragments(found: Fragments, strings: list[np.ndarray], y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Fragments that toxic documents hold, or hold at least twice, much more often than clean ones, and how sure that is."""
    held = [found.of(b) for b, toxic in zip(strings, y, strict=True) if toxic]
    every, twice = np.concatenate([c for c, _ in held]), np.concatenate([t for _, t in held])
    code, at, pos = np.unique(every, return_inverse=True, return_counts=True)
    pos2 = np.bincount(at, weights=twice, minlength=len(code))
    often = pos >= max(2, LEAST_SHARE * int(y.sum()))
    code, pos, pos2 = code[often], pos[often], pos2[often]
    neg, neg2 = np.zeros(len(code)), np.zeros(len(code))
    if len(code):
        for b, toxic in zip(strings, y, strict=True):
            if not toxic:
                own, two = found.of(b)
                at = np.minimum(np.searchsorted(code, own), len(code) - 1)
                same = code[at] == own
                neg[at[same]] += 1
                neg2[at[same & two]] += 1
    n_pos, n_neg = int(y.sum()), int((~y).sum())
    sure = np.maximum(beyond_chance(pos, neg, n_pos, n_neg), beyond_chance(pos2, neg2, n_pos, n_neg))
    keep = np.isfinite(sure)
    return code[keep], sure[keep]


def positive_strings(words: list[str], held: list[np.ndarray], y: np.ndarray) -> dict[str, float]:
    """What telling fragments cover of strings in toxic documents (of each string, the surest and those half as sure) and how sure."""
    toxic = np.zeros(len(words), bool)
    for h, is_toxic in zip(held, y, strict=True):
        if is_toxic:
            toxic[h] = True
    ranked = []
    for length in FRAGMENTS:
        found = Fragments(words, length)
        ranked.append((found, *telling_fragments(found, held, y), length))
    # where nothing is beyond chance, the best there is must do
    least = min(0.0, max((float(sure.max()) for _, _, sure, _ in ranked if len(sure)), default=0.0))
    places: dict[int, list[tuple[float, int, int]]] = {}
    for found, code, sure, length in ranked:
        order = np.argsort(code)
        own, how = code[order], sure[order]
        own, how = own[how >= least], how[how >= least]
        if not len(own):
            continue
        at = np.minimum(np.searchsorted(own, found.code), len(own) - 1)
        for i in np.nonzero((own[at] == found.code) & toxic[found.owner])[0].tolist():
            places.setdefault(int(found.owner[i]), []).append((float(how[at[i]]), int(found.place[i]), int(found.place[i]) + length))
    out: dict[str, float] = {}
    for word, spots in places.items():
        top, lo, hi = max(spots)
        for how, a, b in sorted(spots, key=lambda s: -s[0]):
            if how >= top / 2 and a <= hi and b >= lo and max(hi, b) - min(lo, a) <= STRETCHES[-1]:
                lo, hi = min(lo, a), max(hi, b)
        out[words[word][lo:hi]] = max(top - least, 0.0) + 1.0
    return out


def fit(texts: list[str], labels: np.ndarray) -> Model | float:
    """The model, or the rate of label 1 where there is nothing to tell apart."""
    y = np.asarray(labels, bool)
    if not len(y) or y.all() or not y.any():
        return float(y.mean()) if len(y) else 0.0
    seen: dict[tuple[str, bool], None] = dict.fromkeys(zip(texts, y.tolist(), strict=True))
    texts, y = [t for t, _ in seen], np.array([b for _, b in seen])
    offsets, index, words = split_strings([t.lower() for t in texts])
    clean = [w.strip(".,;:!?*$%&#|()[]\"'") for w in words]
    held = [index[a:b] for a, b in zip(offsets, offsets[1:], strict=False)]
    bags = [np.unique(h) for h in held]
    chosen = positive_strings(clean, held, y)
    if not chosen:  # no two toxic documents share anything: all their strings are examples
        chosen = dict.fromkeys(stretches_of([clean[i] for b in (bags[d] for d in np.nonzero(y)[0]) for i in b if len(clean[i]) >= 3]), 1.0)
    if not chosen:
        return float(y.mean())
    seen_in = np.bincount(np.concatenate([bags[d] for d in np.nonzero(~y)[0]]), minlength=len(words))
    rng = np.random.default_rng(5)
    common = np.argsort(-seen_in, kind="stable")[: NEGATIVES // 2]
    others = rng.permutation(np.nonzero(seen_in)[0])[: NEGATIVES // 2]
    negatives = [w for w in stretches_of([clean[i] for i in dict.fromkeys([*common.tolist(), *others.tolist()]) if seen_in[i] and len(clean[i]) >= 3]) if w not in chosen]
    if not negatives:
        return float(y.mean())
    weights = train_machine(chosen, negatives)
    for _ in range(ROUNDS):
        score = string_scores(clean, weights)
        hard = list({clean[i]: None for d in np.nonzero(~y)[0] for i in bags[d][np.argsort(-score[bags[d]])[:2]].tolist() if len(clean[i]) >= 3})
        hard = [s[a:b] for lo in range(0, len(hard), 10_000) for s, a, b in zip(hard[lo : lo + 10_000], *stretch_scores(hard[lo : lo + 10_000], weights)[1:], strict=True)]
        negatives = list(dict.fromkeys([w for w in hard if w not in chosen] + negatives))
        weights = train_machine(chosen, negatives)
    score = best_scores(words, weights)
    at = score[index]
    tops = document_inputs(offsets, at, np.inf)
    ranked = []
    for top in (tops[:, 1], tops[:, 2]):  # the highest string of each text, and the second
        cut = np.unique(top)
        apart = np.searchsorted(np.sort(top[~y]), cut) / (~y).sum() - np.searchsorted(np.sort(top[y]), cut) / y.sum()
        ranked.append((float(apart.max()), float(cut[int(np.argmax(apart))]), top))
    _, upper, top = max(ranked, key=lambda r: r[0])
    # the cut that tells the classes apart best, moved down half way to what clean texts reach, for disguised forms
    lower = top[~y][top[~y] < upper]
    margin = (upper + float(np.quantile(lower, 0.998))) / 2 if len(lower) else upper - 1e-6
    x = document_inputs(offsets, at, margin)
    w = np.zeros(4)
    for _ in range(30):  # ridge-penalised Newton steps
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        h = (x * (p * (1 - p))[:, None]).T @ x + 0.05 * np.eye(4)
        step = np.linalg.solve(h, x.T @ (y - p) - 0.05 * w)
        w = w + step
        if np.abs(step).max() < 1e-7:
            break
    return Model(weights, w, margin)


class Scorer:
    def __init__(self, model: Model):
        self.model, self.known = model, {}

    def __call__(self, texts: list[str]) -> np.ndarray:
        offsets, index, words = split_strings(texts)
        if len(self.known) > CACHE_STRINGS:
            self.known = {}
        new = [w for w in words if w not in self.known]
        if new:
            for i in range(0, len(new), 50_000):
                part = new[i : i + 50_000]
                self.known.update(zip(part, best_scores(part, self.model.weights).tolist(), strict=True))
        at = np.fromiter(map(self.known.__getitem__, words), np.float64, len(words))[index] if len(words) else np.zeros(0)
        x = document_inputs(offsets, at, self.model.margin)
        return 1 / (1 + np.exp(-np.clip(x @ self.model.logistic, -30, 30)))


def _score_batches(shared, name: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        scorer = Scorer(model) if isinstance(model, Model) else None
        for batch in batches:
            texts = ["" if t is None else t for t in batch.column("text").to_pylist()]
            scores, held, begin = [], 0, 0
            for i, t in enumerate([*texts, ""]):
                if i == len(texts) or (held and held + len(t) > 6_000_000):
                    part = texts[begin:i]
                    scores.append(scorer(part) if scorer else np.full(len(part), model))
                    begin, held = i, 0
                held += len(t)
            yield batch.append_column(name, pa.array(np.concatenate(scores) if scores else np.empty(0), pa.float64()))

    return run


#: Name of the added column in rows.
SCORE = "__toxicity"


def held_out(doc_id) -> F.Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def _fit_in_task(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    parts = [b for b in batches if len(b)]
    if parts:
        rows = pd.concat(parts).sort_values(["text", "toxic"], kind="stable")
        yield pd.DataFrame({"model": [pickle.dumps(fit(rows["text"].tolist(), rows["toxic"].to_numpy() > 0))]})


def fitted(docs: DataFrame, labels: DataFrame) -> Model | float:
    """Model from labelled rows outside the held-out fold."""
    marks = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    marks = marks.where(~held_out(F.col("doc_id"))).orderBy(F.xxhash64("doc_id"), "doc_id").limit(TRAIN_DOCS)
    rows = documents_of(docs).join(F.broadcast(marks), "doc_id")
    # in the sample's order, up to the bound in bytes: a window over the sample alone, without the texts
    order = Window.orderBy(F.xxhash64("doc_id"), "doc_id", "size")
    sizes = rows.select("doc_id", F.octet_length("text").alias("size")).withColumn("before", F.sum("size").over(order) - F.col("size"))
    within = sizes.groupBy("doc_id").agg(F.max("before").alias("before")).where(F.col("before") < TRAIN_BYTES).select("doc_id")
    # all tasks look for the sample's rows; the written sample, which is small, goes to one
    sample = through_table(rows.join(F.broadcast(within), "doc_id").select("text", "toxic"), "labelled")
    got = sample.coalesce(1).mapInPandas(_fit_in_task, "model binary").collect()
    forget(sample)
    return pickle.loads(got[0]["model"]) if got else 0.0


def with_scores(docs: DataFrame, model: Model | float, name: str = SCORE) -> DataFrame:
    """All columns of ``docs`` and the score of its text, as ``name``."""
    from pyspark.sql.types import DoubleType, StructType

    shared = docs.sparkSession.sparkContext.broadcast(model)
    return docs.mapInArrow(_score_batches(shared, name), StructType([*docs.schema.fields]).add(name, DoubleType()))


def score_toxicity(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for every document."""
    scored = with_scores(docs.select("doc_id", "text"), fitted(docs, labels))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), F.col(SCORE).alias("score"), (F.col(SCORE) >= THRESHOLD).cast("int").alias("predicted"))


def keep_clean(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of ``docs`` that are not predicted toxic, unchanged."""
    name = free_name(docs, SCORE)
    return with_scores(docs, fitted(docs, labels), name).where(F.col(name) < THRESHOLD).select(docs.columns)
