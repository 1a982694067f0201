"""Toxicity scores: boosted trees over dense features, calibrated by isotonic regression.

The lexicon is learned from a part of the labelled training rows: whole words
and word beginnings that are found almost only in toxic texts, next to a short
list of plain insults. Features of a text are densities and counts of lexicon
hits, their nearness to second-person words, shares of capitals and
punctuation, and rates of disguised spelling. Trees are fitted on a second part
and the scores made probabilities on a third, so nothing is fitted on the rows
that made its input. The labelled sample is bounded by ``MOST_ROWS``; scoring
runs over every text in one pass without a shuffle.

Rows whose crc32 of the id, as text, leaves 2 modulo 4 are held out and never
looked at. Label, language, source and id are no features.

Defined results: null and empty texts get the score of a text without words;
repeated rows get equal scores; without labels of both kinds the lexicon is the
short list and every score is a fixed function of its hits; other columns are
ignored.
"""

from __future__ import annotations

import math
import re
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hopfold.llm.common import map_batches

#: Most labelled rows that are used for fitting, and most characters of all their texts.
MOST_ROWS = 20_000
#: Characters of all texts of the sample together, as they are held on the driver.
MOST_CHARS = 120_000_000
THRESHOLD = 0.3

# Plain insults, and second-person words of the corpus' languages.
INSULTS = frozenset("idiot idiots moron morons stupid dumb loser losers scum trash garbage pathetic worthless disgusting clown fool jerk imbecile bastard".split())
SECOND_PERSON = frozenset("you your yours yourself u ur du dich dir dein deine ihr euch tu te toi ton ta vous votre vos ti tus usted ustedes vosotros".split())
_LEET = str.maketrans("013457@$!", "oleastasi")
_EDGE = re.compile(r"^[\W_]+|[\W_]+$")
_INSIDE = re.compile(r"[\W_]+")
_RUN = re.compile(r"(.)\1{2,}")

FEATURES = ("hits", "hit_density", "starts", "start_density", "insults", "near_you", "you_density", "capitals", "shouted", "marks", "exclaims", "symbols", "disguised", "stretched", "log_words", "word_length")
#: Features of which more never lowers a score.
RISING = frozenset(FEATURES.index(f) for f in ("hits", "hit_density", "starts", "start_density", "insults", "near_you", "disguised"))
NEAR = 6


@dataclass
class Lexicon:
    words: frozenset[str] = INSULTS
    starts: frozenset[str] = frozenset()
    lengths: tuple[int, ...] = ()
    remembered: dict[str, tuple[int, int]] = field(default_factory=dict, repr=False)

    def code(self, token: str) -> tuple[int, int]:
        """(kind bits, letters): 1 hit, 2 beginning, 4 insult, 8 second person, 16 all capitals, 32 disguised, 64 stretched."""
        got = self.remembered.get(token)
        if got is None:
            if len(self.remembered) >= 200_000:
                self.remembered.clear()
            got = self.remembered[token] = self._code(token)
        return got

    def _code(self, token: str) -> tuple[int, int]:
        core = _EDGE.sub("", token)
        low = core.lower()
        bits = 0
        if low in self.words:
            bits |= 1
        if low in INSULTS:
            bits |= 4
        if any(low[:n] in self.starts for n in self.lengths if len(low) >= n):
            bits |= 2
        if low in SECOND_PERSON:
            bits |= 8
        if len(core) > 1 and core.isupper():
            bits |= 16
        if not bits & 5 and core and not core.isalpha():
            plain = _INSIDE.sub("", low.translate(_LEET))
            if plain in INSULTS or plain in self.words:
                bits |= 32
        if _RUN.search(low):
            bits |= 64
            if _RUN.sub(r"\1", low) in INSULTS:
                bits |= 32
        return bits, len(core)


_UPPER = re.compile(r"[A-ZÀ-ÖØ-Þ]")
_SYMBOL = re.compile(r"[#*$%&|<>@]")


def features(text: str | None, lexicon: Lexicon) -> list[float]:
    tokens = (text or "").split()
    n = len(tokens)
    if not n:
        return [0.0] * len(FEATURES)
    codes = list(map(lexicon.code, tokens))
    bits = [b for b, _ in codes]
    letters = sum(k for _, k in codes)
    hits, yous, starts, insults, shouted, disguised, stretched = [], [], 0, 0, 0, 0, 0
    if any(bits):
        for at, b in enumerate(bits):
            if b:
                if b & 33:
                    hits.append(at)
                if b & 8:
                    yous.append(at)
                starts += b >> 1 & 1
                insults += b >> 2 & 1
                shouted += b >> 4 & 1
                disguised += b >> 5 & 1
                stretched += b >> 6 & 1
    near = 0
    if hits and yous:
        y = np.array(yous)
        k = np.searchsorted(y, hits)
        gap = np.minimum(np.abs(y[np.minimum(k, len(y) - 1)] - hits), np.abs(y[np.maximum(k - 1, 0)] - hits))
        near = int((gap <= NEAR).sum())
    length = max(1, letters)
    capitals = len(_UPPER.findall(text))
    marks = sum(map(text.count, ".,;:!?"))
    exclaims = text.count("!") + text.count("?")
    symbols = len(_SYMBOL.findall(text))
    return [
        min(len(hits), 50), len(hits) / n, min(starts, 50), starts / n, min(insults, 50), near / n, len(yous) / n, capitals / length, shouted / n,
        marks / n, exclaims / n, symbols / n, disguised / n, stretched / n, math.log1p(n), letters / n,
    ]


def learn_lexicon(texts: list[str], labels: list[int], start_lengths: tuple[int, ...] = (4, 5, 6, 7)) -> Lexicon:
    """Words and beginnings that are found in toxic texts almost only, counted once a text and once for each distinct text."""
    seen: set[str] = set()
    counts: dict[int, tuple[Counter, Counter]] = {0: (Counter(), Counter()), 1: (Counter(), Counter())}
    totals = [0, 0]
    for text, label in zip(texts, labels, strict=True):
        if text in seen:
            continue
        seen.add(text)
        totals[label] += 1
        words = {_EDGE.sub("", t).lower() for t in text.split()}
        counts[label][0].update(words)
        counts[label][1].update({w[:n] for w in words for n in start_lengths if len(w) > n})
    if not all(totals):
        return Lexicon()
    least = max(3, math.ceil(0.02 * totals[1]))

    def telling(k: int, times: float) -> set[str]:
        toxic, clean = counts[1][k], counts[0][k]
        return {w for w, c in toxic.items() if w and c >= least and (c / totals[1]) >= times * (clean[w] + 0.5) / totals[0]}

    words, starts = telling(0, 25), telling(1, 12)
    short: set[str] = set()
    for s in sorted(starts, key=len):
        if not any(s[:n] in short for n in start_lengths if n < len(s)):
            short.add(s)
    return Lexicon(frozenset(words | INSULTS), frozenset(short), tuple(sorted({len(s) for s in short})))


# ---------------------------------------------------------------- boosted trees


@dataclass
class Trees:
    """Additive model of small regression trees; each is (feature, cut, left, right, value) arrays, leaves with feature -1."""

    base: float
    trees: list[tuple[np.ndarray, ...]]

    def raw(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.base)
        rows = np.arange(len(x))
        for feature, cut, left, right, value in self.trees:
            at = np.zeros(len(x), np.int32)
            while True:
                f = feature[at]
                inner = f >= 0
                if not inner.any():
                    break
                go = x[rows, np.maximum(f, 0)] <= cut[at]
                at = np.where(inner, np.where(go, left[at], right[at]), at)
            out += value[at]
        return out


def fit_trees(x: np.ndarray, y: np.ndarray, rounds: int = 80, depth: int = 3, rate: float = 0.15, bins: int = 64, least: float = 3.0, ridge: float = 1.0) -> Trees:
    """Logistic boosting with histograms of ``bins`` quantile cuts."""
    share = min(max(y.mean(), 1e-3), 1 - 1e-3)
    base = math.log(share / (1 - share))
    cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(x.shape[1])]
    binned = np.stack([np.searchsorted(c, x[:, j], side="left") for j, c in enumerate(cuts)], axis=1)
    f = np.full(len(y), base)
    trees = []
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-f))
        g, h = p - y, np.maximum(p * (1 - p), 1e-6)
        tree: list[list] = []

        def grow(rows: np.ndarray, level: int, tree=tree, g=g, h=h) -> int:
            me = len(tree)
            gs, hs = g[rows].sum(), h[rows].sum()
            tree.append([-1, 0.0, -1, -1, -rate * gs / (hs + ridge)])
            best = (1e-6, None, None)
            if level < depth and hs >= 2 * 0.25:
                for j, c in enumerate(cuts):
                    if not len(c):
                        continue
                    k = binned[rows, j]
                    gl = np.cumsum(np.bincount(k, g[rows], len(c) + 1))[:-1]
                    hl = np.cumsum(np.bincount(k, h[rows], len(c) + 1))[:-1]
                    nl = np.cumsum(np.bincount(k, minlength=len(c) + 1))[:-1]
                    gain = gl**2 / (hl + ridge) + (gs - gl) ** 2 / (hs - hl + ridge) - gs**2 / (hs + ridge)
                    gain[(nl < least) | (len(rows) - nl < least)] = -1
                    if j in RISING:
                        gain[gl / (hl + ridge) < (gs - gl) / (hs - hl + ridge)] = -1
                    at = int(gain.argmax())
                    if gain[at] > best[0]:
                        best = (gain[at], j, at)
            if best[1] is not None:
                j, at = best[1], best[2]
                goes = binned[rows, j] <= at
                tree[me][:2] = [j, cuts[j][at]]
                tree[me][2] = grow(rows[goes], level + 1)
                tree[me][3] = grow(rows[~goes], level + 1)
            return me

        grow(np.arange(len(y)), 0)
        columns = list(zip(*tree, strict=True))
        arrays = (np.array(columns[0], np.int32), np.array(columns[1]), np.array(columns[2], np.int32), np.array(columns[3], np.int32), np.array(columns[4]))
        trees.append(arrays)
        f = f + Trees(0.0, [arrays]).raw(x)
    return Trees(base, trees)


def fit_isotonic(score: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Non-decreasing steps (score, probability) by pooling adjacent violators; ends are pulled in by half a row."""
    order = np.argsort(score, kind="stable")
    blocks: list[list[float]] = []  # weight, sum, last score
    for s, v in zip(score[order], y[order], strict=True):
        if blocks and blocks[-1][2] == s:
            blocks[-1][0] += 1
            blocks[-1][1] += v
        else:
            blocks.append([1.0, float(v), float(s)])
        while len(blocks) > 1 and blocks[-2][1] / blocks[-2][0] >= blocks[-1][1] / blocks[-1][0]:
            w, t, s2 = blocks.pop()
            blocks[-1][0] += w
            blocks[-1][1] += t
            blocks[-1][2] = s2
    at = np.array([b[2] for b in blocks])
    p = np.array([(b[1] + 0.25) / (b[0] + 0.5) if b[1] in (0.0, b[0]) else b[1] / b[0] for b in blocks])
    return at, np.maximum.accumulate(p)


@dataclass
class Model:
    lexicon: Lexicon
    trees: Trees | None = None
    steps: tuple[np.ndarray, np.ndarray] | None = None

    def score(self, x: np.ndarray) -> np.ndarray:
        if self.trees is None:
            return 1 - 0.98 * np.exp(-x[:, 0] - x[:, 2])
        raw = self.trees.raw(x)
        at, p = self.steps
        spot = np.interp(raw, at, p)
        return np.clip(0.98 * spot + 0.02 / (1 + np.exp(-raw)), 0.0, 1.0)


def fit(texts: list[str], labels: list[int], seed: int = 11) -> Model:
    """Lexicon on a half of the distinct texts, trees on three tenths, calibration on the rest."""
    part = [zlib.crc32(t.encode("utf-8", "surrogatepass"), seed) % 10 for t in texts]
    pick = lambda a, b: [k for k, p in enumerate(part) if a <= p < b]
    lex = pick(0, 5)
    lexicon = learn_lexicon([texts[k] for k in lex], [labels[k] for k in lex])
    x = {name: np.array([features(texts[k], lexicon) for k in rows]).reshape(-1, len(FEATURES)) for name, rows in (("trees", pick(5, 8)), ("steps", pick(8, 10)))}
    y = {name: np.array([labels[k] for k in rows], float) for name, rows in (("trees", pick(5, 8)), ("steps", pick(8, 10)))}
    if any(not len(v) or v.min() == v.max() for v in y.values()):
        return Model(lexicon)
    trees = fit_trees(x["trees"], y["trees"])
    return Model(lexicon, trees, fit_isotonic(trees.raw(x["steps"]), y["steps"]))


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def training_rows(docs: DataFrame, labels: DataFrame, most: int = MOST_ROWS, most_chars: int = MOST_CHARS) -> tuple[list[str], list[int]]:
    """At most ``most`` labelled rows outside the held-out part, by smallest hash of the id; a text that would take them over ``most_chars`` is passed over."""
    marked = labels.where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    chosen = marked.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)
    rows = docs.where("text is not null").select("doc_id", F.col("text").cast("string").alias("text")).join(F.broadcast(chosen), "doc_id")
    texts, marks, size = [], [], 0
    for r in rows.where(F.length("text") <= most_chars).orderBy(F.xxhash64("doc_id"), "doc_id", F.xxhash64("text")).toLocalIterator():
        if size + len(r["text"]) > most_chars:
            continue
        size += len(r["text"])
        texts.append(r["text"])
        marks.append(int(r["toxic"]))
    return texts, marks


def scores(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """(doc_id, held_out, score, predicted), one row per document row."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sent.value
        for batch in batches:
            x = np.array([features(t.as_py(), m.lexicon) for t in batch.column(1)]).reshape(-1, len(FEATURES))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(m.score(x), pa.float64())], names=["doc_id", "score"])

    rows = map_batches(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), run, "doc_id long, score double")
    return rows.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def toxicity(docs: DataFrame, labels: DataFrame, most: int = MOST_ROWS) -> DataFrame:
    """Fit on the labelled training rows and score every document."""
    return scores(docs, fit(*training_rows(docs, labels, most)))
