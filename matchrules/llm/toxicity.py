"""Toxicity: gradient-boosted trees over dense features, with isotonic calibration.

The lexicon (words and word beginnings that mark toxic texts) is learned from a bounded labelled sample; the trees see
each text through a lexicon learned without its fold, and the monotone calibration sees it through trees grown without it.

Defined cases: null and empty texts have all-zero features and are scored like any other; null labels and ids are not
learned from; repeated label rows count once; without both classes every text gets the smoothed share of toxic labels;
repeated document rows are scored once each.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import documents_view, remainder, staged
from .quality import labelled_sample
from .textstats import COMMON, DIGIT, SYMBOL, UPPER, class_counts

MAX_TRAIN_ROWS = 10_000
CUT = 0.5
FOLDS = 4
#: Second-person words of the four languages, and the usual stand-ins for letters.
SECOND_PERSON = frozenset("you your yours yourself u ur du dich dir dein deine ihr euch tu te toi ton ta tes vous votre vos tú usted ustedes vosotros tus".split())
STAND_INS = str.maketrans("013457@$", "oieastas")
_OBFUSCATED = re.compile(r"[^\W\d_][0-9@$*]+[^\W\d_]")
_STRIP = ".,;:!?'\"()[]{}*#$%&|-_<>"
FEATURES = ("log_words", "strong", "strong_rate", "weight", "weight_rate", "best", "second_best", "distinct", "near_you", "you_rate", "upper", "punct", "bang", "symbol", "digit", "obfuscated", "masked", "spread", "weak", "weak_rate")
BEGINNINGS = (4, 5, 6)


def shape(word: str) -> str:
    return word.strip(_STRIP)


def entries(word: str) -> list[str]:
    """The lexicon keys of a word: itself, and its beginnings."""
    return [word, *(f"{word[:k]}-" for k in BEGINNINGS if len(word) > k)]


def _entry_set(text: str) -> set[str]:
    return {e for w in {shape(x) for x in text.lower().split()} if w for e in entries(w)}


@dataclass
class LexiconCounts:
    """In how many distinct toxic and clean texts each entry occurs, by fold; ``counts`` maps an entry to toxic and clean counts by fold."""

    total: np.ndarray
    counts: dict[str, np.ndarray]

    def lexicon(self, without: int | None = None, most: int = 1500, least: int = 3) -> dict[str, float]:
        """Log-odds of the entries that mark toxic texts, learned from all folds but one."""
        used = [f for f in range(self.total.shape[1]) if f != without]
        n0, n1 = self.total[0, used].sum(), self.total[1, used].sum()
        found = []
        for entry, n in self.counts.items():
            b, a = n[:, used].sum(1)
            if a < least:
                continue
            odds = math.log((a + 0.5) / (n1 + 1)) - math.log((b + 0.5) / (n0 + 1))
            share = (a + b) / (n0 + n1)
            gain = 2 * (a * math.log(a / (share * n1)) + (b * math.log(b / (share * n0)) if b else 0))
            if odds >= 1.6 and gain > 12:
                found.append((gain, entry, odds))
        found.sort(key=lambda x: (-x[0], x[1]))
        return {e: o for _, e, o in found[:most]}


def _by_entry(texts: DataFrame, known: frozenset[str] | None = None) -> DataFrame:
    """entry and f0 .. : in how many of ``texts`` (text, fold) each entry, or each of ``known``, occurs."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        met: Counter = Counter()
        for pdf in batches:
            for text, fold in zip(pdf["text"], pdf["fold"], strict=True):
                met.update((e, fold) for e in (_entry_set(text) if known is None else _entry_set(text) & known))
        yield pd.DataFrame([(*k, n) for k, n in met.items()], columns=["entry", "fold", "n"])

    cells = [F.sum(F.when(F.col("fold") == f, F.col("n")).otherwise(0)).alias(f"f{f}") for f in range(FOLDS)]
    return texts.select("text", "fold").mapInPandas(run, "entry string, fold int, n long").groupBy("entry").agg(*cells)


def lexicon_counts(sample: DataFrame, least: int = 3) -> LexiconCounts:
    """Counts over the distinct texts of ``sample`` (text, label, fold), of the entries that at least ``least`` toxic texts have."""
    texts = sample.where(F.length("text") > 0).groupBy("text").agg(F.max("label").alias("label"), F.first("fold").alias("fold"))
    total = np.zeros((2, FOLDS))
    for r in texts.groupBy("label", "fold").count().collect():
        total[r["label"], r["fold"]] = r["count"]
    folds = [f"f{f}" for f in range(FOLDS)]
    counts = {}
    for r in _by_entry(texts.where("label = 1")).where(sum(F.col(f) for f in folds) >= least).collect():
        counts[r["entry"]] = np.array([[0] * FOLDS, [r[f] for f in folds]], float)
    for r in _by_entry(texts.where("label = 0"), frozenset(counts)).collect() if counts else ():
        counts[r["entry"]][0] = [r[f] for f in folds]
    return LexiconCounts(total, counts)


class _Weights(dict):
    """Memo of word weights, emptied when it grows past its bound."""

    def __init__(self, lexicon: dict[str, float]):
        super().__init__()
        self.lexicon = lexicon

    def __missing__(self, word: str) -> float:
        if len(self) > 300_000:
            self.clear()
        plain = shape(word)
        value = 0.0
        for form in {plain, plain.translate(STAND_INS)}:
            if form:
                value = max(value, max(self.lexicon.get(e, 0.0) for e in entries(form)))
        if plain in SECOND_PERSON:
            value = -1.0
        self[word] = value
        return value


def features(text: str | None, weights: _Weights) -> np.ndarray:
    out = np.zeros(len(FEATURES))
    words = text.lower().split() if text else []
    n = len(words)
    if not n:
        return out
    w = np.fromiter(map(weights.__getitem__, words), float, n)
    you = np.flatnonzero(w < 0)
    hits = np.flatnonzero(w > 0)
    strong = hits[w[hits] >= 3.5]
    counts = class_counts(text) / len(text)
    top = sorted((w[i] for i in {words[i]: i for i in strong}.values()), reverse=True)[:2] + [0.0, 0.0]
    near = 0.0
    if len(you) and len(strong):
        at = np.searchsorted(you, strong)
        gap = np.minimum(np.abs(strong - you[np.minimum(at, len(you) - 1)]), np.abs(strong - you[np.maximum(at - 1, 0)]))
        near = float(np.mean(1 / (1 + gap)))
    out[:] = (
        math.log1p(n), len(strong), len(strong) / n, w[strong].sum(), w[strong].sum() / n, top[0], top[1],
        len({words[i] for i in strong}), near, len(you) / n, counts[UPPER], counts[COMMON], text.count("!") / n,
        counts[SYMBOL], counts[DIGIT], len(_OBFUSCATED.findall(text)) / n, text.count("*") / n,
        (strong[-1] - strong[0]) / n if len(strong) else 0.0, w[hits].sum(), w[hits].sum() / n,
    )
    return out


@dataclass
class BoostedTrees:
    """Binary logistic boosting with depth-limited trees over quantile bins."""

    cuts: list[np.ndarray] = field(default_factory=list)
    trees: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = field(default_factory=list)
    base: float = 0.0
    depth: int = 3

    def binned(self, x: np.ndarray) -> np.ndarray:
        return np.column_stack([np.searchsorted(c, x[:, j], side="right") for j, c in enumerate(self.cuts)])

    def raw(self, x: np.ndarray) -> np.ndarray:
        b = self.binned(x)
        return self.base + sum((self._leaf(t, b) for t in self.trees), np.zeros(len(b)))

    def _leaf(self, tree: tuple[np.ndarray, np.ndarray, np.ndarray], b: np.ndarray) -> np.ndarray:
        feature, cut, value = tree
        node = np.zeros(len(b), np.int64)
        for _ in range(self.depth):
            node = 2 * node + 1 + (b[np.arange(len(b)), feature[node]] > cut[node])
        return value[node - (2**self.depth - 1)]

    def fit(self, x: np.ndarray, y: np.ndarray, trees: int = 60, rate: float = 0.15, bins: int = 48, reg: float = 2.0) -> BoostedTrees:
        self.cuts = [np.unique(np.quantile(x[:, j], np.linspace(0.01, 0.99, bins))) for j in range(x.shape[1])]
        b = self.binned(x)
        p0 = (y.sum() + 1) / (len(y) + 2)
        self.base = float(np.log(p0 / (1 - p0)))
        raw = np.full(len(y), self.base)
        for _ in range(trees):
            p = 1 / (1 + np.exp(-raw))
            tree = self._grow(b, y - p, p * (1 - p), rate, reg, bins + 1)
            self.trees.append(tree)
            raw += self._leaf(tree, b)
        return self

    def _grow(self, b: np.ndarray, grad: np.ndarray, hess: np.ndarray, rate: float, reg: float, bins: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        inner = 2**self.depth - 1
        feature, cut = np.zeros(inner, np.int64), np.full(inner, bins + 1)
        node = np.zeros(len(b), np.int64)
        for at in range(inner):
            rows = np.flatnonzero(node == at)
            best = 1e-9
            if len(rows) > 20:
                g, h = grad[rows], hess[rows]
                whole = g.sum() ** 2 / (h.sum() + reg)
                for j in range(b.shape[1]):
                    gs = np.bincount(b[rows, j], g, bins + 1).cumsum()
                    hs = np.bincount(b[rows, j], h, bins + 1).cumsum()
                    gain = gs**2 / (hs + reg) + (gs[-1] - gs) ** 2 / (hs[-1] - hs + reg) - whole
                    k = int(gain[:-1].argmax())
                    if gain[k] > best and hs[k] > 1 and hs[-1] - hs[k] > 1:
                        best, feature[at], cut[at] = gain[k], j, k
            node[rows] = 2 * at + 1 + (b[rows, feature[at]] > cut[at])
        leaf = node - inner
        value = rate * np.bincount(leaf, grad, inner + 1) / (np.bincount(leaf, hess, inner + 1) + reg)
        return feature, cut, value


def isotonic(raw: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Monotone fit by pooling adjacent violators; block centres and their smoothed rates."""
    order = np.argsort(raw, kind="stable")
    blocks: list[list[float]] = []
    for r, t in zip(raw[order], y[order], strict=True):
        blocks.append([float(t), 1.0, float(r)])
        while len(blocks) > 1 and blocks[-2][0] / blocks[-2][1] >= blocks[-1][0] / blocks[-1][1]:
            s, n, c = blocks.pop()
            blocks[-1] = [blocks[-1][0] + s, blocks[-1][1] + n, blocks[-1][2] + c]
    return np.array([c / n for _, n, c in blocks]), np.array([(s + 0.05) / (n + 0.1) for s, n, _ in blocks])


@dataclass
class ToxicityModel:
    lexicon: dict[str, float]
    trees: BoostedTrees | None
    knots: tuple[np.ndarray, np.ndarray] | None
    prior: float

    def score(self, x: np.ndarray) -> np.ndarray:
        if self.trees is None:
            return np.full(len(x), self.prior)
        raw = self.trees.raw(x)
        level = np.interp(raw, *self.knots)
        return np.clip(0.998 * level + 0.001 / (1 + np.exp(-raw)), 0.0, 1.0)


def fit_toxicity(x: np.ndarray, y: np.ndarray, folds: np.ndarray, lexicon: dict[str, float]) -> ToxicityModel:
    """Trees and calibration from the features of each labelled text, which were made by a lexicon without its fold."""
    prior = float((y.sum() + 1) / (len(y) + 2))
    if len(y) < 8 or y.min() == y.max():
        return ToxicityModel({}, None, None, prior)
    trees = BoostedTrees().fit(x, y)
    raw = np.zeros(len(y))
    for f in np.unique(folds):
        own = folds == f
        raw[own] = BoostedTrees().fit(x[~own], y[~own]).raw(x[own]) if not own.all() else trees.raw(x)
    return ToxicityModel(lexicon, trees, isotonic(raw, y), prior)


def train_toxicity(docs: DataFrame, labels: DataFrame, modulus: int = 5, rows: int = MAX_TRAIN_ROWS) -> ToxicityModel:
    """Fit on about ``rows`` labelled texts, whole whatever their length: entries are counted and features made where the
    texts are, and only both reach the driver. Equal texts share a fold."""
    sample = labelled_sample(docs, labels, "toxic", modulus, rows, 7).select("doc_id", "text", "label", F.pmod(F.xxhash64(F.coalesce("text", F.lit("")), F.lit(7)), F.lit(FOLDS)).cast("int").alias("fold"))
    sample = staged(sample, "toxic-sample")
    counts = lexicon_counts(sample)
    lexicons = [counts.lexicon(without=f) for f in range(FOLDS)]

    def measured(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        weights = [_Weights(w) for w in lexicons]
        for pdf in batches:
            yield pdf[["doc_id", "label", "fold"]].assign(x=[features(t, weights[f]).tolist() for t, f in zip(pdf["text"], pdf["fold"], strict=True)])

    got = sample.mapInPandas(measured, "doc_id long, label int, fold int, x array<double>").orderBy(F.xxhash64("doc_id", F.lit(77)), "doc_id", "x").toPandas()
    x = np.array(got["x"].tolist(), float).reshape(len(got), len(FEATURES))
    return fit_toxicity(x, got["label"].to_numpy(int), got["fold"].to_numpy(int), counts.lexicon())


def score_toxicity(docs: DataFrame, model: ToxicityModel, keep: tuple[str, ...] = ("doc_id",), name: str = "toxic_score") -> DataFrame:
    """Columns ``keep`` of ``docs`` and, as ``name``, the score of each whole text."""

    @F.pandas_udf("double")
    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        weights = _Weights(model.lexicon)
        for texts in batches:
            x = np.array([features(t, weights) for t in texts]).reshape(len(texts), len(FEATURES))
            yield pd.Series(model.score(x))

    return docs.select(*[F.col(f"`{c}`") for c in keep], run(F.col("text").cast("string")).alias(name))


def classify_toxicity(docs: DataFrame, labels: DataFrame, modulus: int = 5, cut: float = CUT) -> DataFrame:
    """doc_id, held_out, score and predicted for every row of ``docs``."""
    scored = score_toxicity(documents_view(docs), train_toxicity(docs, labels, modulus))
    return scored.select(
        "doc_id", (remainder(modulus) == 0).alias("held_out"), F.col("toxic_score").alias("score"),
        (F.col("toxic_score") >= cut).cast("int").alias("predicted"),
    )
