"""Language ID: interpolated Kneser-Ney character models, one per language, in sorted hash arrays.

Texts are lower-cased letters with single spaces between runs. Four-letter windows are packed exactly into 64 bits and
mixed by a one-to-one hash; each order keeps one sorted array of hashes with a row of log-probabilities, one per
language, already interpolated with all lower orders, and each context its back-off weights. The language with the lowest
cross-entropy per letter wins; a rejection limit for each language comes from texts that weren't counted.

Defined cases: null texts and texts without a letter get `und` and score 0; null languages, and null ids' rows like all
others by their remainder, are handled as given; repeated rows count and are scored as often as they stand; with nothing
to learn from every text gets `und`; letters beyond the basic plane share one symbol, other symbols there (such as emoji) are
no letters; of more than LANGUAGES distinct languages the most frequent ones are learned.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import remainder
from .textstats import code_points

ORDER = 4
ROWS_PER_LANGUAGE = 1500
#: Most languages that are learned: the models have a column for each.
LANGUAGES = 1000
_LETTER: list[np.ndarray] = []


def letters_of(text: str) -> np.ndarray:
    """Code points of the lower-cased letters, with one space for each run of anything else; empty without letters."""
    if not _LETTER:
        _LETTER.append(np.fromiter((chr(c).isalpha() for c in range(0x10000)), bool, 0x10000))
    codes = code_points(text.lower())
    beyond = codes > 0xFFFF
    keep = _LETTER[0][np.where(beyond, 0, codes)]
    if beyond.any():
        kinds, at = np.unique(codes[beyond], return_inverse=True)
        keep[beyond] = np.fromiter((chr(c).isalpha() for c in kinds.tolist()), bool, len(kinds))[at]
        codes = np.where(beyond, 0xE000, codes)
    if not keep.any():
        return np.zeros(0, np.uint64)
    codes = np.where(keep, codes, 32)
    space = codes == 32
    drop = np.zeros(len(codes), bool)
    drop[1:] = space[1:] & space[:-1]
    return codes[~drop].astype(np.uint64)


def windows(codes: np.ndarray) -> np.ndarray:
    """The packed windows of ORDER symbols that end at each symbol, after a start of spaces."""
    padded = np.concatenate([np.full(ORDER - 1, 32, np.uint64), codes])
    out = padded[: len(codes)].copy()
    for k in range(1, ORDER):
        out = (out << np.uint64(16)) | padded[k : k + len(codes)]
    return out


def mixed(keys: np.ndarray) -> np.ndarray:
    """A one-to-one 64-bit hash."""
    x = keys.astype(np.uint64)
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(31))) * np.uint64(0x7FB5D329728EA185)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x81DADEF4BC2DD44D)
    return x ^ (x >> np.uint64(33))


@dataclass
class Level:
    """One order: sorted hashes, and a row of values per language."""

    hashes: np.ndarray
    rows: np.ndarray

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if not len(self.hashes):
            return np.zeros(len(keys), np.int64), np.zeros(len(keys), bool)
        wanted = mixed(keys)
        at = np.minimum(np.searchsorted(self.hashes, wanted), len(self.hashes) - 1)
        return at, self.hashes[at] == wanted


def _level(keys: np.ndarray, rows: np.ndarray) -> Level:
    hashes = mixed(keys)
    order = np.argsort(hashes)
    return Level(hashes[order], rows[order].astype(np.float32))


@dataclass
class LanguageModels:
    languages: list[str]
    probs: list[Level]  # order 1 first
    backoff: list[Level]  # contexts of 0 .. ORDER-1 symbols
    floor: float
    limits: np.ndarray  # of each language: mean and deviation of held-back texts' cross-entropy

    def log_probs(self, keys: np.ndarray) -> np.ndarray:
        """Natural log-probability, by language, of the last symbol of each packed window."""
        return self._order(keys, ORDER)

    def _order(self, keys: np.ndarray, order: int) -> np.ndarray:
        if order == 0:
            return np.full((len(keys), len(self.languages)), self.floor, np.float32)
        keys = keys & np.uint64(0xFFFFFFFFFFFFFFFF >> (64 - 16 * order))
        at, hit = self.probs[order - 1].find(keys)
        out = np.empty((len(keys), len(self.languages)), np.float32)
        out[hit] = self.probs[order - 1].rows[at[hit]]
        if not hit.all():
            miss = keys[~hit]
            low = self._order(miss, order - 1)
            at, known = self.backoff[order - 1].find(miss >> np.uint64(16))
            low[known] += self.backoff[order - 1].rows[at[known]]
            out[~hit] = low
        return out

    def entropies(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """Cross-entropy per symbol of every text by language, and the number of symbols (0: no letter)."""
        codes = [letters_of(t) if isinstance(t, str) and t else np.zeros(0, np.uint64) for t in texts]
        sizes = np.array([len(c) for c in codes], np.int64)
        out = np.zeros((len(texts), len(self.languages)))
        begin = 0
        while begin < len(codes):  # blocks of about two million symbols
            end, total = begin, 0
            while end < len(codes) and (end == begin or total + sizes[end] <= 2_000_000):
                total += sizes[end]
                end += 1
            if total:
                keys, which = np.unique(np.concatenate([windows(c) for c in codes[begin:end]]), return_inverse=True)
                table = self.log_probs(keys)
                filled = np.flatnonzero(sizes[begin:end])
                starts = np.concatenate([[0], np.cumsum(sizes[begin:end])[:-1]])[filled]
                for k in range(len(self.languages)):
                    out[begin + filled, k] = -np.add.reduceat(table[which, k].astype(np.float64), starts) / sizes[begin:end][filled]
            begin = end
        return out, sizes

    def decide(self, texts: list[str | None]) -> pd.DataFrame:
        """lang_pred, score, entropy and rejected of every text."""
        if not self.languages:
            n = len(texts)
            return pd.DataFrame({"lang_pred": ["und"] * n, "score": [0.0] * n, "entropy": [0.0] * n, "rejected": [True] * n})
        h, n = self.entropies(texts)
        best = h.argmin(1)
        low = h[np.arange(len(h)), best]
        weight = np.minimum(n, 60)[:, None]
        share = 1 / np.exp(-(h - low[:, None]) * weight).sum(1)
        mean, sd = self.limits[best, 0], self.limits[best, 1]
        excess = np.maximum(0, (low - mean) / (sd + 1 / np.sqrt(np.maximum(n, 1))) - 4)
        empty = n == 0
        return pd.DataFrame({
            "lang_pred": np.where(empty, "und", np.array(self.languages, object)[best]),
            "score": np.where(empty, 0.0, share * np.exp(-excess / 4)), "entropy": np.where(empty, 0.0, low), "rejected": empty | (excess > 0),
        })


def _sums(keys: np.ndarray, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    unique, at = np.unique(keys, return_inverse=True)
    return unique, np.bincount(at, values, len(unique))


def fit_models(counts: dict[str, tuple[np.ndarray, np.ndarray]]) -> LanguageModels:
    """Models from the counts of packed windows by language.

    The highest order uses plain counts, lower ones the number of different symbols seen before; the discount of an order
    is n1 / (n1 + 2 n2) of its counts of one and two."""
    names = sorted(counts)
    alphabet = {int(c) for keys, _ in counts.values() for c in np.unique(keys & np.uint64(0xFFFF))}
    floor = -float(np.log(len(alphabet) + 2))
    per_language = []
    for name in names:
        keys, n = counts[name]
        orders = [(keys, n.astype(float))]
        for k in range(ORDER - 1, 0, -1):
            higher = orders[0][0]
            orders.insert(0, _sums(higher & np.uint64(0xFFFFFFFFFFFFFFFF >> (64 - 16 * k)), np.ones(len(higher))))
        stats = []
        for keys_k, n_k in orders:
            n1, n2 = np.count_nonzero(n_k == 1), np.count_nonzero(n_k == 2)
            discount = min(max(n1 / (n1 + 2 * n2), 0.1), 0.95) if n1 + n2 else 0.5
            context, at = np.unique(keys_k >> np.uint64(16), return_inverse=True)
            total = np.bincount(at, n_k, len(context))
            kinds = np.bincount(at, minlength=len(context))
            stats.append((keys_k, np.maximum(n_k - discount, 0) / total[at], context, discount * kinds / total))
        per_language.append(stats)
    model = LanguageModels(names, [], [], floor, np.tile([0.0, 1.0], (max(len(names), 1), 1)))
    for k in range(1, ORDER + 1):
        union = np.unique(np.concatenate([s[k - 1][0] for s in per_language])) if names else np.zeros(0, np.uint64)
        lower = np.exp(model._order(union, k - 1).astype(float))
        context_union = np.unique(np.concatenate([s[k - 1][2] for s in per_language])) if names else union
        weights = np.ones((len(context_union), len(names)))
        rows = np.zeros((len(union), len(names)))
        for j, stats in enumerate(per_language):
            keys_k, own, context, weight = stats[k - 1]
            weights[np.searchsorted(context_union, context), j] = weight
            rows[np.searchsorted(union, keys_k), j] = own
        rows += weights[np.searchsorted(context_union, union >> np.uint64(16))] * lower if len(union) else 0
        model.probs.append(_level(union, np.log(np.maximum(rows, 1e-12))))
        model.backoff.append(_level(context_union, np.log(np.maximum(weights, 1e-12))))
    return model


def _training_rows(docs: DataFrame, modulus: int, left_out: int, rows: int) -> DataFrame:
    """Bounded, hash-chosen rows of each language, among those whose remainder is not ``left_out``; fold 0 is held back."""
    known = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & (remainder(modulus) != left_out))
    known = known.select("doc_id", "text", F.col("lang").cast("string").alias("lang"))
    share = known.groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(LANGUAGES)
    share = share.select(F.col("lang").alias("name"), (F.lit(float(rows)) / F.col("count") * (1 << 30)).cast("long").alias("cut"))
    draw = F.pmod(F.xxhash64("doc_id", F.lit(10)), F.lit(1 << 30))
    # one row for each language: the side that is broadcast has at most LANGUAGES rows
    chosen = known.join(F.broadcast(share), (F.col("lang") == F.col("name")) & (draw < F.col("cut")))
    return chosen.select("doc_id", "text", "lang", F.pmod(F.xxhash64("doc_id", F.lit(11)), F.lit(5)).cast("int").alias("fold"))


def _count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for pdf in batches:
        for lang, part in pdf.groupby("lang"):
            found = [windows(c) for t in part["text"] if len(c := letters_of(t))]
            if found:
                keys, n = np.unique(np.concatenate(found), return_counts=True)
                yield pd.DataFrame({"lang": lang, "gram": keys.view(np.int64), "n": n})


def train_languages(docs: DataFrame, modulus: int = 3, left_out: int = 1, rows: int = ROWS_PER_LANGUAGE) -> LanguageModels:
    chosen = _training_rows(docs, modulus, left_out, rows)
    counted = chosen.where("fold != 0").mapInPandas(_count, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n")).toPandas()
    counts = {str(lang): (k := np.argsort(g["gram"].to_numpy().view(np.uint64)), g["gram"].to_numpy().view(np.uint64)[k], g["n"].to_numpy()[k])[1:] for lang, g in counted.groupby("lang")}
    model = fit_models(counts)
    if not model.languages:
        return model

    def measure(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            h, n = model.entropies(pdf["text"].tolist())
            own = np.array([model.languages.index(x) if x in model.languages else -1 for x in pdf["lang"]])
            keep = (own >= 0) & (n > 0)
            yield pd.DataFrame({"lang": pdf["lang"][keep], "h": h[np.arange(len(h)), own][keep]})

    held = chosen.where("fold = 0").mapInPandas(measure, "lang string, h double").groupBy("lang").agg(F.avg("h").alias("mean"), F.stddev_samp("h").alias("sd")).collect()
    for r in held:
        model.limits[model.languages.index(r["lang"])] = (r["mean"], max(r["sd"] or 0.2, 0.02))
    return model


def identify(docs: DataFrame, model: LanguageModels, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Columns ``keep``, lang_pred, score, entropy and rejected for every row."""

    @F.pandas_udf("lang_pred string, score double, entropy double, rejected boolean")
    def run(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        for texts in batches:
            yield model.decide(texts.tolist())

    return docs.select(*keep, run(F.col("text").cast("string")).alias("found")).select(*keep, "found.*")


def identify_all(docs: DataFrame, modulus: int = 3, left_out: int = 1) -> DataFrame:
    """doc_id, held_out, lang_pred, score (and entropy, rejected) for every row of ``docs``."""
    found = identify(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), train_languages(docs, modulus, left_out))
    return found.select("doc_id", (remainder(modulus) == left_out).alias("held_out"), "lang_pred", "score", "entropy", "rejected")
