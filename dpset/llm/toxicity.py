"""Toxicity scores: gradient-boosted trees over dense text features, calibrated by isotonic regression.

Features per document: densities of a lexicon learned from labelled rows (whole words, and word beginnings for
inflected and compounded forms), a small seed lexicon, nearness of lexicon hits to second-person words, rates of
capitals, punctuation, obfuscated and stretched words, and length. Nothing else enters a score.

Defined results: a null text counts as empty; an empty text gets the score of its (zero) features; an empty table
gives an empty result; without labels of both classes every score is the share of positive labels (0 if none);
repeated rows get equal scores; extra columns are ignored.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from dpset.llm.common import arrow, crc_fold, slices, small_batches

#: A seed lexicon of plain insults, and second-person words of the corpus languages.
SEED_WORDS = frozenset({"idiot", "moron", "stupid", "scum", "trash", "worthless", "pathetic", "loser", "clown", "disgusting"})
SECOND_PERSON = frozenset({"you", "your", "you're", "yours", "u", "ur", "tu", "te", "toi", "ton", "ta", "vous", "votre", "du", "dich", "dir", "dein", "deine", "ihr", "euch", "tú", "ti", "usted", "ustedes", "vosotros"})
LEET = str.maketrans({"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a", "$": "s", "!": "i"})

PREFIXES = (4, 5, 6, 7)
N_FEATURES = 17
_STRIP = ".,;:!?\"'()[]{}*#%&<>|-_"
_PUNCT = re.compile(r"[^\w\s]")
_UPPER = re.compile(r"[A-ZÀ-ÖØ-Þ]")
_STRETCH = re.compile(r"(\w)\1\1")
_INSIDE = re.compile(r"[^\W\d_][\d@$*!.\-_]+[^\W\d_]")


def plain(word: str) -> str:
    """A word without outer punctuation; inside a word, digits and signs that stand for letters are read as letters."""
    w = word.strip(_STRIP)
    if w.isalpha() or not w:
        return w
    if _INSIDE.search(w):
        return re.sub(r"[^\w]|_|\d", "", w.translate(LEET))
    return w


def units(word: str) -> list[str]:
    """What the lexicon may hold of a word: the word, and its beginnings."""
    return ["=" + word, *(f"^{word[:k]}" for k in PREFIXES if len(word) > k)]


@dataclass
class Lexicon:
    """Units with their log odds. word(w) gives (strongest log odds among its units, seed hit), memoised per worker."""

    odds: dict[str, float]
    memo: dict[str, tuple[float, bool]] = field(default_factory=dict)

    def word(self, raw: str) -> tuple[float, bool]:
        hit = self.memo.get(raw)
        if hit is None:
            w = plain(raw)
            hit = (max((self.odds.get(u, 0.0) for u in units(w)), default=0.0) if w else 0.0, w in SEED_WORDS)
            if len(self.memo) > 500_000:
                self.memo.clear()
            self.memo[raw] = hit
        return hit


def features(text: str | None, lexicon: Lexicon) -> list[float]:
    text = text or ""
    low = text.lower().split()
    n = len(low)
    if not n:
        return [0.0] * N_FEATURES
    word = lexicon.word
    scored = [word(w) for w in low]
    odds = [s[0] for s in scored]
    at = [i for i, x in enumerate(scored) if x[0] > 0 or x[1]]
    strong = sum(x > 2.0 for x in odds)
    near = 0
    if at:
        person = {i for i, w in enumerate(low) if w.strip(_STRIP) in SECOND_PERSON}
        if person:
            near = sum(any(j in person for j in range(i - 5, i + 6)) for i in at)
    letters = max(1, len(text))
    distinct = Counter(low)
    seed = sum(s[1] for s in scored)
    return [
        float(np.log1p(n)), seed / n, float(min(seed, 50)), sum(odds) / n, float(min(sum(odds), 200.0)), strong / n, float(min(strong, 50)), float(len({low[i] for i in at})), max(odds), near / n, float(min(near, 20)),
        len(_UPPER.findall(text)) / letters, len(_PUNCT.findall(text)) / letters, text.count("!") / letters, len(_INSIDE.findall(text)) / n, len(_STRETCH.findall(text)) / n, len(distinct) / n,
    ]


# -- trees -----------------------------------------------------------------------------------------


@dataclass
class Boosted:
    """Binary log-loss boosting with depth-limited trees over quantile bins."""

    cuts: list[np.ndarray]
    prior: float
    trees: list[tuple[list[int], list[int], list[float]]]
    rate: float

    def margin(self, x: np.ndarray) -> np.ndarray:
        bins = np.stack([np.searchsorted(c, x[:, j], side="right") for j, c in enumerate(self.cuts)], axis=1) if len(x) else np.zeros((0, len(self.cuts)), int)
        out = np.full(len(x), self.prior)
        for tree in self.trees:
            out += self.rate * _leaf_values(*tree, bins)
        return out


def boost(x: np.ndarray, y: np.ndarray, rounds: int = 60, depth: int = 3, rate: float = 0.15, n_bins: int = 32, least: int = 8) -> Boosted:
    cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, n_bins + 1)[1:-1])) for j in range(x.shape[1])]
    bins = np.stack([np.searchsorted(c, x[:, j], side="right") for j, c in enumerate(cuts)], axis=1)
    p = min(max(y.mean(), 1e-3), 1 - 1e-3)
    model = Boosted(cuts, float(np.log(p / (1 - p))), [], rate)
    margin = np.full(len(y), model.prior)
    width = max(len(c) for c in cuts) + 1
    for _ in range(rounds):
        prob = 1 / (1 + np.exp(-margin))
        grad, hess = y - prob, np.maximum(prob * (1 - prob), 1e-6)
        size = 2 ** (depth + 1) - 1
        feature, cut, value = [-1] * size, [0] * size, [0.0] * size
        members = {0: np.arange(len(y))}
        for node in range(size):
            rows = members.pop(node, None)
            if rows is None or not len(rows):
                continue
            g, h = grad[rows].sum(), hess[rows].sum()
            value[node] = float(g / (h + 1.0))
            if 2 * node + 2 >= size or len(rows) < 2 * least:
                continue
            best = (1e-6, -1, 0)
            for j in range(x.shape[1]):
                b = bins[rows, j]
                cg, ch, cn = (np.cumsum(np.bincount(b, w, width))[:-1] for w in (grad[rows], hess[rows], None))
                gain = cg**2 / (ch + 1) + (g - cg) ** 2 / (h - ch + 1) - g**2 / (h + 1)
                gain[(cn < least) | (len(rows) - cn < least)] = -1
                k = int(gain.argmax())
                if gain[k] > best[0]:
                    best = (float(gain[k]), j, k)
            if best[1] >= 0:
                feature[node], cut[node] = best[1], best[2]
                right = bins[rows, best[1]] > best[2]
                members[2 * node + 1], members[2 * node + 2] = rows[~right], rows[right]
        model.trees.append((feature, cut, value))
        margin = margin + rate * _leaf_values(feature, cut, value, bins)
    return model


def _leaf_values(feature: list[int], cut: list[int], value: list[float], bins: np.ndarray) -> np.ndarray:
    f, c, v = np.array(feature), np.array(cut), np.array(value)
    node, rows = np.zeros(len(bins), dtype=int), np.arange(len(bins))
    for _ in range(int(np.log2(len(f) + 1)) - 1):
        node = np.where(f[node] >= 0, 2 * node + 1 + (bins[rows, np.maximum(f[node], 0)] > c[node]), node)
    return v[node]


def isotonic(margin: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pool adjacent violators; returns the knots (margin, probability) for linear interpolation."""
    order = np.argsort(margin, kind="stable")
    blocks: list[list[float]] = []
    for m, t in zip(margin[order], y[order], strict=True):
        blocks.append([float(t), 1.0, float(m), float(m)])
        while len(blocks) > 1 and blocks[-2][0] / blocks[-2][1] >= blocks[-1][0] / blocks[-1][1]:
            s, n, _, hi = blocks.pop()
            blocks[-1] = [blocks[-1][0] + s, blocks[-1][1] + n, blocks[-1][2], hi]
    xs = np.array([v for b in blocks for v in (b[2], b[3])])
    ps = np.array([b[0] / b[1] for b in blocks for _ in (0, 1)])
    return xs, ps


@dataclass
class ToxicityModel:
    odds: dict[str, float]
    trees: Boosted | None
    knots: tuple[np.ndarray, np.ndarray] | None
    prior: float

    def score(self, texts: list[str | None], lexicon: Lexicon) -> np.ndarray:
        if self.trees is None:
            return np.full(len(texts), self.prior)
        margin = self.trees.margin(np.array([features(t, lexicon) for t in texts], dtype=float).reshape(len(texts), N_FEATURES))
        raw = 1 / (1 + np.exp(-margin))
        if self.knots is None:
            return raw
        # A small share of the raw probability keeps the order inside a calibrated plateau.
        return np.clip(0.995 * np.interp(margin, *self.knots) + 0.005 * raw, 0, 1)


# -- Spark -----------------------------------------------------------------------------------------


def labelled_sample(docs: DataFrame, labels: DataFrame, target: str, keep, most: int) -> DataFrame:
    """(doc_id, text, y, part): at most ``most`` labelled rows, those of least hash; part (0 to 9) splits them for cross-fitting."""
    ids = labels.where(F.col(target).isNotNull() & F.col("doc_id").isNotNull() & keep).groupBy("doc_id").agg(F.max(target).cast("double").alias("y"))
    chosen = ids.orderBy(F.xxhash64("doc_id", F.lit(2)), "doc_id").limit(most)
    # The bound on the rows is what makes this broadcast safe.
    return docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").withColumn("part", F.pmod(F.xxhash64("doc_id", F.lit(3)), F.lit(10)).cast("int"))


def learn_lexicon(sample: DataFrame, least: int = 4, most: int = 3000) -> dict[str, float]:
    """Units whose presence raises the log odds of a positive label; at most ``most`` of them reach the driver."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: tuple[Counter, Counter] = (Counter(), Counter())
        for batch in slices(batches):
            for text, y in zip(batch["text"].to_pylist(), batch["y"].to_pylist(), strict=True):
                seen[int(y)].update({u for w in set((text or "").lower().split()) if (p := plain(w)) for u in units(p)})
        names = list(seen[0].keys() | seen[1].keys())
        yield arrow({"unit": (names, pa.string()), "pos": ([seen[1][u] for u in names], pa.int64()), "neg": ([seen[0][u] for u in names], pa.int64())})

    totals = sample.groupBy().agg(F.sum("y").alias("p"), F.sum(1 - F.col("y")).alias("n")).first()
    p, n = float(totals["p"] or 0), float(totals["n"] or 0)
    counts = sample.select("text", "y").mapInArrow(count, "unit string, pos long, neg long").groupBy("unit").agg(F.sum("pos").alias("pos"), F.sum("neg").alias("neg"))
    odds = F.log((F.col("pos") + 0.5) / (p + 1)) - F.log((F.col("neg") + 0.5) / (n + 1))
    top = counts.where(F.col("pos") >= least).withColumn("odds", odds).where("odds > 1.5").orderBy(F.desc(F.col("odds") * F.sqrt("pos")), "unit").limit(most)
    return {r["unit"]: float(r["odds"]) for r in top.select("unit", "odds").collect()}


def feature_rows(sample: DataFrame, odds: dict[str, float]) -> pd.DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lexicon = Lexicon(odds)
        for batch in slices(batches):
            yield arrow({"doc_id": batch["doc_id"], "y": batch["y"], "part": batch["part"], "x": ([features(t, lexicon) for t in batch["text"].to_pylist()], pa.list_(pa.float64()))})

    return sample.select("doc_id", "text", "y", "part").mapInArrow(run, "doc_id long, y double, part int, x array<double>").toPandas().sort_values("doc_id", kind="stable")


def fit(docs: DataFrame, labels: DataFrame, target: str = "toxic", keep=None, most: int = 12_000) -> ToxicityModel:
    """Learn from at most ``most`` labelled rows for which ``keep`` holds: lexicon on parts 0-3, trees on 4-7, calibration on 8-9."""
    small_batches(docs.sparkSession)
    sample = labelled_sample(docs, labels, target, F.lit(True) if keep is None else keep, most)
    odds = learn_lexicon(sample.where("part < 4"))
    rows = feature_rows(sample, odds)
    y = rows["y"].to_numpy(float)
    prior = float(y.mean()) if len(y) else 0.0
    x = np.array(rows["x"].tolist(), dtype=float).reshape(len(y), N_FEATURES)
    part = rows["part"].to_numpy()
    own, rest = (part >= 4) & (part < 8), part >= 8
    if not 0 < y[own].sum() < own.sum():
        own = np.ones(len(y), dtype=bool)
    if not 0 < y[own].sum() < own.sum():
        return ToxicityModel({}, None, None, prior)
    trees = boost(x[own], y[own])
    both = 0 < y[rest].sum() < rest.sum()
    return ToxicityModel(odds, trees, isotonic(trees.margin(x[rest]), y[rest]) if both and rest.sum() >= 50 else None, prior)


def scored_rows(docs: DataFrame, model: ToxicityModel) -> DataFrame:
    """All columns of docs, and score."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lexicon = Lexicon(model.odds)
        for batch in slices(batches):
            yield batch.append_column("score", pa.array(model.score(batch["text"].to_pylist(), lexicon), pa.float64()))

    return docs.mapInArrow(run, StructType([*(StructField(f.name, f.dataType) for f in docs.schema), StructField("score", DoubleType())]))


def toxicity_scores(spark: SparkSession, docs: DataFrame, labels: DataFrame, most: int = 12_000) -> DataFrame:
    """doc_id, held_out, score, predicted; labels of held-out rows (crc32 of doc_id divisible by 5) are never read."""
    model = fit(docs, labels, keep=crc_fold("doc_id", 5) != 0, most=most)
    return scored_rows(docs.select("doc_id", "text"), model).select("doc_id", (crc_fold("doc_id", 5) == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
