"""Toxic passages as maximal scoring segments of token log-odds.

A token scores its log-odds of standing in a toxic document, less the log-odds
of any token there, less half a standard deviation. The rates have Dirichlet priors in two steps: the prior of a
word is the rate of its first letters, whose own prior is the rate of all
documents; so a word that was seen once moves little, and an unseen one scores
as its beginning does. Every segment of a text that no shorter or longer one
beats is found in one pass over its runs of positive and negative tokens. Of the
scores S that chance gives in n tokens, extreme-value theory says

    expected number of segments with S or more = K * n * exp(-lambda * S)

with lambda and K from clean documents that no rate was learned from. A
document's evidence is the sum of lambda * S - log(K * n) over its significant
segments, and a logistic curve fitted on those same documents makes it a score.

Defined results: null and empty texts have no segment and the score of one;
labels of one document that disagree count as toxic; with no label of either
kind every score is the rate of the other (0 without any label). Columns other
than doc_id and text are ignored.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

_EDGES = "".join(map(chr, range(33, 48))) + ":;<=>?@[\\]^_`{|}~¡¿«»“”„‘’…—–"
_STEM = 5


def words_of(text: str) -> list[str]:
    return text.lower().split()


def maximal_segments(scores: list[float]) -> list[tuple[int, int, float]]:
    """All maximal scoring segments (start, end exclusive, score), in linear time.

    Each positive score starts a candidate. It remembers the sum before it and
    the sum at its end; it merges with the nearest earlier candidate that began
    lower, and those between, as long as that candidate also ended lower.
    """
    kept: list[list] = []  # start, end, sum before, sum at end, index of nearest earlier that began lower
    total = 0.0
    for at, x in enumerate(scores):
        if x <= 0:
            total += x
            continue
        now = [at, at + 1, total, total + x, -1]
        total += x
        k = len(kept) - 1
        while True:
            while k >= 0 and kept[k][2] >= now[2]:
                k = kept[k][4]
            if k < 0 or kept[k][3] >= now[3]:
                now[4] = k
                kept.append(now)
                break
            now = [kept[k][0], now[1], kept[k][2], now[3], -1]
            below = kept[k][4]
            del kept[k:]
            k = below
    return [(a, b, high - low) for a, b, low, high, _ in kept]


@dataclass
class Model:
    """Token scores and the calibration."""

    words: dict[str, float] = field(default_factory=dict)
    stems: dict[str, float] = field(default_factory=dict)
    other: float = -0.1
    decay: float = 1.0
    scale: float = 1.0
    slope: float = 0.0
    base: float = -20.0
    memo: dict[str, float] = field(default_factory=dict, repr=False)

    def __getstate__(self):
        return self.__dict__ | {"memo": {}}

    def token(self, raw: str) -> float:
        w = raw.strip(_EDGES)
        x = self.words.get(w)
        return x if x is not None else self.stems.get(w[:_STEM], self.other) if len(w) >= _STEM else self.other

    def scores(self, tokens: list[str]) -> list[float]:
        memo = self.memo
        common.own_memory("toxicity", memo.clear)
        out = list(map(memo.get, tokens))
        if None in out:
            for i, x in enumerate(out):
                if x is None:
                    t = tokens[i]
                    if t not in memo:
                        memo[t] = self.token(t)
                    out[i] = memo[t]
        if len(memo) > 400_000:
            memo.clear()
        return out

    def segments(self, text: str) -> tuple[int, list[tuple[int, int, float]]]:
        """(number of tokens, maximal segments); runs of negative tokens are summed first."""
        tokens = words_of(text)
        values = np.array(self.scores(tokens))
        up = np.flatnonzero(values > 0)
        if not len(up):
            return len(values), []
        # rates are of documents, so a token's n-th occurrence in one weighs 1/n
        times: Counter = Counter()
        for i in up.tolist():
            times[tokens[i]] += 1
            values[i] /= times[tokens[i]]
        sums = np.concatenate([[0.0], np.cumsum(values)])
        cuts = np.unique(np.concatenate([up, up + 1]))
        runs = np.diff(sums[cuts])
        return len(values), [(int(cuts[a]), int(cuts[b]), s) for a, b, s in maximal_segments(runs.tolist())]

    def evidence(self, text: str) -> tuple[float, list[tuple[int, int, float]]]:
        n, found = self.segments(text)
        chance = math.log(max(self.scale * n, 1e-12))
        significant = [(a, b, s) for a, b, s in found if self.decay * s > chance]
        return sum(self.decay * s - chance for _, _, s in significant), significant

    def score(self, text: str) -> tuple[float, list[tuple[int, int, float]]]:
        x, found = self.evidence(text)
        return 1 / (1 + math.exp(-max(-60.0, min(60.0, self.base + self.slope * x)))), found


def _log_odds(toxic: float, n: float, prior: float, mass: float) -> float:
    """Log-odds under the prior, less half a standard deviation."""
    a, b = toxic + mass * prior, n - toxic + mass * (1 - prior)
    return math.log(a / b) - 0.5 * math.sqrt(1 / a + 1 / b)


def fit(docs: DataFrame, labels: DataFrame, fit_rows: int = 40_000, mass: float = 4.0, most_terms: int = 100_000) -> Model:
    """Learn from labelled documents.

    fit_rows bounds the sample of labelled rows (picked by the hash of doc_id).
    A quarter of them, again by hash, only calibrates. most_terms bounds the
    words, and the beginnings of words, that keep a score of their own.
    """
    spark = docs.sparkSession
    common.ship(spark)
    marked = labels.where("toxic IS NOT NULL AND doc_id IS NOT NULL").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    some = common.sampled(marked, "doc_id", marked.count(), fit_rows).withColumn("use", F.when(F.pmod(F.xxhash64("doc_id", F.lit(7)), F.lit(4)) == 0, 1).otherwise(0))
    # at most about fit_rows ids, so the broadcast is bounded
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).join(F.broadcast(some), "doc_id")
    out = pa.schema([("kind", pa.string()), ("term", pa.string()), ("docs", pa.int64()), ("toxic", pa.int64())])

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in common.slices(batch, "text"):
                n, bad = Counter(), Counter()
                for text, toxic in zip(common.texts_of(part, "text"), part.column("toxic").to_pylist(), strict=True):
                    seen = {w.strip(_EDGES) for w in set(words_of(text))}
                    terms = [("w", w) for w in seen] + [("s", w) for w in {w[:_STEM] for w in seen if len(w) >= _STEM}] + [("d", "")]
                    n.update(terms)
                    if toxic:
                        bad.update(terms)
                yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in n], pa.string()), pa.array([w for _, w in n], pa.string()), pa.array(list(n.values()), pa.int64()), pa.array([bad[t] for t in n], pa.int64())], schema=out)

    counts = rows.where("use = 0").select("text", "toxic").mapInArrow(count, "kind string, term string, docs long, toxic long").groupBy("kind", "term").agg(F.sum("docs").alias("docs"), F.sum("toxic").alias("toxic"))
    counts = common.written(counts, "terms")
    whole = counts.where("kind = 'd'").first()
    if whole is None or not 0 < whole.toxic < whole.docs:
        return Model(base=20.0 if whole is not None and whole.toxic else -20.0)
    rate = whole.toxic / whole.docs
    # only terms that toxic documents have, or clean ones have often, move far from the prior
    chosen = counts.where("kind <> 'd' AND (toxic > 0 OR docs >= 8)").withColumn("weight", F.abs(F.col("toxic") - F.col("docs") * rate) / F.sqrt(F.col("docs") * F.lit(rate * (1 - rate)) + 1))
    kept = {k: {r.term: (r.docs, r.toxic) for r in chosen.where(F.col("kind") == k).orderBy(F.desc("weight"), "term").limit(most_terms).collect()} for k in ("s", "w")}
    logit = math.log(rate / (1 - rate))
    low, high = 1e-4, 1 - 1e-4
    share = {s: min(high, max(low, (t + mass * rate) / (n + mass))) for s, (n, t) in kept["s"].items()}
    model = Model(other=-0.1)
    model.stems = {s: _log_odds(t, n, rate, mass) - logit for s, (n, t) in kept["s"].items()}
    model.words = {w: _log_odds(t, n, share.get(w[:_STEM], rate) if len(w) >= _STEM else rate, mass) - logit for w, (n, t) in kept["w"].items()}
    for scores in (model.stems, model.words):
        for k, x in scores.items():
            # what chance alone can give so few documents is not evidence
            scores[k] = x if x >= 1.5 else min(x, model.other)
    return _calibrated(model, rows.where("use = 1").select("text", "toxic"), rate)


def _calibrated(model: Model, rows: DataFrame, rate: float) -> Model:
    """Extreme-value parameters and the logistic curve, from held-back documents."""
    sc = rows.sparkSession.sparkContext
    held = sc.broadcast(model)
    out = pa.schema([("toxic", pa.int32()), ("tokens", pa.int64()), ("up", pa.list_(pa.float64())), ("down", pa.float64()), ("segments", pa.list_(pa.float64()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = held.value
        for batch in batches:
            for part in common.slices(batch, "text"):
                rows = []
                for text, toxic in zip(common.texts_of(part, "text"), part.column("toxic").to_pylist(), strict=True):
                    n, found = m.segments(text)
                    values = m.scores(words_of(text))
                    up = [x for x in values if x > 0]
                    rows.append({"toxic": toxic, "tokens": n, "up": up, "down": float(sum(x for x in values if x <= 0)), "segments": [s for _, _, s in found]})
                yield pa.RecordBatch.from_pylist(rows, schema=out)

    # one row for each of at most about fit_rows / 4 documents
    seen = rows.mapInArrow(run, "toxic int, tokens long, up array<double>, down double, segments array<double>").collect()
    clean = [r for r in seen if not r.toxic]
    tokens = sum(r.tokens for r in clean) or 1
    bins = Counter(round(x, 1) for r in clean for x in r.up)
    positive = sorted({round(x, 1) for x in [*model.words.values(), *model.stems.values()] if x > 0} | set(bins)) or [1.0]
    # one token of pseudo-count is dealt over the positive scores
    chance = {x: (bins[x] + 1 / len(positive)) / (tokens + 1) for x in positive}
    rest = max(1e-6, 1 - sum(chance.values()))
    down = min(-0.01, sum(r.down for r in clean) / max(1, tokens - sum(bins.values())))

    def excess(d: float) -> float:
        return sum(p * math.exp(min(700, d * x)) for x, p in chance.items()) + rest * math.exp(d * down) - 1

    low, high = 1e-6, 50.0
    if excess(low) < 0:
        for _ in range(80):
            mid = (low + high) / 2
            low, high = (mid, high) if excess(mid) < 0 else (low, mid)
        model.decay = low
    # K: the rate at which a clean token starts something above the mean excess
    model.scale = max(1e-6, sum(chance.values()))
    xs = np.array([_evidence(model, r.tokens, r.segments) for r in seen])
    ys = np.array([r.toxic for r in seen], float)
    model.base, model.slope = _logistic(xs, ys, rate)
    return model


def _evidence(model: Model, n: int, segments: list[float]) -> float:
    chance = math.log(max(model.scale * n, 1e-12))
    return sum(model.decay * s - chance for s in segments if model.decay * s > chance)


def _logistic(xs: np.ndarray, ys: np.ndarray, rate: float, ridge: float = 0.01) -> tuple[float, float]:
    """(intercept, slope) by Newton steps on log(1 + x), folded back to a line.

    Two pseudo-documents, one clean without evidence and one toxic with the
    median of what toxic ones have, keep the curve finite and rising.
    """
    strong = xs[(ys > 0) & (xs > 0)]
    mark = float(np.quantile(strong, 0.25)) if len(strong) else 5.0
    x = np.concatenate([np.minimum(xs, mark), [0.0, mark]]) / mark
    y = np.concatenate([ys, [0.0, 1.0]])
    a = b = 0.0
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a + b * x, -30, 30)))
        w = p * (1 - p) + 1e-9
        g = np.array([(y - p).sum() - ridge * a, ((y - p) * x).sum() - ridge * b])
        h = np.array([[w.sum() + ridge, (w * x).sum()], [(w * x).sum(), (w * x * x).sum() + ridge]])
        step = np.linalg.solve(h, g)
        a, b = a + step[0], b + step[1]
        if abs(step).max() < 1e-8:
            break
    return float(a), float(max(b, 1e-3) / mark)


def annotate(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, score, segments, longest): segments as start:end:score in tokens."""
    common.ship(docs.sparkSession)
    held = docs.sparkSession.sparkContext.broadcast(model)
    out = pa.schema([("doc_id", pa.int64()), ("score", pa.float64()), ("n_segments", pa.int64()), ("segments", pa.string())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = held.value
        for batch in batches:
            for part in common.slices(batch, "text"):
                got = [m.score(t) for t in common.texts_of(part, "text")]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array([s for s, _ in got], pa.float64()), pa.array([len(f) for _, f in got], pa.int64()), pa.array([",".join(f"{a}:{b}:{s:.3f}" for a, b, s in f) for _, f in got], pa.string())], schema=out)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, score double, n_segments long, segments string")
