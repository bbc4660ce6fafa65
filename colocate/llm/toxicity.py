"""Toxicity by maximum-scoring segments over token log-odds.

Words and word beginnings get log-odds of standing in toxic documents, with an informative Dirichlet prior taken from
the counts of both classes. A word scores the highest cautious log-odds of it and its beginnings that is significantly toxic,
otherwise its own log-odds where it is significantly clean; a word of which neither holds, or that was never seen, has log-odds that
cannot be told from 0 and costs a small drift, so the expected score of a text is negative. A linear scan finds all maximal-scoring segments of a text; the best
segment's score follows an extreme-value law whose parameters are fitted on clean training texts; every segment whose tail
probability under it is small is a toxic passage. The best segment's tail probability, with the sum over all segments, is turned into a probability on training rows the word statistics did not see.

Learned from labelled rows only, from at most ``most_rows`` of them (those with the smallest hash of doc_id) and never from
rows whose crc32(doc_id) mod 5 is 0. A score reads the text alone.

Defined results: null and empty texts have no segment and get the score of a text without evidence; without labelled rows
of both classes every score is the share of toxic labels (0.5 if none); toxic labels other than 0 and 1 count as none; a null
doc_id is not held out, nor is it ever labelled; repeated rows score alike; other columns are never read.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from statistics import NormalDist

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import pick, stored

FOLD = bytes(c if c > 127 or 48 <= c <= 57 or 97 <= c <= 122 else 32 for c in range(256))
#: Lengths, in characters, of the word beginnings that are features beside the whole word.
HEADS = (4, 5, 6, 7, 8)
#: A feature counts as evidence from this z-score (more where many features are weighed) and this many documents of its class on.
Z_LEAST, DOCS_LEAST, CHANCE = 3.0, 4, 0.1
#: A feature scores its log-odds, this many standard errors nearer to 0.
CAUTION = 1.5
#: A segment is a toxic passage up to this extreme-value tail probability.
TAIL_MOST = 0.05
PRIOR = 50.0
DRIFT = 0.05


def held_out() -> Column:
    return F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(5)) == 0, F.lit(False))


def tokens(text: str | None) -> list[bytes]:
    return text.lower().encode("utf-8", "surrogatepass").translate(FOLD).split() if text else []


def features(word: bytes) -> list[str]:
    w = word.decode("utf-8", "replace")
    return ["=" + w, *(w[:n] for n in HEADS if len(w) >= n)]


def log_odds(toxic_docs: float, clean_docs: float, n_toxic: float, n_clean: float) -> tuple[float, float]:
    """Log-odds ratio and z-score of a feature's document counts with a Dirichlet prior of its overall share."""
    share = PRIOR * (toxic_docs + clean_docs) / (n_toxic + n_clean)
    a, b = toxic_docs + share, clean_docs + share
    delta = math.log(a / (n_toxic + PRIOR - a)) - math.log(b / (n_clean + PRIOR - b))
    return delta, delta / math.sqrt(1 / a + 1 / b)


def z_least(n_features: int) -> float:
    """The z-score that, among so many features without any bearing, one would reach by chance in CHANCE of all fits, and Z_LEAST at least."""
    return max(Z_LEAST, NormalDist().inv_cdf(1 - CHANCE / (n_features + 1)))


def significant(counts: DataFrame, n_toxic: int, n_clean: int, z: float = Z_LEAST) -> DataFrame:
    """f, delta and z, as log_odds() gives them, of the features that are significantly toxic and the words that are significantly clean.

    ``counts`` has f, toxic and clean (documents).
    """
    toxic, clean = F.col("toxic").cast("double"), F.col("clean").cast("double")
    share = PRIOR * (toxic + clean) / float(n_toxic + n_clean)
    a, b = toxic + share, clean + share
    # a + b is below n_toxic + n_clean + PRIOR only where a document lacks the feature; one that all have tells nothing
    some = F.col("toxic") + F.col("clean") < n_toxic + n_clean
    delta = F.log(a / (n_toxic + PRIOR - a)) - F.log(b / (n_clean + PRIOR - b))
    weighed = counts.filter(some).select("f", "toxic", "clean", delta.alias("delta"), (delta / F.sqrt(1 / a + 1 / b)).alias("z"))
    is_toxic = (F.col("z") >= z) & (F.col("toxic") >= DOCS_LEAST)
    is_clean = (F.col("z") <= -z) & (F.col("clean") >= DOCS_LEAST) & F.col("f").startswith("=")
    return weighed.filter(is_toxic | is_clean).select("f", "delta", "z")


def maximal_segments(places: np.ndarray, scores: np.ndarray, drift: float) -> list[tuple[float, int, int]]:
    """All maximal-scoring segments (score, first word, last word) of the scores at the given places; every other word costs ``drift``."""
    kept: list[list] = []  # [sum before, sum with, first, last], each as cumulative sums
    total, last = 0.0, -1
    for p, s in zip(places.tolist(), scores.tolist(), strict=True):
        total -= drift * (p - last - 1)
        last = p
        if s <= 0:
            total += s
            continue
        seg = [total, total + s, p, p]
        total += s
        while True:
            j = len(kept) - 1
            while j >= 0 and kept[j][0] >= seg[0]:
                j -= 1
            if j < 0 or kept[j][1] >= seg[1]:
                kept.append(seg)
                break
            seg = [kept[j][0], seg[1], kept[j][2], seg[3]]
            del kept[j:]
    return [(r - left, a, b) for left, r, a, b in kept]


@dataclass
class ToxicModel:
    weights: dict[str, float]  # feature -> cautious log-odds, below 0 for clean words
    rate: float = 1.0  # of the extreme-value law
    mode: float = 0.0
    betas: tuple[float, ...] = (0.0, 0.0, 0.0, 0.0)

    def word_score(self, word: bytes) -> float:
        """The highest cautious toxic log-odds among the word and its beginnings, else the word's own clean ones; 0 if none is significant."""
        held = [self.weights[f] for f in features(word) if f in self.weights]
        return max(held) if held and max(held) > 0 else min(held, default=0.0)

    def segments(self, words: list[bytes], cache: dict) -> list[tuple[float, int, int]]:
        def score(w: bytes) -> float:
            s = cache.get(w)
            if s is None:
                s = cache[w] = self.word_score(w)
            return s

        all_scores = np.fromiter(map(score, words), dtype=np.float64, count=len(words))
        at = np.flatnonzero(all_scores)
        return maximal_segments(at, all_scores[at], DRIFT) if at.size else []

    def surprise(self, best: float, n_words: int) -> float:
        """-log of the extreme-value tail probability of the best segment of a text of so many words."""
        z = self.rate * (best - self.mode) - math.log(max(n_words, 1))
        return z if z > 30 else -math.log(-math.expm1(-math.exp(-z)) or 1e-300) if z > -5 else 0.0

    def passages(self, segs: list, n_words: int) -> list[tuple[float, int, int, float]]:
        """(score, first word, last word, tail probability) of every significant segment, in text order."""
        tails = [math.exp(-self.surprise(s, n_words)) for s, _, _ in segs]
        return [(s, a, b, tail) for (s, a, b), tail in zip(segs, tails, strict=True) if tail <= TAIL_MOST]

    def inputs(self, segs: list, n_words: int) -> tuple[float, float, float]:
        best = max((s for s, _, _ in segs), default=0.0)
        return self.surprise(best, n_words), sum(s for s, _, _ in segs), math.log1p(n_words)

    def probability(self, segs: list, n_words: int) -> float:
        x = self.inputs(segs, n_words)
        z = self.betas[0] + sum(b * v for b, v in zip(self.betas[1:], x, strict=True))
        return 1 / (1 + math.exp(-min(max(z, -40), 40)))


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, rounds: int = 30) -> np.ndarray:
    """Newton's method on standardised inputs; coefficients for the raw inputs, the constant first."""
    mean, sd = x.mean(axis=0), x.std(axis=0) + 1e-9
    z = np.column_stack([np.ones(len(x)), (x - mean) / sd])
    beta, pen = np.zeros(z.shape[1]), np.diag([1e-6, *[ridge] * x.shape[1]])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(z @ beta, -30, 30)))
        step = np.linalg.solve(z.T @ (z * (p * (1 - p))[:, None]) + pen, z.T @ (y - p) - pen @ beta)
        beta += step
        if np.abs(step).max() < 1e-8:
            break
    raw = beta[1:] / sd
    return np.r_[beta[0] - raw @ mean, raw]


def fit(docs: DataFrame, labels: DataFrame, most_rows: int = 20_000) -> ToxicModel:
    marks = pick(labels, "doc_id", "toxic").filter(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out())
    chosen = marks.orderBy(F.xxhash64("doc_id"), "doc_id", "toxic").limit(most_rows)
    rows = pick(docs, "doc_id", "text").join(F.broadcast(chosen), "doc_id")  # at most most_rows pairs of numbers are sent
    rows = rows.select("text", F.col("toxic").cast("int").alias("toxic"), (F.pmod(F.xxhash64("doc_id", F.lit(7)), F.lit(10)) < 7).alias("counted"))

    def count(batches):
        for batch in batches:
            seen: dict[str, list[int]] = {}
            for text, toxic in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                for f in {f for w in set(tokens(text)) for f in features(w)}:
                    seen.setdefault(f, [0, 0])[toxic] += 1
            yield pa.RecordBatch.from_arrays(
                [pa.array(list(seen), pa.string()), pa.array([v[1] for v in seen.values()], pa.int64()), pa.array([v[0] for v in seen.values()], pa.int64())], names=["f", "toxic", "clean"]
            )

    # copies of one text are one piece of evidence
    once = rows.filter("counted").groupBy(F.xxhash64("text").alias("h")).agg(F.max(F.struct("toxic", "text")).alias("t")).select("t.text", "t.toxic")
    once = stored(once)
    counts = once.mapInArrow(count, "f string, toxic long, clean long").groupBy("f").agg(F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean"))
    sizes = {r.toxic: r["count"] for r in once.groupBy("toxic").count().collect()}
    n_toxic, n_clean = sizes.get(1, 0), sizes.get(0, 0)
    if not n_toxic or not n_clean:
        share = (n_toxic + 0.5) / (n_toxic + n_clean + 1)
        return ToxicModel({}, betas=(math.log(share / (1 - share)), 0.0, 0.0, 0.0))
    # all features of the bounded sample are weighed where they lie; only significant ones come to the driver
    counts = stored(counts.filter(F.col("toxic") + F.col("clean") >= DOCS_LEAST))
    kept = significant(counts, n_toxic, n_clean, z_least(counts.count())).collect()
    model = ToxicModel({r.f: r.delta * (1 - CAUTION / abs(r.z)) for r in kept})
    shared = rows.sparkSession.sparkContext.broadcast(model)

    def measure(batches):
        for batch in batches:
            cache: dict = {}
            out = []
            for text, toxic, counted in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                words = tokens(text)
                segs = shared.value.segments(words, cache)
                out.append((toxic, counted, len(words), max((s for s, _, _ in segs), default=0.0), sum(s for s, _, _ in segs)))
            if out:
                kinds = [pa.int32(), pa.bool_(), pa.int64(), pa.float64(), pa.float64()]
                yield pa.RecordBatch.from_arrays([pa.array(c, type=t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], names=["toxic", "counted", "n", "best", "total"])

    seen = np.array([tuple(r) for r in rows.mapInArrow(measure, "toxic int, counted boolean, n long, best double, total double").collect()], dtype=float)
    clean = seen[(seen[:, 0] == 0) & (seen[:, 3] > 0)]
    if len(clean) >= 20:  # moments of best - log(n)/rate for the clean texts with a segment
        sd = max(clean[:, 3].std(), 0.2)
        model.rate = math.pi / (sd * math.sqrt(6))
        model.mode = float((clean[:, 3] - np.log(np.maximum(clean[:, 2], 1)) / model.rate).mean() - 0.5772 / model.rate)
    fresh = seen[seen[:, 1] == 0] if len(np.unique(seen[seen[:, 1] == 0][:, 0])) == 2 else seen
    x = np.array([(model.surprise(b, int(n)), t, math.log1p(n)) for _, _, n, b, t in fresh])
    model.betas = tuple(logistic(x, fresh[:, 0]).tolist())
    return model


def score(docs: DataFrame, model: ToxicModel) -> DataFrame:
    """doc_id, score, predicted, number of significant passages, score and word span of the best segment, significant or not (null if none), and all significant passages."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    types = [pa.int64(), pa.float64(), pa.int32(), pa.int64(), pa.float64(), pa.int64(), pa.int64(), pa.list_(pa.struct([("score", pa.float64()), ("first", pa.int64()), ("last", pa.int64()), ("tail", pa.float64())]))]
    names = ["doc_id", "score", "predicted", "n_passages", "best_score", "best_from", "best_to", "passages"]

    def run(batches):
        use = shared.value
        for batch in batches:
            out, cache = [], {}
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                words = tokens(text.as_py())
                segs = use.segments(words, cache)
                p = use.probability(segs, len(words))
                passages = use.passages(segs, len(words))
                best = max(segs, default=(None, None, None), key=lambda s: s[0])
                out.append((doc_id, p, int(p >= 0.5), len(passages), *best, passages))
                if len(cache) > 200_000:
                    cache.clear()
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, type=t) for c, t in zip(zip(*out, strict=True), types, strict=True)], names=names)

    return pick(docs, "doc_id", "text").mapInArrow(run, "doc_id long, score double, predicted int, n_passages long, best_score double, best_from long, best_to long, passages array<struct<score:double,first:long,last:long,tail:double>>")


def toxicity(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    done = score(docs, fit(docs, labels, **options))
    return done.select("doc_id", held_out().alias("held_out"), *[c for c in done.columns if c != "doc_id"])
