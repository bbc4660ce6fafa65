"""Document quality by co-training.

Two views of a document that do not read the same thing: its text (hashed byte trigrams, weighted by the square root of
their share, and layout and redundancy figures of the text) and its page metadata (stated length, language, source). A
logistic model of each view starts from the labelled rows. In each round every view marks, among all documents that are not
in the labelled sample, those it is surest of, and hands them to the other view: the documents are dealt by a hash of
their text into as many strata as documents are exchanged, and the surest of each stratum goes, so that copies count once and the
rows that are found come from the whole corpus. Both views are then calibrated, and combined, on labelled rows that took no part in
training, and score all documents.

Bounds: at most ``most_labelled`` labelled rows (smallest hash of doc_id) are used to fit; ``good_strata`` and
``low_strata`` rows of each label go from view to view in a round, chosen among all documents.

Defined results: null text counts as empty and scores like any text; null lang or source is a value of its own, a null length is the text's;
without labels of both classes every document scores 0.5 and is kept; quality labels other than 0 and 1 count as none;
repeated rows score alike; ties of sureness go to the smaller doc_id.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import filter_in_place, pick
from .toxicity import logistic

BUCKETS = 2048
LAYOUT = 11
SOURCES, LANGS = 32, 8
#: Bytes that the compressor is given at once; it sees the whole text.
PIECE = 1 << 20
#: A text of so many bytes counts with half its margin, a shorter one with less: little text is little evidence.
HALF_EVIDENCE = 64
#: A document goes when it is at least this likely to be of low quality.
REJECT = 0.65

_KIND = np.zeros(256, dtype=np.uint8)
_KIND[[ord(c) for c in "ABCDEFGHIJKLMNOPQRSTUVWXYZ"]] = 1
_KIND[[ord(c) for c in "0123456789"]] = 2
_KIND[[c for c in range(33, 127) if not chr(c).isalnum()]] = 3
_KIND[[9, 10, 11, 12, 13, 32]] = 4


def compressed_size(data: bytes) -> int:
    packer, n = zlib.compressobj(1), 0
    for at in range(0, len(data), PIECE):
        n += len(packer.compress(data[at : at + PIECE]))
    return n + len(packer.flush())


def content_view(data: bytes) -> np.ndarray:
    """Unit vector of hashed byte trigrams (all zero for fewer than three bytes), then layout and redundancy of the text."""
    out = np.zeros(BUCKETS + LAYOUT, dtype=np.float32)
    raw = np.frombuffer(data, dtype=np.uint8)
    if len(raw) >= 3:
        seen = np.zeros(BUCKETS)
        for at in range(0, len(raw) - 2, PIECE):
            b = raw[at : at + PIECE + 2].astype(np.uint32)
            seen += np.bincount((b[:-2] | (b[1:-1] << np.uint32(8)) | (b[2:] << np.uint32(16))) * np.uint32(2654435761) >> np.uint32(21), minlength=BUCKETS)
        out[:BUCKETS] = np.sqrt(seen / seen.sum())
    n, lines = len(data), data.split(b"\n")
    kinds = np.bincount(_KIND[raw], minlength=5) / max(n, 1)
    out[BUCKETS:] = (
        1.0, np.log1p(n), np.log1p(len(lines)), np.log1p(n / len(lines)), len(set(lines)) / len(lines),
        kinds[1], kinds[2], kinds[3], kinds[4], compressed_size(data) / max(n, 20), float(n == 0),
    )
    return out


def metadata_view(lang: str | None, source: str | None, n_chars: int | None, length: int = 0) -> np.ndarray:
    """The stated length (the text's own, and a mark, where none is stated), language and source."""
    out = np.zeros(4 + SOURCES + LANGS, dtype=np.float32)
    size = float(np.log1p(max(length if n_chars is None else n_chars, 0)))
    out[:4] = (1.0, size, size * size / 10, float(n_chars is None))
    out[4 + zlib.crc32((source or "").encode()) % SOURCES] = 0.3
    out[4 + SOURCES + zlib.crc32((lang or "").encode()) % LANGS] = 0.3
    return out


@dataclass
class View:
    mean: np.ndarray
    scale: np.ndarray
    weights: np.ndarray
    bias: float

    def margin(self, x: np.ndarray) -> np.ndarray:
        return ((x - self.mean) / self.scale) @ self.weights + self.bias


def train_view(x: np.ndarray, y: np.ndarray, ridge: float, scaled: bool, rounds: int = 150, tail: int = 0) -> View:
    """Logistic regression by accelerated gradient steps; classes weigh the same. Columns share a scale unless ``scaled``; the last ``tail`` have their own."""
    mean = x.mean(axis=0)
    scale = x.std(axis=0) + 1e-3 if scaled else np.full(x.shape[1], max(float(x[:, : x.shape[1] - tail].std(axis=0).mean()) * 3, 1e-6), dtype=np.float32)
    if tail:
        scale[-tail:] = x[:, -tail:].std(axis=0) + 1e-3
    z = ((x - mean) / scale).astype(np.float32)
    weight = np.where(y == 1, 0.5 / max(y.mean(), 1e-6), 0.5 / max(1 - y.mean(), 1e-6)).astype(np.float32)
    step = 4.0 / (float((z * z).sum(axis=1).mean()) + 1)
    w = v = np.zeros(x.shape[1], dtype=np.float32)
    b = vb = 0.0
    for k in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(z @ v + vb, -30, 30)))
        r = weight * (p - y)
        nw, nb = v - step * (z.T @ r / len(y) + ridge * v), vb - step * float(r.mean())
        m = k / (k + 3)
        v, vb, w, b = nw + m * (nw - w), nb + m * (nb - b), nw, nb
    return View(mean.astype(np.float32), scale.astype(np.float32), w, b)


def evidence(margin: np.ndarray, content: np.ndarray) -> np.ndarray:
    n = np.expm1(content[:, BUCKETS + 1])
    return np.clip(margin, -15, 15) * n / (n + HALF_EVIDENCE)


@dataclass
class QualityModel:
    content: View | None
    metadata: View | None
    betas: tuple[float, float, float] = (0.0, 0.0, 0.0)
    exchanged: int = 0

    def margins(self, content: np.ndarray, metadata: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return evidence(self.content.margin(content), content), np.clip(self.metadata.margin(metadata), -15, 15)

    def scores(self, content: np.ndarray, metadata: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Margins of both views and the combined probability of good quality."""
        if self.content is None:
            half = np.full(len(content), 0.5)
            return half * 0, half * 0, half
        a, b = self.margins(content, metadata)
        z = self.betas[0] + self.betas[1] * a + self.betas[2] * b
        return a, b, 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def co_train(content: np.ndarray, metadata: np.ndarray, y: np.ndarray, spare: np.ndarray, sure_rows=None, rounds: int = 3) -> QualityModel:
    """y: 1 good, 0 low. spare: labelled rows kept for calibration.

    ``sure_rows(model)`` gives (view, label, content, metadata) of documents that a view of the model is sure of.
    """
    x = [[content[~spare]], [metadata[~spare]]]
    labels, exchanged = [[y[~spare].astype(np.float32)], [y[~spare].astype(np.float32)]], 0

    def trained() -> QualityModel:
        now = [np.concatenate(v) for v in (*x, *labels)]
        return QualityModel(train_view(now[0], now[2], 1e-4, False, tail=LAYOUT), train_view(now[1], now[3], 1e-3, True), exchanged=exchanged)

    model = trained()
    for _ in range(rounds if sure_rows else 0):
        for view, label, c, m in sure_rows(model):
            other = 1 - view
            x[other].append((c, m)[other][None])
            labels[other].append(np.array([label], dtype=np.float32))
            exchanged += 1
        model = trained()
    own = spare if len(np.unique(y[spare])) == 2 else np.ones(len(y), dtype=bool)
    margins = np.column_stack(model.margins(content[own], metadata[own]))
    model.betas = tuple(logistic(margins, y[own].astype(float)).tolist())
    return model


COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def _views(batch) -> tuple[np.ndarray, np.ndarray]:
    texts, lang, source, n = batch.column(1), *(batch.column(i).to_pylist() for i in (2, 3, 4))
    content, metadata = np.zeros((len(lang), BUCKETS + LAYOUT), dtype=np.float32), np.zeros((len(lang), 4 + SOURCES + LANGS), dtype=np.float32)
    for k, t in enumerate(texts):
        text = t.as_py() or ""
        content[k] = content_view(text.encode("utf-8", "surrogatepass"))
        metadata[k] = metadata_view(lang[k], source[k], n[k], len(text))
    return content, metadata


def _extracted(rows: DataFrame, *carried: str) -> list[tuple]:
    """(carried columns, content view, metadata view) of a bounded number of rows, in a fixed order."""

    def extract(batches):
        for batch in batches:
            if batch.num_rows:
                content, metadata = _views(batch)
                packed = [pa.array([r.tobytes() for r in v], pa.binary()) for v in (content, metadata)]
                yield pa.RecordBatch.from_arrays([*(batch.column(5 + k) for k in range(len(carried))), *packed], names=[*carried, "c", "m"])

    schema = ", ".join([*(f"{c} long" for c in carried), "c binary, m binary"])
    got = sorted(tuple(r) for r in rows.select(*COLUMNS, *[F.col(c).cast("long") for c in carried]).mapInArrow(extract, schema).collect())
    return [(*r[:-2], np.frombuffer(r[-2], dtype=np.float32), np.frombuffer(r[-1], dtype=np.float32)) for r in got]


def surest(rows: DataFrame, model: QualityModel, sure: float, strata: tuple[int, int]) -> DataFrame:
    """view, label, stratum, doc_id, h: the document of each stratum that a view is surest of, among all rows."""
    shared = rows.sparkSession.sparkContext.broadcast(model)

    def mark(batches):
        for whole in batches:
            for at in range(0, whole.num_rows, 1000):
                batch = whole.slice(at, 1000)
                margins = shared.value.margins(*_views(batch))
                ids, h = (batch.column(c).to_numpy(zero_copy_only=False) for c in (0, 5))
                found = []
                for view, margin in enumerate(margins):
                    for label in (0, 1):
                        signed = margin if label else -margin
                        at_least = np.flatnonzero(signed >= sure)
                        stratum = h[at_least] % strata[label]
                        order = np.lexsort((ids[at_least], -signed[at_least], stratum))
                        best = at_least[order][np.r_[True, stratum[order][1:] != stratum[order][:-1]]] if len(order) else at_least
                        found.append((np.full(len(best), view), np.full(len(best), label), h[best] % strata[label], signed[best], best))
                view, label, stratum, signed, best = (np.concatenate(c) for c in zip(*found, strict=True))
                best = pa.array(best)
                yield pa.RecordBatch.from_arrays([pa.array(view, pa.int64()), pa.array(label, pa.int64()), pa.array(stratum, pa.int64()), pa.array(signed, pa.float64()), batch.column(0).take(best), batch.column(5).take(best)], names=["view", "label", "stratum", "signed", "doc_id", "h"])

    found = rows.mapInArrow(mark, "view long, label long, stratum long, signed double, doc_id long, h long")
    best = found.groupBy("view", "label", "stratum").agg(F.max(F.struct("signed", (-F.col("doc_id")).alias("o"), "h")).alias("x"))
    return best.select("view", "label", (-F.col("x.o")).alias("doc_id"), F.col("x.h").alias("h"))


def fit(docs: DataFrame, labels: DataFrame, most_labelled: int = 4000, rounds: int = 3, sure: float = 3.0, good_strata: int = 170, low_strata: int = 30) -> QualityModel:
    marks = pick(labels, "doc_id", "quality").filter("quality IN (0, 1) AND doc_id IS NOT NULL")
    chosen = marks.orderBy(F.xxhash64("doc_id"), "doc_id", "quality").limit(most_labelled).select("doc_id", F.col("quality").cast("int").alias("y"))
    rows = pick(docs, *COLUMNS)
    # the labelled sample is bounded by its parameter
    sample = rows.join(F.broadcast(chosen), "doc_id").select(*COLUMNS, "y", F.pmod(F.xxhash64("doc_id", F.lit(3)), F.lit(4)).alias("fold"))
    got = _extracted(sample.withColumn("id", F.col("doc_id")), "id", "y", "fold")
    if len({r[1] for r in got}) < 2:
        return QualityModel(None, None)
    others = rows.filter("doc_id IS NOT NULL").join(F.broadcast(chosen.select("doc_id").distinct()), "doc_id", "left_anti").select(*COLUMNS, F.shiftrightunsigned(F.xxhash64("text"), 1).alias("h"))

    def sure_rows(model: QualityModel) -> list[tuple]:
        # at most 2 x (good_strata + low_strata) of them
        best = F.broadcast(surest(others, model, sure, (low_strata, good_strata)))
        first = _extracted(others.join(best, ["doc_id", "h"]).withColumn("id", F.col("doc_id")), "id", "h", "view", "label")
        return [(view, label, c, m) for (_, _, view, label), (c, m) in {r[:4]: r[4:] for r in first}.items()]

    y, content, metadata = np.array([r[1] for r in got]), np.stack([r[3] for r in got]), np.stack([r[4] for r in got])
    return co_train(content, metadata, y, np.array([r[2] for r in got]) == 0, sure_rows, rounds)


def score(docs: DataFrame, model: QualityModel) -> DataFrame:
    """doc_id, content_margin, metadata_margin, score (probability of good quality), keep."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        use = shared.value
        for whole in batches:
            for at in range(0, whole.num_rows, 1000):
                batch = whole.slice(at, 1000)
                a, b, p = use.scores(*_views(batch))
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0), pa.array(a, pa.float64()), pa.array(b, pa.float64()), pa.array(p, pa.float64()), pa.array(p > 1 - REJECT)], names=["doc_id", "content_margin", "metadata_margin", "score", "keep"]
                )

    return pick(docs, *COLUMNS).mapInArrow(run, "doc_id long, content_margin double, metadata_margin double, score double, keep boolean")


def quality(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    return score(docs, fit(docs, labels, **options))


def drop_low_quality(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """The rows that are kept, each judged where it lies; no row moves."""
    shared = docs.sparkSession.sparkContext.broadcast(fit(docs, labels, **options))

    def judge(batch):
        good = [shared.value.scores(*_views(batch.slice(at, 1000)))[2] > 1 - REJECT for at in range(0, batch.num_rows, 1000)]
        return pa.array(np.concatenate(good))

    return filter_in_place(docs, COLUMNS, judge)
