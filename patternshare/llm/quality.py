"""Quality classification by co-training a text view and a metadata view.

Each view is a logistic regression.  In each round both are fitted, and each hands the pool documents it is surest of, with
the labels it gives them, to the other's training set.  At the end each view's logit is calibrated on labelled documents kept
out of fitting, the calibrated views are combined by a logistic regression on the same documents, and every document is
scored.  Labels may come in several columns (quality, toxicity); each has a model of its own.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F

from .common import WHITE, Workspace, text_buffers, word_hashes

HASHES, KEPT, META = 1 << 15, 1024, 256
_CLASS = np.zeros((256, 4), np.float32)
_CLASS[65:91, 0] = 1
_CLASS[48:58, 1] = 1
_CLASS[[b for b in range(33, 127) if not chr(b).isalnum()], 2] = 1
_CLASS[WHITE, 3] = 1


def parts(column: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """Of every whole text: (document, hashed word, how often) of its words, and nine ratios of its form."""
    for _, data, starts, ends in text_buffers(column):
        n = len(starts)
        h, w = word_hashes(data, starts, ends)
        words = np.diff(w)
        doc = np.repeat(np.arange(n), words)
        key, count = np.unique(doc * HASHES + (h % np.uint64(HASHES)).astype(np.int64), return_counts=True)
        size = np.maximum(ends - starts, 1)
        form = np.zeros((n, 9), np.float32)
        full = np.flatnonzero(starts < ends)
        if len(full):
            cuts = np.stack([starts[full], ends[full]], 1).reshape(-1)
            cuts = cuts[:-1] if cuts[-1] >= len(data) else cuts
            form[full, :4] = np.add.reduceat(_CLASS[data], cuts, axis=0)[::2] / size[full, None]
        safe = np.maximum(words, 1)
        same = np.zeros(n)
        if len(h) > 1:
            again = (h[1:] == h[:-1]) & (doc[1:] == doc[:-1])
            same = np.bincount(doc[1:][again], minlength=n)
        form[:, 4] = np.log1p(size) / 10
        form[:, 5] = size / safe / 20
        form[:, 6] = _distinct(doc, h, n) / safe
        form[:, 7] = same / safe
        form[:, 8] = words == 0
        yield key // HASHES, key % HASHES, count, form * 4


def dense(doc: np.ndarray, bucket: np.ndarray, count: np.ndarray, form: np.ndarray, place: np.ndarray) -> np.ndarray:
    """Rows of log counts of the buckets that have a place (-1: none), divided by the length of all log counts, beside form."""
    n = len(form)
    value = np.log1p(count)
    length = np.sqrt(np.bincount(doc, value**2, n))
    at = place[bucket]
    keep = at >= 0
    bag = np.bincount(doc[keep] * KEPT + at[keep], value[keep], n * KEPT).reshape(n, KEPT)
    return np.concatenate([(bag / np.maximum(length, 1)[:, None] * 4).astype(np.float32), form], 1)


def informative(doc: np.ndarray, bucket: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Places of the KEPT buckets whose presence tells most about the label among the labelled documents, by the deviation of
    its rate between the labels; -1 for the others."""
    place = np.full(HASHES, -1, np.int64)
    if len(y):
        ones = y > 0.5
        seen = [np.bincount(bucket[ones[doc] == side], minlength=HASHES) for side in (True, False)]
        n = [max(1, int(ones.sum())), max(1, int((~ones).sum()))]
        p = (seen[0] + seen[1] + 1) / (n[0] + n[1] + 2)
        z = np.abs(seen[0] / n[0] - seen[1] / n[1]) / np.sqrt(p * (1 - np.minimum(p, 0.999)) * (1 / n[0] + 1 / n[1]))
        best = np.argsort(-z, kind="stable")[:KEPT]
        place[np.sort(best)] = np.arange(len(best))
    return place


def _distinct(doc: np.ndarray, h: np.ndarray, n: int) -> np.ndarray:
    """Distinct words of each document."""
    mixed = np.sort((h >> np.uint64(24)) | (doc.astype(np.uint64) << np.uint64(40)))
    first = np.append(True, mixed[1:] != mixed[:-1])[: len(mixed)]
    return np.bincount((mixed[first] >> np.uint64(40)).astype(np.int64), minlength=n)


def meta_features(lang: list, source: list, n_chars: list) -> np.ndarray:
    """Language and source by hash, and the stated size."""
    import zlib

    out = np.zeros((len(lang), META + 3), np.float32)
    for i, (a, b, n) in enumerate(zip(lang, source, n_chars, strict=True)):
        out[i, zlib.crc32(f"lang {a}".encode()) % META] = 1
        out[i, zlib.crc32(f"source {b}".encode()) % META] = 1
        n = max(0, n or 0)
        out[i, META:] = np.log1p(n) / 10, n < 200, n > 20_000
    return out


class Logistic:
    def __init__(self, x: np.ndarray, y: np.ndarray, l2: float = 1e-3, steps: int = 120):
        self.mean, self.w, self.b = x.mean(0), np.zeros(x.shape[1], np.float32), float(np.log((y.mean() + 1e-3) / (1 - y.mean() + 1e-3)))
        x, y = (x - self.mean).astype(np.float32), y.astype(np.float32)
        rate = np.float32(1 / (0.25 * max(1e-6, float((x**2).sum(1).mean())) + l2))
        momentum, look, look_b, b = self.w, self.w, self.b, self.b
        for t in range(steps):  # Nesterov's accelerated gradient
            g = (1 / (1 + np.exp(-(x @ look + np.float32(look_b)))) - y).astype(np.float32)
            new, new_b = look - rate * (x.T @ g / np.float32(len(y)) + np.float32(l2) * look), look_b - 4 * rate * g.mean() * min(1.0, 1 / rate)
            k = np.float32(t / (t + 3))
            look, look_b = new + k * (new - momentum), new_b + k * (new_b - b)
            momentum, b = new, new_b
        self.w, self.b = momentum.astype(np.float32), float(b - self.mean @ momentum)

    def logit(self, x: np.ndarray) -> np.ndarray:
        return x @ self.w + self.b


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


class CoTrained:
    """Two views, their calibrations and their combination, for one label; place: the buckets that its text view looks at."""

    place: np.ndarray

    def __init__(self, text: np.ndarray, meta: np.ndarray, y: np.ndarray, pool_text: np.ndarray, pool_meta: np.ndarray, rounds: int = 4, per_round: int = 150, sure: float = 0.95):
        self.prior = float(y.mean()) if len(y) else 0.5
        self.fitted = len(y) >= 20 and 0 < self.prior < 1
        if not self.fitted:
            return
        held = np.arange(len(y)) % 4 == 0
        fit = ~held if len(np.unique(y[~held])) == 2 else np.ones(len(y), bool)
        views, pools = [text, meta], [pool_text, pool_meta]
        extra: list[dict[int, float]] = [{}, {}]
        models: list[Logistic] = []
        for r in range(rounds + 1):
            models = []
            for v in (0, 1):
                ids = np.array(list(extra[v]), np.int64)
                x = np.concatenate([views[v][fit], pools[v][ids]]) if len(ids) else views[v][fit]
                models.append(Logistic(x, np.concatenate([y[fit], [extra[v][i] for i in ids.tolist()]]) if len(ids) else y[fit]))
            if r == rounds or not len(pool_text):
                break
            for v in (0, 1):
                p = sigmoid(models[v].logit(pools[v]))
                for label, score in ((1.0, p), (0.0, 1 - p)):
                    share = self.prior if label else 1 - self.prior
                    best = np.argsort(-score, kind="stable")[: max(1, round(per_round * share))]
                    extra[1 - v].update((int(i), label) for i in best if score[i] >= sure)
        self.pseudo = [len(e) for e in extra]
        self.models = models
        z = np.stack([m.logit(x[held]) for m, x in zip(models, views, strict=True)], 1)
        if len(np.unique(y[held])) < 2:
            z, held = np.stack([m.logit(x) for m, x in zip(models, views, strict=True)], 1), np.ones(len(y), bool)
        self.platt = [Logistic(z[:, v : v + 1], y[held], 1e-4, 400) for v in (0, 1)]
        self.join = Logistic(self._calibrated(z), y[held], 1e-3, 400)

    def _calibrated(self, z: np.ndarray) -> np.ndarray:
        return np.stack([np.clip(p.logit(z[:, v : v + 1]), -12, 12) for v, p in enumerate(self.platt)], 1)

    def scores(self, text: np.ndarray, meta: np.ndarray) -> np.ndarray:
        """Columns: combined, text view, metadata view."""
        if not self.fitted:
            return np.full((len(text), 3), self.prior)
        c = self._calibrated(np.stack([self.models[0].logit(text), self.models[1].logit(meta)], 1))
        return np.concatenate([sigmoid(self.join.logit(c))[:, None], sigmoid(c)], 1)


def draw(docs: DataFrame, labels: DataFrame, targets: tuple[str, ...], sample: int, pool: int) -> list[Row]:
    """Feature rows (w, c, f, m, id, labels) of a sample of labelled and one of unlabelled documents, drawn by a hash of id and
    text: about sample and pool of them, at most a quarter more.

    Features are made where the documents are; only those of the samples reach the driver.  Equal rows are drawn once, so
    neither an id nor a text that is repeated without end fills the samples.
    """
    spot = F.pmod(F.xxhash64("doc_id", "text", F.lit(17)), F.lit(1_000_003))
    clean = labels.where("doc_id is not null").groupBy("doc_id").agg(*[F.min(F.when(F.col(t).isin(0, 1), F.col(t))).alias(t) for t in targets])
    n_labels, n_docs = clean.count(), docs.count()
    cut = lambda n, most: F.lit(int(1_000_003 * min(1.0, most / max(1, n))))
    mine = docs.select("doc_id", F.col("text").cast("string").alias("text"), "lang", "source", "n_chars")
    mine = mine.withColumn("spot", spot).withColumn("tie", F.xxhash64("doc_id", "text", "lang", "source", "n_chars", F.lit(18)))
    rows = mine.where(F.col("spot") < F.greatest(cut(n_labels, sample), cut(n_docs, pool)))
    rows = rows.join(clean.withColumn("known", F.lit(1)), "doc_id", "left")
    known = F.col("known").isNotNull()
    rows = rows.where(F.col("spot") < F.when(known, cut(n_labels, sample)).otherwise(cut(n_docs, pool)))

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 256):
                part = b.slice(lo, 256)
                words, counts, forms = [], [], []
                for doc, bucket, count, form in parts(part.column(0)):
                    cuts = np.searchsorted(doc, np.arange(len(form) + 1))
                    for i in range(len(form)):
                        words.append(bucket[cuts[i] : cuts[i + 1]].astype(np.uint16).tobytes())
                        counts.append(np.minimum(count[cuts[i] : cuts[i + 1]], 65535).astype(np.uint16).tobytes())
                        forms.append(form[i].tobytes())
                m = meta_features(*(part.column(k).to_pylist() for k in (1, 2, 3))).astype(np.float16)
                yield pa.RecordBatch.from_arrays([*(pa.array(x, pa.binary()) for x in (words, counts, forms, [x.tobytes() for x in m])), *part.columns[4:]], names=["w", "c", "f", "m", "id", *targets, "known", "spot", "tie"])

    given = rows.select("text", "lang", "source", "n_chars", "doc_id", *[F.col(t).cast("int").alias(t) for t in targets], "known", "spot", "tie")
    made = given.mapInArrow(features, "w binary, c binary, f binary, m binary, id long, " + ", ".join(f"{t} int" for t in targets) + ", known int, spot long, tie long")
    drawn = Workspace(docs.sparkSession, "quality").save(made.dropDuplicates(["id", "spot", "tie"]), "drawn")
    got = []
    for told, most in ((known, sample), (~known, pool)):
        got += drawn.where(told).orderBy("spot", "tie").limit(most + most // 4).collect()
    return got


def fit(docs: DataFrame, labels: DataFrame, targets: tuple[str, ...] = ("quality", "toxic"), sample: int = 4000, pool: int = 3000) -> dict[str, CoTrained]:
    """Fits a model for each target on the bounded samples of draw.

    Labels that are null or neither 0 nor 1 don't count; of several rows of one doc_id the least label is taken.
    """
    got = draw(docs, labels, targets, sample, pool)
    got.sort(key=lambda r: (r["id"] is None, r["id"] or 0, r["w"]))
    doc = np.repeat(np.arange(len(got)), [len(r["w"]) // 2 for r in got])
    bucket, count = (np.frombuffer(b"".join(r[c] for r in got), np.uint16).astype(np.int64) for c in ("w", "c"))
    form = np.array([np.frombuffer(r["f"], np.float32) for r in got], np.float32).reshape(len(got), 9)
    meta = np.array([np.frombuffer(r["m"], np.float16) for r in got], np.float32).reshape(len(got), META + 3)
    out = {}
    for t in targets:
        y = np.array([-1 if r[t] is None else r[t] for r in got], np.float64)
        free = np.array([all(r[x] is None for x in targets) for r in got], bool)
        told = np.flatnonzero(y >= 0)
        fits = told[np.arange(len(told)) % 4 != 0]  # the others calibrate
        rank = np.full(len(got), -1)
        rank[fits] = np.arange(len(fits))
        mine = rank[doc] >= 0
        place = informative(rank[doc[mine]], bucket[mine], y[fits])
        text = dense(doc, bucket, count, form, place)
        out[t] = CoTrained(text[told], meta[told], y[told], text[free], meta[free])
        out[t].place = place
    return out


def score(docs: DataFrame, models: dict[str, CoTrained], floor: float = 0.5, toxic_floor: float = 0.5) -> DataFrame:
    """(doc_id, quality, text_view, meta_view, toxic, keep) of every document; quality and toxic are probabilities.

    keep: quality is at least floor and toxic under toxic_floor.  A null text counts as empty, null metadata as a value of its
    own; where a label wasn't learned (no documents of both values), its prior is the score.  Equal rows give equal rows, an
    empty table none; other columns aren't looked at.
    """
    shared = docs.sparkSession.sparkContext.broadcast(models)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for b in batches:
            for lo in range(0, b.num_rows, 256):
                part = b.slice(lo, 256)
                meta = meta_features(*(part.column(k).to_pylist() for k in (2, 3, 4)))
                q, x, at = np.zeros((len(meta), 3)), np.zeros(len(meta)), 0
                for piece in parts(part.column(1)):
                    rows = slice(at, at + len(piece[3]))
                    at = rows.stop
                    q[rows] = m["quality"].scores(dense(*piece, m["quality"].place), meta[rows])
                    if "toxic" in m:
                        x[rows] = m["toxic"].scores(dense(*piece, m["toxic"].place), meta[rows])[:, 0]
                yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array(q[:, k]) for k in range(3)), pa.array(x), pa.array((q[:, 0] >= floor) & (x < toxic_floor))], names=["doc_id", "quality", "text_view", "meta_view", "toxic", "keep"])

    return docs.select("doc_id", F.col("text").cast("string"), "lang", "source", "n_chars").mapInArrow(run, "doc_id long, quality double, text_view double, meta_view double, toxic double, keep boolean")
