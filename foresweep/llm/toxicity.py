"""Toxicity by compression distance: two zstandard dictionaries, one of ordinary and one of toxic text.

Training, on the labelled rows of the training part (at most `per_class` of each class, the lowest
by a hash of the id; the one bounded sample here):
- the ordinary dictionary is trained by zstandard on all windows of these ordinary texts;
- toxic texts are mostly ordinary words, so the toxic dictionary has the same content and, before it,
  the word beginnings that set toxic texts apart, because they are in far more toxic than ordinary
  training texts, the strongest last (a dictionary trained by zstandard on toxic windows did much worse,
  see README); how many bytes of them is doubled as long as the loss on left-out training texts falls;
- each text is cut into windows of words, each window is compressed with either dictionary, and the
  lengths saved by the toxic one are summed up by their largest values and the numbers of windows
  beyond thresholds. A logistic calibration turns these into a score from 0 to 1.

Scoring covers every window of every whole text. Null and empty texts get the score of a text
without savings; equal texts get equal scores; the id isn't an input of a score.
"""

from __future__ import annotations

import random
import zlib
from collections import Counter
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

WORDS, BASE, MARKED = 8, 6000, 500
#: Lower-cases A-Z and blanks out every other ASCII character but letters.
LETTERS = bytes(c + 32 if 65 <= c <= 90 else c if c >= 128 or 97 <= c <= 122 else 32 for c in range(256))


def units(text: bytes) -> list[bytes]:
    return text.translate(LETTERS).split()


def windows(text: bytes) -> list[bytes]:
    w = units(text)
    return [b" " + b" ".join(w[i : i + WORDS]) for i in range(0, len(w), WORDS)]


def compressor(content: bytes) -> zstandard.ZstdCompressor:
    p = zstandard.ZstdCompressionParameters.from_level(1, source_size=128, dict_size=len(content), write_content_size=False, write_checksum=False, write_dict_id=False, min_match=3, strategy=zstandard.STRATEGY_LAZY2, target_length=1)
    d = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
    d.precompute_compress(compression_params=p)
    return zstandard.ZstdCompressor(dict_data=d, compression_params=p)


@lru_cache(4)
def _pair(ordinary: bytes, toxic: bytes):
    return compressor(ordinary).compress, compressor(toxic).compress


def features(saved: np.ndarray) -> list[float]:
    """The largest savings, and the numbers and shares of windows that reach thresholds."""
    s, n = np.sort(saved)[::-1][:4], max(1, len(saved))
    over = [int((saved >= t).sum()) for t in (2, 3, 4, 5)]
    return [*s, *[0] * (4 - len(s)), *np.log1p(over), *np.sqrt(np.array(over) / n), saved.sum() / n, np.log(n)]


FEATURES = len(features(np.zeros(0)))


@dataclass
class Classifier:
    """Two dictionaries, of BASE bytes and of these and the marked beginnings, and some forty numbers."""

    ordinary: bytes
    toxic: bytes
    mean: np.ndarray
    scale: np.ndarray
    weights: np.ndarray

    def saved(self, text: bytes) -> np.ndarray:
        a, b = _pair(self.ordinary, self.toxic)
        return np.array([len(a(w)) - len(b(w)) for w in windows(text)], np.int64)

    def scores(self, texts: list[bytes]) -> np.ndarray:
        return self.of([features(self.saved(t)) for t in texts])

    def of(self, rows) -> np.ndarray:
        # beyond what training texts showed, a feature counts as at the edge
        x = np.clip((np.array(rows, float).reshape(len(rows), -1) - self.mean) / self.scale, -4, 4)
        return 1 / (1 + np.exp(-(self.weights[0] + x @ self.weights[1:])))


def distinctive(toxic: list[bytes], ordinary: list[bytes], least: int = 8, ratio: float = 10, lengths=range(5, 11), size: int | None = None) -> bytes:
    """Beginnings of words, with the blank before them, that toxic texts have `ratio` times as often as
    ordinary ones; all, or the strongest in `size` bytes."""

    def beginnings(texts):
        c: Counter = Counter()
        for t in texts:
            c.update({w[:k] for w in (b" " + u for u in set(units(t))) for k in lengths if len(w) >= k})
        return c

    a, b = beginnings(toxic), beginnings(ordinary)
    least = min(least, max(3, len(toxic) // 40))
    rate = {g: n / max(1, len(toxic)) * max(1, len(ordinary)) / (b[g] + 0.5) for g, n in a.items() if n >= least}
    marked: Counter = Counter()
    for t in toxic:
        for w in (b" " + u for u in set(units(t))):
            some = [w[:k] for k in lengths if len(w) >= k and rate.get(w[:k], 0) >= ratio]
            if some:  # pure and long: each more byte weighs as 15 percent of the rate
                marked[max(some, key=lambda g: (min(rate[g], 60) * 1.15 ** len(g), g))] += 1
    out: list[bytes] = []
    for g in sorted(marked, key=lambda g: (-marked[g] * np.log(min(rate[g], 200)), g)):
        if marked[g] < least or any(g in o for o in out):
            continue
        if size and sum(map(len, out)) + len(g) > size:
            break
        out.append(g)
    return b"".join(out[::-1])


def fit(toxic: list[bytes], ordinary: list[bytes]) -> Classifier:
    toxic, ordinary = list(dict.fromkeys(toxic)), list(dict.fromkeys(ordinary))  # copies count once
    pool = [w for t in ordinary for w in windows(t)]
    # zstandard takes its segments stretch by stretch, and only the last BASE bytes stay: no text has a fixed place
    random.Random(0).shuffle(pool)
    try:
        base = zstandard.train_dictionary(8192, pool, k=64, d=6, level=1).as_bytes()[-BASE:]
    except zstandard.ZstdError:  # too little text to train on: it is the dictionary itself
        base = b"".join(pool)[-BASE:] or b" the and of"
    base = base.rjust(16, b" ")
    if not len(toxic) or not len(ordinary):
        model = Classifier(base, distinctive(toxic, ordinary, size=MARKED) + base, np.zeros(FEATURES), np.ones(FEATURES), np.r_[-1.0, np.zeros(FEATURES)])
        model.weights[0] = 3.0 if len(toxic) else -3.0
        return model
    size, marked = MARKED, distinctive(toxic, ordinary, size=MARKED)
    loss = None
    while len(more := distinctive(toxic, ordinary, size=2 * size)) > len(marked):
        loss = left_out_loss(base, toxic, ordinary, size) if loss is None else loss
        after = left_out_loss(base, toxic, ordinary, 2 * size)
        if after >= loss:
            break
        size, marked, loss = 2 * size, more, after
    return calibrated(base, marked + base, toxic, ordinary)


def left_out_loss(base: bytes, toxic: list[bytes], ordinary: list[bytes], size: int, parts: int = 3) -> float:
    """Mean log loss on each part of the texts by a model of the other parts, with `size` bytes of beginnings."""
    loss = 0.0
    for k in range(parts):
        t, o = ([x for i, x in enumerate(c) if i % parts != k] for c in (toxic, ordinary))
        if t and o:
            model = calibrated(base, distinctive(t, o, size=size) + base, t, o)
            loss -= np.log(model.scores(toxic[k::parts]) + 1e-9).sum() + np.log(1 - model.scores(ordinary[k::parts]) + 1e-9).sum()
    return loss / (len(toxic) + len(ordinary))


def calibrated(base: bytes, marked: bytes, toxic: list[bytes], ordinary: list[bytes]) -> Classifier:
    model = Classifier(base, marked, np.zeros(FEATURES), np.ones(FEATURES), np.r_[-1.0, np.zeros(FEATURES)])
    x = np.array([features(model.saved(t)) for t in [*toxic, *ordinary]], float).reshape(-1, FEATURES)
    y = np.r_[np.ones(len(toxic)), np.zeros(len(ordinary))]
    model.mean, model.scale = x.mean(0), x.std(0) + 1e-9
    z = np.c_[np.ones(len(x)), np.clip((x - model.mean) / model.scale, -4, 4)]
    w = np.zeros(z.shape[1])
    for _ in range(30):  # Newton steps of a ridge-penalised logistic regression
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        w -= np.linalg.solve(z.T @ (z * (p * (1 - p))[:, None]) + 0.3 * np.eye(len(w)), z.T @ (p - y) + 0.3 * w)
    model.weights = w
    return model


def held_out(ids, mod: int = 3, out_at: int = 1) -> list[bool]:
    return [zlib.crc32(b"" if i is None else str(i).encode()) % mod == out_at for i in ids]


def train(docs: DataFrame, labels: DataFrame, per_class: int = 2000, mod: int = 3, out_at: int = 1) -> Classifier:
    """A classifier from labelled rows whose crc32(id) mod `mod` isn't `out_at`: of each class the
    per_class lowest by a hash of the id, or fewer, which come to the driver."""
    part = F.crc32(F.col("doc_id").cast("string").cast("binary")) % mod != out_at
    known = labels.select("doc_id", "toxic").where("doc_id is not null and toxic in (0, 1)").where(part).distinct()
    ids = None
    for k in (0, 1):
        some = known.where(F.col("toxic") == k).orderBy(F.xxhash64("doc_id"), "doc_id").limit(per_class)
        ids = some if ids is None else ids.union(some)
    rows = docs.select("doc_id", "text").join(F.broadcast(ids), "doc_id").toArrow()
    got: dict[int, list] = {0: [], 1: []}
    order = np.argsort(rows.column("doc_id").to_numpy(), kind="stable") if rows.num_rows else []
    texts, flags = rows.column("text").cast(pa.binary()).to_pylist(), rows.column("toxic").to_pylist()
    for i in order:
        got[flags[i]].append(texts[i] or b"")
    return fit(got[1], got[0])


def score(docs: DataFrame, model: Classifier, cut: float = 0.7, mod: int = 3, out_at: int = 1, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, held_out, score, predicted) of every row."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for b in common.slices(batches):
            s = sent.value.scores(common.texts(b))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(held_out(b.column(0).to_pylist(), mod, out_at)), pa.array(s), pa.array((s >= cut).astype(np.int32))], [id_col, "held_out", "score", "predicted"])

    src = docs.select(F.col(id_col), F.col(text_col).cast("string").alias("text"))
    return src.mapInArrow(run, f"`{id_col}` {src.schema[id_col].dataType.simpleString()}, held_out boolean, score double, predicted int")


def rejected(docs: DataFrame, model: Classifier, cut: float = 0.7, text_col: str = "text") -> DataFrame:
    """docs without the rows that score `cut` or more; all columns stay."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for b in common.slices(batches):
            yield b.filter(pa.array(sent.value.scores(common.texts(b, text_col)) < cut))

    return docs.mapInArrow(run, docs.schema)


def op6_compression_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    return score(docs, train(docs, common.table(spark, sf_dir, "labels")))
