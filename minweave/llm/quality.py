"""Quality by co-training two views of a page.

The content view measures the text itself (shares and neighbourhoods of character classes, repetition, word lengths, layout of
lines); the metadata view holds the other columns alone (language, source, recorded length) and never reads the text.  Each view's
classifier labels the pool rows it is surest of for the other view, over several rounds.  The views are fitted on three quarters of the
labelled sample and on pseudo-labels; the last quarter, which no view was fitted on, calibrates them and combines them into one score.

The labelled sample and the unlabelled pool are bounded (``SAMPLE``, ``POOL`` rows, the smallest by a hash of the id); every
document is scored.

Defined results: null text is empty; null language, source or length is a value of its own; without labels of both classes
all scores are 0.5; a sample whose last quarter holds fewer than ``ENOUGH`` rows of a class is not parted; repeated labels of an id count as their smallest; of rows
that share a sampled id the one of smallest hash is learnt from.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from minweave.llm.common import table, text_of
from minweave.llm.linear import fit_logistic, fit_platt, sigmoid

SAMPLE = 5000
POOL = 5000
ROUNDS = 4
SHARE = 0.05  # of the pool that a view labels for the other in a round
ENOUGH = 10
THRESHOLD = 0.5
HASHED = 32  # places for language and source


def _classes() -> np.ndarray:
    """Byte to class: lower case, upper case, digit, space, line feed, sentence mark, other ASCII mark, beyond ASCII."""
    out = np.full(256, 6, np.uint8)
    out[ord("a") : ord("z") + 1], out[ord("A") : ord("Z") + 1], out[ord("0") : ord("9") + 1] = 0, 1, 2
    out[[9, 13, 32]], out[10], out[[ord(c) for c in ".,;:?'\"()-"]], out[128:] = 3, 4, 5, 7
    return out


CLASSES = _classes()


def content_view(text: str) -> np.ndarray:
    """Shares of neighbouring character classes and measures of repetition."""
    raw = text.encode("utf-8", "surrogatepass")
    kinds = CLASSES[np.frombuffer(raw, np.uint8)]
    pairs = np.bincount(kinds[:-1] * 8 + kinds[1:], minlength=64)[:64] if len(kinds) > 1 else np.zeros(64)
    words = raw.split()
    n = max(1, len(words))
    repeats = sum(map(eq, words, words[1:])) / n
    distinct = len(set(words)) / n ** 0.8
    length = sum(map(len, words)) / n
    lone = sum([len(w) == 1 for w in words]) / n
    lines = text.count("\n") + 1
    ended = text.count(".\n") + text.endswith(".")
    layout = [np.log1p(lines) / 5, np.log1p(len(text) / lines) / 8, ended / lines, text.count("\n\n") / lines]
    return np.concatenate([np.sqrt(pairs / max(1, len(kinds))), [repeats, distinct, length / 10, lone, float(not words)], layout])


def metadata_view(lang: str | None, source: str | None, n_chars: int | None) -> np.ndarray:
    """Language, source and recorded length."""
    out = np.zeros(2 * HASHED)
    out[zlib.crc32((lang or "\0").encode()) % HASHED] = 1
    out[HASHED + zlib.crc32((source or "\0").encode()) % HASHED] = 1
    size = np.log1p(max(0, n_chars or 0)) / 10
    return np.concatenate([out, [size, size * size, float(n_chars is None), *(size < bound for bound in (0.3, 0.4, 0.5))]])


class View:
    """A scaled logistic classifier."""

    def fit(self, x: np.ndarray, y: np.ndarray, weight: np.ndarray) -> View:
        self.mean, self.scale = x.mean(0), x.std(0) + 1e-3
        self.w, self.b = fit_logistic((x - self.mean) / self.scale, y, ridge=3.0, weight=weight, steps=250)
        return self

    def raw(self, x: np.ndarray) -> np.ndarray:
        return (x - self.mean) / self.scale @ self.w + self.b


def co_train(views: tuple[np.ndarray, np.ndarray], y: np.ndarray, pool: tuple[np.ndarray, np.ndarray], rounds: int = ROUNDS) -> tuple | None:
    """Both views and their calibrated combination, or None without both classes."""
    if len(set(y.tolist())) < 2:
        return None
    # every fourth row is kept for calibration, where that leaves enough of both classes to calibrate with
    last = np.arange(len(y)) % 4 == 3
    parted = min(y[last].sum(), (1 - y[last]).sum()) >= ENOUGH
    apart, held = (tuple(v[last] for v in views), y[last]) if parted else (views, y)
    views, y = (tuple(v[~last] for v in views), y[~last]) if parted else (views, y)
    given: list[dict[int, float]] = [{}, {}]  # pseudo-labels that each view has received, by pool row
    share = float(y.mean())
    made = [View(), View()]
    for _ in range(rounds + 1):
        for v in (0, 1):
            rows = list(given[v])
            x = np.concatenate([views[v], pool[v][rows]])
            target = np.concatenate([y, np.array([given[v][i] for i in rows])])
            made[v].fit(x, target, np.concatenate([np.ones(len(y)), np.full(len(rows), 0.5)]))
        if not len(pool[0]):
            break
        for v in (0, 1):
            p = sigmoid(made[v].raw(pool[v]))
            take = max(1, int(SHARE * len(p)))
            best = np.argsort(-p)[: max(1, int(take * share))]
            worst = np.argsort(p)[: max(1, int(take * (1 - share)))]
            for i in best.tolist():
                if p[i] > 0.8:
                    given[1 - v].setdefault(i, 1.0)
            for i in worst.tolist():
                if p[i] < 0.2:
                    given[1 - v].setdefault(i, 0.0)
    raws = [m.raw(x) for m, x in zip(made, apart, strict=True)]
    platt = [fit_platt(r, held) for r in raws]
    both = np.stack([a * r + b for (a, b), r in zip(platt, raws, strict=True)], axis=1)
    w, b = fit_logistic(np.clip(both, -8, 8), held, ridge=1.0, steps=400)
    return made, platt, np.maximum(w, 0.0), b


def combined(model: tuple, content: np.ndarray, metadata: np.ndarray) -> np.ndarray:
    made, platt, w, b = model
    both = np.stack([a * m.raw(x) + c for m, (a, c), x in zip(made, platt, (content, metadata), strict=True)], axis=1)
    return sigmoid(np.clip(both, -8, 8) @ w + b)


def _matrix(rows: list) -> np.ndarray:
    return np.array(rows).reshape(len(rows), len(rows[0]) if len(rows) else 0)


def _views(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    texts, langs, sources, sizes = (batch.column(i).to_pylist() for i in range(1, 5))
    return _matrix([content_view(t) for t in texts]), _matrix([metadata_view(*r) for r in zip(langs, sources, sizes, strict=True)])


def scored(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, pool: int = POOL) -> DataFrame:
    """(doc_id, content_score, metadata_score, score, predicted) for every row: higher is better."""
    spark = docs.sparkSession
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("text"), F.col("lang").cast("string").alias("lang"), F.col("source").cast("string").alias("source"), F.col("n_chars").cast("long").alias("n_chars"))
    known = labels.filter("doc_id is not null and quality is not null").groupBy("doc_id").agg(F.min("quality").cast("double").alias("y"))
    learn = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    extra = rows.select("doc_id").filter("doc_id is not null").join(known.select("doc_id"), "doc_id", "left_anti").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(pool).withColumn("y", F.lit(None).cast("double"))
    wanted = F.broadcast(learn.unionByName(extra))

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            content, metadata = _views(batch)
            yield pa.record_batch([batch.column(0), batch.column(5), batch.column(6), pa.array(content.tolist(), pa.list_(pa.float64())), pa.array(metadata.tolist(), pa.list_(pa.float64()))], names=["doc_id", "y", "h", "content", "metadata"])

    met = rows.join(wanted, "doc_id").withColumn("h", F.xxhash64("text", "lang", "source", "n_chars"))
    measured = met.mapInArrow(measure, "doc_id long, y double, h long, content array<double>, metadata array<double>")
    seen = measured.groupBy("doc_id", "y").agg(F.min_by("content", "h").alias("content"), F.min_by("metadata", "h").alias("metadata")).toPandas().sort_values("doc_id")
    has = seen["y"].notna().to_numpy()
    content, metadata = _matrix(seen["content"].tolist()), _matrix(seen["metadata"].tolist())
    model = spark.sparkContext.broadcast(co_train((content[has], metadata[has]), seen["y"].to_numpy()[has], (content[~has], metadata[~has])) if len(seen) else None)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = batch.num_rows
            if model.value is None or not n:
                out = [np.full(n, 0.5)] * 3
            else:
                made, platt, _, _ = model.value
                views = _views(batch)
                out = [*(sigmoid(a * m.raw(x) + c) for m, (a, c), x in zip(made, platt, views, strict=True)), combined(model.value, *views)]
            yield pa.record_batch([batch.column(0), *(pa.array(x, pa.float64()) for x in out)], names=["doc_id", "content_score", "metadata_score", "score"])

    got = rows.mapInArrow(run, "doc_id long, content_score double, metadata_score double, score double")
    return got.withColumn("predicted", (F.col("score") >= THRESHOLD).cast("int"))


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality score of every document."""
    return scored(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
