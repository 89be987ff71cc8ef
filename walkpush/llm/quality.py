"""Quality scores: random Fourier features of document statistics, ridge regression, isotonic calibration.

Each whole text gives a row of statistics (map-only, written once to the shared folder). Random Fourier features
with fixed seeds approximate a Gaussian kernel over the standardised statistics. The ridge weights solve the normal
equations whose two sums are added up in each partition and then over partitions; the calibration maps raw values to
0..1 by pool-adjacent-violators over a histogram of rows the ridge has not seen, with linear steps between blocks. The
score is 0.998 of that and 0.002 of the raw value's logistic, which only orders rows that the calibration ties.

The fit uses at most about `MOST_LABELLED` labelled rows, drawn by a hash of doc_id (a documented bound on a
classifier's sample); statistics and scores cover every document.

Cases: a null or empty text has statistics of its own (all zero) and gets a score; duplicate labels count twice, null
labels are left out; without labels every score is 0.5; repeated rows are alike; extra columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F, types as T

from walkpush.llm.common import annotate, crc_mod, prepare, settled, table

MOST_LABELLED = 100_000
FEATURES = 384
RIDGE = 1e-3
#: The kernel's width in standard deviations, times the root of the number of statistics.
WIDTH = 1.0
SEED = 20
THRESHOLD = 0.3
BINS = 2000
#: Partitions that sum the normal equations; each sends one matrix.
SUMS = 8

_SYMBOLS = np.frombuffer(b"#*$%&|<>", np.uint8)
_STATISTICS = 24


def statistics(text: bytes | None) -> np.ndarray:
    """Statistics of one text, all near 0..1 or logarithms."""
    out = np.zeros(_STATISTICS, np.float32)
    if not text:
        return out
    h = np.bincount(np.frombuffer(text, np.uint8), minlength=256)
    n = len(text)
    words, lines = text.split(), [x for x in text.split(b"\n") if x.strip()]
    count = max(1, len(words))
    upper, lower, digits = h[65:91].sum(), h[97:123].sum(), h[48:58].sum()
    sizes = np.fromiter(map(len, words), np.int64, len(words)) if words else np.zeros(1, np.int64)
    distinct = len(set(words))
    lengths = np.fromiter(map(len, lines), np.int64, len(lines)) if lines else np.zeros(1, np.int64)
    out[:] = (
        np.log1p(n), np.log1p(len(words)), np.log1p(len(lines)), upper / max(1, upper + lower), digits / n, h[128:].sum() / n, h[_SYMBOLS].sum() / count, h[33] / count, h[124] / count, (h[46] + h[63]) / count, h[44] / count, (h[58] + h[59]) / count,
        (h[34] + h[39] + h[40] + h[41]) / count, (h[45] + h[47] + h[64] + h[95] + h[61]) / count, sizes.mean() / 10, sizes.std() / 10, (sizes > 20).mean(), distinct / count, np.log1p(count / max(1, distinct)), 1 - len(set(lines)) / max(1, len(lines)),
        np.log1p(lengths.mean()) / 5, lengths.std() / max(1.0, lengths.mean()), sum(x[-1] in b".!?" for x in lines) / max(1, len(lines)), (h[32] + h[9] + h[10] + h[13]) / n,
    )
    return out


def features(x: np.ndarray, model: dict) -> np.ndarray:
    """Random Fourier features [row, FEATURES + 1], a constant last."""
    rng = np.random.default_rng(SEED)
    w = rng.normal(size=(x.shape[1], FEATURES)) / (WIDTH * np.sqrt(x.shape[1]))
    b = rng.uniform(0, 2 * np.pi, FEATURES)
    z = np.clip((x - model["mean"]) / model["std"], -6, 6)
    return np.concatenate([np.sqrt(2 / FEATURES) * np.cos(z @ w + b), np.ones((len(x), 1))], axis=1)


def isotonic(value: np.ndarray, hits: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pool adjacent violators over sorted values with hits of count: a block's mean value and its share."""
    blocks: list[list[float]] = []
    for v, h, c in zip(value, hits, count, strict=True):
        blocks.append([v * c, h, c])
        while len(blocks) > 1 and blocks[-2][1] * blocks[-1][2] >= blocks[-1][1] * blocks[-2][2]:
            top = blocks.pop()
            blocks[-1] = [a + b for a, b in zip(blocks[-1], top, strict=True)]
    b = np.array(blocks).reshape(-1, 3)
    return b[:, 0] / b[:, 2], b[:, 1] / b[:, 2]


def predict(x: np.ndarray, model: dict) -> np.ndarray:
    if "weights" not in model:
        return np.full(len(x), 0.5)
    raw = features(x, model) @ model["weights"]
    if "x" not in model:
        return np.clip(raw, 0, 1)
    return np.clip(0.998 * np.interp(raw, model["x"], model["y"]) + 0.002 / (1 + np.exp(-raw)), 0, 1)


def _rows(stats: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(stats.to_pylist()), np.float32).reshape(len(stats), _STATISTICS).astype(np.float64)


def fit(stats: DataFrame, labels: DataFrame, calibrate, most: int = MOST_LABELLED) -> dict:
    """stats: doc_id, stats (packed). labels: doc_id, quality. calibrate: a condition on doc_id that sets calibration rows apart."""
    known = labels.where("quality is not null and doc_id is not null").select("doc_id", F.col("quality").cast("double").alias("y"))
    n = known.count()
    if not n:
        return {}
    draw = F.pmod(F.xxhash64(F.col("doc_id"), F.lit(23)), F.lit(1 << 30)) / F.lit(float(1 << 30))
    rows = settled(stats.join(known.where(draw < min(1.0, most / n)), "doc_id").select("stats", "y", calibrate.alias("calibrate")).repartition(SUMS))
    train = rows.where(~F.col("calibrate"))
    model: dict = {}
    moments = _summed(train, lambda x, y: np.concatenate([[len(x)], x.sum(axis=0), (x * x).sum(axis=0)]))
    if moments is None:
        return {}
    mean = moments[1 : 1 + _STATISTICS] / moments[0]
    model |= {"mean": mean, "std": np.sqrt(np.maximum(moments[1 + _STATISTICS :] / moments[0] - mean**2, 1e-6))}

    def equations(x, y):
        f = features(x, model)
        return np.concatenate([(f.T @ f).ravel(), f.T @ y])

    total = _summed(train, equations)
    d = FEATURES + 1
    model["weights"] = np.linalg.solve(total[: d * d].reshape(d, d) + RIDGE * moments[0] * np.eye(d) / d, total[d * d :])

    def histogram(x, y):
        at = np.clip(((features(x, model) @ model["weights"] + 0.5) / 2 * BINS).astype(int), 0, BINS - 1)
        return np.concatenate([np.bincount(at, y, BINS), np.bincount(at, minlength=BINS)])

    if (held := _summed(rows.where("calibrate"), histogram)) is not None:
        use = held[BINS:] > 0
        model["x"], model["y"] = isotonic(((np.arange(BINS) + 0.5) / BINS * 2 - 0.5)[use], held[:BINS][use], held[BINS:][use])
    return model


def _summed(rows: DataFrame, f) -> np.ndarray | None:
    """The sum over partitions of f(statistics, labels), a vector; None where there are no rows."""

    def one(batches):
        total = None
        for b in batches:
            if b.num_rows:
                part = f(_rows(b.column(0)), b.column(1).to_numpy())
                total = part if total is None else total + part
        if total is not None:
            yield pa.RecordBatch.from_arrays([pa.array([total.astype(np.float64).tobytes()], pa.binary())], names=["v"])

    got = rows.select("stats", "y").mapInArrow(one, T.StructType([T.StructField("v", T.BinaryType())])).collect()
    return sum(np.frombuffer(r["v"]) for r in got) if got else None


def scores(docs: DataFrame, labels: DataFrame, calibrate, keep: list[str]) -> DataFrame:
    """`keep` columns of docs (doc_id among them) and score; `labels` (doc_id, quality) are all learned from."""
    spark = prepare(docs.sparkSession)
    stats = settled(annotate(docs, keep, "text", [("stats", T.BinaryType())], lambda: lambda texts: [[statistics(t).tobytes() for t in texts]]))
    model = spark.sparkContext.broadcast(fit(stats, labels, calibrate))

    @F.pandas_udf(T.DoubleType())
    def score(packed):
        x = np.frombuffer(b"".join(packed), np.float32).reshape(len(packed), _STATISTICS).astype(np.float64)
        import pandas as pd

        return pd.Series(predict(x, model.value))

    return stats.select(*keep, score("stats").alias("score"))


def op2_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    fold = crc_mod("doc_id", 5)
    found = scores(docs, labels.where(fold != 0), fold == 1, ["doc_id"])
    return found.select("doc_id", (fold == 0).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
