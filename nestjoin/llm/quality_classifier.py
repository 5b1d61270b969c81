"""Quality classifier: random Fourier features of document statistics, ridge regression by summed normal equations, isotonic calibration."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nestjoin.llm.calibration import Isotonic
from nestjoin.llm.common import cut, filter_texts, fold, map_arrow, map_texts, training_rows

#: Labelled documents that are learnt from at most, and random features.
SAMPLE, FEATURES = 20_000, 256
_CLASSES = [range(0x61, 0x7B), range(0x41, 0x5B), range(0x30, 0x3A), b" ", b"\n\r\t\x0b\x0c", b".,;:", b"!?", b"#*$%&|<>@~^_=+/\\{}[]", b"'\"()-`", range(0x80, 0x100)]
_CLASS_TABLE = np.zeros((256, len(_CLASSES)))
for _k, _c in enumerate(_CLASSES):
    _CLASS_TABLE[list(_c), _k] = 1


def statistics(text: str) -> list[float]:
    """Numbers that describe a whole text; defined for empty ones."""
    data = np.frombuffer(text.encode(), np.uint8)
    shares = np.bincount(data, minlength=256) @ _CLASS_TABLE / max(1, len(data))
    words, lines = text.split(), [x for x in text.split("\n") if x.strip()]
    n = max(1, len(words))
    distinct = len(set(words))
    return [
        *shares.tolist(),
        float(np.log1p(len(words))),
        len(text) / n / 10,
        distinct / n,
        distinct / n**0.75,
        len(set(zip(words, words[1:], strict=False))) / n,
        sum(map(str.isupper, words)) / n,
        sum(map(str.isalpha, words)) / n,
        max(map(len, words), default=0) ** 0.5 / 10,
        len(set(lines)) / max(1, len(lines)),
        float(np.log1p(len(lines))),
        n / max(1, len(lines)) / 100,
    ]


class Model:
    """Standardised statistics, cosine features of a Gaussian kernel, ridge weights and calibration."""

    def __init__(self, mean: np.ndarray, spread: np.ndarray, features: int, seed: int):
        rng, d = np.random.default_rng(seed), len(mean)
        self.mean, self.spread = mean, np.where(spread > 1e-9, spread, 1.0)
        self.w, self.b = rng.normal(size=(d, features)) / np.sqrt(d), rng.uniform(0, 2 * np.pi, features)
        self.beta, self.calibrate = np.zeros(features + 1), None

    def lift(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.mean) / self.spread, -6, 6)
        return np.concatenate([np.sqrt(2 / len(self.b)) * np.cos(z @ self.w + self.b), np.ones((len(x), 1))], axis=1)

    def raw(self, x: np.ndarray) -> np.ndarray:
        return self.lift(x) @ self.beta

    def score(self, x: np.ndarray) -> np.ndarray:
        return self.calibrate(self.raw(x)) if self.calibrate else np.full(len(x), 0.5)


def normal_equations(rows: DataFrame, model: Model) -> tuple[np.ndarray, np.ndarray]:
    """Sums of z z' and z y over (x, y): one pair a partition, added up."""
    sent = rows.sparkSession.sparkContext.broadcast(model)

    def part(batches):
        a, b = 0.0, 0.0
        for batch in batches:
            if batch.num_rows:
                z = sent.value.lift(np.array(batch.column(0).to_pylist()))
                a, b = a + z.T @ z, b + z.T @ batch.column(1).to_numpy()
        if not np.isscalar(a):
            yield pa.RecordBatch.from_arrays([pa.array([a.tobytes()]), pa.array([b.tobytes()])], names=["a", "b"])

    got = map_arrow(rows.select("x", F.col("y").cast("double")), part, T.StructType([T.StructField("a", T.BinaryType()), T.StructField("b", T.BinaryType())])).collect()
    n = len(model.beta)
    return sum((np.frombuffer(r.a).reshape(n, n) for r in got), np.zeros((n, n))), sum((np.frombuffer(r.b) for r in got), np.zeros(n))


def fit(documents: DataFrame, labels: DataFrame, parts: int = 5, held: int = 0, sample: int = SAMPLE, features: int = FEATURES, ridge: float = 1e-3, seed: int = 17) -> Model:
    """Learn from at most `sample` labelled rows; a fifth of them calibrates. Without labels of both kinds every score is 0.5."""
    chosen = training_rows(documents, labels, "quality", parts, held, sample)
    x = map_texts(chosen.withColumn("key", F.struct("doc_id", "y")), "key", "text", lambda: lambda texts: [[statistics(t) for t in texts]], [T.StructField("x", T.ArrayType(T.DoubleType()))])
    rows = cut(x.select(F.col("key.doc_id").alias("doc_id"), F.col("key.y").alias("y"), "x").repartition(16))
    d = len(statistics(""))
    seen = rows.agg(F.count("*").alias("n"), F.coalesce(F.sum("y"), F.lit(0)).alias("ones"), F.array(*[F.avg(F.col("x")[i]) for i in range(d)]).alias("m"), F.array(*[F.stddev_pop(F.col("x")[i]) for i in range(d)]).alias("s")).first()
    if not 0 < seen.ones < seen.n:
        return Model(np.zeros(d), np.ones(d), features, seed)
    model = Model(np.array(seen.m), np.array(seen.s), features, seed)
    tuned = F.pmod(F.xxhash64("doc_id", F.lit(seed)), F.lit(5)) == 0
    a, b = normal_equations(rows.where(~tuned), model)
    model.beta = np.linalg.solve(a + ridge * max(1, seen.n) * np.eye(len(b)) / 10, b)
    left = rows.where(tuned).select("x", "y").collect()  # bounded by the sample
    if left:
        model.calibrate = Isotonic(model.raw(np.array([r.x for r in left])), np.array([r.y for r in left], float))
    return model


def quality_scores(documents: DataFrame, labels: DataFrame, parts: int = 5, held: int = 0, limit: float = 0.3, model: Model | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, held_out, score, predicted) of every row, over whole texts; one narrow map after the fit.

    Null and empty texts are scored by the statistics of the empty text; a null id is not held out (null folds learn
    nothing); labels that are null or of unknown documents are not used; repeated rows are kept.
    """
    sent = documents.sparkSession.sparkContext.broadcast(model or fit(documents, labels, parts, held))

    def make():
        return lambda texts: [sent.value.score(np.array([statistics(t) for t in texts])).tolist()]

    out = map_texts(documents, id_col, text_col, make, [T.StructField("score", T.DoubleType())])
    return out.select(id_col, F.coalesce(fold(F.col(id_col), parts) == held, F.lit(False)).alias("held_out"), "score", F.when(F.col("score") >= limit, 1).otherwise(0).alias("predicted"))


def keep_good(documents: DataFrame, labels: DataFrame, limit: float = 0.3, text_col: str = "text") -> DataFrame:
    """The rows, all columns, that the classifier scores at `limit` or more; cases as in `quality_scores`."""
    sent = documents.sparkSession.sparkContext.broadcast(fit(documents, labels))
    return filter_texts(documents, text_col, lambda: lambda texts: (sent.value.score(np.array([statistics(t) for t in texts])) >= limit).tolist())
