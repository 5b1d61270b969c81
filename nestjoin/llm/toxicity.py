"""Toxicity by compression distance: zstandard dictionaries of ordinary and of toxic text, compared window by window.

Two dictionaries are trained apart by the library's own trainer: one on whole ordinary texts, one on toxic texts. A toxic
label says only that some window of a text is toxic, so windows that ordinary texts hold too are left out of the toxic
training. A window (a word, or a piece of a very long one) is compressed twice: after the ordinary dictionary alone and
after both; what it is shorter in the second case is its toxic content. For each length of a window the differences
have odds that labelled texts calibrate; a document's largest and summed odds go through a logistic and an
isotonic map to its score.
"""

from __future__ import annotations

import math
import zlib
from collections import Counter

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nestjoin.llm.calibration import Isotonic
from nestjoin.llm.common import cut, fold, map_texts, training_rows

#: Labelled documents, and bytes of their texts, that are learnt from at most. Rows are taken whole, in order of a hash, until either is reached.
SAMPLE, SAMPLE_BYTES = 10_000, 64 << 20
#: Bytes of the trained dictionaries, and the trainer's segment and matched lengths.
ORDINARY, TOXIC, SEGMENT, MATCHED = 131_072, 4_096, 16, 8
#: Words of a sample that the trainer of the ordinary dictionary gets; every text is cut into such passages from end to end.
PASSAGE = 30
#: Bytes of a window at most; longer words are cut into several.
WINDOW = 64
#: Differences and window lengths (up to the last of each) that have odds of their own, and rows that the prior of the odds weighs.
LOWEST, HIGHEST, LONGEST, PRIOR = -5, 10, 20, 2.0
#: Common words of ordinary texts that end both histories and follow each window: so no window is stored uncompressed.
TAIL_WORDS = 12
#: Windows whose differences a process remembers at most.
CACHE = 1 << 19


def windows(text: str) -> list[bytes]:
    """The text's words in lower case with a space at both ends; without words one space."""
    room, out = WINDOW - 2, []
    for w in text.lower().encode().split():
        out += [b" " + w + b" "] if len(w) <= room else [b" " + w[i : i + room] + b" " for i in range(0, len(w), room)]
    return out or [b" "]


def trained(samples: list[bytes], size: int) -> bytes:
    """Content of a dictionary of `size` bytes by the library's trainer; the samples themselves where they are too few to train on."""
    import zstandard as z

    joined = b"".join(samples)
    if len(samples) < 8 or len(joined) < 2 * size:
        return joined[:size]
    try:
        return z.train_dictionary(size, samples, k=SEGMENT, d=MATCHED, steps=4).as_bytes()
    except z.ZstdError:  # samples without anything that repeats
        return joined[:size]


class Distance:
    """Histories of both compressors, the odds of a window's difference and the calibration of a document."""

    def __init__(self, ordinary: bytes, toxic: bytes, tail: bytes):
        self.histories, self.tail = (ordinary + tail, toxic + ordinary + tail), tail
        self.odds, self.calibrate, self.beta = np.zeros((LONGEST + 1) * (HIGHEST - LOWEST + 1)), None, np.zeros(9)
        self.known: dict[bytes, int] = {}

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "pair"} | {"known": {}}

    def compressors(self):
        import zstandard as z

        if not hasattr(self, "pair"):
            made = []
            for content in self.histories:
                how = z.ZstdCompressionParameters.from_level(12, min_match=4, write_checksum=0, write_content_size=0, write_dict_id=0)
                held = z.ZstdCompressionDict(content, dict_type=z.DICT_TYPE_RAWCONTENT)
                held.precompute_compress(compression_params=how)
                made.append(z.ZstdCompressor(dict_data=held, compression_params=how))
            self.pair = made
        return self.pair

    def difference(self, window: bytes) -> int:
        """Bytes that a window is shorter after the toxic dictionary."""
        a, b = self.compressors()
        return len(a.compress(window + self.tail)) - len(b.compress(window + self.tail))

    def codes(self, text: str) -> np.ndarray:
        """For each window of a text the place of its length and difference in the table of odds."""
        known, out = self.known, []
        for w in windows(text):
            code = known.get(w)
            if code is None:
                if len(known) >= CACHE:
                    known.clear()
                steps = HIGHEST - LOWEST + 1
                code = known[w] = min(len(w), LONGEST) * steps + min(max(self.difference(w), LOWEST), HIGHEST) - LOWEST
            out.append(code)
        return np.array(out)

    def features(self, codes: np.ndarray) -> np.ndarray:
        """What the windows say for toxic text: largest odds, their sums, the length."""
        odds, n = self.odds[codes], len(codes)
        top = np.zeros(5)
        best = np.sort(odds)[::-1][:5]
        top[: len(best)] = np.maximum(best, 0)
        return np.array([*top, float(np.maximum(odds, 0).sum()) / math.sqrt(n), float(odds.sum()) / math.sqrt(n), math.log1p(n), 1.0])

    def raw(self, codes: np.ndarray) -> float:
        return float(self.features(codes) @ self.beta)

    def score(self, text: str) -> float:
        return float(self.calibrate(np.array([self.raw(self.codes(text))]))[0]) if self.calibrate else 0.5


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, rounds: int = 30) -> np.ndarray:
    """Weights of a logistic regression by Newton's method."""
    beta = np.zeros(x.shape[1])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        step = np.linalg.solve(x.T @ (x * (p * (1 - p))[:, None]) + ridge * np.eye(len(beta)), x.T @ (y - p) - ridge * beta)
        beta += step
        if np.abs(step).max() < 1e-8:
            break
    return beta


def passages(text: str) -> list[bytes]:
    """All of a text in passages of PASSAGE words."""
    w = text.lower().encode().split()
    return [b" " + b" ".join(w[i : i + PASSAGE]) + b" " for i in range(0, len(w), PASSAGE)]


def dictionaries(toxic: list[str], other: list[str]) -> tuple[bytes, bytes, bytes]:
    """Content of the ordinary and the toxic dictionary, trained apart, and the common tail, from whole texts."""
    seen: Counter[bytes] = Counter()
    for t in other:
        seen.update(windows(t))
    plain = trained([p for t in other for p in passages(t)], ORDINARY)
    marked = trained([x for x in (b"".join(w for w in windows(t) if w not in seen).replace(b"  ", b" ") for t in toxic) if x], TOXIC)
    common = sorted(seen, key=lambda w: (-seen[w], w))[:TAIL_WORDS]
    return plain, marked, b"".join(common).replace(b"  ", b" ")


def train(rows: list[tuple[str, int]]) -> Distance | None:
    """Dictionaries from half of the rows, odds and calibration from the other; None without rows of both kinds."""
    learn, tune = rows[::2], rows[1::2]
    toxic, other = ([t for t, y in learn if y == k] for k in (1, 0))
    y = np.array([k for _, k in tune], float)
    if not toxic or not other or len(set(y)) < 2:
        return None
    plain, marked, tail = dictionaries(toxic, other)
    model = Distance(plain, marked, tail)
    found = [model.codes(t) for t, _ in tune]
    many = [np.bincount(np.concatenate([c for c, k in zip(found, y, strict=True) if k == kind]), minlength=len(model.odds)) for kind in (1, 0)]
    share = many[0].sum() / (many[0].sum() + many[1].sum())
    seen = many[0] + many[1] + PRIOR
    model.odds = np.log((many[0] + PRIOR * share) / (seen * share)) - np.log((many[1] + PRIOR * (1 - share)) / (seen * (1 - share)))
    model.beta = logistic(np.array([model.features(c) for c in found]), y)
    model.calibrate = Isotonic(np.array([model.raw(c) for c in found]), y)
    return model


def fit(documents: DataFrame, labels: DataFrame, parts: int = 3, held: int = 1, sample: int = SAMPLE, sample_bytes: int = SAMPLE_BYTES) -> Distance | None:
    """Learn from whole texts of at most `sample` labelled documents and about `sample_bytes`; repeated documents count once."""
    order = F.xxhash64("doc_id")
    rows = cut(training_rows(documents, labels, "toxic", parts, held, sample).dropDuplicates(["doc_id"]).withColumn("h", order))
    total, last = 0, None
    for r in rows.select("h", F.octet_length("text").alias("n")).orderBy("h", "doc_id").collect():
        total += r.n
        if total > sample_bytes and last is not None:
            break
        last = r.h
    kept = [] if last is None else rows.where(F.col("h") <= last).collect()
    return train([(r.text, r.y) for r in sorted(kept, key=lambda r: (zlib.crc32(f"{r.doc_id}/".encode()), r.text))])


def toxicity_scores(documents: DataFrame, labels: DataFrame, parts: int = 3, held: int = 1, limit: float = 0.7, model: Distance | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, held_out, score, predicted) of every row, from all windows of its whole text; one narrow map after the fit.

    Null and empty texts have one empty window and a low score; a null id is not held out; null labels and those of
    unknown documents are not used; repeated rows are kept; without labels of both kinds every score is 0.5.
    """
    model = model or fit(documents, labels, parts, held) or Distance(b"", b"", b"")
    sent = documents.sparkSession.sparkContext.broadcast(model)
    out = map_texts(documents, id_col, text_col, lambda: lambda texts: [[sent.value.score(t) for t in texts]], [T.StructField("score", T.DoubleType())])
    return out.select(id_col, F.coalesce(fold(F.col(id_col), parts) == held, F.lit(False)).alias("held_out"), "score", F.when(F.col("score") >= limit, 1).otherwise(0).alias("predicted"))
