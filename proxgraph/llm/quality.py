"""Quality by compression: two zstandard dictionaries, one built from good and one from bad labelled text.

A text is compressed whole with each dictionary, once as it is and once as its outline (letters, capitals and digits
replaced by one sign each). The normalised differences of the compressed sizes, with the compressed share of the text,
go through a logistic calibration, fitted on labelled rows that the dictionaries have not seen.

The labelled sample that a fit gathers is bounded by ``per_class`` rows of each class, in an order given by a digest of
the id. Labels, language, source and id are never inputs of a score.

Edge cases: null and empty texts get the score that calibration gives to an empty text; rows without a usable label
train nothing; where one class has no labels the score is the share of good labels (one half without any);
an empty table gives no rows; repeated rows get equal scores; null ids are scored and never learnt from; other columns,
whatever their names, are kept by ``keep_good`` and not read by the rest.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from proxgraph.llm.shared import slices, texts_of

LEVEL = 3
DICT_BYTES = 64 * 1024
PER_CLASS = 3000
CUT = 0.7


def outline_table() -> bytes:
    """Byte map: lower-case letters and all bytes beyond ASCII become a, capitals A, digits 0; the rest stays."""
    kinds = bytearray(range(256))
    for code in range(256):
        sign = chr(code)
        if code > 127 or sign.islower():
            kinds[code] = ord("a")
        elif sign.isupper():
            kinds[code] = ord("A")
        elif sign.isdigit():
            kinds[code] = ord("0")
    return bytes(kinds)


def _dictionary(samples: list[bytes]) -> bytes:
    """A trained dictionary; with too little to train on, the text itself."""
    try:
        return zstandard.train_dictionary(DICT_BYTES, samples).as_bytes()
    except zstandard.ZstdError:
        return b"".join(samples)[-DICT_BYTES:]


@dataclass
class CompressionModel:
    """Dictionaries by view (plain, outline) and class (good, bad), and the calibration's weights."""

    dictionaries: list[tuple[bytes, bytes]] = field(default_factory=list)
    mean: list[float] = field(default_factory=list)
    scale: list[float] = field(default_factory=list)
    weights: list[float] = field(default_factory=list)
    prior: float = 0.5

    def compressors(self) -> list[tuple]:
        out = []
        for pair in self.dictionaries:
            made = []
            for data in pair:
                content = zstandard.ZstdCompressionDict(data)
                content.precompute_compress(level=LEVEL)
                made.append(zstandard.ZstdCompressor(level=LEVEL, dict_data=content, write_checksum=False, write_content_size=False))
            out.append(tuple(made))
        return out

    def score(self, texts: list[str]) -> np.ndarray:
        if not self.weights:
            return np.full(len(texts), self.prior)
        features = compressed_features(self.compressors(), texts)
        z = (features - np.array(self.mean)) / np.array(self.scale)
        return 1.0 / (1.0 + np.exp(-np.clip(z @ np.array(self.weights[:-1]) + self.weights[-1], -500, 500)))


def compressed_features(compressors: list[tuple], texts: list[str]) -> np.ndarray:
    """Per view the normalised size difference and the compressed share; then the length on a log scale."""
    kinds = outline_table()
    rows = np.empty((len(texts), 2 * len(compressors) + 1))
    for i, text in enumerate(texts):
        data = text.encode("utf-8", "surrogatepass")
        for v, (good, bad) in enumerate(compressors):
            view = data.translate(kinds) if v else data
            a, b = len(good.compress(view)), len(bad.compress(view))
            rows[i, 2 * v] = (b - a) / max(a, b)
            rows[i, 2 * v + 1] = (a + b) / 2 / (len(view) + 16)
        rows[i, -1] = np.log1p(len(data))
    return rows


def _logistic(x: np.ndarray, y: np.ndarray, ridge: float = 0.05) -> np.ndarray:
    """Newton's method for ridge logistic regression; the last weight is the intercept."""
    x = np.c_[x, np.ones(len(x))]
    w = np.zeros(x.shape[1])
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -500, 500)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + ridge * np.eye(len(w)), x.T @ (p - y) + ridge * w)
        w -= step
        if np.abs(step).max() < 1e-9:
            break
    return w


def train(rows: list[tuple[str, int]], stand_for: tuple[float, float] = (1.0, 1.0)) -> CompressionModel:
    """Fit from (text, label): even rows build the dictionaries, odd rows calibrate.

    ``stand_for``: how many labelled rows each bad and each good row stands for; the intercept and the prior follow these shares.
    """
    good, bad = ([t for t, q in rows if q == label] for label in (1, 0))
    all_bad, all_good = len(bad) * stand_for[0], len(good) * stand_for[1]
    model = CompressionModel(prior=all_good / (all_good + all_bad) if rows else 0.5)
    if len(good) < 2 or len(bad) < 2:
        return model
    kinds = outline_table()
    for view in range(2):
        pair = []
        for texts in (good, bad):
            data = [t.encode("utf-8", "surrogatepass") for t in texts[::2]]
            pair.append(_dictionary([d.translate(kinds) if view else d for d in data]) or b"\0")
        model.dictionaries.append(tuple(pair))
    held = [(t, 1) for t in good[1::2]] + [(t, 0) for t in bad[1::2]]
    x = compressed_features(model.compressors(), [t for t, _ in held])
    mean, scale = x.mean(0), x.std(0) + 1e-6
    model.mean, model.scale = mean.tolist(), scale.tolist()
    model.weights = _logistic((x - mean) / scale, np.array([q for _, q in held], float)).tolist()
    model.weights[-1] += float(np.log(stand_for[1] / stand_for[0]))
    return model


def held_out(doc_id):
    """Column: the id belongs to the test fold, where nothing is learnt."""
    return F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(4)) == 2


def fit(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS) -> CompressionModel:
    """Fit on at most ``per_class`` labelled rows of each class outside the test fold, gathered by an id digest; all labels are counted, so that the cap does not change the shares of the classes."""
    usable = labels.where(F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))).select("doc_id", F.col("quality").cast("int").alias("quality")).where("quality in (0, 1)").distinct()
    order = F.md5(F.concat(F.lit("fit:"), F.col("doc_id").cast("string")))
    picked = None
    for label in (0, 1):
        part = usable.where(F.col("quality") == label).orderBy(order, "doc_id").limit(per_class)
        picked = part if picked is None else picked.unionByName(part)
    # The picked labels are bounded by 2 * per_class rows, so the texts are filtered by a broadcast of that size.
    rows = docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").select("doc_id", "text", "quality").collect()
    rows.sort(key=lambda r: (r.doc_id, r.text or ""))
    counts = {r.quality: r["count"] for r in usable.groupBy("quality").count().collect()}
    bad, good = (max(1.0, counts.get(label, 0) / max(1, per_class)) for label in (0, 1))
    return train([(r.text or "", r.quality) for r in rows], (bad, good))


def _score_batches(batches: Iterator[pa.RecordBatch], model: CompressionModel) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches, "text"):
        scores = model.score(texts_of(batch.column("text")))
        yield pa.RecordBatch.from_arrays([batch.column("row"), pa.array(scores, pa.float64())], names=["row", "score"])


def score(docs: DataFrame, model: CompressionModel, text_col: str = "text") -> DataFrame:
    """(row, score): all columns of every row as one struct, so that no name can clash with the score's."""
    slim = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col(text_col).cast("string").alias("text"))
    schema = slim.select("row", F.lit(0.0).alias("score")).schema
    return slim.mapInArrow(lambda batches: _score_batches(batches, model), schema)


def classify(spark: SparkSession, docs: DataFrame, labels: DataFrame, cut: float = CUT) -> DataFrame:
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    model = fit(slim, labels)
    rows = slim.select("doc_id", "text")
    scored = rows.mapInArrow(lambda batches: _score_ids(batches, model), "doc_id long, score double")
    return scored.select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "score", (F.col("score") >= cut).cast("int").alias("predicted"))


def _score_ids(batches: Iterator[pa.RecordBatch], model: CompressionModel) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches, "text"):
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(model.score(texts_of(batch.column("text"))), pa.float64())], names=["doc_id", "score"])


def keep_good(docs: DataFrame, labels: DataFrame, cut: float = CUT) -> DataFrame:
    """The documents that the classifier does not reject, with their own columns."""
    return score(docs, fit(docs, labels)).where(F.col("score") >= cut).select("row.*")
