"""Quality score from zstandard dictionaries.

Two dictionaries are trained, one on good and one on bad labelled texts. A text is compressed with each; the
difference of the compressed sizes over their sum says which class its wording is closer to, and a logistic
calibration, fitted on labelled texts that took no part in the dictionaries, turns it into a probability. The
calibration also sees how far the text shrinks at all, since text that merely repeats itself shrinks to nothing with
either dictionary and so has no difference to speak of.

Defined results. Null and empty texts: the score of zero features, predicted from it like any other. Very long
texts: compressed whole, in one pass. Null ids: never held out. Repeated rows: scored alike, learned from once. Ids with
several texts: each text counts. Labels other than 0 and 1, null labels and labels without a document: not used. No
usable text of one class: score 0.5 for all; one is enough to learn from. Other columns of the input: neither read nor
returned by the query.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import release, slices, spill, table

LEVEL = 3
#: Bounds of the labelled sample: documents of each class, and the longest text that is learned from.
MAX_PER_CLASS, MAX_TRAIN_BYTES, DICT_BYTES = 1500, 32_768, 98_304


def held_out(id_col: str = "doc_id"):
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 4 == 2, F.lit(False))


def _sizes(texts: list[bytes], dicts: tuple[bytes, bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    packed = [zstandard.ZstdCompressor(level=LEVEL, dict_data=zstandard.ZstdCompressionDict(d), write_content_size=False, write_dict_id=False) for d in dicts]
    good, bad = (np.fromiter((len(z.compress(t)) for t in texts), float, len(texts)) for z in packed)
    return good, bad, np.fromiter(map(len, texts), float, len(texts))


def features(texts: list[bytes], dicts: tuple[bytes, bytes]) -> np.ndarray:
    """One row a text: normalised size difference, its square with sign, shrinkage and its logarithm."""
    good, bad, raw = _sizes(texts, dicts)
    diff = (bad - good) / np.maximum(bad + good, 1)
    some = raw > 0
    shrink = np.where(some, np.minimum(good, bad) / np.maximum(raw, 1), 0.5)
    return np.stack([np.where(some, diff, 0), np.where(some, diff * np.abs(diff), 0), shrink, np.log(shrink + 1e-3), 1 / np.sqrt(raw + 16)], axis=1)


def _logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2, steps: int = 60) -> np.ndarray:
    """Newton's method; the last weight is the intercept."""
    x1 = np.hstack([x, np.ones((len(x), 1))])
    w = np.zeros(x1.shape[1])
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x1 @ w, -30, 30)))
        grad = x1.T @ (p - y) + ridge * w
        hess = (x1 * (p * (1 - p))[:, None]).T @ x1 + ridge * np.eye(len(w))
        step = np.linalg.solve(hess, grad)
        w -= step
        if np.abs(step).max() < 1e-8:
            break
    return w


def fit(docs: DataFrame, labels: DataFrame, max_per_class: int = MAX_PER_CLASS, max_bytes: int = MAX_TRAIN_BYTES, dict_bytes: int = DICT_BYTES) -> dict:
    """A model from at most ``max_per_class`` labelled texts of each class, of at most ``max_bytes`` each.

    The labels looked up are the four times as many of each class with the smallest hashes of the id, and of the texts found
    for them those first by that hash are taken, so the sample depends on no partition and is bounded even where ids repeat. Rows
    held out are left aside before anything is read. Half of a class trains its dictionary, the other half the calibration.
    """
    usable = labels.where(~held_out() & F.col("quality").isin(0, 1)).select("doc_id", "quality").distinct()
    slim = docs.select("doc_id", F.col("text").cast("binary").alias("raw")).where(F.octet_length("raw").between(1, max_bytes))
    # ids first, so that only the sample's texts travel
    asked = [usable.where(F.col("quality") == q).orderBy(F.xxhash64("doc_id"), "doc_id").limit(4 * max_per_class) for q in (0, 1)]
    found = slim.join(F.broadcast(asked[0].unionByName(asked[1])), "doc_id").select("doc_id", "quality", F.xxhash64("raw").alias("h"), "raw")
    found = spill(found.groupBy("doc_id", "quality", "h").agg(F.first("raw").alias("raw")), "labelled")
    texts = {q: [bytes(r.raw) for r in found.where(F.col("quality") == q).orderBy(F.xxhash64("doc_id"), "doc_id", "h").limit(max_per_class).collect()] for q in (0, 1)}
    if not all(texts.values()):
        return {"dicts": None}
    dicts, rest, y = [], [], []
    for q in (1, 0):
        cut = max(1, len(texts[q]) // 2)
        try:
            d = zstandard.train_dictionary(dict_bytes, texts[q][:cut], level=LEVEL)
        except zstandard.ZstdError:  # too few samples for the trainer: their plain content serves
            d = zstandard.ZstdCompressionDict(b"\n".join(texts[q][:cut])[-dict_bytes:], dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        dicts.append(d.as_bytes())
        judged = texts[q][cut:] or texts[q]
        rest += judged
        y += [q] * len(judged)
    x = features(rest, (dicts[0], dicts[1]))
    mean, sd = x.mean(0), x.std(0) + 1e-9
    return {"dicts": tuple(dicts), "mean": mean, "sd": sd, "w": _logistic((x - mean) / sd, np.array(y, float))}


def predict(model: dict, texts: list[bytes]) -> np.ndarray:
    if model["dicts"] is None:
        return np.full(len(texts), 0.5)
    z = ((features(texts, model["dicts"]) - model["mean"]) / model["sd"]) @ model["w"][:-1] + model["w"][-1]
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def score(df: DataFrame, model: dict, text_col: str = "text", out: str = "score") -> DataFrame:
    """``df`` with a column ``out`` (which replaces one of that name). Texts go to Python, scores alone come back."""
    shared = df.sparkSession.sparkContext.broadcast(model)  # two dictionaries of fixed size

    @F.arrow_udf("double")
    def rate(columns: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for texts in columns:
            batch = pa.RecordBatch.from_arrays([texts], ["t"])
            found = [predict(shared.value, [t or b"" for t in b.column(0).to_pylist()]) for b in slices(batch, 0)]
            yield pa.array(np.concatenate([np.empty(0), *found]))
            release()

    return df.select(*[c for c in df.columns if c != out], rate(F.col(text_col).cast("binary")).alias(out))


def op1_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = fit(docs, table(spark, sf_dir, "labels"))
    scored = score(docs.select("doc_id", "text"), model)
    return scored.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))

QUERIES = {"op1_quality_classifier": op1_quality}
ORACLES: dict[str, str] = {}
