"""Toxicity by non-negative positive-unlabelled learning.

Confirmed toxic texts are the positives; other texts of the training side, whatever their label, are unlabelled. Byte
n-grams that are far commoner in positives than in unlabelled texts are the features (presence in the whole text), and a
logistic model is fitted in numpy to the class-prior-corrected risk, whose negative part is not let below zero. Where the model
finds far more unlabelled texts toxic than the class prior has, as it does with few positives, its bias is lowered to that share.

Defined results: null and empty text have no feature and get the bias's score; without any positive or unlabelled text
every score is 0; rows are returned one for one.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from anonspark.llm.common import ByteHash, constants, id_mod, lower_table, slices, text_bytes

#: The fit uses at most so many positives and unlabelled texts, those of the smallest hash of the id.
POSITIVES, UNLABELLED = 1_500, 3_000
GRAMS = (4, 5, 6, 8)
FEATURES = 2_048
#: Buckets in which grams are counted while features are chosen.
BUCKETS = 1 << 22
EPOCHS, RATE, DECAY = 400, 0.05, 1e-4


def _gram_hashes(texts: list[bytes]) -> list[np.ndarray]:
    """Hashes of every gram of each length, by its start. ASCII bytes that are no letter or digit count as spaces, a space
    stands before and after each text, and byte 1, which no text has then, after each but the last."""
    table = lower_table()
    letters = np.zeros(256, dtype=bool)
    letters[48:58] = letters[97:123] = letters[128:] = True
    table[~letters[table]] = 32
    data = table[np.frombuffer(b"   ".join([b"", *texts, b""])[2:-2], dtype=np.uint8)]
    data[np.cumsum([len(t) + 3 for t in texts])[:-1] - 1] = 1
    hashed = ByteHash(data, constants(256, 13))
    return [hashed.grams(n) for n in GRAMS]


def grams_of(text: bytes) -> np.ndarray:
    """Sorted distinct gram hashes of one text."""
    with np.errstate(over="ignore"):
        return np.unique(np.concatenate(_gram_hashes([text])))


@dataclass
class ToxicModel:
    """Sorted feature hashes, a weight for each, and the bias."""

    hashes: np.ndarray
    weights: np.ndarray
    bias: float
    empty: bool = False

    BITS = 16

    def prefilter(self) -> np.ndarray:
        """Which values of the low hash bits any feature has."""
        seen = np.zeros(1 << self.BITS, dtype=bool)
        seen[(self.hashes & np.uint64((1 << self.BITS) - 1)).astype(np.int64)] = True
        return seen

    def scores(self, texts: list[bytes], prefilter: np.ndarray) -> np.ndarray:
        raw = np.full(len(texts), self.bias)
        if self.empty:
            return np.zeros(len(texts))
        low = np.uint64((1 << self.BITS) - 1)
        with np.errstate(over="ignore"):
            for lo, hi in slices(texts):
                ends = np.cumsum([len(t) + 3 for t in texts[lo:hi]])
                found = []
                for h in _gram_hashes(texts[lo:hi]):
                    at = np.flatnonzero(prefilter[(h & low).astype(np.int64)])
                    k = np.searchsorted(self.hashes, h[at])
                    k[k == len(self.hashes)] = 0
                    hit = self.hashes[k] == h[at]
                    owner = np.minimum(np.searchsorted(ends, at[hit], side="right"), hi - lo - 1)
                    found.append(owner * len(self.hashes) + k[hit])
                pairs = np.unique(np.concatenate(found))
                raw[lo:hi] += np.bincount(pairs // len(self.hashes), weights=self.weights[pairs % len(self.hashes)], minlength=hi - lo)
        return 1 / (1 + np.exp(-np.clip(raw, -60, 60)))


def nn_pu_fit(x: np.ndarray, positive: np.ndarray, prior: float, epochs: int = EPOCHS) -> tuple[np.ndarray, float]:
    """Weights and bias that minimise the non-negative PU risk of the logistic loss, by Adam over all rows.

    risk = prior * E_P[loss(f)] + max(0, E_U[loss(-f)] - prior * E_P[loss(-f)]); where the second part is negative, its
    gradient is followed upwards, so that it can't be driven below zero.
    """
    w, b = np.zeros(x.shape[1], dtype=np.float32), math.log(prior / (1 - prior))
    m, v, mb, vb = np.zeros_like(w), np.zeros_like(w), 0.0, 0.0
    xp, xu = x[positive], x[~positive]
    sigmoid = lambda z: 1 / (1 + np.exp(-np.clip(z, -60, 60)))
    for t in range(1, epochs + 1):
        fp, fu = xp @ w + b, xu @ w + b
        negative = np.logaddexp(0, fu).mean() - prior * np.logaddexp(0, fp).mean()
        gp, gu = prior * -sigmoid(-fp) / len(fp), sigmoid(fu) / len(fu)
        back = -prior * sigmoid(fp) / len(fp)
        if negative >= 0:
            gw, gb = xp.T @ (gp + back) + xu.T @ gu, (gp + back).sum() + gu.sum()
        else:
            gw, gb = -(xp.T @ back + xu.T @ gu), -(back.sum() + gu.sum())
        gw = gw + DECAY * w
        m, v = 0.9 * m + 0.1 * gw, 0.999 * v + 0.001 * gw**2
        mb, vb = 0.9 * mb + 0.1 * gb, 0.999 * vb + 0.001 * gb**2
        c1, c2 = 1 - 0.9**t, 1 - 0.999**t
        w = (w - RATE * (m / c1) / (np.sqrt(v / c2) + 1e-8)).astype(np.float32)
        b -= RATE * (mb / c1) / (math.sqrt(vb / c2) + 1e-8)
    return w, float(b)


def excess(f: np.ndarray, prior: float) -> float:
    """How far the decision values of unlabelled texts are too high: 0 if the share above zero is the prior's, within three standard
    deviations of such a share."""
    if (f >= 0).mean() <= prior + 3 * math.sqrt(prior * (1 - prior) / len(f)):
        return 0.0
    high, m = np.sort(f)[::-1], max(1, round(prior * len(f)))
    return float(high[m - 1] + high[min(m, len(f) - 1)]) / 2


def fit(positives: list[bytes], unlabelled: list[bytes], prior: float) -> ToxicModel:
    if not positives or not unlabelled or not 0 < prior < 1:
        return ToxicModel(np.empty(0, np.uint64), np.empty(0), 0.0, empty=True)
    mask = np.uint64(BUCKETS - 1)

    def frequency(texts: list[bytes]) -> np.ndarray:
        out = np.zeros(BUCKETS, dtype=np.int32)
        for t in texts:
            out[np.unique((grams_of(t) & mask).astype(np.int64))] += 1
        return out

    in_p, in_u = frequency(positives), frequency(unlabelled)
    p, u = in_p / len(positives), (in_u + 0.5) / (len(unlabelled) + 1)
    gain = np.where((in_p >= max(2, 0.002 * len(positives))) & (p > 1.5 * u), p * np.log(np.maximum(p, 1e-9) / u), 0.0)
    best = np.argsort(-gain, kind="stable")[:FEATURES]
    chosen = np.zeros(BUCKETS, dtype=bool)
    chosen[best[gain[best] > 0]] = True
    # A bucket stands for the hash that most positives with it have.
    hits = [h[chosen[(h & mask).astype(np.int64)]] for h in map(grams_of, positives)]
    values, counts = np.unique(np.concatenate([*hits, np.empty(0, np.uint64)]), return_counts=True)
    order = np.argsort(-counts, kind="stable")
    values = values[order]
    _, one = np.unique(values & mask, return_index=True)
    hashes = np.sort(values[one])
    x = np.zeros((len(positives) + len(unlabelled), max(1, len(hashes))), dtype=np.float32)
    for i, t in enumerate([*positives, *unlabelled]):
        h = grams_of(t)
        k = np.searchsorted(hashes, h)
        k[k == len(hashes)] = 0
        if len(hashes):
            x[i, k[hashes[k] == h]] = 1.0
    w, b = nn_pu_fit(x, np.arange(len(x)) < len(positives), prior)
    b -= excess(x[len(positives) :] @ w + b, prior)
    if not len(hashes):
        return ToxicModel(np.zeros(1, np.uint64), np.zeros(1), b)
    return ToxicModel(hashes, w.astype(np.float64), b)


def train(docs: DataFrame, labels: DataFrame, positives: int = POSITIVES, unlabelled: int = UNLABELLED) -> ToxicModel:
    """Labels are read only of rows outside the held-out fifth; so is unlabelled text. The class prior is the share of toxic labels there."""
    known = labels.filter((id_mod("doc_id", 5) != 0) & F.col("toxic").isNotNull()).select(F.col("doc_id").cast("long").alias("doc_id"), "toxic")
    total, toxic = known.agg(F.count("*"), F.sum((F.col("toxic") == 1).cast("long"))).first()
    order = [F.xxhash64(F.col("doc_id").cast("string")), F.col("doc_id")]
    base = docs.filter((id_mod("doc_id", 5) != 0) & F.col("text").isNotNull()).select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    wanted = known.filter("toxic = 1").select("doc_id").distinct().orderBy(*order).limit(positives).withColumn("positive", F.lit(True))
    other = base.select("doc_id").distinct().orderBy(*order).limit(unlabelled).withColumn("positive", F.lit(False))
    rows = base.join(F.broadcast(wanted.unionAll(other)), "doc_id").select("positive", "text").collect()
    return fit([r.text.encode() for r in rows if r.positive], [r.text.encode() for r in rows if not r.positive], (toxic or 0) / max(1, total))


def score(docs: DataFrame, model: ToxicModel) -> DataFrame:
    """``docs`` with score and predicted."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    rest = [c for c in docs.columns if c not in ("score", "predicted")]
    plain = docs.select(*rest)

    def run(batches):
        prefilter = shared.value.prefilter()
        for batch in batches:
            s = shared.value.scores(text_bytes(batch.column("text")), prefilter)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(s), pa.array((s >= 0.5).astype(np.int32))], names=[*rest, "score", "predicted"])

    from pyspark.sql.types import DoubleType, IntegerType, StructField, StructType

    return plain.mapInArrow(run, StructType([*plain.schema.fields, StructField("score", DoubleType()), StructField("predicted", IntegerType())]))


def toxicity(spark: SparkSession, docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted of every document."""
    model = train(docs, labels)
    return score(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), model).select("doc_id", F.coalesce(id_mod("doc_id", 5) == 0, F.lit(False)).alias("held_out"), "score", "predicted")
