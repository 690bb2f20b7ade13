"""Quality classifier by positive-unlabelled learning.

Trusted positives (documents labelled 1) and unlabelled text train an additive model: every feature of a text is
cut at quantiles and each bin has a weight. Training minimises the non-negative unbiased risk
pi * P[loss(+)] + max(0, U[loss(-)] - pi * P[loss(-)]) with the logistic loss; the class prior pi is estimated from how
a plain positive-against-unlabelled model spreads over rows of the two samples that it hasn't seen, and the bias is then
set so that the share of unlabelled text scored over BORDER is that prior. Labels of 0 are never used.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meshspark.llm.common import kernel, table

#: Documents in the training sample, as an expected number; the sample is drawn by a hash of the id.
SAMPLE_DOCS = 40_000
#: Documents scored below this go.
KEEP_FROM = 0.3
#: Score of the text at which, by the prior, the positives begin.
BORDER = 0.4
#: Factor on the margins' distance from the border.
SHARPEN = 3.0
#: How far the estimated risk on negatives may fall below nought, as its own noise does, before the step turns round.
SLACK = 0.1
BINS, STEPS, RATE, RIDGE = 24, 400, 0.08, 1e-4
SYMBOLS = b"#$%&*@^~<>=_+\\/{}[]"


def features(text: str | None) -> list[float]:
    """Shape of a text: shares of kinds of characters, repetition of words and lines, lengths."""
    raw = (text or "").encode()
    n = len(raw)
    if not n:
        return [0.0] * 20
    count = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    words = raw.split()
    lines = [x for x in raw.split(b"\n") if x.strip()]
    w, tops = len(words), Counter(words)
    upper, lower, high = int(count[65:91].sum()), int(count[97:123].sum()), int(count[128:].sum())
    letters = max(1, upper + lower + high)
    repeats = sum(map(bytes.__eq__, words, words[1:])) if w > 1 else 0
    long_ = sum(len(x) > 18 for x in tops)
    alone = sum(not x[:1].isalnum() and x[0] < 128 for x in tops)
    return [
        np.log1p(n), (upper + lower + high) / n, upper / letters, int(count[48:58].sum()) / n, high / letters,
        int(count[33]) / max(1, w), int(count[124]) / max(1, w), sum(int(count[c]) for c in SYMBOLS) / max(1, w),
        (int(count[46]) + int(count[63])) / max(1, w), int(count[44]) / max(1, w), w and n / w,
        len(tops) / max(1, w), (max(tops.values()) if w else 0) / max(1, w), repeats / max(1, w),
        np.log1p(w), 1 - len(set(lines)) / max(1, len(lines)), len(lines) / max(1, w), long_ / max(1, w), alone / max(1, len(tops)),
        len(tops) / max(1.0, float(w) ** 0.75),
    ]


@dataclass
class Model:
    cuts: np.ndarray  # features by BINS - 1
    weights: np.ndarray  # features by BINS
    bias: float
    prior: float

    def bins(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(c, x[:, j], side="right") for j, c in enumerate(self.cuts)], axis=1)

    def margin(self, b: np.ndarray) -> np.ndarray:
        return self.weights[np.arange(b.shape[1]), b].sum(axis=1) + self.bias

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.margin(self.bins(x)), -30, 30)))


def _descend(model: Model, p: np.ndarray, u: np.ndarray, loss) -> Model:
    """Adam on the additive weights; loss(margins of p, of u) returns their gradients."""
    k, width = model.weights.shape
    flat = lambda b: (b + np.arange(k) * width).ravel()
    fp, fu = flat(p), flat(u)
    theta = np.zeros(k * width + 1)
    m, v = np.zeros_like(theta), np.zeros_like(theta)
    for step in range(1, STEPS + 1):
        w, bias = theta[:-1], theta[-1]
        gp, gu = loss(w[fp].reshape(len(p), k).sum(1) + bias, w[fu].reshape(len(u), k).sum(1) + bias)
        g = np.bincount(fp, np.repeat(gp, k), k * width) + np.bincount(fu, np.repeat(gu, k), k * width) + RIDGE * w
        g = np.append(g, gp.sum() + gu.sum())
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        theta -= RATE * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
    return Model(model.cuts, theta[:-1].reshape(k, width), float(theta[-1]), model.prior)


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def estimate_prior(mp: np.ndarray, mu: np.ndarray) -> float:
    """The least ratio of upper tails: the share of unlabelled margins over a cut against that of positive ones."""
    best = 1.0
    for cut in np.quantile(mp, np.linspace(0.0, 0.8, 81)):
        up, uu = (mp >= cut).mean(), (mu >= cut).mean()
        slack = 0.5 * np.sqrt(uu * (1 - uu) / len(mu) + up * (1 - up) / len(mp))
        best = min(best, (uu + slack) / up)
    return float(np.clip(best, 0.02, 0.98))


def fit(p: np.ndarray, u: np.ndarray) -> Model:
    """p, u: feature rows of positives and of unlabelled texts. Without either, every score is 0.5."""
    k = len(features(""))
    if not len(p) or not len(u):
        return Model(np.zeros((k, 0)), np.zeros((k, 1)), 0.0, 0.5)
    # cuts from both samples and, finer, from their tails: junk is in the tails
    at = np.unique(np.concatenate([np.linspace(0, 1, BINS // 2 + 1)[1:-1], [0.002, 0.005, 0.01, 0.02, 0.04, 0.06], [0.94, 0.96, 0.98, 0.99, 0.995, 0.998]]))
    cuts = np.quantile(np.concatenate([p, u]), at, axis=0).T
    model = Model(cuts, np.zeros((k, len(at) + 1)), 0.0, 0.5)
    bp, bu = model.bins(p), model.bins(u)
    if min(len(p), len(u)) > 3:  # the prior comes from rows that the plain model hasn't seen
        plain = _descend(model, bp[::2], bu[::2], lambda zp, zu: (-_sigmoid(-zp) / len(zp), _sigmoid(zu) / len(zu)))
        model.prior = estimate_prior(plain.margin(bp[1::2]), plain.margin(bu[1::2]))
    pi = model.prior

    def non_negative(zp, zu):
        gp_pos, gp_neg, gu_neg = -pi * _sigmoid(-zp) / len(zp), -pi * _sigmoid(zp) / len(zp), _sigmoid(zu) / len(zu)
        risk = np.logaddexp(0, zu).mean() - pi * np.logaddexp(0, zp).mean()
        return (gp_pos + gp_neg, gu_neg) if risk >= -SLACK else (-gp_neg, -gu_neg)

    out = _descend(model, bp, bu, non_negative)
    # where the prior says that the positives begin, the score is BORDER: a doubtful text stays
    border = np.quantile(out.margin(bu), 1 - pi)
    out.weights, out.bias = out.weights * SHARPEN, float((out.bias - border) * SHARPEN + np.log(BORDER / (1 - BORDER)))
    return out


def held_out(id_col: str):
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 5 == 0, F.lit(False))


def sample_bound(total: int, sample_docs: int) -> int:
    """The 63-bit hash below which about sample_docs of total documents are."""
    return sample_docs * (1 << 63) // total


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", sample_docs: int = SAMPLE_DOCS) -> Model:
    """Fit on a sample of about sample_docs documents of the training folds, drawn by a hash of the id.

    All of the sample is the unlabelled side; those with label 1 are the positives. Ids that are null take no part; an id
    that is labelled twice counts as positive if any label is 1, rows that repeat an id are rows of the sample each. Without documents or
    positives (an empty table) every score is 0.5. The hash has 63 bits, so the sample is of that size however many documents there are.
    """
    total = docs.count()
    keep = ~held_out("k") & F.col("k").isNotNull()
    if total > sample_docs:
        keep &= F.shiftrightunsigned(F.xxhash64("k"), 1) < F.lit(sample_bound(total, sample_docs))
    sample = docs.select(F.col(id_col).alias("k"), F.col(text_col).alias("t")).where(keep)
    good = labels.select(F.col(id_col).alias("k"), F.col(label_col).alias("y")).where("y = 1").where(keep).select("k").distinct().withColumn("good", F.lit(True))
    kind = docs.schema[id_col].dataType.simpleString()

    def rows(keys: list, texts: list) -> dict:
        return {"k": keys, "x": [features(t) for t in texts]}

    got = kernel(sample, rows, f"k {kind}, x array<double>", "k", "t").join(good, "k", "left").select(F.coalesce("good", F.lit(False)).alias("good"), "x").toPandas()
    x = np.array(got["x"].tolist(), dtype=float).reshape(len(got), len(features("")))
    good = got["good"].to_numpy(bool)
    order = np.lexsort((good, *x.T))  # the rows of the sample come in any order; their sums should not
    x, good = x[order], good[order]
    return fit(x[good], x)


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: id, held_out, score, predicted.

    Null texts score as empty ones, and equal texts alike; rows that repeat an id are scored each for itself, a null id is not
    held out. An empty table gives no rows. A score of KEEP_FROM itself is predicted 1.
    """

    def rows(keys: list, texts: list) -> dict:
        return {"k": keys, "score": model.score(np.array([features(t) for t in texts], dtype=float))}

    out = kernel(docs, rows, f"k {docs.schema[id_col].dataType.simpleString()}, score double", id_col, text_col)
    return out.select(F.col("k").alias(id_col), held_out("k").alias("held_out"), "score", (F.col("score") >= KEEP_FROM).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, model: Model, text_col: str = "text", keep_from: float = KEEP_FROM) -> DataFrame:
    """The rows of docs whose text scores keep_from or more, with all their columns, in any number.

    Rows are judged by their text alone: repeated rows stay or go together, null ids take part, a null text is judged as an
    empty one; an empty table stays empty.
    """

    def run(batches):
        import pyarrow as pa

        from meshspark.llm.common import cuts_of
        from meshspark.llm.memory import give_back, keep_only

        keep_only()
        for batch in batches:
            at = batch.schema.get_field_index(text_col)
            for part in cuts_of(batch, at):
                s = model.score(np.array([features(t) for t in part.column(at).to_pylist()], dtype=float))
                yield part.filter(pa.array(s >= keep_from))
            give_back()

    return docs.mapInArrow(run, docs.schema)


def op9_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return score(docs, train(docs, table(spark, sf_dir, "labels")))
