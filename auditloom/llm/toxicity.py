"""Toxicity grades by cumulative-link ordinal regression over sparse text features.

P(grade <= j | x) = sigmoid(theta_j - w.x) with ordered thresholds theta and one weight vector for all of
them. Features are hashed words and their first four and five bytes, each as log(1 + count). The labels are
binary; among toxic labelled texts the severity grade (1 to 3) follows the tercile of the number of strongly
toxic features, so 0 is clean and 3 the most severe. Which features are strong is learned crosswise: the labelled
documents fall into two halves, and a text is graded by what the other half says.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, per_document
from .kernels import Words

#: The model is fitted on a uniform sample of about this many labelled documents (fewer labels: all of them).
MAX_LABELLED = 12_000
MAX_FEATURES = 4_096
GRADES = 4
_BITS = 20
SCHEMA = "doc_id long, expected_severity double, grade int, p_toxic double, toxic boolean"


def features(words: Words) -> tuple[np.ndarray, np.ndarray]:
    """(text, feature) of all words and word beginnings."""
    doc, out = words.doc, []
    for n, (salt, stop) in enumerate(((0, None), (1, 4), (2, 5))):
        h = words.hashes if stop is None else words.slices(words.starts, np.minimum(words.ends, words.starts + stop))
        out.append(((h ^ np.uint64(salt * 0x9E3779B97F4A7C15 & (2**64 - 1))) >> np.uint64(64 - _BITS)).astype(np.int64))
    return np.tile(doc, 3), np.concatenate(out)


def _counted(doc: np.ndarray, feature: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    key, count = np.unique((doc.astype(np.int64) << _BITS) | feature, return_counts=True)
    return key >> _BITS, key & ((1 << _BITS) - 1), count


def _class_counts(cols: dict[str, list]) -> dict[str, list]:
    doc, feature, _ = _counted(*features(Words(cols["text"], plain=True)))
    toxic, half = np.array(cols["toxic"], np.int64)[doc], np.array(cols["half"], np.int64)[doc]
    names, inverse = np.unique(feature, return_inverse=True)
    out = {"feature": names}
    for h in (0, 1):
        pos = np.bincount(inverse, toxic * (half == h), len(names)).astype(np.int64)
        out |= {f"pos{h}": pos, f"neg{h}": np.bincount(inverse, half == h, len(names)).astype(np.int64) - pos}
    return out


class Slots:
    """Maps chosen features to places 0..n-1 (others: -1)."""

    def __init__(self, chosen: list[int]):
        self.place = np.full(1 << _BITS, -1, np.int32)
        self.place[chosen] = np.arange(len(chosen))

    def rows(self, words: Words) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        doc, feature = features(words)
        keep = self.place[feature] >= 0
        doc, feature, count = _counted(doc[keep], feature[keep])
        return doc, self.place[feature], np.log1p(count)


def fit_ordinal(row: np.ndarray, col: np.ndarray, val: np.ndarray, grade: np.ndarray, n_cols: int, grades: int = GRADES, l2: float = 1e-3, rounds: int = 250) -> tuple[np.ndarray, np.ndarray]:
    """(weights, thresholds) by full-batch Adam on the penalised likelihood; thresholds are a first value plus positive steps."""
    n = len(grade)
    theta = np.concatenate([[1.0], np.zeros(grades - 2)])
    param, m, v = np.concatenate([np.zeros(n_cols), theta]), 0.0, 0.0
    who = np.arange(n)
    for t in range(1, rounds + 1):
        w, raw = param[:n_cols], param[n_cols:]
        cuts = np.cumsum(np.concatenate([raw[:1], np.exp(raw[1:])]))
        eta = np.bincount(row, val * w[col], n)
        up = np.column_stack([np.zeros(n), 1 / (1 + np.exp(np.clip(eta[:, None] - cuts, -40, 40))), np.ones(n)])
        p = np.maximum(up[who, grade + 1] - up[who, grade], 1e-12)
        slope = up * (1 - up)
        g_eta = (slope[who, grade + 1] - slope[who, grade]) / p / n  # of the negative log likelihood
        g_cuts = np.array([(-(slope[:, j] / p)[grade == j - 1].sum() + (slope[:, j] / p)[grade == j].sum()) / n for j in range(1, grades)])
        tail = np.cumsum(g_cuts[::-1])[::-1]
        grad = np.concatenate([np.bincount(col, val * g_eta[row], n_cols) + l2 * w, np.concatenate([tail[:1], tail[1:] * np.exp(raw[1:])])])
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad * grad
        param = param - 0.1 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return param[:n_cols], np.cumsum(np.concatenate([param[n_cols : n_cols + 1], np.exp(param[n_cols + 1 :])]))


class Model:
    def __init__(self, chosen: list[int], weights: np.ndarray, cuts: np.ndarray):
        self.slots, self.weights, self.cuts = Slots(chosen), weights, cuts

    def __call__(self, cols: dict[str, list]) -> dict[str, list]:
        n = len(cols["text"])
        doc, place, val = self.slots.rows(Words(cols["text"], plain=True))
        eta = np.bincount(doc, val * self.weights[place], n) if len(self.weights) else np.zeros(n)
        at_most = 1 / (1 + np.exp(np.clip(eta[:, None] - self.cuts, -40, 40)))
        severity = (1 - at_most).sum(axis=1)
        p = 1 - at_most[:, 0]
        return {"doc_id": cols["doc_id"], "expected_severity": severity, "grade": np.rint(severity).astype(np.int32), "p_toxic": p, "toxic": p >= 0.5}


def fit(docs: DataFrame, labels: DataFrame, max_labelled: int = MAX_LABELLED) -> Model:
    known = labels.where("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    total = known.count()
    share = min(1.0, max_labelled / max(1, total))
    sample = known.where(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < int(share * 1_000_000))
    rows = cut(docs.select("doc_id", "text").join(F.broadcast(sample), "doc_id"), "toxicity-sample")  # bounded by max_labelled
    sizes = rows.agg(F.count("*").alias("n"), F.coalesce(F.sum("toxic"), F.lit(0)).alias("pos")).first()
    pos_n, neg_n = int(sizes.pos), int(sizes.n - sizes.pos)
    if not pos_n or not neg_n:
        return Model([], np.zeros(0), np.array([40.0 if not pos_n else -40.0] * (GRADES - 1)))
    half = F.pmod(F.xxhash64("doc_id", F.lit("half")), F.lit(2)).cast("int").alias("half")
    split = ("pos0", "neg0", "pos1", "neg1")
    counts = per_document(rows.select("text", "toxic", half), _class_counts, "feature int, pos0 long, neg0 long, pos1 long, neg1 long").groupBy("feature").agg(*[F.sum(c).alias(c) for c in split])
    counts = counts.withColumn("pos", F.col("pos0") + F.col("pos1")).withColumn("neg", F.col("neg0") + F.col("neg1"))
    both = (F.col("pos") + F.col("neg")) / F.lit(pos_n + neg_n)
    z = (F.col("pos") / pos_n - F.col("neg") / neg_n) / F.sqrt(both * (1 - both) * (1 / pos_n + 1 / neg_n) + 1e-9)
    best = counts.where("pos + neg >= 3").select("feature", z.alias("z"), *split).orderBy(F.desc(F.abs("z")), "feature").limit(MAX_FEATURES).collect()
    chosen = [r.feature for r in best]
    slots = Slots(chosen)

    def sparse(cols: dict[str, list]) -> dict[str, list]:
        doc, place, val = slots.rows(Words(cols["text"], plain=True))
        cuts = np.searchsorted(doc, np.arange(len(cols["text"]) + 1))
        return {"toxic": cols["toxic"], "half": cols["half"], "place": [place[a:b].tobytes() for a, b in zip(cuts[:-1], cuts[1:], strict=True)], "val": [val[a:b].tobytes() for a, b in zip(cuts[:-1], cuts[1:], strict=True)]}

    got = per_document(rows.select("text", "toxic", half), sparse, "toxic int, half int, place binary, val binary").collect()  # bounded by max_labelled
    places = [np.frombuffer(r.place, np.int32) for r in got]
    row = np.repeat(np.arange(len(got)), [len(p) for p in places])
    col, val = np.concatenate(places), np.concatenate([np.frombuffer(r.val, np.float64) for r in got])
    toxic = np.array([r.toxic for r in got])
    # strong[h]: toxic features as the half other than h has them.
    strong = np.array([[r[f"pos{1 - h}"] >= max(2, 9 * r[f"neg{1 - h}"]) for r in best] for h in (0, 1)])
    hits = np.bincount(row, strong[np.array([r.half for r in got])[row], col], len(got))
    low, high = np.quantile(hits[toxic > 0], [1 / 3, 2 / 3])
    grade = np.where(toxic > 0, 1 + (hits > low) + (hits > high), 0).astype(np.int64)
    return Model(chosen, *fit_ordinal(row, col, val, grade, len(chosen)))


def score(docs: DataFrame, model: Model) -> DataFrame:
    """Rows (doc_id, expected_severity 0..3, grade, p_toxic, toxic), one per row of ``docs``.

    Null and empty texts have no features: they get the model's base rate. Without labels of both classes
    all documents get the only class known (none: clean). Labels of unknown documents are ignored; a document
    labelled twice counts as toxic if either label says so.
    """
    return per_document(docs.select("doc_id", "text"), model, SCHEMA)
