"""Quality classifier by co-training: a text-content view and a page-metadata view teach one another.

Both views are logistic regressions. In each round either labels the pool documents that it is surest of, and the
other view learns from these as well. In the end each is calibrated on labelled rows held back, the calibrated views are
combined, and score all documents. The fit is on bounded samples (parameters below); every document is scored by its whole text."""

from __future__ import annotations

import math
import re
import zlib
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import map_texts, sliced, use

#: Labelled rows and unlabelled pool rows that the fit uses at most: those of the least id hashes.
LABELLED, POOL = 6_000, 6_000
ROUNDS, PER_ROUND, SURE = 4, 200, 0.9
WORD_DIMS, SOURCE_DIMS, LANG_DIMS = 64, 64, 16
#: Documents whose combined chance of good quality is below this go. A good document lost is taken to cost 13/7 of what a
#: bad one kept does, so that rejecting pays below 7 / (7 + 13).
REJECT_BELOW = 0.35

_SPACED = re.compile(r"\S+")
_MARKS = frozenset("!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~")


class _Buckets(dict):
    def __missing__(self, word: str) -> int:
        if len(self) >= 200_000:
            self.clear()
        self[word] = b = zlib.crc32(word.encode("utf-8", "surrogatepass")) % WORD_DIMS
        return b


def _words() -> _Buckets:
    return use("quality").setdefault("buckets", _Buckets())


def text_features(text: str, bucket: dict[str, int]) -> list[float]:
    """The content view: shape statistics of a whole text, and its words' endings hashed."""
    words = text.split()
    n, chars = max(1, len(words)), max(1, len(text))
    distinct = len(set(words))
    upper = sum(map(str.isupper, words)) / n
    marked = [w for w in words if w[-1] in _MARKS]
    ends = len([w for w in marked if w[-2:-1] in _MARKS]) / n
    alone = sum(1 for w in words if len(w) == 1 and w in _MARKS) / n
    again = sum(a == b for a, b in zip(words, words[1:], strict=False)) / n
    pairs = len(set(zip(words, words[1:], strict=False))) / max(1, n - 1)
    lines = [x for x in text.split("\n") if x.strip()]
    same = 1 - len(set(lines)) / max(1, len(lines))
    spaces = text.count(" ") / chars
    stats = [math.log1p(n) / 10, distinct / n, distinct / math.sqrt(n), upper, len(marked) / n, ends, alone, again, pairs, same, spaces, chars / n / 20, math.log1p(len(lines)) / 5]
    hashed = [0.0] * WORD_DIMS
    for w in words:
        hashed[bucket[w[-2:]]] += 1
    return [*stats, *(math.sqrt(x / n) for x in hashed)]


def meta_features(source: str | None, lang: str | None, n_chars: int | None) -> list[float]:
    """The metadata view: where a document is from, its stated language, its stated length."""
    out = [0.0] * (SOURCE_DIMS + LANG_DIMS)
    out[zlib.crc32((source or "").encode()) % SOURCE_DIMS] = 1.0
    out[SOURCE_DIMS + zlib.crc32((lang or "").encode()) % LANG_DIMS] = 1.0
    size = math.log1p(max(0, n_chars or 0)) / 10
    return [*out, size, size * size, float(n_chars is None), float(lang is None), float(source is None)]


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, turns: int = 12) -> np.ndarray:
    """Weights, the last a bias, of a ridge-penalised logistic regression by Newton steps."""
    x = np.hstack([x, np.ones((len(x), 1))])
    w = np.zeros(x.shape[1])
    penalty = np.full(x.shape[1], ridge)
    penalty[-1] = 1e-3
    for _ in range(turns):
        p = sigmoid(x @ w)
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + np.diag(penalty + 1e-6), x.T @ (y - p) - penalty * w)
        w += step
        if np.abs(step).max() < 1e-5:
            break
    return w


def logit(x: np.ndarray, w: np.ndarray) -> np.ndarray:
    return x @ w[:-1] + w[-1]


@dataclass
class CoTrained:
    """Weights of both views, the slope and shift that calibrate each view's log-odds, and the weights that combine the
    calibrated ones; None for a label that is always the same."""

    text: np.ndarray | None
    meta: np.ndarray | None
    fits: tuple[np.ndarray, np.ndarray] | None
    joint: np.ndarray | None
    constant: float = 1.0

    def scores(self, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Calibrated chances of good quality by text, by metadata, and by both."""
        if self.text is None:
            same = np.full(len(a), self.constant)
            return same, same, same
        la, lb = (calibrated(odds(x, w), fit) for x, w, fit in ((a, self.text, self.fits[0]), (b, self.meta, self.fits[1])))
        return sigmoid(la), sigmoid(lb), sigmoid(logit(np.stack([la, lb], 1), self.joint))


def odds(x: np.ndarray, w: np.ndarray) -> np.ndarray:
    return np.clip(logit(x, w), -20, 20)


def calibrated(raw: np.ndarray, fit: np.ndarray) -> np.ndarray:
    """Log-odds as rows held back bear them out: the published logistic calibration by a slope and a shift."""
    return np.clip(logit(raw[:, None], fit), -20, 20)


def held_back(y: np.ndarray) -> np.ndarray:
    """Which labelled rows are held back for calibration: of each label every fifth, and one at least where there are two
    or more."""
    back = np.zeros(len(y), bool)
    for label in (0.0, 1.0):
        rows = np.flatnonzero(y == label)
        back[rows[4::5] if len(rows) >= 5 else rows[1:2]] = True
    return back


def co_train(a: np.ndarray, b: np.ndarray, y: np.ndarray, pool_a: np.ndarray, pool_b: np.ndarray) -> CoTrained:
    """a, b, y: both views of the labelled rows and their labels; the pool has no labels.

    Where a label has a single row, nothing of it can be held back: the views stay as they are and are averaged."""
    if not len(y) or len(set(y.tolist())) < 2:
        return CoTrained(None, None, None, None, float(y[0]) if len(y) else 1.0)
    back = held_back(y)
    learn = {"a": (a[~back], y[~back]), "b": (b[~back], y[~back])}
    left = np.arange(len(pool_a))
    for _ in range(ROUNDS):
        wa, wb = logistic(*learn["a"]), logistic(*learn["b"])
        if not len(left):
            break
        taken = np.zeros(len(left), bool)
        for w, pool, pupil, other in ((wa, pool_a, "b", pool_b), (wb, pool_b, "a", pool_a)):
            p = sigmoid(logit(pool[left], w))
            share = max(1, round(PER_ROUND * float(y.mean())))
            for label, sure, most in ((1.0, p, share), (0.0, 1 - p, max(1, PER_ROUND - share))):
                best = np.argsort(-sure, kind="stable")[:most]
                best = best[(sure[best] >= SURE) & ~taken[best]]
                taken[best] = True
                x, z = learn[pupil]
                learn[pupil] = (np.vstack([x, other[left[best]]]), np.append(z, np.full(len(best), label)))
        left = left[~taken]
    wa, wb = logistic(*learn["a"]), logistic(*learn["b"])
    if len(set(y[back].tolist())) < 2:
        return CoTrained(wa, wb, (np.array([1.0, 0.0]),) * 2, np.array([0.5, 0.5, 0.0]))
    raw = odds(a[back], wa), odds(b[back], wb)
    fits = tuple(logistic(x[:, None], y[back], ridge=0.1) for x in raw)
    both = np.stack([calibrated(x, fit) for x, fit in zip(raw, fits, strict=True)], 1)
    return CoTrained(wa, wb, fits, logistic(both, y[back], ridge=0.1))


_FEATURES = [T.StructField("a", T.ArrayType(T.DoubleType())), T.StructField("b", T.ArrayType(T.DoubleType()))]


def _columns(docs: DataFrame) -> list:
    """text, source, lang and n_chars; null for what docs lacks."""
    have = set(docs.columns)
    kinds = {"text": "string", "source": "string", "lang": "string", "n_chars": "bigint"}
    return [(F.col(c) if c in have else F.lit(None)).cast(k).alias(f"x_{c}") for c, k in kinds.items()]


def _views(texts, sources, langs, sizes) -> list[list]:
    bucket = _words()
    return [[text_features(t or "", bucket) for t in texts], [meta_features(s, g, n) for s, g, n in zip(sources, langs, sizes, strict=True)]]


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", label_col: str = "quality") -> CoTrained:
    """Fits on at most LABELLED rows of docs with a label and POOL rows without, chosen by the hash of their ids."""
    known = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull()).groupBy(F.col(id_col).alias("id")).agg(F.max(label_col).cast("double").alias("y"))
    ids = docs.select(F.col(id_col).alias("id")).where("id is not null").join(known, "id", "left")
    order = [F.xxhash64("id"), F.col("id")]
    some = ids.where("y is not null").orderBy(*order).limit(LABELLED).unionByName(ids.where("y is null").orderBy(*order).limit(POOL)).distinct()
    rows = docs.select(F.col(id_col).alias("id"), *_columns(docs)).join(F.broadcast(some), "id")
    made = map_texts(rows, [F.col("id"), F.col("y"), *(F.col(f"x_{c}") for c in ("text", "source", "lang", "n_chars"))], _FEATURES, lambda: _views, carry=2)
    found = sorted(made.collect(), key=lambda r: (zlib.crc32(str(r["id"]).encode()), str(r["id"]), r["a"]))
    pick = lambda name, some: np.array([r[name] for r in some], float) if some else np.empty((0, 1))
    with_y, pool = [r for r in found if r["y"] is not None], [r for r in found if r["y"] is None]
    return co_train(pick("a", with_y), pick("b", with_y), np.array([float(r["y"] > 0) for r in with_y]), pick("a", pool), pick("b", pool))


def score(docs: DataFrame, model: CoTrained, id_col: str = "doc_id", reject_below: float = REJECT_BELOW) -> DataFrame:
    """One row for each of docs: id, text_score, meta_score, score (calibrated, 0 to 1), kept (score not below reject_below).

    Null text counts as empty; null or absent metadata are values of their own; rows that repeat are scored each by itself,
    alike. An empty table gives an empty result. Only id, text, source, lang and n_chars are read."""

    def make():
        def work(*columns):
            a, b = (np.array(x, float) for x in _views(*columns))
            return [s.tolist() for s in model.scores(a, b)]

        return work

    fields = [T.StructField(x, T.DoubleType()) for x in ("text_score", "meta_score", "score")]
    out = map_texts(docs, [F.col(id_col), *_columns(docs)], fields, make)
    return out.withColumn("kept", F.col("score") >= reject_below)


def classify(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", label_col: str = "quality") -> DataFrame:
    """Fits by co-training and scores every document.

    Null text counts as empty; null or absent metadata are values of their own. Without labels every score is 1, and
    with labels of one kind it is that label."""
    return score(docs, fit(docs, labels, id_col, label_col), id_col)


def keep(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", label_col: str = "quality") -> DataFrame:
    """docs, all columns, without rejected documents; one scan, texts stay in their partitions. Nulls and empty tables count
    as in score(); columns may have any name."""
    import pyarrow as pa

    model = fit(docs, labels, id_col, label_col)
    names = docs.columns
    at = [names.index(c) if c in names else None for c in ("text", "source", "lang", "n_chars")]

    def run(batches):
        for batch in sliced(batches):
            a, b = (np.array(x, float) for x in _views(*([None] * batch.num_rows if i is None else batch.column(i).to_pylist() for i in at)))
            yield batch.filter(pa.array(model.scores(a, b)[2] >= REJECT_BELOW))

    return docs.mapInArrow(run, docs.schema)
