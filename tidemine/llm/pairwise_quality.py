"""Quality scores learned from preference pairs: a Bradley-Terry model on document features.

Pairs of a preferred and another labelled document are drawn, and a linear score is fitted by
the logistic loss of their feature differences. All labelled documents are learned from: pairs are drawn within groups
of them, and what leaves a group are the sums of a Newton step. The cut is the quantile of the training scores that
leaves out as many documents as are labelled 0; scores are scaled so that the cut is at 0.3.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.storagelevel import StorageLevel

from tidemine.llm.common import chunked, stored

#: Labelled documents of a group, about.
GROUP_DOCUMENTS = 20_000
#: Documents whose pairs are held at once.
HELD_DOCUMENTS = 5_000
#: Preferred documents that each other document is compared with.
PAIRS_EACH = 20
CUT_SCORE = 0.3
RIDGE = 1e-3

FEATURES = (
    "symbols", "bars", "shouts", "uppercase", "digits", "marks", "letters", "unique_words", "unique_lines", "repeated_pairs",
    "word_length", "long_words", "line_words", "few_words", "unmarked_lines", "compression", "at_signs", "any_symbol", "any_bar", "any_shout",
)

_SYMBOLS, _MARKS = b"#*$%&<>+=~^_\\{}[]", b".,;:!?"


def features(text: str | None) -> list[float]:
    """Shares between 0 and 1 that tell prose from junk; empty text has its own, fixed ones."""
    words = (text or "").split()
    if not words:
        return [0.0] * 13 + [1.0] + [0.0] * 6
    raw = text.encode("utf-8", "surrogatepass")
    count = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    n = len(raw)

    def share(chars: bytes) -> float:
        return float(count[list(chars)].sum()) / n

    lines = [x for x in text.split("\n") if x.strip()]
    n_words = len(words)
    pairs = list(zip(words, words[1:], words[2:], strict=False))
    # Compression of very long texts is measured over all of it, by its pieces.
    packed = sum(len(zlib.compress(raw[i : i + 32_768], 1)) for i in range(0, n, 32_768)) / n
    shouts = text.count("!!")
    symbols, bars = share(_SYMBOLS), share(b"|")
    upper, letters = float(count[65:91].sum()), float(count[65:91].sum() + count[97:123].sum() + count[128:].sum())
    return [
        min(1.0, symbols * 4), min(1.0, bars * 8), min(1.0, 4 * shouts / n_words), upper / max(letters, 1), float(count[48:58].sum()) / n, min(1.0, share(_MARKS) * 8),
        letters / n, len(set(words)) / n_words, len(set(lines)) / len(lines), 1 - len(set(pairs)) / max(1, len(pairs)),
        min(1.0, n / n_words / 20), sum(len(w) > 20 for w in words) / n_words, min(1.0, n_words / len(lines) / 100), float(n_words < 10), sum(x.rstrip()[-1] not in ".!?:;\"'”»)…。！？" for x in lines) / len(lines), min(1.0, packed), min(1.0, 50 * share(b"@")),
        float(symbols > 0.05), float(bars > 0.02), float(shouts * 4 > n_words),
    ]


@dataclass
class PairwiseModel:
    weights: np.ndarray
    center: np.ndarray
    scale: np.ndarray
    cut: float = 0.0
    slope: float = 1.0

    def raw(self, x: np.ndarray) -> np.ndarray:
        return ((x - self.center) / self.scale) @ self.weights

    def score(self, x: np.ndarray) -> np.ndarray:
        z = self.slope * (self.raw(x) - self.cut) + np.log(CUT_SCORE / (1 - CUT_SCORE))
        return 1 / (1 + np.exp(-np.clip(z, -50, 50)))


def step_sums(z: np.ndarray, label: np.ndarray, w: np.ndarray, seed: int) -> np.ndarray:
    """Of the pairs drawn from these scaled documents the sums of gradient and curvature at ``w``, and their number, in one array."""
    good, bad = np.flatnonzero(label == 1), np.flatnonzero(label == 0)
    d = z.shape[1]
    gradient, hessian = np.zeros(d), np.zeros((d, d))
    drawn = np.random.default_rng(seed).choice(good, (len(bad), PAIRS_EACH))
    for k in range(0, len(bad), HELD_DOCUMENTS):
        diff = (z[drawn[k : k + HELD_DOCUMENTS]] - z[bad[k : k + HELD_DOCUMENTS]][:, None, :]).reshape(-1, d)
        p = 1 / (1 + np.exp(-np.clip(diff @ w, -30, 30)))
        gradient += diff.T @ (1 - p)
        hessian += (diff * (p * (1 - p))[:, None]).T @ diff
    return np.concatenate([gradient, hessian.ravel(), [len(bad) * PAIRS_EACH]])


def newton(d: int, sums: Callable[[np.ndarray], np.ndarray]) -> np.ndarray:
    """The weights at which the ridged logistic loss is least, from the sums at any weights."""
    w = np.zeros(d)
    for _ in range(30):
        own = sums(w)
        gradient = own[:d] / own[-1] - RIDGE * w
        hessian = own[d:-1].reshape(d, d) / own[-1] + RIDGE * np.eye(d)
        step = np.linalg.solve(hessian, gradient)
        w += step
        if np.abs(step).max() < 1e-6:
            break
    return w


def fit(x: np.ndarray, label: np.ndarray, seed: int = 7) -> PairwiseModel:
    """A model of these documents' labels; without both labels every document has the same score, above the cut if 1 is all there is."""
    model = PairwiseModel(np.zeros(x.shape[1]), x.mean(0) if len(x) else np.zeros(x.shape[1]), (x.std(0) if len(x) else np.ones(x.shape[1])) + 1e-6)
    good, bad = label == 1, label == 0
    if not good.any() or not bad.any():
        model.cut = 1.0 if bad.any() else -1.0
        return model
    z = (x - model.center) / model.scale
    model.weights = newton(x.shape[1], lambda w: step_sums(z, label, w, seed))
    raw = model.raw(x)
    _set_cut(model, lambda share: np.quantile(raw, share), int(bad.sum()), len(x), float(np.median(raw[good])), float(np.median(raw[bad])))
    return model


def _set_cut(model: PairwiseModel, quantile: Callable[[float], float], bad: int, n: int, typical_good: float, typical_bad: float) -> None:
    model.cut = float((quantile(bad / n) + quantile(min(1.0, (bad + 1) / n))) / 2)
    model.slope = 8 / max(typical_good - typical_bad, 1e-6)


def _matrix(column: pa.Array) -> np.ndarray:
    return np.array(column.flatten().to_numpy(zero_copy_only=False), float).reshape(-1, len(FEATURES))


def _by_group(batches: Iterable[pa.RecordBatch]) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(group, features, labels) of batches whose rows are in the order of their groups."""
    at, held = None, []
    for b in batches:
        groups, label, x = b["grp"].to_numpy(), b["label"].to_numpy(), _matrix(b["x"])
        cuts = [0, *(np.flatnonzero(groups[1:] != groups[:-1]) + 1).tolist(), len(groups)]
        for begin, end in zip(cuts, cuts[1:], strict=False):
            if begin == end:
                continue
            if held and groups[begin] != at:
                yield at, *(np.concatenate(parts) for parts in zip(*held, strict=True))
                held = []
            at = int(groups[begin])
            held.append((x[begin:end], label[begin:end]))
    if held:
        yield at, *(np.concatenate(parts) for parts in zip(*held, strict=True))


def _summed(rows: DataFrame, sums: Callable[[Iterable[pa.RecordBatch]], Iterator[np.ndarray]]) -> np.ndarray:
    """The sum of the arrays that ``sums`` gives; one array leaves each task."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = None
        for own in sums(batches):
            total = own if total is None else total + own
        if total is not None:
            yield pa.RecordBatch.from_arrays([pa.array([total.astype(float).tobytes()], pa.binary())], ["sums"])

    return np.sum([np.frombuffer(bytes(r["sums"])) for r in rows.mapInArrow(kernel, "sums binary").collect()], axis=0)


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", seed: int = 7) -> PairwiseModel:
    """A model of ``labels`` (``id_col``, label 0 or 1), learned from all labelled documents.

    They are dealt to groups by their ids' hashes, fewer and larger ones where a group would lack one of the labels, and each group draws its own pairs. A null or missing label
    is not learned, null text is learned as empty, and of an id that is there more than once all rows count. Without labels of both kinds every document has one score.
    """
    from tidemine.llm.language_models import quantile

    known = labels.select(F.col(id_col).alias("_id"), F.col("label").cast("int").alias("label")).where(F.col("label").isin(0, 1))
    texts = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_t"))

    def measured(batches):
        for part, own in chunked(batches, "_t"):
            yield pa.RecordBatch.from_arrays([part["_id"], pa.array([features(t) for t in own], pa.list_(pa.float64()))], ["_id", "x"])

    # Features go to the labels, not texts: they are smaller if rows must be moved.
    rows = stored(texts.mapInArrow(measured, T.StructType([texts.schema["_id"], T.StructField("x", T.ArrayType(T.DoubleType()))])).join(known, "_id").select("_id", "label", "x"))
    n, good = rows.agg(F.count("*"), F.sum("label")).first()
    model, bad = PairwiseModel(*(np.full(len(FEATURES), v) for v in (0.0, 0.0, 1.0))), n - (good or 0)
    if not good or not bad:
        model.cut = 1.0 if bad else -1.0
        return model
    place, groups = F.xxhash64(F.col("_id").cast("string")), -(-n // GROUP_DOCUMENTS)
    while groups > 1:
        kinds = rows.groupBy(F.pmod(place, F.lit(groups)).alias("grp")).agg(F.countDistinct("label").alias("kinds"))
        if not kinds.where("kinds < 2").limit(1).count():
            break
        groups = (groups + 1) // 2
    tasks = min(groups, max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), docs.sparkSession.sparkContext.defaultParallelism))
    dealt = rows.withColumn("grp", F.pmod(place, F.lit(groups)).cast("bigint")).repartition(tasks, "grp").sortWithinPartitions("grp", "_id", "label", "x").select("grp", "label", "x").persist(StorageLevel.MEMORY_AND_DISK)
    model.center = _summed(dealt, lambda batches: (_matrix(b["x"]).sum(0) for b in batches if b.num_rows)) / n
    center = model.center
    model.scale = np.sqrt(_summed(dealt, lambda batches: (((_matrix(b["x"]) - center) ** 2).sum(0) for b in batches if b.num_rows)) / n) + 1e-6
    scale = model.scale
    model.weights = newton(len(FEATURES), lambda w: _summed(dealt, lambda batches: (step_sums((x - center) / scale, label, w, seed + grp) for grp, x, label in _by_group(batches))))

    def scored(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b["label"], pa.array(model.raw(_matrix(b["x"])), pa.float64())], ["label", "raw"])

    raw = stored(dealt.mapInArrow(scored, "label int, raw double"))
    dealt.unpersist()
    _set_cut(model, lambda share: quantile(raw, "raw", share), bad, n, *(quantile(raw.where(F.col("label") == k), "raw", 0.5) for k in (1, 0)))
    return model


def score(docs: DataFrame, model: PairwiseModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id_col`` and score in 0 to 1 for every row.

    Null and empty texts are scored too, with features of their own, and texts are read whole. Repeated rows, and texts with the same features, get the
    same score. An empty table gives an empty one; other columns, whatever their names, are not read.
    """

    def kernel(batches):
        for part, texts in chunked(batches, "_t"):
            x = np.array([features(t) for t in texts], float)
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(model.score(x), pa.float64())], [id_col, "score"])

    return docs.select(F.col(id_col), F.col(text_col).alias("_t")).mapInArrow(kernel, T.StructType([docs.schema[id_col], T.StructField("score", T.DoubleType())]))
