"""Language identification by interpolated Kneser-Ney character models.

One pass counts the top-order character grams of every training text by
language, combined within each task before the shuffle. All lower orders are
continuation counts, so they follow from the distinct top-order grams. Each
language's tables are arrays sorted by gram hash; a text goes to the language
with the lowest cross-entropy per character, and is rejected if even that one
is far above what training texts have.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tidemine.llm.common import chunked, release

ORDER = 4
#: Temperatures to choose from.
TEMPERATURES = (1, 2, 4, 8, 16, 32)
#: Steps between the least and the largest cross-entropy, among which a quantile's step is found.
QUANTILE_STEPS = 10_000
#: A best cross-entropy above this multiple of the training texts' 99.9 % quantile is rejected.
REJECT_RATIO = 1.5
#: Letters below which a cross-entropy says too little to reject a text.
REJECT_LETTERS = 40
UNDETERMINED = "und"

_PAD, _BLANK = 2, 32
_bmp: list[np.ndarray] = []


def _folded(units: np.ndarray) -> np.ndarray:
    """Letters in lower case, pads as they are, all else a blank; a letter beyond U+FFFF stays two units, as in UTF-16."""
    if not _bmp:
        fold = np.full(0x10000, _BLANK, np.uint16)
        for c in range(0x10000):
            if chr(c).isalpha():
                fold[c] = min(ord(chr(c).lower()[0]), 0xFFFF)
        fold[_PAD] = _PAD
        _bmp.append(fold)
    out = _bmp[0][units]
    high = np.flatnonzero((units[:-1] & 0xFC00 == 0xD800) & (units[1:] & 0xFC00 == 0xDC00))
    if len(high):
        points, which = np.unique(0x10000 + ((units[high].astype(np.int64) & 0x3FF) << 10) + (units[high + 1] & 0x3FF), return_inverse=True)
        low = np.array([ord(x[0]) if (x := chr(c).lower()) and ord(x[0]) > 0xFFFF else c for c in points.tolist()])
        letter = np.array([chr(c).isalpha() for c in points.tolist()])[which]
        rest = low[which][letter] - 0x10000
        out[high[letter]], out[high[letter] + 1] = 0xD800 + (rest >> 10), 0xDC00 + (rest & 0x3FF)
    return out


def grams(texts: list[str | None], order: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of all top-order grams of the texts, the text of each, and the number of letters of each text.

    Characters are UTF-16 units. A gram's hash holds ``64 // order`` bits of each of them, all if these are 16, the last one lowest, so
    that shifting it gives the hash of its beginning and masking it that of its end.
    """
    bits = 64 // order
    pads = chr(_PAD) * (order - 1)
    own = [f"{pads}{(t or '').replace(chr(_PAD), ' ')} ".encode("utf-16-le", "surrogatepass") for t in texts]
    codes = _folded(np.frombuffer(b"".join(own), np.uint16))
    of = np.repeat(np.arange(len(texts)), [len(x) // 2 for x in own])
    letters = np.bincount(of[(codes != _BLANK) & (codes != _PAD) & (codes & 0xFC00 != 0xDC00)], minlength=len(texts))
    keep = np.ones(len(codes), bool)
    keep[1:] = (codes[1:] != _BLANK) | ((codes[:-1] != _BLANK) & (codes[:-1] != _PAD))
    keep[:1] = codes[:1] != _BLANK
    codes, of = codes[keep].astype(np.uint64), of[keep]
    codes &= np.uint64((1 << bits) - 1)
    n = max(len(codes) - order + 1, 0)
    key = np.zeros(n, np.uint64)
    for k in range(order):
        key = (key << np.uint64(bits)) | codes[k : k + n]
    whole = codes[order - 1 :] != _PAD
    return key[whole].view(np.int64), of[order - 1 :][whole], letters


def _sum_by_key(keys: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    code, unique = pd.factorize(keys)
    return unique, np.bincount(code, counts, len(unique)).astype(np.int64)


def count_grams(training: DataFrame, lang: str, text: str, order: int = ORDER) -> DataFrame:
    """(lang, gram, n) over all training texts."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list[tuple[np.ndarray, np.ndarray]]] = {}
        size = 0

        def flush():
            for name, parts in held.items():
                k, n = _sum_by_key(np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts]))
                yield pa.RecordBatch.from_arrays([pa.array([name] * len(k), pa.string()), pa.array(k, pa.int64()), pa.array(n, pa.int64())], ["lang", "gram", "n"])
            held.clear()

        for part, texts in chunked(batches, "text"):
            by: dict[str, list[str | None]] = {}
            for name, t in zip(part.column(0).to_pylist(), texts, strict=True):
                by.setdefault(name, []).append(t)
            for name, own in by.items():
                key, _, _ = grams(own, order)
                pair = _sum_by_key(key, np.ones(len(key)))
                held.setdefault(name, []).append(pair)
                size += len(pair[0])
            if size > 2_000_000:
                yield from flush()
                size = 0
        yield from flush()

    counted = training.select(F.col(lang).alias("lang"), F.col(text).alias("text")).mapInArrow(kernel, "lang string, gram bigint, n bigint")
    return counted.groupBy("lang", "gram").agg(F.sum("n").alias("n"))


@dataclass
class CharacterModel:
    """An interpolated Kneser-Ney model; ``tables[k]`` holds order k + 1: sorted grams with their discounted shares, sorted contexts with their weights for the lower order."""

    order: int
    alphabet: int
    tables: list[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]] = field(default_factory=list)

    @classmethod
    def fit(cls, gram: np.ndarray, n: np.ndarray, order: int, alphabet: int) -> CharacterModel:
        bits = np.uint64(64 // order)
        model = cls(order, alphabet)
        key, count = gram.view(np.uint64), n.astype(np.int64)
        for k in range(order, 0, -1):
            by = np.argsort(key)
            key, count = key[by], count[by]
            once, twice = int((count == 1).sum()), int((count == 2).sum())
            discount = once / (once + 2 * twice) if once and twice else 0.5
            context, start = np.unique(key >> bits if k > 1 else np.zeros_like(key), return_index=True)
            total = np.add.reduceat(count, start).astype(float) if len(key) else np.zeros(0)
            kinds = np.diff(np.append(start, len(key)))
            share = np.maximum(count - discount, 0) / np.repeat(total, kinds)
            model.tables.insert(0, (key, share.astype(np.float32), context, (discount * kinds / total).astype(np.float32)))
            if k > 1:  # of the order below: in how many contexts each end of a gram occurs
                key, count = np.unique(key & np.uint64((1 << int(bits) * (k - 1)) - 1), return_counts=True)
        return model

    @staticmethod
    def _found(table: np.ndarray, values: np.ndarray, wanted: np.ndarray, absent: float) -> np.ndarray:
        at = np.minimum(np.searchsorted(table, wanted), len(table) - 1)
        return np.where(table[at] == wanted, values[at], np.float32(absent))

    def log_share(self, gram: np.ndarray) -> np.ndarray:
        """log P(last character | those before it) for each gram hash."""
        bits = 64 // self.order
        p = np.full(len(gram), 1 / self.alphabet)
        for k, (key, share, context, weight) in enumerate(self.tables, 1):
            end = gram & np.uint64((1 << bits * k) - 1) if k < self.order else gram
            before = end >> np.uint64(bits) if k > 1 else np.zeros_like(end)
            p = self._found(key, share, end, 0) + self._found(context, weight, before, 1) * p
        return np.log(p).astype(np.float32)


@dataclass
class LanguageModels:
    langs: list[str]
    order: int
    models: list[CharacterModel]
    temperature: float = 1.0
    reject_above: float = float("inf")
    _known: tuple[np.ndarray, np.ndarray] | None = None

    def cross_entropies(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """Nats per character of each text under each language, and the texts' numbers of letters."""
        key, of, letters = grams(texts, self.order)
        code, unique = pd.factorize(key)
        logs = [m.log_share(unique.view(np.uint64)) for m in self.models]
        length = np.maximum(np.bincount(of, minlength=len(texts)), 1)
        return np.stack([-np.bincount(of, log[code], len(texts)) / length for log in logs], 1), letters

    def confidence(self, entropy: np.ndarray) -> np.ndarray:
        z = -(entropy - entropy.min(1, keepdims=True)) * self.temperature
        e = np.exp(z)
        return e.max(1) / e.sum(1)

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray, np.ndarray]:
        """Language, score in 0 to 1 and whether it is rejected. Without letters, or models: und, 0, rejected."""
        if not self.models or not texts:
            return [UNDETERMINED] * len(texts), np.zeros(len(texts)), np.ones(len(texts), bool)
        entropy, letters = self.cross_entropies(texts)
        blank = letters == 0
        best = entropy.argmin(1)
        score = np.where(blank, 0.0, self.confidence(entropy))
        names = [UNDETERMINED if b else self.langs[i] for b, i in zip(blank, best, strict=True)]
        return names, score, blank | ((letters >= REJECT_LETTERS) & (entropy.min(1) > self.reject_above))

    def losses(self, texts: list[str | None], langs: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Of the texts with letters the lowest cross-entropy, and the log loss at each temperature."""
        entropy, letters = self.cross_entropies(texts)
        use = letters > 0
        entropy, truth = entropy[use], np.array([self.langs.index(x) for x in langs], np.int64)[use]
        best, own = entropy.min(1), entropy[np.arange(len(truth)), truth]
        over = -(entropy - best[:, None])
        return best, np.stack([np.log(np.exp(over * t).sum(1)) + (own - best) * t for t in TEMPERATURES], 1)


def quantile(values: DataFrame, column: str, share: float) -> float:
    """The exact quantile, interpolated as numpy does; what comes to the driver are counts of steps, and the distinct values of one step at a time."""
    n, low, high = values.agg(F.count(column), F.min(column), F.max(column)).first()
    place = share * (n - 1)
    step = F.least(F.floor((F.col(column) - low) / ((high - low) or 1.0) * QUANTILE_STEPS), F.lit(QUANTILE_STEPS - 1))
    counts = sorted(values.groupBy(step.alias("step")).agg(F.count("*").alias("n")).collect())

    def ranked(rank: int) -> float:
        for at, many in counts:
            if rank < many:
                for r in values.where(step == at).groupBy(column).agg(F.count("*").alias("n")).orderBy(column).toLocalIterator():
                    if rank < r["n"]:
                        return r[column]
                    rank -= r["n"]
            rank -= many
        return high

    below = ranked(int(place))
    return below + (ranked(min(int(place) + 1, n - 1)) - below) * (place - int(place))


def train(docs: DataFrame, learn_from: Column, text_col: str = "text", lang_col: str = "lang", order: int = ORDER) -> LanguageModels:
    """Models of all languages named in the rows where ``learn_from`` holds. Rows with null text or language are not learned.

    The temperature and the bound on the cross-entropy are fitted on all training texts. Every counted gram is kept, so the models, held on the driver and broadcast, grow with the distinct grams of the corpus.
    """
    from tidemine.llm.common import stored

    training = docs.where(learn_from & F.col(lang_col).isNotNull() & F.col(text_col).isNotNull())
    counts = stored(count_grams(training, lang_col, text_col, order))
    held = counts.toArrow()
    langs = sorted(held.column("lang").unique().to_pylist())
    bits = 64 // order
    mask = (1 << bits) - 1
    alphabet = len(np.unique(np.concatenate([np.unique(chunk.to_numpy() & mask) for chunk in held.column("gram").chunks] or [np.zeros(0, np.int64)]))) + 1
    models = LanguageModels(langs, order, [])
    for name in langs:
        own = held.filter(pc.equal(held.column("lang"), name))
        models.models.append(CharacterModel.fit(own.column("gram").to_numpy(), own.column("n").to_numpy(), order, alphabet))
    del held
    release()
    if langs:
        shared = docs.sparkSession.sparkContext.broadcast(models)
        names = [f"loss_{t}" for t in TEMPERATURES]

        def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for part, texts in chunked(batches, "text"):
                best, losses = shared.value.losses(texts, part["lang"].to_pylist())
                yield pa.RecordBatch.from_arrays([pa.array(x, pa.float64()) for x in (best, *losses.T)], ["best", *names])

        # All training texts are scored; their losses are summed and their cross-entropies ranked by the executors.
        scored = stored(training.select(F.col(lang_col).alias("lang"), F.col(text_col).alias("text")).mapInArrow(kernel, ", ".join(f"{x} double" for x in ("best", *names))))
        n, *sums = scored.agg(F.count("*"), *(F.sum(x) for x in names)).first()
        if n:
            models.temperature = float(TEMPERATURES[int(np.argmin(sums))])
            models.reject_above = float(quantile(scored, "best", 0.999) * REJECT_RATIO)
    return models


def identify(docs: DataFrame, models: LanguageModels, text_col: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``keep`` with lang_pred, lang_score and lang_rejected for every row.

    Null text and text without letters: ``und``, score 0, rejected; so is every text if
    there was nothing to learn from. Columns of those names in the input are replaced. Texts are read whole, repeated rows give
    repeated rows, an empty table gives an empty one, and of languages with equal cross-entropy the first by name is chosen.
    """
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(models)
    kept = [c for c in keep if c not in ("lang_pred", "lang_score", "lang_rejected")]
    own = "text" if text_col in kept else "_text"

    def kernel(batches):
        for part, texts in chunked(batches, own if own == "_text" else text_col):
            names, score, rejected = shared.value.predict(texts)
            columns = [part.column(part.schema.get_field_index(c)) for c in kept]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(names, pa.string()), pa.array(score, pa.float64()), pa.array(rejected, pa.bool_())], [*kept, "lang_pred", "lang_score", "lang_rejected"])

    schema = T.StructType([*(docs.schema[c] for c in kept), T.StructField("lang_pred", T.StringType()), T.StructField("lang_score", T.DoubleType()), T.StructField("lang_rejected", T.BooleanType())])
    chosen = [F.col(c) for c in kept] + ([F.col(text_col).alias("_text")] if own == "_text" else [])
    return docs.select(*chosen).mapInArrow(kernel, schema)
