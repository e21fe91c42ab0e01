"""Toxicity by the nearest labelled examples under exact TF-IDF cosine.

Every word of the labelled examples is a term, and so are word beginnings that set the labelled
classes apart; terms that do not count for less, but none is left out. The
examples are filed in an inverted index, alike ones next to each other, whose lists are cut into blocks with the
largest weight of each; the lists of the most frequent terms are kept as rows of a matrix, by which many queries are multiplied at once, and short
lists are read as they are. A query evaluates only the blocks whose upper
bound reaches the k-th largest sum so far, so the neighbours are exact. They vote by their cosine, and a logistic
curve fitted on the examples themselves, each left out of its own vote, makes a score of it.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tidemine.llm.common import chunked

#: Labelled examples in the index, at most, and characters that they may have together: those whose ids' hashes come first.
EXAMPLES = 10_000
EXAMPLE_CHARS = 40_000_000
NEIGHBOURS = 15
BLOCK = 64
#: A term in more than this part of the examples has its list in the matrix.
FREQUENT = 1 / 16
#: Lists up to this length are evaluated outright.
SHORT = 320
#: Queries that the matrix takes at once.
QUERIES = 64
#: Lengths of the word beginnings that are terms too.
BEGINNINGS = (4, 5, 6)
#: Share of a term's examples that must be labelled 1 for it to set the classes apart.
PURITY = 0.6
#: Weight of the terms that do not set the classes apart.
GROUND = 0.1
#: Cosine that stands for no neighbour in a vote.
DOUBT = 0.5

_WORD = re.compile(r"[^\W\d_]+")


def terms_of(word: str) -> list[str]:
    return [word, *(f"{word[:n]}*" for n in BEGINNINGS if len(word) > n)]


class _Vocabulary(dict):
    """A word's own term number, or -1, remembered; ``beginnings`` has the numbers of other terms of words met so far."""

    def __init__(self, numbers: dict[str, int]):
        super().__init__()
        self.numbers = numbers
        self.beginnings: dict[str, tuple[int, ...]] = {}

    def __missing__(self, word: str) -> int:
        if len(self) > 500_000:
            self.clear()
            self.beginnings.clear()
        if more := tuple(self.numbers[t] for t in terms_of(word)[1:] if t in self.numbers):
            self.beginnings[word] = more
        self[word] = found = self.numbers.get(word, -1)
        return found


def words_of(text: str | None) -> Counter:
    return Counter(_WORD.findall((text or "").lower()))


@dataclass
class Examples:
    """Labelled texts as numbers of words and how often each occurs."""

    words: dict[str, int] = field(default_factory=dict)
    ids: list[int] = field(default_factory=list)
    labels: list[int] = field(default_factory=list)
    counts: list[tuple[np.ndarray, np.ndarray]] = field(default_factory=list)

    def add(self, i: int, words: dict[str, int], label: int) -> None:
        codes = np.fromiter((self.words.setdefault(w, len(self.words)) for w in words), np.int32, len(words))
        by = np.argsort(codes)
        self.ids.append(i)
        self.labels.append(label)
        self.counts.append((codes[by], np.fromiter(words.values(), np.int32, len(words))[by]))

    def distinct(self) -> Examples:
        """Of equal examples with the same label the first, by id: copies would vote for each other."""
        first: dict[tuple, int] = {}
        for i in sorted(range(len(self.ids)), key=lambda i: (self.ids[i], self.labels[i], len(self.counts[i][0]))):
            codes, n = self.counts[i]
            first.setdefault((codes.tobytes(), n.tobytes(), self.labels[i]), i)
        return self.chosen(list(first.values()))

    def chosen(self, which: list[int]) -> Examples:
        return Examples(self.words, [self.ids[i] for i in which], [self.labels[i] for i in which], [self.counts[i] for i in which])


def telling_terms(examples: Examples) -> set[str]:
    """Terms much more frequent under label 1 than expected, by the likelihood ratio; its bound grows with the number of terms tried."""
    total, positive = len(examples.labels), sum(examples.labels)
    if not positive or positive == total:
        return set()
    names = list(examples.words)
    said = np.unique(np.concatenate([c for (c, _), y in zip(examples.counts, examples.labels, strict=True) if y]))
    numbers: dict[str, int] = {}
    for w in said.tolist():
        for t in terms_of(names[w]):
            numbers.setdefault(t, len(numbers))
    of_word = [np.array([numbers[t] for t in terms_of(w) if t in numbers], np.int64) for w in names]
    every, under = np.zeros(len(numbers), np.int64), np.zeros(len(numbers), np.int64)
    for (codes, _), y in zip(examples.counts, examples.labels, strict=True):
        if len(codes):
            own = np.unique(np.concatenate([of_word[c] for c in codes.tolist()]))
            every[own] += 1
            if y:
                under[own] += 1
    rate = positive / total
    bound = 2 * math.log(max(len(numbers), 2))
    chosen = set()
    for t, n, a in zip(numbers, every.tolist(), under.tolist(), strict=True):
        b = n - a
        if a < 2 or a < PURITY * n or a / n <= rate:
            continue
        ratio = 2 * (a * math.log(a / (n * rate)) + (b * math.log(b / (n * (1 - rate))) if b else 0))
        if ratio >= bound:
            chosen.add(t)
    return chosen


def _ranges(begin: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The numbers of all ranges, and which range each is of."""
    width = end - begin
    of = np.repeat(np.arange(len(begin)), width)
    return np.arange(len(of)) + (begin - np.cumsum(width) + width)[of], of


Vector = tuple[np.ndarray, np.ndarray]


@dataclass
class NeighbourModel:
    numbers: dict[str, int]
    #: By term: what a word's count is multiplied by.
    weight: np.ndarray
    ids: np.ndarray
    labels: np.ndarray
    #: Postings sorted by term and example, and where each term's begin.
    list_begin: np.ndarray = field(default_factory=lambda: np.zeros(1, np.int64))
    example: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    value: np.ndarray = field(default_factory=lambda: np.zeros(0))
    #: Blocks of the postings: where each begins, its number among the blocks of examples, its largest weight, and where each term's begin.
    block_begin: np.ndarray = field(default_factory=lambda: np.zeros(1, np.int64))
    block: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    top: np.ndarray = field(default_factory=lambda: np.zeros(0))
    term_begin: np.ndarray = field(default_factory=lambda: np.zeros(1, np.int64))
    #: The frequent terms' lists, a row for each, and each term's row or -1.
    matrix: np.ndarray = field(default_factory=lambda: np.zeros((0, 0), np.float32))
    row: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int32))
    prior: float = 0.0
    blank_rate: float = 0.0
    slope: float = 1.0
    shift: float = 0.0
    #: Blocks with a term of a query, and those of them that were evaluated.
    blocks_met: int = 0
    blocks_evaluated: int = 0
    _vocabulary: _Vocabulary | None = None

    def __getstate__(self):
        return self.__dict__ | {"_vocabulary": None}

    def vector(self, words: Counter) -> Vector:
        """The known terms of these words and their TF-IDF weights, of length 1."""
        if self._vocabulary is None:
            self._vocabulary = _Vocabulary(self.numbers)
        known = self._vocabulary
        terms, counts = np.fromiter(map(known.__getitem__, words), np.int64, len(words)), np.fromiter(words.values(), np.float64, len(words))
        terms, counts = terms[terms >= 0], counts[terms >= 0]
        if more := [(t, words[w]) for w in known.beginnings.keys() & words.keys() for t in known.beginnings[w]]:
            own, n = np.array(more).T  # a beginning may come from several words
            own, of = np.unique(own, return_inverse=True)
            terms, counts = np.concatenate([terms, own]), np.concatenate([counts, np.bincount(of, n, len(own))])
        weights = (1 + np.log(counts)) * self.weight[terms]
        length = math.sqrt(float(weights @ weights))
        return (terms, weights / length) if length else (terms[:0], weights[:0])

    @property
    def blocks(self) -> int:
        return -(-len(self.labels) // BLOCK) or 1

    def index(self, vectors: list[Vector]) -> None:
        term = np.concatenate([t for t, _ in vectors] or [np.zeros(0, np.int64)])
        example = np.repeat(np.arange(len(vectors)), [len(t) for t, _ in vectors]).astype(np.int64)
        value = np.concatenate([w for _, w in vectors] or [np.zeros(0)])
        df = np.bincount(term, minlength=len(self.numbers))
        frequent = np.flatnonzero(df > max(BLOCK, FREQUENT * len(vectors)))
        self.row = np.full(len(self.numbers), -1, np.int32)
        self.row[frequent] = np.arange(len(frequent))
        self.matrix = np.zeros((len(frequent), len(vectors)), np.float32)
        into = self.row[term] >= 0
        self.matrix[self.row[term[into]], example[into]] = value[into]
        term, example, value = term[~into], example[~into], value[~into]
        by = np.lexsort((example, term))
        term, example, value = term[by], example[by], value[by]
        self.list_begin = np.searchsorted(term, np.arange(len(self.numbers) + 1))
        spot = term * self.blocks + example // BLOCK
        begin = np.flatnonzero(np.append(True, spot[1:] != spot[:-1])) if len(spot) else np.zeros(0, np.int64)
        self.example, self.value = example, value
        self.block, self.block_begin = spot[begin] % self.blocks, np.append(begin, len(spot))
        self.top = np.maximum.reduceat(self.value, begin) if len(begin) else np.zeros(0)
        self.term_begin = np.searchsorted(term[begin], np.arange(len(self.numbers) + 1))

    def products(self, queries: list[Vector]) -> np.ndarray:
        """What the frequent terms add to the cosine of each query with each example."""
        q = np.zeros((len(queries), len(self.matrix)), np.float32)
        for i, (terms, weights) in enumerate(queries):
            rows = self.row[terms]
            use = rows >= 0
            q[i, rows[use]] = weights[use]
        return q @ self.matrix

    def nearest(self, query: Vector, k: int = NEIGHBOURS, without: int = -1, product: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """The k examples with the largest cosine above 0, and the cosines; of equal ones the first."""
        if not len(query[0]) or not len(self.labels):
            return np.zeros(0, np.int64), np.zeros(0)
        cos = (self.products([query])[0] if product is None else product).astype(float)
        if without >= 0:
            cos[without] = 0
        rare = self.row[query[0]] < 0
        terms, weights = query[0][rare], query[1][rare]
        begin, end = self.list_begin[terms], self.list_begin[terms + 1]
        short = end - begin <= SHORT
        at, of = _ranges(begin[short], end[short])
        cos += np.bincount(self.example[at], weights[short][of] * self.value[at], len(cos))
        if without >= 0:
            cos[without] = 0
        terms, weights = terms[~short], weights[~short]
        own, of = _ranges(self.term_begin[terms], self.term_begin[terms + 1])
        block, weight = self.block[own], weights[of]
        # A block's bound: the largest sum so far, and the largest weights of the lists that are left.
        bound = np.maximum.reduceat(cos, np.arange(0, len(cos), BLOCK)) + np.bincount(block, weight * self.top[own], self.blocks)
        # Only blocks whose bound reaches the k-th largest sum so far can hold one of the k largest cosines.
        least = np.partition(cos, -k)[-k] if len(cos) > k else 0.0
        chosen = (bound > 0) & (bound >= least - 1e-6)
        self.blocks_met += int((bound > 0).sum())
        self.blocks_evaluated += int(chosen.sum())
        use = chosen[block]
        at, of = _ranges(self.block_begin[own[use]], self.block_begin[own[use] + 1])
        cos += np.bincount(self.example[at], weight[use][of] * self.value[at], len(cos))
        if without >= 0:
            cos[without] = 0
        best = np.flatnonzero((cos > 0) & np.repeat(chosen, BLOCK)[: len(cos)])
        if len(best) > 4 * k:  # only the largest need be put in order
            best = best[cos[best] >= np.partition(cos[best], -k)[-k] - 1e-6]
        top = np.lexsort((best, -np.round(cos[best], 6)))[:k]
        return best[top], cos[best[top]]

    def votes(self, queries: list[Vector], without: list[int] | None = None) -> list[tuple[float, np.ndarray]]:
        """The share of label 1 among the neighbours, by cosine and with some doubt, and the neighbours."""
        out = []
        for begin in range(0, len(queries), QUERIES):
            part = queries[begin : begin + QUERIES]
            for i, (q, product) in enumerate(zip(part, self.products(part), strict=True), begin):
                near, cos = self.nearest(q, without=without[i] if without else -1, product=product)
                out.append((float(((cos * self.labels[near]).sum() + DOUBT * self.prior) / (cos.sum() + DOUBT)), near))
        return out

    def score(self, texts: list[str | None]) -> list[tuple[float, list[int]]]:
        """Score in 0 to 1 and the ids of the nearest examples."""
        out = []
        for begin in range(0, len(texts), QUERIES):
            queries = [self.vector(words_of(t)) for t in texts[begin : begin + QUERIES]]
            for q, (v, near) in zip(queries, self.votes(queries), strict=True):
                out.append((1 / (1 + math.exp(-max(-30.0, min(30.0, self.slope * v + self.shift)))), self.ids[near[:3]].tolist()) if len(q[0]) else (self.blank_rate, []))
        return out


def _alike(examples: Examples, telling: set[str]) -> list[int]:
    """An order in which examples with the same telling word, and the same most frequent one, stand together."""
    tells = np.array([w in telling for w in examples.words] or [False])
    keys = []
    for codes, n in examples.counts:
        marked = tells[codes]
        said = codes[marked][n[marked].argmax()] if marked.any() else -1
        keys.append((int(said), int(codes[n.argmax()]) if len(codes) else -1))
    return sorted(range(len(keys)), key=lambda i: (keys[i], i))


def fit(examples: Examples) -> NeighbourModel:
    """A model of these examples; of equal ones with the same label only the first is learned."""
    examples = examples.distinct()
    telling = telling_terms(examples)
    examples = examples.chosen(_alike(examples, telling))
    names = list(examples.words)
    numbers = dict(examples.words)
    for t in sorted(telling - numbers.keys()):
        numbers[t] = len(numbers)
    y = np.array(examples.labels, float)
    model = NeighbourModel(numbers, np.ones(len(numbers)), np.array(examples.ids, np.int64), y)
    own = [model.vector(Counter(dict(zip([names[c] for c in codes.tolist()], n.tolist(), strict=True)))) for codes, n in examples.counts]
    df = np.zeros(len(numbers))
    for terms, _ in own:
        df[terms] += 1
    model.weight = np.log(1 + len(own) / np.maximum(df, 1)) * np.array([1.0 if t in telling or not telling else GROUND for t in numbers])
    del own
    vectors = [model.vector(Counter(dict(zip([names[c] for c in codes.tolist()], n.tolist(), strict=True)))) for codes, n in examples.counts]
    model.index(vectors)
    model.prior = float(y.mean()) if len(y) else 0.0
    blank = np.array([not len(v[0]) for v in vectors], bool)
    model.blank_rate = float((y[blank].sum() + model.prior) / (blank.sum() + 1)) if len(y) else 0.0
    votes = np.array([v for v, _ in model.votes(vectors, list(range(len(vectors))))])[~blank]
    truth = y[~blank]
    # A logistic curve of the left-out votes, with one made-up example of each label.
    x, truth, w = np.append(votes, [1.0, 0.0]), np.append(truth, [1.0, 0.0]), np.zeros(2)
    design = np.stack([x, np.ones(len(x))], 1)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(design @ w, -30, 30)))
        step = np.linalg.solve((design * (p * (1 - p))[:, None]).T @ design + 0.01 * np.eye(2), design.T @ (truth - p) - 0.01 * w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    model.slope, model.shift = float(w[0]), float(w[1])
    model._vocabulary, model.blocks_met, model.blocks_evaluated = None, 0, 0
    return model


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", most: int = EXAMPLES, most_chars: int = EXAMPLE_CHARS) -> NeighbourModel:
    """A model of ``labels`` (``id_col``, label 0 or 1) from up to ``most`` examples of up to ``most_chars`` characters in all, those with the smallest hashes of their ids.

    Rows with null text are not learned; of an id that is there more than once all rows count as examples. Other columns of the
    tables, whatever their names, are not read. Without labels the model has no examples.
    """
    own = labels.select(F.col(id_col).alias("id"), "label").where(F.col("label").isin(0, 1))
    drawn = own.withColumn("place", F.xxhash64(F.col("id").cast("string"))).orderBy("place", "id", "label").limit(most)
    texts = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).where(F.col("text").isNotNull())
    sizes = texts.join(F.broadcast(drawn), "id").select("id", "label", "place", F.length("text").alias("chars")).orderBy("place", "id", "label", "chars").limit(most).collect()
    chosen, held = [], 0
    for r in sizes:
        held += r["chars"]
        if held > most_chars and chosen:
            break
        chosen.append((r["id"], r["label"]))
    examples = Examples()
    if not chosen:
        return fit(examples)
    wanted = docs.sparkSession.createDataFrame(sorted(set(chosen)), T.StructType([T.StructField("id", docs.schema[id_col].dataType), T.StructField("label", labels.schema["label"].dataType)]))

    def kernel(batches):
        for part, own in chunked(batches, "text"):
            counts = [words_of(t) for t in own]
            yield pa.RecordBatch.from_arrays([part["id"], part["label"].cast(pa.int32()), pa.array([list(c) for c in counts], pa.list_(pa.string())), pa.array([list(c.values()) for c in counts], pa.list_(pa.int32()))], ["id", "label", "words", "counts"])

    schema = T.StructType([T.StructField("id", docs.schema[id_col].dataType), T.StructField("label", T.IntegerType()), T.StructField("words", T.ArrayType(T.StringType())), T.StructField("counts", T.ArrayType(T.IntegerType()))])
    # Whole texts stay where they are: their words with counts come to the driver, a partition at a time.
    for r in texts.join(F.broadcast(wanted), "id").select("id", "label", "text").mapInArrow(kernel, schema).toLocalIterator():
        examples.add(r["id"], dict(zip(r["words"], r["counts"], strict=True)), r["label"])
    return fit(examples)


def score(docs: DataFrame, model: NeighbourModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id_col``, score in 0 to 1 and evidence (ids of the nearest examples) for every row.

    Texts without any term, null and empty ones among them, get the rate of label 1 among such examples. Repeated rows
    get the same score; of examples with the same cosine those that come first in the index count. Without examples all scores are 0. An empty table
    gives an empty one, texts are read whole, and other columns, whatever their names, are not read.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def kernel(batches):
        for part, texts in chunked(batches, "_t"):
            scores, evidence = zip(*shared.value.score(texts), strict=True)
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(scores, pa.float64()), pa.array(evidence, pa.list_(pa.int64()))], [id_col, "score", "evidence"])

    return docs.select(F.col(id_col), F.col(text_col).alias("_t")).mapInArrow(kernel, T.StructType([docs.schema[id_col], T.StructField("score", T.DoubleType()), T.StructField("evidence", T.ArrayType(T.LongType()))]))
