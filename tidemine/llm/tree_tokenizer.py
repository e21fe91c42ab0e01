"""BPE encoding and decoding, with tree concatenation for long unsplit text.

Blanks and newlines always part words, so each stretch between them is encoded
once and remembered. A stretch of more than ``leaf_chars`` characters is cut
into halves again and again; the leaves are encoded in one parallel call, and
two neighbours are joined by encoding a window around the cut anew, grown until
it agrees with both sides. The ids are those of encoding the text in one go: a sequence of
tokens is the encoding of its text if and only if each two neighbours are the encoding of theirs, and every pair of
neighbours in the joined sequence stands in one of the three that were encoded, as these share a token at either edge.
"""

from __future__ import annotations

import json
import os
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidemine.llm.common import chunked, release

LEAF_CHARS = 2_048
#: Stretches in each of the two generations of the memory.
MEMO_ENTRIES = 100_000
#: Tokens on either edge of a window that must agree.
AGREEING = 2


class TreeTokenizer:
    """A tokenizer file of the tokenizers library whose pre-tokenizer parts words at blanks and whose model marks word ends."""

    def __init__(self, path: str, leaf_chars: int = LEAF_CHARS):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.whole = Tokenizer.from_str(json.dumps(spec | {"truncation": None, "padding": None}))
        #: For text that is normalised already: normalising twice may differ from once.
        self.plain = Tokenizer.from_str(json.dumps(spec | {"truncation": None, "padding": None, "normalizer": None, "added_tokens": []}))
        self.specials = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.leaf_chars = max(8, leaf_chars)
        vocabulary = self.whole.get_vocab(with_added_tokens=True)
        self.tokens = [""] * (max(vocabulary.values()) + 1)
        for token, i in vocabulary.items():
            self.tokens[i] = token
        self.numbers = [str(i) for i in range(len(self.tokens))]
        self.young: dict[str, tuple[str, str]] = {}
        self.old: dict[str, tuple[str, str]] = {}
        if spec.get("decoder") is not None:
            raise ValueError("only vocabularies whose decoding joins the tokens by blanks are supported")

    def _leaves(self, text: str) -> list[str]:
        parts, todo = [], [text]
        while todo:
            part = todo.pop()
            if len(part) <= self.leaf_chars:
                parts.append(part)
            else:
                todo += [part[len(part) // 2 :], part[: len(part) // 2]]
        return parts

    def _join(self, text: str, left: list[tuple[int, int, int]], right: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
        """Tokens (id, begin, end) of two neighbouring parts of ``text``, as one sequence."""
        reach = 2 * AGREEING
        while True:
            k, r = min(reach, len(left)), min(reach, len(right))
            begin = left[-k][1] if k else (right[0][1] if right else 0)
            end = right[r - 1][2] if r else (left[-1][2] if left else 0)
            at_start, at_end = k == len(left), r == len(right)
            window = [(i, begin + a, begin + b) for i, (a, b) in self._tokens(text[begin:end])]
            same_left = at_start or window[:AGREEING] == left[-k : len(left) - k + AGREEING]
            same_right = at_end or window[-AGREEING:] == right[r - AGREEING : r]
            if same_left and same_right:
                return left[: len(left) - k] + window + right[r:]
            reach *= 2

    def _tokens(self, text: str) -> list[tuple[int, tuple[int, int]]]:
        e = self.plain.encode(text, add_special_tokens=False)
        return list(zip(e.ids, e.offsets, strict=True))

    def _long(self, text: str) -> list[int]:
        """Ids of a stretch without special tokens, by the tree."""
        norm = self.plain_normal(text)
        parts = self._leaves(norm)
        level, begin = [], 0
        for part, e in zip(parts, self.plain.encode_batch(parts, add_special_tokens=False), strict=True):
            level.append([(i, begin + a, begin + b) for i, (a, b) in zip(e.ids, e.offsets, strict=True)])
            begin += len(part)
        while len(level) > 1:
            level = [self._join(norm, level[i], level[i + 1]) if i + 1 < len(level) else level[i] for i in range(0, len(level), 2)]
        return [t[0] for t in level[0]]

    def plain_normal(self, text: str) -> str:
        return self.whole.normalizer.normalize_str(text) if self.whole.normalizer else text

    def _stretch(self, text: str) -> list[int]:
        """Ids of a long stretch; the strings of special tokens are cut out first, as the library does."""
        ids: list[int] = []
        while True:
            found = min(((text.find(s), -len(s), s) for s in self.specials if s in text), default=None)
            head = text if found is None else text[: found[0]]
            if len(head) > self.leaf_chars:
                ids += self._long(head)
            elif head:
                ids += self.whole.encode(head, add_special_tokens=False).ids
            if found is None:
                return ids
            ids.append(self.specials[found[2]])
            text = text[found[0] + len(found[2]) :]

    def _learn(self, stretches: list[str]) -> None:
        """Remembers these stretches."""
        short = [s for s in stretches if len(s) <= self.leaf_chars]
        ids = [e.ids for e in self.whole.encode_batch_fast(short, add_special_tokens=False)]  # without offsets
        long = [s for s in stretches if len(s) > self.leaf_chars]
        ids += [self._stretch(s) for s in long]
        numbers, tokens = self.numbers, self.tokens
        for s, i in zip(short + long, ids, strict=True):
            self.young[s] = " ".join([numbers[x] for x in i]), " ".join([tokens[x] for x in i])

    def forget(self) -> None:
        """Empties the memory: workers live on after a task."""
        self.young, self.old = {}, {}

    def _recall(self, needed: set[str]) -> None:
        """Makes ``young`` hold all of these; what two generations did not use is forgotten."""
        if len(self.young) > MEMO_ENTRIES:
            self.old, self.young = self.young, {}
        missing = needed.difference(self.young)
        known = missing & self.old.keys()
        self.young.update((s, self.old[s]) for s in known)
        self._learn(list(missing - known))

    def encode_texts(self, texts: list[str | None]) -> Iterator[tuple[int, str, str]]:
        """For each text the number of tokens, the ids as text and the decoded text."""
        pieces = [(t or "").replace("\n", " ").split(" ") for t in texts]
        self._recall(set().union(*pieces))
        memo = self.young
        for piece in pieces:
            found = [memo[p] for p in piece if p]
            ids = " ".join([f[0] for f in found])
            decoded = " ".join([f[1] for f in found])
            if "  " in ids or ids[:1] == " " or ids[-1:] == " ":  # stretches without tokens
                ids, decoded = " ".join(ids.split()), " ".join([f[1] for f in found if f[0]])
            yield ids.count(" ") + 1 if ids else 0, ids, decoded

    def encode(self, text: str | None) -> list[int]:
        return [int(x) for x in next(self.encode_texts([text]))[1].split()]


@lru_cache(maxsize=2)
def tokenizer_at(path: str, leaf_chars: int = LEAF_CHARS) -> TreeTokenizer:
    """One tokenizer for each Python process."""
    return TreeTokenizer(path, leaf_chars)


def encode_documents(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", leaf_chars: int = LEAF_CHARS) -> DataFrame:
    """``id_col``, n_tokens, ids (blank-separated text) and decoded, one row per input row.

    Null and empty text have no tokens and decode to empty text. Repeated rows give
    repeated rows; an empty table gives an empty one; other columns are not read.
    """
    out = [docs.schema[id_col]]

    def kernel(batches):
        tokenizer = tokenizer_at(tokenizer_path, leaf_chars)
        for part, texts in chunked(batches, "text"):
            n, ids, decoded = zip(*tokenizer.encode_texts(texts), strict=True)
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(n, pa.int64()), pa.array(ids, pa.string()), pa.array(decoded, pa.string())], [id_col, "n_tokens", "ids", "decoded"])
            del n, ids, decoded
        tokenizer.forget()
        release()

    from pyspark.sql import types as T

    schema = T.StructType([*out, T.StructField("n_tokens", T.LongType()), T.StructField("ids", T.StringType()), T.StructField("decoded", T.StringType())])
    return docs.select(F.col(id_col), F.col(text_col).alias("text")).mapInArrow(kernel, schema)


def digests(encoded: DataFrame) -> DataFrame:
    """The encoded documents with hashes in place of ids and decoded text."""
    rest = [c for c in encoded.columns if c not in ("ids", "decoded")]
    return encoded.select(*rest, F.sha2(F.col("ids").cast("binary"), 256).alias("ids_sha256"), F.sha2(F.col("decoded").cast("binary"), 256).alias("decoded_sha256"))
