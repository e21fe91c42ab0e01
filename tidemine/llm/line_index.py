"""Line dedup with a sharded minimal perfect hash.

A line's key is the line without ASCII white space at its ends and with A-Z
in lower case. One pass counts, for each 128-bit key hash, the documents that
hold it and the largest of their ids, combined before the shuffle. The hashes
found in enough documents are dealt to shards; each shard gets a minimal
perfect hash that places a key in compact arrays of fingerprints, counts and
kept ids. Documents then probe these arrays: as many shards as fit a bound are broadcast for a
pass over the documents, and a larger index takes more passes. Lines are never joined or shuffled back.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tidemine.llm.common import chunked, discard, stored

MIN_CHARS = 20
MIN_DOCS = 3
SHARD_KEYS = 50_000
#: Bytes of the index that are broadcast for one pass over the documents.
BROADCAST_BYTES = 32 << 20

_NO_ID = np.iinfo(np.int64).min
_ROOM = 2.0
_LEVELS = 40
_ONES = np.array([bin(i).count("1") for i in range(256)], np.uint32)


def _mixed(keys: np.ndarray, level: int) -> np.ndarray:
    x = keys + np.uint64((0x9E3779B97F4A7C15 * (level + 1)) & 0xFFFFFFFFFFFFFFFF)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class PerfectHash:
    """Places each of n distinct 64-bit keys in its own slot of 0 to n - 1.

    Level by level the keys left over are thrown into a bit array; those alone in their
    place stay there, and a key's slot is the number of bits set before its own.
    """

    def __init__(self, sizes: np.ndarray, packed: np.ndarray):
        self.sizes, self.packed = sizes, packed
        self.begins = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64)
        self.ranks = np.concatenate([[0], np.cumsum(_ONES[packed])]).astype(np.int64)

    @classmethod
    def build(cls, keys: np.ndarray) -> PerfectHash:
        left, parts, sizes = np.unique(keys), [], []
        for level in range(_LEVELS):
            if not len(left):
                break
            size = int(len(left) * _ROOM) // 8 * 8 + 8
            place = (_mixed(left, level) % np.uint64(size)).astype(np.int64)
            alone = np.bincount(place, minlength=size) == 1
            parts.append(np.packbits(alone, bitorder="little"))
            sizes.append(size)
            left = left[~alone[place]]
        if len(left):
            raise ValueError("keys could not be placed")
        return cls(np.array(sizes, np.int64), np.concatenate(parts) if parts else np.zeros(0, np.uint8))

    def slots(self, keys: np.ndarray) -> np.ndarray:
        """The slot of each key, -1 for some keys that are not there; others that are not there get any slot."""
        out = np.full(len(keys), -1, np.int64)
        open_ = np.arange(len(keys))
        for level, size in enumerate(self.sizes.tolist()):
            if not len(open_):
                break
            bit = (_mixed(keys[open_], level) % np.uint64(size)).astype(np.int64) + self.begins[level]
            byte, at = self.packed[bit >> 3], (bit & 7).astype(np.uint8)
            hit = (byte >> at) & 1 == 1
            below = _ONES[byte & ((np.uint8(1) << at) - np.uint8(1)).astype(np.uint8)]
            out[open_[hit]] = self.ranks[bit[hit] >> 3] + below[hit]
            open_ = open_[~hit]
        return out


_ARRAYS = ("sizes", "packed", "prints", "counts", "kept", "twins")


class Shard:
    """Fingerprints, document counts and kept ids of a shard's keys, in the order of their slots.

    ``twins`` are the rows (first half, second half, kept id) of keys that share their first half with another one:
    one perfect hash can't part these, so they are looked up by both halves.
    """

    def __init__(self, sizes: bytes, packed: bytes, prints: bytes, counts: bytes, kept: bytes, twins: bytes):
        self.hash = PerfectHash(np.frombuffer(sizes, np.int64), np.frombuffer(packed, np.uint8))
        self.prints, self.counts, self.kept = np.frombuffer(prints, np.uint64), np.frombuffer(counts, np.int64), np.frombuffer(kept, np.int64)
        self.twins = np.frombuffer(twins, np.int64).reshape(-1, 3)

    def probe(self, h1: np.ndarray, h2: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Whether each line is in the shard, and the id that keeps it."""
        slot = self.hash.slots(h1)
        found = slot >= 0
        slot = np.where(found, slot, 0)
        found &= self.prints[slot] == h2
        kept = self.kept[slot]
        for a, b, i in self.twins.tolist():
            own = (h1.view(np.int64) == a) & (h2.view(np.int64) == b)
            found, kept = found | own, np.where(own, i, kept)
        return found, kept


def line_hashes(text: str | None, min_chars: int) -> tuple[list[str], list[int], list[tuple[int, int]]]:
    """The lines, the places of those long enough, and the two hash halves of their keys."""
    lines = (text or "").split("\n")
    places, hashes = [], []
    for i, line in enumerate(lines):
        if len(line) >= min_chars:
            key = line.encode("utf-8", "surrogatepass").strip(b" \t\n\x0b\x0c\r").lower()
            if len(key) >= min_chars and (key.isascii() or len(key.decode("utf-8", "surrogatepass")) >= min_chars):
                h = xxhash.xxh3_128_intdigest(key)
                places.append(i)
                hashes.append((h >> 64, h & 0xFFFFFFFFFFFFFFFF))
    return lines, places, hashes


def _halves(hashes: list[tuple[int, int]]) -> tuple[np.ndarray, np.ndarray]:
    both = np.array(hashes, np.uint64).reshape(-1, 2)
    return both[:, 0], both[:, 1]


def repeated_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS) -> DataFrame:
    """(h1, h2, n, kept) of the keys found in at least ``min_docs`` rows."""

    def kernel(batches):
        for part, texts in chunked(batches, "text"):
            ids, own = [], []
            for i, t in zip(part.column(0).to_pylist(), texts, strict=True):
                found = set(line_hashes(t, min_chars)[2])
                own += found
                ids += [_NO_ID if i is None else i] * len(found)
            h1, h2 = _halves(own)
            yield pa.RecordBatch.from_arrays([pa.array(h1.view(np.int64)), pa.array(h2.view(np.int64)), pa.array(ids, pa.int64())], ["h1", "h2", "id"])

    lines = docs.select(F.col(id_col).cast("bigint").alias("id"), F.col(text_col).alias("text")).mapInArrow(kernel, "h1 bigint, h2 bigint, id bigint")
    return lines.groupBy("h1", "h2").agg(F.count("*").alias("n"), F.max("id").alias("kept")).where(F.col("n") >= min_docs)


def build_index(repeated: DataFrame, shards: int) -> DataFrame:
    """One row per shard: (shard, sizes, packed, prints, counts, kept, twins)."""

    def build(key, t):
        t = t.sort_by([("h1", "ascending"), ("h2", "ascending")])
        h1, h2, kept = (t[c].to_numpy() for c in ("h1", "h2", "kept"))
        first = np.append(True, h1[1:] != h1[:-1])
        twins = np.stack([h1[~first], h2[~first], kept[~first]], 1)
        keys = h1[first].view(np.uint64)
        h = PerfectHash.build(keys)
        order = np.argsort(h.slots(keys))
        arrays = (h.sizes, h.packed, h2[first][order], t["n"].to_numpy()[first][order], kept[first][order], twins)
        return pa.table({"shard": pa.array([key[0].as_py()], pa.int64()), **{name: pa.array([np.ascontiguousarray(a).tobytes()], pa.binary()) for name, a in zip(_ARRAYS, arrays, strict=True)}})

    return repeated.withColumn("shard", F.pmod("h1", F.lit(shards))).groupBy("shard").applyInArrow(build, "shard bigint, " + ", ".join(f"{a} binary" for a in _ARRAYS))


def _kept_text(lines: list[str], dropped: set[int]) -> str:
    return "\n".join([x for i, x in enumerate(lines) if i not in dropped]) if dropped else "\n".join(lines)


def _passes(sizes: list[tuple[int, int]], most: int) -> list[list[int]]:
    """The shards of each pass: as many as stay within ``most`` bytes, one at least."""
    out, room = [], 0
    for shard, size in sizes:
        if not out or size > room:
            out.append([])
            room = most
        out[-1].append(shard)
        room -= size
    return out or [[]]


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS, broadcast_bytes: int = BROADCAST_BYTES, shard_keys: int = SHARD_KEYS) -> DataFrame:
    """``docs`` with repeated lines taken out of its text, and n_lines (before) and n_dropped.

    A key of at least ``min_chars`` code points found in ``min_docs`` rows or more stays only
    in the rows with the largest id that holds it, with all its lines there. Null and empty
    text are one empty line; very long texts are read whole. A null id is lower than all others; a line found only under null
    ids stays in all of them. Rows that repeat an id count as rows of their own, and those with the largest id all keep the line. An
    empty table gives an empty one. Input columns named n_lines or n_dropped are replaced, others may have any names.
    """
    spark = docs.sparkSession
    docs = docs.drop("n_lines", "n_dropped")
    repeated = stored(repeated_lines(docs, id_col, text_col, min_chars, min_docs))
    shards = max(1, -(-repeated.count() // shard_keys))
    index = stored(build_index(repeated, shards))
    discard(repeated)
    sizes = [(r[0], r[1]) for r in index.select("shard", sum((F.octet_length(c) for c in _ARRAYS), F.lit(0)).alias("size")).orderBy("shard").collect()]  # two numbers for each shard
    schema = T.StructType([*docs.schema.fields, T.StructField("n_lines", T.LongType()), T.StructField("n_dropped", T.LongType())])
    names = [f.name for f in schema]

    def one_pass(rows: DataFrame, own: list[int], first: bool) -> DataFrame:
        shared = spark.sparkContext.broadcast({r["shard"]: tuple(bytes(r[c]) for c in _ARRAYS) for r in index.where(F.col("shard").isin(own)).toLocalIterator()})

        def kernel(batches):
            held = {k: Shard(*v) for k, v in shared.value.items()}
            for part, texts in chunked(batches, text_col):
                ids = part.column(part.schema.get_field_index(id_col)).to_pylist()
                split = [line_hashes(t, min_chars) for t in texts]
                h1, h2 = _halves([h for s in split for h in s[2]])
                of = np.repeat(np.arange(len(split)), [len(s[1]) for s in split])
                place = np.array([p for s in split for p in s[1]], np.int64)
                mine = np.array([_NO_ID if i is None else i for i in ids], np.int64)[of]
                gone = np.zeros(len(h1), bool)
                shard = h1.view(np.int64) % shards
                for k in np.unique(shard).tolist():
                    if k in held:
                        at = np.flatnonzero(shard == k)
                        found, kept = held[k].probe(h1[at], h2[at])
                        gone[at] = found & (kept != mine[at])
                dropped: dict[int, set[int]] = {}
                for d, p in zip(of[gone].tolist(), place[gone].tolist(), strict=True):
                    dropped.setdefault(d, set()).add(p)
                n_dropped = [len(dropped.get(i, ())) for i in range(len(split))]
                n_lines = [len(s[0]) for s in split]
                if not first:
                    n_lines = part.column(part.num_columns - 2).to_pylist()
                    n_dropped = [a + b for a, b in zip(n_dropped, part.column(part.num_columns - 1).to_pylist(), strict=True)]
                columns = [pa.array([_kept_text(s[0], dropped.get(i, set())) for i, s in enumerate(split)], pa.string()) if c == text_col else part.column(k) for k, c in enumerate(names[:-2])]
                yield pa.RecordBatch.from_arrays([*columns, pa.array(n_lines, pa.int64()), pa.array(n_dropped, pa.int64())], names)

        return rows.mapInArrow(kernel, schema)

    passes = _passes(sizes, broadcast_bytes)
    rows = docs
    for k, own in enumerate(passes):
        out = one_pass(rows, own, k == 0)
        if k < len(passes) - 1:  # a line's fate hangs on its key alone, so the passes may come one after the other
            out = stored(out)
        if 0 < k < len(passes) - 1:
            discard(rows)
        rows = out
    return rows
