"""Near-duplicate join by chosen paths on five-word shingle sets.

In each run a set takes up every shingle whose seeded hash is below
1 / (similarity * size): similar sets take up a shared one with a known
probability, so sets that meet in a bucket are candidates. A bucket with too many
sets is split by a second sample, drawn along the path; what is still large is
compared in pairs of blocks. The number of runs follows from the recall asked for, of
sets whose sizes differ as far as the similarity allows and whose every bucket is split.
Buckets with the same members are compared once, however many runs make them.
Buckets compare small min-hash sketches and return a spanning set of links, never
their pairs. Each candidate's shingles then travel once, to the task of
its connected component, where all pairs are decided exactly; there too only
counts and spanning links come out. Texts with the same shingle set are one class from the start.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidemine.llm.common import chunked, discard, free_names, release, stored

WORDS = 5
SIMILARITY = 0.8
RECALL = 0.9999
#: How many times more shingles the second sample, of sets in a large bucket, takes up than the first.
SECOND_RATE = 2.0
#: Sets in a bucket, or a block of one, that are compared with each other at once.
BUCKET_SETS = 400
#: Sets, and shingles, in a block of a component.
BLOCK_SETS = 256
BLOCK_SHINGLES = 2_000_000
BINS = 128
#: Standard deviations by which a sketch may fall short: passed with probability 1.5e-5 at most at similarity 0.8.
SLACK = 5.0

_WORD_MEMO = 250_000


class _WordHashes(dict):
    def __missing__(self, word: str) -> int:
        h = xxhash.xxh3_64_intdigest(word.encode("utf-8", "surrogatepass"))
        h -= (h >> 63) << 64
        if len(self) > _WORD_MEMO:
            self.clear()
        self[word] = h
        return h


_words = _WordHashes()


def _mix(x: np.ndarray, seed: int) -> np.ndarray:
    x = x + np.uint64((0x9E3779B97F4A7C15 * (2 * seed + 1)) & 0xFFFFFFFFFFFFFFFF)
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


def shingles(text: str | None, words: int = WORDS) -> np.ndarray:
    """The sorted hashes of the text's shingles: runs of ``words`` lower-cased words, or all words if there are fewer."""
    own = (text or "").lower().split()
    if not own:
        return np.zeros(0, np.uint64)
    w = np.fromiter(map(_words.__getitem__, own), np.int64, len(own)).view(np.uint64)
    words = min(words, len(own))
    n = len(own) - words + 1
    h = np.zeros(n, np.uint64)
    for k in range(words):
        h = h * np.uint64(0x9FB21C651E98DF25) + w[k : k + n]
    return np.unique(_mix(h, 7))


def runs_for(recall: float, similarity: float, shared: float | None = None, samples: int = 1, rate: float = 1.0) -> int:
    """Runs after which two sets of that similarity have met with probability ``recall``.

    ``shared`` is the part of the larger set that both have: 2s / (1 + s) for equally large sets of s = similarity,
    s at the least, if one set holds the other. It is sampled with 1 / s per set, and in each of ``samples``
    successive samples a path lives on with what is sampled next; those after the first take up ``rate`` times as much.
    """
    mean = (2 * similarity / (1 + similarity) if shared is None else shared) / similarity
    meet = 1.0
    for left in range(samples, 0, -1):
        meet = 1 - math.exp(-mean * meet * (rate if left > 1 else 1.0))
    return max(1, math.ceil(math.log(1 - recall) / math.log(1 - meet)))


def _sets_of(texts: list[str | None], words: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Shingles of all texts, the text of each, and the sets' hashes."""
    sets = [shingles(t, words) for t in texts]
    sizes = np.array([len(s) for s in sets], np.int64)
    node = np.array([xxhash.xxh3_64_intdigest(s.tobytes()) for s in sets], np.uint64).view(np.int64)
    return (np.concatenate(sets) if sets else np.zeros(0, np.uint64)), np.repeat(np.arange(len(sets)), sizes), node


def _signatures(docs: DataFrame, words: int, similarity: float, runs: int) -> DataFrame:
    """(id, text_hash, node, n, sketch, paths): per row its set's hash and size, sketch and the paths of all runs: each first sample once, with what was sampled next."""

    def kernel(batches):
        for part, texts in chunked(batches, "text"):
            tokens, of, node = _sets_of(texts, words)
            n = np.bincount(of, minlength=len(texts))
            spot = of * BINS + (tokens >> np.uint64(57)).astype(np.int64)
            first = np.ones(len(spot), bool)
            first[1:] = spot[1:] != spot[:-1]
            sketch = np.zeros(len(texts) * BINS, np.uint8)
            sketch[spot[first]] = (_mix(tokens[first], 11) % np.uint64(255)).astype(np.uint8) + 1
            below = np.minimum(2.0**63, 2.0**63 / (similarity * np.maximum(n, 1)))
            limit = below.astype(np.uint64)[of]
            wider = np.minimum(2.0**63, below * SECOND_RATE).astype(np.uint64)[of]
            path_of, one, two = [], [], []
            begins = np.concatenate([[0], np.cumsum(n)])
            for run in range(runs):
                at = np.flatnonzero((_mix(tokens, 100 + run) >> np.uint64(1)) <= limit)
                p1 = _mix(tokens[at], 1000 + run)
                # the second sample of a set depends on the path so far
                width = n[of[at]]
                row = np.repeat(np.arange(len(at)), width)
                inner = np.arange(len(row)) - np.repeat(np.cumsum(width) - width, width) + np.repeat(begins[of[at]], width)
                h = _mix(tokens[inner] ^ p1[row], 13)
                deep = np.flatnonzero((h >> np.uint64(1)) <= wider[inner])
                path_of.append(of[at][row[deep]])
                one.append(p1[row[deep]])
                two.append(_mix(h[deep], 17))
                alone = np.setdiff1d(np.arange(len(at)), row[deep])  # sets that sampled nothing further
                path_of.append(of[at][alone])
                one.append(p1[alone])
                two.append(np.zeros(len(alone), np.uint64))
            path_of, one, two = np.concatenate(path_of), np.concatenate(one), np.concatenate(two)
            by = np.lexsort((one, path_of))
            path_of, one, two = path_of[by], one[by], two[by]
            new = np.flatnonzero(np.append(True, (path_of[1:] != path_of[:-1]) | (one[1:] != one[:-1]))) if len(one) else np.zeros(0, np.int64)
            more = two != 0
            inner = np.append(0, np.cumsum(more))[np.append(new, len(one))].astype(np.int32)
            offsets = np.concatenate([[0], np.cumsum(np.bincount(path_of[new], minlength=len(texts)))]).astype(np.int32)
            paths = pa.StructArray.from_arrays([pa.array(one[new].view(np.int64)), pa.ListArray.from_arrays(pa.array(inner), pa.array(two[more].view(np.int64)))], ["p1", "p2"])
            yield pa.RecordBatch.from_arrays(
                [part["id"], part["text_hash"], pa.array(node, pa.int64(), mask=n == 0), pa.array(n, pa.int64()), pa.array([sketch[i * BINS : (i + 1) * BINS].tobytes() for i in range(len(texts))], pa.binary()), pa.ListArray.from_arrays(pa.array(offsets), paths)],
                ["id", "text_hash", "node", "n", "sketch", "paths"],
            )
        _words.clear()  # workers live on after a task
        release()

    return docs.mapInArrow(kernel, "id bigint, text_hash bigint, node bigint, n bigint, sketch binary, paths array<struct<p1: bigint, p2: array<bigint>>>")


def _by_group(batches: Iterator[pa.RecordBatch], keys: list[str], most: int = 20_000) -> Iterator[pd.DataFrame]:
    """Frames of whole groups from batches that are sorted by ``keys``."""
    held, size = [], 0
    for b in batches:
        if not b.num_rows:
            continue
        held.append(b)
        size += b.num_rows
        if size < most:
            continue
        t = pa.Table.from_batches(held)
        last = [t[k][size - 1].as_py() for k in keys]
        ids = np.ones(size, bool)
        for k, v in zip(keys, last, strict=True):
            ids &= t[k].to_numpy() == v
        cut = size - int(ids.sum())
        if cut:
            yield t.slice(0, cut).to_pandas()
            held = t.slice(cut).to_batches()
            size -= cut
        else:
            held = t.to_batches()
    if size:
        yield pa.Table.from_batches(held).to_pandas()


def _starts(frame: pd.DataFrame, keys: list[str]) -> np.ndarray:
    change = np.ones(len(frame), bool)
    for i, k in enumerate(keys):
        v = frame[k].to_numpy()
        same = v[1:] == v[:-1]
        change[1:] = ~same if i == 0 else change[1:] | ~same
    return np.flatnonzero(change)


def _roots(size: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The smallest member of the component of each of ``size`` nodes."""
    root = np.arange(size)
    while True:
        low = np.minimum(root[a], root[b])
        new = root.copy()
        np.minimum.at(new, a, low)
        np.minimum.at(new, b, low)
        np.minimum.at(new, root[a], low)
        np.minimum.at(new, root[b], low)
        new = new[new]
        if (new == root).all():
            return root
        root = new


_GROUP = ["key", "bi", "bj"]


def _block_pairs(df: DataFrame, blocks: str = "nb") -> DataFrame:
    """Each row once for each pair of blocks that its own block, ``blk``, is part of."""
    b, k = F.col("blk"), F.col("_k")
    wide = df.withColumn("_k", F.explode(F.sequence(F.lit(0), F.col(blocks) - 1)))
    return wide.withColumn("bi", F.least(b, k)).withColumn("bj", F.greatest(b, k)).drop("_k")


def _bucket_counts(members: DataFrame) -> DataFrame:
    """(key, m, f1, f2): how many sets a bucket has, and two hashes of which; without buckets of one."""
    own = F.xxhash64("node"), F.xxhash64("node", F.lit(1))
    return members.groupBy("key").agg(F.count("*").alias("m"), *(F.bit_xor(h).alias(f"f{k}") for k, h in enumerate(own, 1))).where("m > 1")


def _one_each(counts: DataFrame) -> DataFrame:
    """(key, m) of one bucket for each set of members."""
    return counts.groupBy("m", "f1", "f2").agg(F.min("key").alias("key")).select("key", "m")


def _candidate_links(sets: DataFrame, similarity: float, bucket_sets: int) -> DataFrame:
    """Spanning links (a, b) of the sets that meet in a bucket and whose sketches allow the similarity."""
    first = sets.select("node", F.explode("paths.p1").alias("key"))
    counts = stored(_bucket_counts(first))
    small = first.join(_one_each(counts.where(F.col("m") <= bucket_sets)).select("key"), "key").select("key", "node", F.lit(1).alias("nb"))
    large = counts.where(F.col("m") > bucket_sets).select(F.col("key").alias("p1"))
    # A set meets a large bucket once, whatever it sampled next; only there do its second samples become rows.
    # They are stored, since the counts and the rows both need them and would each sample anew.
    second = stored(sets.select("node", F.explode("paths").alias("p")).select("node", "p.p1", "p.p2").join(large, "p1").select("node", F.explode("p2").alias("key")).distinct())
    second_counts = _one_each(_bucket_counts(second)).select("key", F.ceil(F.col("m") / bucket_sets).cast("int").alias("nb"))
    # The members of a bucket go to blocks by hash; all rows then take their sketches along.
    rows = small.unionByName(second.join(second_counts, "key").select("key", "node", "nb"))
    rows = rows.withColumn("blk", F.pmod(F.xxhash64("node", "key"), F.col("nb")).cast("int"))
    rows = rows.join(sets.select("node", "n", "sketch"), "node")
    rows = _block_pairs(rows).repartition(*_GROUP).sortWithinPartitions(*_GROUP, "node")

    def kernel(batches):
        for frame in _by_group(batches, _GROUP):
            begin = _starts(frame, _GROUP)
            group = np.repeat(np.arange(len(begin)), np.diff(np.append(begin, len(frame))))
            n, blk = frame["n"].to_numpy(), frame["blk"].to_numpy()
            within = (frame["bi"] == frame["bj"]).to_numpy()
            sk = np.frombuffer(b"".join(frame["sketch"]), np.uint8).reshape(-1, BINS)
            node = frame["node"].to_numpy()
            left, right = [], []
            active = np.arange(len(frame))
            for d in range(1, len(frame)):
                active = active[active + d < len(frame)]
                active = active[group[active] == group[active + d]]
                if not len(active):
                    break
                for piece in range(0, len(active), 40_000):
                    i = active[piece : piece + 40_000]
                    j = i + d
                    fit = (np.minimum(n[i], n[j]) >= similarity * np.maximum(n[i], n[j]) - 1e-9) & (node[i] != node[j])
                    i, j = i[fit], j[fit]
                    if not len(i):
                        continue
                    x, y = sk[i], sk[j]
                    union = ((x | y) > 0).sum(1)
                    same = ((x == y) & (x > 0)).sum(1)
                    fit = same >= union * (similarity - SLACK * np.sqrt(similarity * (1 - similarity) / np.maximum(union, 1)))
                    left.append(i[fit])
                    right.append(j[fit])
            if left:
                left, right = np.concatenate(left), np.concatenate(right)
                # Links within a block are told by the block's own group: a pair of blocks adds what ties their components.
                own = blk[left] == blk[right]
                inner = _roots(len(frame), left[own], right[own])
                at = np.arange(len(frame))
                root = np.where(within, inner, _roots(len(frame), inner[left], inner[right]))
                moved = np.flatnonzero((root != at) & (within | (inner == at)))
                yield pa.RecordBatch.from_arrays([pa.array(node[moved]), pa.array(node[root[moved]])], ["a", "b"])

    links = rows.select(*_GROUP, "blk", "node", "n", "sketch").mapInArrow(kernel, "a bigint, b bigint").where("a <> b")
    # A set has a smaller one in each of its buckets: it keeps the smallest, to which the others are tied.
    tied = links.groupBy("a").agg(F.min("b").alias("low"), F.collect_set("b").alias("others"))
    ties = F.transform("others", lambda o: F.struct(F.when(o == F.col("low"), F.col("a")).otherwise(o).alias("a"), F.col("low").alias("b")))
    out = stored(tied.select(F.explode(ties).alias("l")).select("l.a", "l.b").distinct())
    discard(counts)
    discard(second)
    return out


def components(links: DataFrame) -> DataFrame:
    """(node, comp): the smallest node of each linked node's connected component.

    Labels pass along the links and through the labels themselves until none changes;
    each round is written to the shared folder.
    """
    both = stored(links.select("a", "b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    labels = stored(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("_m")).select("node", F.least("node", "_m").alias("comp")))
    while True:
        seen = both.join(labels.withColumnRenamed("node", "b"), "b").groupBy(F.col("a").alias("node")).agg(F.min("comp").alias("via"))
        near = stored(labels.join(seen, "node").select("node", F.least("comp", "via").alias("comp"), F.col("comp").alias("was")))
        onward = near.select(F.col("node").alias("comp"), F.col("comp").alias("far"))
        new = stored(near.join(onward, "comp").select("node", F.least("comp", "far").alias("comp"), (F.least("comp", "far") != F.col("was")).alias("changed")))
        discard(labels, near)
        labels = new
        if new.where("changed").limit(1).count() == 0:
            discard(both)
            return new.select("node", "comp")


def _pair_counts(sets: list[np.ndarray]) -> np.ndarray:
    """Sizes of all pairwise intersections."""
    m = len(sets)
    of = np.repeat(np.arange(m), [len(s) for s in sets])
    code, _ = pd.factorize(np.concatenate(sets).view(np.int64))
    often = np.bincount(code)
    use = often[code] > 1
    code, of = code[use], of[use]
    code, unique = pd.factorize(code)
    out = np.zeros((m, m), np.float32)
    by = np.argsort(code, kind="stable")
    code, of = code[by], of[by]
    width = max(1000, 8_000_000 // max(m, 1))
    for begin in range(0, len(unique), width):
        lo, hi = np.searchsorted(code, [begin, begin + width])
        x = np.zeros((m, min(width, len(unique) - begin)), np.float32)
        x[of[lo:hi], code[lo:hi] - begin] = 1
        out += x @ x.T
    return np.rint(out).astype(np.int64)


def _verified(members: DataFrame, docs: DataFrame, words: int, similarity: float) -> DataFrame:
    """(node, links, root): for each node and block pair the rows linked to it, and a spanning link."""

    def tokens(batches):
        names = ["key", "blk", "nb", "size", "node"]
        for part, texts in chunked(batches, "text"):
            sets = [shingles(t, words) for t in texts]
            own = np.array([xxhash.xxh3_64_intdigest(s.tobytes()) for s in sets], np.uint64).view(np.int64)
            right = pa.array(own == part["node"].to_numpy())  # a repeated id may belong to another text
            yield pa.RecordBatch.from_arrays([*(part[c].filter(right) for c in names), pa.array([s.tobytes() for s in sets], pa.binary()).filter(right)], [*names, "tokens"])
        _words.clear()
        release()

    # Members grow with the input, so they are never broadcast, however few they are here.
    texts = docs.join(members.hint("merge"), F.col("id").eqNullSafe(F.col("rep"))).select("key", "blk", "nb", "size", "node", "text")
    rows = texts.mapInArrow(tokens, "key bigint, blk int, nb int, size bigint, node bigint, tokens binary")
    rows = _block_pairs(rows).repartition(*_GROUP).sortWithinPartitions(*_GROUP, "node")

    def kernel(batches):
        for frame in _by_group(batches, _GROUP, 300):
            frame = frame.drop_duplicates([*_GROUP, "node"], ignore_index=True)
            begin = _starts(frame, _GROUP)
            nodes, links, roots = [], [], []
            every = [np.frombuffer(x, np.uint64) for x in frame["tokens"]]
            node, size, blk = frame["node"].to_numpy(), frame["size"].to_numpy(), frame["blk"].to_numpy()
            for lo, hi in zip(begin, np.append(begin[1:], len(frame)), strict=True):
                sets, b = every[lo:hi], blk[lo:hi]
                if hi - lo < 2:
                    continue
                n = np.array([len(s) for s in sets])
                if hi - lo == 2:
                    shared = len(np.intersect1d(sets[0], sets[1], assume_unique=True))
                    common = np.array([[n[0], shared], [shared, n[1]]])
                else:
                    common = _pair_counts(sets)
                linked = common >= similarity * (n[:, None] + n[None, :] - common) - 1e-9
                np.fill_diagonal(linked, False)
                if frame["bi"].iat[lo] != frame["bj"].iat[lo]:
                    linked &= b[:, None] != b[None, :]
                own = np.flatnonzero(linked.any(1))
                if len(own):
                    root = _roots(hi - lo, *np.nonzero(linked))
                    nodes.append(node[lo:hi][own])
                    links.append((linked @ size[lo:hi])[own])
                    roots.append(node[lo:hi][root[own]])
            if nodes:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x).astype(np.int64)) for x in (nodes, links, roots)], ["node", "links", "root"])

    return rows.select(*_GROUP, "blk", "size", "node", "tokens").mapInArrow(kernel, "node bigint, links bigint, root bigint")


def _labelled(docs: DataFrame, id_col: str, text_col: str, words: int, similarity: float, recall: float, bucket_sets: int, block_sets: int, on_runs: Callable[[int], None] | None = None) -> DataFrame:
    """(id, text_hash, node, class_key, class_id, size, links) of every row; node is null without a word."""
    runs = runs_for(recall, similarity, shared=similarity, samples=2, rate=SECOND_RATE)
    if on_runs:
        on_runs(runs)
    plain = docs.select(F.col(id_col).cast("bigint").alias("id"), F.xxhash64(F.coalesce(F.col(text_col), F.lit(""))).alias("text_hash"), F.col(text_col).alias("text"))
    signatures = stored(_signatures(plain, words, similarity, runs))
    sets = stored(signatures.where(F.col("node").isNotNull()).dropDuplicates(["node"]).select("node", "n", "sketch", "paths"))
    ids = stored(signatures.select("id", "text_hash", "node", "n"))
    discard(signatures)
    classes = stored(ids.where(F.col("node").isNotNull()).groupBy("node").agg(F.min("id").alias("rep"), F.count("*").alias("size"), F.max("n").alias("n")))
    candidates = _candidate_links(sets, similarity, bucket_sets)
    discard(sets)
    comps = components(candidates)
    held = stored(comps.join(classes, "node").select("node", F.col("comp").alias("key"), "rep", "size", "n"))
    blocks = held.groupBy("key").agg(F.greatest(F.ceil(F.count("*") / block_sets), F.ceil(F.sum("n") / BLOCK_SHINGLES)).cast("int").alias("nb"))
    members = held.join(blocks, "key").withColumn("blk", F.pmod(F.xxhash64("node"), F.col("nb")).cast("int")).drop("n")
    found = stored(_verified(members, plain, words, similarity))
    links = found.groupBy("node").agg(F.sum("links").alias("links"))
    final = components(found.where("node <> root").select(F.col("node").alias("a"), F.col("root").alias("b")))
    own = classes.join(final, "node", "left").join(links, "node", "left").select("node", "rep", "size", F.coalesce("comp", "node").alias("class_key"), F.coalesce("links", F.lit(0)).alias("links"))
    smallest = own.groupBy("class_key").agg(F.min("rep").alias("class_id"))
    own = own.join(smallest, "class_key").select("node", "class_key", "class_id", "size", "links")
    return ids.select("id", "text_hash", "node").join(own, "node", "left")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, similarity: float = SIMILARITY, recall: float = RECALL, bucket_sets: int = BUCKET_SETS, block_sets: int = BLOCK_SETS, on_runs: Callable[[int], None] | None = None) -> DataFrame:
    """One row per input row: ``id_col``, class_id, n_copies, n_links and class_key.

    Two rows are linked if the Jaccard similarity of their shingle sets is at least
    ``similarity``. class_id is the smallest id of a row's connected component of links,
    class_key that component's number; n_copies counts the rows with the same set, n_links
    the other rows that are linked to the row, copies included. Links between sets that meet in
    no run are missed, with probability 1 - ``recall`` at most for a pair of just that similarity on its own,
    however large the buckets of its shingles are and whatever the sets' sizes.
    Rows without a word, or with null text, are linked to nothing: class_id is their own id, class_key null. A null
    id is never the smallest unless a component has no other. Repeated rows are copies of each other. An empty table
    gives an empty one; very long texts are cut nowhere. Columns of the input with the names of results do not matter:
    only ``id_col`` and ``text_col`` are read. Sets are told apart by 64-bit hashes.
    """
    out = _labelled(docs, id_col, text_col, words, similarity, recall, bucket_sets, block_sets, on_runs)
    return out.select(
        F.col("id").alias(id_col), F.when(F.col("node").isNull(), F.col("id")).otherwise(F.col("class_id")).alias("class_id"),
        F.coalesce("size", F.lit(1)).alias("n_copies"), F.coalesce(F.col("size") - 1 + F.col("links"), F.lit(0)).alias("n_links"), "class_key",
    )


def one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs``, all columns, without near duplicates: of each class one row stays.

    It is that with the smallest id, a null id coming last; of equal ids, that whose text has the smallest hash; of rows
    with the same id and text any one. Rows are told apart by id and text, so a row that shares its id with a
    near duplicate stays if it is none itself. Rows without a word, or with null text, all stay, repeated ones too. An empty table gives an empty one;
    columns may have any names.
    """
    rows = _labelled(docs, id_col, text_col, WORDS, SIMILARITY, RECALL, BUCKET_SETS, BLOCK_SETS).where("size > 1 or links > 0").select("id", "text_hash", "class_key")
    rows = stored(rows.groupBy("class_key", "id", "text_hash").agg(F.count("*").alias("n")))
    place = F.struct(F.col("id").isNull().alias("no_id"), "id", "text_hash")
    first = rows.groupBy("class_key").agg(F.min(place).alias("first")).select("class_key", F.col("first.id").alias("first_id"), F.col("first.text_hash").alias("first_hash"))
    judged = stored(rows.join(first, "class_key").select("id", "text_hash", "n", (F.col("id").eqNullSafe(F.col("first_id")) & (F.col("text_hash") == F.col("first_hash"))).alias("stays")))
    i, h = free_names(docs, "_gone_id", "_gone_hash")
    names = F.col("id").alias(i), F.col("text_hash").alias(h)
    here = F.col(id_col).cast("bigint").eqNullSafe(F.col(i)) & (F.xxhash64(F.coalesce(F.col(text_col), F.lit(""))) == F.col(h))
    # What goes grows with the input, so it is never broadcast, however little it is here.
    kept = docs.join(judged.where("not stays or n > 1").select(*names).hint("merge"), here, "left_anti")
    repeated = judged.where("stays and n > 1").select(*names)
    return kept.unionByName(docs.join(repeated, here, "left_semi").dropDuplicates([id_col, text_col])) if repeated.limit(1).count() else kept
