"""The lattice while it is being built: one transaction at a time, or a block at a time.

Itemsets are sorted tuples. Each has three numbers: how often it was seen since it
entered, the transaction at which it entered, and a bound on what was missed before.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable, Iterable, Mapping, Sequence
from itertools import combinations

from tidemine.functions.schedule import PPB, CeilingSum, Schedule, prune_period

Itemset = tuple[str, ...]


def maximal_subsets(v: Itemset) -> Iterable[Itemset]:
    return (v[:k] + v[k + 1 :] for k in range(len(v)))


def joined(sets: Iterable[Itemset]) -> Iterable[tuple[Itemset, Itemset, Itemset]]:
    """For all pairs of sets that differ in the last item only: the union and the pair."""
    by: dict[Itemset, list[str]] = {}
    for v in sets:
        by.setdefault(v[:-1], []).append(v[-1])
    for prefix, last in by.items():
        last.sort()
        for i, a in enumerate(last):
            for b in last[i + 1 :]:
                yield (*prefix, a, b), (*prefix, a), (*prefix, b)


class LatticeState:
    """The first pass over single transactions.

    ``cascade`` lets a set that enters justify a larger one at the same transaction; with it,
    the bound on what was missed has no term for the size. ``prune`` is "period", "never" or a function that,
    given the state, returns small sets to drop, which then go with their supersets.
    """

    def __init__(self, schedule: Schedule, cascade: bool = False, prune="period", prune_every: int | None = None, max_size: int | None = None):
        self.schedule, self.cascade, self.prune, self.prune_every, self.max_size = schedule, cascade, prune, prune_every, max_size
        self.sets: dict[Itemset, list[int]] = {}
        self.extensions: dict[Itemset, set[str]] = {}
        self.past = CeilingSum()
        self.i = 0
        self.peak = 0
        self.allocated = 0

    def contained(self, items: Sequence[str]) -> list[Itemset]:
        """The lattice sets within a transaction, smaller ones first, walked through the items that extend each."""
        own = set(items)
        level: list[Itemset] = [(x,) for x in items if (x,) in self.sets]
        out = list(level)
        while level:
            level = [(*v, x) for v in level if (e := self.extensions.get(v)) for x in sorted(e & own)]
            out += level
        return out

    def _enter(self, v: Itemset, missed: int) -> None:
        self.sets[v] = [1, self.i, missed]
        self.allocated += 1
        if len(v) > 1:
            self.extensions.setdefault(v[:-1], set()).add(v[-1])

    def _bound(self, v: Itemset) -> int:
        """The most that v can have occurred before this transaction."""
        if len(v) == 1:
            return 0
        least = self.past.floor() + (0 if self.cascade else len(v) - 1)
        for w in maximal_subsets(v):
            seen, _, missed = self.sets[w]
            least = min(least, missed + seen - 1)
        return least

    def step(self, items: Sequence[str]) -> None:
        self.i += 1
        i, ppb = self.i, self.schedule.at(self.i)
        here = self.contained(items)
        for v in here:
            self.sets[v][0] += 1
        enough = ppb * i
        large = [v for v in here if (self.sets[v][0] + self.sets[v][2]) * PPB >= enough]
        for x in items:
            if (x,) not in self.sets:
                self._enter((x,), 0)
                if self.cascade and PPB >= enough:
                    large.append((x,))
        level: dict[int, list[Itemset]] = {}
        for v in large:
            level.setdefault(len(v), []).append(v)
        size = 1
        while level.get(size) and (self.max_size is None or size < self.max_size):
            fit = set(level[size])
            for v, _, _ in list(joined(fit)):
                if v in self.sets or not all(w in fit for w in maximal_subsets(v)):
                    continue
                missed = self._bound(v)
                self._enter(v, missed)
                if self.cascade and (missed + 1) * PPB >= enough:
                    level.setdefault(size + 1, []).append(v)
            size += 1
        self.peak = max(self.peak, len(self.sets))
        self.past.push(ppb)
        self._prune(ppb)

    def _prune(self, ppb: int) -> None:
        if self.prune == "never":
            return
        if callable(self.prune):
            self.drop(self.prune(self))
        elif self.i % (self.prune_every or prune_period(ppb)) == 0:
            self.drop(v for v, (seen, _, missed) in self.sets.items() if len(v) > 1 and (seen + missed) * PPB < ppb * self.i)

    def drop(self, small: Iterable[Itemset]) -> None:
        """Takes out these sets and all their supersets; single items stay."""
        gone = {v for v in small if len(v) > 1}
        if not gone:
            return
        for v in sorted(self.sets, key=len):  # a superset has a maximal subset that goes
            if len(v) > 2 and any(w in gone for w in maximal_subsets(v)):
                gone.add(v)
        for v in gone:
            self.sets.pop(v, None)
            if rest := self.extensions.get(v[:-1]):
                rest.discard(v[-1])

    def rows(self) -> Iterable[tuple[Itemset, int, int, int]]:
        return ((v, *numbers) for v, numbers in self.sets.items())


def postings(transactions: Sequence[Sequence[str]]) -> dict[str, list[int]]:
    """For each item the places of the transactions that have it."""
    out: dict[str, list[int]] = {}
    for k, items in enumerate(transactions):
        for x in items:
            if (own := out.get(x)) is None:
                out[x] = [k]
            elif own[-1] != k:
                own.append(k)
    return out


class MaskWalk:
    """Occurrences of itemsets within a block, with the masks of their beginnings kept; an item has a mask, one bit for each transaction, once it is asked for."""

    def __init__(self, transactions: Sequence[Sequence[str]]):
        self.places = postings(transactions)
        self.width = len(transactions) // 8 + 1
        self.items: dict[str, int] = {}
        self.stack: list[tuple[str, int]] = []

    def item(self, x: str) -> int:
        if (m := self.items.get(x)) is None:
            bits = bytearray(self.width)
            for k in self.places.get(x, ()):
                bits[k >> 3] |= 1 << (k & 7)
            m = self.items[x] = int.from_bytes(bits, "little")
        return m

    def mask(self, v: Itemset) -> int:
        """Sets asked for in sorted order share the work on their beginnings."""
        stack = self.stack
        depth = 0
        while depth < len(stack) and depth < len(v) - 1 and stack[depth][0] == v[depth]:
            depth += 1
        del stack[depth:]
        m = stack[-1][1] if stack else -1
        for x in v[depth:]:
            m = m & self.item(x)
            stack.append((x, m))
            if not m:
                return 0
        return m


def pairs_within(transactions: Iterable[Sequence[str]], fit: set[str] | frozenset[str]) -> Counter:
    """How often each two of the ``fit`` items stand together."""
    out: Counter = Counter()
    for items in transactions:
        out.update(combinations([x for x in items if x in fit], 2))
    return out


#: Counts of the pairs of some items that occur together at least so often, and how many pairs were counted for it.
Pairs = Callable[[list[str], int], tuple[dict[Itemset, int], int]]


class BlockState:
    """The first pass over blocks: all of a block's transactions count at once, under one threshold.

    With a block of one transaction and no cascade it is the same as LatticeState with a prune at every block. Pairs come from
    the transactions, so only those that occur are counted; larger candidates from the sets that fit. ``peak`` is the most itemsets
    held at once, candidates while they are counted included, and ``allocated`` all that were ever held.
    """

    def __init__(self, schedule: Schedule, cascade: bool = True, max_size: int | None = None, offset: int = 0, prune: bool = True, past: CeilingSum | None = None):
        self.schedule, self.cascade, self.max_size, self.offset, self.prune = schedule, cascade, max_size, offset, prune
        self.sets: dict[Itemset, list[int]] = {}
        self.past = past or CeilingSum()
        self.i = 0
        self.longest = 0  # block so far
        self.peak = self.allocated = 0
        self.elsewhere = 0  # single items, too rare to fit in any block, that are counted but not in ``sets``

    def step(self, transactions: Sequence[Sequence[str]]) -> None:
        n = len(transactions)
        if not n:
            return
        walk = MaskWalk(transactions)

        def count(wanted: Iterable[Itemset]) -> dict[Itemset, int]:
            return {v: walk.mask(v).bit_count() for v in sorted(wanted)}

        def pairs(fit: list[str], least: int) -> tuple[dict[Itemset, int], int]:
            own = frozenset(fit)
            every = sum(m * (m - 1) // 2 for m in (sum(x in own for x in t) for t in transactions))
            if every > len(fit) * (len(fit) - 1) // 2 * max(1, n >> 9):  # fewer steps by way of the masks
                counts = count(combinations(sorted(fit), 2))
            else:
                counts = pairs_within(transactions, own)
            return {v: c for v, c in counts.items() if c >= least}, len(counts)

        self.advance(n, {x: len(own) for x, own in walk.places.items()}, count, pairs)

    def advance(self, n: int, items: Mapping[str, int], count: Callable[[list[Itemset]], dict[Itemset, int]], pairs: Pairs) -> None:
        """One block of n transactions: ``items`` are those that occur in it and how often, ``count`` gives the occurrences of the sets asked for."""
        first = self.i + 1
        self.i += n
        self.longest = max(self.longest, n)
        ppb = self.schedule.at(self.offset + self.i)
        enough = ppb * self.i
        before = {v: s[0] for v, s in self.sets.items()}
        if larger := [v for v in self.sets if len(v) > 1]:
            for v, c in count(larger).items():
                self.sets[v][0] += c
        for x, c in items.items():
            if (x,) in self.sets:
                self.sets[(x,)][0] += c
            else:
                self._enter((x,), c, first, 0)
        old = set(before)
        self.peak = max(self.peak, len(self.sets) + self.elsewhere)
        level = [v for v, s in self.sets.items() if len(v) == 1 and (s[0] + s[2]) * PPB >= enough and (self.cascade or v in old)]
        size, floor = 1, self.past.floor()
        while level and (self.max_size is None or size < self.max_size):
            bound = floor + (0 if self.cascade else size * self.longest)
            if size == 1:
                found, counted = pairs([v[0] for v in level], max(1, -(-enough // PPB) - bound) if self.prune else 1)
                found = {v: c for v, c in found.items() if v not in self.sets}
            else:
                fit = set(level)
                wanted = [v for v, _, _ in joined(fit) if v not in self.sets and all(w in fit for w in maximal_subsets(v))]
                found, counted = count(wanted) if wanted else {}, len(wanted)
            self.peak = max(self.peak, len(self.sets) + self.elsewhere + counted)
            self.allocated += counted
            for v, c in found.items():
                if c:
                    missed = min([bound, *(self.sets[w][2] + before.get(w, 0) for w in maximal_subsets(v))])
                    if self.prune and (missed + c) * PPB < enough:
                        continue
                    self.sets[v] = [c, first, missed]
            size += 1
            level = [v for v, s in self.sets.items() if len(v) == size and (s[0] + s[2]) * PPB >= enough and (self.cascade or v in old)]
        self.peak = max(self.peak, len(self.sets) + self.elsewhere)
        self.past.push(ppb, n)
        if self.prune:
            self._drop(enough)

    def _enter(self, v: Itemset, seen: int, first: int, missed: int) -> None:
        self.sets[v] = [seen, first, missed]
        self.allocated += 1

    def _drop(self, enough: int) -> None:
        gone = {v for v, (seen, _, missed) in self.sets.items() if len(v) > 1 and (seen + missed) * PPB < enough}
        for v in sorted(self.sets, key=len):
            if len(v) > 2 and any(w in gone for w in maximal_subsets(v)):
                gone.add(v)
        for v in gone:
            del self.sets[v]

    def rows(self) -> Iterable[tuple[Itemset, int, int, int]]:
        return ((v, *numbers) for v, numbers in self.sets.items())


class ReplayState:
    """The second pass over single transactions: what was possibly missed before a set entered is counted."""

    def __init__(self, sets: dict[Itemset, list[int]], n: int, ppb: int, early_exact: bool = True, forward_prune: bool = False, schedule: Schedule | None = None):
        self.sets, self.n, self.ppb, self.forward_prune = dict(sets), n, ppb, forward_prune
        if forward_prune and schedule:  # before it entered a set was not in the lattice, so it was not large there
            for v, s in self.sets.items():
                if len(v) > 1 and s[2]:
                    s[2] = min(s[2], schedule.ceiling_sum(s[1] - 1) // PPB + len(v) - 1)
        self.early_exact = early_exact
        self.i = 0
        for v in [v for v, s in self.sets.items() if (s[0] + s[2]) * PPB < ppb * n]:
            self.sets.pop(v)
        self.due: dict[int, list[Itemset]] = {}
        for v, (_, entered, missed) in self.sets.items():
            if missed or not early_exact:
                self.due.setdefault(entered, []).append(v)
        self.pending = {v for own in self.due.values() for v in own}
        self.stop = max(self.due, default=0)

    def step(self, items: Sequence[str]) -> None:
        self.i += 1
        own = set(items)
        for v in [v for v in self.pending if own.issuperset(v)]:
            s = self.sets[v]
            if self.i < s[1] and s[2] > 0:
                s[0] += 1
                s[2] -= 1
        for v in self.due.get(self.i, ()):
            if v in self.sets:
                self.sets[v][2] = 0
                self.pending.discard(v)
                self._cap(v)
        if self.forward_prune:
            for v in list(self.pending):  # no more can follow than transactions before the entry
                s = self.sets[v]
                s[2] = min(s[2], max(0, s[1] - 1 - self.i))
        self._drop_small(self.due.get(self.i, ()))

    def steps(self, transactions: Sequence[Sequence[str]]) -> None:
        """Many transactions at once; sets are settled and dropped at their end."""
        first = self.i + 1
        self.i += len(transactions)
        walk = MaskWalk(transactions)
        for v in sorted(self.pending):
            s = self.sets[v]
            mask = walk.mask(v)
            if s[1] <= self.i:
                mask &= (1 << (s[1] - first)) - 1
            met = min(mask.bit_count(), s[2])
            s[0], s[2] = s[0] + met, s[2] - met
        settled = [v for v in self.pending if self.sets[v][1] <= self.i]
        self.pending.difference_update(settled)
        for v in settled:
            self.sets[v][2] = 0
        for v in settled:
            self._cap(v)
        if self.forward_prune:
            for v in self.pending:
                s = self.sets[v]
                s[2] = min(s[2], max(0, s[1] - 1 - self.i))
        self._drop_small(settled)

    def _cap(self, v: Itemset) -> None:
        own, total = set(v), self.sets[v][0]
        for w in list(self.pending):
            s = self.sets[w]
            if len(w) > len(v) and own.issubset(w) and s[0] + s[2] > total:
                s[2] = total - s[0]

    def _drop_small(self, settled: Iterable[Itemset]) -> None:
        gone = {v for v in [*self.pending, *settled] if v in self.sets and (self.sets[v][0] + self.sets[v][2]) * PPB < self.ppb * self.n}
        for g in gone:
            own = set(g)
            for w in [w for w in self.sets if own.issubset(w)]:
                self.sets.pop(w)
                self.pending.discard(w)

    @property
    def finished(self) -> bool:
        return not self.pending or self.i >= self.stop
