"""The first pass over single transactions, in arrays: the lattice of LatticeState without its steps.

Between two prunes sets only enter. So the occurrences of all sets in a stretch of transactions can be listed
level by level, and for each the transaction found at which LatticeState would let it enter.
"""

from __future__ import annotations

from collections.abc import Iterable, Mapping

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from tidemine.functions.kernel import Itemset
from tidemine.functions.schedule import PPB, CeilingSum, Schedule, prune_period

#: Occurrences that one level of a stretch may have; a stretch with more is halved.
MOST_ROWS = 4_000_000
#: Transactions of a stretch where nothing else ends it.
STRETCH = 4_000
#: More than any set can be too large by.
UNTOLD = (1 << 63) - 1
_SHIFT = 32


class _TooMany(Exception):
    pass


def _int(values: Iterable[int] = ()) -> np.ndarray:
    return np.array(values, np.int64)


class _Level:
    """The sets of one size, sorted by key: the number of the set without its last item, then that item.

    ``parts[:, d]`` are the numbers of its subsets without item d. Items alone have no key, and are numbered as they came.
    """

    __slots__ = ("entered", "key", "low", "missed", "parts", "seen")

    def __init__(self, key: np.ndarray, seen: np.ndarray, entered: np.ndarray, missed: np.ndarray, parts: np.ndarray, low: np.ndarray | None = None):
        self.key, self.seen, self.entered, self.missed, self.parts = key, seen, entered, missed, parts
        self.low = np.full(len(seen), UNTOLD) if low is None else low  # kept if the state's ``tops`` are: the least by which a set was large enough

    def __len__(self) -> int:
        return len(self.seen)

    def only(self, keep: np.ndarray) -> _Level:
        return _Level(self.key[keep], self.seen[keep], self.entered[keep], self.missed[keep], self.parts[keep], self.low[keep])

    def moved(self, to: np.ndarray) -> _Level:
        """The same sets after those of the size below were renumbered in the same order."""
        item = self.key & ((1 << _SHIFT) - 1)
        return _Level(to[self.parts[:, -1]] << _SHIFT | item, self.seen, self.entered, self.missed, to[self.parts], self.low)


def _find(table: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """The place of each in a sorted table, or -1."""
    if not len(table):
        return np.full(len(wanted), -1, np.int64)
    at = np.minimum(np.searchsorted(table, wanted), len(table) - 1)
    return np.where(table[at] == wanted, at, -1)


def _order(numbers: np.ndarray) -> np.ndarray:
    """The stable order of numbers from 0 on; small ones are sorted by their digits."""
    return np.argsort(numbers.astype(np.uint16) if len(numbers) and numbers.max() < 1 << 16 else numbers, kind="stable")


def _rank(group: np.ndarray) -> np.ndarray:
    """1, 2, ... within each run of equal numbers."""
    if not len(group):
        return _int()
    first = np.flatnonzero(np.append(True, group[1:] != group[:-1]))
    return np.arange(1, len(group) + 1) - np.repeat(first, np.diff(np.append(first, len(group))))


def _later(group: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All pairs of places within runs of equal numbers, the earlier place first."""
    at = np.arange(len(group))
    last = np.flatnonzero(np.append(group[1:] != group[:-1], True)) if len(group) else _int()
    end = np.repeat(last, np.diff(np.append(-1, last)))
    many = end - at
    total = int(many.sum())
    if total > MOST_ROWS:
        raise _TooMany
    left = np.repeat(at, many)
    return left, left + 1 + np.arange(total) - np.repeat(np.cumsum(many) - many, many)


class ColumnState:
    """As LatticeState without cascade, with prunes by period or never; fed many transactions at a time."""

    def __init__(self, schedule: Schedule, prune: str = "period", prune_every: int | None = None, max_size: int | None = None):
        self.schedule, self.prune, self.prune_every, self.max_size = schedule, prune, prune_every, max_size
        self.names: list[str] = []
        self.codes: dict[str, int] = {}
        self.levels = [_Level(_int(), _int(), _int(), _int(), np.zeros((0, 1), np.int64))]
        self.past = CeilingSum()
        self.i = self.peak = self.allocated = 0
        self.only: pa.Array | None = None  # the items that count; all if unset
        self.deepest = 1
        self.tops: list[tuple[int, int]] | None = None  # if set: after each stretch its end, and the larger sets held there before a prune

    def resume(self, i: int, singles: Mapping[str, int], sets: Mapping[Itemset, tuple[int, int, int]]) -> None:
        """Goes on after i transactions with these items, no others, and how often each was seen, and these larger sets with their numbers; all subsets of a set must be there."""
        self.i = i
        for ppb, count in self.schedule.upto(i):
            self.past.push(ppb, count)
        self.names = sorted(singles)
        self.codes = {x: c for c, x in enumerate(self.names)}
        self.only = pa.array(self.names, pa.string())
        size = len(self.names)
        self.levels = [_Level(_int(), _int([singles[x] for x in self.names]), np.zeros(size, np.int64), np.zeros(size, np.int64), np.zeros((size, 1), np.int64))]
        number = {(c,): c for c in range(size)}
        by_size: dict[int, list[tuple[tuple[int, ...], Itemset]]] = {}
        for v in sets:
            by_size.setdefault(len(v), []).append((tuple(self.codes[x] for x in v), v))
        for k in sorted(by_size):
            own = sorted((number[c[:-1]] << _SHIFT | c[-1], c, v) for c, v in by_size[k])
            seen, entered, missed = (_int([sets[v][j] for _, _, v in own]) for j in range(3))
            parts = np.array([[number[c[:d] + c[d + 1 :]] for d in range(k)] for _, c, _ in own], np.int64)
            self.levels.append(_Level(_int([key for key, _, _ in own]), seen, entered, missed, parts))
            number = {c: j for j, (_, c, _) in enumerate(own)}

    def coded(self, lists: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Where each transaction of an Arrow list array ends, and the items' numbers."""
        words = lists.flatten().dictionary_encode()
        ends = np.cumsum(pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False).astype(np.int64))
        if self.only is not None:
            if not len(words):
                return ends, _int()
            known = pc.fill_null(pc.index_in(words.dictionary.cast(pa.string()), self.only), -1).to_numpy(zero_copy_only=False).astype(np.int64)
            codes = known[words.indices.to_numpy(zero_copy_only=False)]
            return np.append(0, np.cumsum(codes >= 0))[ends], codes[codes >= 0]
        own = []
        for x in words.dictionary.to_pylist():
            if (c := self.codes.get(x)) is None:
                c = self.codes[x] = len(self.names)
                self.names.append(x)
            own.append(c)
        return ends, _int(own)[words.indices.to_numpy(zero_copy_only=False)] if len(words) else _int()

    def until(self) -> int:
        """The last transaction up to which one stretch may go: the next prune, or the end of a threshold."""
        ppb = self.schedule.at(self.i + 1)
        stop = min([b - 1 for b, _ in self.schedule.runs if b > self.i + 1], default=self.i + STRETCH)
        if self.prune != "never":
            period = self.prune_every or prune_period(ppb)
            stop = min(stop, (self.i // period + 1) * period)
        return min(stop, self.i + STRETCH)

    def stretch(self, ends: np.ndarray, codes: np.ndarray) -> None:
        """Transactions that end at ``ends`` of ``codes``, no more of them than ``until`` allows."""
        n = len(ends)
        if not n:
            return
        try:
            self._advance(n, np.repeat(np.arange(n), np.diff(np.append(0, ends))), codes)
        except _TooMany:
            if n == 1:
                raise MemoryError(f"transaction {self.i + 1} has too many sets: set max_size") from None
            cut = int(ends[n // 2 - 1])
            self.stretch(ends[: n // 2], codes[:cut])
            self.stretch(ends[n // 2 :] - cut, codes[cut:])

    def _advance(self, n: int, tx: np.ndarray, codes: np.ndarray) -> None:
        ppb = self.schedule.at(self.i + 1)
        after = CeilingSum()
        for value, count in self.past.runs:
            after.push(value, count)
        before = self.past.total
        after.push(ppb)
        floors = np.append(before, after.total + ppb * np.arange(n - 1)) // PPB  # before each transaction
        enough = ppb * (self.i + 1 + np.arange(n))

        if self.tops is not None:
            for level in self.levels[1:]:  # what a set has now it has throughout
                level.low = np.minimum(level.low, (level.seen + level.missed) * PPB - int(enough[-1]))

        old = self.levels[0]
        size = len(self.codes)
        seen, entered = (np.zeros(size, np.int64) for _ in range(2))
        seen[: len(old)], entered[: len(old)] = old.seen, old.entered
        order = _order(codes)
        who, at = codes[order], tx[order]
        rank = _rank(who)
        fresh = (rank == 1) & (seen[who] == 0)
        entered[who[fresh]] = self.i + 1 + at[fresh]
        added = int(fresh.sum())
        high = seen[who] + rank
        total = seen + np.bincount(who, minlength=size)
        levels = [_Level(_int(), total, entered, np.zeros(size, np.int64), np.zeros((size, 1), np.int64))]
        here = ~fresh
        who, at, high = who[here], at[here], high[here]
        following = list(self.levels[1:])
        k = 1
        while len(who) and (self.max_size is None or k < self.max_size):
            fits = high * PPB >= enough[at]
            children = following[0] if following else _Level(_int(), _int(), _int(), _int(), np.zeros((0, k + 1), np.int64))
            use = np.zeros(len(levels[-1]), bool)
            use[who[fits]] = True
            use[children.parts.ravel()] = True
            level, after_it, fresh_here, rows = self._next(levels[-1], children, who, at, high, fits, use, floors, enough, k, n)
            if not len(level):
                break
            levels.append(level)
            added += fresh_here
            if len(following) > 1:
                following[1] = following[1].moved(after_it)
            following = following[1:]
            who, at, high = rows
            k += 1
        levels += following  # without occurrences in this stretch
        self.levels, self.past = levels, after
        if n > 1:
            self.past.push(ppb, n - 1)
        self.i += n
        self.allocated += added
        self.peak = max(self.peak, len(self))
        if self.tops is not None:
            self.tops.append((self.i, sum(map(len, self.levels[1:]))))
            self.deepest = max(self.deepest, len(self.levels))
        if self.prune != "never" and self.i % (self.prune_every or prune_period(ppb)) == 0:
            self._prune(ppb)

    def _next(self, level: _Level, children: _Level, who, at, high, fits, use, floors, enough, k: int, n: int):
        """The level above, old and new sets; where its old sets went; how many are new; the occurrences of those that were held before."""
        chosen = np.flatnonzero(use[who])
        if k == 1:
            group = at[chosen]
        else:
            group = at[chosen] * (int(level.parts[:, -1].max()) + 1) + level.parts[who[chosen], -1]
        order = _order(at[chosen])  # a set's number follows that of its beginning
        chosen, group = chosen[order], group[order]
        left, right = _later(group)
        left, right = chosen[left], chosen[right]
        last = who[right] if k == 1 else level.key[who[right]] & ((1 << _SHIFT) - 1)
        key = who[left] << _SHIFT | last
        order = _order(last)
        order = order[_order(who[left[order]])]  # and by transaction, as they were made in its order
        key, left, right = key[order], left[order], right[order]
        when = at[left]
        known = _find(children.key, key)
        may = np.flatnonzero((known < 0) & fits[left] & fits[right])
        top = np.minimum(high[left[may]], high[right[may]])
        parts = [None] * (k + 1)
        others = []
        if k > 1:  # the subsets without one of the items that left and right share
            place = who * n + at
            for d in range(k - 1):
                other = _find(level.key, level.parts[who[left[may]], d] << _SHIFT | last[order][may])
                row = np.where(other < 0, -1, _find(place, other * n + when[may]))
                good = (row >= 0) & fits[row]
                may, top = may[good], np.minimum(top[good], high[row[good]])
                others = [o[good] for o in others] + [other[good]]
        first = np.append(True, key[may][1:] != key[may][:-1]) if len(may) else np.zeros(0, bool)
        enter, top = may[first], top[first]
        for d, o in enumerate(others):
            parts[d] = o[first]
        parts[k - 1], parts[k] = who[right[enter]], who[left[enter]]
        missed = np.minimum(floors[when[enter]] + k, top - 1)
        fresh = key[enter]
        place = np.searchsorted(children.key, fresh) + np.arange(len(fresh))
        size = len(children) + len(fresh)
        is_new = np.zeros(size, bool)
        is_new[place] = True
        to = np.flatnonzero(~is_new)

        def merged(a: np.ndarray, b: np.ndarray) -> np.ndarray:
            out = np.empty((size, *a.shape[1:]), np.int64)
            out[to], out[place] = a, b
            return out

        entry = merged(np.full(len(children), -1), when[enter])
        all_keys = merged(children.key, fresh)
        base = merged(children.seen, np.ones(len(fresh), np.int64))
        bound = merged(children.missed, missed)
        found = np.where(known >= 0, to[known] if len(to) else -1, -1)
        if len(fresh):
            found = _find(all_keys, key)
        held = np.flatnonzero((found >= 0) & (when > entry[found])) if size else _int()
        own, when = found[held], when[held]
        seen = base[own] + _rank(own)
        out = _Level(all_keys, base + np.bincount(own, minlength=size), merged(children.entered, self.i + 1 + entry[place]), bound, merged(children.parts, np.stack(parts, 1)), merged(children.low, np.full(len(fresh), UNTOLD)))
        return out, to, len(fresh), (own, when, seen + bound[own])

    def _prune(self, ppb: int) -> None:
        gone = np.zeros(len(self.levels[0]), bool)
        levels = [self.levels[0]]
        to = np.arange(len(gone))
        for level in self.levels[1:]:
            out = (level.seen + level.missed) * PPB < ppb * self.i
            out |= gone[level.parts].any(1)
            kept = level.only(~out).moved(to)
            if not len(kept):
                break
            levels.append(kept)
            gone, to = out, np.cumsum(~out) - 1
        self.levels = levels

    def __len__(self) -> int:
        return sum(map(len, self.levels[1:])) + int((self.levels[0].seen > 0).sum())  # numbers are given ahead of the transactions

    def entered_after(self, tx: int) -> int:
        return sum(int((level.entered > tx).sum()) for level in self.levels)

    def _named(self) -> Iterable[tuple[_Level, np.ndarray]]:
        items = np.arange(len(self.levels[0]))[:, None]
        for k, level in enumerate(self.levels):
            if k:
                items = np.hstack([items[level.parts[:, -1]], (level.key & ((1 << _SHIFT) - 1))[:, None]])
            yield level, items

    def rows(self, least: int = 1) -> Iterable[tuple[Itemset, int, int, int]]:
        """The sets of at least so many items."""
        for level, items in self._named():
            if items.shape[1] < least:
                continue
            for v, *numbers in zip(items.tolist(), level.seen.tolist(), level.entered.tolist(), level.missed.tolist(), strict=True):
                if numbers[0]:
                    yield (tuple(sorted(self.names[x] for x in v)), *numbers)

    def lows(self, since: int) -> dict[Itemset, int]:
        """For the larger sets that entered by transaction ``since``, how far above the threshold, in parts per billion of a transaction, their upper bounds were at least since ``forget``."""
        return {tuple(sorted(self.names[x] for x in v)): low for level, items in self._named() if items.shape[1] > 1 for v, entered, low in zip(items.tolist(), level.entered.tolist(), level.low.tolist(), strict=True) if entered <= since}

    def forget(self) -> None:
        self.tops, self.deepest = [], len(self.levels)
        for level in self.levels:
            level.low = np.full(len(level), UNTOLD)
