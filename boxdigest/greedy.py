"""Greedy grouping: groups are grown one at a time from seeds, as long as an estimate of the total falls.

The estimate is the loss of the group plus what the rest would lose if it were spread
evenly over as many cubes as groups are left. All scores come from passes over arrays:
the box of the rest without one item is known from the two outermost items of each side,
which are followed in sorted order.

A step looks at a few candidates only. Scores of a pass over all items give the best
ones, and a lower bound for all others: a group's box and weight only grow, and the box of
the rest only shrinks. While the best candidate stays below that bound, it is the best of
all; else there is another pass. Results are those of a pass over all items at each step.
"""

from __future__ import annotations

import numpy as np

#: Items (some 150 bytes each while groups grow) that one task takes.
MAX_ITEMS = 10_000_000
#: Candidates that a pass over all items gives at least, and items within a group's box from which those of one weight wait in a row.
CANDIDATES, CROWD = 512, 256


def rest_estimate(lo: np.ndarray, hi: np.ndarray, weight: np.ndarray, left: int) -> np.ndarray:
    """Loss expected of rests (boxes lo..hi, rows) of these weights over ``left`` groups."""
    d = lo.shape[1]
    volume = np.prod(np.maximum(hi - lo, 0), axis=1)
    return d * np.power(volume / left, 1 / d) * weight


class _Side:
    """The two outermost values of one side of the rest's box, while items leave it."""

    def __init__(self, values: np.ndarray, sign: float, order: np.ndarray):
        self.sign, self.values, self.order = sign, values, order
        self.at, self.second = 0, 0

    def outermost(self, here: np.ndarray) -> tuple[int, float, int, float]:
        """(an outermost item, its value, the next item or -1, the value of the side without the first)."""
        order, n = self.order, len(self.order)
        while not here[order[self.at]]:
            self.at += 1
        i = int(order[self.at])
        self.second = max(self.second, self.at + 1)
        while self.second < n and not here[order[self.second]]:
            self.second += 1
        j = int(order[self.second]) if self.second < n else -1
        return i, self.values[i], j, self.values[j] if j >= 0 else self.sign * np.inf


class _Rest:
    """The items that are left, as one row a coordinate, and their order along each side."""

    def __init__(self, lo, hi, w, rest: np.ndarray):
        self.rest, self.w = rest, w[rest]
        self.lo, self.hi = (np.ascontiguousarray(side[rest].T) for side in (lo, hi))
        self.orders = [np.argsort(c, kind="stable") for c in self.lo] + [np.argsort(-c, kind="stable") for c in self.hi]

    def without(self, here: np.ndarray) -> _Rest:
        """What is left of these items."""
        left = object.__new__(_Rest)
        kept = here == 1
        left.rest, left.w = self.rest[kept], self.w[kept]
        left.lo, left.hi = (np.ascontiguousarray(side[:, kept]) for side in (self.lo, self.hi))
        place = np.cumsum(kept) - 1
        left.orders = [place[o[kept[o]]] for o in self.orders]
        return left


class _Candidates:
    """The best items of a pass over all, and what bounds the scores of the others."""

    def __init__(self, grown: _Growth, unit: float, wanted: int):
        lo, hi, w, here, d = grown.lo, grown.hi, grown.w, grown.here, len(grown.lo)
        glo, ghi = np.array(grown.glo), np.array(grown.ghi)
        extent = np.zeros(len(w))
        for c in range(d):
            extent += np.maximum(hi[c], ghi[c]) - np.minimum(lo[c], glo[c])
        score = extent * (w + grown.gw) - w * unit
        score[here == 0] = np.inf
        self.waiting: dict[int, list[int]] = {}
        #: numbers of items within the group's box: they add nothing to it, so those of one weight have one score, and go by their number
        held = np.flatnonzero((extent == (ghi - glo).sum()) & (here == 1))
        held = held[((lo[:, held] >= glo[:, None]) & (hi[:, held] <= ghi[:, None])).all(axis=0)]
        rows: list[np.ndarray] = []
        if len(held) > CROWD:
            score[held] = np.inf
            held = held[np.argsort(w[held], kind="stable")]
            starts = np.flatnonzero(np.r_[True, np.diff(w[held]) != 0])
            rows = np.split(held, starts[1:])
        left = grown.count - sum(map(len, rows))
        bound, least = np.inf, 0.0
        if left > wanted:
            apart = np.argpartition(score, wanted)
            few, others = np.sort(apart[:wanted]), apart[wanted:]
            others = others[score[others] < np.inf]
            bound, least = score[others].min(), extent[others].min()
        else:
            few = np.flatnonzero(score < np.inf)
        self.bound, self.least = float(bound), float(least)
        self.ids = np.concatenate([few, np.array([r[0] for r in rows], np.int64)])
        #: the slot of each item; slots go up with the items, but for the first of each row
        self.slots = dict(zip(self.ids.tolist(), range(len(self.ids)), strict=True))
        self.waiting = {len(few) + i: r[::-1].tolist()[:-1] for i, r in enumerate(rows)}
        self.lo, self.hi, self.w = np.ascontiguousarray(lo[:, self.ids]), np.ascontiguousarray(hi[:, self.ids]), w[self.ids]
        self.gone, self.part, self.low, self.own, self.extent = (np.zeros(len(self.ids)) for _ in range(5))
        #: extents with each item by side, and the sides that grew since
        self.along, self.grew = np.zeros((d, len(self.ids))), set(range(d))
        self.gw, self.slack = grown.gw, 1e-12 * unit * float(w.max())

    def best(self, glo: list[float], ghi: list[float], gw: float, total: float, unit: float) -> tuple[float, int]:
        """(the least score, its item of the smallest number) of a group glo..ghi of weight gw; (inf, -1) without candidates."""
        part, own = self.part, self.own
        if not len(own):
            return np.inf, -1
        if self.grew:
            for c in self.grew:
                np.maximum(self.hi[c], ghi[c], out=part)
                np.subtract(part, np.minimum(self.lo[c], glo[c], out=self.low), out=self.along[c])
            self.grew.clear()
            self.extent[:] = self.along[0]
            for side in self.along[1:]:
                self.extent += side
        np.multiply(self.extent, np.add(self.w, gw, out=part), out=own)
        np.subtract(total, self.w, out=part)
        part *= unit
        own += part
        own += self.gone
        slot = own.argmin()
        score = float(own[slot])
        return score, int(self.ids[own == score].min() if self.waiting else self.ids[slot])

    def below(self, score: float, gw: float, rest: float) -> bool:
        """Whether a score is below those of all others; rest: the estimate of a rest without any inner item."""
        if self.bound == np.inf:
            return True
        bound = self.bound + (gw - self.gw) * self.least + rest
        return score <= bound - 1e-12 * abs(bound) - self.slack

    def taken(self, item: int, here: np.ndarray) -> None:
        slot = self.slots.pop(item, None)
        if slot is None:
            return
        row = self.waiting.get(slot, [])
        while row and not here[row[-1]]:
            row.pop()
        if row:
            self.ids[slot] = row.pop()
            self.slots[int(self.ids[slot])] = slot
        else:
            self.gone[slot] = np.inf


class _Growth:
    """One attempt: a group grown from a seed, and the rest.

    The box of the rest changes only with one of its outermost items, so all others share one estimate.
    """

    def __init__(self, lo, hi, w, rest: np.ndarray, seed: int, left: int, items: _Rest | None = None):
        self.left, self.items = left, items or _Rest(lo, hi, w, rest)
        self.members = [seed]
        self.glo, self.ghi, self.gw = lo[seed].tolist(), hi[seed].tolist(), float(w[seed])
        self.lo, self.hi, self.w = self.items.lo, self.items.hi, self.items.w
        self.here = (self.items.rest != seed).astype(np.uint8)
        self.count = int(self.here.sum())
        self.total = float(self.w[self.here == 1].sum())
        self.sides = [_Side(c, sign, o) for (c, sign), o in zip([(c, 1.0) for c in self.lo] + [(c, -1.0) for c in self.hi], self.items.orders, strict=True)]
        self.estimate = sum(b - a for a, b in zip(self.glo, self.ghi, strict=True)) * self.gw
        if self.count:
            d = len(self.lo)
            box = np.array([side.outermost(self.here)[1] for side in self.sides])
            self.estimate += float(rest_estimate(box[None, :d], box[None, d:], self.total, left)[0])

    @property
    def rest(self) -> np.ndarray:
        return self.items.rest[self.here == 1]

    def _estimates(self) -> tuple[float, list[int], np.ndarray, set[int]]:
        """(estimate for one unit of the rest's weight without any inner item, outermost items, the same without these, items it depends on)."""
        d = len(self.lo)
        found = [side.outermost(self.here) for side in self.sides]
        box = np.array([value for _, value, _, _ in found])
        items = list(dict.fromkeys(i for i, _, _, _ in found))
        boxes = np.repeat(box[None], len(items) + 1, axis=0)
        for row, item in enumerate(items, 1):
            for c, (i, _, _, second) in enumerate(found):
                if i == item:
                    boxes[row, c] = second
        unit = rest_estimate(boxes[:, :d], boxes[:, d:], 1.0, self.left)
        return float(unit[0]), items, unit[1:], {*items, *(j for _, _, j, _ in found)}

    def _grown(self, lo: list[float], hi: list[float], w: float) -> float:
        """The loss of the group with an item; a few items are faster one by one than as arrays."""
        extent = 0.0
        for a, b, ga, gb in zip(lo, hi, self.glo, self.ghi):
            extent += (b if b > gb else gb) - (a if a < ga else ga)
        return extent * (w + self.gw)

    def _corners(self, at: int) -> tuple[list[float], list[float], float]:
        return self.lo[:, at].tolist(), self.hi[:, at].tolist(), float(self.w[at])

    def grow(self) -> None:
        wanted, steps, few, seen = CANDIDATES, 0, None, None
        while self.count:
            if self.count == 1:
                at = int(np.flatnonzero(self.here)[0])
                score = self._grown(*self._corners(at))
            else:
                if seen is None:
                    seen = self._estimates()
                    edges = [(i, self._corners(i), u) for i, u in zip(seen[1], seen[2].tolist(), strict=True)]
                unit = seen[0]
                if few is None:
                    few, steps = _Candidates(self, unit, wanted), 0
                score, at = few.best(self.glo, self.ghi, self.gw, self.total, unit)
                for i, item, alone in edges:
                    value = self._grown(*item) + alone * (self.total - item[2])
                    if value < score or (value == score and i < at):
                        score, at = value, i
                if not few.below(score, self.gw, unit * self.total):
                    wanted = wanted * 4 if not steps else wanted * 2 if steps < wanted // 16 else wanted
                    few = None
                    continue
            if not score < self.estimate:
                break
            self.estimate, steps = score, steps + 1
            self.members.append(int(self.items.rest[at]))
            lo, hi, w = self._corners(at)
            for c, (a, b) in enumerate(zip(lo, hi, strict=True)):
                if a < self.glo[c] or b > self.ghi[c]:
                    self.glo[c], self.ghi[c] = min(a, self.glo[c]), max(b, self.ghi[c])
                    if few is not None:
                        few.grew.add(c)
            self.gw += w
            self.total -= w
            self.here[at] = 0
            self.count -= 1
            if few is not None:
                few.taken(at, self.here)
            if seen is not None and at in seen[3]:
                seen = None


def _seeds(policy: str, rest: np.ndarray, w: np.ndarray, count: int, key: tuple) -> np.ndarray:
    count = min(count, len(rest))
    if policy == "first":
        return rest[:count]
    if policy == "heaviest":
        return rest[np.argsort(-w[rest], kind="stable")[:count]]
    if policy == "random":
        return np.random.Generator(np.random.PCG64(key)).choice(rest, count, replace=False)
    raise ValueError(f"unknown seed policy {policy}")


def greedy_grouping(lo, hi=None, ws=None, k: int = 1, seeds: int = 10, rng: int = 0, seed_policy: str = "random", query: int = 0, max_items: int = MAX_ITEMS) -> np.ndarray:
    """The group of each item (rows of coordinates, or boxes lo..hi), at most k groups.

    Items are taken in their given order where scores tie. Draws depend on (rng, query, group) alone.
    More than ``max_items`` are refused, since one task holds them; a larger limit gives the same method.
    """
    if k < 1 or seeds < 1:
        raise ValueError("k and seeds must be positive")
    lo = np.asarray(lo, np.float64)
    hi = lo if hi is None else np.asarray(hi, np.float64)
    n = len(lo)
    if n > max_items:
        raise ValueError(f"{n} items are more than max_items = {max_items}; raise it, descend an index or collapse cells")
    w = np.ones(n) if ws is None else np.asarray(ws, np.float64)
    group, rest = np.zeros(n, np.int64), np.arange(n)
    number, left = 0, _Rest(lo, hi, w, rest)
    for number in range(k):
        if number == k - 1 or not len(rest):
            break
        best = None
        for seed in _seeds(seed_policy, rest, w, seeds, (rng, query & 0x7FFFFFFF, number)):
            tried = _Growth(lo, hi, w, rest, int(seed), k - number - 1, left)
            tried.grow()
            if best is None or tried.estimate < best.estimate:
                best = tried
        group[best.members] = number
        rest, left = best.rest, left.without(best.here)
    group[rest] = number
    return group
