"""Arrow kernels: the tile sweep used by the kernel method, and a reference sweep that keeps the as-swept order of events."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from varietywin.config import Score, SearchSpec

MEMBER = "struct<id: bigint, x: {c}, y: {c}, cat: string>"


class _Ranges:
    """combine (least, greatest) over ranges of an array, by tables of doubling lengths."""

    def __init__(self, values: np.ndarray, combine, longest: int):
        self.combine, self.levels, size = combine, [values], 1
        while 2 * size <= longest:
            below = self.levels[-1]
            self.levels.append(combine(below[: len(below) - size], below[size:]))
            size *= 2

    def over(self, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """Of [lo, hi), each of at least one value."""
        out = np.empty(len(lo), self.levels[0].dtype)
        width = hi - lo
        for k, values in enumerate(self.levels):
            part = np.flatnonzero((width >> k) == 1)
            out[part] = self.combine(values[lo[part]], values[hi[part] - (1 << k)])
        return out


def _spread_out(lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(index of the range, value) for all values of all ranges [lo, hi)."""
    width = hi - lo
    which = np.repeat(np.arange(len(lo)), width)
    return which, np.arange(len(which)) + np.repeat(lo - (np.cumsum(width) - width), width)


class _Rows:
    """Points by (row, x): those of one row within an interval of x are a range of order."""

    def __init__(self, row: np.ndarray, x: np.ndarray):
        self.order = np.lexsort((x, row))
        self.xs, rank = np.unique(x, return_inverse=True)
        self.stride = len(self.xs) + 1
        self.keys = (row * self.stride + rank)[self.order]

    def between(self, row: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        base = row * self.stride
        first = np.searchsorted(self.keys, base + np.searchsorted(self.xs, lo, "left"))
        last = np.searchsorted(self.keys, base + np.searchsorted(self.xs, hi, "right"))
        return first, np.maximum(first, last)


def _rows_of(y: np.ndarray, height: float) -> np.ndarray:
    """Rows of a height a little over the reach, so that rounding never puts near points two rows apart."""
    if height <= 0:
        return np.unique(y, return_inverse=True)[1].astype(np.int64) * 2
    row = np.floor(y / (height * (1 + 1e-9))).astype(np.int64)
    return row - row.min() if len(row) else row


def _close_ends(x: np.ndarray, y: np.ndarray, cat: np.ndarray, delta: float) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs (each once) of one category within delta."""
    row = _rows_of(y, delta)
    row += cat.astype(np.int64) * (int(row.max(initial=0)) + 3)
    rows, me, partner = _Rows(row, x), [], []
    for step in (0, 1):
        lo, hi = rows.between(row + step, x - delta, x + delta)
        i, at = _spread_out(lo, hi)
        j = rows.order[at]
        near = ((x[j] - x[i]) ** 2 + (y[j] - y[i]) ** 2 <= delta * delta) & ((i < j) if step == 0 else True)
        me.append(i[near])
        partner.append(j[near])
    return np.concatenate(me), np.concatenate(partner)


def least_distance(p: np.ndarray, q: np.ndarray, pairs: int = 1 << 21) -> float:
    """The least Euclidean distance between two sets of points (rows x, y), exactly, without all their pairs.

    Neighbours in the order of x and of y give a bound; then only pairs within the bound are looked at, which falls.
    """
    p, q = np.unique(p, axis=0), np.unique(q, axis=0)
    both, mine = np.concatenate([p, q]), np.arange(len(p) + len(q)) < len(p)
    best = np.inf
    for keys in ((both[:, 1], both[:, 0]), (both[:, 0], both[:, 1])):
        order = np.lexsort(keys)
        turn = np.flatnonzero(mine[order][1:] != mine[order][:-1])
        best = min(best, ((both[order[turn]] - both[order[turn + 1]]) ** 2).sum(1).min())
    if best == 0:
        return 0.0
    reach = np.sqrt(best) * (1 + 1e-9)
    row = _rows_of(both[:, 1], reach)
    mine, rows = row[: len(p)], _Rows(row[len(p) :], q[:, 0])
    for c in range(0, len(p), 4096):
        own = np.arange(c, min(c + 4096, len(p)))
        for step in (-1, 0, 1):
            near = np.sqrt(best) * (1 + 1e-9)
            lo, hi = rows.between(mine[own] + step, p[own, 0] - near, p[own, 0] + near)
            for a, b in _budgeted(hi - lo, pairs):
                i, at = _spread_out(lo[a:b], hi[a:b])
                best = min(best, ((p[own[a:b]][i] - q[rows.order[at]]) ** 2).sum(1).min(initial=np.inf))
    return float(np.sqrt(best))


class Tile:
    """All maximal groups with their left end at home, of one part of the plane and its halo.

    Equal rows (x, y, category) are one site with a weight, so that copies add no work. Sites are numbered by (x, y,
    category); a group belongs to its site of the least number. Left ends of one x whose reach in y overlaps share a
    strip, which, sorted by y, holds every window of theirs as a range: extremes of ranges come from doubling tables, and
    a window can be extended only by the strip's next site below or by a site to the left of the left end.

    The rule (scope any, each, each_required with required categories, all_pairs; within categories, Euclidean) is asked
    before the maximality test, late: after it. every: all anchored windows, no rule and no such test. count: rows that
    each given row stands for. measured: work counts the near sites of each left end.
    """

    #: Pairs of sites looked at in one go.
    PAIRS = 1 << 21

    def __init__(self, x: np.ndarray, y: np.ndarray, cat: np.ndarray, home: np.ndarray, a: float, b: float, delta: float | None, reduce: bool = True, at_least: int = 0, scope: str = "any", lone: str = "fail", required: int = 0, late: bool = False, every: bool = False, count: np.ndarray | None = None, measured: bool = False):
        by = np.lexsort((cat, y, x))
        xs, ys, cs = x[by], y[by], cat[by]
        new = np.ones(len(by), bool)
        new[1:] = (xs[1:] != xs[:-1]) | (ys[1:] != ys[:-1]) | (cs[1:] != cs[:-1])
        first = np.flatnonzero(new)
        self.rows, self.first = by, np.append(first, len(by))
        self.weight = np.diff(self.first) if count is None or not len(by) else np.add.reduceat(count[by], first)
        self.delta, self.scope, self.lone, self.required, self.late, self.every = delta, scope, lone, required, late, every
        self.x, self.y, self.cat, self.home = xs[first], ys[first], cs[first].astype(np.int64), home[by][first]
        self.a, self.b, self.n = a, b, len(first)
        self.by_y = np.argsort(self.y, kind="stable")
        self.sorted_y = self.y[self.by_y]
        self.y_rank = np.empty(self.n, np.int64)
        self.y_rank[self.by_y] = np.arange(self.n)
        self.row = _rows_of(self.y, b)
        self.grid = _Rows(self.row, self.x)
        self.left = np.flatnonzero(self.home)
        if at_least > 1 and int(self.cat.max(initial=0)) < 63:
            self.left = self.left[np.bitwise_count(self._reach(self.left)) >= at_least]
        self._nearest: np.ndarray | None = None
        self._links: dict[float, tuple[np.ndarray, ...]] = {}
        self._looked: dict[float, int] = {}
        self.measured = measured
        implied = scope in ("any", "each_required") or scope == "each" and lone == "fail"
        self.below = None if delta is None or scope == "all_pairs" else self._partners(delta, reduce and implied and not late)
        self.work = {"objects": int(self.weight[self.left].sum()), "neighbour_pairs": 0, "groups_formed": 0, "maximality_tests": 0, "regions": 0}

    def _partners(self, delta: float, reduce: bool) -> tuple[np.ndarray, np.ndarray]:
        """(offsets, partners below or level) of every site; left ends out of reach of all close pairs go."""
        p, q = _close_ends(self.x, self.y, self.cat, delta)
        own = np.flatnonzero(self.weight > 1)
        p, q = np.concatenate([p, own]), np.concatenate([q, own])
        swap = self.y_rank[p] < self.y_rank[q]
        p, q = np.where(swap, q, p), np.where(swap, p, q)
        if reduce and len(p) < self.n:
            a, b = self.a * (1 + 1e-9), self.b * (1 + 1e-9)  # rounding must not drop a left end
            x_lo, x_hi = np.minimum(self.x[p], self.x[q]), np.maximum(self.x[p], self.x[q])
            seen = np.zeros(self.n, bool)
            for step in (-1, 0, 1):
                lo, hi = self.grid.between(self.row[q] + step, x_hi - a, x_lo)
                pair, at = _spread_out(lo, hi)
                i = self.grid.order[at]
                seen[i[(self.y[i] >= self.y[p][pair] - b) & (self.y[i] <= self.y[q][pair] + b)]] = True
            self.left = self.left[seen[self.left]]
        order = np.argsort(p, kind="stable")
        return np.searchsorted(p[order], np.arange(self.n + 1)), q[order]

    def _reach(self, left: np.ndarray) -> np.ndarray:
        """Masks of the categories that windows with these left ends can hold, from masks of quarter cells."""
        half = self.a / 2 * (1 + 1e-9)
        rows = _rows_of(self.y, self.b / 2) + 2
        column = np.floor(self.x / half).astype(np.int64)
        column -= column.min(initial=0)
        stride = int(rows.max(initial=0)) + 3
        keys, which = np.unique(column * stride + rows, return_inverse=True)
        masks = np.zeros(len(keys) + 1, np.int64)
        np.bitwise_or.at(masks, which, np.int64(1) << self.cat)
        out = np.zeros(len(left), np.int64)
        for dx in range(3):
            for dy in range(-2, 3):
                asked = (column[left] + dx) * stride + rows[left] + dy
                at = np.minimum(np.searchsorted(keys, asked), len(keys) - 1)
                out |= np.where(keys[at] == asked, masks[at], 0)
        return out

    def _strip(self, x_lo: np.ndarray, x_hi: np.ndarray, y_lo: np.ndarray, y_hi: np.ndarray, row_lo: np.ndarray, row_hi: np.ndarray) -> np.ndarray:
        """Sorted keys (number of the strip, rank of y) of the sites within [x_lo, x_hi] and b of [y_lo, y_hi]."""
        which, row = _spread_out(row_lo - 1, row_hi + 2)
        part, at = _spread_out(*self.grid.between(row, x_lo[which], x_hi[which]))
        t, j, b = which[part], self.grid.order[at], self.b * (1 + 1e-9)
        near = (self.y[j] >= y_lo[t] - b) & (self.y[j] <= y_hi[t] + b)
        return np.sort(t[near] * self.n + self.y_rank[j[near]])

    def _around(self, sites: np.ndarray) -> tuple[np.ndarray, ...]:
        """y and rows, from and to, of single sites, as _strip wants them."""
        return self.y[sites], self.y[sites], self.row[sites], self.row[sites]

    def _cost(self, x_lo: np.ndarray, x_hi: np.ndarray, row_lo: np.ndarray, row_hi: np.ndarray) -> np.ndarray:
        """Sites that _strip looks at."""
        which, row = _spread_out(row_lo - 1, row_hi + 2)
        lo, hi = self.grid.between(row, x_lo[which], x_hi[which])
        return np.bincount(which, hi - lo, len(x_lo)).astype(np.int64)

    def chunks(self):
        """Dicts of arrays, one value a maximal group: x_lo, x_hi, y_lo, y_hi, n_objects, and its sites as [lo, hi) of sites."""
        self.is_left = np.zeros(self.n, bool)
        self.is_left[self.left] = True
        x, y, left = self.x[self.left], self.y[self.left], self.left
        # Left ends of one x whose strips could share a site are in one strip.
        fresh = np.ones(len(left), bool)
        fresh[1:] = (x[1:] != x[:-1]) | (y[1:] - y[:-1] > 2 * self.b * (1 + 1e-8))
        first = np.flatnonzero(fresh)
        low, high = left[first], left[np.append(first[1:], len(left)) - 1] if len(left) else left
        load = self._cost(self.x[low] - self.a, self.x[low] + self.a, self.row[low], self.row[high])
        for c, d in _budgeted(load, self.PAIRS):
            yield self._chunk(low[c:d], high[c:d])

    def _chunk(self, low: np.ndarray, high: np.ndarray) -> dict[str, np.ndarray]:
        """Of strips whose left ends lie between the sites low and high."""
        n, a, b, x = self.n, self.a, self.b, self.x
        span = self.y[low], self.y[high], self.row[low], self.row[high]
        keys = self._strip(x[low], x[low] + a, *span)
        if self.measured:
            self.work["neighbour_pairs"] += self._met(keys, low, high)
        t, rank = np.divmod(keys, n)
        site, y = self.by_y[rank], self.sorted_y[rank]
        fresh = np.ones(len(keys), bool)
        fresh[1:] = (t[1:] != t[:-1]) | (y[1:] != y[:-1])
        lo = np.flatnonzero(fresh & (y <= span[1][t]))
        hi = np.searchsorted(keys, t[lo] * n + np.searchsorted(self.sorted_y, y[lo] + b, "right"))
        longest = int((hi - lo).max(initial=1))
        owner = _Ranges(site, np.minimum, longest).over(lo, hi)
        owned = self.is_left[owner] & (x[owner] == x[low[t[lo]]])
        lo, hi = lo[owned], hi[owned]
        self.work["groups_formed"] += len(lo)
        if self.every:
            x_hi = x[_Ranges(site, np.maximum, longest).over(lo, hi)]
            weights = np.concatenate(([0], np.cumsum(self.weight[site])))
            none = np.zeros(len(lo), np.int64)
            return {"x_lo": x[low[t[lo]]], "x_hi": x_hi, "y_lo": y[lo], "y_hi": y[hi - 1], "n_objects": weights[hi] - weights[lo], "n_categories": none, "masks": none, "lo": lo, "hi": hi, "sites": site}
        if self.delta is not None and not self.late and len(lo):
            meets = self._meets(x[low], x[low] + a, t, site, y, lo, hi)
            lo, hi = lo[meets], hi[meets]
        self.work["maximality_tests"] += len(lo)
        y_hi = y[hi - 1]
        free = (lo == 0) | (t[lo - 1] != t[lo]) | (y[lo - 1] < y_hi - b)
        lo, hi, y_hi = lo[free], hi[free], y_hi[free]
        x_hi = x[_Ranges(site, np.maximum, longest).over(lo, hi)]
        used = np.unique(t[lo])
        own = low[used]
        before = np.nextafter(x[own].astype(float), -np.inf) if x.dtype.kind == "f" else x[own] - 1
        beside = self._strip(x[own] - a, before, *(v[used] for v in span))
        base = np.searchsorted(used, t[lo]) * n
        s = np.searchsorted(beside, base + np.searchsorted(self.sorted_y, y_hi - b))
        e = np.searchsorted(beside, base + np.searchsorted(self.sorted_y, y[lo] + b, "right"))
        free = e <= s
        asked = np.flatnonzero(~free)
        if len(asked):
            s, e = s[asked], e[asked]
            nearest = _Ranges(self.by_y[beside % n], np.maximum, int((e - s).max())).over(s, e)
            free[asked] = x[nearest] < x_hi[asked] - a
        lo, hi, x_hi, y_hi = lo[free], hi[free], x_hi[free], y_hi[free]
        if self.delta is not None and self.late and len(lo):
            meets = self._meets(x[low], x[low] + a, t, site, y, lo, hi)
            lo, hi, x_hi, y_hi = lo[meets], hi[meets], x_hi[meets], y_hi[meets]
        self.work["regions"] += len(lo)
        weights = np.concatenate(([0], np.cumsum(self.weight[site])))
        if int(self.cat.max(initial=0)) < 63:
            masks = _Ranges(np.int64(1) << self.cat[site], np.bitwise_or, longest).over(lo, hi)
            labels = np.bitwise_count(masks).astype(np.int64)
        else:
            masks, labels = np.zeros(len(lo), np.int64), self._labels(site, lo, hi)
        return {"x_lo": x[low[t[lo]]], "x_hi": x_hi, "y_lo": y[lo], "y_hi": y_hi, "n_objects": weights[hi] - weights[lo], "n_categories": labels, "masks": masks, "lo": lo, "hi": hi, "sites": site, "keys": keys, "from": x[low]}

    def _met(self, keys: np.ndarray, low: np.ndarray, high: np.ndarray) -> int:
        """Sites within b in y of each left end, in its strip."""
        which, site = _spread_out(low, high + 1)
        which, site = which[self.is_left[site]], site[self.is_left[site]]
        b, y = self.b * (1 + 1e-9), self.y[site]
        ends = (np.searchsorted(keys, which * self.n + np.searchsorted(self.sorted_y, v, side)) for v, side in ((y - b, "left"), (y + b, "right")))
        first, last = ends
        return int((last - first).sum())

    def windows(self):
        """Dicts as of chunks, one value for each content of a window (maximal or not) that meets the rule; few repeat.

        Over windows that move to the right, a content is new where a point enters at the right edge, or right after
        one has left at the left edge; in either case it lies in a window whose y range holds that point's y. So the
        strips ending at a point, and those that begin right behind one, hold all contents as ranges.
        """
        x, a, b = self.x, self.a, self.b
        own = np.flatnonzero(self.home)
        # Windows over points at one place are the same.
        own = own[np.append(True, (x[own][1:] != x[own][:-1]) | (self.y[own][1:] != self.y[own][:-1]))] if len(own) else own
        behind = np.nextafter(x.astype(float), np.inf) if x.dtype.kind == "f" else x + 1
        for x_from, x_to in ((x - a, x), (behind, x + a)):
            total = np.zeros(len(own), np.int64)
            for step in (-1, 0, 1):
                lo, hi = self.grid.between(self.row[own] + step, x_from[own], x_to[own])
                total += hi - lo
            for c, d in _budgeted(total, self.PAIRS // 4):
                yield self._contents(own[c:d], x_from[own[c:d]], x_to[own[c:d]])

    def _contents(self, at: np.ndarray, x_from: np.ndarray, x_to: np.ndarray) -> dict[str, np.ndarray]:
        n, b, p = self.n, self.b, self.y[at]
        keys = self._strip(x_from, x_to, *self._around(at))
        t, rank = np.divmod(keys, n)
        site, y = self.by_y[rank], self.sorted_y[rank]
        lower, upper = (y >= p[t] - b) & (y <= p[t]), (y >= p[t]) & (y <= p[t] + b)
        every = np.arange(len(at))
        spans = [(every, p - b, "left", p)]  # at the least height, and where a point leaves below or enters above
        for some, first, last in ((lower, y, y + b), (upper, y - b, y)):
            inner = some & (first < p[t])
            spans += [(t[some], first[some], "left", last[some]), (t[inner], first[inner], "right", last[inner])]
        lo = np.concatenate([np.searchsorted(keys, o * n + np.searchsorted(self.sorted_y, f, side)) for o, f, side, _ in spans])
        hi = np.concatenate([np.searchsorted(keys, o * n + np.searchsorted(self.sorted_y, l, "right")) for o, _, _, l in spans])
        lo, hi = np.divmod(np.unique(lo[hi > lo] * (len(keys) + 1) + hi[hi > lo]), len(keys) + 1)
        longest = int((hi - lo).max(initial=1))
        x_lo, x_hi = (self.x[_Ranges(site, f, longest).over(lo, hi)] for f in (np.minimum, np.maximum))
        y_lo, y_hi = y[lo], y[hi - 1]
        order = np.lexsort((y_hi, y_lo, x_hi, x_lo))
        fresh = np.zeros(len(order), bool)
        for v in (x_lo, x_hi, y_lo, y_hi):
            fresh[1:] |= v[order][1:] != v[order][:-1]
        fresh[:1] = True
        chosen = np.sort(order[fresh])
        if self.delta is not None and len(chosen):
            chosen = chosen[self._meets(x_from, x_to, t, site, y, lo[chosen], hi[chosen])]
        lo, hi = lo[chosen], hi[chosen]
        weights = np.concatenate(([0], np.cumsum(self.weight[site])))
        return {"x_lo": x_lo[chosen], "x_hi": x_hi[chosen], "y_lo": y_lo[chosen], "y_hi": y_hi[chosen], "n_objects": weights[hi] - weights[lo], "n_categories": self._labels(site, lo, hi), "masks": np.zeros(len(lo), np.int64), "lo": lo, "hi": hi, "sites": site}

    def _meets(self, x_from: np.ndarray, x_to: np.ndarray, t: np.ndarray, site: np.ndarray, y: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """Whether each range of the strips' sites meets the rule; x_from and x_to of strip t."""
        if self.scope == "all_pairs":
            return self._all_close(site, lo, hi)
        x, longest = self.x, int((hi - lo).max())
        offsets, partners = self.below
        which, at = _spread_out(offsets[site], offsets[site + 1])
        q, strip = partners[at], t[which]
        inside = (x[q] >= x_from[strip]) & (x[q] <= x_to[strip])
        deepest = np.full(len(site), -1, np.int64)
        np.maximum.at(deepest, which[inside], self.y_rank[q[inside]])
        floor = np.searchsorted(self.sorted_y, y[lo])
        if self.scope == "any":
            return _Ranges(deepest, np.maximum, longest).over(lo, hi) >= floor
        out, kinds = np.zeros(len(lo), bool), int(self.cat.max()) + 1
        for a, b in _budgeted(hi - lo, self.PAIRS):
            group, at = _spread_out(lo[a:b], hi[a:b])
            label, own = np.unique(group * kinds + self.cat[site[at]], return_inverse=True)
            served = np.zeros(len(label), bool)
            served[own[deepest[at] >= floor[a:b][group]]] = True
            if self.lone == "pass":
                served |= np.bincount(own, self.weight[site[at]], len(label)) == 1
            present = np.bincount(label // kinds, minlength=b - a)
            out[a:b] = np.bincount(label[served] // kinds, minlength=b - a) == present
            if self.scope == "each_required":
                out[a:b] &= present == self.required
        return out

    def _all_close(self, site: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """Whether all pairs of one category lie within delta: by extents, by pairs only where those leave it open."""
        out, kinds, most = np.ones(len(lo), bool), int(self.cat.max()) + 1, self.delta * self.delta
        for a, b in _budgeted(hi - lo, self.PAIRS):
            group, at = _spread_out(lo[a:b], hi[a:b])
            s = site[at]
            key = group * kinds + self.cat[s]
            order = np.argsort(key, kind="stable")
            key, s = key[order], s[order]
            start = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
            wide = np.maximum.reduceat(self.x[s], start) - np.minimum.reduceat(self.x[s], start)
            high = np.maximum.reduceat(self.y[s], start) - np.minimum.reduceat(self.y[s], start)
            owner = key[start] // kinds
            far = (wide * wide > most) | (high * high > most)
            out[a + owner[far]] = False
            open_ = np.flatnonzero(~far & (wide * wide + high * high > most) & out[a + owner])
            begin, end = start[open_], np.append(start, len(s))[open_ + 1]
            for c, d in _budgeted((end - begin) ** 2, self.PAIRS):
                which, p = _spread_out(begin[c:d], end[c:d])
                one, q = _spread_out(p + 1, end[c:d][which])
                u, v = s[p[one]], s[q]
                apart = (self.x[u] - self.x[v]) ** 2 + (self.y[u] - self.y[v]) ** 2 > most
                out[a + owner[open_[c:d]][which[one[apart]]]] = False
        return out

    def pairs(self) -> int:
        """Ordered pairs of rows, one of them at home, within one window's sides of one another."""
        total, own = 0, np.flatnonzero(self.home)
        load = np.zeros(len(own), np.int64)
        for step in (-1, 0, 1):
            lo, hi = self.grid.between(self.row[own] + step, self.x[own] - self.a, self.x[own] + self.a)
            load += hi - lo
        for c, d in _budgeted(load, self.PAIRS):
            some = own[c:d]
            for step in (-1, 0, 1):
                t, at = _spread_out(*self.grid.between(self.row[some] + step, self.x[some] - self.a, self.x[some] + self.a))
                j = self.grid.order[at]
                near = np.abs(self.y[j] - self.y[some][t]) <= self.b
                total += int((self.weight[some][t[near]] * self.weight[j[near]]).sum())
        return total

    def _labels(self, sites: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """The number of categories of each range of sites, however many categories there are."""
        out, kinds = np.zeros(len(lo), np.int64), int(self.cat.max()) + 1
        for a, b in _budgeted(hi - lo, self.PAIRS):
            group, at = _spread_out(lo[a:b], hi[a:b])
            out[a:b] = np.bincount(np.unique(group * kinds + self.cat[sites[at]]) // kinds, minlength=b - a)
        return out

    def nearest(self) -> np.ndarray:
        """[site, category]: least squared distance to a site of the category that one window could hold too."""
        if self._nearest is None:
            kinds = int(self.cat.max(initial=0)) + 1
            out = np.full(self.n * kinds, np.inf)
            every = np.arange(self.n)
            for step in (-1, 0, 1):
                lo, hi = self.grid.between(self.row + step, self.x - self.a, self.x + self.a)
                for c, d in _budgeted(hi - lo, self.PAIRS):
                    i, at = _spread_out(lo[c:d], hi[c:d])
                    i, j = every[c:d][i], self.grid.order[at]
                    square = (self.x[j] - self.x[i]) ** 2 + (self.y[j] - self.y[i]) ** 2
                    np.minimum.at(out, i * kinds + self.cat[j], square.astype(float))
            self._nearest = out.reshape(self.n, kinds)
        return self._nearest

    def least_spreads(self, found: dict[str, np.ndarray], score: Score, n_labels: int) -> np.ndarray:
        """A bound from below of each group's spread: members' nearest others, inside the window or not.

        Costs doubling tables for each two categories, not the square of a group's size. From 63 categories on: zero.
        """
        out = np.zeros(len(found["lo"]))
        if int(self.cat.max(initial=0)) >= 63:
            return out
        near, sites = self.nearest(), found["sites"]
        longest = int((found["hi"] - found["lo"]).max(initial=1))
        for u in range(near.shape[1]):
            for v in range(u + 1, near.shape[1]):
                least = _Ranges(np.where(self.cat[sites] == u, near[sites, v], np.inf), np.minimum, longest).over(found["lo"], found["hi"])
                both = np.int64(1 << u | 1 << v)
                out += np.where(found["masks"] & both == both, np.sqrt(least), 0.0)
        return self._divided(out * float(score.scale), found["n_categories"], score, n_labels) * (1 - 1e-9)

    @staticmethod
    def _divided(total: np.ndarray, n: np.ndarray, score: Score, n_labels: int) -> np.ndarray:
        if score.norm == "global":
            return total / float(n_labels)
        return total / n if score.norm == "present" else total / np.maximum(n * (n - 1) / 2, 1.0)

    def spreads(self, found: dict[str, np.ndarray], score: Score, n_labels: int) -> np.ndarray:
        """The spread of each group, to the last bit as functions.score has it (Euclidean, across categories)."""
        out = np.zeros(len(found["lo"]))
        for a, b, least, _ in self.distances(found, score):
            out[a:b] = self._summed(least)
        return self._divided(out, found["n_categories"], score, n_labels)

    @staticmethod
    def _summed(least: np.ndarray) -> np.ndarray:
        distance, out = np.sort(least, axis=1), np.zeros(len(least))
        distance[np.isinf(distance)] = 0.0
        for column in distance.T:
            out += column
        return out

    def _linked(self, r: float) -> tuple[np.ndarray, ...]:
        """(offsets, partners, squared distances, kinds of pair) of every site: those within r that are below or level.

        Kind: number of the two categories, the last one for pairs inside a category.
        """
        if r not in self._links:
            kinds = int(self.cat.max(initial=0)) + 1
            number = np.full((kinds, kinds), kinds * (kinds - 1) // 2)
            u, v = np.triu_indices(kinds, 1)
            number[u, v] = number[v, u] = np.arange(len(u))
            row = _rows_of(self.y, r)
            rows, parts = _Rows(row, self.x), []
            for step in (-1, 0):
                lo, hi = rows.between(row + step, self.x - r, self.x + r)
                for c, d in _budgeted(hi - lo, self.PAIRS):
                    i, at = _spread_out(lo[c:d], hi[c:d])
                    i, j = i + c, rows.order[at]
                    square = ((self.x[j] - self.x[i]) ** 2 + (self.y[j] - self.y[i]) ** 2).astype(float)
                    near = (square <= r * r) & (self.y_rank[j] < self.y_rank[i])
                    i, j = i[near], j[near]
                    parts.append((i, j, square[near], number[self.cat[i], self.cat[j]]))
            i, j, square, kind = (np.concatenate([p[k] for p in parts]) for k in range(4))
            order = np.argsort(i, kind="stable")
            if sum(len(v[1]) for v in self._links.values()) > 128 * self.n:
                self._links.clear()
            self._links[r] = np.searchsorted(i[order], np.arange(self.n + 1)), j[order], square[order], kind[order]
        return self._links[r]

    def _within(self, r: float) -> int:
        """Pairs that _linked looks at."""
        if r not in self._looked:
            row = _rows_of(self.y, r)
            rows = _Rows(row, self.x)
            self._looked[r] = sum(int((hi - lo).sum()) for lo, hi in (rows.between(row + step, self.x - r, self.x + r) for step in (-1, 0)))
        return self._looked[r]

    def least(self, found: dict[str, np.ndarray], same: bool) -> np.ndarray:
        """[group, kind of pair]: least squared distances of groups as _chunk gives them, infinite where a group has none.

        Pairs of sites within a radius are put to all groups of a strip that hold both: as both ends of the ranges rise,
        those are consecutive. What finds no pair is asked again with twice the radius, or pair by pair where that is less.
        """
        kinds = int(self.cat.max(initial=0)) + 1
        out = np.full((len(found["lo"]), kinds * (kinds - 1) // 2 + 1), np.inf)
        for a, b in _budgeted(1 + (found["hi"] - found["lo"]) // 64, 1 << 15):
            out[a:b] = self._least(found, a, b, kinds, same)
        return out

    def _least(self, found: dict[str, np.ndarray], a: int, b: int, kinds: int, same: bool) -> np.ndarray:
        lo, hi, site, keys, masks = found["lo"][a:b], found["hi"][a:b], found["sites"], found["keys"], found["masks"][a:b]
        u, v = np.triu_indices(kinds, 1)
        both = (np.int64(1) << u) | (np.int64(1) << v)
        out = np.full((b - a, len(u) + 1), np.inf)
        need = np.zeros(out.shape, bool)
        need[:, :-1] = masks[:, None] & both == both
        base, end = int(lo[0]), int(hi[-1])
        if same:
            double = np.concatenate(([0], np.cumsum(self.weight[site[base:end]] > 1)))
            copied = double[hi - base] > double[lo - base]
            out[copied, -1] = 0.0
            need[:, -1] = ~copied & (hi - lo > found["n_categories"][a:b])
        typical = float(np.median(hi - lo))
        wide, high = np.ptp(self.x) + 1e-300, np.ptp(self.y) + 1e-300
        r = float(np.sqrt(min(16.0, max(0.25, 16 * len(u) / typical)) * wide * high / (3.2 * self.n)))
        least = 1.0 if self.x.dtype.kind != "f" else 1e-9 * float(max(wide, high))
        r = max(least, 2.0 ** round(np.log2(max(r, least))))
        while r > least and self._within(r) > 64 * self.n:
            r /= 2
        lower, stop = keys[lo], np.hypot(self.a, self.b) * (1 + 1e-9)
        reached = np.searchsorted(hi, np.arange(base, end), "right")  # the first group that reaches beyond a position
        while need.any():
            asked, steps = need.any(1), np.zeros(end - base + 1, np.int64)
            np.add.at(steps, lo[asked] - base, 1)
            np.add.at(steps, hi[asked] - base, -1)
            position = np.flatnonzero(np.cumsum(steps[:-1]) > 0)
            around = self._within(r) / self.n
            if self._products(found, a, need, kinds) <= max(1.0, around) * len(position) or r > least and around > 256:
                self._paired(found, a, need, out, kinds)
                break
            offsets, partner, square, kind = self._linked(r)
            s = site[base + position]
            strip = keys[base + position] - self.y_rank[s]
            table: list[np.ndarray] = []
            for c, d in _budgeted(offsets[s + 1] - offsets[s], self.PAIRS):
                which, at = _spread_out(offsets[s[c:d]], offsets[s[c:d] + 1])
                which += c
                q, x_lo = partner[at], found["from"][strip[which] // self.n]
                inside = np.flatnonzero((self.x[q] >= x_lo) & (self.x[q] <= x_lo + self.a))
                which, at, q = which[inside], at[inside], q[inside]
                first = reached[position[which]]
                last = np.searchsorted(lower, strip[which] + self.y_rank[q], "right") - 1
                held = np.flatnonzero(first <= last)
                first, last, at = first[held], last[held], at[held]
                level = np.frexp((last - first + 1).astype(float))[1] - 1
                for k in range(int(level.max(initial=-1)) + 1):
                    if len(table) <= k:
                        table.append(np.full(out.size, np.inf))
                    some = np.flatnonzero(level == k)
                    if len(some):
                        width = out.shape[1]
                        np.minimum.at(table[k], first[some] * width + kind[at[some]], square[at[some]])
                        np.minimum.at(table[k], (last[some] + 1 - (1 << k)) * width + kind[at[some]], square[at[some]])
            for k in range(len(table) - 1, 0, -1):
                shift = (1 << (k - 1)) * out.shape[1]
                np.minimum(table[k - 1], table[k], out=table[k - 1])
                np.minimum(table[k - 1][shift:], table[k][:-shift], out=table[k - 1][shift:])
            if table:
                best = table[0].reshape(out.shape)
                out[need] = best[need]
            need &= np.isinf(out)
            if r >= stop:
                break
            r *= 2
        return out

    def _by_category(self, found: dict[str, np.ndarray], groups: np.ndarray, kinds: int) -> tuple[np.ndarray, np.ndarray]:
        """(sites, offsets [group, category + 1]) of groups, their sites by category."""
        group, at = _spread_out(found["lo"][groups], found["hi"][groups])
        s = found["sites"][at]
        key = group * kinds + self.cat[s]
        order = np.argsort(key, kind="stable")
        ends = np.concatenate(([0], np.cumsum(np.bincount(key, minlength=len(groups) * kinds))))
        return s[order], ends

    def _products(self, found: dict[str, np.ndarray], a: int, need: np.ndarray, kinds: int) -> float:
        """About what _paired costs."""
        asked = np.flatnonzero(need.any(1))
        size = (found["hi"] - found["lo"])[a + asked]
        if float((size * size).sum()) < 1 << 16 or len(asked) * kinds < 1 << 10 and size.sum() < 1 << 18:
            ends = self._by_category(found, a + asked, kinds)[1]
            count = np.diff(ends).reshape(-1, kinds).astype(float)
            u, v = np.triu_indices(kinds, 1)
            return float((count[:, u] * count[:, v] * need[asked, :-1]).sum() + ((count * count).sum(1) * need[asked, -1]).sum() + size.sum())
        share = need[asked].sum(1) / (kinds * kinds / 2)
        return float((size * size * share).sum())

    def _paired(self, found: dict[str, np.ndarray], a: int, need: np.ndarray, out: np.ndarray, kinds: int) -> None:
        """Least squared distances of the groups and kinds in need, pair by pair."""
        u, v = np.triu_indices(kinds, 1)
        asked = np.flatnonzero(need.any(1))
        for c, d in _budgeted((found["hi"] - found["lo"])[a + asked], self.PAIRS):
            some = asked[c:d]
            s, ends = self._by_category(found, a + some, kinds)
            g, kind = np.nonzero(need[some])
            twice = kind == len(u)
            inner = np.repeat(g[twice], kinds) * kinds + np.tile(np.arange(kinds), int(twice.sum()))
            one = np.concatenate([g[~twice] * kinds + u[kind[~twice]], inner])
            other = np.concatenate([g[~twice] * kinds + v[kind[~twice]], inner])
            cell = np.concatenate([some[g[~twice]] * out.shape[1] + kind[~twice], some[inner // kinds] * out.shape[1] + len(u)])
            p_of, p = _spread_out(ends[one], ends[one + 1])
            reach = np.where(one == other, 1, 0)[p_of]
            begin = np.where(reach == 1, p + 1, ends[other][p_of])
            close = ends[other + 1][p_of]
            for e, f in _budgeted(close - begin, self.PAIRS):
                which, q = _spread_out(begin[e:f], close[e:f])
                i, j = s[p[e:f][which]], s[q]
                square = ((self.x[i] - self.x[j]) ** 2 + (self.y[i] - self.y[j]) ** 2).astype(float)
                np.minimum.at(out.reshape(-1), cell[p_of[e:f][which]], square)

    def distances(self, found: dict[str, np.ndarray], score: Score, same: bool = False):
        """(from, to, least, closest): by groups, [group, pair of categories] least distances, scaled, infinite where a
        group has none; same: with the least distance inside a category, not scaled."""
        lo, hi = found["lo"], found["hi"]
        kinds = int(self.cat.max(initial=0)) + 1
        if "keys" in found and kinds < 63:
            every = self.least(found, same)
            for a, b in _budgeted(np.maximum(hi - lo, kinds * kinds), self.PAIRS):
                yield a, b, np.sqrt(every[a:b, :-1]) * float(score.scale), np.sqrt(every[a:b, -1])
            return
        u, v = np.triu_indices(kinds, 1)
        number = np.zeros((kinds, kinds), np.int64)
        number[u, v] = number[v, u] = np.arange(len(u))
        size = hi - lo
        for a, b in _budgeted(np.maximum(size * size, len(u) + 1), self.PAIRS):
            group, at = _spread_out(lo[a:b], hi[a:b])
            site = found["sites"][at]
            least = np.full((b - a) * max(len(u), 1), np.inf)
            closest = np.full(b - a, np.inf)
            if same:
                closest[group[self.weight[site] > 1]] = 0.0
            end = np.repeat(np.cumsum(size[a:b]), size[a:b])
            for c, d in _budgeted(end - np.arange(len(site)), self.PAIRS):
                one, other = _spread_out(np.arange(c, d) + 1, end[c:d])
                p, q = site[one + c], site[other]
                apart = self.cat[p] != self.cat[q]
                g = group[one + c]
                square = ((self.x[p] - self.x[q]) ** 2 + (self.y[p] - self.y[q]) ** 2).astype(float)
                np.minimum.at(least, g[apart] * max(len(u), 1) + number[self.cat[p[apart]], self.cat[q[apart]]], square[apart])
                if same:
                    np.minimum.at(closest, g[~apart], square[~apart])
            yield a, b, np.sqrt(least.reshape(b - a, -1)) * float(score.scale), np.sqrt(closest)


def _budgeted(cost: np.ndarray, most: int):
    """Consecutive (from, to) of about most cost, one item at least each."""
    cuts = np.flatnonzero(np.diff((np.cumsum(cost) - cost) // most)) + 1
    ends = [0, *cuts.tolist(), len(cost)]
    return [(a, b) for a, b in zip(ends, ends[1:]) if b > a]


def _pick(found: dict[str, np.ndarray], chosen: np.ndarray) -> dict[str, np.ndarray]:
    return {k: v if k in ("sites", "keys", "from") else v[chosen] for k, v in found.items()}


def _first(found: dict[str, np.ndarray], order: str, k: int) -> dict[str, np.ndarray]:
    """The k first groups by order (score, n_categories or n_objects), ties by place, with their sites alone."""
    main = (found["spread"], -found["n_categories"]) if order == "score" else (-found[order],)
    found = _pick(found, np.lexsort((found["y_lo"], found["x_lo"], *main))[:k])
    _, at = _spread_out(found["lo"], found["hi"])
    ends = np.cumsum(found["hi"] - found["lo"])
    found = {k: v for k, v in found.items() if k not in ("keys", "from")}  # no strips any more
    return found | {"sites": found["sites"][at], "lo": np.append(0, ends)[:-1], "hi": ends}


def _joined(best: dict[str, np.ndarray] | None, found: dict[str, np.ndarray], order: str, k: int) -> dict[str, np.ndarray]:
    found = _first(found, order, k)
    if best is None:
        return found
    shift = len(best["sites"])
    return _first({c: np.concatenate([best[c], v + shift if c in ("lo", "hi") else v]) for c, v in found.items()}, order, k)


def _best(tile: Tile, chunks: Iterator[dict[str, np.ndarray]], order: str, k: int, score: Score, n_labels: int) -> Iterator[dict[str, np.ndarray]]:
    """The k first groups of a tile; distances are taken only where categories and bounds do not rule a group out."""
    best: dict[str, np.ndarray] | None = None
    for found in chunks:
        if order != "score":
            best = _joined(best, found, order, k)
            continue
        n = found["n_categories"]
        swept = "keys" in found and int(tile.cat.max(initial=0)) < 62
        least = np.partition(n, len(n) - k)[len(n) - k] if len(n) > k else 0
        if best is not None and len(best["lo"]) == k:
            least = max(least, best["n_categories"].min())
        found = _pick(found, np.flatnonzero(n >= least))
        if swept:
            if len(found["lo"]):
                found["spread"] = tile.spreads(found, score, n_labels)
                best = _joined(best, found, order, k)
            continue
        cost = (found["hi"] - found["lo"]) ** 2
        bound = np.zeros(len(cost))
        if cost.sum() > Tile.PAIRS:  # worth the tables of bounds
            bound = tile.least_spreads(found, score, n_labels)
            first = np.lexsort((bound, -found["n_categories"]))
            found, cost, bound = _pick(found, first), cost[first], bound[first]
        for lo, hi in _budgeted(cost, Tile.PAIRS // 8):
            asked = np.arange(lo, hi)
            if best is not None and len(best["lo"]) == k:
                n, last = found["n_categories"][lo:hi], best["n_categories"][-1]
                asked = asked[(n > last) | (n == last) & (bound[lo:hi] <= best["spread"][-1])]
                if not len(asked):
                    if bound.any():
                        break  # they are in order of their bounds
                    continue
            part = _pick(found, asked)
            part["spread"] = tile.spreads(part, score, n_labels)
            best = _joined(best, part, order, k)
    if best is not None:
        yield best


def tile_groups(copies: DataFrame, spec: SearchSpec, reduce: bool = True, members: bool = True, order: str | None = None, k: int | None = None, at_least: int = 0, by: list[str] = [], late: bool = False, scored: bool = False, pairs: bool = False, every: bool = False, windows: bool = False) -> DataFrame:
    """Maximal groups of every tile (by, stripe, row, salt) from copies made by cells.replicate_tiles.

    members: whether they come with their points. order and k: only the k first of each tile (score: most categories,
    then the least spread). at_least: left ends that cannot reach so many categories are passed over. late, every: as of
    Tile. scored: with spread, cats and closest_same; pairs: with the least distance of each two categories. A column
    n_rows of copies says how many rows each stands for (without members only). windows: contents of all windows instead,
    some in several tiles.
    """
    kind = dict(copies.dtypes)["x"]
    kind = "bigint" if kind in ("bigint", "int") else "double"
    schema = f"x_lo {kind}, x_hi {kind}, y_lo {kind}, y_hi {kind}, n_objects int, n_categories int"
    number = pa.int64() if kind == "bigint" else pa.float64()
    fields = [("x_lo", number), ("x_hi", number), ("y_lo", number), ("y_hi", number), ("n_objects", pa.int32()), ("n_categories", pa.int32())]
    member = pa.struct([("id", pa.int64()), ("x", number), ("y", number), ("cat", pa.string())])
    if members:
        schema += f", members array<{MEMBER.format(c=kind)}>"
        fields.append(("members", pa.list_(member)))
    listed_pair = pa.struct([("m", pa.string()), ("n", pa.string()), ("d", pa.float64())])
    if scored:
        schema += ", spread double, cats array<string>, closest_same double"
        fields += [("spread", pa.float64()), ("cats", pa.list_(pa.string())), ("closest_same", pa.float64())]
    if pairs:
        schema += ", pairs array<struct<m: string, n: string, d: double>>"
        fields.append(("pairs", pa.list_(listed_pair)))
    types = dict(copies.dtypes)
    counted, scope, lone, required = "n_rows" in types, spec.closeness.scope, spec.closeness.lone, spec.n_labels or 0
    schema = ", ".join([*(f"`{c}` {types[c]}" for c in by), schema])
    a, b, least = spec.a, spec.b, spec.min_objects
    delta, score, n_labels = (spec.closeness.delta if spec.active_rule else None), spec.score, spec.n_labels or 1

    def listed(tile: Tile, found: dict[str, np.ndarray], ids: pa.Array, names: pa.Array) -> pa.Array:
        group, at = _spread_out(found["lo"], found["hi"])
        site = found["sites"][at]
        which, row = _spread_out(tile.first[site], tile.first[site + 1])
        flat = site[which]
        sizes = np.bincount(group[which], minlength=len(found["lo"]))
        columns = [ids.take(pa.array(tile.rows[row])), pa.array(tile.x[flat], number), pa.array(tile.y[flat], number), names.take(pa.array(tile.cat[flat]))]
        return pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(sizes))), pa.int32()), pa.StructArray.from_arrays(columns, fields=list(member)))

    def lists(group: np.ndarray, values: pa.Array, size: int) -> pa.Array:
        offsets = np.searchsorted(group, np.arange(size + 1))
        return pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), values)

    def valued(tile: Tile, found: dict[str, np.ndarray], names: pa.Array) -> Iterator[tuple[dict[str, np.ndarray], list[pa.Array]]]:
        """Slices of found with the further columns of its groups."""
        if not scored and not pairs:
            yield found, []
            return
        kinds = int(tile.cat.max(initial=0)) + 1
        u, v = np.triu_indices(kinds, 1)
        for lo, hi, distance, closest in tile.distances(found, score, scored):
            part, columns = _pick(found, np.arange(lo, hi)), []
            if scored:
                group, at = _spread_out(part["lo"], part["hi"])
                label = np.unique(group * kinds + tile.cat[part["sites"][at]])
                spread = tile._divided(tile._summed(distance), part["n_categories"], score, n_labels)
                columns += [pa.array(spread), lists(label // kinds, names.take(pa.array(label % kinds)), hi - lo), pa.array(closest, mask=np.isinf(closest))]
            if pairs:
                group, pair = np.nonzero(np.isfinite(distance[:, : len(u)]))
                values = pa.StructArray.from_arrays([names.take(pa.array(u[pair])), names.take(pa.array(v[pair])), pa.array(distance[group, pair])], fields=list(listed_pair))
                columns.append(lists(group, values, hi - lo))
            yield part, columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(batches)
        x, y = (table[c].to_numpy().astype(np.int64 if kind == "bigint" else float) for c in ("x", "y"))
        home = table["home"].to_numpy(zero_copy_only=False)
        names = pa.array(sorted(table["cat"].unique().to_pylist()), pa.string())
        cat = pc.index_in(table["cat"], names).to_numpy().astype(np.int64)
        count = table["n_rows"].to_numpy() if counted else None
        tile = Tile(x, y, cat, home, a, b, delta, reduce, at_least, scope, lone, required, late, every, count)

        def kept() -> Iterator[dict[str, np.ndarray]]:
            for found in tile.windows() if windows else tile.chunks():
                found = _pick(found, np.flatnonzero(found["n_objects"] >= least))
                if len(found["lo"]):
                    yield found

        for found in kept() if k is None else _best(tile, kept(), order, k, score, n_labels):
            for lo, hi in _budgeted(found["n_objects"] if members else found["hi"] - found["lo"], Tile.PAIRS):
                for part, more in valued(tile, _pick(found, np.arange(lo, hi)), names):
                    columns = [pa.array(part[name], type_) for name, type_ in fields[:6]]
                    if members:
                        columns.append(listed(tile, part, table["id"].combine_chunks(), names))
                    columns += more
                    own = [table[c].combine_chunks().take(pa.array(np.zeros(len(part["lo"]), np.int64))) for c in by]
                    yield pa.RecordBatch.from_arrays([*own, *columns], names=[*by, *(f[0] for f in fields)])

    return copies.groupBy(*by, "stripe", "row", "salt").applyInArrow(run, schema)


def tile_work(copies: DataFrame, spec: SearchSpec, reduce: bool = True, late: bool = False, both: bool = False) -> DataFrame:
    """(stage, n): what the sweep of all tiles did, stage by stage; both: pairs of rows, counted both ways, not of sites."""
    a, b = spec.a, spec.b
    delta = spec.closeness.delta if spec.active_rule else None
    counted, scope, lone, required = "n_rows" in copies.columns, spec.closeness.scope, spec.closeness.lone, spec.n_labels or 0

    def run(table: pa.Table) -> pa.Table:
        x, y = (table[c].to_numpy() for c in ("x", "y"))
        cat = table["cat"].combine_chunks().dictionary_encode().indices.to_numpy().astype(np.int64)
        count = table["n_rows"].to_numpy() if counted else None
        tile = Tile(x, y, cat, table["home"].to_numpy(zero_copy_only=False), a, b, delta, reduce, 0, scope, lone, required, late, count=count, measured=True)
        for _ in tile.chunks():
            pass
        work = tile.work | ({"neighbour_pairs": tile.pairs()} if both else {})
        return pa.table({"stage": list(work), "n": pa.array(list(work.values()), pa.int64())})

    stages = [(stage, 0) for stage in ("objects", "neighbour_pairs", "groups_formed", "maximality_tests", "regions")]
    none = copies.sparkSession.createDataFrame(stages, "stage string, n bigint")  # also where there are no points
    return copies.groupBy("stripe", "row", "salt").applyInArrow(run, "stage string, n bigint").unionByName(none).groupBy("stage").agg(F.sum("n").alias("n"))


def compared(copies: DataFrame, a: float, b: float) -> DataFrame:
    """Maximal groups with members from copies by cells.replicate (columns with a halo of a), by comparing alone."""
    kind = "bigint" if dict(copies.dtypes)["x"] in ("bigint", "int") else "double"
    number = pa.int64() if kind == "bigint" else pa.float64()
    member = pa.struct([("id", pa.int64()), ("x", number), ("y", number), ("cat", pa.string())])
    names = ["x_lo", "x_hi", "y_lo", "y_hi", "n_objects", "n_categories", "members"]

    def run(table: pa.Table) -> pa.Table:
        x, y = (table[c].to_numpy().astype(np.int64 if kind == "bigint" else float) for c in ("x", "y"))
        cat = table["cat"].combine_chunks().dictionary_encode().indices.to_numpy()
        home = table["home"].to_numpy(zero_copy_only=False)
        by = np.lexsort((y, x))  # points at one place are compared once
        first = np.flatnonzero(np.append(True, (np.diff(x[by]) != 0) | (np.diff(y[by]) != 0)))
        rows, px, py = np.split(by, first[1:]), x[by[first]], y[by[first]]
        boxes, members = [], []
        for x_lo in np.unique(x[home]).tolist():
            right = np.flatnonzero((px >= x_lo) & (px <= x_lo + a))
            ends, heights = py[px == x_lo], np.unique(py[right])
            owned = ((ends >= heights[:, None]) & (ends <= heights[:, None] + b)).any(1)  # others have their left edge further right
            for y_lo in heights[owned].tolist():
                inside = right[(py[right] >= y_lo) & (py[right] <= y_lo + b)]
                x_hi, y_hi = px[inside].max().item(), py[inside].max().item()
                fits = np.flatnonzero((px >= x_hi - a) & (px <= x_lo + a) & (py >= y_hi - b) & (py <= y_lo + b))
                if ((px[fits] >= x_lo) & (px[fits] <= x_hi) & (py[fits] >= y_lo) & (py[fits] <= y_hi)).all():
                    own = np.concatenate([rows[k] for k in inside])
                    boxes.append((x_lo, x_hi, y_lo, y_hi, len(own), len(set(cat[own].tolist()))))
                    members.append(own)
        row = np.concatenate(members) if members else np.zeros(0, np.int64)
        columns = [table[c].combine_chunks().take(pa.array(row)) for c in ("id", "x", "y", "cat")]
        columns[1:3] = [c.cast(number) for c in columns[1:3]]
        offsets = pa.array(np.cumsum([0, *map(len, members)]), pa.int32())
        values = [pa.array([v[k] for v in boxes], number if k < 4 else pa.int32()) for k in range(6)]
        return pa.Table.from_arrays([*values, pa.ListArray.from_arrays(offsets, pa.StructArray.from_arrays(columns, fields=list(member)))], names=names)

    places = ", ".join(f"{c} {kind}" for c in names[:4])
    return copies.groupBy("stripe").applyInArrow(run, f"{places}, n_objects int, n_categories int, members array<{MEMBER.format(c=kind)}>")


def _nearest_other(x: np.ndarray, y: np.ndarray, cat: np.ndarray, name: np.ndarray, asked: np.ndarray, a: float, b: float, pairs: int = 1 << 21) -> tuple[np.ndarray, np.ndarray]:
    """(squared distance, name) of the nearest point of another category within (a, b) of each asked point, ties to the
    least name; -1 and -1 where there is none.

    The reach widens until it holds a point; those that have one are not asked again. Each of up to 64 categories looks at
    the points of the others alone.
    """
    best, found = np.full(len(asked), -1, x.dtype), np.full(len(asked), -1, np.int64)
    kinds = np.unique(cat[asked])
    for k in kinds if 1 < len(kinds) <= 64 else [None]:
        own = np.arange(len(asked)) if k is None else np.flatnonzero(cat[asked] == k)
        others = np.arange(len(x)) if k is None else np.flatnonzero(cat != k)
        best[own], found[own] = _nearest_of(x, y, cat, name, asked[own], others, a, b, pairs)
    return best, found


def _nearest_of(x: np.ndarray, y: np.ndarray, cat: np.ndarray, name: np.ndarray, asked: np.ndarray, others: np.ndarray, a: float, b: float, pairs: int) -> tuple[np.ndarray, np.ndarray]:
    best, found = np.full(len(asked), -1, x.dtype), np.full(len(asked), -1, np.int64)
    open_, full = np.arange(len(asked)), float(np.hypot(a, b)) * (1 + 1e-9)
    if not len(asked) or not len(others):
        return best, found
    reach = min(full, float(np.sqrt((np.ptp(x[others]) + 1.0) * (np.ptp(y[others]) + 1.0) / len(others))))
    while len(open_):
        row = _rows_of(y, min(reach, b))
        rows, wide = _Rows(row[others], x[others]), min(reach, a) * (1 + 1e-9)
        own = asked[open_]
        spans = [rows.between(row[own] + step, x[own] - wide, x[own] + wide) for step in (-1, 0, 1)]
        cost = sum(hi - lo for lo, hi in spans)
        if cost.sum() > 64 * (len(asked) + len(others)) and len(open_) == len(asked) and reach > full / 1024:
            reach /= 2
            continue
        done = np.zeros(len(open_), bool)
        for c, d in _budgeted(cost, pairs):
            parts = [_spread_out(lo[c:d], hi[c:d]) for lo, hi in spans]
            i, j = np.concatenate([p[0] for p in parts]), others[rows.order[np.concatenate([p[1] for p in parts])]]
            me = own[c:d][i]
            dx, dy = x[me] - x[j], y[me] - y[j]
            square = dx * dx + dy * dy
            near = (cat[me] != cat[j]) & (np.abs(dx) <= a) & (np.abs(dy) <= b) & (square <= reach * reach)
            i, j, square = i[near], j[near], square[near]
            order = np.lexsort((name[j], square, i))
            first = order[np.append(True, i[order][1:] != i[order][:-1])] if len(order) else order
            at = open_[c:d][i[first]]
            best[at], found[at], done[c + i[first]] = square[first], name[j[first]], True
        if reach >= full:
            break
        open_, reach = open_[~done], min(full, 2 * reach)
    return best, found


def tile_nearest(copies: DataFrame, a: float, b: float) -> DataFrame:
    """(id, nearest_id, d2) of the points at home in each tile (stripe, row): the nearest of another category within (a, b)."""
    kind = "bigint" if dict(copies.dtypes)["x"] in ("bigint", "int") else "double"
    number = pa.int64() if kind == "bigint" else pa.float64()

    def run(table: pa.Table) -> pa.Table:
        x, y = (table[c].to_numpy().astype(np.int64 if kind == "bigint" else float) for c in ("x", "y"))
        cat = table["cat"].combine_chunks().dictionary_encode().indices.to_numpy().astype(np.int64)
        ids, home = table["id"].to_numpy(), table["home"].to_numpy(zero_copy_only=False)
        by = np.lexsort((ids, cat, y, x))  # equal points are one site, with the least of their ids
        new = np.ones(len(by), bool)
        new[1:] = (np.diff(x[by]) != 0) | (np.diff(y[by]) != 0) | (np.diff(cat[by]) != 0)
        site, first = np.cumsum(new) - 1, by[new]
        asked = np.flatnonzero(home[first])
        best, found = np.full(len(first), -1, x.dtype), np.full(len(first), -1, np.int64)
        has = np.zeros(len(first), bool)
        square, name = _nearest_other(x[first], y[first], cat[first], ids[first], asked, a, b)
        best[asked], found[asked], has[asked] = square, name, square >= 0
        rows = np.flatnonzero(has[site])
        own = site[rows]
        return pa.table({"id": pa.array(ids[by[rows]]), "nearest_id": pa.array(found[own]), "d2": pa.array(best[own], number)})

    return copies.groupBy("stripe", "row").applyInArrow(run, f"id bigint, nearest_id bigint, d2 {kind}")


def tile_frames(copies: DataFrame, a: float, b: float) -> DataFrame:
    """(x_lo, y_lo, n_objects) of the anchored windows with their left end at home in each tile (stripe, row).

    Heights of a strip are swept upwards, and a window is a range frame [y_lo, y_lo + b] of them, whose points are counted.
    """
    kind = "bigint" if dict(copies.dtypes)["x"] in ("bigint", "int") else "double"
    number = pa.int64() if kind == "bigint" else pa.float64()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(batches)
        x, y = (table[c].to_numpy().astype(np.int64 if kind == "bigint" else float) for c in ("x", "y"))
        home = table["home"].to_numpy(zero_copy_only=False)
        for found in Tile(x, y, np.zeros(len(x), np.int64), home, a, b, None, False, every=True).chunks():
            columns = [pa.array(found["x_lo"], number), pa.array(found["y_lo"], number), pa.array(found["n_objects"], pa.int64())]
            for c in range(0, len(columns[0]), 1 << 16):
                yield pa.RecordBatch.from_arrays([v.slice(c, 1 << 16) for v in columns], names=["x_lo", "y_lo", "n_objects"])

    return copies.groupBy("stripe", "row").applyInArrow(run, f"x_lo {kind}, y_lo {kind}, n_objects bigint")


def tile_covered(copies: DataFrame, spec: SearchSpec) -> DataFrame:
    """(x, y) of all places that some maximal group which meets the rule covers, each once."""
    a, b = spec.a, spec.b
    delta = spec.closeness.delta if spec.active_rule else None
    kind = "bigint" if dict(copies.dtypes)["x"] in ("bigint", "int") else "double"
    counted, scope, lone, required, least = "n_rows" in copies.columns, spec.closeness.scope, spec.closeness.lone, spec.n_labels or 0, spec.min_objects

    def run(table: pa.Table) -> pa.Table:
        x, y = (table[c].to_numpy().astype(np.int64 if kind == "bigint" else float) for c in ("x", "y"))
        cat = table["cat"].combine_chunks().dictionary_encode().indices.to_numpy().astype(np.int64)
        count = table["n_rows"].to_numpy() if counted else None
        tile = Tile(x, y, cat, table["home"].to_numpy(zero_copy_only=False), a, b, delta, True, 0, scope, lone, required, count=count)
        seen = np.zeros(tile.n, bool)
        for found in tile.chunks():
            enough = found["n_objects"] >= least
            steps = np.zeros(len(found["sites"]) + 1, np.int64)
            np.add.at(steps, found["lo"][enough], 1)
            np.add.at(steps, found["hi"][enough], -1)
            seen[found["sites"][np.cumsum(steps[:-1]) > 0]] = True
        return pa.table({"x": tile.x[seen], "y": tile.y[seen]})

    return copies.groupBy("stripe", "row", "salt").applyInArrow(run, f"x {kind}, y {kind}").distinct()


def sweep(x: np.ndarray, y: np.ndarray, cat: np.ndarray, home: np.ndarray, a: float, b: float, delta: float | None) -> list[np.ndarray]:
    """Maximal groups (index arrays) whose left end is at home; delta: only those with a close same-category pair."""
    tile, out = Tile(x, y, cat, home, a, b, delta), []
    for found in tile.chunks():
        for lo, hi in zip(found["lo"].tolist(), found["hi"].tolist()):
            out.append(np.concatenate([tile.rows[tile.first[s] : tile.first[s + 1]] for s in found["sites"][lo:hi]]))
    return out


def _peaks(low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """Lower edges after which the next edge of any interval is an upper one (equal edges: lower ones come first)."""
    t = np.unique(low)
    ends = np.sort(high)
    end_after = ends[np.searchsorted(ends, t, "left")]
    return t[end_after < np.append(t[1:], np.inf)]


def as_swept(points: list[tuple], a: float, b: float, holds=None) -> list[frozenset]:
    """Groups as a sweep over sweeps leaves them, for small inputs: contained groups go only within one active set.

    points: (id, x, y, ...). Active sets are what stands over the peaks in y, their groups what stands over the peaks
    in x; the lists of different active sets are only put together, so repeats and contained groups remain.
    holds(ids) is asked before containment, as early filtering does.
    """
    if not points:
        return []
    ids = np.array([p[0] for p in points])
    x, y = (np.array([p[k] for p in points], float) for k in (1, 2))
    out: list[frozenset] = []
    for level in _peaks(y - b / 2, y + b / 2):
        active = np.flatnonzero((y - b / 2 <= level) & (level <= y + b / 2))
        at = x[active]
        over = [frozenset(ids[active[(at - a / 2 <= t) & (t <= at + a / 2)]].tolist()) for t in _peaks(at - a / 2, at + a / 2)]
        asked = [g for g in over if holds is None or holds(g)]
        out += [g for g in asked if not any(g < other for other in asked)]
    return out
