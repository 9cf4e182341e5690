"""The assignments of counters to clusters, over arrays.

Group g (from 0) of lam counters may use the clusters g, ..., g + 2^mu - 1; an indicator says which.
"""

from __future__ import annotations

from collections.abc import Sequence
from functools import cache
from itertools import product

import numpy as np

from sketchpress.spec import groups_of


def grouped(counters: np.ndarray, lam: int) -> tuple[np.ndarray, np.ndarray]:
    """(groups x lam) counters, and which of them exist; the last group is filled up."""
    w = groups_of(len(counters), lam) * lam
    a = np.zeros(w, dtype=counters.dtype)
    a[: len(counters)] = counters
    return a.reshape(-1, lam), (np.arange(w) < len(counters)).reshape(-1, lam)


def start_indicators(width: int, mu: int, seed: int = 0) -> np.ndarray:
    """The same as functions.hashing.start_indicator, for all positions."""
    mixed = (np.arange(width, dtype=np.int64) * 40503 + seed * 30011 + 12820163) % 2147483647 * 48271 % 2147483647
    return ((mixed >> 8) & ((1 << mu) - 1)).astype(np.int8)


def rank_indicators(groups: np.ndarray, mu: int) -> np.ndarray:
    """By rank within the group: the largest counters first."""
    ranks = (-groups).argsort(axis=1, kind="stable").argsort(axis=1, kind="stable")
    return (ranks * (1 << mu) // groups.shape[1]).astype(np.int8)


def nearest(groups: np.ndarray, reps: np.ndarray, mu: int) -> np.ndarray:
    """The indicator of each counter's nearest representative; the first of equals."""
    return _nearest(np.ascontiguousarray(groups.T, dtype=np.float64), reps, np.arange(len(groups)), mu).T


def _nearest(columns: np.ndarray, reps: np.ndarray, at: np.ndarray | slice, mu: int) -> np.ndarray:
    """(lam x groups) indicators of columns (lam x groups), the groups' numbers being at."""
    lam, n = columns.shape
    whole = np.issubdtype(columns.dtype, np.integer)
    out = np.zeros((lam, n), dtype=np.int8)
    numbers = np.arange(*at.indices(len(reps))) if isinstance(at, slice) else at
    for lo in range(0, n, _SLICE):
        part, first = columns[:, lo : lo + _SLICE], numbers[lo : lo + _SLICE]
        if whole:  # distances and candidates in one number, so that the least one names both
            away, best = np.empty_like(part), np.full_like(part, np.iinfo(part.dtype).max)
            for j in range(1 << mu):
                np.subtract(part, reps[first + j], out=away)
                np.abs(away, out=away)
                away += j
                np.minimum(best, away, out=best)
            out[:, lo : lo + _SLICE] = best & ((1 << mu) - 1)
            continue
        best = np.abs(part - reps[first])
        for j in range(1, 1 << mu):
            away = np.abs(part - reps[first + j])
            closer = away < best
            out[:, lo : lo + _SLICE][closer] = j
            np.copyto(best, away, where=closer)
    return out


_SLICE = 1 << 13


class _Clusters:
    """What each group gives to each of its clusters, and the clusters' representatives; of an empty one 0, for min infinity."""

    def __init__(self, columns: np.ndarray, used: np.ndarray | None, mu: int, how: str) -> None:
        self.columns, self.used, self.mu, self.how = columns, used, mu, how
        n, fan = columns.shape[1], 1 << mu
        self.none = np.inf if how == "min" else 0
        self.part = np.full((fan, n), self.none, dtype=columns.dtype if how == "max" else np.float64)
        self.count = np.zeros((fan, n), dtype=np.int32) if how == "mean" else None

    def update(self, indicators: np.ndarray, at: np.ndarray | slice) -> None:
        """Take in the indicators (lam x groups) of the groups at."""
        columns = self.columns[:, at]
        used = None if self.used is None else self.used[:, at]
        for lo in range(0, columns.shape[1], _SLICE):
            cut = slice(lo, lo + _SLICE)
            target = slice(lo, min(lo + _SLICE, columns.shape[1])) if isinstance(at, slice) else at[cut]
            for j in range(1 << self.mu):
                here = indicators[:, cut] == j
                if used is not None:
                    here &= used[:, cut]
                if self.how == "mean":
                    self.part[j, target] = (columns[:, cut] * here).sum(axis=0)
                    self.count[j, target] = here.sum(axis=0)
                elif self.how == "max":
                    self.part[j, target] = (columns[:, cut] * here).max(axis=0)
                else:
                    self.part[j, target] = np.where(here, columns[:, cut], np.inf).min(axis=0)

    def representatives(self) -> np.ndarray:
        fan, n = self.part.shape
        total = np.full(n + fan - 1, self.none, dtype=self.part.dtype)
        count = np.zeros(n + fan - 1, dtype=np.int64)
        for j in range(fan):
            window = slice(j, j + n)
            if self.how == "mean":
                total[window] += self.part[j]
                count[window] += self.count[j]
            else:
                (np.maximum if self.how == "max" else np.minimum)(total[window], self.part[j], out=total[window])
        return total / np.maximum(count, 1) if self.how == "mean" else total


def represent(groups: np.ndarray, indicators: np.ndarray, used: np.ndarray, mu: int, how: str) -> np.ndarray:
    """The representative of each of groups + 2^mu - 1 clusters; of an empty one 0, for min infinity."""
    clusters = _Clusters(np.ascontiguousarray(groups.T), np.ascontiguousarray(used.T), mu, how)
    clusters.update(np.ascontiguousarray(indicators.T), slice(0, len(groups)))
    return clusters.representatives().astype(np.float64)


def iterate(counters: np.ndarray, lam: int, mu: int, how: str = "max", iters: int = 10, ignore_zero: bool = False, seed: int = 0, init: str = "random", keep_best: bool = False, traced: bool = True):
    """(indicators, representatives, trace): assign and represent in turn until nothing changes or iters is reached.

    trace has (iteration, changed indicators, total error) from iteration 0, the start; untraced, errors but the last
    are None. Counters of a min sketch that hold nothing are NaN and count nowhere. A round looks only at groups that a
    changed representative can reach.
    """
    counters = np.asarray(counters)
    groups, exists = grouped(counters, lam)
    n, fan, scale = len(groups), 1 << mu, 1
    used = exists & ~np.isnan(groups) if groups.dtype.kind == "f" else exists
    groups = np.where(used, groups, 0)
    if ignore_zero:
        used = used & (groups != 0)
    if init == "rank":
        indicators = rank_indicators(groups, mu)
    else:
        indicators = start_indicators(groups.size, mu, seed).reshape(groups.shape)
    indicators = np.ascontiguousarray(indicators.T)
    columns = np.ascontiguousarray(groups.T, dtype=np.float64)
    if how == "max" and (columns == np.floor(columns)).all() and columns.min(initial=0) >= 0 and columns.max(initial=0) < 2**52 / fan:
        scale = fan
        columns = (columns * fan).astype(np.int32 if columns.max(initial=0) * fan < 2**30 else np.int64)
    mask = None if used.all() else np.ascontiguousarray(used.T)
    clusters = _Clusters(columns, mask, mu, how)
    clusters.update(indicators, slice(0, n))
    reps, trace, best = clusters.representatives(), [], None
    for t in range(iters + 1):
        changed = groups.size
        if t:
            at = slice(0, n) if t == 1 else _reached(moved, n, fan)
            if not isinstance(at, slice) and len(at) > n // 2:
                at = slice(0, n)
            new = _nearest(columns[:, at], reps, at, mu)
            differs = new != indicators[:, at]
            if mask is not None:
                counted = differs & mask[:, at]
                changed = int(counted.sum())
            else:
                changed = int(differs.sum())
            touched = np.flatnonzero(differs.any(axis=0))
            indicators[:, at] = new
            touched = touched if isinstance(at, slice) else at[touched]
            before = reps
            if len(touched):
                few = touched if len(touched) <= n // 2 else slice(0, n)
                clusters.update(indicators[:, few], few)
                reps = clusters.representatives()
            moved = reps != before
        error = _error(columns, indicators, reps, mask) / scale if traced or keep_best or t == iters or (t and not changed) else None
        trace.append((t, changed, error))
        if keep_best and (best is None or error < best[0]):
            best = (error, indicators.copy(), reps)
        if t and not changed:
            break
    if keep_best:
        _, indicators, reps = best
    return indicators.T.reshape(-1)[: len(counters)], reps / scale, trace


def _reached(moved: np.ndarray, n: int, fan: int) -> np.ndarray:
    """The groups that one of the moved clusters is a candidate of."""
    near = np.zeros(n, dtype=bool)
    for j in range(fan):
        near |= moved[j : j + n]
    return np.flatnonzero(near)


def _error(columns: np.ndarray, indicators: np.ndarray, reps: np.ndarray, used: np.ndarray | None) -> float:
    total, first = 0.0, np.arange(columns.shape[1])
    for i in range(len(columns)):
        with np.errstate(invalid="ignore"):
            away = np.abs(reps[first + indicators[i]] - columns[i])
        total += float(away.sum(dtype=np.float64) if used is None else away[used[i]].sum(dtype=np.float64))
    return total


def ask(reps: np.ndarray, indicators: np.ndarray | None, lam: int, positions: Sequence[np.ndarray], kind: str = "cm", signs: Sequence[np.ndarray] | None = None) -> np.ndarray:
    """Answers of a compressed sketch to keys at d arrays of positions; without indicators, of one value a group."""
    shift = lam.bit_length() - 1 if lam & (lam - 1) == 0 else None
    out, cells = None, []
    for i, at in enumerate(positions):
        cluster = at >> shift if shift is not None else at // lam
        if indicators is not None:
            cluster = cluster + indicators[at]
        value = reps[cluster]
        if kind == "count":
            cells.append(value * signs[i])
        elif out is None:
            out = value
        else:
            (np.maximum if kind == "minmax" else np.minimum)(out, value, out=out)
    return np.median(np.stack(cells), axis=0) if kind == "count" else out


def expand(indicators: np.ndarray, reps: np.ndarray, lam: int) -> np.ndarray:
    """The representative of every counter."""
    return reps[np.arange(len(indicators)) // lam + indicators]


def total_error(groups: np.ndarray, indicators: np.ndarray, reps: np.ndarray, used: np.ndarray) -> float:
    value = reps[np.arange(len(groups))[:, None] + indicators]
    return float(np.abs(np.where(used, value - groups, 0)).sum())


class Parts:
    """What a group can do: in state s, its `cut` largest counters form one part and the rest the other, either way round.

    Only such splits can be optimal: given the final maxima of a group's two clusters, counters up to the smaller one
    are cheapest there, and all others must use the larger. States 0..lam put the largest left, the rest right.
    """

    def __init__(self, groups: np.ndarray, used: np.ndarray) -> None:
        n, lam = groups.shape
        value = np.where(used, groups, -1)
        self.order = (-value).argsort(axis=1, kind="stable")
        ordered = np.take_along_axis(np.where(used, groups, 0), self.order, axis=1)
        there = np.take_along_axis(used, self.order, axis=1)
        upper_max = np.zeros((n, lam + 1), dtype=np.int64)
        upper_max[:, 1:] = ordered[:, :1]
        lower_max = np.zeros((n, lam + 1), dtype=np.int64)
        lower_max[:, :-1] = ordered
        upper_n = np.zeros((n, lam + 1), dtype=np.int64)
        upper_n[:, 1:] = np.cumsum(there, axis=1)
        lower_n = upper_n[:, -1:] - upper_n
        both = lambda a, b: np.concatenate([a, b], axis=1)
        self.left_max, self.left_n = both(upper_max, lower_max), both(upper_n, lower_n)
        self.right_max, self.right_n = both(lower_max, upper_max), both(lower_n, upper_n)

    def price(self, a, b) -> np.ndarray:
        """Of the cluster between groups a and b (indices), for each of their states: its greatest counter, for each member."""
        return np.maximum(self.right_max[a][..., :, None], self.left_max[b][..., None, :]) * (self.right_n[a][..., :, None] + self.left_n[b][..., None, :])

    def indicators(self, states: np.ndarray) -> np.ndarray:
        """1 for the counters that go right."""
        n, lam = self.order.shape
        right_first, cut = np.divmod(states, lam + 1)
        upper = np.arange(lam)[None, :] < cut[:, None]
        out = np.empty((n, lam), dtype=np.int8)
        np.put_along_axis(out, self.order, (upper == right_first[:, None].astype(bool)).astype(np.int8), axis=1)
        return out


def _chain(parts: Parts, first: np.ndarray, length: int, start: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Chains of groups side by side: chain c is first[c], ..., first[c] + length - 1, with start prices for its first states.

    Gives the least price for each last state, and for each step the best state before each state.
    """
    cost, back = start, np.zeros((length, *start.shape), dtype=np.int16)
    for i in range(1, length):
        both = cost[..., :, None] + parts.price(first + i - 1, first + i)
        back[i] = both.argmin(axis=-2)
        cost = np.take_along_axis(both, back[i][..., None, :].astype(np.int64), axis=-2)[..., 0, :]
    return cost, back


def _trace(back: np.ndarray, last: np.ndarray) -> np.ndarray:
    """States of each chain (length x chains), from the last ones back."""
    states = np.empty((len(back), len(last)), dtype=np.int64)
    states[-1] = last
    for i in range(len(back) - 1, 0, -1):
        states[i - 1] = back[i][np.arange(len(last)), states[i]]
    return states


@cache
def _network(n: int) -> tuple[tuple[int, int], ...]:
    """Comparisons that sort n rows (odd-even merging)."""
    out, p = [], 1
    while p < n:
        k = p
        while k:
            out += [(i + j, i + j + k) for j in range(k % p, n - k, 2 * k) for i in range(min(k, n - j - k)) if (i + j) // (2 * p) == (i + j + k) // (2 * p)]
            k //= 2
        p *= 2
    return tuple(out)


class _Segment:
    """Groups laid out as (length x lam + 1 x chains): each one's counters from the greatest down, then a 0.

    A counter that isn't used sorts last and counts nowhere. The states of a group are 0..lam, in which the so many
    greatest go left and the rest right, and lam + 1..2 lam - 1, in which 1..lam - 1 greatest go right.
    """

    def __init__(self, groups: np.ndarray, used: np.ndarray | None, length: int) -> None:
        lam = groups.shape[1]
        self.lam, self.tag = lam, 1 << (lam - 1).bit_length()
        ranked = np.empty((length, lam + 1, len(groups) // length))
        shape = (-1, length, lam)
        ranked[:, :lam] = groups.reshape(shape).transpose(1, 2, 0)
        if used is not None:
            ranked[:, :lam][~used.reshape(shape).transpose(1, 2, 0)] = -1
        ranked[:, :lam] *= self.tag
        ranked[:, :lam] += (self.tag - 1 - np.arange(lam))[:, None]
        ranked[:, lam] = 0
        self.placed = ranked[:, :lam].copy()
        spare = np.empty_like(ranked[:, 0])
        for i, j in _network(lam):
            np.minimum(ranked[:, i], ranked[:, j], out=spare)
            np.maximum(ranked[:, i], ranked[:, j], out=ranked[:, i])
            ranked[:, j] = spare
        self.ranked = ranked
        value = np.floor(ranked / self.tag)
        if used is None:
            cut = np.arange(lam + 1.0)[:, None]
            self.upper, self.lower = [cut] * length, [lam - cut] * length
        else:
            many = (value[:, :lam] >= 0).sum(axis=1, dtype=np.float64)[:, None]
            self.upper = np.minimum(np.arange(lam + 1.0)[:, None], many)
            self.lower = many - self.upper
            np.maximum(value, 0, out=value)
        self.value = value

    def chains(self, i: int, columns: slice, scale: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        upper, lower = self.upper[i], self.lower[i]
        if upper.shape[1] > 1:
            upper, lower = upper[:, columns], lower[:, columns]
        return self.value[i][:, columns] * scale, upper, lower

    def split(self, states: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Indicators (length x lam x chains) of the groups in these states (length x chains), and the greatest counter and
        the number of counters that go left, and right (4 x length x chains)."""
        right = states > self.lam
        cut = np.where(right, states - self.lam, states)
        pick = lambda x, k: np.take_along_axis(x, k[:, None], axis=1)[:, 0]
        least = np.where(cut > 0, pick(self.ranked, np.maximum(cut - 1, 0)), np.inf)
        inds = (self.placed >= least[:, None]) == right[:, None]
        high, low = np.where(cut > 0, self.value[:, 0], 0), pick(self.value, cut)
        if isinstance(self.upper, list):
            many, few = cut, self.lam - cut
        else:
            many, few = pick(self.upper, cut), pick(self.lower, cut)
        return inds.view(np.int8), np.stack([np.where(right, low, high), np.where(right, few, many), np.where(right, high, low), np.where(right, many, few)])


class _Steps:
    """Advances chains by a group. Its arrays are made once: a step touches little memory, and always the same."""

    def __init__(self, lam: int, chains: int, scale: int) -> None:
        self.lam, self.scale = lam, scale
        self.wide = np.empty((lam + 1, lam, chains))
        self.crossed, self.inner = np.empty((lam + 1, max(lam - 1, 0), chains)), np.empty((max(lam - 1, 0), max(lam - 1, 0), chains))
        self.row, self.best, self.least = np.empty((lam + 1, chains)), np.empty((2 * lam, chains)), np.empty((lam, chains))
        self.tags = np.arange(2.0 * lam)[:, None]

    def __call__(self, cost: np.ndarray, last: tuple, now: tuple) -> tuple[np.ndarray, np.ndarray]:
        """From the least price of each state of the groups `last`, that of each state of the groups `now`, and the state
        before it. Prices are multiples of scale; the least significant part of a sum names the state it comes from."""
        (y, yu, yl), (x, xu, xl) = last, now
        lam, best, row, each = self.lam, self.best, self.row, self.wide
        left, right = cost[: lam + 1], cost[lam + 1 :]
        np.multiply(y, yl, out=row)
        row += left
        np.minimum.reduce(row, axis=0, out=best[0])
        top = np.maximum(y, x[0])
        np.multiply(top, yl, out=row)
        row += left
        np.multiply(top[:, None], xu[None, 1:], out=each)
        each += row[:, None]
        np.minimum.reduce(each, axis=0, out=best[1 : lam + 1])
        if lam > 1:
            few, least = row[: lam - 1], self.least
            np.multiply(y[0], yu[1:lam], out=few)
            few += right
            np.minimum.reduce(few, axis=0, out=least[0])
            np.minimum(best[0], least[0], out=best[0])
            both = np.maximum(y[0], x[0])
            np.multiply(both, yu[1:lam], out=few)
            few += right
            np.minimum.reduce(few, axis=0, out=least[0])
            np.multiply(both, xu[1:], out=row[:lam])
            row[:lam] += least[0]
            np.minimum(best[1 : lam + 1], row[:lam], out=best[1 : lam + 1])
            each = self.crossed
            np.maximum(y[:, None], x[None, 1:lam], out=each)
            each *= yl[:, None] + xl[None, 1:lam]
            each += left[:, None]
            np.minimum.reduce(each, axis=0, out=best[lam + 1 :])
            top, each = np.maximum(y[0], x[1:lam]), self.inner
            np.multiply(top[None], yu[1:lam, None], out=each)
            each += right[:, None]
            np.minimum.reduce(each, axis=0, out=least[: lam - 1])
            top *= xl[1:lam]
            top += least[: lam - 1]
            np.minimum(best[lam + 1 :], top, out=best[lam + 1 :])
        price = best * (1 / self.scale)
        np.floor(price, out=price)
        price *= self.scale
        best -= price
        back = best.astype(np.uint8 if self.scale <= 256 else np.uint16)
        price -= price[0].copy()
        price += self.tags
        return price, back


_LENGTH, _OVERLAP, _CHAINS = 256, 24, 512


def optimal(counters: np.ndarray, lam: int, ignore_zero: bool = False, length: int = _LENGTH, chains: int = _CHAINS):
    """(indicators, representatives, error) of the assignment to two neighbouring clusters with the least total error.

    The chain of groups is cut into stretches of `length`, so many of which are solved side by side. Each begins some
    groups early, without prices. Where the prices it has when it gets to its own groups differ from those that the
    stretch before it ends with by a constant only, its choices are the true ones; the others, which are rare, are
    solved again from the true prices. Of ways with the least error, the one with the lower states from the end back.
    """
    counters = np.asarray(counters)
    real = groups_of(len(counters), lam)
    length = max(1, min(length, real))
    blocks = -(-real // length)
    chains = min(chains, blocks)
    early, scale, states = min(_OVERLAP, length), 1 << (2 * lam - 1).bit_length(), 2 * lam
    if counters.size and float(counters.max()) * 2 * lam * scale >= 2**51:
        raise ValueError("these counters are too large for the prices to be exact")

    def segment(first: int, last: int) -> _Segment:
        """The groups of blocks first..last - 1; those before the first and after the last one are empty."""
        lo, hi = first * length * lam, last * length * lam
        some = counters[max(0, lo) : max(0, hi)]
        groups, used = np.zeros(hi - lo), np.zeros(hi - lo, dtype=bool)
        at = max(0, -lo)
        groups[at : at + len(some)] = some
        used[at : at + len(some)] = some != 0 if ignore_zero else True
        return _Segment(groups.reshape(-1, lam), None if used.all() else used.reshape(-1, lam), length)

    def solve(seg: _Segment, cost: np.ndarray, own: slice, before: slice, warm: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(prices before the own groups, prices at their end, steps back)."""
        back = np.empty((length, states, cost.shape[1]), dtype=np.uint8 if scale <= 256 else np.uint16)
        advance = _Steps(lam, cost.shape[1], scale)
        if warm:
            for i in range(length - early + 1, length):
                cost, _ = advance(cost, seg.chains(i - 1, before, scale), seg.chains(i, before, scale))
        begin, last = cost, seg.chains(length - 1, before, scale)
        for i in range(length):
            now = seg.chains(i, own, scale)
            cost, back[i] = advance(cost, last, now)
            last = now
        return begin, cost, back

    none = np.arange(states, dtype=np.float64)[:, None]
    begins, ends, backs = [], [], []
    for at in range(0, blocks, chains):
        n = min(chains, blocks - at)
        begin, end, back = solve(segment(at - 1, at + n), np.repeat(none, n, axis=1), slice(1, n + 1), slice(0, n), True)
        begins.append(begin), ends.append(end), backs.append(back)
    begin, end = np.concatenate(begins, axis=1), np.concatenate(ends, axis=1)
    wrong = set(np.flatnonzero((begin[:, 1:] != end[:, :-1]).any(axis=0)) + 1)
    while wrong:
        k = min(wrong)
        wrong.remove(k)
        if (begin[:, k] != end[:, k - 1]).any():
            begin[:, k] = end[:, k - 1]
            _, again, backs[k // chains][:, :, k % chains : k % chains + 1] = solve(segment(k - 1, k + 1), end[:, k - 1 : k], slice(1, 2), slice(0, 1), False)
            if k + 1 < blocks and (again[:, 0] != end[:, k]).any():
                wrong.add(k + 1)
            end[:, k] = again[:, 0]
    tail = segment(blocks - 1, blocks)
    value, upper, lower = tail.chains(length - 1, slice(0, 1), scale)
    closing = np.concatenate([value * lower, value[0] * upper[1:lam]])
    state = int((end[:, -1] - none[:, 0] + closing[:, 0]).argmin())
    chosen = np.empty(blocks, dtype=np.int64)
    for at in range(len(backs) - 1, -1, -1):
        back = backs[at]
        start = np.repeat(np.arange(states)[:, None], back.shape[2], axis=1)
        for i in range(length - 1, -1, -1):
            start = np.take_along_axis(back[i], start, axis=0)
        for k in range(back.shape[2] - 1, -1, -1):
            chosen[at * chains + k] = state
            state = int(start[state, k])
    out = np.empty((blocks * length, lam), dtype=np.int8)
    sides = np.empty((4, blocks * length))
    for at, back in enumerate(backs):
        first, n = at * chains, back.shape[2]
        seg, state, every = segment(first, first + n), chosen[first : first + n], np.arange(n)
        taken = np.empty((length, n), dtype=np.int64)
        for i in range(length - 1, -1, -1):
            taken[i] = state
            state = back[i][state, every]
        inds, side = seg.split(taken)
        out[first * length : (first + n) * length] = inds.transpose(2, 0, 1).reshape(-1, lam)
        sides[:, first * length : (first + n) * length] = side.transpose(0, 2, 1).reshape(4, -1)
    left_max, left_n, right_max, right_n = sides[:, :real]
    reps = np.maximum(np.r_[left_max, 0], np.r_[0, right_max])
    held = np.r_[left_n, 0] + np.r_[0, right_n]
    indicators = out.reshape(-1)[: len(counters)]
    if ignore_zero:
        indicators[counters == 0] = 0
    error = int((reps * held).sum()) - int(counters.sum())
    return indicators, reps, error


_NEVER = np.int64(1) << 60


def block_prices(parts: Parts, first: np.ndarray, length: int) -> np.ndarray:
    """(blocks x states x states): the least price within each block between a first and a last state."""
    s = parts.left_max.shape[1]
    start = np.broadcast_to(np.where(np.eye(s, dtype=bool), 0, _NEVER), (len(first), s, s))
    cost = start
    for i in range(1, length):
        step = parts.price(first + i - 1, first + i)
        cost = (cost[:, :, :, None] + step[:, None, :, :]).min(axis=2)
    return cost


def border_states(inner: np.ndarray, between: np.ndarray, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
    """(blocks x 2): the first and last state of each block on the cheapest way through all of them."""
    cost, ways = begin, []
    for k in range(len(inner)):
        if k:
            both = cost[:, None] + between[k - 1]
            ways.append(both.argmin(axis=0))
            cost = both.min(axis=0)
        both = cost[:, None] + inner[k]
        ways.append(both.argmin(axis=0))
        cost = both.min(axis=0)
    states = [int((cost + end).argmin())]
    for way in reversed(ways):
        states.append(int(way[states[-1]]))
    return np.array(states[::-1]).reshape(-1, 2)


def by_enumeration(counters: np.ndarray, lam: int, ignore_zero: bool = False) -> int:
    """The least total error, from all 2^lam splits of every group; for lam up to 6."""
    if lam > 6:
        raise ValueError("enumeration is for lam up to 6")
    groups, exists = grouped(np.asarray(counters, dtype=np.int64), lam)
    used = exists & (groups != 0) if ignore_zero else exists
    splits = np.array(list(product([0, 1], repeat=lam)), dtype=bool)

    def part(g: int, side: bool) -> tuple[np.ndarray, np.ndarray]:
        here = (splits == side) & used[g]
        return np.where(here, groups[g], 0).max(axis=1), here.sum(axis=1)

    largest, count = part(0, False)
    cost = largest * count
    for g in range(1, len(groups)):
        (ra, rn), (la, ln) = part(g - 1, True), part(g, False)
        cost = (cost[:, None] + np.maximum(ra[:, None], la[None]) * (rn[:, None] + ln[None])).min(axis=0)
    largest, count = part(len(groups) - 1, True)
    return int((cost + largest * count).min() - groups[used].sum())


def cluster_sorted(values: list[int], k: int) -> int:
    """The least total error of k clusters of integers, each represented by its greatest: segments of the sorted values."""
    v = sorted(values)
    cost = [[0] + [float("inf")] * len(v)]
    for _ in range(k):
        last = cost[-1]
        cost.append([0] + [min(last[i] + sum(v[j - 1] - x for x in v[i:j]) for i in range(j)) for j in range(1, len(v) + 1)])
    return int(min(c[-1] for c in cost[1:]))
