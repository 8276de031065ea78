"""Costs and lower bounds of blocks in numpy, in whole numbers. Used by all back-ends of the search."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd

from ..spec import BLANK_ALL, BLANK_VIOLATORS, CLASSIFY, DISCERN, DROP_ALL, DROP_MINIMUM, LEGAL, LOSS, NONE

#: Cost of what is not allowed; sums of a few stay in 64 bits.
NEVER = np.int64(1) << 60


@dataclass(frozen=True)
class Task:
    """Everything about a search but the cells: thresholds by sensitive code, scheme, metric, sizes."""

    num: np.ndarray
    den: np.ndarray
    scheme: str
    metric: str
    rows: int
    attributes: int
    scale: int
    n_classes: int
    bound_mode: str = "safe"

    def __post_init__(self):
        if self.scheme not in LEGAL[self.metric]:
            raise ValueError(f"{self.metric} is not defined for {self.scheme}")
        if self.rows * max(1, self.unit) >= 1 << 60:
            raise OverflowError("costs leave 64 bits; use the wave back-end")
        if len(self.den) and self.rows.bit_length() + int(max(self.den)).bit_length() > 62:
            # counts times such thresholds leave 64 bits
            for name in ("num", "den"):
                object.__setattr__(self, name, getattr(self, name).astype(object))

    @staticmethod
    def fits(rows: int, attributes: int, scale: int, metric: str) -> bool:
        """Whether costs of so many rows stay in 64 bits."""
        return rows * max(1, {LOSS: 2 * attributes * scale, DISCERN: rows}.get(metric, 1)) < 1 << 60

    @property
    def unit(self) -> int:
        if self.metric == LOSS:
            return self.attributes * self.scale * (1 if self.scheme in (BLANK_VIOLATORS, BLANK_ALL) else 2)
        return self.rows if self.metric == DISCERN else 1


def counts_by(block: np.ndarray, k: int, code: np.ndarray, width: int, cnt: np.ndarray) -> np.ndarray:
    """k x width matrix of summed counts, exact."""
    return np.bincount(block * width + code, cnt, k * width).astype(np.int64).reshape(k, width)


def violating(hist: np.ndarray, task: Task, n: np.ndarray | None = None) -> np.ndarray:
    """`n` are the rows of each block, if known."""
    n = (hist.sum(1) if n is None else n)[:, None]
    # products are quicker than a division for each value
    over = hist > allowed(n, task) if same_shares(task) else hist * task.den > task.num * n
    return over.astype(bool)


def same_shares(task: Task) -> bool:
    return bool(len(task.den)) and bool((task.num == task.num[0]).all() and (task.den == task.den[0]).all())


def allowed(n: np.ndarray, task: Task) -> np.ndarray:
    """Most rows of each value in blocks of n rows (a column); one column where all values have the same threshold."""
    num, den = (task.num[:1], task.den[:1]) if same_shares(task) else (task.num, task.den)
    return num * n // den


def most_of(columns: np.ndarray) -> np.ndarray:
    """Largest of each row: column by column where these are few, as numpy is slow on short rows."""
    if not 0 < columns.shape[1] <= 16:
        return columns.max(1)
    out = columns[:, 0].copy()
    for c in range(1, columns.shape[1]):
        np.maximum(out, columns[:, c], out=out)
    return out


def combined(key: np.ndarray, code: np.ndarray, width: int) -> np.ndarray:
    """One number for both; numbered anew before it could leave 64 bits."""
    if len(key) and int(key.max()) + 1 > (1 << 62) // max(1, width):
        key = np.unique(key, return_inverse=True)[1]
    return key * width + code


def numbered(key: np.ndarray) -> tuple[int, np.ndarray]:
    """(how many different keys, a number below that for each): by a table where keys are small, else by hashing."""
    if len(key) and int(key.max()) < 8 * len(key) + 4096:
        seen = np.zeros(int(key.max()) + 1, dtype=bool)
        seen[key] = True
        number = np.cumsum(seen)
        return int(number[-1]), number[key] - 1
    number, unique = pd.factorize(key)
    return len(unique), number


@dataclass(frozen=True)
class Statistics:
    """What costs and bounds of blocks share: counts by value, rows, violating values, and how many rows of each value go
    for minimum deletion."""

    hist: np.ndarray
    n: np.ndarray
    bad: np.ndarray
    any_bad: np.ndarray
    gone: np.ndarray | None


def statistics(block: np.ndarray, k: int, sa: np.ndarray, cnt: np.ndarray, task: Task) -> Statistics:
    return statistics_of(counts_by(block, k, sa, len(task.num), cnt), task)


def statistics_of(hist: np.ndarray, task: Task) -> Statistics:
    n = hist.sum(1)
    bad = violating(hist, task, n)
    any_bad, gone = bad.any(1), None
    if task.scheme in (DROP_MINIMUM, DROP_ALL):
        gone = np.zeros_like(hist)
        if any_bad.any():
            gone[any_bad] = hist[any_bad] - keep(hist[any_bad], task)
    return Statistics(hist, n, bad, any_bad, gone)


def keep(hist: np.ndarray, task: Task) -> np.ndarray:
    """Largest counts of each row within their shares of the row's sum; rows that no longer change are left out."""
    out = hist.astype(np.int64)
    rows = np.arange(len(out))
    kept = full = hist
    while len(rows):
        now = np.minimum(full, allowed(kept.sum(1, keepdims=True), task)).astype(np.int64)
        moved = np.flatnonzero((now != kept).any(1))
        out[rows] = now
        rows, kept, full = rows[moved], now[moved], full[moved]
    return out


@dataclass(frozen=True)
class Summary:
    """What stays of a block's counts once they are read: rows, whether a value violates, rows that the scheme suppresses,
    and the least that cuts below must suppress."""

    n: np.ndarray
    any_bad: np.ndarray
    gone: np.ndarray
    least: np.ndarray

    def of(self, ids: np.ndarray) -> Summary:
        return Summary(self.n[ids], self.any_bad[ids], self.gone[ids], self.least[ids])


def summary(known: Statistics, task: Task) -> Summary:
    hist, n = known.hist, known.n
    none = np.zeros(len(n), dtype=np.int64)
    if task.scheme == NONE:
        return Summary(n, known.any_bad, none, none)
    if task.scheme in (BLANK_VIOLATORS, BLANK_ALL):
        over = hist * task.den - task.num * n[:, None]
        least = np.where(over > 0, -(-over // np.maximum(task.den - task.num, 1)), 0).astype(np.int64).sum(1)
        return Summary(n, known.any_bad, (hist * known.bad).sum(1) if task.scheme == BLANK_VIOLATORS else np.where(known.any_bad, n, 0), least)
    least = known.gone.sum(1)
    return Summary(n, known.any_bad, least if task.scheme == DROP_MINIMUM else np.where(known.any_bad, n, 0), least)


def priced(s: Summary, row_weight: np.ndarray | None, largest: np.ndarray | None, task: Task) -> np.ndarray:
    """Costs of blocks; `largest` is the largest class of what stays (CLASSIFY), `row_weight` a row's LOSS."""
    stays = s.n - s.gone
    if task.metric == LOSS:
        gen = (s.n if task.scheme in (BLANK_VIOLATORS, BLANK_ALL) else stays) * row_weight
    elif task.metric == DISCERN:
        gen = stays * stays
    else:
        gen = stays - np.where(stays > 0, largest, 0)
    cost = gen + s.gone * task.unit
    return np.where(s.any_bad, NEVER, cost) if task.scheme == NONE else cost


def block_costs(block: np.ndarray, k: int, sa: np.ndarray, cls: np.ndarray, cnt: np.ndarray, weight: np.ndarray, task: Task, known: Statistics | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(cost, suppressed) of each of k blocks; weight is a row's LOSS in its block."""
    known = statistics(block, k, sa, cnt, task) if known is None else known
    s = summary(known, task)
    row_weight = largest = None
    if task.metric == LOSS:
        row_weight = np.zeros(k, dtype=np.int64)
        row_weight[block] = weight
    elif task.metric == CLASSIFY:
        largest = counts_by(block, k, cls, task.n_classes, cnt).max(1)
        if task.scheme == DROP_MINIMUM and (s.gone > 0).any():
            largest = largest_after(block, k, sa, cls, cnt, known.gone, largest, task)
    return priced(s, row_weight, largest, task), s.gone


def largest_after(block, k, sa, cls, cnt, gone, largest, task):
    """Largest class when of each value minority classes go first, by label."""
    some = np.flatnonzero(gone.sum(1) > 0)
    place = np.full(k, -1)
    place[some] = np.arange(len(some))
    inside = place[block] >= 0
    s, c = len(task.num), task.n_classes
    full = np.bincount((place[block[inside]] * s + sa[inside]) * c + cls[inside], cnt[inside], len(some) * s * c).astype(np.int64).reshape(len(some), s, c)
    major = full.sum(1).argmax(1)
    left = gone[some].copy()
    kept = np.zeros((len(some), c), dtype=np.int64)
    for label in range(c):
        counts = np.where((major == label)[:, None], 0, full[:, :, label])
        out = np.minimum(left, counts)
        left -= out
        kept[:, label] += (counts - out).sum(1)
    lines = np.arange(len(some))
    kept[lines, major] += (full[lines, :, major] - left).sum(1)
    largest = largest.copy()
    largest[some] = kept.max(1)
    return largest


def levelled(sizes: np.ndarray, x: int) -> int:
    """Least sum of squares of x survivors when the largest sizes are lowered first."""
    away = int(sizes.sum()) - x
    if away <= 0:
        return int((sizes * sizes).sum())
    ordered = np.sort(sizes)[::-1].astype(object)
    total = 0
    for i in range(1, len(ordered) + 1):
        total += ordered[i - 1]
        below = ordered[i] if i < len(ordered) else 0
        if total - i * below >= away:
            flat, more = divmod(int(total - away), i)
            return int(more * (flat + 1) ** 2 + (i - more) * flat**2 + sum(int(v) ** 2 for v in ordered[i:]))
    return 0


def safe_drop_bound(sizes: np.ndarray, d: int, rows: int) -> int:
    """Least cost of dropping some D >= d rows and levelling the rest, for costs that deletions lower: convex in D."""
    n = int(sizes.sum())
    low, high = d, n
    if int(sizes.max()) * 2 <= rows:
        return d * rows + levelled(sizes, n - d)
    while high - low > 2:
        a, b = low + (high - low) // 3, high - (high - low) // 3
        if a * rows + levelled(sizes, n - a) <= b * rows + levelled(sizes, n - b):
            high = b
        else:
            low = a
    return min(x * rows + levelled(sizes, n - x) for x in range(low, high + 1))


def bounds_of_parts(owner: np.ndarray, k: int, sizes: np.ndarray, weight: np.ndarray | None, largest: np.ndarray | None, s: Summary, costs: np.ndarray | None, task: Task) -> np.ndarray:
    """Lower bound of each of k blocks from the parts that the subtree's finest cut makes: the block of each part, its
    rows, a row's LOSS in it, its largest class. `costs` are the blocks' costs (not needed for LOSS)."""
    scheme, metric = task.scheme, task.metric
    gen = summed(owner, sizes * (weight if metric == LOSS else sizes) if metric != CLASSIFY else sizes - largest, k)
    if scheme == NONE:
        return np.where(s.any_bad, NEVER, gen)
    # a block that the finest cut leaves whole has its true cost there
    whole = np.bincount(owner, minlength=k) == 1
    if scheme in (BLANK_VIOLATORS, BLANK_ALL):
        out = gen + s.least * task.unit
    elif metric == CLASSIFY:
        out = np.maximum(s.least, gen)
    elif metric == DISCERN and scheme == DROP_MINIMUM and task.bound_mode != "safe":
        out = np.maximum(s.least * task.unit, gen)
    else:
        out = gen.copy()
        some = (s.least > 0) & ~whole
        if metric == DISCERN and scheme == DROP_MINIMUM:
            wide = np.zeros(k, dtype=np.int64)
            np.maximum.at(wide, owner, sizes)
            some |= (2 * wide > task.rows) & ~whole
        if some.any():
            place = np.cumsum(some) - 1
            mine = some[owner]
            part_owner, part_sizes = place[owner[mine]], sizes[mine]
            at, n_some = np.flatnonzero(some), int(some.sum())
            if metric == DISCERN and scheme == DROP_MINIMUM:
                order = np.argsort(part_owner, kind="stable")
                cuts = np.searchsorted(part_owner[order], np.arange(n_some + 1))
                for j, i in enumerate(at):
                    out[i] = safe_drop_bound(part_sizes[order[cuts[j] : cuts[j + 1]]], int(s.least[i]), task.rows)
            else:
                row_cost = weight[mine] if metric == LOSS else part_sizes
                out[at] = s.least[at] * task.unit + _cheapest(part_owner, row_cost, part_sizes, (s.n - s.least)[at], n_some)
    if whole.any():
        if metric == LOSS:
            row_weight = np.zeros(k, dtype=np.int64)
            row_weight[owner] = weight
            costs = priced(s, row_weight, None, task)
        out = np.where(whole, costs, out)
    return out


def summed(owner: np.ndarray, values: np.ndarray, k: int) -> np.ndarray:
    """Sums by owner, exact: floating sums only where they are whole numbers below 2^53."""
    if len(values) and int(values.max()) < (1 << 53) // len(values):
        return np.bincount(owner, values, k).astype(np.int64)
    return _sum_by(owner, values, k)


def _sum_by(owner, values, k):
    out = np.zeros(k, dtype=np.int64)
    np.add.at(out, owner, values)
    return out


def _cheapest(owner, row_cost, sizes, room, k):
    """Sum of the `room` smallest row costs of each block."""
    order = np.lexsort((row_cost, owner))
    o, c, s = owner[order], row_cost[order], sizes[order]
    total = np.cumsum(s)
    first = np.searchsorted(o, np.arange(k))
    before = total - s - np.where(first[o] > 0, total[first[o] - 1], 0)
    return _sum_by(o, np.clip(room[o] - before, 0, s) * c, k)
