"""Array kernels: values are (n, m) matrices with one row for each series and one column for each timestamp."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

CELL = 1 << 22  # comparisons held at a time


def dominated(targets: np.ndarray, sources: np.ndarray) -> np.ndarray:
    """Which targets some source dominates."""
    out = np.zeros(len(targets), dtype=bool)
    if not len(sources) or not len(targets):
        return out
    step = max(1, CELL // max(1, len(sources)))
    for k in range(0, len(targets), step):
        t = targets[k : k + step]
        ge = np.ones((len(t), len(sources)), dtype=bool)
        gt = np.zeros_like(ge)
        for c in range(targets.shape[1]):
            a, b = sources[None, :, c], t[:, c, None]
            ge &= a >= b
            gt |= a > b
        out[k : k + step] = (ge & gt).any(axis=1)
    return out


def first_dominator(targets: np.ndarray, sources: np.ndarray, allowed: np.ndarray | None = None) -> np.ndarray:
    """For each target the number of the dominating source of the largest sum, or -1. allowed: (targets, sources) pairs worth a test."""
    out = np.full(len(targets), -1)
    if not len(sources) or not len(targets):
        return out
    order = np.argsort(-sources.sum(axis=1, dtype=float), kind="stable")
    sources = sources[order]
    step = max(1, CELL // len(sources))
    for k in range(0, len(targets), step):
        t = targets[k : k + step]
        ge = np.ones((len(t), len(sources)), dtype=bool) if allowed is None else allowed[k : k + step][:, order].copy()
        gt = np.zeros_like(ge)
        for c in range(targets.shape[1]):
            a, b = sources[None, :, c], t[:, c, None]
            ge &= a >= b
            gt |= a > b
        hit = ge & gt
        out[k : k + step] = np.where(hit.any(axis=1), order[hit.argmax(axis=1)], -1)
    return out


def presort(values: np.ndarray) -> np.ndarray:
    """An order in which a dominator always comes first: by sum, then by the values themselves, descending.

    Sums that round to the same number are told apart by the values, so the order holds for floats.
    """
    sums = values.sum(axis=1, dtype=values.dtype if values.dtype.kind == "f" else np.float64)
    return np.lexsort([*(-values[:, c] for c in range(values.shape[1] - 1, -1, -1)), -sums])


@dataclass
class Counters:
    examined: int = 0
    tests: int = 0
    removed: int = 0
    pairs_skipped: int = 0
    extra: dict = field(default_factory=dict)


def sort_filter(values: np.ndarray, counters: Counters | None = None, block: int = 256) -> np.ndarray:
    """Rows of the skyline by sort-filter: in presorted order a row need only pass those already accepted."""
    if not len(values):
        return np.empty(0, dtype=np.int64)
    order = presort(values)
    kept = np.empty((0, values.shape[1]), dtype=values.dtype)
    ids: list[int] = []
    for k in range(0, len(order), block):
        rows = order[k : k + block]
        part = values[rows]
        if counters:
            counters.examined += len(rows)
            counters.tests += len(rows) * len(kept)
        alive = ~dominated(part, kept)
        rows, part = rows[alive], part[alive]
        alive = ~dominated(part, part)
        kept = np.concatenate([kept, part[alive]])
        ids += rows[alive].tolist()
    return np.array(sorted(ids), dtype=np.int64)


def ordered_scan(values: np.ndarray, greatest: np.ndarray, least: np.ndarray, counters: Counters | None = None) -> np.ndarray:
    """Rows of the skyline by a scan in falling order of `greatest`, which ends when every further row lies below some candidate's least value.

    greatest: each row's maximum over the base window (or the interval, a tighter bound); least: its minimum on the interval. The order
    says nothing of the interval itself, so a new candidate may push out older ones.
    """
    order = np.argsort(-greatest, kind="stable")
    candidates = np.empty(0, dtype=np.int64)
    floor = None
    for r in order.tolist():
        if floor is not None and floor > greatest[r]:
            break
        if counters:
            counters.examined += 1
            counters.tests += 2 * len(candidates)
        row, others = values[r], values[candidates]
        diff_ge, diff_le = (others >= row).all(axis=1), (others <= row).all(axis=1)
        if (diff_ge & ~diff_le).any():
            continue
        beaten = diff_le & ~diff_ge
        if counters:
            counters.removed += int(beaten.sum())
        candidates = np.append(candidates[~beaten], r)
        floor = max(floor, least[r]) if floor is not None else least[r]
    return np.sort(candidates)


def divide_conquer(values: np.ndarray, leaf: int = 64) -> np.ndarray:
    """Rows of the skyline: split at the median of a timestamp, solve both halves, let the upper filter the lower."""

    def solve(rows: np.ndarray, c: int) -> np.ndarray:
        for turn in range(values.shape[1]) if len(rows) > leaf else ():
            column = values[rows, (c + turn) % values.shape[1]]
            high = column > np.median(column)
            if not high.any():
                high = column >= column.max()
            if high.all():
                continue
            upper, lower = solve(rows[high], c + turn + 1), solve(rows[~high], c + turn + 1)
            return np.concatenate([upper, lower[~dominated(values[lower], values[upper])]])
        return rows[~dominated(values[rows], values[rows])]

    return np.sort(solve(np.arange(len(values)), 0)) if len(values) else np.empty(0, dtype=np.int64)


def unblocked(targets: np.ndarray, sources: np.ndarray) -> np.ndarray:
    """(targets, m) flags: column k is set if no source dominates the target on [k:m-1]; the last column is the newest timestamp.

    Going back in time, a pair stays alive while the source is at least the target everywhere so far, and blocks once it was greater somewhere;
    what is learnt at one left end serves all further ones.
    """
    n, m = targets.shape
    out = np.ones((n, m), dtype=bool)
    if not len(sources):
        return out
    step = max(1, CELL // len(sources))
    for b in range(0, n, step):
        t = targets[b : b + step]
        alive = np.ones((len(t), len(sources)), dtype=bool)
        strict = np.zeros_like(alive)
        for k in range(m - 1, -1, -1):
            a, v = sources[None, :, k], t[:, k, None]
            alive &= a >= v
            strict |= a > v
            out[b : b + step, k] = ~(alive & strict).any(axis=1)
            if not alive.any():
                break
    return out


def first_levels(free: np.ndarray) -> np.ndarray:
    """The largest unblocked left end of each row, or -1."""
    m = free.shape[1]
    return np.where(free.any(axis=1), m - 1 - free[:, ::-1].argmax(axis=1), -1)


def shared_path(values: np.ndarray, counters: Counters | None = None, leaf: int = 32) -> np.ndarray:
    """Levels of a path of nested intervals by shared divide and conquer.

    The intervals [k:m-1] are treated from the shortest on. Series lie in cells that are split at the median of the timestamp at hand; a
    pair of cells is given up for good once every member of the one lies below every member of the other at some timestamp, since it
    cannot dominate on any longer interval. Only series without a level are tested, against members of all cells that remain
    (a series that has its level still dominates others). Survivors take the level, losers go on to the next.
    """
    n, m = values.shape
    level = np.full(n, -1)
    if not n:
        return level
    cells = [np.arange(n)]
    meets = np.ones((1, 1), dtype=bool)  # meets[a, b]: members of a may dominate members of b
    active = np.ones(n, dtype=bool)
    for k in range(m - 1, -1, -1):
        split, parent = [], []
        for c, rows in enumerate(cells):
            column = values[rows, k]
            if len(rows) > leaf and (high := column > np.median(column)).any():
                split += [rows[high], rows[~high]]
                parent += [c, c]
            else:
                split.append(rows)
                parent.append(c)
        cells = split
        meets = meets[np.ix_(parent, parent)]
        top = np.array([values[rows, k].max() for rows in cells])
        low = np.array([values[rows, k].min() for rows in cells])
        meets &= top[:, None] >= low[None, :]
        for b, rows in enumerate(cells):
            own = rows[active[rows]]
            if not len(own):
                continue
            lost = np.zeros(len(own), dtype=bool)
            for a in np.flatnonzero(meets[:, b]):
                if counters:
                    counters.tests += int((~lost).sum()) * len(cells[a])
                lost[~lost] = dominated(values[own[~lost], k:], values[cells[a], k:])
                if lost.all():
                    break
            if counters:
                counters.pairs_skipped += int((~meets[:, b]).sum())
            won = own[~lost]
            level[won] = k
        active = level < 0
        if not active.any():
            break
    return level


def path_members(values: np.ndarray) -> np.ndarray:
    """The rows that can be in any skyline of the path: the skyline of the whole, and rows that a member dominates while tying with it at the newest timestamp."""
    if not len(values):
        return np.empty(0, dtype=np.int64)
    near = np.flatnonzero(values.max(axis=1) >= values.min(axis=1).max())
    sky = near[sort_filter(values[near])]
    rest = np.setdiff1d(np.flatnonzero(np.isin(values[:, -1], values[sky, -1])), sky, assume_unique=True)
    lost = np.zeros(len(rest), dtype=bool)
    for v in np.unique(values[rest, -1]):
        own = values[rest, -1] == v
        lost[own] = dominated(values[rest[own]], values[sky[values[sky, -1] == v]])
    return np.union1d(sky, rest[lost])


def reduced_path(values: np.ndarray, counters: Counters | None = None) -> np.ndarray:
    """Levels by shared divide and conquer over the few rows that can have one."""
    level = np.full(len(values), -1)
    rows = path_members(values)
    if len(rows):
        level[rows] = shared_path(values[rows], counters)
    return level


def levels_one_by_one(values: np.ndarray) -> np.ndarray:
    """The same levels with a divide and conquer of its own for every interval: nothing is shared."""
    n, m = values.shape
    level = np.full(n, -1)
    for k in range(m - 1, -1, -1):
        sky = divide_conquer(values[:, k:])
        sky = sky[level[sky] < 0]
        level[sky] = k
    return level
