"""The combinatorial part of the exact search, over the candidates of one query, in numpy.

Objects are numbered by falling closeness to the query.  For each possible farthest member (owner) of
the ring, the pairs that can be farthest apart are tried in ascending order within the window that the
triangle inequality and the best known cost leave; the first pair that closes to a cover settles the
owner.  Under the diameter an owner is first tried as the end of the diameter itself, against the query.

With all prunings ("reach" among them) owners are tried in the order of the least that their nearest holders let a
set cost, and an owner's shortest cover is grown holder by holder under the best known cost: the same cost, without pairs.
"""

from __future__ import annotations

import heapq
import time
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Candidates up to which all distances of an owner's search are kept as a matrix; above, rows are made as they are asked for.
DENSE = 1_024
#: Distances that are computed at once where pairs are listed.
CELLS = 2_000_000

#: Prunings that can be switched off one by one.
PRUNINGS = ("ring", "order", "disk", "region", "low", "high", "reach", "incremental")
#: All but the pairs kept across owners, which is another way and not less work for small groups.
DEFAULT = frozenset(PRUNINGS) - {"incremental"}
#: The search by pairs alone, for which each pruning can be counted.
BY_PAIRS = DEFAULT - {"reach"}
EPS = 1e-9

RESULT_TYPE = (
    "query_id long, cost double, members array<long>, query_dist double, pair_dist double, query_owner long, pair_a long, pair_b long, "
    "status string, owners long, pairs long, checks long, covers long, relevant long"
)


class TimeUp(Exception):
    """The group's time limit has passed."""


class Near:
    """Distances between the places in ``among``: ``d[p]``, ``d[p, places]``.  A matrix for few places, else the
    rows of late, so memory grows with the places and not with their square."""

    def __init__(self, g: Group, among: np.ndarray):
        self.x, self.y = g.x[among], g.y[among]
        self.whole = np.hypot(self.x[:, None] - self.x, self.y[:, None] - self.y) if len(among) <= DENSE else None
        self.rows: dict[int, np.ndarray] = {}

    def __len__(self) -> int:
        return len(self.x)

    def __getitem__(self, at):
        if self.whole is not None:
            return self.whole[at]
        if isinstance(at, tuple):
            p, others = at[0], np.asarray(at[1])
            return np.hypot(self.x[others] - self.x[p], self.y[others] - self.y[p])
        row = self.rows.get(at)
        if row is None:
            if len(self.rows) >= 64:
                self.rows.clear()
            row = self.rows[at] = np.hypot(self.x - self.x[at], self.y - self.y[at])
        return row

    def pairs(self, keep) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(p, r, distance) of the pairs p < r that ``keep(p, r, distance)`` lets through, listed in pieces."""
        n, out, p0 = len(self), [], 0
        while p0 < n - 1:
            p1 = min(n - 1, p0 + max(1, CELLS // n))
            p, r = np.nonzero(np.arange(n) > np.arange(p0, p1)[:, None])
            p += p0
            span = np.hypot(self.x[p] - self.x[r], self.y[p] - self.y[r])
            kept = keep(p, r, span)
            out.append((p[kept], r[kept], span[kept]))
            p0 = p1
        none = np.zeros(0, np.int64)
        return tuple(np.concatenate(c) for c in zip(*out, strict=True)) if out else (none, none, np.zeros(0))


@dataclass
class Group:
    """Candidates of one query, by ascending distance; ``full`` is the mask of all its keywords."""

    ids: np.ndarray
    x: np.ndarray
    y: np.ndarray
    dq: np.ndarray
    mask: np.ndarray
    full: int
    a: float = 1.0
    b: float = 1.0
    diameter: bool = False
    time_limit: float | None = None
    until: float | None = None
    counts: dict[str, int] = field(default_factory=lambda: {"owners": 0, "pairs": 0, "checks": 0, "covers": 0})

    @staticmethod
    def of(pdf: pd.DataFrame, kind: str, alpha: float | None, time_limit: float | None = None) -> Group:
        pdf = pdf.sort_values(["dq", "object_id"], kind="stable")
        a, b = (1.0, 1.0) if alpha is None else (alpha, 1.0 - alpha)
        get = lambda c: pdf[c].to_numpy()
        full = (1 << int(pdf["k"].iloc[0])) - 1
        return Group(get("object_id"), get("x"), get("y"), get("dq"), get("mask").astype(np.int64), full, a, b, kind == "diameter", time_limit)

    def tick(self) -> None:
        if self.until is not None and time.monotonic() > self.until:
            raise TimeUp

    def cost(self, dq: float, d: float) -> float:
        return max(dq, d) if self.diameter else self.a * dq + self.b * d

    def least(self, dq: float) -> float:
        """No set with this query distance is cheaper."""
        return dq if self.diameter else self.a * dq

    def longest(self, best: float, dq: float) -> float:
        """Pairs from here on cannot improve ``best``."""
        if self.diameter:
            return best
        return (best - self.a * dq) / self.b if self.b > 0 else np.inf

    def reach(self, i: int, among: np.ndarray) -> np.ndarray:
        return np.hypot(self.x[among] - self.x[i], self.y[among] - self.y[i])

    def between(self, among: np.ndarray) -> np.ndarray:
        return np.hypot(self.x[among][:, None] - self.x[among], self.y[among][:, None] - self.y[among])

    def cover(self, missing: int, among: np.ndarray, d: np.ndarray, limit: float, open_: np.ndarray, anchors: tuple[int, ...] = ()) -> list[int] | None:
        """Places in ``among`` that hold ``missing`` and lie within ``limit`` of each other (``d``: their distances;
        ``open_``: those that may be taken), rarest keyword first.  ``anchors``: chosen already, and not looked at in
        ``open_``; who lies beyond the limit of one is turned down when met."""
        if not missing:
            return []
        masks = self.mask[among]
        left, rarest, fewest = missing, None, None
        while left:
            low = left & -left
            left ^= low
            holders = np.flatnonzero(open_ & ((masks & low) != 0))
            if not len(holders):
                return None
            if fewest is None or len(holders) < fewest:
                rarest, fewest = holders, len(holders)
        for p in rarest.tolist():
            self.counts["covers"] += 1
            if self.counts["covers"] % 256 == 0:
                self.tick()
            if anchors and (d[p, anchors] > limit + EPS).any():
                continue
            more = self.cover(missing & ~int(masks[p]), among, d, limit, open_ & (d[p] <= limit + EPS), anchors)
            if more is not None:
                return [p, *more]
        return None


def _settle(g: Group, i: int, best: float, prune: frozenset) -> tuple[float, list[int]] | None:
    """The cheapest set under ``best`` whose farthest member is object i, or None."""
    top = g.longest(best, g.dq[i])
    hi = int(np.searchsorted(g.dq, g.dq[i] + EPS, side="right")) if "disk" in prune else len(g.dq)
    among = np.arange(hi)
    if "high" in prune:
        among = among[g.reach(i, among) <= top + EPS]
    own = int(np.searchsorted(among, i))
    if own >= len(among) or among[own] != i:
        return None
    masks = g.mask[among]
    inside = g.dq[among] <= g.dq[i] + EPS
    if int(np.bitwise_or.reduce(masks[inside])) != g.full:
        return None
    if g.mask[i] == g.full:
        return g.cost(g.dq[i], 0.0), [i]
    d = Near(g, among)
    to_owner = d[own]
    missing = g.full & ~int(masks[own])
    if g.diameter:
        # the diameter may be the way from the query to the owner
        g.counts["checks"] += 1
        found = g.cover(missing, among, d, g.dq[i], inside & (to_owner <= g.dq[i] + EPS))
        if found is not None:
            return g.dq[i], [i, *among[found].tolist()]

    def window(p: np.ndarray, r: np.ndarray, span: np.ndarray) -> np.ndarray:
        keep = span >= np.maximum(to_owner[p], to_owner[r]) - EPS
        if "low" in prune:
            least = g.dq[i] if g.diameter else g.dq[i] - np.minimum(g.dq[among[p]], g.dq[among[r]])
            keep &= span >= least - EPS
        if "high" in prune:
            keep &= span <= top + EPS
        return keep

    p, r, span = d.pairs(window)
    g.counts["pairs"] += len(span)
    for n, j in enumerate(np.argsort(span, kind="stable").tolist()):
        if n % 256 == 0:
            g.tick()
        s, a, b = span[j], int(p[j]), int(r[j])
        if g.cost(g.dq[i], s) >= best - EPS * (1 + abs(best)):
            return None
        g.counts["checks"] += 1
        if not (inside[a] and inside[b]):
            continue
        lacking = missing & ~int(masks[a]) & ~int(masks[b])
        if "region" in prune:
            found = g.cover(lacking, among, d, s, inside & (d[a] <= s + EPS) & (d[b] <= s + EPS) & (to_owner <= s + EPS))
        else:
            found = g.cover(lacking, among, d, s, inside, (own, a, b))
        if found is not None:
            return g.cost(g.dq[i], s), sorted({i, int(among[a]), int(among[b]), *among[found].tolist()})
    return None


def _distinct(g: Group) -> np.ndarray:
    """The first of the objects with one place and one mask, which stands for all of them: any set with another costs the same."""
    if not len(g.dq):
        return np.zeros(0, np.int64)
    order = np.lexsort((np.arange(len(g.dq)), g.mask, g.y, g.x))
    x, y, mask = g.x[order], g.y[order], g.mask[order]
    new = np.append(True, (x[1:] != x[:-1]) | (y[1:] != y[:-1]) | (mask[1:] != mask[:-1]))
    return np.sort(order[new])


def _reach(g: Group, owners: np.ndarray, best: float, within_disk: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(owners, reach, sets) of the owners that can undercut ``best``: how far from the owner the farthest of the nearest
    holders of the keywords it lacks stands, all in its disk (or anywhere), and a row of them (the owner itself where it has the keyword).

    A set of the owner is not shorter than its reach, whatever holders it takes."""
    bits = [1 << b for b in range(g.full.bit_length())]
    held = [np.flatnonzero(g.mask & bit) for bit in bits]
    reach, sets = np.zeros(len(owners)), np.repeat(owners[:, None], len(bits), axis=1)
    for b in sorted(range(len(bits)), key=lambda b: len(held[b])):
        top = np.array([g.longest(best, q) for q in g.dq[owners]]) + EPS
        stay = reach <= top
        owners, reach, sets = owners[stay], reach[stay], sets[stay]
        lacking, hold = np.flatnonzero((g.mask[owners] & bits[b]) == 0), held[b]
        if not len(hold):
            reach[lacking] = np.inf
            continue
        size = max(1, CELLS // len(hold))
        for at in range(0, len(lacking), size):
            g.tick()
            rows = lacking[at : at + size]
            i = owners[rows]
            d = np.hypot(g.x[i][:, None] - g.x[hold], g.y[i][:, None] - g.y[hold])
            if within_disk:
                d[g.dq[hold] > g.dq[i][:, None] + EPS] = np.inf
            near = d.argmin(axis=1)
            reach[rows] = np.maximum(reach[rows], d[np.arange(len(rows)), near])
            sets[rows, b] = hold[near]
    stay = np.isfinite(reach)
    owners, reach, sets = owners[stay], reach[stay], sets[stay]
    cost = np.array([g.cost(q, r) for q, r in zip(g.dq[owners], reach, strict=True)])
    order = np.argsort(cost, kind="stable")
    order = order[cost[order] < best - EPS * (1 + abs(best))]
    return owners[order], reach[order], sets[order]


def _grow(g: Group, i: int, best: float, reach: float) -> tuple[float, list[int]] | None:
    """As ``_settle``, by growing covers around the owner: the keyword with the fewest open holders next, near ones first.

    A holder is open while it is nearer to all chosen ones than the shortest cover found; a partial cover ends where
    some keyword has none, so what is tried falls with every cover found."""
    limit, found = g.longest(best - EPS * (1 + abs(best)), g.dq[i]), None
    enough = g.dq[i] if g.diameter else 0.0
    hi = int(np.searchsorted(g.dq, g.dq[i] + EPS, side="right"))
    among = np.flatnonzero((g.mask[:hi] & (g.full & ~int(g.mask[i]))) != 0)
    near = g.reach(i, among)
    among, near = among[near < limit], near[near < limit]

    def step(missing: int, open_: np.ndarray, far: np.ndarray, span: float, chosen: list[int]) -> None:
        nonlocal limit, found
        g.counts["covers"] += 1
        if g.counts["covers"] % 256 == 0:
            g.tick()
        if not missing:
            limit, found = span, chosen
            return
        masks, left, rarest = g.mask[open_], missing, None
        while left:
            low = left & -left
            left ^= low
            holders = np.flatnonzero((masks & low) != 0)
            holders = holders[far[holders] < limit]
            if not len(holders):
                return
            if rarest is None or len(holders) < len(rarest):
                rarest = holders
        for p in rarest[np.argsort(far[rarest], kind="stable")].tolist():
            if far[p] >= limit or limit <= max(enough, reach):
                return
            lacking = missing & ~int(masks[p])
            d = g.reach(int(open_[p]), open_)
            keep = (d < limit) & (far < limit) & ((masks & lacking) != 0)
            step(lacking, open_[keep], np.maximum(far, d)[keep], max(span, float(far[p])), [*chosen, int(open_[p])])

    g.counts["checks"] += 1
    step(g.full & ~int(g.mask[i]), among, near, 0.0, [i])
    return None if found is None else (g.cost(g.dq[i], limit), sorted(set(found)))


def _search_by_reach(g: Group, best: float, owners: np.ndarray) -> tuple[float, list[int] | None, str]:
    """Owners by the least that their reach lets a set cost, after the sets of nearest holders have lowered ``best``."""
    members = None
    try:
        owners, reach, sets = _reach(g, owners, best)
        for i, r, near in zip(owners.tolist(), reach.tolist(), sets, strict=True):
            if g.cost(g.dq[i], r) >= best:
                break
            at = np.unique(near)
            cost = g.cost(g.dq[i], float(g.between(at).max()))
            if cost < best:
                best, members = cost, at.tolist()
        for i, r in zip(owners.tolist(), reach.tolist(), strict=True):
            if g.cost(g.dq[i], r) >= best - EPS * (1 + abs(best)):
                break
            g.tick()
            g.counts["owners"] += 1
            found = _grow(g, i, best, r)
            if found and found[0] < best:
                best, members = found
    except TimeUp:
        return best, members, "limit"
    return best, members, "ok"


def _settle_by_halving(g: Group, i: int, best: float) -> tuple[float, list[int]] | None:
    """As ``_settle``: whether a cover around i of diameter d exists only grows with d, so halve the sorted distances."""
    top = g.longest(best, g.dq[i])
    among = np.flatnonzero(g.dq <= g.dq[i] + EPS)
    among = among[g.reach(i, among) <= top + EPS]
    own = int(np.searchsorted(among, i))
    if own >= len(among) or among[own] != i or int(np.bitwise_or.reduce(g.mask[among])) != g.full:
        return None
    d = g.between(among)
    spans = np.unique(d[np.triu_indices(len(among))])
    spans = spans[spans <= top + EPS]
    if g.diameter:
        spans = np.unique(np.append(spans[spans > g.dq[i]], g.dq[i]))
    missing = g.full & ~int(g.mask[i])
    low, high, found = 0, len(spans) - 1, None
    while low <= high:
        mid = (low + high) // 2
        g.counts["checks"] += 1
        got = g.cover(missing, among, d, spans[mid], d[own] <= spans[mid] + EPS)
        if got is None:
            low = mid + 1
        else:
            found, high = [i, *among[got].tolist()], mid - 1
    if found is None:
        return None
    xs = g.between(np.array(sorted(set(found))))
    return g.cost(g.dq[i], float(xs.max())), sorted(set(found))


class _Pairs:
    """Pairs kept across owners in ascending order: a new object brings its pairs with the earlier ones."""

    def __init__(self, g: Group):
        self.g, self.upto = g, 0
        self.span, self.a, self.b = np.zeros(0), np.zeros(0, np.int64), np.zeros(0, np.int64)

    def admit(self, hi: int, top: float) -> None:
        new = [(self.span, self.a, self.b)]
        for j in range(self.upto, hi):
            earlier = np.arange(j + 1)
            new.append((self.g.reach(j, earlier), earlier, np.full(j + 1, j)))
        self.upto = max(self.upto, hi)
        span, a, b = (np.concatenate(c) for c in zip(*new, strict=True))
        keep = span <= top + EPS  # the bound only falls: what is beyond it never returns
        order = np.argsort(span[keep], kind="stable")
        self.span, self.a, self.b = span[keep][order], a[keep][order], b[keep][order]


def _settle_incremental(g: Group, i: int, best: float, kept: _Pairs) -> tuple[float, list[int]] | None:
    hi = int(np.searchsorted(g.dq, g.dq[i] + EPS, side="right"))
    kept.admit(hi, g.longest(best, g.dq[i]))
    if g.mask[i] == g.full:
        return g.cost(g.dq[i], 0.0), [i]
    among = np.arange(hi)
    d = g.between(among)
    missing = g.full & ~int(g.mask[i])
    if g.diameter:
        g.counts["checks"] += 1
        found = g.cover(missing, among, d, g.dq[i], d[i] <= g.dq[i] + EPS)
        if found is not None:
            return g.dq[i], [i, *found]
    g.counts["pairs"] = max(g.counts["pairs"], len(kept.span))
    for s, a, b in zip(kept.span.tolist(), kept.a.tolist(), kept.b.tolist(), strict=True):
        if g.cost(g.dq[i], s) >= best - EPS * (1 + abs(best)):
            return None
        if a == b or s < max(d[i, a], d[i, b]) - EPS or s < (g.dq[i] if g.diameter else g.dq[i] - min(g.dq[a], g.dq[b])) - EPS:
            continue
        g.counts["checks"] += 1
        found = g.cover(missing & ~int(g.mask[a]) & ~int(g.mask[b]), among, d, s, (d[a] <= s + EPS) & (d[b] <= s + EPS) & (d[i] <= s + EPS))
        if found is not None:
            return g.cost(g.dq[i], s), sorted({i, a, b, *found})
    return None


def search(g: Group, best: float, r_min: float, prune: frozenset = DEFAULT, pair_search: str = "pairs", owners: np.ndarray | None = None) -> tuple[float, list[int] | None, str]:
    """(cost, places or None if nothing is cheaper than ``best``, status) over the given owners (default: all)."""
    g.until = time.monotonic() + g.time_limit if g.time_limit else None
    members, status = None, "ok"
    if prune == DEFAULT and pair_search == "pairs":
        every = _distinct(g) if owners is None else np.asarray(owners)
        return _search_by_reach(g, best, every[g.dq[every] >= r_min - EPS * (1 + r_min)])
    kept = _Pairs(g) if "incremental" in prune else None
    order = np.arange(len(g.dq)) if owners is None else owners
    if "order" not in prune:
        order = order[::-1]
    for i in order.tolist():
        if "ring" in prune and g.dq[i] < r_min - EPS * (1 + r_min):
            continue
        if g.least(g.dq[i]) >= best - EPS * (1 + abs(best)):
            if "order" in prune:
                break
            continue
        try:
            g.tick()
            g.counts["owners"] += 1
            # the two other ways keep all distances: for groups of the size that one query may have
            if pair_search == "bisect":
                found = _settle_by_halving(g, i, best)
            elif kept is not None:
                found = _settle_incremental(g, i, best, kept)
            else:
                found = _settle(g, i, best, prune)
        except TimeUp:
            status = "limit"
            break
        if found and found[0] < best:
            best, members = found
    return best, members, status


def every_owner_group(g: Group) -> tuple[float, list[int] | None]:
    """Every farthest member with every pair, none skipped: the cubic form, for tests on tiny groups."""
    best, members = np.inf, None
    n = len(g.dq)
    every = np.arange(n)
    d = g.between(every)
    for i in range(n):
        for a in range(n):
            for b in range(a, n):
                s = d[a, b]
                if max(g.dq[a], g.dq[b]) > g.dq[i] + EPS or s < max(d[i, a], d[i, b]) - EPS:
                    continue
                open_ = (g.dq <= g.dq[i] + EPS) & (d[a] <= s + EPS) & (d[b] <= s + EPS) & (d[i] <= s + EPS)
                found = g.cover(g.full & ~int(g.mask[i]) & ~int(g.mask[a]) & ~int(g.mask[b]), every, d, s, open_)
                if found is not None and g.cost(g.dq[i], s) < best:
                    best, members = g.cost(g.dq[i], s), sorted({i, a, b, *found})
    return best, members


def answer(g: Group, pdf: pd.DataFrame, cost: float, places: list[int] | None, status: str) -> pd.DataFrame:
    """One result row; without places the row has no set (the seed stays the best)."""
    row: dict = {"query_id": int(pdf["query_id"].iloc[0]), "status": status, "relevant": len(pdf), **g.counts}
    if places is not None:
        at = np.array(sorted(set(places)))
        d = g.between(at)
        far = max(at.tolist(), key=lambda p: (g.dq[p], -g.ids[p]))
        pairs = [(d[u, v], -min(g.ids[at[u]], g.ids[at[v]]), -max(g.ids[at[u]], g.ids[at[v]])) for u in range(len(at)) for v in range(u, len(at))]
        s, a, b = max(pairs)
        row |= {"cost": float(g.cost(g.dq[far], s)), "members": sorted(int(i) for i in g.ids[at]), "query_dist": float(g.dq[far]), "pair_dist": float(s), "query_owner": int(g.ids[far]), "pair_a": int(-a), "pair_b": int(-b)}
    names = [c.split()[0] for c in RESULT_TYPE.split(", ")]
    return pd.DataFrame([{c: row.get(c) for c in names}]).astype({c: "Int64" for c in ("query_owner", "pair_a", "pair_b")})


def heap_search(pdf: pd.DataFrame, kind: str, alpha: float | None, most: int | None = None) -> pd.DataFrame:
    """Best-first search over partial covers, one object a missing keyword: the first full cover popped is optimal.

    After ``most`` partial covers it stops without a set, with status "limit"."""
    g = Group.of(pdf, kind, alpha)
    holders = {1 << b: np.flatnonzero(g.mask & (1 << b)) for b in range(g.full.bit_length())}
    order = sorted(holders, key=lambda low: len(holders[low]))
    heap: list[tuple[float, int, tuple[int, ...], int, float, float]] = [(0.0, 0, (), 0, 0.0, 0.0)]
    best = float(pdf["best"].iloc[0])
    while heap:
        cost, _, chosen, mask, dq, d = heapq.heappop(heap)
        if mask == g.full:
            return answer(g, pdf, cost, list(chosen), "ok")
        if most is not None and g.counts["covers"] > most:
            return answer(g, pdf, np.inf, None, "limit")
        low = next(b for b in order if not mask & b)
        own = holders[low]
        g.counts["covers"] += len(own)
        spans, fars = np.full(len(own), d), np.maximum(g.dq[own], dq)
        for c in chosen:
            spans = np.maximum(spans, g.reach(c, own))
        worth = np.maximum(fars, spans) if g.diameter else g.a * fars + g.b * spans
        at = np.flatnonzero(worth <= best + EPS * (1 + best))
        for p, c, far, span in zip(own[at].tolist(), worth[at].tolist(), fars[at].tolist(), spans[at].tolist(), strict=True):
            heapq.heappush(heap, (c, len(heap), (*chosen, p), mask | int(g.mask[p]), far, span))
    return answer(g, pdf, np.inf, None, "ok")


def promising(cands: DataFrame, kind: str, alpha: float | None, within_disk: bool = True) -> DataFrame:
    """(query_id, object_id) of the owners (column owner is true) whose set of nearest holders can be the cheapest.

    A set costs no less than its owner's distance and reach say, so what is left out loses to a set that is kept, or to
    the nearest set.  ``within_disk``: holders are not farther from the query than the owner."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        g, asked = Group.of(pdf, kind, alpha), pdf.sort_values(["dq", "object_id"], kind="stable")["owner"].to_numpy()
        seed = float(pdf["best"].iloc[0])
        best = seed + 2 * EPS * (1 + abs(seed))
        owners, reach, sets = _reach(g, np.flatnonzero(asked), best + EPS * (1 + abs(best)), within_disk)
        least = np.array([g.cost(q, r) for q, r in zip(g.dq[owners], reach, strict=True)])
        for i, c, near in zip(owners.tolist(), least.tolist(), sets, strict=True):
            if c >= best:
                break
            # sets of holders that the disk's slack let in are not counted: they may not be sets of the method
            if not within_disk or (g.dq[near] <= g.dq[i]).all():
                at = np.unique(near)
                far = float(g.dq[at].max())
                best = min(best, g.cost(far, float(g.between(at).max())))
        kept = owners[least <= best + 4 * EPS * (1 + abs(best))]
        return pd.DataFrame({"query_id": np.full(len(kept), pdf["query_id"].iloc[0]), "object_id": g.ids[kept]})

    return cands.groupBy("query_id").applyInPandas(run, "query_id long, object_id long")


def per_group(df: DataFrame, keys: list[str], run: Callable[[pd.DataFrame], pd.DataFrame]) -> DataFrame:
    """``run`` over the rows of each group of ``keys``."""
    return df.groupBy(*(F.col(k) for k in keys)).applyInPandas(run, RESULT_TYPE)
