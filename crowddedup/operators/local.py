"""The same methods for one task: plain state machines over a graph that fits into memory.

They serve three ends: experiments run many (method, setting, seed) runs as parallel tasks, graphs
below a checked size skip the distributed loops, and tests compare both forms. Answers are read only
through :class:`Book`, which records what was asked and when.
"""

from __future__ import annotations

import hashlib
import heapq
from bisect import bisect_left
from collections import defaultdict
from dataclasses import dataclass, field
from itertools import accumulate, count

import numpy as np

EPS = 1e-9


def key(x, y):
    return (x, y) if x < y else (y, x)


@dataclass
class Book:
    """Candidate scores, the hidden answers, and the pairs asked so far."""

    scores: dict
    answers: dict  # pair -> (n_yes, n_votes)
    asked: dict = field(default_factory=dict)  # pair -> batch
    batches: int = 0

    def ask(self, pairs) -> int:
        new = sorted({p for p in pairs if p not in self.asked})
        if new:
            self.batches += 1
            for p in new:
                self.asked[p] = self.batches
        return len(new)

    def known(self, p) -> bool:
        return p in self.asked

    def fc(self, p) -> float:
        """The confidence of an asked pair; pairs that are no candidates are known to be 0."""
        if p not in self.scores:
            return 0.0
        if p not in self.asked:
            raise LookupError(f"{p} was never asked")
        yes, n = self.answers[p]
        return yes / n

    def yes(self, p) -> bool:
        if p not in self.scores:
            return False
        if p not in self.asked:
            raise LookupError(f"{p} was never asked")
        yes, n = self.answers[p]
        return 2 * yes > n


def neighbours(pairs) -> dict:
    near = defaultdict(set)
    for x, y in pairs:
        near[x].add(y)
        near[y].add(x)
    return near


def waste_profile(near: dict, order: list) -> list[tuple[int, int]]:
    """(w, newly touched edges) of each record of ``order``, a list of all live records by rank."""
    rank = {v: i for i, v in enumerate(order)}
    lowest = {v: min((rank[u] for u in near[v]), default=len(order)) for v in order}
    out = []
    for j, v in enumerate(order):
        later = sum(rank[u] > j for u in near[v])
        out.append((later if lowest[v] < j else sum(lowest[u] < j for u in near[v]), later))
    return out


def choose_k(profile: list[tuple[int, int]], eps: float, scan: str = "max") -> int:
    """How many pivots to take: the largest prefix whose waste bound stays within eps of its edges."""
    best = w = edges = 0
    for k, (a, b) in enumerate(profile, 1):
        w, edges = w + a, edges + b
        if w <= eps * edges + EPS:
            best = k
        elif scan == "first_break":
            break
    return max(best, 1)


def pivot(records: list, book: Book, order: list, eps: float | None = 0.1, scan: str = "max", k_policy: str = "eps") -> tuple[dict, list[dict]]:
    """Pivot clustering in batches: ``k_policy`` "one" is the sequential form, "all" a single batch."""
    near = neighbours(book.scores)
    live = [v for v in order if near[v]]
    cid, history = {}, []
    while live:
        profile = [] if k_policy == "one" else waste_profile(near, live)
        k = 1 if k_policy == "one" else len(live) if k_policy == "all" else choose_k(profile, eps, scan)
        chosen = live[:k]
        touched = {key(p, u) for p in chosen for u in near[p]}
        asked = book.ask(touched)
        gone = set()
        for p in chosen:
            if p not in gone:
                group = {p, *(u for u in near[p] if u not in gone and book.yes(key(p, u)))}
                gone |= group
                cid.update(dict.fromkeys(group, p))
        history.append({"k": k, "asked": asked, "predicted_waste": sum(w for w, _ in profile[:k]), "edges": sum(e for _, e in profile[:k])})
        for v in gone:
            for u in near.pop(v):
                if u in near:
                    near[u].discard(v)
        live = [v for v in live if v not in gone and near[v]]
    for v in records:
        cid.setdefault(v, v)
    return cid, history


def numbered(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, tuple[np.ndarray, np.ndarray]]:
    """The ends of pairs in ascending order, and the pairs by their places among them."""
    ids = np.union1d(np.unique(a), np.unique(b))
    return ids, (np.searchsorted(ids, a).astype(np.int32), np.searchsorted(ids, b).astype(np.int32))


def pivot_arrays(lo: np.ndarray, hi: np.ndarray, yes: np.ndarray, eps: float, scan: str = "max", k_policy: str = "eps") -> tuple[dict, np.ndarray, list[dict]]:
    """``pivot`` over pairs ``lo < hi`` of places, in array steps; also the batch that asked each pair, 0 if none did.

    Only pairs of records that are still there are kept from batch to batch. "one" has too many batches for this form.
    """
    places, (lo, hi) = numbered(lo, hi)
    order = np.argsort(lo, kind="stable")
    at, lo, hi, yes = order, lo[order], hi[order], np.asarray(yes, bool)[order]
    n, asked, cid, history = len(places), np.zeros(len(order), np.int64), {}, []
    every = np.arange(n)
    while len(lo):
        first = np.full(n, n)
        np.minimum.at(first, lo, hi)
        np.minimum.at(first, hi, lo)
        later = np.bincount(lo, minlength=n)
        shared = np.bincount(lo[first[hi] < lo], minlength=n) + np.bincount(hi[first[lo] < hi], minlength=n)
        live = np.flatnonzero(first < n)
        w, edges = np.where(first < every, later, shared)[live].cumsum(), later[live].cumsum()
        fits = w <= eps * edges + EPS
        if k_policy == "all":
            k = len(live)
        elif scan == "first_break":
            k = max(1, int(np.argmin(fits)) if not fits.all() else len(live))
        else:
            k = max(1, int(np.flatnonzero(fits).max(initial=0)) + 1)
        touched = lo <= live[k - 1]
        history.append({"k": k, "asked": int(touched.sum()), "predicted_waste": int(w[k - 1]), "edges": int(edges[k - 1])})
        asked[at[touched]] = len(history)
        good = touched & yes
        x, y = lo[good], hi[good]
        begin, end = np.searchsorted(x, live[:k]), np.searchsorted(x, live[:k], side="right")
        gone = np.zeros(n, bool)
        for p, i, j in zip(live[:k].tolist(), begin.tolist(), end.tolist(), strict=True):
            if not gone[p]:
                group = y[i:j][~gone[y[i:j]]]
                gone[p] = gone[group] = True
                cid.update(dict.fromkeys(places[group].tolist(), int(places[p])))
                cid[int(places[p])] = int(places[p])
        keep = ~(gone[lo] | gone[hi])
        at, lo, hi, yes = at[keep], lo[keep], hi[keep], yes[keep]
    return {v: cid.get(v, v) for v in places.tolist()}, asked, history


def smallest_names(cid: dict) -> dict:
    """Clusters named by their smallest record."""
    low: dict = {}
    for v, c in cid.items():
        low[c] = min(low.get(c, v), v)
    return {v: low[c] for v, c in cid.items()}


class Histogram:
    """Expected confidence by score: buckets of like numbers of asked pairs, at most m."""

    def __init__(self, rows: list[tuple[float, tuple, float]], m: int = 20):
        held: dict = {}
        for f, _, fc in rows:
            self.count(held, f, fc)
        self._build(held, m)

    @staticmethod
    def count(held: dict, f: float, fc: float) -> None:
        """Add an asked pair to counts and sums by score."""
        entry = held.setdefault(f, [0, 0.0])
        entry[0] += 1
        entry[1] += fc

    @classmethod
    def of_counts(cls, held: dict, m: int = 20) -> Histogram:
        h = cls.__new__(cls)
        h._build(held, m)
        return h

    def _build(self, held: dict, m: int) -> None:
        scores = sorted(held)
        n = sum(k for k, _ in held.values())
        upto = list(accumulate(held[f][0] for f in scores))
        bounds, at = set(), 0
        for t in range(min(m, n)):
            at += n // min(m, n) + (t < n % min(m, n))
            bounds.add(scores[bisect_left(upto, at)])
        self.bounds = sorted(bounds)
        total, size = [0.0] * len(self.bounds), [0] * len(self.bounds)
        for f in scores:
            i = bisect_left(self.bounds, f)
            size[i] += held[f][0]
            total[i] += held[f][1]
        self.means = [t / c for t, c in zip(total, size, strict=True)]

    def estimate(self, f: float) -> float:
        if not self.bounds:
            return f
        return self.means[min(bisect_left(self.bounds, f), len(self.bounds) - 1)]


@dataclass(frozen=True)
class Op:
    op_id: str
    kind: str
    rid: int | None
    c1: int
    c2: int | None
    est: float
    exact: float | None
    cost: int

    @property
    def ratio(self) -> float:
        return round(self.est / self.cost, 9) if self.cost else float("inf")

    @property
    def touches(self) -> set:
        return {self.c1} if self.c2 is None else {self.c1, self.c2}


class Refiner:
    """Splits and merges of a clustering, with benefits from answers and estimates."""

    def __init__(self, cid: dict, book: Book, estimator: str = "histogram", m: int = 20):
        self.cid, self.book, self.estimator, self.m = smallest_names(cid), book, estimator, m
        self.near = neighbours(book.scores)
        self.members: dict = defaultdict(set)
        for v, c in self.cid.items():
            self.members[c].add(v)
        self.rebuild()

    def rebuild(self) -> None:
        b = self.book
        self.hist = Histogram([(b.scores[p], p, yes / n) for p in b.asked for yes, n in [b.answers[p]]], self.m) if self.estimator == "histogram" else None
        self.by_score: dict = {}

    def guess(self, p) -> float:
        if self.estimator == "exact":  # tests only: looks at answers that were never asked
            yes, n = self.book.answers[p]
            return yes / n
        f = self.book.scores[p]
        if f not in self.by_score:
            self.by_score[f] = self.hist.estimate(f) if self.hist else f
        return self.by_score[f]

    def _op(self, kind: str, rid, c1, c2, pairs: list, base: float) -> Op:
        cost, total, asked, answers = 0, 0.0, self.book.asked, self.book.answers
        for p in pairs:
            if p in asked:
                yes, n = answers[p]
                total += yes / n
            else:
                cost += 1
                total += self.guess(p)
        est = base + (2 if kind == "merge" else -2) * total
        exact = est if not cost else None
        return Op(f"s:{rid}" if kind == "split" else f"m:{c1}:{c2}", kind, rid, c1, c2, est, exact, cost)

    def ops(self, of=None) -> list[Op]:
        """All operations, or those that touch some clusters."""
        out, cross = [], defaultdict(list)
        for c in self.members if of is None else of:
            size = len(self.members[c])
            for v in self.members[c]:
                inner = []
                for u in self.near[v]:
                    d = self.cid[u]
                    if d == c:
                        inner.append(key(v, u))
                    # a pair of two clusters that are both looked at is found from either side
                    elif of is None or d in of:
                        if c < d:
                            cross[c, d].append(key(v, u))
                    else:
                        cross[key(c, d)].append(key(v, u))
                if size > 1:
                    out.append(self._op("split", v, c, None, inner, size - 1.0))
        return out + [self._op("merge", None, x, y, ps, -float(len(self.members[x]) * len(self.members[y]))) for (x, y), ps in cross.items()]

    def pairs_of(self, op: Op) -> list:
        if op.kind == "split":
            return [key(op.rid, u) for u in self.near[op.rid] if self.cid[u] == op.c1]
        return [key(v, u) for v in self.members[op.c1] for u in self.near[v] if self.cid[u] == op.c2]

    def exact(self, op: Op) -> float:
        total = 2 * sum(self.book.fc(p) for p in self.pairs_of(op))
        n = len(self.members[op.c1])
        return n - 1 - total if op.kind == "split" else total - n * len(self.members[op.c2])

    def apply(self, ops: list[Op]) -> set:
        """Apply operations on clusters of their own; the names of the clusters they leave."""
        names = set()
        for op in ops:
            touched = [self.members.pop(c) for c in op.touches]
            groups = [set().union(*touched)] if op.kind == "merge" else [touched[0] - {op.rid}, {op.rid}]
            for g in groups:
                name = min(g)
                self.members[name] = g
                names.add(name)
                self.cid.update(dict.fromkeys(g, name))
        return names

    def free(self, of=None) -> int:
        """Operations that ask nothing, best first, until none gains.

        After each, only the operations on the clusters it left are made anew. ``of`` names the clusters
        that changed, or whose pairs were answered, since none gained; without it all are looked at.
        """
        n, stamp, tick, heap = 0, {}, 0, []

        def offer(of) -> None:
            for o in self.ops(of):
                if not o.cost and o.est > EPS:
                    heapq.heappush(heap, (-round(o.est, 9), o.op_id, tuple(stamp.get(c, 0) for c in (o.c1, o.c2)), o))

        offer(of)
        while heap:
            _, _, seen, o = heapq.heappop(heap)
            if o.touches <= self.members.keys() and seen == tuple(stamp.get(c, 0) for c in (o.c1, o.c2)):
                left = self.apply([o])
                tick += 1
                for c in left | o.touches:
                    stamp[c] = tick
                offer(left)
                n += 1
        return n


class FreeBlock:
    """``Refiner.free`` on one block of many edges, in array steps; records are numbered in the order of their ids.

    Of a cluster, the sums of confidences and the open pairs to every record in reach are added up from its members'
    neighbours. For clusters of many more pairs than the block has records they are kept and carried along.
    """

    def __init__(self, cid: dict, a: np.ndarray, b: np.ndarray, fc: np.ndarray):
        ids = np.array(sorted(cid), dtype=np.int64)
        names = np.array([cid[v] for v in ids.tolist()])
        self._lay(ids, names, np.searchsorted(ids, a), np.searchsorted(ids, b), fc)

    def _lay(self, ids: np.ndarray, names: np.ndarray, x: np.ndarray, y: np.ndarray, fc: np.ndarray) -> None:
        """Pairs (x, y) of numbers, with their confidence or NaN; every pair is held once, and found from either end."""
        self.ids, n = ids, len(ids)
        self.x, self.y = x.astype(np.int32), y.astype(np.int32)
        self.open = np.isnan(fc)
        self.fc = np.where(self.open, 0.0, fc)
        _, first, back = np.unique(names, return_index=True, return_inverse=True)
        self.cid = first[back] if n else np.zeros(0, np.int64)
        order = np.argsort(self.cid, kind="stable")
        cut = np.flatnonzero(np.diff(self.cid[order], prepend=-1))
        self.members = {int(self.cid[g[0]]): g for g in np.split(order, cut[1:])} if n else {}
        at = np.concatenate([self.x, self.y])
        self.start = np.concatenate([[0], np.bincount(at, minlength=n).cumsum()])
        order = np.argsort(at, kind="stable").astype(np.int32)
        del at
        self.near = np.concatenate([self.y, self.x])[order]
        order[order >= len(x)] -= len(x)
        self.pair = order
        self.kept: dict = {}

    def _around(self, group: np.ndarray) -> np.ndarray:
        """Where the neighbours of the group's records are."""
        size = self.start[group + 1] - self.start[group]
        return np.repeat(self.start[group] - np.concatenate([[0], size.cumsum()[:-1]]), size) + np.arange(int(size.sum()))

    def _sums(self, group: np.ndarray) -> tuple[np.ndarray, ...]:
        """Records next to the group, and their sums of confidences and numbers of open pairs with it."""
        at, n = self._around(group), len(self.ids)
        near, pair = self.near[at], self.pair[at]
        if len(at) > n:
            s, o, k = np.bincount(near, self.fc[pair], n), np.bincount(near, self.open[pair], n), np.bincount(near, minlength=n)
            u = np.flatnonzero(k)
            return u, s[u], o[u], len(at)
        u, back = np.unique(near, return_inverse=True)
        return u, np.bincount(back, self.fc[pair], len(u)), np.bincount(back, self.open[pair], len(u)), len(at)

    def _reach(self, c: int) -> tuple[np.ndarray, ...]:
        if c in self.kept:
            s, o, k = self.kept[c]
            u = np.flatnonzero(k)
            return u, s[u], o[u]
        u, s, o, total = self._sums(self.members[c])
        n = len(self.ids)
        if total > 4 * n:
            every, opens, k = np.zeros(n), np.zeros(n), np.zeros(n, bool)
            every[u], opens[u], k[u] = s, o, True
            self.kept[c] = every, opens, k
        return u, s, o

    def _gains(self, c: int) -> list[tuple]:
        """Free operations of a cluster that gain: (falling gain, op_id, record or None, clusters)."""
        u, s, o = self._reach(c)
        cu, size, out = self.cid[u], len(self.members[c]), []
        if size > 1:
            inner, to = np.zeros(size), np.searchsorted(self.members[c], u[cu == c])
            inner[to] = s[cu == c]
            known = np.ones(size, bool)
            known[to] = o[cu == c] == 0
            gain = size - 1 - 2 * inner
            for i in np.flatnonzero(known & (gain > EPS)).tolist():
                v = int(self.members[c][i])
                out.append((-round(float(gain[i]), 9), f"s:{self.ids[v]}", v, (c,)))
        away = cu != c
        d, back = np.unique(cu[away], return_inverse=True)
        total, unknown = np.bincount(back, s[away], len(d)), np.bincount(back, o[away], len(d))
        for i in np.flatnonzero((unknown == 0) & (2 * total > EPS)).tolist():
            gain = 2 * float(total[i]) - size * len(self.members[int(d[i])])
            if gain > EPS:
                x, y = min(c, int(d[i])), max(c, int(d[i]))
                out.append((-round(gain, 9), f"m:{self.ids[x]}:{self.ids[y]}", None, (x, y)))
        return out

    def _carry(self, into: int, group: np.ndarray, sign: int, kept: tuple) -> None:
        s, o, k = kept
        u, t, q, _ = self._sums(group)
        s[u] += sign * t
        o[u] += sign * q
        k[u] = True
        self.kept[into] = kept

    def _apply(self, rid: int | None, clusters: tuple) -> list[int]:
        groups, kept = [self.members.pop(c) for c in clusters], [self.kept.pop(c, None) for c in clusters]
        if rid is None:
            name, big = clusters[0], 0 if kept[0] is not None else 1
            self.cid[groups[1]] = name
            self.members[name] = np.sort(np.concatenate(groups))
            if kept[big] is not None:
                self._carry(name, groups[1 - big], 1, kept[big])
            return [name]
        rest = groups[0][groups[0] != rid]
        name = int(rest[0])
        self.cid[rest], self.cid[rid] = name, rid
        self.members[name], self.members[rid] = rest, np.array([rid])
        if kept[0] is not None:
            self._carry(name, np.array([rid]), -1, kept[0])
        return [name, rid]

    def _settle(self, of) -> set:
        """Best first, the free operations from these clusters on, until none gains; the names of clusters that were left."""
        heap, stamp, tick, changed = [], {}, 0, set()

        def offer(of) -> None:
            for down, name, rid, clusters in [o for c in of for o in self._gains(c)]:
                heapq.heappush(heap, (down, name, tuple(stamp.get(c, 0) for c in clusters), rid, clusters))

        offer(of)
        while heap:
            _, _, seen, rid, clusters = heapq.heappop(heap)
            if all(c in self.members for c in clusters) and seen == tuple(stamp.get(c, 0) for c in clusters):
                left = self._apply(rid, clusters)
                tick += 1
                for c in {*left, *clusters}:
                    stamp[c] = tick
                changed.update(left)
                offer(left)
        return changed

    def free(self) -> dict:
        """The records' clusters once nothing gains, named by their smallest record."""
        self._settle(list(self.members))
        return dict(zip(self.ids.tolist(), self.ids[self.cid].tolist(), strict=True))


def estimates(scores: np.ndarray, count: np.ndarray, total: np.ndarray, m: int = 20) -> np.ndarray:
    """``Histogram`` over ascending scores, by the number of answers at each and their sum."""
    held = np.flatnonzero(count)
    if not len(held):
        return scores
    n = int(count.sum())
    tiles = min(m, n)
    cuts = (n // tiles + (np.arange(tiles) < n % tiles)).cumsum()
    bounds = scores[held[np.unique(np.searchsorted(count[held].cumsum(), cuts))]]
    bucket = np.searchsorted(bounds, scores[held])
    means = np.bincount(bucket, total[held]) / np.bincount(bucket, count[held])
    return means[np.minimum(np.searchsorted(bounds, scores), len(bounds) - 1)]


class RefineBlock(FreeBlock):
    """``Refiner`` over a whole graph in array steps: both refinements. A confidence is looked at once ``asked`` has its pair's batch.

    A pair is in the group of its two clusters, 0 within one; after operations only the pairs at changed clusters are
    grouped anew. ``alone`` records more have no pair and no other record in their cluster.
    """

    def __init__(self, ids: np.ndarray, names: np.ndarray, x: np.ndarray, y: np.ndarray, f: np.ndarray, answers: np.ndarray, asked: np.ndarray, alone: int = 0, estimator: str = "histogram", m: int = 20):
        self.scores, by = np.unique(f, return_inverse=True)
        self.score = by.astype(np.int32)
        del by
        self._lay(ids, names, x, y, np.where(asked > 0, answers, np.nan))
        self.answers, self.asked, self.alone, self.estimator, self.m = answers, asked, alone, estimator, m
        self.batches = int(asked.max(initial=0))
        told = asked > 0
        self.count = np.bincount(self.score[told], minlength=len(self.scores))
        self.total = np.bincount(self.score[told], answers[told], len(self.scores)).astype(float)  # of nothing, numpy counts in integers
        self._group_all()

    def _group_all(self) -> None:
        self.group = np.zeros(len(self.x), np.int32)
        self.c1 = self.c2 = np.zeros(1, np.int64)
        self._number(slice(None))
        self.most_groups = 2 * len(self.c1) + 1000

    def _number(self, pairs) -> None:
        n, cx, cy = len(self.ids), self.cid[self.x[pairs]], self.cid[self.y[pairs]]
        keys = np.minimum(cx, cy) * n + np.maximum(cx, cy)
        keys[cx == cy] = -1
        del cx, cy
        keys, back = np.unique(keys, return_inverse=True)
        number = np.arange(len(keys)) + len(self.c1)
        if len(keys) and keys[0] < 0:
            number = np.concatenate([[0], number[:-1]])
            keys = keys[1:]
        self.group[pairs] = number.astype(np.int32)[back]
        self.c1, self.c2 = np.concatenate([self.c1, keys // max(n, 1)]), np.concatenate([self.c2, keys % max(n, 1)])

    def _regroup(self, changed: set) -> None:
        names = [c for c in changed if c in self.members]
        if not names:
            return
        self._number(np.unique(self.pair[self._around(np.concatenate([self.members[c] for c in names]))]))
        if len(self.c1) > self.most_groups:
            self._group_all()

    def _totals(self, worth: np.ndarray) -> tuple[np.ndarray, ...]:
        """Gain and open pairs of the merge of every group, and of the split of every record; those that are none gain nothing."""
        n, size = len(self.ids), np.zeros(len(self.ids), np.int64)
        for c, g in self.members.items():
            size[c] = len(g)
        gain = 2 * np.bincount(self.group, worth, len(self.c1)) - size[self.c1] * size[self.c2]
        cost = np.bincount(self.group, self.open, len(self.c1)).astype(np.int64)
        gain[0], cost[0] = 0.0, 0
        inner = np.flatnonzero(self.group == 0)
        x, y, w, o = self.x[inner], self.y[inner], worth[inner], self.open[inner]
        of = size[self.cid]
        split = np.where(of > 1, of - 1 - 2 * (np.bincount(x, w, n) + np.bincount(y, w, n)), 0.0)
        return gain, cost, split, (np.bincount(x, o, n) + np.bincount(y, o, n)).astype(np.int64)

    def free_all(self) -> None:
        """``Refiner.free``; only clusters of an operation that gains are looked at one by one."""
        gain, cost, split, split_cost = self._totals(self.fc)
        merges = np.flatnonzero((cost == 0) & (gain > EPS))
        splits = np.flatnonzero((split_cost == 0) & (split > EPS))
        of = np.unique(np.concatenate([self.c1[merges], self.c2[merges], self.cid[splits]]))
        if len(of):
            self._regroup(self._settle(of.tolist()))

    def _paid(self) -> tuple[np.ndarray, ...]:
        """Operations that ask: estimated gain, cost, ratio, and the merge's group or, after all of those, the split's record."""
        guess = estimates(self.scores, self.count, self.total, self.m) if self.estimator == "histogram" else self.scores
        worth = self.fc.copy()
        at = np.flatnonzero(self.open)
        worth[at] = guess[self.score[at]]
        gain, cost, split, split_cost = self._totals(worth)
        gain, cost = np.concatenate([gain, split]), np.concatenate([cost, split_cost])
        ops = np.flatnonzero(cost > 0)
        return gain[ops], cost[ops], np.round(gain[ops] / cost[ops], 9), ops

    def _op(self, op: int) -> tuple[str, int | None, tuple]:
        v = op - len(self.c1)
        if v >= 0:
            return f"s:{self.ids[v]}", v, (int(self.cid[v]),)
        c, d = int(self.c1[op]), int(self.c2[op])
        return f"m:{self.ids[c]}:{self.ids[d]}", None, (c, d)

    def _pairs_of(self, rid: int | None, clusters: tuple) -> np.ndarray:
        group, to = (np.array([rid]), clusters[0]) if rid is not None else (self.members[clusters[0]], clusters[1])
        if rid is None and len(group) > len(self.members[to]):
            group, to = self.members[to], clusters[0]
        at = self._around(group)
        return self.pair[at[self.cid[self.near[at]] == to]]

    def _ask(self, ops: list[tuple]) -> tuple[int, list[float]]:
        """Ask the operations' open pairs in one batch; how many, and the operations' exact benefits."""
        pairs = [self._pairs_of(rid, clusters) for _, rid, clusters in ops]
        new = np.unique(np.concatenate(pairs))
        new = new[self.open[new]]
        self.batches += bool(len(new))
        self.asked[new], self.open[new], self.fc[new] = self.batches, False, self.answers[new]
        np.add.at(self.count, self.score[new], 1)
        np.add.at(self.total, self.score[new], self.fc[new])
        for c, (s, o, _) in self.kept.items():
            for mine, other in ((self.x, self.y), (self.y, self.x)):
                at = new[self.cid[mine[new]] == c]
                np.add.at(s, other[at], self.fc[at])
                np.subtract.at(o, other[at], 1)
        exact = []
        for (_, rid, clusters), p in zip(ops, pairs, strict=True):
            total, size = 2 * float(self.fc[p].sum()), [len(self.members[c]) for c in clusters]
            exact.append(size[0] - 1 - total if rid is not None else total - size[0] * size[1])
        return len(new), exact

    def _pack(self, limit: float) -> tuple[list[tuple], float, int]:
        """``pack``; operations of one ratio are put in order only when the scan comes to them."""
        gain, cost, ratio, ops = self._paid()
        good = np.flatnonzero(gain > EPS)
        gain, cost, ratio, ops = gain[good], cost[good], ratio[good], ops[good]
        order = np.argsort(-ratio, kind="stable")
        cut = np.flatnonzero(np.diff(ratio[order], prepend=np.inf, append=-np.inf))
        taken, used, spent, benefit = [], set(), 0, 0.0
        for i, j in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
            for op, k in sorted((self._op(int(ops[k])), int(k)) for k in order[i:j]) if j - i > 1 else [(self._op(int(ops[order[i]])), int(order[i]))]:
                if spent >= limit:
                    return taken, benefit, spent
                if used.isdisjoint(op[2]):
                    taken.append(op)
                    used.update(op[2])
                    spent, benefit = spent + int(cost[k]), benefit + float(gain[k])
        return taken, benefit, spent

    def batched(self, x: float = 8, stop: str = "algorithm") -> list[dict]:
        """``refine_batched``; its history."""
        history = []
        while True:
            self.free_all()
            n, n_clusters, unknown = len(self.ids) + self.alone, len(self.members) + self.alone, int(self.open.sum())
            limit = budget(n, n_clusters, unknown, x)
            chosen, benefit, cost = self._pack(limit)
            if not chosen:
                return history
            asked, exact = self._ask(chosen)
            good = [o for o, e in zip(chosen, exact, strict=True) if e > EPS]
            row = {"ops": len(chosen), "applied": len(good), "asked": asked, "benefit": benefit, "exact_benefit": sum(exact), "cost": cost, "psi": benefit / cost}
            history.append(row | {"most": most_questions(n, n_clusters), "unknown": unknown, "limit": limit})
            self._regroup({c for _, rid, clusters in good for c in self._apply(rid, clusters)})
            if not good and stop == "algorithm":
                return history

    def sequential(self) -> None:
        """``refine_sequential``."""
        while True:
            self.free_all()
            gain, _, ratio, ops = self._paid()
            if not len(ops):
                return
            first = np.flatnonzero(ratio == ratio.max())
            op, k = min((self._op(int(ops[k])), int(k)) for k in first)
            if gain[k] <= EPS:
                return
            _, exact = self._ask([op])
            if exact[0] > EPS:
                self._regroup(set(self._apply(*op[1:])))


def refine_sequential(cid: dict, book: Book, estimator: str = "histogram", m: int = 20) -> dict:
    r, changed = Refiner(cid, book, estimator, m), None
    while True:
        r.free(changed)
        paid = [o for o in r.ops() if o.cost]
        best = min(paid, key=lambda o: (-o.ratio, o.op_id), default=None)
        if best is None or best.est <= EPS:
            return r.cid
        book.ask(r.pairs_of(best))
        changed = r.apply([best]) if r.exact(best) > EPS else best.touches
        r.rebuild()


def most_questions(n: int, n_clusters: int) -> float:
    """Pairs within clusters if all had the mean size: what finding them again would ask."""
    return n * n / (2 * n_clusters) if n_clusters else 0.0


def budget(n: int, n_clusters: int, n_unknown: int, x: float = 8) -> float:
    return min(most_questions(n, n_clusters), n_unknown) / x


def pack(ops: list[Op], limit: float) -> list[Op]:
    """Scan by falling ratio; take gaining operations on clusters of their own until the limit is reached."""
    taken, used, cost = [], set(), 0
    for o in sorted((o for o in ops if o.cost and o.est > EPS), key=lambda o: (-o.ratio, o.op_id)):
        if cost >= limit:
            break
        if not o.touches & used:
            taken.append(o)
            used |= o.touches
            cost += o.cost
    return taken


def refine_batched(cid: dict, book: Book, x: float = 8, m: int = 20, stop: str = "algorithm", estimator: str = "histogram") -> tuple[dict, list[dict]]:
    r, history, changed = Refiner(cid, book, estimator, m), [], None
    while True:
        r.free(changed)
        unknown = sum(not book.known(p) for p in book.scores)
        limit = budget(len(r.cid), len(r.members), unknown, x)
        chosen = pack(r.ops(), limit)
        if not chosen:
            return r.cid, history
        asked = book.ask([p for o in chosen for p in r.pairs_of(o)])
        exact = {o.op_id: r.exact(o) for o in chosen}
        good = [o for o in chosen if exact[o.op_id] > EPS]
        benefit, cost = sum(o.est for o in chosen), sum(o.cost for o in chosen)
        row = {"ops": len(chosen), "applied": len(good), "asked": asked, "benefit": benefit, "exact_benefit": sum(exact.values()), "cost": cost, "psi": benefit / cost}
        history.append(row | {"most": most_questions(len(r.cid), len(r.members)), "unknown": unknown, "limit": limit})
        changed = set().union(*(o.touches for o in chosen))
        changed = (changed | r.apply(good)) & r.members.keys()
        r.rebuild()
        if not good and stop == "algorithm":
            return r.cid, history


class Sets:
    """Disjoint sets named by their smallest member."""

    def __init__(self):
        self.up: dict = {}

    def find(self, v):
        root = v
        while self.up.get(root, root) != root:
            root = self.up[root]
        while self.up.get(v, v) != root:
            self.up[v], v = root, self.up[v]
        return root

    def join(self, x, y):
        x, y = sorted((self.find(x), self.find(y)))
        self.up[y] = x
        return x, y


def closure(records: list, pairs) -> dict:
    s = Sets()
    for x, y in pairs:
        s.join(x, y)
    return {v: s.find(v) for v in records}


class Deductions:
    """What follows by transitivity from the answers so far."""

    def __init__(self):
        self.sets, self.apart = Sets(), defaultdict(set)

    def follows(self, p) -> bool | None:
        x, y = self.sets.find(p[0]), self.sets.find(p[1])
        return True if x == y else False if y in self.apart[x] else None

    def learn(self, p, yes: bool) -> None:
        x, y = self.sets.find(p[0]), self.sets.find(p[1])
        if x == y:
            return
        if not yes:
            self.apart[x].add(y)
            self.apart[y].add(x)
            return
        low, high = self.sets.join(x, y)
        for z in self.apart.pop(high, set()):
            self.apart[z].discard(high)
            if z != low:
                self.apart[z].add(low)
                self.apart[low].add(z)


def transitive_by_score(records: list, book: Book, mode: str = "waves") -> dict:
    """Pairs by falling score; what follows by transitivity is not asked.

    In waves, all pairs are asked together that would be needed even if every earlier open pair were a
    yes; the answers used are those of the serial order.
    """
    order = sorted(book.scores, key=lambda p: (-book.scores[p], p))
    d = Deductions()
    if mode == "serial":
        for p in order:
            if d.follows(p) is None:
                book.ask([p])
                d.learn(p, book.yes(p))
        return {v: d.sets.find(v) for v in records}
    rest = order
    while True:
        rest = [p for p in rest if d.follows(p) is None]
        if not rest:
            return {v: d.sets.find(v) for v in records}
        trial, wave = Sets(), []
        for p in rest:
            x, y = (trial.find(d.sets.find(v)) for v in p)
            if x != y:
                wave.append(p)
                trial.join(x, y)
        book.ask(wave)
        for p in wave:
            if d.follows(p) is None:
                d.learn(p, book.yes(p))


def transitive_by_node(records: list, book: Book) -> dict:
    """Records by falling expected number of duplicates; one question to each earlier cluster in reach."""
    near = neighbours(book.scores)
    weight = {v: round(sum(book.scores[key(v, u)] for u in near[v]), 9) for v in records}
    d, placed = Deductions(), set()
    for v in sorted(records, key=lambda v: (-weight[v], v)):
        best: dict = {}
        for u in near[v]:
            if u in placed:
                c, p = d.sets.find(u), key(v, u)
                if c not in best or (-book.scores[p], p) < (-book.scores[best[c]], best[c]):
                    best[c] = p
        for p in sorted(best.values(), key=lambda p: (-book.scores[p], p)):
            if d.follows(p) is None:
                book.ask([p])
                d.learn(p, book.yes(p))
        placed.add(v)
    return {v: d.sets.find(v) for v in records}


def transitive_by_node_arrays(a: np.ndarray, b: np.ndarray, f: np.ndarray, yes: np.ndarray) -> tuple[dict, np.ndarray]:
    """``transitive_by_node`` over the ends of pairs in array steps; also each pair's question number, 0 if not asked."""
    ids, (x, y) = numbered(a, b)
    n, at = len(ids), np.concatenate([x, y])
    start = np.concatenate([[0], np.bincount(at, minlength=n).cumsum()])
    pair = np.argsort(at, kind="stable").astype(np.int32)
    del at
    near = np.concatenate([y, x])[pair]
    pair[pair >= len(x)] -= len(x)
    weight = np.array([round(w, 9) for w in (np.bincount(x, f, n) + np.bincount(y, f, n)).tolist()])
    label, members, apart = np.arange(n), {v: [v] for v in range(n)}, defaultdict(set)
    placed, asked, questions = np.zeros(n, bool), np.zeros(len(x), np.int64), 0
    for v in np.lexsort((np.arange(n), -weight)).tolist():
        mine = slice(start[v], start[v + 1])
        met = placed[near[mine]]
        u, p = near[mine][met], pair[mine][met]
        # of a record's pairs, the smaller neighbour is the earlier one
        best = np.lexsort((u, -f[p]))
        _, first = np.unique(label[u[best]], return_index=True)
        best = best[np.sort(first)]
        for w, q in zip(u[best].tolist(), p[best].tolist(), strict=True):
            c, d = int(label[v]), int(label[w])
            if c == d or d in apart[c]:
                continue
            questions += 1
            asked[q] = questions
            if not yes[q]:
                apart[c].add(d)
                apart[d].add(c)
                continue
            low, high = min(c, d), max(c, d)
            moved = members.pop(high)
            label[moved] = low
            members[low] += moved
            for z in apart.pop(high, set()):
                apart[z].discard(high)
                if z != low:
                    apart[z].add(low)
                    apart[low].add(z)
        placed[v] = True
    return dict(zip(ids.tolist(), ids[label].tolist(), strict=True)), asked


def ask_all(records: list, book: Book, cluster: str = "sorted_neighbourhood", order: list | None = None, sort_keys: dict | None = None, window: int = 10) -> dict:
    """One batch with every candidate, then a clustering of the positive answers."""
    book.ask(book.scores)
    good = [p for p in book.scores if book.yes(p)]
    if cluster == "closure":
        return closure(records, good)
    if cluster == "sorted_neighbourhood":
        yes, links = set(good), []
        for by in (sort_keys or {"rid": {v: v for v in records}}).values():
            line = sorted(records, key=lambda v: (by[v], v))
            links += [p for i, v in enumerate(line) for u in line[i + 1 : i + window] for p in [key(v, u)] if p in yes]
        return closure(records, links)
    cid, _ = pivot(records, book, order or sorted(records), k_policy="all")
    if cluster == "full_refine":
        r = Refiner(cid, book)
        r.free()
        return r.cid
    return cid


def machine_only(records: list, scores: dict, mode: str = "pivot", threshold: float = 0.5, order: list | None = None) -> dict:
    good = {p: s for p, s in scores.items() if s > threshold}
    if mode == "closure":
        return closure(records, good)
    book = Book(good, dict.fromkeys(good, (1, 1)))
    return pivot(records, book, order or sorted(records), k_policy="all")[0]


def budgeted_rescoring(records: list, book: Book, limit: int, batch: int = 50, m: int = 20, order: list | None = None) -> dict:
    """Ask the pairs whose estimated confidence is nearest one half, re-estimate, until the budget is spent."""
    held: dict = {}
    for p in book.asked:
        Histogram.count(held, book.scores[p], book.fc(p))
    left = defaultdict(list)  # open pairs by score, the last one first
    for p in sorted(book.scores, reverse=True):
        if not book.known(p):
            left[book.scores[p]].append(p)
    h = Histogram.of_counts(held, m)
    while len(book.asked) < limit and left:
        far = defaultdict(list)
        for f in left:
            far[round(abs(h.estimate(f) - 0.5), 9)].append(f)
        chosen, room = [], min(batch, limit - len(book.asked))
        for d in sorted(far):
            heads = [(left[f][-1], f) for f in far[d]]
            heapq.heapify(heads)
            while heads and len(chosen) < room:
                p, f = heapq.heappop(heads)
                chosen.append(left[f].pop())
                if left[f]:
                    heapq.heappush(heads, (left[f][-1], f))
                else:
                    del left[f]
            if len(chosen) == room:
                break
        book.ask(chosen)
        for p in chosen:
            Histogram.count(held, book.scores[p], book.fc(p))
        h = Histogram.of_counts(held, m)
    scores = {p: book.fc(p) if book.known(p) else h.estimate(s) for p, s in book.scores.items()}
    return machine_only(records, scores, order=order)


def rescoring_batches(a: np.ndarray, b: np.ndarray, f: np.ndarray, fc: np.ndarray, limit: int, batch: int = 50, m: int = 20) -> np.ndarray:
    """The batch in which ``budgeted_rescoring`` asks each pair, 0 for those it leaves open.

    Pairs of one score are asked in their order, so a score is its number of answers and their sum.
    """
    place = np.empty(len(a), np.int32)
    place[np.lexsort((b, a))] = np.arange(len(a), dtype=np.int32)
    order = np.lexsort((place, f))
    scores, begin = np.unique(f[order], return_index=True)
    place, fc, end = place[order], fc[order], np.append(begin[1:], len(a))
    head, total, asked, n_batches = begin.copy(), np.zeros(len(scores)), np.zeros(len(a), np.int64), 0
    spent = 0
    while spent < limit and (left := np.flatnonzero(head < end)).size:
        est = estimates(scores, head - begin, total, m)
        far = np.round(np.abs(est[left] - 0.5), 9)
        room, chosen = min(batch, limit - spent), []
        for d in np.unique(far):
            same = left[far == d]
            open_ = room - len(chosen)
            if len(same) > open_:  # only these heads can be among the next
                same = same[np.argpartition(place[head[same]], open_ - 1)[:open_]]
            heads = [(int(place[head[s]]), int(s)) for s in same]
            heapq.heapify(heads)
            while heads and len(chosen) < room:
                _, s = heapq.heappop(heads)
                at = int(head[s])
                chosen.append(at)
                total[s] += fc[at]
                head[s] += 1
                if head[s] < end[s]:
                    heapq.heappush(heads, (int(place[head[s]]), s))
            if len(chosen) == room:
                break
        n_batches += 1
        asked[order[chosen]] = n_batches
        spent += len(chosen)
    return asked


def cost_of(cid: dict, scores: dict) -> float:
    """Disagreement from candidate edges and cluster sizes."""
    size: dict = defaultdict(int)
    for c in cid.values():
        size[c] += 1
    inside = sum(s for p, s in scores.items() if cid[p[0]] == cid[p[1]])
    return sum(scores.values()) + sum(n * (n - 1) / 2 for n in size.values()) - 2 * inside


def pivot_best_of(records: list, scores: dict, orders: list[list]) -> dict:
    """The cheapest of several pivot clusterings under given scores."""
    return min((machine_only(records, scores, order=o) for o in orders), key=lambda c: (round(cost_of(c, scores), 9), sorted(c.items())))


def best_element_move(cid: dict, scores: dict) -> dict:
    """Move the one record whose move lowers the cost most, until no move does.

    Of equal gains the smaller record moves, and rather to a cluster of its own, then to the cluster with
    the smaller record.
    """
    near, cid = neighbours(scores), smallest_names(cid)
    members: dict = defaultdict(set)
    for v, c in cid.items():
        members[c].add(v)
    low, fresh = {c: c for c in members}, count()
    to: dict = {v: defaultdict(float) for v in cid}  # sums of scores from a record to clusters
    for (x, y), f in scores.items():
        to[x][cid[y]] += f
        to[y][cid[x]] += f

    def best_of(v):
        c = cid[v]
        stay = 2 * to[v][c] - (len(members[c]) - 1)
        moves = [(-round(2 * f - len(members[t]) - stay, 9), v, 1, low[t], t) for t, f in to[v].items() if t != c and members[t]]
        return min([*moves, (round(stay, 9), v, 0, v, None)])

    best = {v: best_of(v) for v in cid}
    while best:
        down, v, _, _, t = min(best.values(), key=lambda m: m[:4])
        if -down <= EPS:
            break
        old, t = cid[v], ("alone", next(fresh)) if t is None else t
        cid[v] = t
        members[old].discard(v)
        members[t].add(v)
        for u in near[v]:
            f = scores[key(v, u)]
            to[u][old] -= f
            to[u][t] += f
        changed = {v, *near[v]}
        for c in (old, t):
            if members[c]:
                low[c] = min(members[c])
                changed |= members[c].union(*(near[w] for w in members[c]))
        for u in changed:
            best[u] = best_of(u)
    return smallest_names(cid)


def draw(*parts) -> float:
    """A number from 0 to below 1 from the MD5 of the parts, as in the distributed forms."""
    return int(hashlib.md5("|".join(map(str, parts)).encode()).hexdigest()[:8], 16) / 2**32


def machine_parallel_pivot(records: list, scores: dict, rate: float = 0.1, seed: int = 0, threshold: float = 0.5) -> dict:
    """Several random pivots a round without rank order between them, as earlier parallel forms do.

    Who is drawn in a round follows from a hash; if nobody is, the smallest record left is the pivot.
    """
    near = neighbours(p for p, s in scores.items() if s > threshold)
    left, cid, n = sorted(records), {}, 0
    while left:
        drawn = {v for v in left if draw(seed, n, v) < rate} or {left[0]}
        for v in left:
            if v in drawn:
                cid[v] = v
            elif mine := near[v] & drawn:
                cid[v] = min(mine)
        left = [v for v in left if v not in cid]
        n += 1
    return cid


def score_cut(told) -> float:
    """The score from which on a yes is the better guess, from (score, yes) of answered pairs; above 1 if never."""
    cut = 1.1
    told = sorted(told)
    best = right = sum(not y for _, y in told)
    for i in range(len(told) - 1, -1, -1):
        f, y = told[i]
        right += 1 if y else -1
        # equal scores fall on one side together
        if right > best and (i == 0 or told[i - 1][0] < f):
            best, cut = right, f
    return cut


def sampled_generalisation(records: list, book: Book, n_samples: int = 5, sample_size: int = 40, seed: int = 0) -> dict:
    """Let the crowd judge the candidates of small samples, learn the score threshold, take the closure."""
    for i in range(n_samples):
        s = set(sorted(records, key=lambda v: (draw(seed, "sample", i, v), v))[:sample_size])  # noqa: B023
        book.ask([p for p in book.scores if p[0] in s and p[1] in s])
    cut = score_cut([(book.scores[p], book.yes(p)) for p in book.asked])
    return closure(records, [p for p, s in book.scores.items() if s >= cut])


def f1_of(cid: dict, truth: dict) -> dict:
    both, mine, real = defaultdict(int), defaultdict(int), defaultdict(int)
    for v, c in cid.items():
        both[c, truth[v]] += 1
        mine[c] += 1
        real[truth[v]] += 1
    tp, predicted, actual = (sum(n * (n - 1) // 2 for n in d.values()) for d in (both, mine, real))
    prec, recall = (tp / predicted if predicted else 1.0), (tp / actual if actual else 1.0)
    return {"prec": prec, "recall": recall, "f1": 2 * prec * recall / (prec + recall) if prec + recall else 0.0}
