"""A block of counters under a long series of insertions and deletions, taken by chunks of one kind, with the results of the
walk event by event.

Why that is possible: the primary counters are sums, so their values at every event are running sums. Inside a chunk of
insertions a key's counters in the secondary turn from zero once, and inside a chunk of deletions its least one turns zero
once; between the turns all steps add up. A chunk of deletions takes its number from a counter of minimal increase, down
to zero. A chunk of insertions raises the estimate of a key whose least counter no other key raises by one each; the rest,
a key that another one disturbs, has E_j = j + max(G_l - l + 1 for l <= j) with G_l, the least of its counters at its l-th
insertion without its own ones, and only keys that disturb each other are walked, alone.
"""

from __future__ import annotations

import numpy as np
import pandas as pd

#: Events that are taken at once, and a number above all counters.
CHUNK, BIG = 1 << 18, 1 << 60


def _spots(v: np.ndarray, a: list[float], m: int) -> np.ndarray:
    """Distinct places of the keys among m counters; m + 1 stands for a repeat."""
    x = v.astype(float)[:, None] * np.array(a)
    slots = np.sort((float(m) * (x - np.floor(x))).astype(np.int64), axis=1)
    slots[:, 1:][slots[:, 1:] == slots[:, :-1]] = m + 1
    return slots


def _order(c: np.ndarray, most: int) -> np.ndarray:
    return np.argsort(c.astype(np.uint16) if most < 1 << 16 else c, kind="stable")


class Walk:
    """Minimum selection and minimal increase in m counters, the recurring minimum in m1 and m2, with and without a marker."""

    def __init__(self, a1: list[float], a2: list[float], a3: list[float], m: int, m1: int, m2: int):
        self.of = ((a1, m), (a1, m1), (a2, m2), (a3, m))
        self.places = [np.zeros((0, len(a1)), np.int64) for _ in self.of]
        self.at: dict[int, int] = {}
        self.keys, self.net = np.zeros(0, np.int64), np.zeros(0, np.int64)
        self.mi, self.one, self.two, self.kept = (np.zeros(x + 2, np.int64) for x in (m, m1, m2, m2))
        self.marks = np.zeros(m + 2, bool)
        self._close()

    def _close(self) -> None:
        """What stands for a repeat is never the least, never zero and always marked."""
        for cells in (self.mi, self.one, self.two, self.kept):
            cells[-1] = BIG
        self.marks[-1] = True

    def feed(self, keys: np.ndarray, w: int) -> None:
        """Insertions (w = 1) or deletions (w = -1) of the keys, in order."""
        for i in range(0, len(keys), CHUNK):
            codes, own = pd.factorize(keys[i : i + CHUNK])
            if new := [x for x in own.tolist() if x not in self.at]:
                self.at |= {x: len(self.at) + i for i, x in enumerate(new)}
                more = np.array(new, np.int64)
                self.keys, self.net = np.append(self.keys, more), np.append(self.net, np.zeros(len(new), np.int64))
                self.places = [np.vstack([p, _spots(more, a, m)]) for p, (a, m) in zip(self.places, self.of)]
            e = np.array([self.at[x] for x in own.tolist()], np.int64)[codes]
            times = np.bincount(e, minlength=len(self.keys))
            alone, low = self._alone(e, times, w)
            (self._insert if w > 0 else self._delete)(e, times, alone, low)
            self.net += w * times
            self._close()

    def _sum(self, which: int, times: np.ndarray, size: int) -> np.ndarray:
        """times added up by counter."""
        return np.bincount(self.places[which].ravel(), np.repeat(times, self.places[which].shape[1]), size).astype(np.int64)

    def _alone(self, e: np.ndarray, times: np.ndarray, w: int) -> tuple[np.ndarray, np.ndarray]:
        """For every event whether the least primary counter of its key stands alone just after it, and that least. A key with two
        counters of its own has two equal least ones, its count; only the counters of the others (open) are followed."""
        p, size = self.places[1], len(self.one)
        users = np.bincount(p.ravel(), minlength=size)
        users[-1] = 0
        open_ = (users[p] == 1).sum(axis=1) < 2
        need = np.zeros(size, bool)
        need[p[open_]] = True
        need[-1] = False
        flat = p[e].ravel()
        which = np.flatnonzero(need[flat])
        which = which[_order(flat[which], size)]
        c = flat[which]
        start = np.cumsum(np.bincount(c, minlength=size)) - np.bincount(c, minlength=size)
        vals = np.full(len(flat), BIG)
        vals[which] = self.one[c] + w * (np.arange(len(c)) - start[c] + 1)
        self.one += w * self._sum(1, times, size)
        self.open, of = open_, np.flatnonzero(open_[e])
        vals = np.ascontiguousarray(vals.reshape(len(e), -1)[of].T)
        alone, low = np.zeros(len(e), bool), np.full(len(e), -1)
        low[of] = least = vals.min(axis=0)
        alone[of] = (vals == least).sum(axis=0) == 1
        return alone, low

    def _insert(self, e: np.ndarray, times: np.ndarray, alone: np.ndarray, low: np.ndarray) -> None:
        self._increase(e, times)
        first = np.full(len(self.keys), len(e))
        at = np.flatnonzero(alone)[::-1]
        first[e[at]] = at
        since = np.where(self.marks, -1, len(e))
        np.minimum.at(since, self.places[3], first[:, None])
        marked = since[self.places[3]].max(axis=1)
        self._raise(self.two, alone, low, e)
        self._raise(self.kept, alone | (np.arange(len(e)) > marked[e]), low, e)
        self.marks[self.places[3][first < len(e)]] = True

    def _delete(self, e: np.ndarray, times: np.ndarray, alone: np.ndarray, low: np.ndarray) -> None:
        self.mi = np.maximum(0, self.mi - self._sum(0, times, len(self.mi)))
        marked = self.marks[self.places[3]].all(axis=1)
        self._lower(self.two, alone, e)
        self._lower(self.kept, alone | marked[e], e)

    def _raise(self, second: np.ndarray, moves: np.ndarray, low: np.ndarray, e: np.ndarray) -> None:
        """A key whose counters in the secondary are all above zero adds one for every event that moves; another one adds its
        least primary counter first."""
        at, p = np.flatnonzero(moves), self.places[2]
        add = np.bincount(e[at], minlength=len(p))
        first = np.zeros(len(p), np.int64)
        first[e[at[::-1]]] = at[::-1]
        there = second > 0
        late = np.flatnonzero((add > 0) & ~there[p].all(axis=1))
        for v in late[np.argsort(first[late])].tolist():
            if not there[p[v]].all():
                add[v] += (low[first[v]] if self.open[v] else self.net[v] + np.count_nonzero(e[: first[v] + 1] == v)) - 1
                there[p[v]] = True
        second += self._sum(2, add, len(second))
        second[-1] = BIG

    def _lower(self, second: np.ndarray, moves: np.ndarray, e: np.ndarray) -> None:
        """Deletions that move take one from each counter while the least is above zero. Keys whose counters cannot fall below
        zero are done at once, the others follow their events on the counters that can."""
        p, e = self.places[2], e[moves]
        e = e[second[p].min(axis=1)[e] > 0]
        times = np.bincount(e, minlength=len(p))
        short = second < self._sum(2, times, len(second))
        short[-1] = False
        risky = short[p].any(axis=1) & (times > 0)
        if risky.any():
            spots = {v: [i for i in p[v].tolist() if short[i]] for v in np.flatnonzero(risky).tolist()}
            users = np.bincount([i for s in spots.values() for i in s], minlength=len(second))
            left = {i: int(second[i]) for s in spots.values() for i in s}
            for v in [v for v, s in spots.items() if all(users[i] == 1 for i in s)]:
                times[v], risky[v] = min([times[v], *(left[i] for i in spots[v])]), False
            done = dict.fromkeys(np.flatnonzero(risky).tolist(), 0)
            for v in e[risky[e]].tolist():
                if all(left[i] for i in spots[v]):
                    done[v] += 1
                    for i in spots[v]:
                        left[i] -= 1
            for v, n in done.items():
                times[v] = n
        second -= self._sum(2, times, len(second))
        second[-1] = BIG

    # Minimal increase -------------------------------------------------------------------------------------------------

    def _increase(self, e: np.ndarray, times: np.ndarray) -> None:
        here = np.flatnonzero(times)
        p, n, held = self.places[0][here], times[here], self.mi[self.places[0][here]]
        least = held.min(axis=1)
        clean = self._undisturbed(p, least, least + n)
        end = least + n
        if not clean.all():
            order = _order(e, len(times))
            stop = np.cumsum(times)
            when = [order[stop[v] - times[v] : stop[v]] for v in here.tolist()]
            self._disturbed(p, held, least, clean, end, when)
        np.maximum.at(self.mi, p, end[:, None])

    def _undisturbed(self, p: np.ndarray, least: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Keys with a counter that holds their least and that no other key raises above it in this chunk, as far as two rounds
        tell."""
        n, k = p.shape
        real = p != len(self.mi) - 1
        clean = np.zeros(n, bool)
        for _ in range(3):
            top = np.where(clean, end, BIG)
            o = np.lexsort((np.repeat(top, k), p.ravel()))  # by counter, the highest last
            c, who = p.ravel()[o], np.arange(n * k)[o] // k
            last, prior = np.zeros(len(self.mi), np.int64), np.full(len(self.mi), -1, np.int64)
            last[c] = np.arange(len(c))  # of equal indices the last one stays
            own = who[last]
            before = last - 1
            same = (before >= 0) & (c[np.maximum(before, 0)] == np.arange(len(self.mi)))
            prior[same] = top[who[before[same]]]
            other = np.where(own[p] == np.arange(n)[:, None], prior[p], top[own[p]])
            now = (real & (self.mi[p] <= least[:, None]) & (other <= least[:, None])).any(axis=1)
            if (now == clean).all():
                break
            clean |= now
        return clean

    def _disturbed(self, p: np.ndarray, held: np.ndarray, least: np.ndarray, clean: np.ndarray, end: np.ndarray, when: list[np.ndarray]) -> None:
        """Sets end of the keys that are not clean."""
        users: dict[int, list[int]] = {}
        for v, row in enumerate(p.tolist()):
            for i in row:
                users.setdefault(i, []).append(v)
        users[len(self.mi) - 1] = []
        hard = np.flatnonzero(~clean).tolist()
        group = {v: v for v in hard}

        def root(v: int) -> int:
            while group[v] != v:
                group[v] = group[group[v]]
                v = group[v]
            return v

        alone, shared = {}, {}
        for v in hard:
            rest, mixed = None, []
            for i, c in zip(p[v].tolist(), held[v].tolist()):
                if c == BIG:
                    continue
                value = c
                others = [u for u in users[i] if u != v]
                for u in others:
                    if clean[u] and end[u] > c:
                        before = np.searchsorted(when[u], when[v])
                        value = np.maximum(value, np.where(before > 0, least[u] + before, 0))
                if any(not clean[u] for u in others):
                    mixed.append((i, value))
                    for u in others:
                        if not clean[u]:
                            group[root(u)] = root(v)
                else:
                    rest = value if rest is None else np.minimum(rest, value)
            alone[v], shared[v] = rest, mixed
        groups: dict[int, list[int]] = {}
        for v in hard:
            groups.setdefault(root(v), []).append(v)
        for some in groups.values():
            if len(some) > 1:
                self._together(some, alone, shared, end, when)
            else:
                v, n = some[0], len(when[some[0]])
                end[v] = n + (np.broadcast_to(alone[v], n) - np.arange(n)).max()

    def _together(self, some: list[int], alone: dict, shared: dict, end: np.ndarray, when: list[np.ndarray]) -> None:
        """Event by event: each key with the least of the counters that it shares with none of the others, and those it shares."""
        at = np.concatenate([when[v] for v in some])
        who = np.repeat(np.arange(len(some)), [len(when[v]) for v in some])[np.argsort(at)]
        number = {i: x for x, i in enumerate(dict.fromkeys(i for v in some for i, _ in shared[v]))}
        cells, est = [0] * len(number), [0] * len(some)
        full = lambda x, n: np.broadcast_to(BIG if x is None else x, n).tolist()
        own = [iter(full(alone[v], len(when[v]))) for v in some]
        others = [[(number[i], iter(full(x, len(when[v])))) for i, x in shared[v]] for v in some]
        for v in who.tolist():
            low = next(own[v])
            for i, x in others[v]:
                c, x = cells[i], next(x)
                if x > c:
                    c = x
                if c < low:
                    low = c
            if low < est[v]:
                low = est[v]
            est[v] = low = low + 1
            for i, _ in others[v]:
                if cells[i] < low:
                    cells[i] = low
        for v, x in zip(some, est):
            end[v] = x

    def estimates(self) -> dict[str, np.ndarray]:
        """By method, of all keys so far."""
        pm, p1, p2, p3 = self.places
        cells = self.one[p1]
        low, other, own = cells.min(axis=1), self.two[p2].min(axis=1), self.kept[p2].min(axis=1)
        ms = self._sum(0, self.net, len(self.mi))
        ms[-1] = BIG
        recurs = (cells == low[:, None]).sum(axis=1) > 1
        stays = self.marks[p3].all(axis=1) & (own > 0)
        return {
            "ms": ms[pm].min(axis=1), "mi": self.mi[pm].min(axis=1), "rm": np.where(recurs | (other == 0), low, other),
            "rm_marked": np.where(stays, np.minimum(low, own), low),
        }
