"""Many runs of a cursor join side by side, as arrays: every run takes the steps of cursor.Run, one step of all runs at a time."""

from __future__ import annotations

import numpy as np

from grove.model import Twig

END = np.iinfo(np.int64).max
MOST_WIDE = 60  # streams of one tag in a run, as sets of them are kept as bits
WORTH = 30  # runs beside the longest one from which a step of all is cheaper than steps of each


class Together:
    """run: numbers from 0 on; rows come in order of run and start, with the place of their tag in the twig and a number of their stream
    within the tag; by_level: that of its level. related(parent's place, child's place, streams, streams) tells whether the second stream is a solution stream of the first."""

    def __init__(self, twig: Twig, run, start, end, level, node, stream, related, look_ahead: int | None = None, by_level: bool = False):
        place = {t: k for k, t in enumerate(twig.tags)}
        self.nodes = twig.nodes()
        self.kids = [[place[c.tag] for c in n.children] for n in self.nodes]
        self.up = [place[p.tag] if (p := twig.parent_of().get(n.tag)) is not None else -1 for n in self.nodes]
        self.pc = [n.axis == "pc" for n in self.nodes]
        self.leaves = [place[n.tag] for n in twig.leaves()]
        self.below = [[place[x] for x in twig.shape[2][n.tag]] for n in self.nodes]
        self.look_ahead = look_ahead
        n, many = int(run[-1]) + 1, len(self.nodes)
        wide = int(stream.max()) + 1
        key = (run * many + node) * wide + stream
        order = np.argsort(key, kind="stable")
        key = key[order]
        self.start, self.end, self.level = (np.append(x[order], END) for x in (start, end, level))
        lo = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
        hi = np.append(lo[1:], len(key))
        group, ident = key[lo] // wide, key[lo] % wide
        first = np.flatnonzero(np.append(True, group[1:] != group[:-1]))
        rank = ident - int(ident.min()) if by_level else np.arange(len(lo)) - np.repeat(first, np.diff(np.append(first, len(lo))))
        self.by_level = by_level
        self.ids = np.arange(n)
        self.at, self.stop, names = [], [], []
        for t in range(many):
            mine = group % many == t
            shape = n, int(rank[slice(None) if by_level else mine].max(initial=0)) + 1
            at, stop, name = np.zeros(shape, np.int64), np.zeros(shape, np.int64), np.full(shape, -1)
            where = group[mine] // many, rank[mine]
            at[where], stop[where], name[where] = lo[mine], hi[mine], ident[mine]
            self.at.append(at)
            self.stop.append(stop)
            names.append(name)
        self.a = [np.where(p < h, self.start[p], END) for p, h in zip(self.at, self.stop, strict=True)]
        self.z = [np.where(p < h, self.end[p], END) for p, h in zip(self.at, self.stop, strict=True)]
        # solution streams, and in how many indexes a stream is: that of its tag, and each other set of solution streams
        self.rel, self.sets = [None] * many, [np.ones(x.shape, np.int64) for x in self.at]
        for c in range(1, many):
            p = self.up[c]
            above, own = names[p][:, :, None], names[c][:, None, :]
            there = (above >= 0) & (own >= 0)
            rel = there & related(p, c, above, own)
            if (rel == there).all():
                continue
            bit = np.arange(names[c].shape[1])
            full = ((names[c] >= 0) << bit).sum(1)[:, None]
            sets = np.sort(np.where(names[p] >= 0, (rel << bit).sum(2), full), axis=1)
            fresh = sets != full
            fresh[:, 1:] &= sets[:, 1:] != sets[:, :-1]
            self.rel[c] = None if by_level else rel
            self.sets[c] += (((sets[:, :, None] >> bit) & 1) * fresh[:, :, None]).sum(1)
        self.stack = [np.zeros((n, 4), np.int64) if k else None for k in self.kids]
        self.size = [np.zeros(n, np.int64) for _ in self.kids]
        zero = lambda: np.zeros(n, np.int64)
        self.stacked, self.scanned, self.updates, self.peak, self.found, self.refused = zero(), zero(), zero(), zero(), zero(), zero()
        self.told = {k: zero() for k in ("scanned", "updates", "peak", "found", "refused")}
        self.paths: list[tuple] = []  # (leaf, runs, places of the rows of each path)
        if look_ahead:
            self._ahead(key // wide, many)

    def _ahead(self, group, many) -> None:
        """For elements and P-C children: the child's first row behind the start, the first behind the end, and the last between that lies one level below."""
        n = len(group)
        run = group // many
        begin = np.full(int(run[-1]) + 1, END)
        np.minimum.at(begin, run, self.start[:n])
        start = self.start[:n] - begin[run]
        span = int(start.max()) + 2
        end = np.minimum(self.end[:n] - begin[run], span - 1)
        deep = int(self.level[:n].max()) + 2
        place = group * span + start
        by_level = (group * deep + self.level[:n]) * span + start
        rows = np.argsort(by_level, kind="stable")
        by_level = by_level[rows]
        self.ahead = {}
        for c in range(1, many):
            if not self.pc[c]:
                continue
            mine = np.flatnonzero(group % many == self.up[c])
            other = run[mine] * many + c
            lo, hi, last = (np.zeros(n + 1, np.int64) for _ in range(3))
            lo[mine] = np.searchsorted(place, other * span + start[mine], "right")
            hi[mine] = np.searchsorted(place, other * span + end[mine], "left")
            base = (other * deep + self.level[mine] + 1) * span
            k = np.searchsorted(by_level, base + end[mine], "left") - 1
            last[mine] = np.where((k >= 0) & (by_level[k] > base + start[mine]), rows[k], -1)
            self.ahead[c] = lo, hi, last

    def _advance(self, t, runs, cols) -> None:
        at = self.at[t][runs, cols] + 1
        self.at[t][runs, cols] = at
        ended = at >= self.stop[t][runs, cols]
        self.a[t][runs, cols] = np.where(ended, END, self.start[at])
        self.z[t][runs, cols] = np.where(ended, END, self.end[at])
        n = len(self.ids)
        self.scanned += np.bincount(runs, minlength=n)
        self.updates += np.bincount(runs, self.sets[t][runs, cols], n).astype(np.int64)

    def _first(self, t):
        return self.a[t][:, 0] if self.a[t].shape[1] == 1 else self.a[t].min(1)

    def _select(self, q, some):
        """For the runs ``some``: the node whose earliest head is next, or -1 where heads were passed over, so that it has to be asked again."""
        got = np.full(len(some), q)
        if not self.kids[q]:
            return got
        left = some.copy()
        for c in self.kids[q]:
            if self.kids[c]:
                open_ = left & ~self.finished[c]
                below = self._select(c, open_)
                other = open_ & (below != c)
                got[other] = below[other]
                left &= ~other
        bar, near, child = None, None, None
        for c in self.kids[q]:
            head = np.where(self.finished[c], END, self.first[c])
            mine = head[:, None]
            if self.by_level:  # streams stand by their levels: the next, or the earliest of all further
                mine = np.full_like(self.a[c], END)
                further = self.a[c][:, 1:]
                mine[:, :-1] = further if self.pc[c] else np.minimum.accumulate(further[:, ::-1], axis=1)[:, ::-1]
                mine[self.finished[c]] = END
            elif self.rel[c] is not None:
                mine = np.where(self.finished[c][:, None], END, np.where(self.rel[c], self.a[c][:, None, :], END).min(2))
            bar = mine if bar is None else np.maximum(bar, mine)
            if near is None:
                near, child = head, np.full(len(some), c)
            else:
                child = np.where(head < near, c, child)
                near = np.minimum(near, head)
        runs, cols = np.nonzero((self.z[q] < bar) & left[:, None])
        if len(runs):
            self._advance(q, runs, cols)
            self.first[q] = self._first(q)
            got[runs] = -1
            left[runs] = False
        down = left & (self.first[q] >= near)
        got[down] = child[down]
        return got

    def _pop(self, t, runs, start):
        """Stacked elements that end before the start go; what stays is an array with a mask. Stacked elements lie one in another."""
        stack, size = self.stack[t][runs], self.size[t][runs]
        here = np.arange(stack.shape[1]) < size[:, None]
        here &= self.end[stack] >= start[:, None]
        left = here.sum(1)
        self.size[t][runs] = left
        self.stacked[runs] -= size - left
        return stack, here

    def _holds(self, c, stack, here, e):
        ok = here & (self.start[stack] < self.start[e][:, None]) & (self.end[stack] > self.end[e][:, None])
        return ok & (self.level[stack] == self.level[e][:, None] - 1) if self.pc[c] else ok

    def _take(self, t, runs, e) -> None:
        start, up = self.start[e], self.up[t]
        if self.kids[t]:
            self._pop(t, runs, start)
        if up >= 0:
            stack, here = self._pop(up, runs, start)
            ok = self._holds(t, stack, here, e).any(1)
            runs, e = runs[ok], e[ok]
        if self.look_ahead and self.kids[t]:
            ok = np.ones(len(e), bool)
            for c in self.kids[t]:
                if self.pc[c]:
                    lo, hi, last = (x[e] for x in self.ahead[c])
                    at = self.at[c][runs, 0]
                    lo = np.maximum(at, lo)
                    ok &= (last >= lo) | (hi > lo) & (hi - at >= self.look_ahead)
            self.refused[runs[~ok]] += 1
            runs, e = runs[ok], e[ok]
        if not len(runs):
            return
        self.peak[runs] = np.maximum(self.peak[runs], self.stacked[runs] + 1)
        if self.kids[t]:
            size = self.size[t][runs]
            if size.max() == self.stack[t].shape[1]:
                self.stack[t] = np.concatenate([self.stack[t], np.zeros_like(self.stack[t])], axis=1)
            self.stack[t][runs, size] = e
            self.size[t][runs] = size + 1
            self.stacked[runs] += 1
            return
        # from the leaf up: all lines of stacked elements above it
        lines, x, whose = [e], e, runs
        while up >= 0:
            stack = self.stack[up][whose]
            k, col = np.nonzero(self._holds(t, stack, np.arange(stack.shape[1]) < self.size[up][whose][:, None], x))
            x, whose = stack[k, col], whose[k]
            lines = [x, *(line[k] for line in lines)]
            t, up = up, self.up[up]
        self.found += np.bincount(whose, minlength=len(self.ids))
        self.paths.append((self.leaf, self.ids[whose], np.stack(lines, 1)))

    def _keep(self, left) -> None:
        """Runs that have ended tell their sums and go."""
        gone = ~left
        for k, v in self.told.items():
            v[self.ids[gone]] = getattr(self, k)[gone]
            setattr(self, k, getattr(self, k)[left])
        self.ids, self.stacked = self.ids[left], self.stacked[left]
        for xs in (self.at, self.stop, self.a, self.z, self.rel, self.sets, self.stack, self.size):
            xs[:] = [None if x is None else x[left] for x in xs]

    def go(self) -> Together:
        """Takes all runs to their ends: then told has (by run) scanned, updates, peak, found and refused, and paths what was found."""
        while len(self.ids):
            self.first = [self._first(t) for t in range(len(self.nodes))]
            self.finished = [np.logical_and.reduce([self.first[x] == END for x in self.below[t]]) for t in range(len(self.nodes))]
            live = ~self.finished[0]
            if live.sum() * 8 <= 7 * len(live):
                self._keep(live)
                continue
            got = self._select(0, live)
            got[~live] = -1
            for t in range(len(self.nodes)):
                runs = np.flatnonzero(got == t)
                if not len(runs):
                    continue
                cols = self.a[t][runs].argmin(1) if self.a[t].shape[1] > 1 else np.zeros(len(runs), np.int64)
                self.leaf = t
                self._take(t, runs, self.at[t][runs, cols])
                self._advance(t, runs, cols)
        return self

    def gathered(self) -> list[tuple]:
        """(leaf, run, places of rows) of the paths of each leaf, by run and in the order in which they were found."""
        out = []
        for leaf in self.leaves:
            mine = [x for x in self.paths if x[0] == leaf and len(x[1])]
            if mine:
                run, lines = np.concatenate([x[1] for x in mine]), np.concatenate([x[2] for x in mine])
                order = np.argsort(run, kind="stable")
                out.append((leaf, run[order], lines[order]))
        return out
