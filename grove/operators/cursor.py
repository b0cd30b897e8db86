"""The sequential part of the holistic joins, in plain Python over the streams of one document or group."""

from __future__ import annotations

from bisect import bisect_right
from collections import Counter
from heapq import heapify, heappop, heappush

from grove.model import Node, Twig

INF = float("inf")


class Stream:
    """A posting list in document order; only the head is seen and the cursor moves forward."""

    __slots__ = ("ident", "rows", "at", "start", "end", "sets")

    def __init__(self, ident, rows):
        self.ident, self.rows, self.at, self.sets = ident, rows, 0, []
        self.start, self.end = (rows[0][0], rows[0][1]) if rows else (INF, INF)

    @property
    def head(self):
        return self.rows[self.at]


class MinIndex:
    """The earliest head among a set of streams, kept up as cursors advance: a heap whose stale entries go when they come to the top."""

    __slots__ = ("heap",)

    def __init__(self, streams):
        self.heap = [(s.start, k, s) for k, s in enumerate(streams)]
        heapify(self.heap)
        for k, s in enumerate(streams):
            s.sets.append((self, k))

    def first(self):
        """(start, stream) of the earliest head, or (INF, None)."""
        heap = self.heap
        while heap and heap[0][0] != heap[0][2].start:
            heappop(heap)
        return (heap[0][0], heap[0][2]) if heap else (INF, None)


class Scan:
    """The same answer found anew each time, for comparison."""

    __slots__ = ("streams",)

    def __init__(self, streams):
        self.streams = streams

    def first(self):
        best = min(self.streams, key=lambda s: s.start, default=None)
        return (best.start, best) if best is not None else (INF, None)


class Run:
    """One run over one document. rows: stream id -> sorted (start, end, level); nodes: tag -> stream ids;
    solution: (stream id, child tag) -> stream ids, or None where all streams of the child qualify."""

    def __init__(self, twig: Twig, rows: dict, nodes: dict, solution: dict | None, look_ahead: int | None = None, min_index: bool = True, check=None):
        self.twig, self.look_ahead, self.check = twig, look_ahead, check
        self.nodes, self.parent, self.leaves_of = twig.shape
        self.streams = {t: [Stream(i, rows[i]) for i in ids if i in rows] for t, ids in nodes.items()}
        self.live = {t: sum(s.start < INF for s in ss) for t, ss in self.streams.items()}
        self.tag_of = {s: t for t, ss in self.streams.items() for s in ss}
        by_id = {(t, s.ident): s for t, ss in self.streams.items() for s in ss}
        make, shared = MinIndex if min_index else Scan, {}
        self.first = {t: make(ss) for t, ss in self.streams.items()}
        # streams with the same solution streams share one index
        self.solution = {}
        for n in twig.nodes():
            for s in self.streams[n.tag]:
                for c in n.children:
                    ids = nodes[c.tag] if solution is None else solution.get((s.ident, c.tag), ())
                    key = c.tag, tuple(i for i in ids if (c.tag, i) in by_id)
                    if key not in shared:
                        shared[key] = self.first[c.tag] if len(key[1]) == len(self.streams[c.tag]) else make([by_id[c.tag, i] for i in key[1]])
                    self.solution.setdefault((n.tag, s.ident), []).append(shared[key])
        self.stacks: dict[str, list] = {t: [] for t in twig.tags}
        self.stacked = 0
        self.paths: list[tuple[str, tuple]] = []
        self.trace: list[tuple[str, int]] = []
        self.measures: Counter = Counter()
        self.scanned = self.updates = self.peak = 0

    def finished(self, tag: str) -> bool:
        live = self.live
        for leaf in self.leaves_of[tag]:
            if live[leaf]:
                return False
        return True

    def advance(self, s: Stream) -> None:
        s.at += 1
        if s.at < len(s.rows):
            s.start, s.end = s.rows[s.at][0], s.rows[s.at][1]
        else:
            s.start = s.end = INF
            self.live[self.tag_of[s]] -= 1
        for index, k in s.sets:
            heappush(index.heap, (s.start, k, s))
        self.updates += len(s.sets)
        self.scanned += 1

    def bar(self, q: Node, s: Stream) -> float:
        """Heads of the stream that end before this cannot have a solution on every edge."""
        return max(m.first()[0] for m in self.solution[q.tag, s.ident])

    def select(self, q: Node) -> str:
        """The node whose earliest head is next. A child whose whole sub-twig has ended counts as having
        answered for itself with its head at infinity; without that rule the recursion need not end."""
        if not q.children:
            return q.tag
        open_ = [c for c in q.children if not self.finished(c.tag)]
        for c in open_:
            got = self.select(c)
            if got != c.tag:
                return got
        whole = len(open_) == len(q.children)
        for s in self.streams[q.tag]:
            if s.end < INF:
                bar = self.bar(q, s) if whole else INF
                while s.end < bar:
                    self.advance(s)
        first, tag = min((self.first[c.tag].first()[0], c.tag) for c in open_)
        return q.tag if self.first[q.tag].first()[0] < first else tag

    def has_children_ahead(self, node: Node, e) -> bool:
        """Whether each P-C child of e is in sight within the look-ahead; what lies beyond it is given the benefit of the doubt."""
        for c in node.children:
            if c.axis != "pc":
                continue
            found = False
            for s in self.streams[c.tag]:
                lo = max(s.at, bisect_right(s.rows, (e[0], INF, 0)))
                for k in range(lo, len(s.rows)):
                    if s.rows[k][0] >= e[1]:
                        break
                    if s.rows[k][2] == e[2] + 1 or k - s.at + 1 >= self.look_ahead:
                        found = True
                        break
            if not found:
                return False
        return True

    def take(self, node: Node, e) -> None:
        up = self.parent.get(node.tag)
        for t in [node.tag] + ([up.tag] if up else []):
            st = self.stacks[t]
            while st and st[-1][1] < e[0]:
                st.pop()
                self.stacked -= 1
        if up is not None:
            above = self.stacks[up.tag]
            if not any(a[0] < e[0] and a[1] > e[1] and (node.axis == "ad" or a[2] == e[2] - 1) for a in above):
                return
        if self.look_ahead and node.children and not self.has_children_ahead(node, e):
            self.measures["refused"] += 1
            return
        if self.stacked >= self.peak:
            self.peak = self.stacked + 1
        if node.children:
            self.stacks[node.tag].append(e)
            self.stacked += 1
            return
        # from the leaf up: all lines of stacked elements above it
        lines, below, level = [(e[0],)], [e], node
        while (up := self.parent.get(level.tag)) is not None:
            more, tops, pc = [], [], level.axis == "pc"
            for line, x in zip(lines, below, strict=True):
                for a in self.stacks[up.tag]:
                    if a[0] < x[0] and a[1] > x[1] and (not pc or a[2] == x[2] - 1):
                        more.append((a[0], *line))
                        tops.append(a)
            lines, below, level = more, tops, up
        tag = node.tag
        self.paths += [(tag, p) for p in lines]

    def go(self) -> Run:
        nodes, root = self.nodes, self.twig.root
        while not self.finished(root.tag):
            tag = self.select(root)
            s = self.first[tag].first()[1]
            e = s.head
            if self.check is not None:
                self.measures["blocked_selections"] += self.check(self, tag, s)
            self.trace.append((tag, e[0]))
            self.take(nodes[tag], e)
            self.advance(s)
        told = {"elements_scanned": self.scanned, "peak_stacked": self.peak, "intermediate_paths": len(self.paths)}
        self.measures.update({k: v for k, v in told.items() if v} | ({"min_updates": self.updates} if self.scanned else {}))
        return self


class TagRun(Run):
    """The earlier join over one stream per tag, with a selection of its own."""

    def select(self, q: Node) -> str:
        if not q.children:
            return q.tag
        heads = []
        for c in q.children:
            if self.finished(c.tag):
                heads.append((INF, c.tag))
                continue
            got = self.select(c)
            if got != c.tag:
                return got
            heads.append((self.first[c.tag].first()[0], c.tag))
        last = max(heads)[0]
        for s in self.streams[q.tag]:
            while s.end < last:
                self.advance(s)
        return q.tag if self.first[q.tag].first()[0] < min(heads)[0] else min(heads)[1]


class PathRun(TagRun):
    """The form for paths: with one child a node there is nothing to wait for, so the earliest head of all is next."""

    def select(self, q: Node) -> str:
        return min((self.first[t].first()[0], t) for t in self.twig.tags)[1]


def blocked(edge):
    """A check for Run: 1 if the chosen head is in no minimal match of its part of the twig."""
    from grove.theory import Heads

    def check(run: Run, tag: str, s: Stream) -> int:
        heads = Heads(run.twig, {t: [x.ident for x in ss] for t, ss in run.streams.items()}, {x.ident: x.rows for ss in run.streams.values() for x in ss}, edge,
                      {x.ident: x.at for ss in run.streams.values() for x in ss})
        node = next(n for n in run.twig.nodes() if n.tag == tag)
        return int(not heads.below(node, (s.ident, "head"), ("head",)))

    return check
