"""One-task kernels: true depth-first methods over one graph, with exact cost counters.

Sets are Python integers used as bit vectors (bit v: node v is in the set), so a merge is
one OR over n/64 words.  No kernel recurses; depth is bounded by memory alone.  Every
kernel reports to a ``Pager`` (``plans.pagesim``) which lists it touches, if one is given.
"""

from __future__ import annotations

import random
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field


def bits_of(x: int) -> Iterable[int]:
    """Members of a bit vector, ascending."""
    while x:
        low = x & -x
        yield low.bit_length() - 1
        x ^= low


@dataclass
class Counters:
    merges: int = 0
    skipped: int = 0
    probes: int = 0
    inserted: int = 0
    frames_opened: int = 0
    frames_merged: int = 0
    frames_peak: int = 0
    redundant: int = 0
    expansions: int = 0
    unmarked: int = 0
    compares: int = 0
    peak_open_bits: int = 0


@dataclass
class LocalGraph:
    """Children lists over 0..n-1; ``names`` gives the ids of the outside."""

    children: list[list[int]]
    names: list[int]
    labels: list[dict[int, object]] | None = None
    order: list[int] = field(default_factory=list)

    @property
    def n(self) -> int:
        return len(self.children)

    @classmethod
    def build(cls, arcs: Iterable[tuple], seed: int | None = None, nodes: Iterable[int] = ()) -> LocalGraph:
        """Ids ascending and children ascending; with a seed both are visited in random order."""
        arcs = list(arcs)
        names = sorted({x for a in arcs for x in a[:2]} | set(nodes))
        at = {x: i for i, x in enumerate(names)}
        children: list[list[int]] = [[] for _ in names]
        labels: list[dict] | None = [{} for _ in names] if arcs and len(arcs[0]) > 2 else None
        for a in sorted(arcs, key=lambda a: a[:2]):
            s, d = at[a[0]], at[a[1]]
            if s == d:
                continue
            if not children[s] or children[s][-1] != d:
                children[s].append(d)
                if labels is not None:
                    labels[s][d] = a[2]
        g = cls(children, names, labels, list(range(len(names))))
        if seed is not None:
            rng = random.Random(seed)
            rng.shuffle(g.order)
            for c in children:
                rng.shuffle(c)
        return g

    @classmethod
    def of_arrays(cls, src, dst, seed: int | None = None) -> LocalGraph:
        """``build`` of unlabelled arcs in two numpy arrays: no tuple an arc."""
        import numpy as np

        keep = src != dst
        names = np.unique(np.concatenate((src, dst)))
        s, d = np.searchsorted(names, src[keep]), np.searchsorted(names, dst[keep])
        both = np.unique(s * len(names) + d)
        s, d = both // max(1, len(names)), both % max(1, len(names))
        at = np.searchsorted(s, np.arange(len(names) + 1)).tolist()
        kids = d.tolist()
        g = cls([kids[a:b] for a, b in zip(at[:-1], at[1:])], names.tolist(), None, list(range(len(names))))
        if seed is not None:
            rng = random.Random(seed)
            rng.shuffle(g.order)
            for c in g.children:
                rng.shuffle(c)
        return g

    def pairs(self, sets: list[int]) -> Iterable[tuple[int, int]]:
        for i, s in enumerate(sets):
            for j in bits_of(s):
                yield self.names[i], self.names[j]


class NoPager:
    def create(self, node: int, entries: int) -> None: ...
    def touch(self, node: int) -> None: ...
    def append(self, node: int, count: int) -> None: ...
    def done(self, node: int) -> None: ...


@dataclass
class Numbering:
    visit: list[int]
    finish: list[int]
    root: list[int]
    depth: int  # most nodes active at once
    by_finish: list[int]
    kinds: dict[tuple[int, int], str] = field(default_factory=dict)
    parent: list[int] = field(default_factory=list)


def number(g: LocalGraph, kinds: bool = False) -> Numbering:
    """Finish order, component roots (first visited member) and arc kinds in one traversal."""
    n = g.n
    visit, finish, low, root, parent = [0] * n, [0] * n, [0] * n, [-1] * n, [-1] * n
    clock, done, depth = 1, [], 0
    open_nodes: list[int] = []
    kind: dict[tuple[int, int], str] = {}
    for start in g.order:
        if visit[start]:
            continue
        path, at = [start], [0]
        visit[start] = low[start] = clock
        clock += 1
        open_nodes.append(start)
        while path:
            depth = max(depth, len(path))
            i = path[-1]
            if at[-1] < len(g.children[i]):
                j = g.children[i][at[-1]]
                at[-1] += 1
                if not visit[j]:
                    kind[i, j] = "tree"
                    parent[j] = i
                    visit[j] = low[j] = clock
                    clock += 1
                    open_nodes.append(j)
                    path.append(j)
                    at.append(0)
                else:
                    if kinds:
                        kind[i, j] = "back" if not finish[j] else "forward" if visit[j] > visit[i] else "cross"
                    if root[j] < 0:
                        low[i] = min(low[i], visit[j])
                continue
            path.pop()
            at.pop()
            done.append(i)
            finish[i] = len(done)
            if low[i] == visit[i]:
                while True:
                    m = open_nodes.pop()
                    root[m] = i
                    if m == i:
                        break
            if path:
                low[path[-1]] = min(low[path[-1]], low[i])
    return Numbering(visit, finish, root, depth, done, kind if kinds else {}, parent)


def _merge(sets: list[int], i: int, extra: int, c: Counters, pager) -> None:
    new = extra & ~sets[i]
    c.merges += 1
    c.probes += extra.bit_count()
    added = new.bit_count()
    c.inserted += added
    if added:
        sets[i] |= new
        pager.append(i, added)


def mark_closure(g: LocalGraph, order: list[int] | None = None, pager=None, c: Counters | None = None, trace: Callable | None = None) -> list[int]:
    """Marked and unmarked parts; any order of nodes is right."""
    c, pager = c or Counters(), pager or NoPager()
    order = g.order if order is None else order
    un = [sum(1 << j for j in ch) for ch in g.children]
    mk = [0] * g.n
    for i in order:
        pager.create(i, len(g.children[i]))
    for i in order:
        me = 1 << i
        while left := un[i] & ~me:
            j = (left & -left).bit_length() - 1
            pager.touch(j)
            pager.touch(i)
            c.merges += 1
            before = (mk[i] | un[i]).bit_count()
            c.probes += (mk[j] | un[j]).bit_count()
            mk[i] |= mk[j] | (1 << j)
            un[i] = (un[i] | un[j]) & ~mk[i]
            grown = (mk[i] | un[i]).bit_count() - before
            c.inserted += grown
            if grown:
                pager.append(i, grown)
            if trace:
                trace(i, mk, un)
        pager.done(i)
    return [m | u for m, u in zip(mk, un)]


def two_pass_unrooted(g: LocalGraph, pager=None, c: Counters | None = None) -> list[int]:
    return mark_closure(g, number(g).by_finish, pager, c)


def two_pass(g: LocalGraph, order: str = "both", marking: bool = True, skip_self: bool = True, pager=None, c: Counters | None = None, num: Numbering | None = None) -> list[int]:
    """Number first; then, in finish order, merge each unskipped child into the set of the
    component's root.  ``order``: lists clustered in finish order and children nearest
    first (both), clustered only (inter), or neither (none)."""
    if order not in ("both", "inter", "none"):
        raise ValueError(f"unknown order {order!r}")
    c, pager = c or Counters(), pager or NoPager()
    num = num or number(g)
    for i in num.by_finish if order != "none" else g.order:
        pager.create(i, len(g.children[i]))
    sets = [0] * g.n
    for i in num.by_finish:
        r = num.root[i]
        kids = sorted(g.children[i], key=lambda j: -num.finish[j]) if order == "both" else g.children[i]
        pager.touch(i)
        for j in kids:
            if marking and sets[r] >> j & 1:
                c.skipped += 1
                continue
            rj = num.root[j]
            if sets[rj]:
                pager.touch(rj)
                pager.touch(r)
            extra = 1 << j
            if rj != r or not skip_self:
                extra |= sets[rj]
            _merge(sets, r, extra, c, pager)
        if i == r:
            pager.done(r)
    return [sets[num.root[i]] for i in range(g.n)]


class _Walk:
    """Depth-first traversal with hooks; methods subclass it."""

    def __init__(self, g: LocalGraph, pager=None, c: Counters | None = None):
        self.g, self.c, self.pager = g, c or Counters(), pager or NoPager()
        n = g.n
        self.visit, self.finished, self.sets = [0] * n, [False] * n, [0] * n
        self.depth = 0

    def skip(self, i: int, j: int) -> bool:
        return False

    def enter(self, i: int) -> None: ...
    def tree(self, i: int, j: int) -> None: ...
    def seen(self, i: int, j: int) -> None: ...
    def leave(self, i: int) -> None: ...

    def run(self) -> list[int]:
        g, clock = self.g, 1
        for i in g.order:
            self.pager.create(i, len(g.children[i]))
        for start in g.order:
            if self.visit[start]:
                continue
            path, at = [start], [0]
            self.visit[start] = clock
            clock += 1
            self.enter(start)
            self.pager.touch(start)
            while path:
                self.depth = max(self.depth, len(path))
                i = path[-1]
                if at[-1] < len(g.children[i]):
                    j = g.children[i][at[-1]]
                    if self.skip(i, j):
                        self.c.skipped += 1
                        at[-1] += 1
                    elif not self.visit[j]:
                        self.visit[j] = clock
                        clock += 1
                        self.enter(j)
                        self.pager.touch(j)
                        path.append(j)
                        at.append(0)
                    else:
                        at[-1] += 1
                        self.seen(i, j)
                    continue
                self.leave(i)
                self.finished[i] = True
                path.pop()
                at.pop()
                if path:
                    at[-1] += 1
                    self.tree(path[-1], i)
        return self.result()

    def result(self) -> list[int]:
        return self.sets

    def absorb(self, i: int, j: int) -> None:
        if self.sets[j]:
            self.pager.touch(j)
        self.pager.touch(i)
        _merge(self.sets, i, self.sets[j] | (1 << j), self.c, self.pager)


class EagerDag(_Walk):
    """Merge on return from each child that is not in the parent's set yet; acyclic graphs only."""

    def skip(self, i, j):
        return bool(self.sets[i] >> j & 1)

    def tree(self, i, j):
        self.absorb(i, j)

    def seen(self, i, j):
        if not self.finished[j]:
            raise ValueError("the graph has a cycle")
        self.absorb(i, j)

    def leave(self, i):
        self.pager.done(i)


def eager_dag(g, pager=None, c=None):
    return EagerDag(g, pager, c).run()


class _Box:
    __slots__ = ("bits",)

    def __init__(self, bits: int = 0):
        self.bits = bits


class _Frame:
    __slots__ = ("members", "out", "owner")

    def __init__(self, owner: int, box: _Box):
        self.members, self.out, self.owner = 1 << owner, box, owner


class EagerFrames(_Walk):
    """Eager merging on any graph.

    Components that are still open are kept as frames: known members, and descendants
    outside.  A node in a frame shares the frame's outside list as its own set, so that
    additions to either show in both.
    """

    def __init__(self, g, pager=None, c=None):
        super().__init__(g, pager, c)
        self.box = [_Box() for _ in range(g.n)]
        self.in_component: list[int | None] = [None] * g.n  # node that may be the root, while open
        self.frames: list[_Frame] = []

    def skip(self, i, j):
        return bool(self.box[i].bits >> j & 1)

    def _add(self, box: _Box, owner: int, extra: int, source: int) -> None:
        self.pager.touch(source)
        self.pager.touch(owner)
        new = extra & ~box.bits
        self.c.merges += 1
        self.c.probes += extra.bit_count()
        self.c.inserted += new.bit_count()
        if new:
            box.bits |= new
            self.pager.append(owner, new.bit_count())

    def _open(self, i: int) -> None:
        self.frames.append(_Frame(i, self.box[i]))
        self.c.frames_opened += 1
        self.c.frames_peak = max(self.c.frames_peak, len(self.frames))

    def _lower(self, i: int, candidate: int) -> None:
        now = self.in_component[i]
        if now is None or self.visit[candidate] < self.visit[now]:
            self.in_component[i] = candidate

    def tree(self, i, j):
        if self.in_component[j] is None:
            self._add(self.box[i], i, self.box[j].bits | 1 << j, j)
        elif self.in_component[i] is None:
            top = self.frames[-1]
            self._add(top.out, top.owner, self.box[i].bits, i)
            self.box[i] = top.out
            top.members |= 1 << i
            self.in_component[i] = self.in_component[j]
        else:
            upper = self.frames.pop()
            lower = self.frames[-1]
            self._add(lower.out, lower.owner, upper.out.bits, upper.owner)
            lower.members |= upper.members
            self.c.frames_merged += 1
            self._lower(i, self.in_component[j])

    def seen(self, i, j):
        if not self.finished[j]:
            if self.in_component[i] is None:
                self._open(i)
            self._lower(i, j)
        elif self.in_component[j] is None:
            self._add(self.box[i], i, self.box[j].bits | 1 << j, j)
        else:
            if self.in_component[i] is None:
                self._open(i)
            self._lower(i, self.in_component[j])

    def leave(self, i):
        if self.in_component[i] == i:
            top = self.frames.pop()
            whole = _Box(top.out.bits | top.members)
            for m in bits_of(top.members):
                self.box[m] = whole
                self.in_component[m] = None
                self.pager.done(m)
            self.pager.append(i, top.members.bit_count())
        elif self.in_component[i] is None:
            self.pager.done(i)

    def result(self):
        return [b.bits for b in self.box]


def eager_frames(g, pager=None, c=None):
    return EagerFrames(g, pager, c).run()


class _ByComponent(_Walk):
    """Shared by methods that find components on the way: low points and open nodes."""

    def __init__(self, g, pager=None, c=None):
        super().__init__(g, pager, c)
        self.low, self.root, self.open_nodes = [0] * g.n, [-1] * g.n, []

    def enter(self, i):
        self.low[i] = self.visit[i]
        self.open_nodes.append(i)

    def tree(self, i, j):
        self.low[i] = min(self.low[i], self.low[j])

    def seen(self, i, j):
        if self.root[j] < 0:
            self.low[i] = min(self.low[i], self.visit[j])

    def leave(self, i):
        if self.low[i] != self.visit[i]:
            return
        at = self.open_nodes.index(i) if self.open_nodes[-1] != i else len(self.open_nodes) - 1
        members = self.open_nodes[at:]
        del self.open_nodes[at:]
        for m in members:
            self.root[m] = i
        self.close(i, members)
        if len(members) > 1:
            self.sets[i] |= sum(1 << m for m in members)
        for m in members:
            self.pager.done(m)

    def close(self, i: int, members: list[int]) -> None: ...

    def result(self):
        return [self.sets[self.root[i]] for i in range(self.g.n)]


class ComponentDeferred(_ByComponent):
    """Nothing is merged before the root of a component is known; then it takes the sets of
    all children of all members, fetching each once more, forward arcs left out by the set test."""

    def close(self, i, members):
        inside = set(members)
        for m in members:
            # the children of a member are in its list, which has to be read again for them
            self.pager.touch(m)
            for j in self.g.children[m]:
                if j in inside:
                    continue
                if self.sets[i] >> j & 1:
                    self.c.skipped += 1
                    continue
                r = self.root[j]
                if self.sets[r]:
                    self.pager.touch(r)
                self.pager.touch(i)
                _merge(self.sets, i, self.sets[r] | 1 << j, self.c, self.pager)


def component_deferred(g, basis: bool = False, pager=None, c=None):
    return ComponentDeferred(arc_basis(g) if basis else g, pager, c).run()


class ReturnThenRoot(_ByComponent):
    """Merge on return whenever components differ, forward arcs too, and once more all
    members' sets at the root; ``redundant`` counts what the second merge did not change."""

    def _across(self, i, j):
        r = self.root[j]
        if self.sets[r]:
            self.pager.touch(r)
        self.pager.touch(i)
        _merge(self.sets, i, self.sets[r] | 1 << j, self.c, self.pager)

    def tree(self, i, j):
        super().tree(i, j)
        if self.root[j] >= 0:
            self._across(i, j)

    def seen(self, i, j):
        super().seen(i, j)
        if self.root[j] >= 0:
            self._across(i, j)

    def close(self, i, members):
        for m in members:
            self.pager.touch(m)
            before = self.sets[i]
            _merge(self.sets, i, self.sets[m], self.c, self.pager)
            self.c.redundant += before == self.sets[i]


def return_then_root(g, pager=None, c=None):
    return ReturnThenRoot(g, pager, c).run()


class TreeCross(_ByComponent):
    """Sets climb over tree arcs, inside components too, and over cross arcs between
    components; the root's set is shared at the end."""

    def tree(self, i, j):
        super().tree(i, j)
        if self.sets[i] >> j & 1 and self.root[j] >= 0:
            self.c.skipped += 1
            return
        own = self.root[j] if self.root[j] >= 0 else j
        if self.sets[own]:
            self.pager.touch(own)
        self.pager.touch(i)
        _merge(self.sets, i, self.sets[own] | 1 << j, self.c, self.pager)

    def seen(self, i, j):
        super().seen(i, j)
        if self.root[j] < 0:
            return
        if self.visit[j] > self.visit[i] or self.sets[i] >> j & 1:
            self.c.skipped += 1  # forward, or there already
            return
        r = self.root[j]
        if self.sets[r]:
            self.pager.touch(r)
        self.pager.touch(i)
        _merge(self.sets, i, self.sets[r] | 1 << j, self.c, self.pager)


    def close(self, i, members):
        # a member whose only way out is an arc that it has to a member finished before it
        # passed its set up the tree; all tree paths inside a component end at its root
        for m in members:
            new = self.sets[m] & ~self.sets[i]
            if new:
                self.sets[i] |= new
                self.c.redundant += 1


def tree_cross(g, pager=None, c=None):
    return TreeCross(g, pager, c).run()


def presorted(g: LocalGraph, pager=None, c: Counters | None = None) -> list[int]:
    """Condensation in topological order, every arc merged: no marking."""
    return two_pass(g, "inter", marking=False, pager=pager, c=c)


def preordered(g: LocalGraph, stored: list[int], pager=None, c: Counters | None = None) -> list[int]:
    """Marking closure over lists that are stored in an (even stale) finish order."""
    return mark_closure(g, stored, pager, c)


def arc_basis(g: LocalGraph) -> LocalGraph:
    """Least arcs with the same closure: a ring in each component, and between components the
    arcs that no longer path replaces."""
    num = number(g)
    members: dict[int, list[int]] = {}
    for i in num.by_finish:
        members.setdefault(num.root[i], []).append(i)
    kids: dict[int, dict[int, tuple[int, int]]] = {r: {} for r in members}
    for i in range(g.n):
        for j in g.children[i]:
            a, b = num.root[i], num.root[j]
            if a != b:
                kids[a].setdefault(b, (i, j))
    sets = dict.fromkeys(members, 0)
    children: list[list[int]] = [[] for _ in range(g.n)]
    for r in sorted(members, key=lambda r: num.finish[r]):
        for b in sorted(kids[r], key=lambda b: -num.finish[b]):
            if not sets[r] >> b & 1:
                i, j = kids[r][b]
                children[i].append(j)
                sets[r] |= sets[b] | 1 << b
        ring = members[r]
        if len(ring) > 1:
            for a, b in zip(ring, ring[1:] + ring[:1]):
                children[a].append(b)
    return LocalGraph(children, g.names, None, list(g.order))


# ---- matrix baselines ----------------------------------------------------------------

def warshall(g: LocalGraph) -> list[int]:
    """Pivots outermost over a packed bit matrix: all rows that have the pivot take its row at once."""
    import numpy as np

    words = -(-g.n // 64)
    m = np.zeros((g.n, words), np.uint64)
    for i, ch in enumerate(g.children):
        for j in ch:
            m[i, j >> 6] |= np.uint64(1 << (j & 63))
    for k in range(g.n):
        hit = np.flatnonzero(m[:, k >> 6] & np.uint64(1 << (k & 63)))
        if len(hit):
            m[hit] |= m[k]
    return [int.from_bytes(row.tobytes(), "little") for row in m]


def warren(g: LocalGraph) -> list[int]:
    """Two row-wise passes: pivots below the diagonal, then above."""
    rows = [sum(1 << j for j in ch) for ch in g.children]
    for i in range(1, g.n):
        below = (1 << i) - 1
        k = -1
        while left := (rows[i] & below) >> (k + 1):
            k += 1 + (left & -left).bit_length() - 1
            rows[i] |= rows[k]
    for i in range(g.n - 1):
        above = ~((1 << (i + 1)) - 1)
        k = i
        while left := (rows[i] & above) >> (k + 1):
            k += 1 + (left & -left).bit_length() - 1
            rows[i] |= rows[k]
    return rows


def blocked_hybrid(g: LocalGraph, block: int = 64) -> list[int]:
    """Pivots in blocks of finish order: close a block's diagonal, then apply it to all rows."""
    num = number(g)
    at = {v: k for k, v in enumerate(num.by_finish)}
    rows = [0] * g.n
    for i in range(g.n):
        for j in g.children[i]:
            rows[at[i]] |= 1 << at[j]
    for a in range(0, g.n, block):
        pivots = range(a, min(a + block, g.n))
        mask = ((1 << len(pivots)) - 1) << a
        for k in pivots:
            for i in pivots:
                if rows[i] >> k & 1:
                    rows[i] |= rows[k]
        for i in range(g.n):
            if i in pivots:
                continue
            for k in bits_of(rows[i] & mask):
                rows[i] |= rows[k]
    back = [0] * g.n
    for i in range(g.n):
        back[num.by_finish[i]] = sum(1 << num.by_finish[j] for j in bits_of(rows[i]))
    return back


def bfs_all(g: LocalGraph) -> list[int]:
    """One search a node: the yardstick of the tests."""
    kids = [sum(1 << j for j in ch) for ch in g.children]
    out = []
    for i in range(g.n):
        seen = front = kids[i]
        while front:
            nxt = 0
            for j in bits_of(front):
                nxt |= kids[j]
            front = nxt & ~seen
            seen |= front
        out.append(seen)
    return out


METHODS: dict[str, Callable] = {
    "mark_closure": lambda g, **k: mark_closure(g, None, **k),
    "two_pass_unrooted": two_pass_unrooted,
    "two_pass": lambda g, **k: two_pass(g, "both", **k),
    "two_pass_inter": lambda g, **k: two_pass(g, "inter", **k),
    "two_pass_none": lambda g, **k: two_pass(g, "none", **k),
    "two_pass_nomark": lambda g, **k: two_pass(g, "both", marking=False, **k),
    "two_pass_selfmerge": lambda g, **k: two_pass(g, "both", skip_self=False, **k),
    "eager_dag": eager_dag,
    "eager_frames": eager_frames,
    "component_deferred": lambda g, **k: component_deferred(g, False, **k),
    "component_deferred_basis": lambda g, **k: component_deferred(g, True, **k),
    "presorted": presorted,
    "return_then_root": return_then_root,
    "tree_cross": tree_cross,
    "preordered": lambda g, **k: preordered(g, number(g).by_finish, **k),
    "warshall": lambda g, **k: warshall(g),
    "warren": lambda g, **k: warren(g),
    "blocked_hybrid": lambda g, **k: blocked_hybrid(g),
    "bfs_all": lambda g, **k: bfs_all(g),
}
