"""Colouring of one shard in numpy: contraction, peeling, exact colouring of small cores, and local repair.

Nodes are 0..n-1. A positive edge wants different colours at its ends, a negative edge equal ones. Negative components are
contracted to their least node; of the rest, nodes with fewer than four neighbours are peeled off in rounds; what cannot be peeled
is coloured exactly if its connected parts are small, else the attempt fails. The peeled nodes are coloured in
reverse, where at most three neighbours of a node have a colour.
"""

from __future__ import annotations

from array import array

import numpy as np

from setlens.functions.hashing import PRIME, affine

COLOURS = 4
SMALL_CORE = 16
#: Keys or edges that are worked on at once; their arrays stay in a core's cache.
PIECE = 1 << 16
#: The lowest colour that a mask of neighbours' colours leaves open.
FREE = np.array([next((c for c in range(COLOURS) if not mask >> c & 1), COLOURS) for mask in range(1 << COLOURS)], np.int8)
FREE_OF = FREE.tolist()


def seeded_nodes(b1: np.ndarray, b2: np.ndarray, n: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """The two nodes of each key, as numbers of 32 bits if they fit; piece by piece, so that no whole array of products is held."""
    a1, c1, a2, c2 = affine(seed)
    u, v = (np.empty(len(b1), np.int32 if n < 1 << 31 else np.int64) for _ in range(2))
    for k in range(0, len(b1), PIECE):
        here = slice(k, k + PIECE)
        one = ((b1[here].astype(np.int64) * a1 + c1) % PRIME) % n
        u[here], v[here] = one, (one + 1 + ((b2[here].astype(np.int64) * a2 + c2) % PRIME) % (n - 1)) % n
    return u, v


def contract(n: int, u: np.ndarray, v: np.ndarray) -> np.ndarray:
    """Each node's least node of its component under the edges (u, v)."""
    root = np.arange(n, dtype=np.int32 if n < 1 << 31 else np.int64)
    while len(u):
        a, b = root[u], root[v]
        open_ = np.flatnonzero(a != b)
        if not len(open_):
            break
        # the ends' roots stand for the ends, as roots only fall
        a, b = a[open_], b[open_]
        u, v = np.minimum(a, b), np.maximum(a, b)
        del a, b, open_
        # any smaller neighbour will do: the least node of a component is the only one that never falls
        root[v] = u
        # what fell in this round leads only to nodes that fell in it too, or to roots
        fell, far = v, root[v]
        while len(fell):
            on = root[far]
            moved = np.flatnonzero(on != far)
            fell, far = fell[moved], on[moved]
            root[fell] = far
    while True:
        moved = False
        for k in range(0, n, PIECE):
            here = root[k : k + PIECE]
            far = root[here]
            if not np.array_equal(far, here):
                root[k : k + PIECE] = far
                moved = True
        if not moved:
            return root


def distinct_pairs(n: int, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (a, b) of nodes below n, ordered, by sorting single numbers."""
    if n < 1 << 31:
        both = a.astype(np.int64)
        both <<= 32
        both |= b
        return distinct_numbers(both)
    both = a.astype(np.int64) * n + b
    both.sort()
    first = np.ones(len(both), bool)
    first[1:] = both[1:] != both[:-1]
    both = both[first]
    return both // n, both % n


def distinct_numbers(both: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (a, b), ordered, of numbers with a in the upper 32 bits and b in the lower ones; `both` is used up."""
    both.sort()
    first = np.ones(len(both), bool)
    np.not_equal(both[1:], both[:-1], out=first[1:])
    kept = 0
    for k in range(0, len(both), PIECE):
        part = both[k : k + PIECE][first[k : k + PIECE]]
        both[kept : kept + len(part)] = part
        kept += len(part)
    both = both[:kept]
    b = both.astype(np.int32)
    both >>= 32
    return both.astype(np.int32), b


def simple_edges(root: np.ndarray, u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(a, b) distinct contracted positive edges, a < b, and which of the edges collide (both ends in one component)."""
    a, b = root[u], root[v]
    collided = a == b
    a, b = a[~collided], b[~collided]
    return *distinct_pairs(len(root), np.minimum(a, b), np.maximum(a, b)), collided


def hashed_edges(root: np.ndarray, b1: np.ndarray, b2: np.ndarray, seed: int) -> tuple[np.ndarray, np.ndarray, int]:
    """The same (a, b) from the keys' hashes and how many edges collide, piece by piece."""
    n, both, placed = len(root), np.empty(len(b1), np.int64), 0
    if n >= 1 << 31:
        a, b, collided = simple_edges(root, *seeded_nodes(b1, b2, n, seed))
        return a, b, int(collided.sum())
    for k in range(0, len(b1), PIECE):
        u, v = seeded_nodes(b1[k : k + PIECE], b2[k : k + PIECE], n, seed)
        a, b = root[u], root[v]
        apart = np.flatnonzero(a != b)
        a, b = a[apart], b[apart]
        here = both[placed : placed + len(a)]
        here[:] = np.minimum(a, b)
        here <<= 32
        here |= np.maximum(a, b)
        placed += len(a)
    return *distinct_numbers(both[:placed]), len(b1) - placed


def add_at(out: np.ndarray, nodes: np.ndarray, step: int) -> None:
    """Adds step at each of nodes, as often as it is there; numpy is quick at this with indices of the machine's size only."""
    step = out.dtype.type(step)
    for k in range(0, len(nodes), PIECE):
        np.add.at(out, nodes[k : k + PIECE].astype(np.intp), step)


def taken(x: np.ndarray, mask: np.ndarray, count: int) -> np.ndarray:
    """x[mask], of which there are count; by places, which is quicker where the mask has no pattern, and piece by piece, as places take 8 bytes each."""
    out, at = np.empty(count, x.dtype), 0
    for k in range(0, len(x), PIECE):
        part = x[k : k + PIECE][np.flatnonzero(mask[k : k + PIECE])]
        out[at : at + len(part)] = part
        at += len(part)
    return out


def peel(n: int, a: np.ndarray, b: np.ndarray, k: int = COLOURS) -> tuple[np.ndarray, np.ndarray]:
    """(round in which each node is removed, -1 if never; which edges are left in the k-core)."""
    removed, degree = np.full(n, -1, np.int32), np.zeros(n, np.int32)
    add_at(degree, a, 1)
    add_at(degree, b, 1)
    low = degree < k
    removed[low] = 0
    x, y = a, b
    some, turn = low.any(), 0
    while some:
        turn += 1
        stays = low[x]
        stays |= low[y]
        np.logical_not(stays, out=stays)
        left = int(np.count_nonzero(stays))
        went = len(x) - left
        few = went <= n >> 5
        if few or went <= left:
            goes = ~stays
            ends = np.concatenate([taken(x, goes, went), taken(y, goes, went)])
            add_at(degree, ends, -1)
            del goes
        x, y = taken(x, stays, left), taken(y, stays, left)
        del stays
        if few:
            now = np.unique(ends[(degree[ends] < k) & ~low[ends]])
            some = len(now) > 0
        else:
            ends = None
            if went > left:
                degree[:] = 0
                add_at(degree, x, 1)
                add_at(degree, y, 1)
            now = degree < k
            now &= ~low
            some = now.any()
        removed[now] = turn
        low[now] = True
    return removed, ~(low[a] | low[b])


def used_colours(colour: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """A bit mask for each node of its neighbours' colours (-1: none yet)."""
    mask = np.zeros(len(colour), np.int64)
    for x, y in ((a, b), (b, a)):
        has = colour[y] >= 0
        np.bitwise_or.at(mask, x[has], 1 << colour[y[has]])
    return mask


def lowest_free(mask: np.ndarray) -> np.ndarray:
    free = ~mask
    return np.log2(free & -free).astype(np.int64)


def colour_stack(colour: np.ndarray, removed: np.ndarray, a: np.ndarray, b: np.ndarray) -> None:
    """Colours peeled nodes in place, last round first; neighbours of one round take turns by a hash."""
    if not len(a):
        colour[(removed >= 0) & (colour < 0)] = 0
        return
    turn = (np.arange(len(colour), dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)).astype(np.int64)
    turn ^= np.arange(len(colour))
    used = np.zeros(len(colour), np.uint8)
    # an edge comes up in the rounds of its ends: the earlier coloured (later removed) end is done when the other's round comes
    when = np.where((removed[a] < 0) | (removed[b] < 0), np.maximum(removed[a], removed[b]), np.minimum(removed[a], removed[b]))
    order = np.argsort(-when, kind="stable")
    starts = np.searchsorted(-when[order], -np.arange(int(removed.max()) + 1), "left")
    ends = np.searchsorted(-when[order], -np.arange(int(removed.max()) + 1), "right")
    by_round = np.argsort(removed, kind="stable").astype(np.int32)
    first, last = (np.searchsorted(removed[by_round], np.arange(int(removed.max()) + 1), side) for side in ("left", "right"))
    for now in range(int(removed.max()), -1, -1):
        mine = order[starts[now] : ends[now]]
        x, y = a[mine], b[mine]
        inner = (removed[x] == now) & (removed[y] == now)
        for p, q in ((x[~inner], y[~inner]), (y[~inner], x[~inner])):
            has = (colour[q] >= 0) & (removed[p] == now)
            np.bitwise_or.at(used, p[has], (1 << colour[q[has]]).astype(np.uint8))
        # of an edge within the round the end with the lower turn waits for none
        ix, iy = x[inner], y[inner]
        ahead = turn[ix] > turn[iy]
        before, after = np.where(ahead, ix, iy), np.where(ahead, iy, ix)
        waiting = by_round[first[now] : last[now]]
        held = np.zeros(len(colour), bool) if len(after) else None
        while len(waiting):
            if held is None or not len(after):
                ready, waiting = waiting, waiting[:0]
            else:
                held[after] = True
                blocked = held[waiting]
                held[after] = False
                ready, waiting = waiting[~blocked], waiting[blocked]
            colour[ready] = FREE[used[ready]]
            if len(after):
                done = colour[before] >= 0
                np.bitwise_or.at(used, after[done], (1 << colour[before[done]]).astype(np.uint8))
                before, after = before[~done], after[~done]


def colour_exactly(nodes: list[int], neighbours: dict[int, set[int]], allowed: dict[int, int] | None = None) -> dict[int, int] | None:
    """Depth-first colouring of a small graph; allowed: colours open to a node as a bit mask."""
    order = sorted(nodes, key=lambda x: (-len(neighbours[x]), x))
    found: dict[int, int] = {}

    def place(i: int) -> bool:
        if i == len(order):
            return True
        node = order[i]
        taken = {found[x] for x in neighbours[node] if x in found}
        for c in range(COLOURS):
            if c not in taken and (allowed is None or allowed[node] >> c & 1):
                found[node] = c
                if place(i + 1):
                    return True
                del found[node]
        return False

    return found if place(0) else None


def colour_graph(n: int, u, v, positive, small: int = SMALL_CORE, paint: bool = True):
    """(colours of all nodes or None, roots, collided edges among the positive, peel rounds, nodes of the core). Without `paint` peeled nodes, which
    always have a colour left, are not coloured: whether there is a colouring is all that the first value tells."""
    u, v, positive = np.asarray(u), np.asarray(v), np.asarray(positive, bool)
    root = contract(n, u[~positive], v[~positive])
    a, b, collided = simple_edges(root, u[positive], v[positive])
    removed, core = peel(n, a, b)
    found = colour_cores(removed, a[core], b[core], small)
    rounds, left = int(removed.max()) + 1, int((removed < 0).sum())
    if found is None:
        return None, root, collided, rounds, left
    colour = np.full(n, -1, np.int8)
    for x, c in found.items():
        colour[x] = c
    if paint:
        colour_stack(colour, removed, a, b)
    return colour[root], root, collided, rounds, left


def colour_cores(removed: np.ndarray, a: np.ndarray, b: np.ndarray, small: int) -> dict[int, int] | None:
    """The colours of the nodes that weren't removed, with the edges (a, b) among them: none if a connected part has over `small` nodes or no colouring."""
    left, found = np.flatnonzero(removed < 0), {}
    if not len(left):
        return found
    part = left[contract(len(left), np.searchsorted(left, a), np.searchsorted(left, b))]
    if np.unique(part, return_counts=True)[1].max() > small:
        return None
    near: dict[int, set[int]] = {int(x): set() for x in left}
    for x, y in zip(a.tolist(), b.tolist(), strict=True):
        near[x].add(y)
        near[y].add(x)
    for p in np.unique(part):
        got = colour_exactly([int(x) for x in left[part == p]], near)
        if got is None:
            return None
        found |= got
    return found


def outcome(n: int, negative: tuple[np.ndarray, np.ndarray], positive: tuple[np.ndarray, np.ndarray], seed: int, small: int = SMALL_CORE) -> tuple[bool, int, int, int]:
    """(whether there is a colouring, collided edges, peel rounds, nodes of the core) of the keys with these hashes (b1, b2): what `colour_graph` without `paint`
    tells, from contraction, peeling and the exact colouring of small cores, but no whole array of edges with repeats is held."""
    root = contract(n, *seeded_nodes(*negative, n, seed))
    a, b, collided = hashed_edges(root, *positive, seed)
    del root
    removed, core = peel(n, a, b)
    coloured = colour_cores(removed, a[core], b[core], small) is not None
    return coloured, collided, int(removed.max()) + 1, int((removed < 0).sum())


def colour_literally(n: int, u, v, positive, small: int = SMALL_CORE):
    """The same verdict in the order of the description: after each deletion the connected parts are compared with `small` anew."""
    u, v, positive = np.asarray(u), np.asarray(v), np.asarray(positive, bool)
    root = contract(n, u[~positive], v[~positive])
    a, b, _ = simple_edges(root, u[positive], v[positive])
    near: dict[int, set[int]] = {}
    for x, y in zip(a.tolist(), b.tolist(), strict=True):
        near.setdefault(x, set()).add(y)
        near.setdefault(y, set()).add(x)
    stack, colour, alive = [], {}, set(near)
    while alive:
        start, part = next(iter(alive)), set()
        todo = [start]
        while todo:
            x = todo.pop()
            if x not in part:
                part.add(x)
                todo += [y for y in near[x] if y in alive]
        if len(part) <= small:
            got = colour_exactly(sorted(part), {x: near[x] & part for x in part})
            if got is None:
                return None
            # what was peeled before must still fit; it does, as its live neighbours were fewer than four
            colour |= got
            alive -= part
        else:
            low = [x for x in part if len(near[x] & alive) < COLOURS]
            if not low:
                return None
            stack += low
            alive -= set(low)
    for x in reversed(stack):
        taken = {colour[y] for y in near[x] if y in colour}
        colour[x] = min(set(range(COLOURS)) - taken)
    out = np.zeros(n, int)
    for x, c in colour.items():
        out[x] = c
    return out[root]


def pack(cells: np.ndarray, per_word: int = 32, bits: int = 2) -> np.ndarray:
    """Cells of `bits` bits, per_word to a 64-bit word, lowest first."""
    full = np.zeros(-(-len(cells) // per_word) * per_word, np.uint64)
    full[: len(cells)] = cells
    shifts = (np.arange(per_word) * bits).astype(np.uint64)
    return np.bitwise_or.reduce(full.reshape(-1, per_word) << shifts, axis=1).view(np.int64) if len(full) else np.zeros(0, np.int64)


def unpack(words: np.ndarray, n: int, per_word: int = 32, bits: int = 2) -> np.ndarray:
    shifts = (np.arange(per_word) * bits).astype(np.uint64)
    return ((words.view(np.uint64)[:, None] >> shifts) & np.uint64((1 << bits) - 1)).reshape(-1)[:n].astype(np.int64)


class LiveColours:
    """The colours of a graph to which edges come one by one, with repair in growing neighbourhoods.

    All is in flat arrays, so that millions of edges fit a task. A component of the negative edges has a label, one of its nodes, which `root` gives for
    each node; its nodes form a ring in `after`. Positive edges hang on the nodes that they join (`head`, then `link`), not on components, so a merger moves none.
    Ties between components go by their least nodes: what comes of an edge doesn't depend on labels, thus not on when the arrays were made.
    `touched` counts components whose colour was open to change."""

    def __init__(self, n: int, u: np.ndarray, v: np.ndarray, positive: np.ndarray, colour: np.ndarray, small: int = SMALL_CORE, most: int = 1 << 20):
        self.n, self.small, self.most = n, small, most
        self.cells = bytearray(np.asarray(colour).astype(np.uint8).tobytes())
        self.touched, self.failed = 0, False
        self.arrange(u, v, positive)

    @property
    def colour(self) -> np.ndarray:
        return np.frombuffer(self.cells, np.uint8)

    def arrange(self, u: np.ndarray, v: np.ndarray, positive: np.ndarray) -> None:
        """The arrays of these edges; colours stay as they are."""
        kind = "i" if self.n < 1 << 31 else "q"
        flat = lambda x: array(kind, np.asarray(x).astype(kind).tobytes())
        root = contract(self.n, u[~positive], v[~positive])
        size = np.bincount(root, minlength=self.n)
        after = np.arange(self.n, dtype=root.dtype)
        inside = np.flatnonzero(size[root] > 1)
        inside = inside[np.argsort(root[inside], kind="stable")]
        # in order of label and node: the next in the component is the next here, the last one's is its label, which is the first
        after[inside[:-1]] = inside[1:]
        last = np.append(root[inside[1:]] != root[inside[:-1]], True)[: len(inside)]
        after[inside[last]] = root[inside[last]]
        self.root, self.least, self.size, self.after = flat(root), flat(np.arange(self.n)), flat(size), flat(after)
        ends = np.concatenate([u[positive], v[positive]])
        order = np.argsort(ends, kind="stable")
        head, link = np.full(self.n, -1, root.dtype), np.full(len(ends), -1, np.int64)
        same = ends[order[1:]] == ends[order[:-1]]
        link[order[1:][same]] = order[:-1][same]
        head[ends[order[~np.append(same, False)[: len(order)]]]] = order[~np.append(same, False)[: len(order)]]
        self.head, self.to = array("q", head.astype("q").tobytes()), flat(np.concatenate([v[positive], u[positive]]))
        self.link = array("q", link.tobytes())

    def insert_many(self, us, vs, positives) -> None:
        """The edges one after another."""
        root, cells, head, link, to = self.root, self.cells, self.head, self.link, self.to
        place = len(to)
        for u, v, positive in zip(us, vs, positives, strict=True):
            a, b = root[u], root[v]
            if positive:
                to.append(v)
                to.append(u)
                link.append(head[u])
                head[u] = place
                link.append(head[v])
                head[v] = place + 1
                place += 2
                if a != b and cells[a] == cells[b]:
                    self._part(a, b)
            elif a != b:
                self._merge(a, b)

    def _around(self, label: int) -> set[int]:
        """The labels that positive edges join with this one, its own too if an edge collides."""
        root, after, head, link, to = self.root, self.after, self.head, self.link, self.to
        found, x = set(), label
        while True:
            i = head[x]
            while i >= 0:
                found.add(root[to[i]])
                i = link[i]
            x = after[x]
            if x == label:
                return found

    def _paint(self, label: int, colour: int) -> None:
        cells, after, x = self.cells, self.after, label
        while True:
            cells[x] = colour
            x = after[x]
            if x == label:
                return

    def _part(self, a: int, b: int) -> None:
        """New colours where a positive edge joins two components of one colour: the one with fewer neighbours goes first."""
        near, other = self._around(a), self._around(b)
        if len(other) < len(near) or (len(other) == len(near) and self.least[b] < self.least[a]):
            a, near = b, other
        self._repair(a, near)

    def _merge(self, a: int, b: int) -> None:
        root, cells, after, size, least = self.root, self.cells, self.after, self.size, self.least
        if (size[a], -least[a]) > (size[b], -least[b]):
            a, b = b, a
        colour, was, x = cells[b], cells[a], a
        while True:
            root[x], cells[x] = b, colour
            x = after[x]
            if x == a:
                break
        after[a], after[b] = after[b], after[a]
        size[b] += size[a]
        if least[a] < least[b]:
            least[b] = least[a]
        if was != colour:
            near = self._around(b)
            if any(cells[y] == colour and y != b for y in near):
                self._repair(b, near)

    def _repair(self, label: int, near: set[int]) -> bool:
        """The repair of a component with these around it: most need no wider ring."""
        cells = self.cells
        taken = 0
        for y in near:
            if y != label:
                taken |= 1 << cells[y]
        colour = FREE_OF[taken]
        if colour < COLOURS:
            self.touched += 1
            self._paint(label, colour)
            return True
        return self.repair(self.least[label])

    def repair(self, node: int) -> bool:
        """Colours the node's component anew, then with its neighbours, and so on; components go by their least nodes."""
        root, least = self.root, self.least
        known: dict[int, set[int]] = {}

        def near(x: int) -> set[int]:
            if x not in known:
                known[x] = {least[y] for y in self._around(root[x])}
            return known[x]

        ring = {least[root[node]]}
        while True:
            self.touched += len(ring)
            if self._colour_within(ring, near):
                return True
            wider = ring | {y for x in ring for y in near(x)}
            if wider == ring or len(wider) > self.most:
                self.failed = True
                return False
            ring = wider

    def _colour_within(self, ring: set[int], around) -> bool:
        """Colours the ring anew with everything outside fixed."""
        cells = self.cells
        near = {x: {y for y in around(x) if y in ring and y != x} for x in ring}
        open_ = {x: 15 & ~sum(1 << c for c in {cells[y] for y in around(x) if y not in ring}) for x in ring}
        live, stack = {x: set(y) for x, y in near.items()}, []
        todo = [x for x in sorted(live) if len(live[x]) < open_[x].bit_count()]
        while todo:
            x = todo.pop()
            if x not in live or len(live[x]) >= open_[x].bit_count():
                continue
            stack.append(x)
            for y in sorted(live.pop(x)):
                live[y].discard(x)
                if len(live[y]) < open_[y].bit_count():
                    todo.append(y)
        found: dict[int, int] = {}
        if live:
            if len(live) > self.small:
                return False
            got = colour_exactly(sorted(live), live, open_)
            if got is None:
                return False
            found = got
        for x in reversed(stack):
            free = open_[x] & ~sum(1 << c for c in {found[y] for y in near[x] if y in found})
            found[x] = (free & -free).bit_length() - 1
        for x, c in found.items():
            self._paint(self.root[x], c)
        return True

    def answer(self, u, v) -> np.ndarray:
        return self.colour[u] != self.colour[v]


class LiveGraph(LiveColours):
    """A coloured shard under insertion, deletion and migration.

    Edges keep their keys, so an edge's rule lives while any of its keys does."""

    def __init__(self, n: int, edges: dict, colour: np.ndarray, small: int = SMALL_CORE, most: int = 1 << 20):
        self.edges = dict(edges)
        super().__init__(n, *self._rows(), colour, small, most)

    def _rows(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        rows = np.array(list(self.edges.values()), np.int64).reshape(-1, 3)
        return rows[:, 0], rows[:, 1], rows[:, 2] != 0

    def insert(self, key, u: int, v: int, positive: bool) -> None:
        self.edges[key] = (u, v, int(positive))
        self.insert_many((u,), (v,), (positive,))

    def delete(self, key) -> None:
        self.delete_many([key])

    def delete_many(self, keys) -> None:
        """The edges go, with one look at the components for all of them: one may fall apart. The colours stay as they are and stay right."""
        gone = [self.edges.pop(k) for k in keys]
        if all(positive for _, _, positive in gone):
            for u, v, _ in gone:
                self._unhang(u, v)
                self._unhang(v, u)
        else:
            self.arrange(*self._rows())

    def _unhang(self, u: int, v: int) -> None:
        """One of the edges from u to v goes."""
        head, link, to = self.head, self.link, self.to
        i, before = head[u], -1
        while to[i] != v:
            i, before = link[i], i
        if before < 0:
            head[u] = link[i]
        else:
            link[before] = link[i]

    def migrate(self, key, positive: bool) -> None:
        u, v, was = self.edges[key]
        if bool(was) != positive:
            self.delete(key)
            self.insert(key, u, v, positive)
