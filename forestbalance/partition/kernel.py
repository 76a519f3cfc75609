"""Graph algorithms that run inside one executor task, on arrays.

They work on the condensed graph (one vertex per refinement tree), never on leaves. Vertices are numbered 0..n-1 in order of
their ids; all choices are made by (value, smallest number), so results do not depend on the order of the input rows.
"""

from __future__ import annotations

import heapq
from collections import defaultdict
from dataclasses import dataclass
from fractions import Fraction
from itertools import permutations

import numpy as np


@dataclass
class Graph:
    """Compressed rows: the neighbours of v are nbr[ptr[v]:ptr[v+1]] with weights ew; vw are vertex weights."""

    ptr: np.ndarray
    nbr: np.ndarray
    ew: np.ndarray
    vw: np.ndarray
    xy: np.ndarray | None = None

    @property
    def n(self) -> int:
        return len(self.vw)

    @classmethod
    def build(cls, vw, src, dst, ew, xy=None) -> Graph:
        """From undirected edges; loops are dropped and repeated edges added up."""
        vw, src, dst, ew = (np.asarray(a, np.int64) for a in (vw, src, dst, ew))
        keep = src != dst
        a, b, w = np.minimum(src, dst)[keep], np.maximum(src, dst)[keep], ew[keep]
        n = len(vw)
        key, inverse = np.unique(a * n + b, return_inverse=True)
        w = np.bincount(inverse, w, len(key)).astype(np.int64) if len(key) else np.empty(0, np.int64)
        a, b = (key // n, key % n) if len(key) else (key, key)
        s, d, w2 = np.concatenate([a, b]), np.concatenate([b, a]), np.concatenate([w, w])
        order = np.lexsort((d, s))
        ptr = np.concatenate([[0], np.cumsum(np.bincount(s, minlength=n))]).astype(np.int64)
        return cls(ptr, d[order], w2[order], vw, xy)

    def edges(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        s = np.repeat(np.arange(self.n), np.diff(self.ptr))
        once = s < self.nbr
        return s[once], self.nbr[once], self.ew[once]

    def sub(self, keep: np.ndarray) -> Graph:
        """Induced on the vertices where ``keep`` holds."""
        number = np.cumsum(keep) - 1
        a, b, w = self.edges()
        inside = keep[a] & keep[b]
        return Graph.build(self.vw[keep], number[a[inside]], number[b[inside]], w[inside], None if self.xy is None else self.xy[keep])


def cut(g: Graph, part: np.ndarray) -> int:
    a, b, w = g.edges()
    return int(w[part[a] != part[b]].sum())


def loads(g: Graph, part: np.ndarray, p: int) -> np.ndarray:
    return np.bincount(part, g.vw, p).astype(np.int64)


def components(g: Graph) -> np.ndarray:
    """Smallest vertex reachable from each vertex."""
    label = np.arange(g.n)
    a, b, _ = g.edges()
    while True:
        low = np.minimum(label[a], label[b])
        new = label.copy()
        np.minimum.at(new, a, low)
        np.minimum.at(new, b, low)
        new = new[new]
        if np.array_equal(new, label):
            return label
        label = new


# --- contraction -------------------------------------------------------------------------------------------------------


def match(g: Graph, within: np.ndarray | None = None, rule: str = "heavy", most: float | None = None) -> np.ndarray:
    """Partner of each vertex (itself if single). Each round, vertices whose best free neighbours are each other pair up.

    ``within``: only pairs of equal values. ``most``: largest merged weight. Rules: heavy or light edges first, or hashed.
    """
    a, b, w = g.edges()
    ok = np.ones(len(a), bool) if within is None else within[a] == within[b]
    if most is not None:
        ok &= g.vw[a] + g.vw[b] <= most
    a, b, w = a[ok], b[ok], w[ok]
    if rule == "light":
        w = -w
    elif rule == "random":
        w = (a * 2654435761 + b * 40503) % 4294967291
    rank = np.empty(len(a), np.int64)
    rank[np.lexsort((b, a, -w))] = np.arange(len(a))
    mate = np.arange(g.n)
    while len(a):
        best = np.full(g.n, np.iinfo(np.int64).max)
        np.minimum.at(best, a, rank)
        np.minimum.at(best, b, rank)
        won = (best[a] == rank) & (best[b] == rank)
        mate[a[won]], mate[b[won]] = b[won], a[won]
        free = (mate[a] == a) & (mate[b] == b)
        a, b, rank = a[free], b[free], rank[free]
    return mate


def contract(g: Graph, mate: np.ndarray) -> tuple[Graph, np.ndarray]:
    """Merged pairs, in order of their smaller member, and the coarse number of each vertex."""
    low = np.minimum(np.arange(g.n), mate)
    first, number = np.unique(low, return_inverse=True)
    a, b, w = g.edges()
    vw = np.bincount(number, g.vw, len(first)).astype(np.int64)
    xy = None
    if g.xy is not None:
        xy = np.stack([np.bincount(number, g.xy[:, k] * g.vw, len(first)) / np.maximum(vw, 1) for k in range(g.xy.shape[1])], 1)
    return Graph.build(vw, number[a], number[b], w, xy), number


def series(g: Graph, smallest: int, levels: int = 20, within: np.ndarray | None = None, rule: str = "heavy") -> tuple[list[Graph], list[np.ndarray]]:
    graphs, maps = [g], []
    most = 1.5 * g.vw.sum() / max(1, smallest)
    while graphs[-1].n > smallest and len(maps) < levels:
        coarse, number = contract(graphs[-1], match(graphs[-1], within, rule, most))
        if coarse.n > 0.95 * graphs[-1].n:
            break
        if within is not None:
            inherited = np.zeros(coarse.n, np.int64)
            inherited[number] = within
            within = inherited
        graphs.append(coarse)
        maps.append(number)
    return graphs, maps


# --- direct partitioners -----------------------------------------------------------------------------------------------


def _halves(shares: list[float]) -> tuple[list[float], list[float]]:
    k = (len(shares) + 1) // 2
    return shares[:k], shares[k:]


def _prefix(order: np.ndarray, vw: np.ndarray, share: float) -> np.ndarray:
    """True for the prefix of ``order`` whose weight comes nearest to the share."""
    run = np.concatenate([[0], np.cumsum(vw[order])])
    k = int(np.abs(run - share * run[-1]).argmin())
    first = np.zeros(len(vw), bool)
    first[order[:k]] = True
    return first


def recursive(g: Graph, shares: list[float], order_of, base: int = 0) -> np.ndarray:
    """Split by the order that ``order_of`` gives, in proportion to the shares, until one part is left."""
    part = np.full(g.n, base)
    if len(shares) == 1 or not g.n:
        return part
    a, b = _halves(shares)
    first = _prefix(order_of(g), g.vw, sum(a) / (sum(shares) or 1))
    part[first] = recursive(g.sub(first), a, order_of, base)
    part[~first] = recursive(g.sub(~first), b, order_of, base + len(a))
    return part


def fiedler(g: Graph, dense: int = 600, iterations: int = 200, tolerance: float = 1e-4) -> np.ndarray:
    """Second eigenvector of the Laplacian of a connected graph; sign: the first vertex is not positive.

    Dense up to ``dense`` vertices, beyond by Lanczos steps with full orthogonalisation, from the contracted graph's vector.
    """
    n = g.n
    if n < 2:
        return np.zeros(n)
    s = np.repeat(np.arange(n), np.diff(g.ptr))
    degree = np.bincount(s, g.ew, n)
    if n <= dense:
        lap = np.diag(degree)
        np.subtract.at(lap, (s, g.nbr), g.ew)
        x = np.linalg.eigh(lap)[1][:, 1]
    else:
        one = np.ones(n) / np.sqrt(n)
        top = 2 * degree.max()
        # The eigenvector of the contracted graph is a start near the solution.
        graphs, maps = series(Graph(g.ptr, g.nbr, g.ew, np.ones(n, np.int64)), dense // 2)
        x = fiedler(graphs[-1], max(dense, graphs[-1].n))
        for number in reversed(maps):
            x = x[number]
        for _ in range(10):
            x = 0.5 * x + 0.5 * np.bincount(s, g.ew * x[g.nbr], n) / np.maximum(degree, 1)
        x -= one * (one @ x)
        basis, diagonal, off = [x / np.linalg.norm(x)], [], []
        for k in range(min(n - 1, iterations)):
            y = (top - degree) * basis[-1] + np.bincount(s, g.ew * basis[-1][g.nbr], n)
            diagonal.append(basis[-1] @ y)
            q = np.array([one, *basis])
            for _ in range(2):
                y -= q.T @ (q @ y)
            size = np.linalg.norm(y)
            if k % 20 == 19 or size < 1e-9:
                value, vector = np.linalg.eigh(np.diag(diagonal) + np.diag(off, 1) + np.diag(off, -1))
                if size * abs(vector[-1, -1]) < tolerance * value[-1]:
                    break
            off.append(size)
            basis.append(y / size)
        m = len(diagonal)
        _, vector = np.linalg.eigh(np.diag(diagonal) + np.diag(off[: m - 1], 1) + np.diag(off[: m - 1], -1))
        x = np.array(basis[:m]).T @ vector[:, -1]
    return -x if x[0] > 0 else x


def spectral_order(g: Graph) -> np.ndarray:
    """Components one after the other, each by its eigenvector."""
    label = components(g)
    value = np.zeros(g.n)
    for root in np.unique(label):
        own = label == root
        value[own] = np.round(fiedler(g.sub(own)), 9)
    return np.lexsort((np.arange(g.n), value, label))


def coordinate_order(g: Graph) -> np.ndarray:
    """By the coordinate with the widest spread (the first of equal ones), then the others."""
    spread = np.ptp(g.xy, axis=0) if g.n else np.zeros(g.xy.shape[1])
    k = int(spread.argmax())
    return np.lexsort((np.arange(g.n), *(g.xy[:, j] for j in range(g.xy.shape[1]) if j != k), g.xy[:, k]))


def inertial_order(g: Graph) -> np.ndarray:
    """Along the principal axis of the weighted points."""
    if g.n < 2:
        return np.arange(g.n)
    centred = g.xy - np.average(g.xy, axis=0, weights=np.maximum(g.vw, 1e-9))
    axis = np.linalg.eigh((centred * g.vw[:, None]).T @ centred)[1][:, -1]
    k = int(np.abs(axis).argmax())
    return np.lexsort((np.arange(g.n), np.round(centred @ (axis * np.sign(axis[k])), 9)))


def grow_order(g: Graph) -> np.ndarray:
    """Greedy growth from a far vertex: next is the frontier vertex with the most weight inside less outside."""
    order, done = [], np.zeros(g.n, bool)
    degree = np.bincount(np.repeat(np.arange(g.n), np.diff(g.ptr)), g.ew, g.n)
    inside = np.zeros(g.n)
    for start in range(g.n):
        if done[start]:
            continue
        seen, layer = {start}, [start]
        while layer:
            last = layer
            layer = sorted({int(u) for v in layer for u in g.nbr[g.ptr[v] : g.ptr[v + 1]] if u not in seen and not done[u]})
            seen.update(layer)
        heap = [(0.0, min(last))]
        while heap:
            _, v = heapq.heappop(heap)
            if done[v]:
                continue
            done[v] = True
            order.append(v)
            for u, w in zip(g.nbr[g.ptr[v] : g.ptr[v + 1]], g.ew[g.ptr[v] : g.ptr[v + 1]]):
                if not done[u]:
                    inside[u] += w
                    heapq.heappush(heap, (degree[u] - 2 * inside[u], int(u)))
    return np.array(order, np.int64)


ORDERS = {"spectral": spectral_order, "grow": grow_order, "coordinate": coordinate_order, "inertial": inertial_order}


# --- local search ------------------------------------------------------------------------------------------------------


@dataclass
class Weights:
    """Objective: cut + alpha * moved + beta * sum of squared load deviations, times ``scale`` so that it is integral."""

    alpha: object
    beta: object
    scale: int

    @classmethod
    def of(cls, alpha: float, beta: float, mean: float | None = None) -> Weights:
        a, b = Fraction(alpha).limit_denominator(10_000), Fraction(beta).limit_denominator(10_000)
        if mean:
            return cls(float(a), float(b) / mean**2, 1)
        scale = int(np.lcm(a.denominator, b.denominator))
        return cls(int(a * scale), int(b * scale), scale)


class QueueTable:
    """For each ordered pair of parts and vertex weight, a queue of moves by gain without the balance term.

    All moves of one queue change the loads alike, so the balance term and legality are the same for the whole queue and are
    added to its head only; a move between a and b therefore touches the heads of queues that involve a or b, and no queue
    is rebuilt. A heap over the heads finds the best legal move.
    """

    def __init__(self):
        self.queues: dict[tuple, list] = {}
        self.of_part: dict[int, set] = defaultdict(set)
        self.heads: list = []
        self.stamp: dict[tuple, int] = defaultdict(int)

    def push(self, a: int, b: int, w: int, gain, v: int, version: int) -> tuple:
        key = (a, b, w)
        if key not in self.queues:
            self.queues[key] = []
            self.of_part[a].add(key)
            self.of_part[b].add(key)
        heapq.heappush(self.queues[key], (-gain, v, version))
        return key


def local_search(g: Graph, part: np.ndarray, home: np.ndarray, p: int, alpha: float = 0.1, beta: float = 0.8, eps: float = 0.01, passes: int = 8, max_uphill: int = 50, balance_scale: str = "raw", shares: list[float] | None = None, adjacent_only: bool = False, frozen: np.ndarray | None = None, trace: list | None = None) -> np.ndarray:
    """Repeated passes of best moves; each vertex moves at most once a pass, and a pass is rolled back to its best prefix.

    Legal: the target stays within (1 + eps) of its share, or the larger of the two loads falls. Best prefix: smallest load
    excess over eps, then smallest objective. ``adjacent_only`` leaves out moves to a home or an empty part that a vertex does
    not touch. ``trace`` receives the moves (vertex, from, to, gain) as made.
    """
    part = part.astype(np.int64).copy()
    total = int(g.vw.sum())
    shares = shares or [1.0 / p] * p
    target = [s * total for s in shares]
    room = [t * (1 + eps) + 1e-9 for t in target]
    c = Weights.of(alpha, beta, total / p if balance_scale == "relative" and total else None)
    uneven = len(set(shares)) > 1
    ptr, nbr, ew, vw = g.ptr.tolist(), g.nbr.tolist(), g.ew.tolist(), g.vw.tolist()
    rows = np.repeat(np.arange(g.n), np.diff(g.ptr))
    home = np.asarray(home)
    home_ = home.tolist()
    for _ in range(passes):
        own = part.tolist()
        load = loads(g, part, p).tolist()
        # What a vertex touches is counted when it is first met: inner vertices never are.
        conn: list[dict[int, int] | None] = [None] * g.n

        def touches(v: int) -> dict[int, int]:
            found = conn[v]
            if found is None:
                found = conn[v] = defaultdict(int)
                for k in range(ptr[v], ptr[v + 1]):
                    found[own[nbr[k]]] += ew[k]
            return found

        version = [0] * g.n
        locked = bytearray(g.n) if frozen is None else bytearray(frozen.astype(np.uint8).tobytes())
        table = QueueTable()

        def static(v: int, b: int):
            a, h, w = own[v], home_[v], vw[v]
            return c.scale * (touches(v).get(b, 0) - touches(v).get(a, 0)) - c.alpha * w * ((b != h) - (a != h))

        def balance(a: int, b: int, w: int):
            if uneven:
                return 2 * w * (load[b] - target[b] - load[a] + target[a] + w)
            return 2 * w * (load[b] - load[a] + w)

        def enter(v: int, touched: set) -> None:
            version[v] += 1
            if locked[v]:
                return
            a = own[v]
            goals = {b for b, x in touches(v).items() if x > 0}
            if not adjacent_only and (len(goals) > 1 or (goals and a not in goals) or home_[v] != a or not goals):
                goals.add(home_[v])
                goals |= {b for b in range(p) if load[b] == 0}
                if not goals - {a} and not touches(v):
                    goals |= set(range(p))
            elif not adjacent_only:
                goals |= {b for b in range(p) if load[b] == 0 and target[b] > 0}
            for b in goals:
                if b != a:
                    touched.add(table.push(a, b, vw[v], static(v, b), v, version[v]))

        def show(key: tuple) -> None:
            a, b, w = key
            table.stamp[key] += 1
            queue = table.queues[key]
            while queue and (version[queue[0][1]] != queue[0][2] or locked[queue[0][1]]):
                heapq.heappop(queue)
            if not queue:
                return
            if load[b] + w <= room[b] or load[b] + w < load[a] and target[b] > 0:
                gain = -queue[0][0] - c.beta * balance(a, b, w)
                heapq.heappush(table.heads, (-gain, queue[0][1], b, key, table.stamp[key]))

        touched: set = set()
        # An inner vertex at home has nowhere to go unless a part is empty.
        inner = np.bincount(rows, part[rows] != part[g.nbr], g.n) == 0
        idle = inner & (part == home) & (np.diff(g.ptr) > 0)
        if not adjacent_only:
            idle &= all(x > 0 or t <= 0 for x, t in zip(load, target))
        for v in np.flatnonzero(~idle).tolist():
            enter(v, touched)
        for key in sorted(touched):
            show(key)
        excess = lambda: max(max(0.0, x - r) if t > 0 else float(x) for x, r, t in zip(load, room, target))
        log, gained, best, best_at, since = [], 0, (excess(), 0), 0, 0
        while table.heads and since <= max_uphill:
            minus, v, b, key, stamp = heapq.heappop(table.heads)
            if stamp != table.stamp[key]:
                continue
            a, w = own[v], vw[v]
            locked[v] = 1
            own[v] = b
            load[a] -= w
            load[b] += w
            gained -= minus
            log.append((v, a, b))
            if trace is not None:
                trace.append((v, a, b, -minus))
            touched = set(table.of_part[a]) | set(table.of_part[b])
            for k in range(ptr[v], ptr[v + 1]):
                u = nbr[k]
                if conn[u] is not None:
                    conn[u][a] -= ew[k]
                    conn[u][b] += ew[k]
                enter(u, touched)
            for k in touched:
                show(k)
            now = (excess(), -gained)
            if now < best:
                best, best_at, since = now, len(log), 0
            else:
                since += 1
        for v, a, _ in reversed(log[best_at:]):
            own[v] = a
        part = np.array(own, np.int64)
        if not best_at:
            break
    return part


def greedy_cut_refine(g: Graph, part: np.ndarray, p: int, eps: float = 0.01, passes: int = 8, max_uphill: int = 50, shares: list[float] | None = None) -> np.ndarray:
    """Kernighan-Lin style refinement: cut gains only, balance as the legality rule."""
    return local_search(g, part, part, p, 0.0, 0.0, eps, passes, max_uphill, "raw", shares)


def even_out(g: Graph, part: np.ndarray, home: np.ndarray, p: int, alpha: float = 0.1, eps: float = 0.01, shares: list[float] | None = None, most: int = 20_000) -> np.ndarray:
    """Carry the last excess over (1 + eps) of a share away, which single best moves leave where no neighbour has room.

    Each step takes the part with the most excess and the shortest way over adjacent parts to one with room, and moves one
    boundary vertex over each link: of those whose weight brings the two ends nearest to their targets, the one that costs
    least cut and migration. A step stays only if the sum of the excesses and shortfalls on the way falls.
    """
    part = part.astype(np.int64).copy()
    total = int(g.vw.sum())
    target = np.array(shares or [1.0 / p] * p) * total
    room = target * (1 + eps) + 1e-9
    load = loads(g, part, p).astype(float)
    src = np.repeat(np.arange(g.n), np.diff(g.ptr))
    stuck = np.zeros(p, bool)

    def best(a: int, b: int, want: float) -> int | None:
        """A vertex of a next to b whose weight is nearest to what is wanted."""
        own = part[src] == a
        to = np.bincount(src[own], g.ew[own] * (part[g.nbr[own]] == b), g.n)
        can = np.flatnonzero((to > 0) & (part == a))
        if not len(can):
            return None
        stay = np.bincount(src[own], g.ew[own] * (part[g.nbr[own]] == a), g.n)[can]
        cost = stay - to[can] + alpha * g.vw[can] * ((home[can] != b).astype(float) - (home[can] != a))
        off = np.abs(g.vw[can] - want)
        return int(can[np.lexsort((can, cost, off))[0]])

    def strain(which: list[int], at: np.ndarray) -> float:
        return float(sum(max(0.0, at[k] - room[k]) * 2 + abs(at[k] - target[k]) * 1e-3 for k in which))

    for _ in range(most):
        excess = np.where(stuck, 0.0, load - room)
        a = int(excess.argmax())
        if excess[a] <= 0:
            break
        across = part[src] != part[g.nbr]
        near = np.unique(np.stack([part[src[across]], part[g.nbr[across]]], 1), axis=0)
        back, ring, goal = {a: -1}, [a], None
        while ring and goal is None:
            step = []
            for x in ring:
                for y in near[near[:, 0] == x, 1].tolist():
                    if y not in back and target[y] > 0:
                        back[y] = x
                        step.append(y)
            fit = [y for y in step if load[y] < target[y]]
            goal = min(fit, key=lambda y: (load[y] - target[y], y)) if fit else None
            ring = step
        if goal is None:
            stuck[a] = True
            continue
        way = [goal]
        while way[-1] != a:
            way.append(back[way[-1]])
        way.reverse()
        now, made, old = load.copy(), [], strain(way, load)
        want = min(load[a] - target[a], target[goal] - load[goal])
        for x, y in zip(way, way[1:]):
            v = best(x, y, want)
            if v is None:
                break
            w = float(g.vw[v])
            now[x] -= w
            now[y] += w
            made.append((v, x))
            part[v] = y
            want = w
        if len(made) == len(way) - 1 and strain(way, now) < old - 1e-9:
            load = now
            # What changed may help the parts on the way and those beside them.
            stuck[way] = False
            stuck[near[np.isin(near[:, 0], way), 1]] = False
        else:
            for v, x in reversed(made):
                part[v] = x
            stuck[a] = True
    return part


def least_epsilon(vw: np.ndarray, p: int) -> float:
    """No partition into p parts is more even: the largest part holds the heaviest vertex, and a whole share of units."""
    total = int(vw.sum())
    unit = int(np.gcd.reduce(vw)) if len(vw) else 1
    return max(int(vw.max(initial=0)), -(-total // (p * max(1, unit))) * max(1, unit)) * p / total - 1 if total else 0.0


def kl_swap(g: Graph, part: np.ndarray, passes: int = 4) -> np.ndarray:
    """Pair exchanges between two parts, with the best prefix of each pass kept. For small graphs: every pair is weighed."""
    part = part.astype(np.int64).copy()
    s = np.repeat(np.arange(g.n), np.diff(g.ptr))
    dense = np.zeros((g.n, g.n))
    dense[s, g.nbr] = g.ew
    for _ in range(passes):
        own, free = part.copy(), np.ones(g.n, bool)
        log, gain, best, at = [], 0.0, 0.0, 0
        for _pair in range(min((own == 0).sum(), (own == 1).sum())):
            other = own[:, None] != own[None, :]
            d = np.where(other, dense, -dense).sum(1)
            left, right = np.flatnonzero(free & (own == 0)), np.flatnonzero(free & (own == 1))
            value = d[left][:, None] + d[right][None, :] - 2 * dense[np.ix_(left, right)]
            i, j = np.unravel_index(value.argmax(), value.shape)
            u, v = left[i], right[j]
            own[u], own[v] = 1, 0
            free[[u, v]] = False
            gain += value[i, j]
            log.append((u, v))
            if gain > best + 1e-9:
                best, at = gain, len(log)
        for u, v in log[:at]:
            part[u], part[v] = 1, 0
        if not at:
            break
    return part


# --- multilevel --------------------------------------------------------------------------------------------------------


def multilevel(g: Graph, p: int, eps: float = 0.01, smallest: int | None = None, coarse: str = "spectral", shares: list[float] | None = None, passes: int = 8, rule: str = "heavy") -> np.ndarray:
    """Contract, partition the coarsest graph, expand and refine the cut on every level."""
    shares = shares or [1.0 / p] * p
    graphs, maps = series(g, smallest or max(4 * p, 64), rule=rule)
    part = recursive(graphs[-1], shares, ORDERS[coarse])
    part = greedy_cut_refine(graphs[-1], part, p, eps, passes, shares=shares)
    for level, number in zip(reversed(graphs[:-1]), reversed(maps)):
        part = greedy_cut_refine(level, part[number], p, eps, passes, shares=shares)
    return even_out(g, part, part, p, 0.0, eps, shares)


def _carried(value: np.ndarray, number: np.ndarray, n: int) -> np.ndarray:
    """A vertex value on the contracted graph; merged vertices have the same."""
    out = np.zeros(n, np.int64)
    out[number] = value
    return out


def repartition(g: Graph, part: np.ndarray, p: int, alpha: float = 0.1, beta: float = 0.8, eps: float = 0.01, passes: int = 8, max_uphill: int = 50, smallest: int | None = None, balance_scale: str = "raw", shares: list[float] | None = None, adjacent_only: bool = False, contraction: bool = True, rule: str = "heavy", settle: int = 1) -> np.ndarray:
    """Migration-aware multilevel repartitioning.

    Pairs are contracted only inside their current part, so every coarse vertex has one home; the coarsest graph keeps the
    inherited parts, and each level is searched with the three-term gain. ``settle`` more ways through the levels then lower
    cut and migration among partitions within the tolerance. If the tolerance is missed on the finest level,
    the balance weight is raised tenfold, three times at most.
    """
    home = part.astype(np.int64)
    args = {"p": p, "alpha": alpha, "eps": eps, "passes": passes, "max_uphill": max_uphill, "balance_scale": balance_scale, "shares": shares, "adjacent_only": adjacent_only}

    def descend(now: np.ndarray, betas: list[float]) -> np.ndarray:
        """One way through the levels. Pairs have one home and one part."""
        graphs, maps = series(g, smallest or max(4 * p, 64), within=home * p + now, rule=rule) if contraction else ([g], [])
        levels = [(home, now)]
        for number, coarse in zip(maps, graphs[1:]):
            levels.append(tuple(_carried(x, number, coarse.n) for x in levels[-1]))
        now = levels[-1][1]
        for k in range(len(graphs) - 1, -1, -1):
            if k < len(maps):
                now = now[maps[k]]
            for b in betas:
                now = local_search(graphs[k], now, levels[k][0], beta=b, **args)
        return now

    now = descend(home.copy(), [beta])
    # Loads are even now; what is left of cut and migration is searched with balance as a rule only, whole clusters first.
    for _ in range(settle if beta else 0):
        last, now = now, descend(now, [0.0])
        if np.array_equal(last, now):
            break
    share = shares or [1.0 / p] * p
    for more in (10, 100, 1000):
        over = max(x / (s * g.vw.sum()) - 1 if s else (1.0 if x else 0.0) for x, s in zip(loads(g, now, p), share)) if g.vw.sum() else 0
        if over <= eps or not beta:
            break
        better = local_search(g, now, home, beta=beta * more, **args)
        if np.array_equal(better, now):
            break
        now = better
    return now if adjacent_only or not beta else even_out(g, now, home, p, alpha, eps, shares)


def spectral(g: Graph, p: int, shares: list[float] | None = None) -> np.ndarray:
    return recursive(g, shares or [1.0 / p] * p, spectral_order)


# --- relabelling -------------------------------------------------------------------------------------------------------


def overlap(w: np.ndarray, old: np.ndarray, new: np.ndarray, p: int) -> np.ndarray:
    """Weight of new part i inside old part j."""
    return np.bincount(new * p + old, w, p * p).astype(np.int64).reshape(p, p)


def hungarian(gain: np.ndarray) -> np.ndarray:
    """Permutation that maximises the sum of gain[i, s[i]]; shortest augmenting paths with potentials."""
    n = len(gain)
    cost = (gain.max(initial=0) - gain).astype(float)
    u, v, row = np.zeros(n + 1), np.zeros(n + 1), np.full(n + 1, -1)
    for i in range(n):
        row[n] = i
        col, least, before, used = n, np.full(n, np.inf), np.full(n, n), np.zeros(n + 1, bool)
        while row[col] >= 0:
            used[col] = True
            slack = cost[row[col]] - u[row[col]] - v[:n]
            near = ~used[:n] & (slack < least)
            least[near], before[near] = slack[near], col
            step = np.where(used[:n], np.inf, least)
            nxt = int(step.argmin())
            d = step[nxt]
            u[row[used]] += d
            v[used] -= d
            least[~used[:n]] -= d
            col = nxt
        while col != n:
            row[col] = row[before[col]]
            col = before[col]
    out = np.zeros(n, np.int64)
    out[row[:n]] = np.arange(n)
    return out


def relabel(gain: np.ndarray, method: str = "hungarian") -> np.ndarray:
    """New label of each new part, never retaining less than the labels as they are."""
    n = len(gain)
    same = np.arange(n)
    if method == "hungarian":
        best = hungarian(gain)
    elif method == "greedy":
        best, rows, cols = np.full(n, -1), set(range(n)), set(range(n))
        for k in np.argsort(-gain.ravel(), kind="stable"):
            i, j = divmod(int(k), n)
            if i in rows and j in cols:
                best[i] = j
                rows.discard(i)
                cols.discard(j)
    elif method == "brute":
        if n > 8:
            raise ValueError("brute force is for 8 parts at most")
        best = np.array(max(permutations(range(n)), key=lambda s: (gain[same, list(s)].sum(), [-x for x in s])))
    else:
        raise ValueError(f"no relabelling {method!r}")
    return best if gain[same, best].sum() > gain[same, same].sum() else same


# --- diffusion ---------------------------------------------------------------------------------------------------------


def diffusive_flow(p: int, pairs: np.ndarray, load: np.ndarray) -> np.ndarray:
    """Least-squares flow on the pairs (i, j) of the processor graph that evens out the loads; positive: from i to j."""
    lap = np.zeros((p, p))
    for i, j in pairs:
        lap[i, i] += 1
        lap[j, j] += 1
        lap[i, j] -= 1
        lap[j, i] -= 1
    potential = np.linalg.lstsq(lap, load - load.mean(), rcond=None)[0]
    return np.array([potential[i] - potential[j] for i, j in pairs])


def diffusive(g: Graph, part: np.ndarray, p: int, rounds: int = 20, eps: float = 0.01) -> tuple[np.ndarray, np.ndarray]:
    """Flows solved anew each round and met by boundary vertices of best cut gain; also how often each vertex moved."""
    part, moved = part.astype(np.int64).copy(), np.zeros(g.n, np.int64)
    a, b, _ = g.edges()
    s = np.repeat(np.arange(g.n), np.diff(g.ptr))
    for _ in range(rounds):
        load = loads(g, part, p).astype(float)
        if load.max() <= (1 + eps) * load.mean():
            break
        across = part[a] != part[b]
        pairs = np.unique(np.sort(np.stack([part[a[across]], part[b[across]]], 1), 1), axis=0)
        if not len(pairs):
            break
        changed = False
        for (i, j), f in zip(pairs, diffusive_flow(p, pairs, load)):
            i, j, f = (i, j, f) if f > 0 else (j, i, -f)
            to = np.bincount(s, g.ew * (part[g.nbr] == j), g.n)
            stay = np.bincount(s, g.ew * (part[g.nbr] == i), g.n)
            able = np.flatnonzero((part == i) & (to > 0))
            for v in able[np.lexsort((able, -(to - stay)[able]))]:
                if f < g.vw[v] / 2:
                    break
                part[v] = j
                moved[v] += 1
                f -= g.vw[v]
                changed = True
        if not changed:
            break
    return part, moved
