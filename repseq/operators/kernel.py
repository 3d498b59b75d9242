"""One sequence's work: growth of occurrence sets and the counts of every support measure.

An occurrence set of a pattern in a sequence is kept as the array of its last positions, in
rising order. Growth by a symbol: f_k is the rank of the symbol's first position behind the k-th
last position; the rank used is k plus the running maximum of f_i - i, and the set ends where
ranks run out. That is one binary search and one running maximum.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right

import numpy as np


def index(symbols) -> dict[str, np.ndarray]:
    """Positions (from 1) of each symbol."""
    out: dict[str, list[int]] = {}
    for p, s in enumerate(symbols, 1):
        out.setdefault(s, []).append(p)
    return {s: np.array(p, np.int64) for s, p in out.items()}


def index_lists(symbols) -> dict[str, list[int]]:
    """The same as lists: short sequences are grown faster without arrays."""
    out: dict[str, list[int]] = {}
    for p, s in enumerate(symbols, 1):
        out.setdefault(s, []).append(p)
    return out


def grow_list(lasts: list[int], poss: list[int]) -> list[int]:
    """Growth over lists: searching behind the rank used last is the running maximum."""
    out, r, n = [], -1, len(poss)
    for a in lasts:
        r = bisect_right(poss, a, r + 1)
        if r >= n:
            break
        out.append(poss[r])
    return out


def lasts_list(occ: dict[str, list[int]], pattern) -> list[int]:
    lasts = occ.get(pattern[0], [])
    for s in pattern[1:]:
        if not lasts:
            break
        lasts = grow_list(lasts, occ.get(s, []))
    return lasts


def ranks(lasts: np.ndarray, poss: np.ndarray) -> np.ndarray:
    k = np.arange(len(lasts))
    r = k + np.maximum.accumulate(np.searchsorted(poss, lasts, side="right") - k)
    return r[r < len(poss)]


def grow(lasts: np.ndarray, poss: np.ndarray | None) -> np.ndarray:
    if poss is None or not len(lasts):
        return np.empty(0, np.int64)
    return poss[ranks(lasts, poss)]


def lasts_of(occ: dict, pattern) -> np.ndarray:
    lasts = occ.get(pattern[0], np.empty(0, np.int64)) if pattern else np.empty(0, np.int64)
    for s in pattern[1:]:
        if not len(lasts):
            break
        lasts = grow(lasts, occ.get(s))
    return lasts


def rep(symbols, pattern) -> int:
    """Size of the largest set of occurrences that never share a position in the same slot."""
    return len(lasts_of(index(symbols), pattern))


def leftmost(symbols, pattern) -> list[list[int]]:
    """The leftmost such set, as position vectors: the k-th occurrence of a prefix grows into the
    k-th of the whole, so slots are zipped by rank."""
    occ = index(symbols)
    slots, lasts = [], None
    for s in pattern:
        lasts = occ.get(s, np.empty(0, np.int64)) if lasts is None else grow(lasts, occ.get(s))
        slots.append(lasts)
    n = len(slots[-1]) if slots else 0
    return [[int(x[k]) for x in slots] for k in range(n)]


def counters(symbols, pattern) -> int:
    """The same support from one pass with a counter for each slot (the streaming form)."""
    c = [0] * len(pattern)
    for x in symbols:
        for j in range(len(pattern) - 1, -1, -1):
            if pattern[j] == x and (j == 0 or c[j - 1] > c[j]):
                c[j] += 1
    return c[-1] if c else 0


def contains(symbols, pattern) -> bool:
    it = iter(symbols)
    return all(any(x == s for x in it) for s in pattern)


# ---------------------------------------------------------------- other support measures


def all_occurrences(symbols, pattern) -> int:
    c = [1] + [0] * len(pattern)
    for x in symbols:
        for j in range(len(pattern), 0, -1):
            if pattern[j - 1] == x:
                c[j] += c[j - 1]
    return c[-1]


def minimal_windows(symbols, pattern) -> list[tuple[int, int]]:
    """Intervals that hold the pattern while no smaller one inside does."""
    m, latest, out = len(pattern), [0] * len(pattern), []
    best = 0
    for p, x in enumerate(symbols, 1):
        for j in range(m - 1, -1, -1):
            if pattern[j] == x:
                start = p if j == 0 else latest[j - 1]
                if start > latest[j]:
                    latest[j] = start
        if latest[-1] > best:
            best = latest[-1]
            out.append((best, p))
    return out


def fixed_windows(symbols, pattern, width: int, partial: bool = False) -> int:
    """Windows of ``width`` positions that hold the pattern; partial: also those over the ends."""
    n = len(symbols)
    spans = [(s, e) for s, e in minimal_windows(symbols, pattern) if e - s < width]
    lo, hi = (2 - width, n) if partial else (1, n - width + 1)
    covered, upto = 0, lo - 1
    for s, e in spans:  # window starts from e - width + 1 to s hold this span
        a, b = max(e - width + 1, lo, upto + 1), min(s, hi)
        if b >= a:
            covered += b - a + 1
            upto = b
    return covered


def gap_occurrences(symbols, pattern, gmin: int, gmax: int) -> int:
    """Position vectors whose neighbours have gmin to gmax positions between them."""
    n = len(symbols)
    ways = [1 if x == pattern[0] else 0 for x in symbols]
    for s in pattern[1:]:
        run = [0]
        for w in ways:
            run.append(run[-1] + w)
        ways = [
            (run[max(0, p - gmin)] - run[max(0, p - gmax - 1)]) if symbols[p] == s and p - gmin > 0 else 0 for p in range(n)
        ]
    return sum(ways)


def gap_offsets(n: int, m: int, gmin: int, gmax: int) -> int:
    """Position vectors of m slots that fit n positions under the same gaps."""
    return gap_occurrences(["x"] * n, ["x"] * m, gmin, gmax)


def spans(symbols, pattern, most: int | None) -> int:
    """Intervals from a first to a last event of the pattern that hold it, with at most ``most``
    other events."""
    firsts = [p for p, x in enumerate(symbols, 1) if x == pattern[0]]
    if len(pattern) == 1:
        return len(firsts)
    ends = [p for p, x in enumerate(symbols, 1) if x == pattern[-1]]
    occ = index(symbols)
    n = 0
    for s in firsts:
        p = s
        for x in pattern[1:]:
            poss = occ.get(x)
            k = bisect_right(poss, p) if poss is not None else 0
            if poss is None or k == len(poss):
                break
            p = int(poss[k])
        else:
            top = len(symbols) if most is None else s + most + len(pattern) - 1
            n += max(0, bisect_right(ends, top) - bisect_left(ends, p))
    return n


def iterative(symbols, pattern) -> int:
    """Occurrences between whose slots no symbol of the pattern's alphabet stands."""
    kept, p = [x for x in symbols if x in set(pattern)], list(pattern)
    return sum(kept[k : k + len(p)] == p for k in range(len(kept) - len(p) + 1))


def landmarks(symbols, pattern, limit: int = 200_000) -> list[tuple[int, ...]]:
    """All position vectors; refuses above ``limit``."""
    occ = index(symbols)
    found: list[tuple[int, ...]] = [()]
    for s in pattern:
        poss = occ.get(s, ())
        found = [v + (int(p),) for v in found for p in poss if not v or p > v[-1]]
        if len(found) > limit:
            raise ValueError("too many occurrences to list")
    return found


def largest_set(vectors: list[tuple[int, ...]], strict: bool) -> int:
    """Exact size of the largest set without collisions, by branch and bound over components."""
    def collide(a, b):
        return bool(set(a) & set(b)) if strict else any(x == y for x, y in zip(a, b))

    n = len(vectors)
    near = [sum(1 << j for j in range(n) if j != i and collide(vectors[i], vectors[j])) for i in range(n)]
    best = 0

    def search(free: int, size: int) -> None:
        nonlocal best
        if size + free.bit_count() <= best:
            return
        if not free:
            best = size
            return
        i = min((k for k in range(n) if free >> k & 1), key=lambda k: (near[k] & free).bit_count())
        around = near[i] & free
        search(free & ~(1 << i) & ~around, size + 1)
        if around.bit_count() > 1:  # with one neighbour at most, taking i is never worse
            search(free & ~(1 << i), size)

    search((1 << n) - 1, 0)
    return best


def strict(symbols, pattern, bound: int = 400) -> int:
    """Largest set of occurrences that share no position at all; exact, for small sequences."""
    return largest_set(landmarks(symbols, pattern, bound), True)


def strict_greedy(symbols, pattern) -> int:
    """A lower bound of ``strict``: whole occurrences taken out one by one, leftmost first."""
    free, n = list(symbols), 0
    while True:
        at, p = [], 0
        for s in pattern:
            while p < len(free) and free[p] != s:
                p += 1
            if p == len(free):
                return n
            at.append(p)
            p += 1
        for k in at:
            free[k] = None
        n += 1


def iterated_shuffle(word, of) -> bool:
    """Whether ``word`` is made of copies of ``of``, interleaved."""
    return bool(of) and len(word) % len(of) == 0 and strict(word, of) == len(word) // len(of)


def gap_disjoint(symbols, pattern, gmin: int, gmax: int) -> int:
    """A lower bound of slot-disjoint occurrences under gap limits: leftmost fit, slot by slot."""
    occ = index(symbols)
    used = [set() for _ in pattern]
    n = 0
    for start in occ.get(pattern[0], ()):
        at = [int(start)]
        for j, s in enumerate(pattern[1:], 1):
            nxt = next((int(p) for p in occ.get(s, ()) if gmin <= p - at[-1] - 1 <= gmax and p not in used[j]), None)
            if nxt is None:
                break
            at.append(nxt)
        if len(at) == len(pattern):
            for j, p in enumerate(at):
                used[j].add(p)
            n += 1
    return n


def gap_exact(symbols, pattern, gmin: int, gmax: int) -> int:
    """Largest number of slot-disjoint occurrences whose neighbours have gmin to gmax positions between
    them: a maximum flow of unit capacities through layers of positions, one layer a slot."""
    layers = [[p for p, x in enumerate(symbols) if x == s] for s in pattern]
    after = [
        {p: [q for q in layers[j + 1] if gmin <= q - p - 1 <= gmax] for p in layers[j]} for j in range(len(layers) - 1)
    ]
    return unit_flow(layers, after)


def unit_flow(layers: list[list[int]], after: list[dict]) -> int:
    """Vertex-disjoint paths through layers, by augmenting paths in the graph of split positions."""
    graph: dict = {"s": {}, "t": {}}

    def edge(a, b):
        graph.setdefault(a, {})[b] = 1
        graph.setdefault(b, {}).setdefault(a, 0)

    for j, layer in enumerate(layers):
        for p in layer:
            edge(("in", j, p), ("out", j, p))
            if j == 0:
                edge("s", ("in", j, p))
            if j == len(layers) - 1:
                edge(("out", j, p), "t")
            else:
                for q in after[j][p]:
                    edge(("out", j, p), ("in", j + 1, q))
    flow = 0
    while True:
        came, queue = {"s": None}, ["s"]
        for a in queue:
            for b, room in graph[a].items():
                if room and b not in came:
                    came[b] = a
                    queue.append(b)
        if "t" not in came:
            return flow
        flow += 1
        b = "t"
        while came[b] is not None:
            a = came[b]
            graph[a][b] -= 1
            graph[b][a] += 1
            b = a


def brute_support(symbols, pattern) -> int:
    """Support by its definition: the largest set of occurrences without a collision. Small inputs."""
    return largest_set(landmarks(symbols, pattern), False)


def bitmap_end(symbols, pattern) -> int:
    """Positions at which the pattern can end, as bits: shift past the first set bit, then AND."""
    maps: dict[str, int] = {}
    for p, x in enumerate(symbols):
        maps[x] = maps.get(x, 0) | 1 << p
    bits = maps.get(pattern[0], 0)
    for s in pattern[1:]:
        if not bits:
            return 0
        low = bits & -bits
        bits = maps.get(s, 0) & ~((low << 1) - 1)
    return bits


MEASURES = {
    "rep": rep,
    "all": all_occurrences,
    "seq": lambda s, p: int(contains(s, p)),
    "minwin": lambda s, p: len(minimal_windows(s, p)),
    "win3": lambda s, p: fixed_windows(s, p, 3),
    "win3_partial": lambda s, p: fixed_windows(s, p, 3, True),
    "win4": lambda s, p: fixed_windows(s, p, 4),
    "win4_partial": lambda s, p: fixed_windows(s, p, 4, True),
    "gap0_1": lambda s, p: gap_occurrences(s, p, 0, 1),
    "span2": lambda s, p: spans(s, p, 2),
    "span_any": lambda s, p: spans(s, p, None),
    "iter": iterative,
    "bitmap": lambda s, p: int(bitmap_end(s, p) > 0),
}
