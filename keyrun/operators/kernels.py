"""Instrumented in-memory sorts.  They study layouts on bounded inputs and count
what each does; the production path never runs them.
"""

from __future__ import annotations

from dataclasses import asdict, dataclass, field
from itertools import islice

LIMIT = 2_000_000
LAYOUTS = ("pointer", "key_pointer", "prefix_pointer", "record")


@dataclass
class Counters:
    compares: int = 0
    exchanges: int = 0
    touches: int = 0  # accesses to records while comparing
    moved_bytes: int = 0
    build_touches: int = 0
    output_random: int = 0
    ties: int = 0
    depth: int = 0
    extra: dict = field(default_factory=dict)

    def row(self) -> dict:
        return {k: v for k, v in asdict(self).items() if k != "extra"}


class Layout:
    """An array to sort in one of the four record layouts."""

    def __init__(self, keys: list[bytes], layout: str, nbytes: int = 4, record_bytes: int = 100, trace: list[int] | None = None):
        if layout not in LAYOUTS:
            raise ValueError(f"layout is one of {LAYOUTS}")
        if len(keys) > LIMIT:
            raise ValueError(f"kernels take at most {LIMIT} records; sort larger inputs with sorts.prefix_run_sort")
        self.keys, self.layout, self.n = keys, layout, len(keys)
        self.trace, self.record_bytes = trace, record_bytes
        self.c = Counters()
        width = len(keys[0]) if keys else 0
        self.item = {"pointer": 4, "key_pointer": width + 4, "prefix_pointer": nbytes + 4, "record": record_bytes}[layout]
        self.refs = list(range(self.n))
        if layout in ("key_pointer", "record"):
            self.short = list(keys)
        else:
            self.short = [k[:nbytes] for k in keys]
        if layout in ("key_pointer", "prefix_pointer"):
            self.c.build_touches = self.n

    def _touch(self, *items: int, records: bool = False) -> None:
        """Addresses as they would be read: the sorted array from 0 on, records from 2^40 on."""
        if self.trace is not None:
            self.trace.extend((1 << 40) + self.refs[i] * self.record_bytes if records else i * self.item for i in items)

    def less(self, i: int, j: int) -> bool:
        """Does item i sort before item j?  An item is not compared with itself."""
        if i == j:
            return False
        c = self.c
        c.compares += 1
        self._touch(i, j)
        if self.layout == "pointer":
            c.touches += 2
            self._touch(i, j, records=True)
            return self.keys[self.refs[i]] < self.keys[self.refs[j]]
        a, b = self.short[i], self.short[j]
        if a == b and self.layout == "prefix_pointer":
            c.ties += 1
            c.touches += 2
            self._touch(i, j, records=True)
            return self.keys[self.refs[i]] < self.keys[self.refs[j]]
        return a < b

    def swap(self, i: int, j: int) -> None:
        if i != j:
            self._touch(i, j)
            self.refs[i], self.refs[j] = self.refs[j], self.refs[i]
            self.short[i], self.short[j] = self.short[j], self.short[i]
            self.c.exchanges += 1
            self.c.moved_bytes += 2 * self.item

    def output(self):
        """Source places in key order, counting random record reads."""
        self.c.output_random = 0 if self.layout == "record" else self.n
        return self.refs


def quicksort(a: Layout, pivot: str = "median3") -> Counters:
    """One routine for all layouts.  ``pivot``: first, median3, or intro (falls back to a heap when too deep)."""
    if pivot not in ("first", "median3", "intro"):
        raise ValueError("pivot is first, median3 or intro")
    bound = 2 * max(a.n, 1).bit_length()
    stack = [(0, a.n - 1, 1)]
    while stack:
        lo, hi, depth = stack.pop()
        a.c.depth = max(a.c.depth, depth)
        if pivot == "intro" and depth > bound:
            _heap(a, lo, hi)
            continue
        while lo < hi:
            if pivot != "first" and hi - lo > 2:
                mid = (lo + hi) // 2
                if a.less(mid, lo):
                    a.swap(mid, lo)
                if a.less(hi, lo):
                    a.swap(hi, lo)
                if a.less(hi, mid):
                    a.swap(hi, mid)
                a.swap(lo, mid)
            i, j = lo, hi + 1
            while True:
                i += 1
                while i < hi and a.less(i, lo):
                    i += 1
                j -= 1
                while a.less(lo, j):
                    j -= 1
                if i >= j:
                    break
                a.swap(i, j)
            a.swap(lo, j)
            # The larger side waits on the stack.
            if j - lo < hi - j:
                stack.append((j + 1, hi, depth + 1))
                hi = j - 1
            else:
                stack.append((lo, j - 1, depth + 1))
                lo = j + 1
            depth += 1
            a.c.depth = max(a.c.depth, depth)
            if pivot == "intro" and depth > bound:
                _heap(a, lo, hi)
                break
    return a.c


def _heap(a: Layout, lo: int, hi: int) -> None:
    n = hi - lo + 1

    def sift(k: int, end: int) -> None:
        while 2 * k + 1 < end:
            child = 2 * k + 1
            if child + 1 < end and a.less(lo + child, lo + child + 1):
                child += 1
            if not a.less(lo + k, lo + child):
                return
            a.swap(lo + k, lo + child)
            k = child

    for k in range(n // 2 - 1, -1, -1):
        sift(k, n)
    for end in range(n - 1, 0, -1):
        a.swap(lo, lo + end)
        sift(0, end)


def radix_prefix(keys: list[bytes], nbytes: int = 8) -> list[int]:
    """Least-significant-digit radix sort on the prefix, ties by full key."""
    import numpy as np

    order = np.arange(len(keys))
    table = np.frombuffer(b"".join(k[:nbytes].ljust(nbytes, b"\0") for k in keys), np.uint8).reshape(len(keys), nbytes) if keys else np.zeros((0, nbytes), np.uint8)
    for d in range(nbytes - 1, -1, -1):
        order = order[np.argsort(table[order, d], kind="stable")]
    out = order.tolist()
    s = 0
    while s < len(out):
        e = s + 1
        while e < len(out) and keys[out[e]][:nbytes] == keys[out[s]][:nbytes]:
            e += 1
        if e - s > 1:
            out[s:e] = sorted(out[s:e], key=lambda i: (keys[i], i))
        s = e
    return out


def byte_partition_sort(keys: list[bytes], layout: str = "prefix_pointer") -> tuple[list[int], Counters]:
    """Distribute by the first byte into 256 buckets, then quicksort each."""
    buckets: list[list[int]] = [[] for _ in range(256)]
    for i, k in enumerate(keys):
        buckets[k[0] if k else 0].append(i)
    total, out = Counters(), []
    for b in buckets:
        a = Layout([keys[i] for i in b], layout)
        quicksort(a)
        out += [b[i] for i in a.refs]
        total.compares += a.c.compares
        total.exchanges += a.c.exchanges
        total.touches += a.c.touches
    return out, total


def clustered_line(node: int) -> int:
    """Cache line of a tree node (root 1) where a line holds a parent on an even level and its two children."""
    level = node.bit_length() - 1
    parent = node if level % 2 == 0 else node >> 1
    first = 1 << (level - level % 2)
    return (first - 1) // 3 + parent - first


def flat_line(node: int, per_line: int = 4) -> int:
    """Cache line of a tree node laid out level by level, 8 bytes each."""
    return node // per_line


def replacement_selection(items, memory: int, counters: Counters | None = None, touch=None):
    """Yields (run, item) from ``items`` (comparable, unique) by a tournament of ``memory`` leaves.

    Inner nodes hold losers; a replaced leaf plays its way to the root.  Compares are counted as
    they happen; ``touch(node)`` sees every node visited, for cache accounting.
    """
    c = counters if counters is not None else Counters()
    source = iter(items)
    held = [(0, x) for x in islice(source, memory)]
    m = len(held)
    if not m:
        return
    loser = [0] * m
    winner = list(range(-m, m))  # leaf k is node m + k
    for node in range(m - 1, 0, -1):
        a, b = winner[2 * node], winner[2 * node + 1]
        c.compares += 1
        winner[node], loser[node] = (a, b) if held[a] < held[b] else (b, a)
    best = winner[1] if m > 1 else 0
    gone = (1 << 62, None)
    left = m
    while left:
        run, low = held[best]
        yield run, low
        x = next(source, gone)
        if x is gone:
            held[best] = gone
            left -= 1
        else:
            c.compares += 1
            held[best] = (run if x >= low else run + 1, x)
        node, w = (m + best) >> 1, best
        mine = held[w]
        while node:
            if touch:
                touch(node)
            c.compares += 1
            other = held[loser[node]]
            if other < mine:
                loser[node], w, mine = w, loser[node], other
            node >>= 1
        best = w


class LoserTree:
    """k-way merge: matches compare prefixes, full keys on ties, then the lower run."""

    def __init__(self, runs: list[list[bytes]], nbytes: int = 8):
        self.runs, self.nbytes, self.at = runs, nbytes, [0] * len(runs)
        self.c = Counters()
        size = 1
        while size < max(len(runs), 1):
            size *= 2
        self.size = size
        self.tree = [-1] * size
        self.winner = self._build(1)

    def _before(self, a: int, b: int) -> bool:
        if b < 0 or b >= len(self.runs) or self.at[b] >= len(self.runs[b]):
            return True
        if a < 0 or a >= len(self.runs) or self.at[a] >= len(self.runs[a]):
            return False
        self.c.compares += 1
        x, y = self.runs[a][self.at[a]], self.runs[b][self.at[b]]
        p, q = x[:self.nbytes], y[:self.nbytes]
        if p != q:
            return p < q
        self.c.ties += 1
        return (x, a) < (y, b)

    def _build(self, node: int) -> int:
        if node >= self.size:
            return node - self.size
        a, b = self._build(2 * node), self._build(2 * node + 1)
        win, lose = (a, b) if self._before(a, b) else (b, a)
        self.tree[node] = lose
        return win

    def __iter__(self):
        while self.winner < len(self.runs) and self.at[self.winner] < len(self.runs[self.winner]):
            w = self.winner
            yield w, self.at[w]
            self.at[w] += 1
            node = (w + self.size) // 2
            while node:
                if self._before(self.tree[node], w):
                    self.tree[node], w = w, self.tree[node]
                node //= 2
            self.winner = w


def offset_value_merge(runs: list[list[bytes]]) -> tuple[list[tuple[int, int]], int]:
    """Merge with offset-value codes; returns the order and the bytes compared while merging.

    A code is (minus the first differing offset, byte there) against the last
    output key; the smaller code wins, equal codes compare onward from there.
    Codes against the predecessor in a key's own run come from run generation.
    """
    at, out, looked = [0] * len(runs), [], 0
    last = b""

    def code(key: bytes, base: bytes, start: int) -> tuple[int, tuple[int, int]]:
        nonlocal looked
        k = start
        while k < len(key) and k < len(base) and key[k] == base[k]:
            k += 1
            looked += 1
        looked += 1
        return k, (-k, key[k] if k < len(key) else -1)

    made = [[code(k, x[i - 1] if i else b"", 0) for i, k in enumerate(x)] for x in runs]
    codes, looked = {r: m[0] for r, m in enumerate(made) if m}, 0
    while codes:
        best = min(codes, key=lambda r: (codes[r][1], r))
        same = [r for r in codes if codes[r][1] == codes[best][1]]
        if len(same) > 1:
            k = codes[best][0]
            looked += sum(len(runs[r][at[r]]) - k for r in same[1:])
            best = min(same, key=lambda r: (runs[r][at[r]], r))
        out.append((best, at[best]))
        last = runs[best][at[best]]
        for r in same:
            if r != best:
                codes[r] = code(runs[r][at[r]], last, codes[r][0])
        at[best] += 1
        if at[best] < len(runs[best]):
            codes[best] = made[best][at[best]]
        else:
            del codes[best]
    return out, looked
