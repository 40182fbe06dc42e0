"""Connected vertex sets enumerated within tasks: no set is ever written or shuffled.

A block of roots (numbers that follow each other) meets the edges that its sets can hold, found by k - 2 joins of (block, vertex).
The task then grows each set from its least vertex: a set's candidates are kept beside it with one bit for each member that they
touch, and a candidate that was passed over is not taken again, so each set comes up once (``tests/test_graphlets.py`` checks it
against brute force).  Sets are grown ``ROWS`` at a time, depth first, and at most ``HELD`` counts are held: memory depends on the edges of a
block's surroundings, not on the counts of all vertices there.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snapdelta.scratch import materialise
from snapdelta.ship import ship

BLOCK_BITS = 10
ROWS = 1 << 16
#: classes of a block that are counted in a dense array each, if ``HELD`` is not below its cells; others are counted by sorting
DENSE = 32
#: counts that a task holds; where a block has more, those found so far are told, and a cell may be told again
HELD = 1 << 20
_PAIR = {p: 1 << n for n, p in enumerate(combinations(range(5), 2))}


def _table(size: int, rows: list[tuple[int, int, int]]) -> np.ndarray:
    """Orbit by the bits of a set's edges (as numbered among five vertices) and place."""
    out = np.full((1024, size), -1, np.int64)
    pairs = list(combinations(range(size), 2))
    for mask, place, orbit in rows:
        out[sum(_PAIR[p] for n, p in enumerate(pairs) if mask >> n & 1), place] = orbit
    return out


def _bits(j: int) -> np.ndarray:
    """Edge bits that vertex ``j`` brings, by the members (a bit for each) that it touches."""
    return np.array([sum(_PAIR[i, j] for i in range(j) if t >> i & 1) for t in range(1 << j)], np.int16)


def _ranges(start: np.ndarray, count: np.ndarray) -> np.ndarray:
    """start, start + 1, ... of each row, end to end."""
    ends = np.cumsum(count)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(start - (ends - count), count)


class _Net:
    """A graph over 0..n-1 in rows, with a test for edges: a table of bits rules most pairs out, the rest are looked up."""

    def __init__(self, n: int, a: np.ndarray, b: np.ndarray) -> None:
        self.n = n
        self.keys = np.unique(np.concatenate([a * n + b, b * n + a]))
        self.to = (self.keys % n).astype(np.int32)
        self.off = np.searchsorted(self.keys, np.arange(n + 1) * n)
        self.shift = np.uint64(64 - max(10, int(len(self.keys) * 16).bit_length()))
        self.maybe = np.zeros(1 << (64 - int(self.shift)), bool)
        self.maybe[self._slot(self.keys)] = True

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return (keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self.shift

    def edge(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        keys = a.astype(np.int64) * self.n + b
        out = self.maybe[self._slot(keys)]
        at = np.flatnonzero(out)
        own = keys[at]
        place = np.minimum(np.searchsorted(self.keys, own), len(self.keys) - 1)
        out[at] = self.keys[place] == own
        return out


#: edge bits that the vertex at each place brings
_BRING = {j: _bits(j) for j in range(1, 5)}


def _grow(net: _Net, k: int, tell: Callable[[np.ndarray, np.ndarray], None], sub: np.ndarray, mask: np.ndarray, n_ext: np.ndarray, ext: np.ndarray, touch: np.ndarray) -> None:
    """Take every candidate: one set each, with the candidates after it and its own new neighbours.

    No closure: one that calls itself is a cycle, which keeps the net and the counts of block after block until garbage is collected.
    """
    j = sub.shape[1]
    if not len(ext):
        return
    parent = np.repeat(np.arange(len(sub)), n_ext)
    now = np.column_stack([sub[parent], ext])
    bits = mask[parent] | _BRING[j][touch]
    tell(now, bits)
    if j + 1 == k:
        return
    later = np.repeat(np.cumsum(n_ext), n_ext) - np.arange(len(ext)) - 1
    degree = net.off[ext + 1] - net.off[ext]
    work = np.cumsum(later + degree)
    start = 0
    while start < len(ext):
        end = max(start + 1, int(np.searchsorted(work, (work[start - 1] if start else 0) + ROWS, "right")))
        own = np.arange(start, end)
        start = end
        w = ext[own]
        child = np.repeat(np.arange(len(own)), later[own])
        at = _ranges(own + 1, later[own])
        item, told = ext[at], touch[at] | net.edge(ext[at], w[child]).astype(np.int8) << j
        fresh = np.repeat(np.arange(len(own)), degree[own])
        new = net.to[_ranges(net.off[w], degree[own])]
        held = now[own]
        fits = new > held[fresh, 0]
        fresh, new = fresh[fits], new[fits]
        for i in range(j):
            free = ~net.edge(new, held[fresh, i])
            fresh, new = fresh[free], new[free]
        if j + 2 == k:  # the last vertex: no candidates to keep together
            for c, x, t in ((child, item, told), (fresh, new, np.full(len(new), 1 << j, np.int8))):
                if len(x):
                    tell(np.column_stack([held[c], x]), bits[own][c] | _BRING[j + 1][t])
            continue
        both = np.concatenate([child, fresh])
        order = np.argsort(both, kind="stable")
        _grow(net, k, tell, held, bits[own], np.bincount(both, minlength=len(own)), np.concatenate([item, new])[order], np.concatenate([told, np.full(len(new), 1 << j, np.int8)])[order])


def enumerate_sets(net: _Net, roots: np.ndarray, k: int, tell: Callable[[np.ndarray, np.ndarray], None]) -> None:
    """Call ``tell(members, edge bits)`` with every connected set of 2..k vertices whose least vertex is in ``roots``, each once."""
    for at in range(0, len(roots), 1024):
        own = roots[at : at + 1024].astype(np.int32)
        count = net.off[own + 1] - net.off[own]
        of = np.repeat(np.arange(len(own)), count)
        near = net.to[_ranges(net.off[own], count)]
        up = near > own[of]
        _grow(net, k, tell, own[:, None], np.zeros(len(own), np.int16), np.bincount(of[up], minlength=len(own)), near[up], np.ones(int(up.sum()), np.int8))


class _Codes:
    """Numbers gathered into pieces of some size before ``use`` gets them, the rest at the end."""

    def __init__(self, use: Callable[[np.ndarray], object], most: int) -> None:
        self.use, self.most, self.parts, self.size = use, most, [], 0

    def put(self, codes: np.ndarray) -> None:
        self.parts.append(codes.ravel())
        self.size += codes.size
        if self.size >= self.most:
            self.flush()

    def flush(self) -> None:
        if self.parts:
            parts, self.parts, self.size = self.parts, [], 0
            self.use(np.concatenate(parts))

    def __enter__(self) -> _Codes:
        return self

    def __exit__(self, *failed: object) -> None:
        if failed[0] is None:
            self.flush()


def _summed(key: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The sum of the counts of each key, by rising key."""
    order = np.argsort(key, kind="stable")
    key = key[order]
    start = np.flatnonzero(np.diff(key, prepend=-1))
    return key[start], np.add.reduceat(count[order], start) if len(start) else count


class _Tally:
    """How often each number came up, by sorting."""

    def __init__(self) -> None:
        self.key, self.count = np.zeros(0, np.int64), np.zeros(0, np.int64)

    def add(self, codes: np.ndarray) -> None:
        codes.sort()
        start = np.flatnonzero(np.diff(codes, prepend=-1))
        count = np.diff(start, append=len(codes))
        self.key, self.count = _summed(np.concatenate([self.key, codes[start]]), np.concatenate([self.count, count]))

    def take(self) -> tuple[np.ndarray, np.ndarray]:
        """Numbers, rising, and their counts; what was added so far is forgotten."""
        told = self.key, self.count
        self.__init__()
        return told


def _surroundings(edges: DataFrame, k: int, written: bool = False) -> DataFrame:
    """block, src, dst: for each block of roots the edges, among vertices from the block on, that leave a vertex at most k - 2 steps away.

    ``written`` writes the vertices before their edges are looked up, which frees what the steps before have shuffled.
    """
    both = edges.unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    block = F.shiftright("src", BLOCK_BITS)
    first = F.shiftleft("block", BLOCK_BITS)
    out = both.select(block.alias("block"), "src", "dst").filter(F.col("dst") >= first)
    for step in range(k - 2):
        members = out.select("block", F.explode(F.array("src", "dst")).alias("src")).distinct()
        if written and step == k - 3:
            members = materialise(members, "members")
        out = members.join(both, "src").select("block", "src", "dst").filter(F.col("dst") >= first)
    return out


def _told(net: _Net, roots: np.ndarray, kind: np.ndarray, k: int, orbits: dict[int, np.ndarray], width: int, most: int, dense: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """kind, cell, count: what the sets of the roots add to the cells of the net's vertices, each piece by rising (kind, cell) and of ``most`` counts or little more."""
    cells = net.n * width
    if cells <= most and kind.max(initial=0) < dense:
        for c in np.unique(kind):
            held = np.zeros(cells, np.int64)
            with _Codes(lambda codes: np.add(held, np.bincount(codes, minlength=cells), out=held), most) as codes:  # noqa: B023
                enumerate_sets(net, roots[kind == c], k, lambda sets, bits: codes.put(sets.astype(np.int64) * width + orbits[sets.shape[1]][bits]))  # noqa: B023
            cell = np.flatnonzero(held)
            yield np.full(len(cell), c), cell, held[cell]
        return
    seat = np.zeros(net.n, np.int64)
    seat[roots] = kind * cells
    tally = _Tally()
    with _Codes(tally.add, most) as codes:
        for i in range(0, len(roots), 16):
            enumerate_sets(net, roots[i : i + 16], k, lambda sets, bits: codes.put(seat[sets[:, :1]] + sets.astype(np.int64) * width + orbits[sets.shape[1]][bits]))
            if len(tally.key) > most:
                key, count = tally.take()
                yield key // cells, key % cells, count
    key, count = tally.take()
    yield key // cells, key % cells, count


def _counts(edges: DataFrame, k: int, tables: dict[int, list[tuple[int, int, int]]], class_of: Callable[[np.ndarray], np.ndarray], emit: Callable[..., Iterator[pa.RecordBatch]], schema: str, written: bool = False) -> DataFrame:
    """What ``emit(names, width, root, cell, count)`` makes of the counts of each block, by rising (root, cell); vertex and orbit of a cell are ``names[cell // width]`` and ``cell % width``."""
    orbits = {size: _table(size, rows) for size, rows in tables.items()}
    width = 1 + max(int(t.max()) for t in orbits.values())

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        src, dst = (np.concatenate(c) for c in zip(*((b.column("src").to_numpy(), b.column("dst").to_numpy()) for b in batches), strict=True))
        names, local = np.unique(np.concatenate([src, dst]), return_inverse=True)
        n = len(names)
        net = _Net(n, local[: len(src)].astype(np.int64), local[len(src) :].astype(np.int64))
        roots = np.flatnonzero(names >> BLOCK_BITS == key[0].as_py())
        kinds, kind = np.unique(class_of(names[roots]), return_inverse=True)
        for own, cell, count in _told(net, roots, kind, k, orbits, width, HELD, DENSE):
            yield from emit(names, width, kinds[own], cell, count)

    ship(edges.sparkSession)
    return _surroundings(edges, k, written).groupBy("block").applyInArrow(run, schema)


def credits(edges: DataFrame, k: int, tables: dict[int, list[tuple[int, int, int]]], class_of: Callable[[np.ndarray], np.ndarray]) -> DataFrame:
    """root, vertex, orbit, n: counts of graphlets of 2..k vertices by ``class_of`` of the least vertex of each; a block tells a class's counts once."""
    schema = pa.schema([("root", pa.int64()), ("vertex", pa.int64()), ("orbit", pa.int32()), ("n", pa.int64())])

    def rows(names, width, root, cell, count):
        for i in range(0, len(cell), 1 << 16):
            s = slice(i, i + (1 << 16))
            yield pa.RecordBatch.from_arrays([pa.array(root[s]), pa.array(names[cell[s] // width]), pa.array((cell[s] % width).astype(np.int32)), pa.array(count[s])], schema=schema)

    found = _counts(edges, k, tables, class_of, rows, "root long, vertex long, orbit int, n long")
    return found.groupBy("root", "vertex", "orbit").agg(F.sum("n").cast("long").alias("n"))


def packed_credits(edges: DataFrame, k: int, tables: dict[int, list[tuple[int, int, int]]], class_of: Callable[[np.ndarray], np.ndarray], cells: int, per_vertex: int) -> DataFrame:
    """block, root, held, told: the counts of ``credits``, not added up, by blocks of ``cells`` of the array with ``per_vertex`` counts for each vertex.

    ``told`` packs the ``held`` counts that a block of roots has for a class and a block of cells; ``unpacked`` gives them back.  They are
    written here, a byte or two a count, so that the surroundings are gone before the blocks meet.
    """
    schema = pa.schema([("block", pa.int64()), ("root", pa.int64()), ("held", pa.int32()), ("told", pa.binary())])

    def rows(names, width, root, cell, count):
        at = names[cell // width] * per_vertex + cell % width
        block = at // cells
        start = np.flatnonzero((np.diff(root, prepend=-1) != 0) | (np.diff(block, prepend=-1) != 0))
        end = np.append(start[1:], len(at))
        told = [packed(at[i:j] - block[i] * cells, count[i:j]) for i, j in zip(start, end, strict=False)]
        yield pa.RecordBatch.from_arrays([pa.array(block[start]), pa.array(root[start]), pa.array((end[: len(start)] - start).astype(np.int32)), pa.array(told, pa.binary())], schema=schema)

    return materialise(_counts(edges, k, tables, class_of, rows, "block long, root long, held int, told binary", written=True), "packed-credits")


def planes(*columns: np.ndarray) -> bytes:
    """Numbers as bytes: all first bytes, then all second ones and so on, which compress well."""
    return b"".join(c.view(np.uint8).reshape(len(c), -1).T.tobytes() for c in columns if len(c))


def plane(raw: np.ndarray, kind: str) -> np.ndarray:
    """One column of ``planes``."""
    return np.ascontiguousarray(raw.reshape(np.dtype(kind).itemsize, -1).T).view(kind).ravel()


def packed(at: np.ndarray, count: np.ndarray) -> bytes:
    """Rising places below 2**32 and their counts, compressed."""
    return pa.compress(planes(np.diff(at, prepend=0).astype("<u4"), count.astype("<i8")), codec="zstd", asbytes=True)


def unpacked(told: bytes, held: int) -> tuple[np.ndarray, np.ndarray]:
    """What ``packed`` took."""
    raw = np.frombuffer(pa.decompress(told, decompressed_size=12 * held, codec="zstd", asbytes=True), np.uint8)
    return np.cumsum(plane(raw[: 4 * held], "<u4").astype(np.int64)), plane(raw[4 * held :], "<i8")
