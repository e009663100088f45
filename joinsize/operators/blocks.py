"""Redraws in blocks of arrays: buckets of many values under many redraws at once, and what trials need of them.

A bucket is a cubic polynomial modulo the prime. As a product of matrices, of the values' powers in halves of 16 bits and
of the redraws' coefficients, it is a whole number below 2^50, so doubles hold it exactly; the product comes with 2^52
added, which leaves the number in the lower bits of the double. Sums of bits are counted in vertical counters: three words
of one weight become one of that weight and one of twice that weight, for thirty atoms in one go."""

from __future__ import annotations

import hashlib
import zlib

import numpy as np

from ..functions.hashing import PRIME

#: Atoms that one redraw of the hashes makes.
BITS = 30
#: Redraws and rows of a block: its arrays stay in a core's cache.
WORDS, ROWS = 1024, 32
#: Rows of a vertical counter before it is reduced.
FULL = 2 * ROWS
#: The upper half of the double 2^52.
HIGH = 0x43300000


def coefficients(seed: int, families: list[str], redraws) -> dict[str, np.ndarray]:
    """The coefficients of `functions.hashing.drawn`, as four rows a family."""
    one = lambda f, t, i: int(hashlib.md5(f"{seed}:{f}:{t}:{i}".encode()).hexdigest()[:8], 16) % PRIME
    return {f: np.array([[one(f, t, i) for t in redraws] for i in range(4)], dtype=np.int64) for f in families}


def powers(values: np.ndarray) -> np.ndarray:
    """Rows of the first matrix: halves of the cube, the square and the value itself, and two ones."""
    v = np.mod(values.astype(np.int64), PRIME)
    square = v * v % PRIME
    out = np.ones((len(v), 8))
    for i, x in enumerate((square * v % PRIME, square, v)):
        out[:, 2 * i], out[:, 2 * i + 1] = x >> 16, x & 65535
    return out


def weights(a: np.ndarray) -> np.ndarray:
    """Columns of the second matrix, from four rows of coefficients; all doubled, so that a number's lower 31 bits fill the lower half."""
    out = np.empty((8, a.shape[1]))
    for i in range(3):
        out[2 * i], out[2 * i + 1] = 2 * ((a[i] << 16) % PRIME), 2 * a[i]
    out[6], out[7] = 2 * ((a[3] - HIGH) % PRIME), float(1 << 52)
    return out


class Buckets:
    """Buckets of blocks of at most ROWS values and `width` redraws, with the arrays they need."""

    def __init__(self, width: int):
        self.product, self.low = np.empty((ROWS, width)), np.empty((ROWS, width), np.uint32)

    def into(self, out: np.ndarray, values: np.ndarray, redraws: np.ndarray) -> None:
        """out, of whole numbers of 32 bits: rows of `powers` by columns of `weights`."""
        t, s = self.product[: len(values)], self.low[: len(values)]
        np.matmul(values, redraws, out=t)
        t = t.view(np.uint64)
        np.copyto(out, t, casting="unsafe")
        np.right_shift(t, np.uint64(32), out=t)
        np.copyto(s, t, casting="unsafe")
        np.right_shift(out, np.uint32(1), out=out)
        np.add(out, s, out=out)
        np.subtract(out, np.uint32(PRIME), out=s)
        np.minimum(out, s, out=out)


class Counter:
    """Sums of the bits of words, times 2^plane, for each of `width` redraws."""

    def __init__(self, width: int):
        self.width, self.planes, self.n = width, [], []
        self.a, self.b = (np.empty((FULL + ROWS, width), np.uint32) for _ in range(2))

    def room(self, plane: int, rows: int) -> np.ndarray:
        """Where to put so many more words of a plane."""
        while len(self.planes) <= plane:
            self.planes.append(np.empty((FULL + ROWS, self.width), np.uint32))
            self.n.append(0)
        if self.n[plane] + rows > FULL + ROWS:
            self.reduce(plane)
        at = self.n[plane]
        self.n[plane] += rows
        return self.planes[plane][at : at + rows]

    def reduce(self, plane: int) -> None:
        while self.n[plane] > 2:
            k, n, rows = min(self.n[plane] // 3, FULL), self.n[plane], self.planes[plane]
            x, y, z = rows[n - k : n], rows[n - 2 * k : n - k], rows[n - 3 * k : n - 2 * k]
            odd, twice = self.a[:k], self.room(plane + 1, k)
            np.bitwise_xor(x, y, out=odd)
            np.bitwise_and(x, y, out=twice)
            np.bitwise_and(odd, z, out=x)
            np.bitwise_or(twice, x, out=twice)
            np.bitwise_xor(odd, z, out=z)
            self.n[plane] = n - 2 * k

    def rest(self) -> list[tuple[int, np.ndarray]]:
        """What is left, as (plane, words); the counter is empty then."""
        out, plane = [], 0
        while plane < len(self.planes):
            self.reduce(plane)
            out += [(plane, self.planes[plane][i].copy()) for i in range(self.n[plane])]
            self.n[plane] = 0
            plane += 1
        return out


class BitSums:
    """Rows of values and what they count, made ready for any number of redraws.

    Rows of the same x are counted together and multiplied at the end; where few rows have the same x, by the bits of x."""

    def __init__(self, values: dict[str, np.ndarray], x: np.ndarray):
        kinds, kind = np.unique(x, axis=0, return_inverse=True)
        kind, self.rows, self.columns = kind.reshape(-1), *x.shape
        grouped = len(kinds) * ROWS <= len(x)
        self.parts = [] if grouped or self.columns == 1 else [BitSums(values, x[:, [c]]) for c in range(self.columns)]
        if self.parts:
            return
        order = np.lexsort([*reversed(list(values.values())), *([kind] if grouped else [])])
        self.x, self.kinds, self.sources = x[order, 0], kinds if grouped else None, {}
        self.ends = np.searchsorted(kind[order], np.arange(len(kinds)), side="right") if grouped else None
        for f, v in values.items():
            distinct, at = np.unique(v[order], return_inverse=True)
            few = len(values) > 1 and 2 * len(distinct) <= len(v)
            self.sources[f] = (powers(distinct), at.reshape(-1)) if few else (powers(v[order]), None)

    def of(self, redraws: dict[str, np.ndarray]) -> np.ndarray:
        """For each column of x, bit and redraw: the sum of x over the rows whose word has the bit.

        A row's word is its bucket, or those of its values combined bit by bit. redraws: four rows of coefficients a family."""
        if self.parts:
            return np.concatenate([part.of(redraws) for part in self.parts])
        width = next(iter(redraws.values())).shape[1]
        made, more, out = Buckets(width), np.empty((ROWS, width), np.uint32), np.zeros((self.columns, BITS, width))
        sources = []
        for f, (rows, at) in self.sources.items():
            right, known = weights(redraws[f]), None
            if at is not None:
                known = np.empty((len(rows), width), np.uint32)
                for i in range(0, len(rows), ROWS):
                    made.into(known[i : i + ROWS], rows[i : i + ROWS], right)
            sources.append((rows, at, right, known))

        def words(lo, hi, to):
            for i, (rows, at, right, known) in enumerate(sources):
                one = more[: hi - lo] if i else to
                if known is None:
                    made.into(one, rows[lo:hi], right)
                else:
                    np.take(known, at[lo:hi], axis=0, out=one, mode="clip")
                if i:
                    np.bitwise_xor(to, one, out=to)

        def add(rest, times):
            """rest: (plane, word); times: what a word counts for in each column."""
            if rest:
                rows, scale = np.stack([r for _, r in rest]), np.stack([np.asarray(t, float) * 2.0**p for (p, _), t in zip(rest, times)], axis=1)
                for j in range(BITS):
                    out[:, j] += scale @ ((rows >> np.uint32(j)) & np.uint32(1)).astype(np.float64)

        counter = Counter(width)
        if self.kinds is None:
            to = np.empty((ROWS, width), np.uint32)
            for lo in range(0, self.rows, ROWS):
                hi = min(lo + ROWS, self.rows)
                words(lo, hi, to[: hi - lo])
                for b in range(int(self.x[lo:hi].max()).bit_length()):
                    at = np.flatnonzero((self.x[lo:hi] >> b) & 1)
                    if len(at):
                        np.take(to, at, axis=0, out=counter.room(b, len(at)), mode="clip")
            rest = counter.rest()
            add(rest, [(1,)] * len(rest))
            return out.astype(np.int64)
        rest, times, start = [], [], 0
        for kind, end in zip(self.kinds, self.ends):
            for lo in range(start, end, ROWS):
                hi = min(lo + ROWS, end)
                words(lo, hi, counter.room(0, hi - lo))
            start, left = end, counter.rest()
            rest, times = rest + left, times + [kind] * len(left)
            if len(rest) > 400:
                add(rest, times)
                rest, times = [], []
        add(rest, times)
        return out.astype(np.int64)


def pack(columns: list[np.ndarray]) -> bytes:
    """Sorted rows of whole numbers as steps from row to row, compressed."""
    rows = np.stack([c.astype(np.int64) for c in columns])
    return zlib.compress(np.diff(rows, axis=1, prepend=0).tobytes(), 1)


def unpack(data: bytes, columns: int) -> np.ndarray:
    return np.frombuffer(zlib.decompress(data), np.int64).reshape(columns, -1).cumsum(axis=1)
