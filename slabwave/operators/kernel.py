"""Steps over arrays: one region with its halo, in the order of operations of functions.physics."""

from __future__ import annotations

import numpy as np

from slabwave.functions.codec import CodecSpec, decode_array, encode_array, pack, quantise_array, unpack
from slabwave.functions.physics import Coeffs

ROWS, COLS = 16, 1024  # points updated at a time: their temporaries stay in a core's cache
PAD = 2


class _Values:
    """A level in numbers; with a code each new one is rounded to a number that has a code."""

    def __init__(self, shape: tuple[int, int], kind: type, spec: CodecSpec, coded: bool):
        self.grid, self.spec, self.coded = np.zeros(shape, kind), spec, coded and spec.bits
        self.fast = kind is np.float32 and spec.overflow == "saturate" and (spec.rounding == "truncate" or spec.bits == 23)
        self.base, self.most = np.float32(2.0**spec.n), np.nextafter(np.float32(2.0 ** (spec.n + 1)), np.float32(0))
        self._sum = np.empty((ROWS, COLS), np.float32) if self.fast and self.coded else None

    def put(self, row: int, col: int, values: np.ndarray) -> None:
        self.grid[row, col : col + len(values)] = quantise_array(values, self.spec) if self.coded else values

    def load(self, row: int, col: int, data, skip: int, n: int) -> None:
        self.grid[row, col : col + n] = unpack(data, self.spec, self.grid.dtype.type)[skip : skip + n]

    def get(self, at: tuple[slice, slice], _: np.ndarray) -> np.ndarray:
        return self.grid[at]

    def set(self, at: tuple[slice, slice], value: np.ndarray) -> None:
        if self.coded:
            value = self._rounded(value) if self.fast else quantise_array(value, self.spec)
        self.grid[at] = value

    def _rounded(self, value: np.ndarray) -> np.ndarray:
        """quantise_array() in place and in one go: what the code drops is what the sum with 2^n drops, and its last bits."""
        total = np.abs(value, out=self._sum[: value.shape[0], : value.shape[1]])
        total += self.base
        np.minimum(total, self.most, out=total)
        if np.isnan(total.max()):
            raise ValueError("NaN has no code")
        if self.spec.bits == 15:
            low = total.view(np.uint32)
            low &= np.uint32(0xFFFFFF00)
        total -= self.base
        sign, bits = value.view(np.uint32), total.view(np.uint32)
        sign &= np.uint32(1 << 31)
        bits |= sign
        return total

    def data(self, row: int, lo: int, hi: int) -> bytes:
        return pack(self.grid[row, lo:hi], self.spec)


class _Codes:
    """A level in its codes. What turns a block of them into numbers and back works in place, in room for one block."""

    def __init__(self, kind: type, spec: CodecSpec):
        self.spec = spec
        self.fast = kind is np.float32 and spec.overflow == "saturate" and (spec.rounding == "truncate" or spec.bits == 23)
        shape = (ROWS + 2 * PAD, COLS + 2 * PAD)
        self.quantum, self.base = np.float32(2.0 ** (spec.n - spec.bits)), np.float32(2.0**spec.n)
        self.most = np.nextafter(np.float32(2.0 ** (spec.n + 1)), np.float32(0))
        self._sum, self._word, self._small = np.empty(shape, np.float32), np.empty(shape, np.uint32), np.empty(shape, np.uint16)

    def codes_of(self, value: np.ndarray) -> np.ndarray:
        """Codes of a block as words: encode_array() without its temporaries."""
        if not self.fast:
            return encode_array(value, self.spec)
        h, w = value.shape
        total, sign = np.abs(value, out=self._sum[:h, :w]), self._word[:h, :w]
        total += self.base
        np.minimum(total, self.most, out=total)
        if np.isnan(total.max()):
            raise ValueError("NaN has no code")
        code = total.view(np.uint32)
        if self.spec.bits == 15:
            code >>= np.uint32(8)
        code &= np.uint32((1 << self.spec.bits) - 1)
        np.right_shift(value.view(np.uint32), np.uint32(31 - self.spec.bits), out=sign)
        sign &= np.uint32(1 << self.spec.bits)
        code |= sign
        return code

    def signed(self, out: np.ndarray, high: np.ndarray, shift: int) -> np.ndarray:
        """``out`` with the signs that are the top bits of ``high``."""
        sign = np.left_shift(high, np.uint32(shift), out=self._word[: out.shape[0], : out.shape[1]], dtype=np.uint32)
        sign &= np.uint32(1 << 31)
        bits = out.view(np.uint32)
        bits |= sign
        return out

    def put(self, row: int, col: int, values: np.ndarray) -> None:
        self.store((row, slice(col, col + len(values))), encode_array(values, self.spec))

    def set(self, at: tuple[slice, slice], value: np.ndarray) -> None:
        self.store(at, self.codes_of(value))


class _Codes15(_Codes):
    """Two bytes a point."""

    def __init__(self, shape: tuple[int, int], kind: type, spec: CodecSpec):
        super().__init__(kind, spec)
        self.grid = np.zeros(shape, np.uint16)

    def store(self, at, code: np.ndarray) -> None:
        self.grid[at] = code

    def load(self, row: int, col: int, data, skip: int, n: int) -> None:
        self.grid[row, col : col + n] = np.frombuffer(data, "<u2")[skip : skip + n]

    def get(self, at: tuple[slice, slice], out: np.ndarray) -> np.ndarray:
        code = self.grid[at]
        if out.dtype != np.float32:
            return decode_array(code.astype(np.uint32), self.spec).astype(out.dtype)
        size = np.bitwise_and(code, np.uint16(0x7FFF), out=self._small[: out.shape[0], : out.shape[1]])
        np.copyto(out, size)
        out *= self.quantum
        return self.signed(out, code, 16)

    def data(self, row: int, lo: int, hi: int) -> bytes:
        return self.grid[row, lo:hi].astype("<u2", copy=False).tobytes()


class _Codes23(_Codes):
    """Three bytes a point: the low two and the high one apart, so that each is read in whole words."""

    def __init__(self, shape: tuple[int, int], kind: type, spec: CodecSpec):
        super().__init__(kind, spec)
        self.low, self.high = np.zeros(shape, np.uint16), np.zeros(shape, np.uint8)

    def store(self, at, code: np.ndarray) -> None:
        self.low[at] = code  # its low 16 bits
        self.high[at] = code >> np.uint32(16)

    def load(self, row: int, col: int, data, skip: int, n: int) -> None:
        b = np.frombuffer(data, np.uint8)[3 * skip : 3 * (skip + n)].reshape(-1, 3)
        self.low[row, col : col + n] = np.ascontiguousarray(b[:, :2]).view("<u2").ravel()
        self.high[row, col : col + n] = b[:, 2]

    def get(self, at: tuple[slice, slice], out: np.ndarray) -> np.ndarray:
        low, high = self.low[at], self.high[at]
        if out.dtype != np.float32:
            return decode_array(low.astype(np.uint32) | high.astype(np.uint32) << np.uint32(16), self.spec).astype(out.dtype)
        size = np.bitwise_and(high, np.uint8(127), out=self._small[: out.shape[0], : out.shape[1]])
        np.multiply(size, np.float32(65536), out=out)
        out += low  # whole numbers under 2^23: exact
        out *= self.quantum
        return self.signed(out, high, 24)

    def data(self, row: int, lo: int, hi: int) -> bytes:
        out = np.empty((hi - lo, 3), np.uint8)
        out[:, :2] = self.low[row, lo:hi].astype("<u2", copy=False).view(np.uint8).reshape(-1, 2)
        out[:, 2] = self.high[row, lo:hi]
        return out.tobytes()


class Region:
    """The four newest levels of the rectangle ``keep`` (y_lo, y_hi, x_lo, x_hi) of a field of ``size``, with the 2t points around it that ``t`` steps read.

    A new value takes the place of the oldest one, which no other point reads,
    so four grids of the region, and temporaries of some 20,000 points, are all
    that a task holds, whatever the number of steps: of the ten grids of
    4 * ratio bytes a point that a plan grants, four in numbers are 0.4 to 0.8
    parts. hold 'codes' keeps the grids in their codes and decodes a few rows
    at a time: 0.4 parts with every code, for more computing. compress_at
    'step' passes each new value through the code, 'block' codes the levels at
    the end alone (and holds numbers).
    """

    def __init__(self, keep: tuple[int, int, int, int], size: tuple[int, int], t: int, kind: type = np.float32, spec: CodecSpec | None = None, compress_at: str = "step", hold: str = "values"):
        self.keep, self.size, self.t, self.kind, self.spec = keep, size, t, kind, spec or CodecSpec.none()
        self.row0, self.row1 = max(0, keep[0] - 2 * t), min(size[0], keep[1] + 2 * t)
        self.col0, self.col1 = max(0, keep[2] - 2 * t), min(size[1], keep[3] + 2 * t)
        shape = (self.row1 - self.row0 + 2 * PAD, self.col1 - self.col0 + 2 * PAD)  # a frame of zeros, so that every window exists
        coded = {15: _Codes15, 23: _Codes23}.get(self.spec.bits) if compress_at == "step" and hold == "codes" else None
        self.levels = [coded(shape, kind, self.spec) if coded else _Values(shape, kind, self.spec, compress_at == "step") for _ in range(4)]
        # a block with its frame, three without it, and room for sums
        big, small = (ROWS + 2 * PAD, COLS + 2 * PAD), (ROWS, COLS)
        self._a, self._a16 = np.empty(big, kind), np.empty(big, kind)
        self._old, self._sums = [np.empty(small, kind) for _ in range(3)], [np.empty(small, kind) for _ in range(6)]

    def put(self, level: int, y: int, x: int, values: np.ndarray) -> None:
        """Values of row ``y`` from column ``x`` on, in the region."""
        self.levels[level].put(y - self.row0 + PAD, x - self.col0 + PAD, values)

    def load(self, level: int, y: int, x: int, data, n: int) -> None:
        """Stored bytes of ``n`` points of row ``y`` from column ``x`` on; those outside the region are left out."""
        lo, hi = max(x, self.col0), min(x + n, self.col1)
        if self.row0 <= y < self.row1 and lo < hi:
            self.levels[level].load(y - self.row0 + PAD, lo - self.col0 + PAD, data, lo - x, hi - lo)

    def advance(self, k: Coeffs) -> None:
        """``t`` steps; each computes two points less on each side but at the field's edge."""
        y_lo, y_hi, x_lo, x_hi = self.keep
        off_y, off_x = self.row0 - PAD, self.col0 - PAD
        for s in range(1, self.t + 1):
            rest = 2 * (self.t - s)
            r0, r1 = max(0, y_lo - rest) - off_y, min(self.size[0], y_hi + rest) - off_y
            c0, c1 = max(0, x_lo - rest) - off_x, min(self.size[1], x_hi + rest) - off_x
            newest, *_, oldest = self.levels
            for r in range(r0, r1, ROWS):
                for c in range(c0, c1, COLS):
                    h, w = min(ROWS, r1 - r), min(COLS, c1 - c)
                    at = (slice(r, r + h), slice(c, c + w))
                    around = newest.get((slice(r - PAD, r + h + PAD), slice(c - PAD, c + w + PAD)), self._a[: h + 2 * PAD, : w + 2 * PAD])
                    old = [level.get(at, room[:h, :w]) for level, room in zip(self.levels[1:], self._old, strict=True)]
                    oldest.set(at, self._update(around, *old, h, w, k))
            self.levels = [oldest, *self.levels[:3]]

    def _update(self, a: np.ndarray, b: np.ndarray, d: np.ndarray, e: np.ndarray, h: int, w: int, k: Coeffs) -> np.ndarray:
        """New values of a block: ``a`` is the newest level with the two points around; b, d, e are the older ones."""
        n = self.kind
        now = a[PAD:-PAD, PAD:-PAD]
        x, y, new, u, v, z = (s[:h, :w] for s in self._sums)
        a16 = np.multiply(a, n(16), out=self._a16[: h + 2 * PAD, : w + 2 * PAD])
        mid = np.multiply(now, n(-30), out=z)
        # second differences; adding a negative and subtracting are the same operation
        np.subtract(a16[2:-2, 3:-1], a[2:-2, 4:], out=x)
        x += mid
        x += a16[2:-2, 1:-3]
        x -= a[2:-2, :-4]
        x /= n(12)
        np.subtract(a16[3:-1, 2:-2], a[4:, 2:-2], out=y)
        y += mid
        y += a16[1:-3, 2:-2]
        y -= a[:-4, 2:-2]
        y /= n(12)
        np.multiply(now, n(2), out=new)
        np.copyto(v, new)
        new -= b
        x *= n(k.kx)
        new += x
        y *= n(k.ky)
        new += y
        # damping
        np.multiply(b, n(12), out=u)
        u -= np.multiply(now, n(10), out=z)
        u -= np.multiply(d, n(6), out=z)
        u += e
        u *= n(k.damp)
        new += u
        # rate of change (u) and curvature (v) over the four levels
        np.multiply(now, n(11 / 6), out=u)
        u -= np.multiply(b, n(3), out=z)
        u += np.multiply(d, n(1.5), out=z)
        u -= np.multiply(e, n(1 / 3), out=z)
        v -= np.multiply(b, n(5), out=z)
        v += np.multiply(d, n(4), out=z)
        v -= e
        u *= u
        v *= now
        u += v
        u *= n(k.g)
        new += u
        new /= n(k.lead)
        return new

    def data(self, level: int, y: int, x: int, n: int) -> bytes:
        """Stored bytes of ``n`` points of row ``y`` from column ``x`` on."""
        lo = x - self.col0 + PAD
        return self.levels[level].data(y - self.row0 + PAD, lo, lo + n)

    def values(self, level: int) -> np.ndarray:
        """Numbers of the rectangle that is kept."""
        y_lo, y_hi, x_lo, x_hi = self.keep
        at = (slice(y_lo - self.row0 + PAD, y_hi - self.row0 + PAD), slice(x_lo - self.col0 + PAD, x_hi - self.col0 + PAD))
        out = np.empty((y_hi - y_lo, x_hi - x_lo), self.kind)
        for r in range(0, len(out), ROWS):
            for c in range(0, out.shape[1], COLS):
                part = out[r : r + ROWS, c : c + COLS]
                part[...] = self.levels[level].get((slice(at[0].start + r, at[0].start + r + part.shape[0]), slice(at[1].start + c, at[1].start + c + part.shape[1])), self._old[0][: part.shape[0], : part.shape[1]])
        return out


def advance(levels: list[np.ndarray], row0: int, col0: int, keep: tuple[int, int, int, int], size: tuple[int, int], t: int, k: Coeffs, spec: CodecSpec | None = None, compress_at: str = "step", hold: str = "values") -> list[np.ndarray]:
    """Newest four levels of the region ``keep`` (y_lo, y_hi, x_lo, x_hi) after ``t`` steps.

    ``levels`` are four arrays, newest first, whose corner is the point (row0,
    col0); they reach 2t points beyond the region or to the edge of the field
    of ``size``, beyond which all is zero. With a code and compress_at 'step'
    levels go through it before the first step and after each; 'block' codes
    the levels at the end alone.
    """
    region = Region(keep, size, t, levels[0].dtype.type, spec, compress_at, hold)
    for i, v in enumerate(levels):
        for y in range(max(row0, region.row0), min(row0 + len(v), region.row1)):
            lo, hi = max(col0, region.col0), min(col0 + v.shape[1], region.col1)
            region.put(i, y, lo, v[y - row0, lo - col0 : hi - col0])
    region.advance(k)
    out = [region.values(i) for i in range(4)]
    if spec is not None and spec.bits and compress_at == "block":
        out = [quantise_array(g, spec) for g in out]
    return out


def simulate(levels: list[np.ndarray], steps: int, k: Coeffs, spec: CodecSpec | None = None) -> list[np.ndarray]:
    """The whole field at once, in one piece: the reference that slabs are held against."""
    if spec is not None and spec.bits:
        levels = [quantise_array(v, spec) for v in levels]
    height, width = levels[0].shape
    for _ in range(steps):
        levels = advance(levels, 0, 0, (0, height, 0, width), (height, width), 1, k, spec)
    return levels
