"""Integer codes over numpy arrays, and their exact costs as expressions."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

# --- costs -------------------------------------------------------------------------------


def log2_floor(x: Column) -> Column:
    """Bits of x less one; whole numbers, so no rounding of logarithms."""
    return F.length(F.bin(x)) - 1


def golomb_parameter(n: Column, df: Column, kind: str = "exact") -> Column:
    p = df / n
    if kind == "approx":
        return F.greatest(F.lit(1), F.ceil(F.lit(0.69) * n / df)).cast("long")
    some = F.ceil(F.log(F.lit(2.0) - p) / -F.log(F.when(df < n, F.lit(1.0) - p).otherwise(F.lit(0.5))))
    return F.when(df >= n, 1).otherwise(some).cast("long")


def golomb_bits(gap: Column, b: Column) -> Column:
    q, r = F.floor((gap - 1) / b), (gap - 1) % b
    w = F.when(b > 1, F.length(F.bin(b - 1))).otherwise(0)
    short = F.when(b > 1, F.pow(F.lit(2), w).cast("long") - b).otherwise(0)
    return (q + 1 + F.when(b == 1, 0).when(r < short, w - 1).otherwise(w)).cast("long")


def gamma_bits(x: Column) -> Column:
    return (2 * log2_floor(x) + 1).cast("long")


def delta_bits(x: Column) -> Column:
    n = log2_floor(x)
    return (n + 2 * log2_floor(n + 1) + 1).cast("long")


def vbyte_bits(x: Column) -> Column:
    return (8 * F.ceil((log2_floor(x) + 1) / 7)).cast("long")


def rice_parameter(b: Column) -> Column:
    """b down to a power of two."""
    return F.pow(F.lit(2), log2_floor(b)).cast("long")


# --- coding: arrays of whole numbers >= 1 to bits --------------------------------------------
#
# A code says how wide each number is and writes them all at given places of one array of
# bits; so many short lists are coded together, each with a parameter of its own.


def parameter(n: int, df: int) -> int:
    if df >= n:
        return 1
    p = df / n
    return max(1, math.ceil(math.log(2 - p) / -math.log(1 - p)))


def parameters(n: int, df: np.ndarray) -> np.ndarray:
    """parameter() of many lists; equal dfs are worked out once."""
    values, at = np.unique(df, return_inverse=True)
    return np.array([parameter(n, int(x)) for x in values], np.int64)[at]


def _length(x: np.ndarray) -> np.ndarray:
    """Bits of each number, 0 for 0."""
    return np.frexp(x.astype(np.float64))[1].astype(np.int64)


def _place(values: np.ndarray, widths: np.ndarray, starts: np.ndarray, bits: np.ndarray) -> None:
    """Write each value in its width, most significant bit first."""
    for j in range(int(widths.max(initial=0))):
        on = widths > j
        bits[starts[on] + widths[on] - 1 - j] = (values[on] >> j) & 1


def _golomb(x: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Quotients, remainders as they are written, and their widths: truncated binary."""
    q, r = (x - 1) // b, (x - 1) % b
    w = _length(b - 1)
    short = (1 << w) - b
    return q, np.where(r < short, r, r + short), np.where(b > 1, w - (r < short), 0)


def golomb_width(x: np.ndarray, b: np.ndarray) -> np.ndarray:
    q, _, width = _golomb(x, b)
    return q + 1 + width


def golomb_write(x: np.ndarray, b: np.ndarray, starts: np.ndarray, bits: np.ndarray) -> None:
    """The quotient in ones and a zero, then the remainder."""
    q, value, width = _golomb(x, b)
    edge = np.zeros(len(bits) + 1, np.int8)
    edge[starts] += 1
    edge[starts + q] -= 1
    bits |= np.cumsum(edge[:-1], dtype=np.int8).view(np.uint8)
    _place(value, width, starts + q + 1, bits)


def gamma_width(x: np.ndarray, b=None) -> np.ndarray:
    return 2 * _length(x) - 1


def gamma_write(x: np.ndarray, b, starts: np.ndarray, bits: np.ndarray) -> None:
    n = _length(x)
    _place(x, n, starts + n - 1, bits)


def delta_width(x: np.ndarray, b=None) -> np.ndarray:
    n = _length(x)
    return n - 1 + gamma_width(n)


def delta_write(x: np.ndarray, b, starts: np.ndarray, bits: np.ndarray) -> None:
    n = _length(x)
    gamma_write(n, None, starts, bits)
    _place(x - (1 << (n - 1)), n - 1, starts + gamma_width(n), bits)


def vbyte_width(x: np.ndarray, b=None) -> np.ndarray:
    return 8 * -(-_length(x) // 7)


def vbyte_write(x: np.ndarray, b, starts: np.ndarray, bits: np.ndarray) -> None:
    """Seven bits a byte, most significant first; the high bit marks the last one."""
    size = vbyte_width(x) // 8
    for j in range(int(size.max(initial=0))):
        on = size > j
        part = (x[on] >> 7 * j) & 127
        _place(part | 128 if j == 0 else part, np.full(len(part), 8), starts[on] + 8 * (size[on] - 1 - j), bits)


def _encoder(width, write):
    def encode(x, b: int = 1) -> np.ndarray:
        """The bits of one list."""
        x, b = np.asarray(x, np.int64), np.full(len(x), b, np.int64)
        ends = np.cumsum(width(x, b))
        bits = np.zeros(int(ends[-1]) if len(x) else 0, np.uint8)
        if len(x):
            write(x, b, ends - width(x, b), bits)
        return bits

    return encode


golomb_encode, gamma_encode = _encoder(golomb_width, golomb_write), _encoder(gamma_width, gamma_write)
delta_encode, vbyte_encode = _encoder(delta_width, delta_write), _encoder(vbyte_width, vbyte_write)


def golomb_decode(bits: bytes, at: int, n: int, b: int) -> tuple[list[int], int]:
    out, w = [], (b - 1).bit_length()
    short = (1 << w) - b
    for _ in range(n):
        stop = bits.index(0, at)
        q, at = stop - at, stop + 1
        r = 0
        if b > 1:
            for _ in range(w - 1):
                r, at = r << 1 | bits[at], at + 1
            if r >= short:
                r, at = (r << 1 | bits[at]) - short, at + 1
        out.append(q * b + r + 1)
    return out, at


def gamma_decode(bits: bytes, at: int, n: int) -> tuple[list[int], int]:
    out = []
    for _ in range(n):
        one = bits.index(1, at)
        k, at, v = one - at, one, 0
        for i in range(k + 1):
            v = v << 1 | bits[at + i]
        at += k + 1
        out.append(v)
    return out, at


def delta_decode(bits: bytes, at: int, n: int) -> tuple[list[int], int]:
    out = []
    for _ in range(n):
        (k,), at = gamma_decode(bits, at, 1)
        v = 1
        for i in range(k - 1):
            v = v << 1 | bits[at + i]
        at += k - 1
        out.append(v)
    return out, at


def vbyte_decode(bits: bytes, at: int, n: int) -> tuple[list[int], int]:
    raw, out, v = np.packbits(np.frombuffer(bits, np.uint8)[at:]).tolist(), [], 0
    for i, b in enumerate(raw):
        if len(out) == n:
            return out, at + 8 * i
        v = v << 7 | b & 127
        if b & 128:
            out.append(v)
            v = 0
    return out, at + 8 * len(raw)


CODES = {
    "golomb": (golomb_encode, golomb_decode), "rice": (golomb_encode, golomb_decode), "gamma": (gamma_encode, gamma_decode),
    "delta": (delta_encode, delta_decode), "vbyte": (vbyte_encode, vbyte_decode),
}
#: Width and writer of each code.
WRITERS = {
    "golomb": (golomb_width, golomb_write), "rice": (golomb_width, golomb_write), "gamma": (gamma_width, gamma_write),
    "delta": (delta_width, delta_write), "vbyte": (vbyte_width, vbyte_write),
}


def unpack(payload: bytes) -> bytes:
    return np.unpackbits(np.frombuffer(payload, np.uint8)).tobytes()


def pack_lists(gaps: np.ndarray, tfs: np.ndarray, b: np.ndarray, edges: np.ndarray, code: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bytes, offsets, bits) of lists coded together: of each its gaps by `code`, then its tfs by gamma, from a byte of its own on.

    edges are the lists' bounds in gaps and tfs; b has each list's parameter.
    """
    width, write = WRITERS[code]
    n = np.diff(edges)
    b = np.repeat(b, n)
    wide, deep = width(gaps, b), gamma_width(tfs)
    first = edges[:-1]
    of_gaps, of_tfs = np.add.reduceat(wide, first), np.add.reduceat(deep, first)
    bits = of_gaps + of_tfs
    offsets = np.r_[0, np.cumsum(-(-bits // 8))]
    base = np.repeat(offsets[:-1] * 8, n)

    def starts(w: np.ndarray) -> np.ndarray:
        before = np.cumsum(w) - w
        return base + before - np.repeat(before[first], n)

    out = np.zeros(int(offsets[-1]) * 8, np.uint8)
    write(gaps, b, starts(wide), out)
    gamma_write(tfs, None, np.repeat(of_gaps, n) + starts(deep), out)
    return np.packbits(out), offsets, bits


def _peek(packed: np.ndarray, at: np.ndarray, width: np.ndarray) -> np.ndarray:
    """The numbers of up to 56 bits that begin at each place; `packed` has 8 bytes to spare."""
    byte = at >> 3
    word = np.zeros(len(at), np.uint64)
    for j in range(8):
        word = word << np.uint64(8) | packed[byte + j]
    shift = (64 - (at & 7) - width).astype(np.uint64)
    mask = (np.uint64(1) << width.astype(np.uint64)) - np.uint64(1)
    return (word >> shift & mask).astype(np.int64)


def unpack_lists(packed: np.ndarray, offsets: np.ndarray, n: np.ndarray, b: np.ndarray, code: str) -> tuple[np.ndarray, np.ndarray]:
    """Gaps and tfs of lists that pack_lists made, list after list.

    Golomb codes of many lists are read side by side, a number of each at a step; what
    is left of the few longest, and other codes, one after another.
    """
    first = np.cumsum(n) - n
    gaps, tfs = np.zeros(int(n.sum()), np.int64), np.zeros(int(n.sum()), np.int64)
    at, done = offsets[:-1].astype(np.int64) * 8, np.zeros(len(n), np.int64)
    lists = np.argsort(-n, kind="stable")
    alive = np.searchsorted(-n[lists], -np.arange(1, int(n.max(initial=0)) + 1), side="right")  # lists that have a k-th number
    side = int((alive >= 24).sum()) if code in ("golomb", "rice") and len(n) else 0
    if side:
        bits = np.unpackbits(packed)
        places = np.arange(len(bits))
        zero, one = (np.minimum.accumulate(np.where(bits == x, places, len(bits))[::-1])[::-1] for x in (0, 1))
        spare = np.r_[packed, np.zeros(8, np.uint8)]
        w = _length(b - 1)
        short = (1 << w) - b
        for k in range(side):
            x = lists[: alive[k]]
            stop = zero[at[x]]
            q, here, wx = stop - at[x], stop + 1, w[x]
            low = np.maximum(wx - 1, 0)
            r = _peek(spare, here, low)
            more = (r >= short[x]) & (b[x] > 1)
            r = np.where(more, _peek(spare, here, wx) - short[x], r)
            gaps[first[x] + k] = q * b[x] + r + 1
            at[x] = here + np.where(b[x] > 1, low + more, 0)
            done[x] = k + 1
        rest = np.flatnonzero(done < n)
        short_ones = np.flatnonzero(done == n)
    else:
        rest, short_ones = np.arange(len(n)), np.zeros(0, np.int64)
    decode = CODES[code][1]
    for i in rest.tolist():
        own = unpack(packed[offsets[i] : offsets[i + 1]].tobytes())
        where, left = int(at[i] - offsets[i] * 8), int(n[i] - done[i])
        got, where = decode(own, where, left, int(b[i])) if code in ("golomb", "rice") else decode(own, where, left)
        gaps[first[i] + done[i] : first[i] + n[i]] = got
        tfs[first[i] : first[i] + n[i]] = gamma_decode(own, where, int(n[i]))[0]
    if len(short_ones):
        by_length = short_ones[np.argsort(-n[short_ones], kind="stable")]
        for k in range(int(n[by_length].max())):
            x = by_length[: int((n[by_length] > k).sum())]
            start = one[at[x]]
            size = start - at[x] + 1
            tfs[first[x] + k] = _peek(spare, start, size)
            at[x] = start + size
    return gaps, tfs


def front_code(words: list[str], block: int = 16) -> list[tuple[str, bytes]]:
    """Sorted words in blocks: the first in full, each next as (shared bytes, other bytes, those bytes)."""
    out = []
    for i in range(0, len(words), block):
        part = [w.encode() for w in words[i : i + block]]
        body = bytearray()
        for a, b in zip(part, part[1:]):
            k = 0
            while k < min(len(a), len(b), 255) and a[k] == b[k]:
                k += 1
            rest = b[k:]
            body += bytes([k]) + len(rest).to_bytes(2, "big") + rest
        out.append((words[i], bytes(body)))
    return out


def front_decode(head: str, body: bytes) -> list[str]:
    out, at = [head.encode()], 0
    while at < len(body):
        k, n = body[at], int.from_bytes(body[at + 1 : at + 3], "big")
        out.append(out[-1][:k] + body[at + 3 : at + 3 + n])
        at += 3 + n
    return [w.decode() for w in out]
