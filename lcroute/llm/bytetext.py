"""Vectorised words and shingles over Arrow string columns.

All functions look at UTF-8 bytes: lower-casing A-Z and splitting on ASCII white space
never touch bytes of longer characters, so results equal those on decoded text.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401  (pa.compute)

SEGMENT = 1 << 18
_SPACE = (0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D)
_MULTIPLIER = np.uint64(0x9E3779B97F4A7C15 | 1)
_STATE: dict = {}


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: spreads every input bit over the whole value."""
    x = np.asarray(x, dtype=np.uint64).copy()
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the multiplier and of its inverse modulo 2**64, at least n of each."""
    have = _STATE.get("powers")
    if have is None or len(have[0]) < n:
        size = 1 << max(12, int(n - 1).bit_length())
        inverse = np.uint64(pow(int(_MULTIPLIER), -1, 1 << 64))
        tables = []
        for base in (_MULTIPLIER, inverse):
            steps = np.full(size, base, dtype=np.uint64)
            steps[0] = 1
            tables.append(np.multiply.accumulate(steps))
        have = _STATE["powers"] = (tables[0], tables[1])
    return have


def space_rule() -> tuple[np.ndarray, np.ndarray]:
    """Words are runs of anything but ASCII white space, A-Z lower-cased."""
    code = np.arange(256)
    code[65:91] += 32
    gap = np.zeros(256, dtype=bool)
    gap[list(_SPACE)] = True
    return gap, mix(code.astype(np.uint64) + np.uint64(1))


def alnum_rule() -> tuple[np.ndarray, np.ndarray]:
    """Words are runs of ASCII letters, digits and bytes of longer characters."""
    gap, codes = space_rule()
    gap[:] = True
    for low, high in ((48, 58), (65, 91), (97, 123), (128, 256)):
        gap[low:high] = False
    return gap, codes


RULES = {"space": space_rule, "alnum": alnum_rule}


def column_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all texts of a column and the offsets of each; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_string())
    n = len(column)
    if not n:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, dtype=np.int64)[column.offset : column.offset + n + 1]
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


class Words:
    """Hash, byte span and document of every word of a run of texts."""

    def __init__(self, hashes, offsets, starts, ends):
        self.hashes, self.offsets, self.starts, self.ends = hashes, offsets, starts, ends

    def counts(self) -> np.ndarray:
        return np.diff(self.offsets)


def words(raw: np.ndarray, offsets: np.ndarray, rule: str = "space") -> Words:
    """Words of each text. Works through segments that are cut between words,
    so temporary memory doesn't grow with the length of a text."""
    if rule not in _STATE:
        _STATE[rule] = RULES[rule]()
    gap, codes = _STATE[rule]
    hashes, starts, ends = [], [], []
    at, total = 0, len(raw)
    first = np.zeros(total + 1, dtype=bool)
    first[offsets] = True
    while at < total:
        to = min(at + SEGMENT, total)
        while to < total and not (first[to] or gap[raw[to]]):
            step = min(4096, total - to)
            cut = np.flatnonzero(first[to : to + step] | gap[raw[to : to + step]])
            to += int(cut[0]) if len(cut) else step
        part, head = raw[at:to], first[at:to]
        inside = ~gap[part]
        before = np.empty(len(part), dtype=bool)
        before[0] = False
        before[1:] = inside[:-1]
        begin = np.flatnonzero(inside & (~before | head))
        if len(begin):
            after = np.empty(len(part), dtype=bool)
            after[-1] = True
            after[:-1] = ~inside[1:] | head[1:]
            end = np.flatnonzero(inside & after) + 1
            up, down = _powers(len(part) + 1)
            sums = np.empty(len(part) + 1, dtype=np.uint64)
            sums[0] = 0
            np.cumsum(codes[part] * up[: len(part)], out=sums[1:])
            hashes.append(mix((sums[end] - sums[begin]) * down[begin] + (end - begin).astype(np.uint64)))
            starts.append(begin + at)
            ends.append(end + at)
        at = to
    if not hashes:
        none = np.zeros(0, np.int64)
        return Words(np.zeros(0, np.uint64), np.zeros(len(offsets), np.int64), none, none)
    starts = np.concatenate(starts)
    return Words(np.concatenate(hashes), np.searchsorted(starts, offsets), starts, np.concatenate(ends))


def grams(found: Words, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the n-word shingles of each text in order, and their offsets. A text with
    fewer words gives its whole sequence as one shingle, a text without words none."""
    h, offsets = found.hashes, found.offsets
    counts = np.diff(offsets)
    have = np.where(counts >= n, counts - n + 1, (counts > 0).astype(np.int64))
    out_offsets = np.concatenate([[0], np.cumsum(have)])
    out = np.empty(out_offsets[-1], dtype=np.uint64)
    if len(h) >= n:
        rolled = np.zeros(len(h) - n + 1, dtype=np.uint64)
        factor = 1
        for k in range(n):
            rolled += h[k : len(h) - n + 1 + k] * np.uint64(factor)
            factor = factor * 0xD6E8FEB86659FD93 % (1 << 64)
        rolled = mix(rolled + np.uint64(n))
        long_enough = np.repeat(counts >= n, counts)[: len(rolled)]
        last = np.repeat(offsets[1:], counts)[: len(rolled)]
        keep = long_enough & (np.arange(len(rolled)) + n <= last)
        at = np.repeat(counts >= n, have)
        out[at] = rolled[keep]
    for d in np.flatnonzero((counts > 0) & (counts < n)):
        value, factor = 0, 1
        for x in h[offsets[d] : offsets[d + 1]]:
            value = (value + int(x) * factor) % (1 << 64)
            factor = factor * 0xD6E8FEB86659FD93 % (1 << 64)
        out[out_offsets[d]] = mix(np.array([(value + int(counts[d])) % (1 << 64)], dtype=np.uint64))[0]
    return out, out_offsets


def slices(batch: pa.RecordBatch, column: str, limit: int = 1 << 20):
    """Cut a batch so that the texts of each piece have about limit bytes together."""
    if not batch.num_rows:
        return
    texts = batch.column(column)
    sizes = np.asarray(pa.compute.fill_null(pa.compute.binary_length(texts), 0), dtype=np.int64)
    group = np.cumsum(sizes) // limit
    edges = [0, *(np.flatnonzero(np.diff(group)) + 1).tolist(), batch.num_rows]
    for a, b in zip(edges[:-1], edges[1:]):
        if b > a:
            yield batch.slice(a, b - a)
