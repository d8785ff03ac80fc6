"""Texts run together in arrays: words, hashes of shingles and SimHash counts of many texts at once."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Bytes of a run; one longer text is a run of its own.
RUN = 1 << 20
#: White space to 0, A-Z to a-z, every byte one up; UTF-8 has no byte 255.
_FOLD = bytes(0 if b == 32 or 9 <= b <= 13 else min(255, b + 1 + 32 * (65 <= b <= 90)) for b in range(256))
_BASE, _STEP, _MIX = np.uint64(0x100000001B3), np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
_powers = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _power(n: int) -> tuple[np.ndarray, np.ndarray]:
    """``_BASE`` and its inverse to the powers 0 .. n - 1, modulo 2 ** 64."""
    if len(_powers[0]) < n:
        n = max(n, RUN + 2)
        for k, base in enumerate((int(_BASE), pow(int(_BASE), -1, 1 << 64))):
            steps = np.full(n, base, np.uint64)
            steps[0] = 1
            _powers[k] = np.cumprod(steps)
    return _powers[0], _powers[1]


class Run:
    """Texts run together: where each word begins, a hash of it, and the first word of each text."""

    def __init__(self, texts: pa.Array) -> None:
        column = pc.fill_null(texts.cast(pa.large_string()), "")
        n, at = len(column), column.offset
        offsets = np.frombuffer(column.buffers()[1], np.int64)[at : at + n + 1]
        raw = column.buffers()[2]
        self.text = (bytes(raw[int(offsets[0]) : int(offsets[-1])]) if raw is not None else b"").translate(_FOLD)
        run = np.frombuffer(self.text, np.uint8)
        self.ends = offsets[1:] - offsets[0]
        solid = run != 0
        begin = solid.copy()
        begin[1:] &= ~solid[:-1]
        first = (offsets[:-1] - offsets[0])[offsets[:-1] < offsets[-1]]
        begin[first] = solid[first]
        self.starts = np.flatnonzero(begin)
        self.first = np.searchsorted(self.starts, np.concatenate([[0], self.ends]))
        up, down = _power(len(run) + 1)
        self.hashes = np.add.reduceat(run * up[: len(run)], self.starts) * down[self.starts] if len(self.starts) else np.zeros(0, np.uint64)

    def shingles(self, size: int) -> np.ndarray:
        """A hash of the ``size`` words from each place on, whatever text they are of."""
        n = max(0, len(self.hashes) - size + 1)
        h = np.zeros(n, np.uint64)
        for j in range(size):
            h = h * _STEP + self.hashes[j : j + n]
        h ^= h >> np.uint64(32)
        h *= _MIX
        h ^= h >> np.uint64(29)
        h *= _STEP
        return h ^ (h >> np.uint64(32))

    def words(self, first: int, n: int) -> list[bytes]:
        text = int(np.searchsorted(self.first, first, side="right")) - 1
        stop = int(self.starts[first + n]) if first + n < self.first[text + 1] else int(self.ends[text])
        return [w for w in self.text[int(self.starts[first]) : stop].split(b"\0") if w]


def in_runs(texts: pa.Array, size: int = RUN) -> Iterator[tuple[int, Run]]:
    """The texts in runs of about ``size`` bytes, each with the place of its first text."""
    sizes = np.concatenate([[0], np.cumsum(pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False))])
    at = 0
    while at < len(texts):
        stop = max(at + 1, int(np.searchsorted(sizes, sizes[at] + size, side="right")) - 1)
        yield at, Run(texts.slice(at, stop - at))
        at = stop


def add_planes(total: list[np.ndarray], more: list[np.ndarray], most: int) -> None:
    """Adds numbers that are held as bit planes, lowest first; no sum exceeds ``most``."""
    carry = None
    for j in range(most.bit_length()):
        parts = [x for x in (total[j] if j < len(total) else None, more[j] if j < len(more) else None, carry) if x is not None]
        if j >= len(more) and carry is None or not parts:
            return
        if len(parts) == 3:
            a, b, c = parts
            odd = a ^ b
            bit, carry = odd ^ c, (a & b) | (odd & c)
        elif len(parts) == 2:
            bit, carry = parts[0] ^ parts[1], parts[0] & parts[1]
        else:
            bit, carry = parts[0], None
        total[j:] = [bit, *total[j + 1 :]]


def bit_counts(hashes: np.ndarray, sizes: np.ndarray, group: int = 32) -> np.ndarray:
    """For texts of ``sizes`` hashes that follow one another: how many have each of the 64 bits, ``(texts, 64)``.

    The hashes of a text are padded to whole groups; a group's counts are bit planes, added by halves.
    """
    out = np.zeros((len(sizes), 64), np.int64)
    some = np.flatnonzero(sizes)
    if not len(some):
        return out
    n = np.asarray(sizes)[some]
    groups = -(-n // group)
    firsts = np.cumsum(groups) - groups
    lanes = np.zeros(int(groups.sum()) * group, np.uint64)
    lanes[np.arange(int(n.sum())) + np.repeat(firsts * group - (np.cumsum(n) - n), n)] = hashes
    planes = [np.ascontiguousarray(lanes.reshape(-1, group).T)]
    held = group
    while held > 1:
        held //= 2
        more = [p[held:] for p in planes]
        planes = [p[:held] for p in planes]
        add_planes(planes, more, group // held)
    counts = sum(np.unpackbits(p[0].astype("<u8", copy=False).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little") << np.uint8(j) for j, p in enumerate(planes))
    out[some] = np.add.reduceat(counts, firsts, axis=0, dtype=np.int64)
    return out


def simhash(hashes: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """A 64-bit fingerprint of each text: a bit is set where over half of its hashes have it. No hash: zero."""
    set_ = 2 * bit_counts(hashes, sizes) > np.asarray(sizes)[:, None]
    return np.packbits(set_, axis=1, bitorder="little").view("<u8").reshape(-1).astype(np.uint64)
