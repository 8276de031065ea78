"""Word and shingle hashes of whole batches, as numpy arrays of 64-bit numbers that are alike on all machines."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

_DICE = np.random.default_rng(7_0001)
_BYTE = _DICE.integers(1, 1 << 63, 256, dtype=np.uint64) | np.uint64(1)
_STEP = np.uint64(0x9E3779B97F4A7C15)
M1, M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
#: \x20 and \x09-\x0D separate words.
SPACE = np.zeros(256, dtype=bool)
SPACE[[32, 9, 10, 11, 12, 13]] = True
#: A byte's share of its word's hash; that of a byte between words is never added in.
_LETTERS = _BYTE[LOWER] * ~SPACE
#: Texts are hashed in pieces of so many bytes, which the nearest caches hold.
PIECE = 1 << 15


def mix(h: np.ndarray, salt: int = 0) -> np.ndarray:
    """A bijective scramble of 64-bit numbers."""
    with np.errstate(over="ignore"):
        h = h + np.uint64((0x9E3779B97F4A7C15 * (salt + 1)) & 0xFFFFFFFFFFFFFFFF)
        h = (h ^ (h >> np.uint64(30))) * M1
        h = (h ^ (h >> np.uint64(27))) * M2
        return h ^ (h >> np.uint64(31))


def _powers(of: int, n: int) -> np.ndarray:
    return np.cumprod(np.full(n, np.uint64(of), dtype=np.uint64))


_RISING = _powers(int(_STEP), 2 * PIECE)
#: _STEP is odd, so it has an inverse: a word's sum is brought to one place by it, wherever it stands in its piece.
_FALLING = _powers(pow(int(_STEP), -1, 1 << 64), 2 * PIECE)


def words(raw: bytes | pa.Buffer) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hash, start, end) of the words of a text's bytes, A-Z lower-cased.

    Sums of letters times powers run along a piece of text; a word's own is the difference between its ends."""
    global _RISING, _FALLING
    data = np.frombuffer(raw, dtype=np.uint8)
    inside = np.zeros(len(data) + 2, dtype=bool)
    body = inside[1:-1]
    np.not_equal(data, 32, out=body)
    body &= (data - np.uint8(9)) > np.uint8(4)
    edge = np.flatnonzero(inside[1:] != inside[:-1])
    starts, ends = edge[::2], edge[1::2]
    total = np.empty(len(starts), dtype=np.uint64)
    cuts = np.unique(np.append(np.searchsorted(starts, np.arange(0, len(data), PIECE)), len(starts))).tolist()
    with np.errstate(over="ignore"):
        for i, j in zip(cuts[:-1], cuts[1:], strict=True):
            low, n = int(starts[i]), int(ends[j - 1] - starts[i])
            if n > len(_RISING):
                _RISING, _FALLING = _powers(int(_STEP), 2 * n), _powers(pow(int(_STEP), -1, 1 << 64), 2 * n)
            sums = np.take(_LETTERS, data[low : low + n], mode="clip")
            sums *= _RISING[:n]
            np.cumsum(sums, out=sums)
            here = sums[ends[i:j] - (low + 1)]
            total[i:j] = here
            total[i + 1 : j] -= here[:-1]
            total[i:j] *= _FALLING[starts[i:j] - low]
    return mix(total, 1), starts, ends


def joined(texts: pa.Array | list[str | None]) -> tuple[pa.Buffer, np.ndarray]:
    """Bytes of many texts, each followed by a line feed but the last, and the ends of the texts in them."""
    texts = pc.fill_null(pa.array(texts, pa.string()) if isinstance(texts, list) else texts, "")
    raw = pc.binary_join(pa.ListArray.from_arrays(pa.array([0, len(texts)], pa.int32()), texts), "\n")[0].as_buffer()
    return raw, np.cumsum(pc.binary_length(texts).to_numpy(zero_copy_only=False).astype(np.int64) + 1) - 1


def words_of(texts: pa.Array | list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """(hash, number of its text) of the words of many texts."""
    raw, ends = joined(texts)
    hashes, starts, _ = words(raw)
    counts = np.diff(np.concatenate(([0], np.searchsorted(starts, ends))))
    return hashes, np.repeat(np.arange(len(ends)), counts)


def sequences(texts: pa.Array | list[str | None]) -> list[np.ndarray]:
    """Word hashes of each text."""
    hashes, owner = words_of(texts)
    return np.split(hashes, np.cumsum(np.bincount(owner, minlength=len(texts)))[:-1]) if len(texts) else []


def shingles(word_hashes: np.ndarray, size: int) -> np.ndarray:
    """Hash of each run of `size` words, in order; the whole sequence as one if it is shorter."""
    n = len(word_hashes)
    if n == 0:
        return word_hashes
    if n < size:
        return sequence(word_hashes, n)[:1]
    return sequence(word_hashes, size)


def sequence(word_hashes: np.ndarray, size: int) -> np.ndarray:
    count = len(word_hashes) - size + 1
    with np.errstate(over="ignore"):
        total = np.full(count, np.uint64(size), dtype=np.uint64)
        for k in range(size):
            total = total * M2 + word_hashes[k : k + count]
    return mix(total, 2)


def encode(text: str | None) -> bytes:
    return text.encode("utf-8", "surrogatepass") if text else b""


def signed(h: np.ndarray) -> np.ndarray:
    return h.view(np.int64)
