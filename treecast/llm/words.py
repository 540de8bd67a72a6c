"""Word hashes of many texts at once, and hashes of their windows, in numpy."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

_GOLD = np.uint64(0x9E3779B97F4A7C15)
#: Odd factors of the rolling sums; the inverses make every window's sum independent of its place.
_BASES = (0xD6E8FEB86659FD93, 0xA0761D6478BD642F)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit integers that spreads every bit."""
    x = x + _GOLD
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def split(text: str | None) -> list[bytes]:
    """The words of a text, as UTF-8. Bytes split at just the six ASCII white-space characters."""
    return (text or "").encode("utf-8", "surrogatepass").split()


def hashes(words: list[list[bytes]]) -> tuple[np.ndarray, np.ndarray]:
    """Two independent 64-bit hashes (as rows of an array) of all words, and the number of words of each text."""
    import xxhash

    counts = np.fromiter(map(len, words), np.int64, len(words))
    coded = pa.array([w for own in words for w in own], pa.large_binary()).dictionary_encode()
    raw = b"".join(map(xxhash.xxh3_128_digest, coded.dictionary.to_pylist()))
    each = np.frombuffer(raw, "<u8").reshape(-1, 2).T
    return each[:, coded.indices.to_numpy(zero_copy_only=False)], counts


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[:1] = 1
    return np.cumprod(out, dtype=np.uint64)


def windows(words: np.ndarray, size: int, base: int = 0) -> np.ndarray:
    """The hash of the window that starts at each word (the last size - 1 starts have none). Windows may run over from
    one text to the next; `inside` tells those that don't."""
    n = len(words)
    if n < size:
        return np.empty(0, np.uint64)
    with np.errstate(over="ignore"):
        b = _BASES[base]
        up, down = _powers(b, n), _powers(pow(b, -1, 2**64), n - size + 1)
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(words * up, dtype=np.uint64)])
        return mix((sums[size:] - sums[:-size]) * down)


def inside(counts: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Global starts of the windows that lie within one text, and the text of each."""
    starts = np.cumsum(counts) - counts
    held = np.maximum(counts - size + 1, 0)
    text = np.repeat(np.arange(len(counts)), held)
    return np.arange(len(text)) - np.repeat(np.cumsum(held) - held, held) + starts[text], text
