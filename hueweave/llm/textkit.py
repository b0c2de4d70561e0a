"""Vectorised text primitives on Arrow buffers: words, hashes, shingles, character n-grams.

A batch of texts is seen as one byte array with document offsets, so that every step is a numpy pass
and no Python object per word is made.  Hashes are 64-bit and the same on every machine.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

U = np.uint64
_MULT = U(0x9E3779B97F4A7C15)
_STEP = U(0xD6E8FEB86659FD93)
#: Bytes of text handled at a time; longer documents form a slice of their own.
SLICE_BYTES = 1 << 18
SHINGLE_WORDS = 5
KEPT_POWERS = 2 * SLICE_BYTES + 2

_powers: dict[str, np.ndarray] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser of splitmix64: spreads every input bit over the 64 output bits."""
    x = x.astype(U, copy=True)
    x ^= x >> U(30)
    x *= U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd multiplier and of its inverse modulo 2^64, n of each.

    A worker keeps tables for slices of ordinary length; those of a longer text live as long as its slice."""

    def table(base: int, size: int) -> np.ndarray:
        steps = np.full(size, base, dtype=U)
        steps[0] = 1
        return np.multiply.accumulate(steps)

    bases = {"up": int(_STEP), "down": pow(int(_STEP), -1, 1 << 64)}
    if n > KEPT_POWERS:
        return table(bases["up"], n), table(bases["down"], n)
    if not _powers:
        _powers.update({name: table(base, KEPT_POWERS) for name, base in bases.items()})
    return _powers["up"][:n], _powers["down"][:n]


def text_column(column) -> pa.Array:
    """Arrow strings with nulls as empty texts, in one chunk with 64-bit offsets."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return column.cast(pa.large_string()).fill_null("")


def slices(column, most: int = SLICE_BYTES):
    """Yield (first row, offsets, bytes) for runs of rows with about ``most`` bytes each."""
    column = text_column(column)
    if not len(column):
        return
    _, off, data = column.buffers()
    off = np.frombuffer(off, dtype=np.int64)[column.offset: column.offset + len(column) + 1]
    data = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    start = 0
    while start < len(column):
        end = max(start + 1, int(np.searchsorted(off, off[start] + most, side="right")) - 1)
        end = min(end, len(column))
        yield start, off[start: end + 1] - off[start], data[off[start]: off[end]]
        start = end
    give_back()


def give_back() -> None:
    """Return freed memory to the system: workers live on between tasks, beside the executor's heap."""
    pa.default_memory_pool().release_unused()
    try:
        _libc().malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def _libc():
    import ctypes

    return ctypes.CDLL(None)


def lower_ascii(data: np.ndarray) -> np.ndarray:
    return data + ((data >= 65) & (data <= 90)).astype(np.uint8) * np.uint8(32)


def is_space(data: np.ndarray) -> np.ndarray:
    return (data == 32) | ((data >= 9) & (data <= 13))


def _runs(inside: np.ndarray, kind: np.ndarray | None, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of maximal runs of ``inside`` (of equal ``kind``) that do not cross documents."""
    n = len(inside)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True
    edge[0] = edge[n] = True
    edge[1:n] |= inside[1:] != inside[:-1]
    if kind is not None:
        edge[1:n] |= kind[1:] != kind[:-1]
    at = np.flatnonzero(edge)
    starts, ends = at[:-1], at[1:]
    keep = inside[starts]
    return starts[keep], ends[keep]


def run_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit polynomial hash of each byte run, from prefix sums modulo 2^64."""
    if not len(starts):
        return np.zeros(0, U)
    up, down = _power_tables(len(data) + 1)
    sums = np.zeros(len(data) + 1, U)
    np.cumsum((data.astype(U) + U(1)) * up[: len(data)], out=sums[1:])
    return mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(U) * _MULT)


def words(data: np.ndarray, offsets: np.ndarray, lower: bool = True):
    """Words ``[^\\x20\\x09-\\x0D]+``: (hashes, first word of each document plus the total, starts, ends)."""
    if lower:
        data = lower_ascii(data)
    starts, ends = _runs(~is_space(data), None, offsets)
    return run_hashes(data, starts, ends), np.searchsorted(starts, offsets), starts, ends


def shape_tokens(data: np.ndarray, offsets: np.ndarray):
    """Runs of letters, digits and non-ASCII bytes, and runs of one punctuation sign; case is kept."""
    letter = ((data >= 48) & (data <= 57)) | ((data >= 65) & (data <= 90)) | ((data >= 97) & (data <= 122)) | (data >= 128)
    kind = np.where(letter, np.uint8(1), data)
    starts, ends = _runs(~is_space(data), kind, offsets)
    return run_hashes(data, starts, ends), np.searchsorted(starts, offsets), starts, ends


def fold(hashes: np.ndarray, width: int) -> np.ndarray:
    """Hash of every ``width`` consecutive hashes."""
    n = len(hashes) - width + 1
    if n <= 0:
        return np.zeros(0, U)
    out = hashes[:n].copy()
    for k in range(1, width):
        out *= _MULT
        out += hashes[k: n + k]
    return mix(out + U(width))


def shingles(hashes: np.ndarray, first: np.ndarray, width: int = SHINGLE_WORDS) -> list[np.ndarray]:
    """Per document the shingle hashes in text order, repeats kept.

    A document with fewer words than ``width`` has its whole sequence as one shingle; one without
    words has none.
    """
    whole, out = fold(hashes, width), []
    for a, b in zip(first[:-1], first[1:]):
        if b - a >= width:
            out.append(whole[a: b - width + 1])
        elif b > a:
            out.append(fold(hashes[a:b], int(b - a)))
        else:
            out.append(whole[:0])
    return out


def code_points(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Code points in lower case (ASCII and Latin-1), white space as one kind, with document offsets."""
    points = np.frombuffer(data.tobytes().decode("utf-8", "replace").encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    heads = np.zeros(len(data) + 1, np.int64)
    np.cumsum((data & 0xC0) != 0x80, out=heads[1:])
    capital = ((points >= 65) & (points <= 90)) | ((points >= 0xC0) & (points <= 0xDE) & (points != 0xD7))
    points = points + capital.astype(np.uint32) * np.uint32(32)
    points[(points == 0xA0) | (points <= 32)] = 32
    return points, np.minimum(heads[offsets], len(points))
