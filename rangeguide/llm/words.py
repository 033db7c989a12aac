"""Words, hashes and windows of whole texts as numpy arrays.

A word is a run of bytes outside ``\\x20`` and ``\\x09-\\x0D``; UTF-8 keeps those bytes
for ASCII white space, so splitting bytes splits code points rightly.  Everything here works
on one Arrow string array at a time and never looks at a prefix of a text.
"""

from __future__ import annotations

import ctypes
import sys
import types

import numpy as np
import pyarrow as pa

U = np.uint64
_PIECE = 1 << 18  # bytes hashed at a time; every worker keeps powers for so many
_MUL = 0x9E3779B97F4A7C15
_BASES = (0xD6E8FEB86659FD93, 0xA0761D6478BD642F)

SPACE = np.zeros(256, dtype=bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

LETTERS = LOWER.copy()  # lower case; of ASCII only letters stay, the rest parts words
LETTERS[[b for b in range(128) if not chr(b).isalpha()]] = 32


def process_cache() -> dict:
    """A dictionary that lives as long as the worker process, shared by all its tasks."""
    name = "_rangeguide_process_cache"
    if name not in sys.modules:
        module = types.ModuleType(name)
        module.store = {}
        sys.modules[name] = module
    return sys.modules[name].store


M_TRIM_THRESHOLD, M_MMAP_THRESHOLD = -1, -3  # of mallopt


def lean() -> None:
    """In a worker process: memory that arrays give up goes back to the system instead of staying with the worker.

    Workers outlive their tasks, and the C library keeps what it got for arrays of up to 32 MB, Arrow's pool all of it.
    """
    cache = process_cache()
    if "lean" not in cache:
        cache["lean"] = None
        pa.set_memory_pool(pa.system_memory_pool())
        try:
            libc = ctypes.CDLL(None)
            libc.mallopt(M_MMAP_THRESHOLD, 1 << 20)
            libc.mallopt(M_TRIM_THRESHOLD, 1 << 20)
            cache["lean"] = libc.malloc_trim
        except (OSError, AttributeError):  # another C library
            pass
    if cache["lean"]:
        cache["lean"](0)


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective scrambling of unsigned 64-bit integers (the finaliser of splitmix64)."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


def _tables(seed: int, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Per-byte values, powers of the base and powers of its inverse (mod 2**64)."""
    cache = process_cache()
    got = cache.get(("powers", seed))
    if got is None or len(got[1]) < n:
        base = _BASES[seed]
        size = max(n, _PIECE + 4096)
        values = mix(np.arange(1, 257, dtype=np.uint64) * U(_MUL) + U(seed))
        with np.errstate(over="ignore"):
            powers = np.cumprod(np.full(size, base, dtype=np.uint64))
            inverse = np.cumprod(np.full(size, pow(base, -1, 1 << 64), dtype=np.uint64))
        got = cache[("powers", seed)] = (values, powers, inverse)
    return got


def text_buffer(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of all texts end to end, and n+1 offsets into them; a null is an empty text."""
    if pa.types.is_large_string(texts.type) or pa.types.is_large_binary(texts.type):
        kind = np.int64
    else:
        kind = np.int32
    if texts.null_count:
        texts = texts.fill_null("" if pa.types.is_string(texts.type) or pa.types.is_large_string(texts.type) else b"")
    _, offsets, data = texts.buffers()
    if len(texts) == 0 or offsets is None:
        return np.zeros(0, np.uint8), np.zeros(len(texts) + 1, np.int64)
    at = np.frombuffer(offsets, dtype=kind)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    raw = np.frombuffer(data, dtype=np.uint8)[at[0] : at[-1]] if data is not None else np.zeros(0, np.uint8)
    return raw, at - at[0]


def slices(batch: pa.RecordBatch, column: str, max_bytes: int):
    """Cut a batch into runs of rows with about max_bytes of text each (one row at least)."""
    lean()
    if batch.num_rows == 0:
        return
    _, at = text_buffer(batch.column(batch.schema.get_field_index(column)))
    first = 0
    while first < batch.num_rows:
        last = int(np.searchsorted(at, at[first] + max_bytes, side="right")) - 1
        last = min(max(last, first + 1), batch.num_rows)
        yield batch.slice(first, last - first)
        first = last
    lean()


class Words:
    """Positions of the words of some texts: starts, ends (bytes) and first word of each text."""

    def __init__(self, texts: pa.Array, lower: bool = False, table: np.ndarray | None = None):
        """table: what each byte stands for (LOWER if lower), put in its place before words are found."""
        self.data, self.at = text_buffer(texts)
        if lower or table is not None:
            self.data = (LOWER if table is None else table)[self.data]
        n = len(self.data)
        inside = ~SPACE[self.data]
        cut = np.zeros(n + 1, dtype=bool)
        cut[self.at] = True
        start = inside.copy()
        start[1:] &= ~inside[:-1] | cut[1:n]
        end = inside
        end[:-1] &= ~inside[1:] | cut[1:n]
        self.starts = np.flatnonzero(start)
        self.ends = np.flatnonzero(end) + 1
        self.first = np.searchsorted(self.starts, self.at)

    def __len__(self) -> int:
        return len(self.starts)

    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    def doc_of(self) -> np.ndarray:
        """Index of the text that each word is in."""
        return np.repeat(np.arange(len(self.first) - 1), self.counts())

    def hashes(self, seed: int = 0) -> np.ndarray:
        """A 64-bit hash of each word's bytes, in pieces of bounded size."""
        out = np.empty(len(self), dtype=np.uint64)
        i = 0
        with np.errstate(over="ignore"):
            while i < len(self):
                low = self.starts[i]
                j = max(int(np.searchsorted(self.ends, low + _PIECE, side="right")), i + 1)
                high = self.ends[j - 1]
                values, powers, inverse = _tables(seed, int(high - low))
                total = np.zeros(high - low + 1, dtype=np.uint64)
                np.cumsum(values[self.data[low:high]] * powers[: high - low], out=total[1:])
                s, e = self.starts[i:j] - low, self.ends[i:j] - low
                out[i:j] = mix((total[e] - total[s]) * inverse[s] + (e - s).astype(np.uint64))
                i = j
        return out


def windows(hashes: np.ndarray, width: int) -> np.ndarray:
    """Hash of each run of `width` consecutive values; len - width + 1 of them (0 at least).

    Runs are joined by doubling, so the cost is O(n log width).
    """
    n = len(hashes) - width + 1
    if n <= 0:
        return np.zeros(0, dtype=np.uint64)
    mul = U(0xC2B2AE3D27D4EB4F)
    with np.errstate(over="ignore"):
        out, done, power, size = None, 0, hashes, 1
        factor = mul
        rest = width
        while rest:
            if rest & 1:
                if out is None:
                    out = power[: len(power)]
                else:
                    m = len(hashes) - done - size + 1
                    out = out[:m] * factor + power[done : done + m]
                done += size
            rest >>= 1
            if rest:
                power = power[:-size] * factor + power[size:]
                size *= 2
                factor = factor * factor
        return mix(out[:n])


def inside(first: np.ndarray, width: int) -> np.ndarray:
    """Of the windows over all words of a slice, which lie within one text (a mask)."""
    total = int(first[-1])
    ok = np.ones(max(total - width + 1, 0), dtype=bool)
    for k in range(1, width):
        at = first[1:-1] - k
        ok[at[(at >= 0) & (at < len(ok))]] = False
    return ok
