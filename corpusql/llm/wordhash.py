"""Vectorised word and n-gram hashes, and compact forms of sorted hash arrays."""

from __future__ import annotations

import numpy as np
import pandas as pd
import xxhash

U = np.uint64
END = U(xxhash.xxh64_intdigest(b"\n"))  # no word holds a line feed or a space
BEGIN = U(xxhash.xxh64_intdigest(b" "))


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit."""
    x = x ^ (x >> U(30))
    x *= U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


def chain(left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Hash of an n-gram from that of its first part and of its last word."""
    return mix(left * U(0x9E3779B97F4A7C15) + right)


def word_hashes(texts, piece: int = 1 << 20) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words of the texts, A-Z lower-cased, and the number of words of each text.

    Bytes are split: ASCII white space is the words' separators, and only A-Z are lower-cased. Words are
    held as objects for about a piece of bytes (or one longer text) at a time.
    """
    hashed, sizes, lists, held = [], [], [], 0
    for t in texts:
        data = t.encode("utf-8", "surrogatepass").lower() if t else b""
        lists.append(data.split())
        sizes.append(len(lists[-1]))
        held += len(data)
        if held >= piece:
            hashed.append(_hashed(lists))
            lists, held = [], 0
    hashed.append(_hashed(lists))
    return np.concatenate(hashed), np.array(sizes, dtype=np.int64)


def _hashed(lists: list[list[bytes]]) -> np.ndarray:
    flat = np.empty(sum(map(len, lists)), dtype=object)
    at = 0
    for x in lists:
        flat[at : at + len(x)] = x
        at += len(x)
    if not len(flat):
        return np.empty(0, dtype=U)
    codes, distinct = pd.factorize(flat)
    return np.fromiter(map(xxhash.xxh64_intdigest, distinct), dtype=U, count=len(distinct))[codes]


def planes(x: np.ndarray) -> bytes:
    """Bytes of an unsigned array, equal places together, so that small numbers compress well.

    The first byte is the number of places that follow; higher ones hold nothing but zeros.
    """
    if not len(x):
        return b"\0"
    k = max((int(x.max()).bit_length() + 7) // 8, 1)
    return bytes([k]) + np.ascontiguousarray(x).view(np.uint8).reshape(len(x), x.dtype.itemsize).T[:k].tobytes()


def unplanes(data: bytes, dtype) -> np.ndarray:
    k, size = data[0], np.dtype(dtype).itemsize
    if not k:
        return np.empty(0, dtype=dtype)
    held = np.frombuffer(data, np.uint8, offset=1).reshape(k, -1)
    out = np.zeros((held.shape[1], size), dtype=np.uint8)
    out[:, :k] = held.T
    return out.view(dtype).ravel()


def pack_sorted(x: np.ndarray) -> bytes:
    """A rising array of 64-bit numbers by differences."""
    return planes(np.diff(x, prepend=U(0)).astype(U))


def unpack_sorted(data: bytes) -> np.ndarray:
    return np.cumsum(unplanes(data, U), dtype=U)
