"""Hashes of words and shingles over many texts at once, in numpy."""

from __future__ import annotations

import contextlib
import ctypes
import hashlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa

#: Bytes of text hashed at once.
CHUNK = 1 << 20
_MASK = (1 << 64) - 1
_STEP = 0x9E3779B97F4A7C15 | 1
_SPACES = np.zeros(256, bool)
_SPACES[[32, 9, 10, 11, 12, 13]] = True


def release() -> None:
    """Gives freed memory back, so that an idle worker holds little."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def mix(h: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit."""
    h = h ^ (h >> np.uint64(32))
    h = h * np.uint64(0xD6E8FEB86659FD93)
    h = h ^ (h >> np.uint64(32))
    h = h * np.uint64(0xD6E8FEB86659FD93)
    return h ^ (h >> np.uint64(32))


_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] = _LOWER[97:123]  # A-Z as a-z
#: Words above so many bytes are hashed one by one.
LANES = 4


def _hash_words(data: bytes) -> np.ndarray:
    """A hash for each word of data, which ends in a space: eight bytes at a time
    go through a bijection that spreads every bit, longer words through BLAKE2."""
    b = _LOWER[np.frombuffer(data, np.uint8)]
    space = _SPACES[b]
    edge = np.flatnonzero(space[1:] != space[:-1]) + 1
    if not space[0]:
        edge = np.concatenate([[0], edge])
    starts, ends = edge[0::2], edge[1::2]
    size = ends - starts
    whole = np.concatenate([b, np.zeros(8 * LANES, np.uint8)])
    lanes = np.lib.stride_tricks.sliding_window_view(whole, 8)
    h = size.astype(np.uint64) * np.uint64(_STEP)
    for i in range(LANES):
        which = np.flatnonzero(size > 8 * i)
        if not len(which):
            break
        lane = np.ascontiguousarray(lanes[starts[which] + 8 * i]).view("<u8").ravel()
        spare = np.maximum(8 * (i + 1) - size[which], 0).astype(np.uint64) * np.uint64(8)
        lane = (lane << spare) >> spare  # what follows the word goes
        h[which] = mix(h[which] ^ lane) + np.uint64(_STEP)
    for k in np.flatnonzero(size > 8 * LANES).tolist():
        h[k] = int.from_bytes(hashlib.blake2b(b[starts[k] : ends[k]].tobytes(), digest_size=8).digest(), "little")
    return mix(h)


def _pieces(data: bytes) -> Iterator[bytes]:
    """data in parts of about CHUNK bytes, cut at spaces."""
    at = 0
    while len(data) - at > CHUNK:
        cut = max(data.rfind(s, at, at + CHUNK) for s in (b" ", b"\n", b"\t", b"\r", b"\x0b", b"\x0c"))
        if cut <= at:
            found = [x for s in (b" ", b"\n", b"\t", b"\r", b"\x0b", b"\x0c") if (x := data.find(s, at + 1)) > 0]
            if not found:
                break
            cut = min(found)
        yield data[at:cut] + b" "
        at = cut
    yield data[at:] + b" "


def word_hashes(texts: list[bytes]) -> list[np.ndarray]:
    """For each text the hashes of its words, A-Z counted as a-z."""
    out: list[np.ndarray | None] = [None] * len(texts)
    small: list[int] = []
    held = 0

    def flush() -> None:
        if not small:
            return
        data = b"".join(texts[i] + b" " for i in small)
        h = _hash_words(data)
        b = np.frombuffer(data, np.uint8)
        space = _SPACES[b]
        ends = np.cumsum([len(texts[i]) + 1 for i in small])
        starts = np.flatnonzero(~space & np.concatenate([[True], space[:-1]]))
        cuts = np.searchsorted(starts, ends)
        for i, a, z in zip(small, np.concatenate([[0], cuts[:-1]]).tolist(), cuts.tolist(), strict=True):
            out[i] = h[a:z]
        small.clear()

    for i, t in enumerate(texts):
        if len(t) > CHUNK:
            out[i] = np.concatenate([_hash_words(p) for p in _pieces(t)])
            continue
        if held + len(t) > CHUNK:
            flush()
            held = 0
        small.append(i)
        held += len(t) + 1
    flush()
    return out


_ROLL = [np.uint64(pow(0xC2B2AE3D27D4EB4F, k + 1, 1 << 64)) for k in range(64)]


def gram_hashes(words: np.ndarray, n: int) -> np.ndarray:
    """A hash for each run of n words, in order."""
    m = len(words) - n + 1
    if m <= 0:
        return np.zeros(0, np.uint64)
    h = np.zeros(m, np.uint64)
    for k in range(n):
        h += words[k : k + m] * _ROLL[k]
    return mix(h)


def shingle_set(words: np.ndarray, n: int) -> np.ndarray:
    """Sorted distinct hashes of the runs of n words; of fewer words, the
    whole sequence as one; of none, none."""
    if len(words) == 0:
        return words
    return np.unique(gram_hashes(words, n) if len(words) >= n else gram_hashes(words, len(words)) + np.uint64(len(words)))


def text_batches(batches: Iterable[pa.RecordBatch], at_once: int = CHUNK) -> Iterator[tuple[list, list[bytes]]]:
    """Identifiers and UTF-8 texts of (id, text) batches, some megabytes at a time."""
    ids: list = []
    texts: list[bytes] = []
    held = 0
    raw = None
    for b in batches:
        raw = b.column(1).cast(pa.binary())
        for i in range(b.num_rows):
            ids.append(b.column(0)[i].as_py())
            texts.append(raw[i].as_py() or b"")
            held += len(texts[-1])
            if held >= at_once:
                yield ids, texts
                ids, texts, held = [], [], 0
    b = raw = None
    if ids:
        yield ids, texts
    ids, texts = [], []
    release()
