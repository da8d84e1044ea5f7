"""Words, word shingles and their hashes, the same for every operator that takes shingles."""

from __future__ import annotations

import numpy as np


def shingle_hashes(text: bytes | None, size: int, seed: int = 42) -> np.ndarray:
    """XXH64 of every shingle of ``size`` words, repeats included.

    A-Z are lower-cased and words are parted by ASCII white space.  Fewer words
    make one shingle of them all; no words make none.
    """
    import xxhash

    words = (text or b"").lower().split()
    if not words:
        return np.empty(0, np.uint64)
    digest = xxhash.xxh64_intdigest
    if len(words) <= size:
        return np.array([digest(b" ".join(words), seed)], np.uint64)
    line = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
    starts = np.concatenate([[0], ends[:-1]])
    spans = zip(starts[: len(words) - size + 1].tolist(), (ends[size - 1 :] - 1).tolist())
    return np.fromiter((digest(line[a:b], seed) for a, b in spans), np.uint64, len(words) - size + 1)


def simhash(hashes: np.ndarray) -> int:
    """Bit set where it is set in over half the hashes; zero for none."""
    if not len(hashes):
        return 0
    total = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        bits = np.unpackbits(hashes[at : at + (1 << 16)].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1)
        total += bits.sum(axis=0, dtype=np.int32)
    return int.from_bytes(np.packbits(total * 2 > len(hashes)).tobytes(), "big")
