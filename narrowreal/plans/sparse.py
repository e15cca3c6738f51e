"""Planes dominated by one byte: majority vote on a head sample, check on the whole plane, outlier bitmap."""

from __future__ import annotations

import numpy as np

THRESHOLD = 0.90
SAMPLE = 1024


def vote(data: np.ndarray) -> tuple[int, int]:
    """(candidate, counter) of the majority vote: unequal neighbours cancel, equal ones go on as one of twice the weight.

    Each round halves what is left and keeps one pair besides, so no counts of all values are held. A value with more than half of
    the data is always the candidate; whether the candidate has that many is for a check on the data. Votes of parts
    merge with ``merge_votes``.
    """
    kept, weight = (0, 0), 1
    while len(data):
        if len(data) % 2:
            kept = merge_votes(kept, (int(data[-1]), weight))
        left, right = data[:-1:2] if len(data) % 2 else data[::2], data[1::2]
        data = left[left == right]
        weight *= 2
    return kept


def merge_votes(a: tuple[int, int], b: tuple[int, int]) -> tuple[int, int]:
    if a[0] == b[0]:
        return a[0], a[1] + b[1]
    return (a[0], a[1] - b[1]) if a[1] >= b[1] else (b[0], b[1] - a[1])


def choose_kind(share: float, threshold: float = THRESHOLD) -> str:
    return "sparse" if share > threshold else "dense"


def saves(share: float) -> bool:
    """A bit a row for the bitmap pays off once more than an eighth of the bytes go."""
    return share > 1 / 8


def decide(plane: np.ndarray, width: int, threshold: float = THRESHOLD, sample: int = SAMPLE) -> int | None:
    """The frequent byte of a plane that is to be stored sparsely, else None."""
    if width < 8 or not len(plane):
        return None
    head = plane[:sample]
    candidate, surplus = vote(head)
    if surplus <= 0 or 2 * np.count_nonzero(head == candidate) <= len(head):  # no majority in the head
        return None
    return candidate if choose_kind(np.count_nonzero(plane == candidate) / len(plane), threshold) == "sparse" else None


def encode(plane: np.ndarray, frequent: int) -> tuple[bytes, bytes]:
    """(bitmap of outliers, outlier bytes)."""
    out = plane != frequent
    return np.packbits(out).tobytes(), plane[out].astype(np.uint8).tobytes()


def positions(bitmap: bytes) -> np.ndarray:
    """Rows of the outliers: only the bytes of the bitmap that hold any are taken apart."""
    raw = np.frombuffer(bitmap, np.uint8)
    some = np.flatnonzero(raw)
    byte, bit = np.nonzero(np.unpackbits(raw[some]).reshape(-1, 8))
    return some[byte] * 8 + bit


def decode(n: int, frequent: int, bitmap: bytes, payload: bytes) -> np.ndarray:
    plane = np.full(n, frequent, np.uint8)
    plane[positions(bitmap)] = np.frombuffer(payload, np.uint8)
    return plane
