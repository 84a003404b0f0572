"""Split-block Bloom filters: eight bits in one 32-byte lane for each key, so a probe reads one lane."""

from __future__ import annotations

import math

import numpy as np

LANE = 32
SALTS = np.array([0x47B6137B, 0x44974D91, 0x8824AD5B, 0xA2B7289D, 0x705495C7, 0x2DF1424B, 0x9EFC4947, 0x5C6BFB31], np.uint32)  # odd; fixed values of the public split-block design


def lanes_for(n: int, fpp: float) -> int:
    """Lanes for n keys: the rate of a lane filter is near (1 - exp(-8 k / 256 ...))**8 with k keys a lane."""
    bits = -8 / math.log(1 - fpp ** (1 / 8))
    return max(1, math.ceil(n * bits * 1.1 / 256))


def masks(h: np.ndarray) -> np.ndarray:
    low = (h & np.uint64(0xFFFFFFFF)).astype(np.uint32)
    return np.uint32(1) << ((low[:, None] * SALTS) >> np.uint32(27))


def lane_of(h: np.ndarray, lanes: int) -> np.ndarray:
    return (((h >> np.uint64(32)) * np.uint64(lanes)) >> np.uint64(32)).astype(np.int64)


def put(h: np.ndarray, lane: np.ndarray, lanes: int) -> bytes:
    """That many lanes, with each hash in its own."""
    out = np.zeros((lanes, 8), np.uint32)
    np.bitwise_or.at(out, lane, masks(h))
    return out.tobytes()


def build(h: np.ndarray, fpp: float) -> bytes:
    lanes = lanes_for(len(h), fpp)
    return put(h, lane_of(h, lanes), lanes)


def held(h: np.ndarray, lane: np.ndarray, data: bytes) -> np.ndarray:
    """Which hashes their lanes may contain."""
    m = masks(h)
    return ((np.frombuffer(data, np.uint32).reshape(-1, 8)[lane] & m) == m).all(axis=1)


def lane_offset(h: np.ndarray, size: int) -> int:
    return int(lane_of(h, size // LANE)[0]) * LANE


def in_lane(h: np.ndarray, lane: bytes) -> bool:
    m = masks(h)[0]
    return bool(((np.frombuffer(lane, np.uint32) & m) == m).all())


def might_contain(h: np.ndarray, data: bytes) -> bool:
    at = lane_offset(h, len(data))
    return in_lane(h, data[at : at + LANE])
