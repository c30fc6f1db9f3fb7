"""Which engine a window gets, from its size and threshold alone."""

from __future__ import annotations

LOCAL_ROWS, WORKER_ROWS = 2_000, 50_000_000


def choose(n: int, lam: int, local_rows: int = LOCAL_ROWS, worker_rows: int = WORKER_ROWS) -> str:
    if n <= local_rows:
        return "local"
    if n <= worker_rows:
        return "projected"
    return "stitched" if n >= 32 * (lam + 1) else "levelwise"
