"""Small helpers of the operators that pack many values into few rows."""

from __future__ import annotations

import re
import sys
import types

from pagesieve.storage import small_batches  # noqa: F401


def fresh(columns, name: str) -> str:
    """``name``, with underscores before it until no column is called so."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name = f"_{name}"
    return name


def plain_scan(rows) -> bool:
    """Are ``rows`` read from files and at most projected or filtered, by expressions that always give the same?

    Then every pass over them sees the same rows in the same tasks; anything else may not.
    """
    run = rows._jdf.queryExecution()
    nodes = set(re.findall(r"^[\s:+\-]*(?:\*\(\d+\) )?\(?\d*\)?\s*([A-Za-z]+)", run.sparkPlan().toString(), re.M))
    return bool(run.analyzed().deterministic()) and nodes <= {"Project", "Filter", "FileScan", "ColumnarToRow", "Scan"} and "FileScan" in nodes


def worker_cache(key, make):
    """``make()`` once for each Python process and key."""
    held = sys.modules.setdefault("_pagesieve_worker", types.ModuleType("_pagesieve_worker")).__dict__.setdefault("cache", {})
    if key not in held:
        held.clear()
        held[key] = make()
    return held[key]


def pack_numbers(values) -> bytes:
    """Non-negative integers as base-128 digits, then compressed."""
    import numpy as np
    import zstandard

    left = np.asarray(values, dtype=np.uint64)
    digits = []
    while True:
        digits.append((left & np.uint64(127)).astype(np.uint8))
        left = left >> np.uint64(7)
        if not left.any():
            break
    table = np.stack(digits, axis=1) if len(values) else np.zeros((0, 1), np.uint8)
    width = np.ones(len(table), dtype=np.int64)
    for k in range(1, table.shape[1]):
        width[table[:, k:].any(axis=1)] = k + 1
    places = np.arange(table.shape[1])[None, :]
    table |= ((places < width[:, None] - 1) * 128).astype(np.uint8)
    return zstandard.compress(table[places < width[:, None]].tobytes(), 1)


def unpack_numbers(packed: bytes):
    """The array of uint64 that ``pack_numbers`` was given."""
    import numpy as np
    import zstandard

    raw = np.frombuffer(zstandard.decompress(packed), np.uint8)
    ends = np.flatnonzero(raw < 128)
    starts = np.concatenate(([0], ends[:-1] + 1)) if len(ends) else ends
    out = np.zeros(len(ends), np.uint64)
    width = ends - starts + 1
    for k in range(int(width.max(initial=0))):
        has = width > k
        out[has] |= (raw[starts[has] + k] & 127).astype(np.uint64) << np.uint64(7 * k)
    return out


def pack_ranks(ranks) -> bytes:
    """Two halves of 16 bits, the low ones nearly incompressible, the high ones nearly all zero."""
    import numpy as np
    import zstandard

    low, high = (zstandard.compress((ranks >> k & 0xFFFF).astype("<u2").tobytes(), level) for k, level in ((0, 9), (16, 3)))
    return len(low).to_bytes(8, "big") + low + high


def unpack_ranks(packed: bytes):
    import numpy as np
    import zstandard

    n = int.from_bytes(packed[:8], "big")
    low, high = (np.frombuffer(zstandard.decompress(x), "<u2").astype(np.int32) for x in (packed[8 : 8 + n], packed[8 + n :]))
    return low | high << 16


def spans_to_indices(starts, lengths):
    """Indices start, start + 1, ... of every span, end to end."""
    import numpy as np

    lengths = np.asarray(lengths, dtype=np.int64)
    ends = np.cumsum(lengths)
    return np.repeat(np.asarray(starts, dtype=np.int64) - (ends - lengths), lengths) + np.arange(int(ends[-1]) if len(ends) else 0)
