"""What a Python worker keeps between tasks, and how it gives memory back."""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable, Iterator

import pyarrow as pa

#: Tokenizers with the words that they remember, by kind and file. A worker serves many tasks, of this and of other queries.
CODERS: dict[tuple[str, str], object] = {}

Batches = Iterator[pa.RecordBatch]


def coder(kind: str, path: str, make: Callable[[str], object]) -> object:
    if (kind, path) not in CODERS:
        CODERS[kind, path] = make(path)
    return CODERS[kind, path]


def release() -> None:
    """Gives freed memory back to the system; allocators would keep it for this process."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def tidy(run: Callable[[Batches], Batches], kind: str = "") -> Callable[[Batches], Batches]:
    """The batch function, in a worker that first forgets what tasks of other kinds remembered and at the end gives memory back."""

    def wrapped(batches: Batches) -> Batches:
        for key in [k for k in CODERS if k[0] != kind]:
            del CODERS[key]
        try:
            yield from run(batches)
        finally:
            release()

    return wrapped
