"""Python workers are used again by later tasks: what a task has freed goes back to the system at its end."""

from __future__ import annotations

import ctypes

import pyarrow as pa


class Lean:
    """A function of Arrow batches that, once it is through, keeps no freed memory in its worker."""

    def __init__(self, use):
        self.use = use

    def __call__(self, batches):
        try:
            yield from self.use(batches)
        finally:
            pa.default_memory_pool().release_unused()
            trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # only glibc has it
            if trim is not None:
                trim(0)
