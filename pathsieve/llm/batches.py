"""Arrow batches in slices: a batch has thousands of rows and a worker turns what it reads into Python objects several times as large.

A worker keeps the memory of its largest slice for the stages that follow, so slices are bounded by bytes and not by rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Bytes of the texts or lists of a slice; one that is longer by itself is a slice of its own.
SLICE_BYTES = 1 << 20


def slices(batches: Iterator[pa.RecordBatch], at: int, most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Every row of the batches in order, in batches whose strings or lists of longs in column ``at`` come to about ``most`` bytes."""
    for batch in batches:
        held = batch.column(at)
        size = pc.multiply(pc.list_value_length(held), 8) if pa.types.is_list(held.type) else pc.binary_length(held)
        upto = np.cumsum(size.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64))
        cuts = np.flatnonzero(np.diff(upto // most)) + 1
        for lo, hi in zip([0, *cuts.tolist()], [*cuts.tolist(), batch.num_rows]):
            yield batch.slice(lo, hi - lo)
        del batch, held, size
    pa.default_memory_pool().release_unused()
