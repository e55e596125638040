"""Arrow plumbing for row-wise text operators: bounded batches in, bounded batches out."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from growcp.session import ship_package

#: UTF-8 bytes of text handled at once in a Python worker; longer single texts form a batch alone.
SLICE_BYTES = 2_000_000


def release() -> None:
    """Give freed memory back to the system: workers are used again, by other stages too."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc only
    if trim is not None:
        trim(0)


#: What this worker remembers for its operators: name to the function that forgets it.
_FORGET: dict[str, Callable] = {}


def remembers(owner: str, forget: Callable) -> None:
    """Tell that an operator keeps something in this worker between tasks."""
    _FORGET[owner] = forget


def alone(owner: str) -> None:
    """Forget what other operators keep in this worker, which runs one task at a time."""
    for name in [n for n in _FORGET if n != owner]:
        _FORGET.pop(name)()


def trimmed(run: Callable, owner: str = "") -> Callable:
    """A function of batches that forgets other operators' caches first and releases memory when its task ends."""

    def inner(batches):
        alone(owner)
        try:
            yield from run(batches)
        finally:
            release()

    return inner


class Memo(dict):
    """Remembered results of a function of a word. Two generations: when the young one is full it becomes the
    old one, and what is asked for again moves back; so common words stay and memory is bounded."""

    def __init__(self, make: Callable, most: int):
        super().__init__()
        self.make, self.half, self.old = make, most // 2, {}

    def __missing__(self, word):
        found = self.old.get(word)
        if found is None:
            found = self.make(word)
            if len(word) > 256:
                return found
        if len(self) >= self.half:
            self.old = dict(self)
            self.clear()
        self[word] = found
        return found


def slices(batch: pa.RecordBatch, text_index: int = 1, most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut a batch where its text column passes ``most`` bytes."""
    lengths = pc.fill_null(pc.binary_length(batch.column(text_index)), 0).to_pylist()
    start = held = 0
    for i, n in enumerate(lengths):
        if held and held + n > most:
            yield batch.slice(start, i - start)
            start, held = i, 0
        held += n
    if start < batch.num_rows:
        yield batch.slice(start)


def map_texts(df: DataFrame, id_col: str, text_col: str, make: Callable[[], Callable], schema: StructType, most: int = SLICE_BYTES) -> DataFrame:
    """Apply ``make()`` (called once a task) to (ids, texts) column pairs, giving the columns of ``schema``.

    Only the two named columns are read, so other columns may have any name. No shuffle.
    """
    ship_package(df.sparkSession)
    arrow = to_arrow_schema(schema)

    def run(batches):
        each = make()
        for batch in batches:
            for part in slices(batch, 1, most):
                columns = each(part.column(0), part.column(1))
                yield pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, type=f.type) for c, f in zip(columns, arrow)], schema=arrow)

    from pyspark.sql import functions as F

    return df.select(F.col(id_col), F.col(text_col).cast("string")).mapInArrow(trimmed(run, make.__module__), schema)
