"""Session helpers that work with a session as given: nothing fixed at start is changed."""

from __future__ import annotations

import sys
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_shipped: set[str] = set()


def ship_package(spark: SparkSession) -> None:
    """Send this package to the executors, once an application, so that Python workers can import it anywhere."""
    app = spark.sparkContext.applicationId
    if app in _shipped:
        return
    top = Path(__file__).resolve().parent
    with tempfile.TemporaryDirectory() as folder:
        path = Path(folder) / "flowstore_package.zip"
        with zipfile.ZipFile(path, "w") as z:
            for f in sorted(top.rglob("*.py")):
                z.write(f, f"{top.name}/{f.relative_to(top)}")
        kept = Path(tempfile.mkdtemp(prefix="flowstore-")) / path.name
        kept.write_bytes(path.read_bytes())
    spark.sparkContext.addPyFile(str(kept))
    _shipped.add(app)


#: Python code gets record batches in pieces of about this many bytes, so that its temporaries stay small
PIECE_BYTES = 8 << 20


def pieces(batches, size: int = PIECE_BYTES):
    """Batches halved until each holds ``size`` bytes at most, or one row; no bytes are copied."""
    for batch in batches:
        stack = [batch]
        while stack:
            part = stack.pop()
            if part.num_rows > 1 and part.nbytes > size:
                half = part.num_rows // 2
                stack += [part.slice(half), part.slice(0, half)]
            else:
                yield part


def give_back() -> None:
    """Return freed memory to the system: a worker stays after its task, with all that its allocators hold."""
    import ctypes
    import gc

    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    if sys.platform == "linux":
        libc = ctypes.CDLL(None)
        if hasattr(libc, "malloc_trim"):
            libc.malloc_trim(0)


def map_arrow(df: DataFrame, function, schema: str) -> DataFrame:
    """``mapInArrow`` in pieces, with the package at hand on the executors."""
    ship_package(df.sparkSession)

    def run(batches):
        yield from function(pieces(batches))
        give_back()

    return df.mapInArrow(run, schema)
