"""Other file formats: round trips through Spark's own, and flat files of 32-bit floats."""

from __future__ import annotations

import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.summarize import matrix
from .scratch import materialize, scratch_root


def round_trip(df: DataFrame, form: str) -> DataFrame:
    """``df`` written as ``csv``, ``json``, ``orc`` or another of Spark's formats, and read back with its schema."""
    path = f"{scratch_root(df.sparkSession)}/{form}-{uuid.uuid4().hex}"
    options = {"header": True, "escape": '"'} if form == "csv" else {}
    df.write.format(form).options(**options).save(path)
    return df.sparkSession.read.schema(df.schema).options(**options).format(form).load(path)


def _open(root: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(root)


def write_float_series(series: DataFrame, n: int, file_series: int = 1 << 16) -> str:
    """``series(series_id, values)`` in ascending order of ids as flat files of ``n`` little-endian 32-bit floats a series.

    A file's name is the position of its first series. Files are written under another name first, so a repeated
    task leaves no half file. Returns the folder.
    """
    from ..plans.index import numbered

    root = f"{scratch_root(series.sparkSession)}/floats-{uuid.uuid4().hex}"

    def kernel(batches):
        filesystem, base = _open(root)
        filesystem.create_dir(base, recursive=True)
        out, names, held = None, None, 0

        def close():
            out.close()
            filesystem.move(*names)

        for batch in batches:
            if not batch.num_rows:
                continue
            x, at = matrix(batch.column("values"), n).astype("<f4"), batch.column("position").to_numpy()
            cuts = [0, *(np.flatnonzero(np.diff(at) != 1) + 1).tolist(), len(at)]
            for lo, hi in zip(cuts, cuts[1:]):
                while lo < hi:
                    if out is not None and (held >= file_series or at[lo] != following):
                        yield from [] if close() else []
                        out = None
                    if out is None:
                        final = f"{base}/{at[lo]:015d}.f32"
                        names = (f"{final}.{uuid.uuid4().hex}.tmp", final)
                        out, held = filesystem.open_output_stream(names[0], compression=None), 0
                    upto = min(hi, lo + file_series - held)
                    out.write(np.ascontiguousarray(x[lo:upto]).tobytes())
                    held, following, lo = held + upto - lo, at[upto - 1] + 1, upto
        if out is not None:
            close()
        yield pa.record_batch([pa.array([1], pa.int64())], names=["done"])

    rows = numbered(series.select("series_id", "values"), ["series_id"], "position")
    materialize(rows.select("position", "values").mapInArrow(kernel, "done long"), "float-files")
    return root


def read_float_series(spark: SparkSession, folder: str, n: int, batch_rows: int = 4096) -> DataFrame:
    """``position, values array<float>`` of flat files in ``folder``; a task streams one file at a time."""

    def kernel(batches):
        for batch in batches:
            for path in batch.column("path").to_pylist():
                filesystem, name = _open(path)
                first = int(name.rsplit("/", 1)[-1].split(".")[0])
                with filesystem.open_input_stream(name, compression=None) as f:
                    while raw := f.read(4 * n * batch_rows):
                        x = np.frombuffer(raw, "<f4")
                        rows = len(x) // n
                        offsets = pa.array(np.arange(rows + 1, dtype=np.int32) * n)
                        yield pa.record_batch([pa.array(np.arange(first, first + rows)), pa.ListArray.from_arrays(offsets, pa.array(x[: rows * n]))], names=["position", "values"])
                        first += rows

    listed = spark.read.format("binaryFile").option("pathGlobFilter", "*.f32").load(folder).select(F.col("path"), "length")
    return listed.select("path").mapInArrow(kernel, "position long, values array<float>")
