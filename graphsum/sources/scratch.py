"""Lineage cuts: intermediate tables written to the folder that all executors share.

A written table survives a lost executor, carries size statistics for the planner and can be
deleted as soon as nothing reads it, which is why it is preferred to ``checkpoint()`` here.
"""

from __future__ import annotations

import uuid
from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Used only where the session names no shared folder (tests and local runs).
LOCAL_FALLBACK = "/tmp/checkpoints"
#: Frames of at most so many rows may stay with the driver (``pin``).
SMALL = 20_000
#: Plans whose estimated size is below this many bytes hold few rows for sure (they read local rows only).
SMALL_BYTES = 4 << 20


def shared_dir(spark: SparkSession) -> str:
    """The shared folder of ``spark.checkpoint.dir``; where it is unset, a local folder, but only if everything runs on this machine."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not named and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    return (named or LOCAL_FALLBACK).rstrip("/")


def local_rows(df: DataFrame) -> pa.Table | None:
    """The rows of a frame that ``pin`` left with the driver."""
    return getattr(df, "_local_rows", None)


class Scratch:
    """A folder of intermediate tables under the shared folder; it goes when the JVM ends, or with ``clear``."""

    def __init__(self, spark: SparkSession, tag: str):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/graphsum/{tag}-{uuid.uuid4().hex[:12]}"
        self._n = 0
        self._paths: dict[int, str] = {}
        fs, path = self._fs(self.root)
        fs.deleteOnExit(path)

    def _fs(self, path: str):
        jvm, conf = self.spark._jvm, self.spark._jsc.hadoopConfiguration()
        p = jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(conf), p

    def path(self, name: str = "t") -> str:
        self._n += 1
        return f"{self.root}/{self._n:03d}_{name}"

    def save(self, df: DataFrame, name: str = "t", partition_by: list[str] | None = None) -> DataFrame:
        """Write ``df`` once and return a frame that reads it back."""
        at, w = self.path(name), df.write
        (w.partitionBy(*partition_by) if partition_by else w).parquet(at)
        back = self.spark.read.schema(df.schema).parquet(at)
        self._paths[id(back)] = at
        back._scratch_path = at
        return back

    def here(self, rows: pa.Table) -> DataFrame:
        """A frame of rows that the driver holds."""
        rows = pa.Table.from_arrays(rows.columns, schema=pa.schema([f.with_nullable(True) for f in rows.schema]))
        back = self.spark.createDataFrame(rows)
        back._local_rows = rows
        return back

    def pin(self, df: DataFrame, name: str = "t") -> DataFrame:
        """``df`` computed once: with the driver if it has ``SMALL`` rows at most, so that no file is written and plans see its size and values, else as ``save``."""
        if local_rows(df) is not None:
            return df
        bounded = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) <= SMALL_BYTES
        few = (df if bounded else df.limit(SMALL + 1)).toArrow()
        return self.here(few) if few.num_rows <= SMALL else self.save(df, name)

    def distinct(self, frames: DataFrame | list[tuple[DataFrame, str]], column: str, name: str | None = None) -> DataFrame:
        """The distinct values of a column (or of one column each of several frames) as a pinned frame, named ``name``."""
        sources = frames if isinstance(frames, list) else [(frames, column)]
        name = name or column
        held = [local_rows(f) for f, _ in sources]
        if all(rows is not None for rows in held):
            values = pa.chunked_array([chunk for rows, (_, c) in zip(held, sources, strict=True) for chunk in rows.column(c).chunks], type=pa.int64())
            return self.here(pa.table({name: values.unique()}))
        return self.pin(reduce(DataFrame.union, [f.select(F.col(c).alias(name)) for f, c in sources]).distinct(), "distinct")

    def empty(self, df: DataFrame) -> bool:
        rows = local_rows(df)
        return df.isEmpty() if rows is None else not rows.num_rows

    def count(self, df: DataFrame) -> int:
        rows = local_rows(df)
        return df.count() if rows is None else rows.num_rows

    def true(self, df: DataFrame, column: str) -> int:
        """Rows in which a boolean column is true."""
        rows = local_rows(df)
        return df.where(column).count() if rows is None else rows.column(column).to_pylist().count(True)

    def mark(self, df: DataFrame, **flags: bool) -> DataFrame:
        """``df`` with constant columns."""
        rows = local_rows(df)
        if rows is None:
            return df.withColumns({k: F.lit(v) for k, v in flags.items()})
        for k, v in flags.items():
            rows = rows.append_column(k, pa.array([v] * rows.num_rows, pa.bool_()))
        return self.here(rows)

    def drop(self, *frames: DataFrame) -> None:
        """Delete saved tables that nothing reads any more."""
        for f in frames:
            if at := getattr(f, "_scratch_path", None):
                fs, p = self._fs(at)
                fs.delete(p, True)

    def clear(self) -> None:
        fs, p = self._fs(self.root)
        fs.delete(p, True)
