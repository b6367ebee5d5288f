"""What the operators of this subpackage share: tokens, stable order and ranks."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from recurgraph.runtime import cut, width

#: The white space that separates words, [\x20\x09-\x0D].
SPACE = " \t\n\x0b\x0c\r"


def raw(text: str | None) -> bytes:
    """UTF-8 bytes of a text; null is empty.

    ``bytes.split()``, ``strip()`` and ``lower()`` handle exactly the ASCII white
    space and A-Z, which is what the word rules here ask for.
    """
    return b"" if text is None else text.encode("utf-8", "surrogatepass")


def rows(batches: Iterator[pa.RecordBatch], size: int = 2000) -> Iterator[tuple[list, ...]]:
    """Column lists of slices of Arrow batches, a bounded number of rows at a time."""
    for batch in batches:
        for at in range(0, batch.num_rows, size):
            part = batch.slice(at, size)
            yield tuple(part.column(i).to_pylist() for i in range(part.num_columns))


def remove_folder(spark: SparkSession, path: str) -> None:
    """Delete a folder of any file system that Spark writes to."""
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def fresh(names: list[str], base: str) -> str:
    """``base``, with underscores until no column has that name."""
    taken = {n.lower() for n in names}
    while base.lower() in taken:
        base += "_"
    return base


def remainder(doc_id: Column, n: int) -> Column:
    """crc32 of the id as text, modulo n."""
    return F.pmod(F.crc32(doc_id.cast("string")), F.lit(n))


def running_sums(df: DataFrame, order: list[str], value: str | None = None, partitions: int | None = None) -> DataFrame:
    """Global position of each row, and exclusive running sum of ``value``, in ``order``.

    Rows are range-partitioned and sorted; each partition counts by itself, and only
    one row per partition (its totals) meets on the driver.  No key gathers in one
    task as long as ``order`` tells rows apart.  Adds ``before`` (rows before this
    one) and, with ``value``, ``sum_before``.
    """
    spark = df.sparkSession
    n = partitions or width(spark)
    ordered = df.repartitionByRange(n, *order).sortWithinPartitions(*order)
    schema = T.StructType([*ordered.schema.fields, T.StructField("_part", T.IntegerType()), T.StructField("before", T.LongType()), T.StructField("sum_before", T.LongType())])
    at = ordered.columns.index(value) if value else None

    def number(batches):
        import numpy as np
        from pyspark import TaskContext

        part, seen, total = TaskContext.get().partitionId(), 0, 0
        for b in batches:
            k = b.num_rows
            v = b.column(at).fill_null(0).to_numpy(zero_copy_only=False).astype("int64") if at is not None else np.zeros(k, "int64")
            c = np.cumsum(v)
            yield pa.RecordBatch.from_arrays(
                [*b.columns, pa.array(np.full(k, part, "int32")), pa.array(np.arange(seen, seen + k)), pa.array(total + c - v)],
                names=[*b.schema.names, "_part", "before", "sum_before"],
            )
            seen, total = seen + k, total + int(c[-1] if k else 0)

    local = cut(ordered.mapInArrow(number, schema))
    last = F.col(value) if value else F.lit(0)
    totals = local.groupBy("_part").agg(F.count(F.lit(1)).alias("n"), F.sum(F.coalesce(last, F.lit(0)).cast("long")).alias("s")).collect()
    shift, n0, s0 = [], 0, 0
    for r in sorted(totals, key=lambda r: r["_part"]):  # one entry per partition
        shift.append((r["_part"], n0, s0))
        n0, s0 = n0 + r["n"], s0 + r["s"]
    offsets = spark.createDataFrame(shift, "_part int, _n long, _s long")
    return local.join(F.broadcast(offsets), "_part").withColumns({"before": F.col("before") + F.col("_n"), "sum_before": F.col("sum_before") + F.col("_s")}).drop("_part", "_n", "_s")
