"""A data source of grid cells in curve order, and round trips through file formats."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from curvewright.session import scratch_path


class Stretch(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class GridReader(DataSourceReader):
    def __init__(self, options):
        self.kind, self.n, self.k = options.get("kind", "h"), int(options.get("n", 3)), int(options.get("k", 2))
        self.parts = int(options.get("partitions", 4))

    def partitions(self):
        cells = 1 << (self.n * self.k)
        cuts = [cells * i // self.parts for i in range(self.parts + 1)]
        return [Stretch(a, b) for a, b in zip(cuts, cuts[1:]) if a < b]

    def read(self, partition):
        import numpy as np
        import pyarrow as pa

        from curvewright.functions.curves import CurveSpec, decode_arrays

        for at in range(partition.first, partition.last, 1 << 16):
            v = np.arange(at, min(at + (1 << 16), partition.last))
            cells = decode_arrays(v, CurveSpec(self.kind, self.n, self.k))
            yield pa.RecordBatch.from_arrays([pa.array(v), *(pa.array(c.astype(np.int32)) for c in cells)], ["v", *(f"c{j}" for j in range(self.k))])


class GridSource(DataSource):
    """``spark.read.format("curve_grid")`` with options ``kind``, ``n``, ``k`` and ``partitions``."""

    @classmethod
    def name(cls):
        return "curve_grid"

    def schema(self):
        return "v bigint, " + ", ".join(f"c{j} int" for j in range(int(self.options.get("k", 2))))

    def reader(self, schema):
        return GridReader(self.options)


def read_grid(spark, kind: str, n: int, k: int):
    from curvewright.session import ship

    ship(spark)
    spark.dataSource.register(GridSource)
    return spark.read.format("curve_grid").options(kind=kind, n=str(n), k=str(k)).load()


def roundtrip(df, fmt: str):
    """Writes and reads ``df`` as ``fmt`` (csv, json, orc, parquet, or text of one JSON object a line) with its own schema."""
    path = scratch_path(df.sparkSession, f"as-{fmt}")
    if fmt == "text":
        df.select(F.to_json(F.struct(*df.columns)).alias("value")).write.mode("overwrite").text(path)
        return df.sparkSession.read.text(path).select(F.from_json("value", df.schema).alias("row")).select("row.*")
    df.write.format(fmt).mode("overwrite").save(path)
    return df.sparkSession.read.format(fmt).schema(df.schema).load(path)
