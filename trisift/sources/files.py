"""Meshes and solutions in files: columnar and text formats, a partitioned source of plain-text meshes, and
a source that generates structured meshes."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..operators.patches import morton
from .mesh import STEP

ELEMENTS = "eid long, ax double, ay double, bx double, by double, cx double, cy double"


def write_solution(solution: DataFrame, path: str, format: str = "parquet", patch: str | None = None, bits: int = 4) -> None:
    """Writes (pid, x, y, v ..): by patch if given, else clustered by Morton bucket, so that a reader's box
    crops by partition and by the files' statistics."""
    if patch is not None:
        w = solution.repartition(patch).sortWithinPartitions(patch, "pid").write.partitionBy(patch)
    else:
        s = solution.withColumn("bucket", morton(F.col("x"), F.col("y"), bits))
        w = s.repartition("bucket").sortWithinPartitions("bucket", "x").write.partitionBy("bucket")
    w.mode("overwrite").format(format).save(path)


def crop(table: DataFrame, x0: float, y0: float, x1: float, y1: float, bits: int = 4) -> DataFrame:
    """Rows within a box; whole buckets of a clustered table are pruned."""
    inside = (F.col("x") >= x0) & (F.col("x") < x1) & (F.col("y") >= y0) & (F.col("y") < y1)
    if "bucket" in table.columns:
        m = 1 << bits
        cells = [(i, j) for i in range(max(0, int(x0 * m)), min(m, int(x1 * m) + 1)) for j in range(max(0, int(y0 * m)), min(m, int(y1 * m) + 1))]
        inside &= F.col("bucket").isin([sum(((i >> b) & 1) << 2 * b | ((j >> b) & 1) << 2 * b + 1 for b in range(bits)) for i, j in cells])
    return table.where(inside)


def read_mesh(spark: SparkSession, path: str, format: str = "parquet") -> DataFrame:
    """Elements (eid, ax .. cy) from Parquet, ORC, CSV, JSON or plain text ('trimesh')."""
    if format == "trimesh":
        spark.dataSource.register(TriMeshSource)
        return spark.read.format("trimesh").load(path)
    return spark.read.schema(ELEMENTS).format(format).load(path)


def write_text_mesh(elements: DataFrame, path: str) -> None:
    """Plain text, a line for each element: its id and six coordinates in full precision."""
    elements.select(F.concat_ws(" ", F.col("eid").cast("string"), *[F.col(c).cast("string") for c in ("ax", "ay", "bx", "by", "cx", "cy")]).alias("value")).write.mode("overwrite").text(path)


class _Piece(InputPartition):
    def __init__(self, path: str):
        self.path = path


class _TextReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs

        store, at = fs.FileSystem.from_uri(self.path if "://" in self.path or self.path.startswith("file:") else f"file://{self.path}")
        info = store.get_file_info(at)
        files = [info.path] if info.is_file else sorted(f.path for f in store.get_file_info(fs.FileSelector(at)) if f.is_file and not f.base_name.startswith(("_", ".")))
        return [_Piece(f) for f in files]

    def read(self, partition: _Piece) -> Iterator[tuple]:
        from pyarrow import fs

        store, _ = fs.FileSystem.from_uri(self.path if "://" in self.path or self.path.startswith("file:") else f"file://{self.path}")
        with store.open_input_stream(partition.path) as f:
            for line in f.read().decode().splitlines():
                if line and not line.startswith("#"):
                    eid, *xy = line.split()
                    yield (int(eid), *map(float, xy))


class TriMeshSource(DataSource):
    """spark.read.format('trimesh').load(folder): a partition for each file."""

    @classmethod
    def name(cls) -> str:
        return "trimesh"

    def schema(self) -> str:
        return ELEMENTS

    def reader(self, schema) -> DataSourceReader:
        return _TextReader(self.options["path"])


class _Rows(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _Generator(DataSourceReader):
    def __init__(self, n: int, parts: int):
        self.n, self.parts = n, parts

    def partitions(self) -> list[InputPartition]:
        cuts = [self.n * k // self.parts for k in range(self.parts + 1)]
        return [_Rows(a, b) for a, b in zip(cuts, cuts[1:], strict=False) if a < b]

    def read(self, partition: _Rows) -> Iterator[tuple]:
        n = self.n
        for i in range(partition.first, partition.last):
            for j in range(n):
                a, b, c, d = (i / n, j / n), ((i + 1) / n, j / n), ((i + 1) / n, (j + 1) / n), (i / n, (j + 1) / n)
                yield (2 * (i * n + j), *a, *b, *c)
                yield (2 * (i * n + j) + 1, *a, *c, *d)


class StructuredMeshSource(DataSource):
    """spark.read.format('structured_mesh').option('n', 90).option('parts', 8).load()."""

    @classmethod
    def name(cls) -> str:
        return "structured_mesh"

    def schema(self) -> str:
        return ELEMENTS

    def reader(self, schema) -> DataSourceReader:
        return _Generator(int(self.options.get("n", STEP)), int(self.options.get("parts", 8)))
