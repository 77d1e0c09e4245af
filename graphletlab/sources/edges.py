"""Edge lists from files and from a rule, and back."""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from graphletlab.operators.graph import canonicalize
from graphletlab.session import ship_package


def load_edges(spark: SparkSession, path: str, fmt: str = "parquet", a: str = "src", b: str = "dst", **options) -> DataFrame:
    """Canonical edges of a Parquet, CSV (with a header unless told otherwise), JSON, ORC or text file (two numbers a line; # starts a comment)."""
    from pyspark.sql import functions as F

    if fmt == "text":
        parts = F.split(F.trim("value"), r"[\s,;]+")
        rows = spark.read.text(path).where(~F.col("value").startswith("#") & (F.size(parts) >= 2)).select(parts[0].cast("bigint").alias("src"), parts[1].cast("bigint").alias("dst"))
        return canonicalize(rows)
    if fmt == "csv":
        options = {"header": True, "schema": f"{a} bigint, {b} bigint"} | options
    reader = spark.read
    if "schema" in options:
        reader = reader.schema(options.pop("schema"))
    return canonicalize(reader.format(fmt).options(**options).load(path), a, b)


def save_edges(edges: DataFrame, path: str, fmt: str = "parquet", buckets: int = 16) -> None:
    """Partitioned by a hash of src, sorted inside, so that scans by src prune and compress."""
    from pyspark.sql import functions as F

    cut = edges.withColumn("bucket", F.pmod(F.xxhash64("src"), F.lit(buckets)).cast("int")).repartition("bucket").sortWithinPartitions("bucket", "src", "dst")
    writer = cut.write.partitionBy("bucket").mode("overwrite").format(fmt)
    (writer.option("header", True) if fmt == "csv" else writer).save(path)


class _Rows(InputPartition):
    def __init__(self, start: int, stop: int):
        self.start, self.stop = start, stop


class _GnpReader(DataSourceReader):
    def __init__(self, options):
        self.n, self.p, self.seed = int(options["n"]), float(options.get("p", "0.8")), options.get("seed", "dense")
        self.parts, self.block = int(options.get("partitions", "8")), int(options.get("block", options["n"]))

    def partitions(self):
        if self.block < self.n:  # parts of whole rows, of as many pairs each
            cuts = [round(self.n * i / self.parts) for i in range(self.parts + 1)]
            return [_Rows(a, b) for a, b in zip(cuts, cuts[1:])]
        # rows of the upper triangle shrink, so parts are cut by their number of pairs
        cuts = [round(self.n * (1 - (1 - i / self.parts) ** 0.5)) for i in range(self.parts + 1)]
        return [_Rows(a, b) for a, b in zip(cuts, cuts[1:])]

    def read(self, partition):
        limit = int(self.p * (1 << 48))
        for a in range(partition.start + 1, partition.stop + 1):
            for b in range(a + 1, min(self.n, ((a - 1) // self.block + 1) * self.block) + 1):
                if int(hashlib.md5(f"{self.seed}:{a}:{b}".encode()).hexdigest()[:12], 16) < limit:
                    yield (a, b)


class GnpHashSource(DataSource):
    """Format `gnp_hash`: the random graph over 1..n in which a draw of the pair decides each edge. Options: n, p, seed, partitions; block: so many vertices in
    a row are a graph of their own."""

    @classmethod
    def name(cls):
        return "gnp_hash"

    def schema(self):
        return "src bigint, dst bigint"

    def reader(self, schema):
        return _GnpReader(self.options)


class _Chunk(InputPartition):
    def __init__(self, path: str, start: int, stop: int):
        self.path, self.start, self.stop = path, start, stop


class _EdgeListReader(DataSourceReader):
    def __init__(self, options):
        self.folder, self.chunk = options["path"], int(options.get("chunk", str(64 << 20)))

    def partitions(self):
        from pyarrow import fs

        store, top = fs.FileSystem.from_uri(self.folder if "://" in self.folder or self.folder.startswith("file:") else f"file://{self.folder}")
        info = store.get_file_info(top)
        files = [info] if info.is_file else [f for f in store.get_file_info(fs.FileSelector(top, recursive=True)) if f.is_file and not f.base_name.startswith(("_", "."))]
        return [_Chunk(f.path, a, min(a + self.chunk, f.size)) for f in files for a in range(0, f.size, self.chunk)] or [_Chunk("", 0, 0)]

    def read(self, partition):
        """Lines that begin in the chunk."""
        from pyarrow import fs

        if not partition.path:
            return
        store, _ = fs.FileSystem.from_uri(self.folder if "://" in self.folder or self.folder.startswith("file:") else f"file://{self.folder}")
        with store.open_input_file(partition.path) as f:
            begin, size = max(partition.start - 1, 0), f.size()
            data = f.read_at(partition.stop - begin, begin)
            at = partition.stop
            while not data.endswith(b"\n") and at < size:  # the last line that begins in the chunk
                more = f.read_at(min(1 << 16, size - at), at)
                cut = more.find(b"\n") + 1
                data, at = data + (more[:cut] if cut else more), at + len(more)
        lines = data.split(b"\n")
        for line in lines[1:] if partition.start else lines:  # what comes before the first line feed began before the chunk
            parts = line.replace(b",", b" ").replace(b";", b" ").split()
            if len(parts) >= 2 and not line.startswith(b"#"):
                a, b = int(parts[0]), int(parts[1])
                if a != b:
                    yield (min(a, b), max(a, b))


class EdgeListSource(DataSource):
    """Format `edge_list`: text files with two numbers a line (white space, commas or semicolons between; # starts a comment), read in chunks
    of whole lines; loops dropped, directions too, repeats kept. Options: path (a folder or file that pyarrow's file systems reach), chunk (bytes)."""

    @classmethod
    def name(cls):
        return "edge_list"

    def schema(self):
        return "src bigint, dst bigint"

    def reader(self, schema):
        return _EdgeListReader(self.options)


def register_sources(spark: SparkSession) -> None:
    ship_package(spark)
    spark.dataSource.register(GnpHashSource)
    spark.dataSource.register(EdgeListSource)
