"""Edge lists and reports: files in, files out, and a data source for packed reports."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..graph import LdpGraph, build, canonicalize

#: Rows of one partition folder of stored reports.
BLOCK_ROWS = 1 << 20
BITS = "u long, v long"
DEGREES = "rank long, d_noisy double"
JSON_REPORT = "node_id long, epoch long, d_noisy double, partners array<long>"


def read_edge_list(spark: SparkSession, path: str, directed: bool = False) -> LdpGraph:
    """A graph from lines of two ids with white space between them; lines that begin with # are comments."""
    parts = F.split(F.trim("value"), r"\s+")
    lines = spark.read.text(path).where(~F.col("value").startswith("#") & (F.trim("value") != ""))
    arcs = lines.select(parts[0].cast("long").alias("src"), parts[1].cast("long").alias("dst"))
    ids = arcs.select(F.explode(F.array("src", "dst")).alias("node_id"))
    edges = canonicalize(arcs)  # arcs in either direction become one edge
    return build(ids, edges.select(F.col("u").alias("a"), F.col("v").alias("b")))


def write_reports(edges: DataFrame, path: str, epoch: int = 0) -> None:
    """Observed ones, by epoch and block of rows, so that a sub-matrix is a set of folders."""
    rows = edges.select(F.lit(epoch).alias("epoch"), F.shiftright("u", 20).alias("block_row"), "u", "v")
    rows.repartition("block_row").write.mode("append").partitionBy("epoch", "block_row").parquet(path)


def read_reports(spark: SparkSession, path: str, epoch: int = 0) -> DataFrame:
    return spark.read.schema(f"{BITS}, epoch int, block_row long").parquet(path).where(F.col("epoch") == epoch).select("u", "v")


def read_json_reports(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """(edges, degrees) from lines with node_id, epoch, d_noisy and the partners of the ones."""
    rows = spark.read.schema(JSON_REPORT).json(path)
    ones = rows.select(F.col("node_id").alias("owner"), F.explode("partners").alias("partner"))
    return canonicalize(ones, "owner", "partner"), rows.select(F.col("node_id").alias("rank"), "d_noisy")


class _Rows(InputPartition):
    def __init__(self, first: int, last: int):
        super().__init__(first)
        self.first, self.last = first, last


class _SimulatedReader(DataSourceReader):
    """Sparse reports of an empty graph, for load tests: false ones only, keyed by owner."""

    def __init__(self, options: dict[str, str]):
        self.n, self.eps, self.seed = int(options["n"]), float(options.get("eps", 8)), int(options.get("seed", 7))
        self.parts = int(options.get("partitions", 8))

    def partitions(self) -> list[_Rows]:
        step = -(-self.n // self.parts)
        return [_Rows(a, min(a + step, self.n + 1)) for a in range(1, self.n + 1, step)]

    def read(self, partition: _Rows) -> Iterator[tuple[int, int]]:
        import numpy as np

        q = 1 / (1 + np.exp(self.eps))
        for rank in range(partition.first, partition.last):
            rng = np.random.Generator(np.random.Philox(key=[self.seed, rank]))
            size = self.n // 2 if rank <= self.n // 2 else (self.n - 1) // 2
            at = int(rng.geometric(q))
            while at <= size:
                partner = (rank - 1 + at) % self.n + 1
                yield min(rank, partner), max(rank, partner)
                at += int(rng.geometric(q))


class ReportSource(DataSource):
    """``spark.read.format("ldp_reports").option("n", ...)``; register it with ``spark.dataSource.register``."""

    @classmethod
    def name(cls) -> str:
        return "ldp_reports"

    def schema(self) -> str:
        return BITS

    def reader(self, schema) -> DataSourceReader:
        return _SimulatedReader(dict(self.options))
