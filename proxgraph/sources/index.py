"""The index directory, its reader as a Spark data source, and a search function over it.

Layout: ``manifest`` (one JSON row), ``vectors`` and ``edges`` as Parquet partitioned by cell, so that a search of some
cells prunes the rest and topology jobs never read a vector.
"""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, GreaterThanOrEqual, InputPartition, LessThanOrEqual

EDGE_SCHEMA = "src bigint, dst bigint, dist double, rank int, cell int"


def write(path: str, vectors: DataFrame, edges: DataFrame, manifest: dict) -> None:
    spark = vectors.sparkSession
    v = vectors if "cell" in vectors.columns else vectors.withColumn("cell", F.lit(0))
    e = edges if "cell" in edges.columns else edges.withColumn("cell", F.lit(0))
    v.write.mode("overwrite").partitionBy("cell").parquet(f"{path}/vectors")
    e.select("src", "dst", "dist", "rank", "cell").write.mode("overwrite").partitionBy("cell").parquet(f"{path}/edges")
    # The manifest comes last: an index without one is not whole.
    spark.createDataFrame([(json.dumps(manifest, sort_keys=True),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")


def manifest(spark: SparkSession, path: str) -> dict:
    return json.loads(spark.read.text(f"{path}/manifest").first().value)


def read_edges(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(f"{path}/edges")


def read_vectors(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(f"{path}/vectors")


def _dataset(path: str, part: str):
    import pyarrow.dataset as ds
    from pyarrow import fs

    if path.startswith("file:"):
        path = "/" + path.removeprefix("file:").lstrip("/")
    files, root = (fs.LocalFileSystem(), path) if "://" not in path else fs.FileSystem.from_uri(path)
    return ds.dataset(f"{root}/{part}", filesystem=files, format="parquet", partitioning="hive")


class _Piece(InputPartition):
    def __init__(self, number: int):
        self.number = number


class GraphReader(DataSourceReader):
    """One partition per file; bounds on rank are pushed to the scan."""

    def __init__(self, path: str):
        self.path, self.low, self.high = path, None, None

    def pushFilters(self, filters):
        for f in filters:
            if isinstance(f, LessThanOrEqual) and f.attribute == ("rank",):
                self.high = f.value
            elif isinstance(f, GreaterThanOrEqual) and f.attribute == ("rank",):
                self.low = f.value
            else:
                yield f

    def partitions(self):
        return [_Piece(i) for i in range(len(list(_dataset(self.path, "edges").get_fragments())))]

    def read(self, partition):
        import pyarrow as pa
        import pyarrow.dataset as ds

        whole = _dataset(self.path, "edges")
        fragment = list(whole.get_fragments())[partition.number]
        test = ds.scalar(True)
        if self.high is not None:
            test = test & (ds.field("rank") <= self.high)
        if self.low is not None:
            test = test & (ds.field("rank") >= self.low)
        kinds = pa.schema([("src", pa.int64()), ("dst", pa.int64()), ("dist", pa.float64()), ("rank", pa.int32()), ("cell", pa.int32())])
        for batch in fragment.to_batches(schema=whole.schema, filter=test):
            yield pa.RecordBatch.from_arrays([batch.column(n).cast(kinds.field(n).type) for n in kinds.names], schema=kinds)


class GraphSource(DataSource):
    """``spark.read.format('proxgraph').option('path', ...)``: the edges of an index directory."""

    @classmethod
    def name(cls):
        return "proxgraph"

    def schema(self):
        return EDGE_SCHEMA

    def reader(self, schema):
        return GraphReader(self.options["path"])


#: Queries that a worker searches together.
TOGETHER = 256


def _whole(path: str):
    """The graph of an index of one cell, its start at the medoid."""
    import numpy as np

    from proxgraph.operators.knn import matrix
    from proxgraph.operators.search import Graph

    v, e = _dataset(path, "vectors").to_table(), _dataset(path, "edges").to_table()
    graph = Graph.build(v.column("id").to_numpy(), matrix(v.column("vec")), e.column("src").to_numpy(), e.column("dst").to_numpy())
    mean = graph.x.mean(0)
    graph.seeds = [int(np.argmin(((graph.x - mean) ** 2).sum(1)))]
    return graph


def search_function(path: str, spark: SparkSession):
    """A table function (queries, k, beam) over an index of one cell; each worker loads the index once and searches for many queries together."""
    import uuid

    from pyspark.sql.functions import udtf

    # An index may be written again at its path: what a worker holds is known by the function.
    name = f"{path}#{uuid.uuid4().hex}"

    @udtf(returnType="qid bigint, rank int, id bigint, dist double")
    class GraphSearch:
        def __init__(self):
            self.waiting = {}

        def eval(self, row, k: int, beam_width: int):
            rows = self.waiting.setdefault((k, beam_width), [])
            rows.append((row["id"], row["vec"]))
            if len(rows) >= TOGETHER:
                yield from self.found(k, beam_width)

        def terminate(self):
            for k, beam_width in list(self.waiting):
                yield from self.found(k, beam_width)

        def found(self, k: int, beam_width: int):
            import numpy as np

            from proxgraph.operators.dealt import held
            from proxgraph.operators.search import beam_or_nearest

            rows = self.waiting.pop((k, beam_width))
            graph = held(name, lambda _: _whole(path))
            for (qid, _), found in zip(rows, beam_or_nearest(graph, np.array([v for _, v in rows], float), k, beam_width), strict=True):
                for rank, (dist, place) in enumerate(found, 1):
                    yield qid, rank, int(graph.ids[place]), dist

    return GraphSearch
