"""Spark helpers of the subpackage: shared scratch tables and connected components."""

from __future__ import annotations

import atexit
import gc
import shutil
import tempfile
import uuid
from collections.abc import Iterator
from typing import ClassVar

import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_root(spark: SparkSession) -> str:
    """Folder that driver and executors share: the cluster's checkpoint folder.

    Only where the session names none (local tests) a folder of this machine is used,
    which goes when the driver ends.
    """
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        root = getattr(spark, "_geoagg_scratch", None)
        if not root:
            folder = tempfile.mkdtemp(prefix="geoagg-")
            atexit.register(shutil.rmtree, folder, ignore_errors=True)
            root = spark._geoagg_scratch = "file://" + folder
    return root.rstrip("/")


#: Rows of a file where the number of rows is known beforehand.
FILE_ROWS = 200_000


class Scratch:
    """Tables written to the shared folder, which cut lineage and survive lost executors.

    A result reads the last of them, so they stay until drop_since() is told that the
    result itself has been written.
    """

    #: All that this driver has opened and not dropped.
    opened: ClassVar[list[Scratch]] = []

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.base = spark, f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex[:12]}"
        self.opened.append(self)

    def keep(self, df: DataFrame, name: str, rows: int | None = None) -> DataFrame:
        """Writes and rereads; rows: about how many, so that few rows make few files."""
        path = f"{self.base}/{name}"
        if rows is not None:
            df = df.coalesce(rows // FILE_ROWS + 6)
        df.write.option("compression", "zstd").parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def release(self) -> None:
        """Lets Spark remove shuffle files of finished steps now, not when the driver next collects garbage."""
        gc.collect()
        self.spark._jvm.System.gc()

    def drop(self, name: str = "") -> None:
        jvm = self.spark._jvm
        path = jvm.org.apache.hadoop.fs.Path(f"{self.base}/{name}".rstrip("/"))
        path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)

    @classmethod
    def drop_since(cls, mark: int) -> None:
        """Deletes the folders opened after the first so many (len(Scratch.opened) then)."""
        for scratch in cls.opened[mark:]:
            scratch.drop()
        del cls.opened[mark:]


def id_text(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The two columns that the Arrow-side operators read."""
    return docs.select(F.col(key).cast("long").alias(key), F.col(text).cast("binary").alias("text"))


#: Bits of a row number that hold the place within a file.
ROW_BITS = 40


def numbered(docs: DataFrame, *columns: str, name: str = "row") -> DataFrame:
    """These columns and one more: a number of file and place in the file, the same whenever it is read.

    Rows that come from no file are written first. One small row a file reaches the driver.
    """
    spark = docs.sparkSession
    place = [F.col("_metadata.file_path").alias("_file"), F.col("_metadata.row_index").alias("_place")]
    try:
        placed = docs.select(*columns, *place)
    except AnalysisException:  # not read from files
        docs = Scratch(spark, "rows").keep(docs.select(*columns), "docs")
        placed = docs.select(*columns, *place)
    names = sorted(r[0] for r in docs.select(place[0]).distinct().collect())
    files = spark.createDataFrame([(name, k << ROW_BITS) for k, name in enumerate(names)], "_file string, _first long")
    return placed.join(F.broadcast(files), "_file").select(*columns, (F.col("_first") + F.col("_place")).alias(name))


def id_order(key: str = "doc_id") -> Column:
    """Sorts as ids do, a null id before all others."""
    return F.struct(F.col(key).isNotNull().alias("known"), F.col(key).alias("id"))


def runs(batches: Iterator[pa.RecordBatch], key: str = "group") -> Iterator[pa.Table]:
    """Consecutive rows of one key as one table; the input is sorted by it within the partition."""
    import numpy as np

    open_: list[pa.RecordBatch] = []
    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        keys = batch.column(batch.schema.get_field_index(key)).to_numpy(zero_copy_only=False)
        cuts = [0, *(np.flatnonzero(keys[1:] != keys[:-1]) + 1).tolist(), batch.num_rows]
        for a, b in zip(cuts, cuts[1:], strict=False):
            if open_ and keys[a] != last:
                yield pa.Table.from_batches(open_)
                open_ = []
            open_.append(batch.slice(a, b - a))
            last = keys[a]
    if open_:
        yield pa.Table.from_batches(open_)


#: Edges held by a task before they are reduced to a forest of their vertices.
FOREST_EDGES = 2_000_000
#: Edges (16 bytes each) up to which one task settles them, which saves some twenty jobs.
SETTLED_EDGES = 500_000
#: Vertices at which a task gives its forest out and starts anew.
FOREST_VERTICES = 8_000_000


def _reduced(a, b):  # noqa: ANN001, ANN202
    """Every vertex of the edges to the least of its tree, without the least ones themselves."""
    import numpy as np

    ids, flat = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = flat[: a.size], flat[a.size :]
    root = np.arange(ids.size)
    while True:
        low = np.minimum(root[x], root[y])
        new = root.copy()
        for side in (x, y, root[x], root[y]):
            np.minimum.at(new, side, low)
        new = new[new]
        if (new == root).all():
            break
        root = new
    while (root[root] != root).any():
        root = root[root]
    moved = np.flatnonzero(root != np.arange(ids.size))
    return ids[moved], ids[root[moved]]


def _forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A spanning forest of all the task's edges: at most one row a vertex, not one an edge."""
    import numpy as np

    tree = np.zeros(0, np.int64), np.zeros(0, np.int64)
    held: list = []
    size = 0
    for batch in batches:
        held.append([batch.column(k).to_numpy() for k in (0, 1)])
        size += batch.num_rows
        if size >= FOREST_EDGES:
            tree = _reduced(*(np.concatenate([t, *(h[k] for h in held)]) for k, t in enumerate(tree)))
            held, size = [], 0
            if tree[0].size >= FOREST_VERTICES:
                yield pa.RecordBatch.from_arrays([pa.array(t) for t in tree], ["a", "b"])
                tree = np.zeros(0, np.int64), np.zeros(0, np.int64)
    tree = _reduced(*(np.concatenate([t, *(h[k] for h in held)]) for k, t in enumerate(tree)))
    for at in range(0, tree[0].size, 100_000):
        yield pa.RecordBatch.from_arrays([pa.array(t[at : at + 100_000]) for t in tree], ["a", "b"])


def components(edges: DataFrame, scratch: Scratch, name: str) -> DataFrame:
    """(id, component): for every vertex of the edges (a, b) the least id it is connected to.

    Alternating large and small stars: each step links neighbours to the least vertex
    around, so the tree depth falls geometrically and a vertex of any degree is only
    ever aggregated (partial minimum) or joined (skew split), never gathered in a task.
    Up to SETTLED_EDGES, one task does the whole.
    """
    ordered = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b")
    settled = edges.count() <= SETTLED_EDGES
    if not settled:
        # Dealt by the vertex that has many hubs, a task links the hubs to each other, and each
        # vertex to one of them: the forest has about one row a vertex, however large a group is.
        parts = int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        step = scratch.keep(ordered.repartition(parts, "a").mapInArrow(_forest, "a long, b long").distinct(), f"{name}-0")
        size = step.count()
    # The forest of all edges, made by one task, names the least vertex of every tree.
    if settled:
        step = scratch.keep(ordered.coalesce(1).mapInArrow(_forest, "a long, b long"), f"{name}-0")
    elif size <= SETTLED_EDGES:
        settled, step = True, scratch.keep(step.coalesce(1).mapInArrow(_forest, "a long, b long"), f"{name}-settled")
    mark = None
    for turn in range(1, 1 if settled else 60):
        both = step.select("a", "b").union(step.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = scratch.keep(both.groupBy("a").agg(F.min("b").alias("m")).where("m < a"), f"{name}-{turn}-least", size)
        # Large star: what hangs above a moves to the least vertex around a.
        large = both.where("b > a").join(least, "a", "left").select(F.col("b").alias("a"), F.coalesce("m", "a").alias("b")).distinct()
        large = scratch.keep(large, f"{name}-{turn}-large", size)
        low = scratch.keep(large.groupBy("a").agg(F.min("b").alias("m")), f"{name}-{turn}-low", size)
        # Small star: the smaller neighbours of a move to the least of them.
        small = large.join(low, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).union(low.select("a", F.col("m").alias("b"))).distinct()
        new = scratch.keep(small, f"{name}-{turn}", size)
        now = tuple(new.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)"))).first())
        for old in (f"{name}-{turn}-least", f"{name}-{turn}-large", f"{name}-{turn}-low", f"{name}-{turn - 1}"):
            scratch.drop(old)
        step, size = new, now[0]
        if now == mark:
            break
        mark = now
    roots = step.select(F.col("b").alias("id")).distinct().withColumn("component", F.col("id"))
    return step.select(F.col("a").alias("id"), F.col("b").alias("component")).union(roots)
