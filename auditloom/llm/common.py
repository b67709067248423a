"""Helpers shared by the text operators: table access, shared-folder tables, Arrow loops, components."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Characters handled by one vectorised step; a longer single text forms a step of its own.
STEP_CHARS = 1_500_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share: ``spark.checkpoint.dir``, else (tests only) one under the warehouse."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found.rstrip("/")
    return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_shared"


def cut(df: DataFrame, name: str) -> DataFrame:
    """Writes ``df`` to the shared folder and reads it back: lineage ends there and lost executors don't matter."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/auditloom/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def release(spark: SparkSession) -> None:
    """Deletes the tables that ``cut`` has written; call it when no result that reads them is needed any more."""
    jvm = spark.sparkContext._jvm
    path = jvm.org.apache.hadoop.fs.Path(f"{shared_folder(spark)}/auditloom")
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def steps(batches: Iterator[pa.RecordBatch], text: str = "text", limit: int = STEP_CHARS) -> Iterator[dict[str, list]]:
    """Columns as lists, in slices of bounded text; null texts become empty ones and stay marked in ``is_null``."""
    for batch in batches:
        cols = batch.to_pydict()
        texts = cols[text]
        cols["is_null"] = [t is None for t in texts]
        cols[text] = texts = [t or "" for t in texts]
        begin, size = 0, 0
        for i, t in enumerate(texts):
            if size and size + len(t) > limit:
                yield {k: v[begin:i] for k, v in cols.items()}
                begin, size = i, 0
            size += len(t) + 1
        if texts:
            yield {k: v[begin:] for k, v in cols.items()}


def per_document(df: DataFrame, kernel: Callable[[dict[str, list]], dict[str, list]], schema: str) -> DataFrame:
    """Applies ``kernel`` to bounded slices of rows; its columns are those of ``schema``."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    arrow = to_arrow_schema(_parse_datatype_string(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for cols in steps(batches):
            out = kernel(cols)
            cells = (out[f.name] for f in arrow)
            yield pa.RecordBatch.from_arrays([x.cast(f.type) if isinstance(x, pa.Array) else pa.array(x, f.type) for x, f in zip(cells, arrow, strict=True)], schema=arrow)

    return df.mapInArrow(run, schema)


def where_rows(df: DataFrame, holds: Callable[[dict[str, list]], list[bool]]) -> DataFrame:
    """The rows of ``df``, all columns as they are, for which ``holds`` is true; it sees slices of (doc_id, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for begin in range(0, batch.num_rows, 500):  # few rows at once are held as Python strings
                part = batch.slice(begin, 500)
                keep = [x for cols in steps(iter([part.select(["doc_id", "text"])])) for x in holds(cols)]
                yield part.filter(pa.array(keep, pa.bool_()))

    return df.mapInArrow(run, df.schema)


def ids_differ(docs: DataFrame) -> bool:
    """Whether no doc_id is null or occurs twice (two aggregates over the id column)."""
    twice = docs.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").limit(1).count()
    return not twice and not docs.where("doc_id is null").limit(1).count()


def keyed_rows(docs: DataFrame, name: str) -> DataFrame:
    """``docs`` with a key of each row in ``_row``: doc_id if it is one, else numbers, written so that every read finds the same."""
    if ids_differ(docs.select("doc_id")):
        return docs.withColumn("_row", F.col("doc_id").cast("long"))
    return cut(docs.withColumn("_row", F.monotonically_increasing_id()), name)


def components(edges: DataFrame, name: str = "components") -> DataFrame:
    """Connected components of ``edges(a, b)``: rows (node, class_id), class_id the least node reachable.

    Minimum labels spread along the edges and each round jumps to the label's own label, so long chains
    close in a logarithmic number of rounds. Every round is a written table; nothing goes to the driver
    but one count.
    """
    both = edges.select("a", "b").union(edges.select(F.col("b"), F.col("a"))).where("a <> b").distinct()
    both = cut(both, f"{name}-edges")
    labels = cut(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("class_id")), f"{name}-0")
    while True:
        seen = both.join(labels, both.b == labels.node).groupBy(F.col("a").alias("n2")).agg(F.min("class_id").alias("near"))
        spread = labels.join(seen, labels.node == seen.n2).select("node", F.col("class_id").alias("old"), F.least("class_id", "near").alias("lab"))
        up = labels.select(F.col("node").alias("lab"), F.col("class_id").alias("jump"))
        new = cut(spread.join(up, "lab", "left").select("node", "old", F.least("lab", "jump").alias("class_id")), f"{name}-round")
        changed = new.where("old <> class_id").limit(1).count()
        labels = new.select("node", "class_id")
        if not changed:
            return labels
