"""What the operators of this package share: reading, cutting lineage, shared storage, Arrow slices."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

#: Java pattern of a word: a run of anything but the six ASCII blanks.
WORD = r"[^\x20\x09-\x0D]+"
#: The same six blanks, for bytes methods (bytes.split() without arguments cuts at exactly these).
BLANKS = b" \t\n\x0b\x0c\r"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The checkpoint folder that every executor sees; one of our own only where a local session names none (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    jsc = spark.sparkContext._jsc.sc()
    if jsc.getCheckpointDir().isEmpty():
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors see")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="jobdag-checkpoint-"))
    return jsc.getCheckpointDir().get().rstrip("/")


def shared_path(spark: SparkSession, what: str) -> str:
    return f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"


def cut(df: DataFrame, eager: bool = True) -> DataFrame:
    """Materialise in the shared folder; a lost executor then costs a re-read, not a recomputation."""
    spark = df.sparkSession
    if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
        spark.sparkContext.setCheckpointDir(shared_dir(spark))
    return df.checkpoint(eager)


#: Nodes of a plan that read the same rows in the same order each time.
_PLAIN = frozenset(("Project", "Filter", "LogicalRelation", "HadoopFsRelation", "Relation", "RelationV2", "DataSourceV2ScanRelation"))


def stable(df: DataFrame) -> DataFrame:
    """``df`` if it only scans files, so that each pass gets the same rows in the same partitions; else a written copy."""
    plan = df._jdf.queryExecution().optimizedPlan()
    names, todo = set(), [plan]
    while todo:
        node = todo.pop()
        names.add(node.nodeName().split(" ")[0])
        kids = node.children()
        todo += [kids.apply(i) for i in range(kids.size())]
    if names <= _PLAIN and plan.deterministic():
        return df
    path = shared_path(df.sparkSession, "rows")
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def slices(batches: Iterator[pa.RecordBatch], max_rows: int = 256, max_bytes: int = 8 << 20) -> Iterator[pa.RecordBatch]:
    """Small pieces of each batch, so that a worker's memory does not follow the batch size; one very long row stands alone."""
    for batch in batches:
        n = batch.num_rows
        if n == 0:
            continue
        step = max(1, min(max_rows, int(n * max_bytes / max(1, batch.nbytes))))
        for at in range(0, n, step):
            yield batch.slice(at, step)


def raw(batch: pa.RecordBatch, name: str) -> list[bytes | None]:
    """A text column as UTF-8 bytes."""
    return batch.column(name).cast(pa.binary()).to_pylist()


def name_not_in(taken: list[str], wanted: str) -> str:
    """A helper column's name that clashes with none of the input's (Spark compares names without case)."""
    low = {c.lower() for c in taken}
    while wanted.lower() in low:
        wanted = f"_{wanted}"
    return wanted
