"""What the catalogue's modules share: registering, and the logs and edges most queries start from."""

from __future__ import annotations

from collections.abc import Callable
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession

from jobdag.catalog import ORACLES, QUERIES
from jobdag.lineage.edges import T_DAYS, attribute_downloads, derive_edges
from jobdag.storage import cut, exists, scratch
from jobdag.traces import Trace, activity, load_trace, orders


def query(oracle: str | None = None):
    """Register a (study) -> DataFrame function, which gets the tables of one directory."""

    def add(f: Callable[[Study], DataFrame]):
        QUERIES[f.__name__] = lambda spark, sf_dir: f(study(spark, sf_dir))
        if oracle:
            ORACLES[f.__name__] = oracle
        return f

    return add


#: The last folder's study, with what the folder looked like; its written tables are shared by the queries of a session.
_LAST: list[tuple[tuple, Study]] = []


def _state(spark: SparkSession, sf_dir: str) -> tuple:
    """What must be the same for written tables to be used again: session, input files, and the scratch folder itself."""
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    path = jvm.org.apache.hadoop.fs.Path(sf_dir)
    files = path.getFileSystem(conf).listStatus(path)
    return spark.sparkContext.applicationId, id(spark), sf_dir, tuple(sorted((f.getPath().getName(), f.getLen(), f.getModificationTime()) for f in files))


def study(spark: SparkSession, sf_dir: str) -> Study:
    """The study of a folder: the one made before if nothing has changed and its tables are still there."""
    now = _state(spark, sf_dir)
    if not _LAST or _LAST[0][0] != now or not exists(spark, _LAST[0][1].mark):
        _LAST[:] = [(now, Study(spark, sf_dir))]
    return _LAST[0][1]


class Study:
    """The tables of a directory and, made when first asked for, traces and edges."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir
        self.mark = scratch(spark, "study")
        spark.range(1).write.parquet(self.mark)

    def table(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.sf_dir}/{name}.parquet")

    @cached_property
    def plain(self) -> Trace:
        return load_trace(self.spark, self.sf_dir)

    @cached_property
    def mixed(self) -> Trace:
        return load_trace(self.spark, self.sf_dir, overlay="mixed")

    @cached_property
    def owner(self) -> Trace:
        return load_trace(self.spark, self.sf_dir, wiring="owner")

    @cached_property
    def orders(self) -> Trace:
        return load_trace(self.spark, self.sf_dir, "orders")

    @cached_property
    def edges(self) -> DataFrame:
        """Edges of the plain trace, cut: several methods read them."""
        return cut(derive_edges(self.plain.ops))

    @cached_property
    def mixed_edges(self) -> DataFrame:
        return cut(derive_edges(self.mixed.ops))

    @cached_property
    def mixed_jobs(self) -> DataFrame:
        return cut(self.mixed.jobs)

    @cached_property
    def jobs(self) -> DataFrame:
        return cut(self.plain.jobs)

    @cached_property
    def attributed(self) -> DataFrame:
        return cut(attribute_downloads(self.plain.downloads, self.plain.ops))


def edges_sql(T: int | None = T_DAYS, name: str = "ed") -> str:
    """CTEs rd, wr, m and the edges, by an ASOF join."""
    within = f"and m.read_ts - m.write_ts <= interval {T} day" if T is not None else ""
    return f""",
rd as (select job_id, file_id, op_ts from op where kind = 'R'),
wr as (select file_id, op_ts, max(job_id) job_id from op where kind = 'W' group by 1, 2),
m as (select rd.job_id job, wr.job_id dep_on, rd.file_id, rd.op_ts read_ts, wr.op_ts write_ts from rd asof join wr on rd.file_id = wr.file_id and rd.op_ts > wr.op_ts),
{name} as (select job, dep_on, min(read_ts) first_read_ts, max(write_ts) write_ts, count(distinct file_id) n_files from m where job <> dep_on {within} group by 1, 2)"""


PLAIN = "with recursive " + activity.oracle()
MIXED = "with recursive " + activity.oracle(overlay="mixed")
OWNER = "with recursive " + activity.oracle(wiring="owner")
ORDERS = "with recursive " + orders.ORACLE
PLAIN_ED = PLAIN + edges_sql()
MIXED_ED = MIXED + edges_sql()
#: Downloads of the plain trace with their jobs.
ATTRIBUTED = """,
att as (select dl.dl_id, dl.file_id, wr.job_id, dl.dl_ts from dl asof join wr on dl.file_id = wr.file_id and dl.dl_ts > wr.op_ts where dl.dl_ts - wr.op_ts <= interval 30 day)"""
