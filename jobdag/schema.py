"""Fixed schemas of the logs and a check against them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql.types import StructType

SCHEMAS = {
    "job_log": "job_id long, template_id string, user_id long, org int, queue int, priority int, stage string, submit_ts timestamp_ntz, complete_ts timestamp_ntz, runtime_s long, units int",
    "op_log": "op_id long, job_id long, kind string, file_id string, op_ts timestamp_ntz",
    "download_log": "dl_id long, user_id long, file_id string, dl_ts timestamp_ntz",
    "edges": "job long, dep_on long, first_read_ts timestamp_ntz, write_ts timestamp_ntz, n_files long",
    "closure": "job long, dep_on long, agg double",
}


def validate(df: DataFrame, name: str) -> DataFrame:
    """``df`` with the columns of the schema, in order; a missing column or another type is an error, extras are dropped."""
    want = StructType.fromDDL(SCHEMAS[name])
    have = {f.name: f.dataType for f in df.schema}
    wrong = [f"{f.name}: {have.get(f.name, 'missing')}" for f in want if have.get(f.name) != f.dataType]
    if wrong:
        raise ValueError(f"{name}: " + ", ".join(str(w) for w in wrong))
    return df.select(*want.names)
