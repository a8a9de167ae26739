"""Fixed schemas of the metric tables; checked where they enter a diagnosis."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import types as T


def _schema(spec: str) -> T.StructType:
    return T.StructType.fromDDL(spec) if hasattr(T.StructType, "fromDDL") else T._parse_datatype_string(spec)


TASK = (
    "run_id string, stage_id int, stage_attempt int, task_id long, partition_id int, attempt int, executor_id string, host string, "
    "locality string, speculative boolean, failed boolean, launch_ms long, finish_ms long, run_ms long, cpu_ns long, gc_ms long, "
    "deser_ms long, input_bytes long, input_records long, shuffle_read_bytes long, shuffle_read_records long, "
    "shuffle_write_bytes long, shuffle_write_records long, spill_mem long, spill_disk long, peak_mem long"
)
STAGE = (
    "run_id string, stage_id int, iteration int, signature string, n_tasks int, submit_ms long, complete_ms long, input_bytes long, "
    "shuffle_read_bytes long, shuffle_write_bytes long, output_bytes long"
)
RUN = "job string, mode string, n_partitions int, repeat int, seconds double, tasks_launched long"


def names(spec: str) -> list[str]:
    return [c.split()[0] for c in spec.split(", ")]


def require(df: DataFrame, *columns: str) -> DataFrame:
    missing = [c for c in columns if c not in df.columns]
    if missing:
        raise ValueError(f"missing columns: {', '.join(missing)}")
    return df
