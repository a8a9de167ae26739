"""The live straggler rule on skewed stages."""

import numpy as np
import pandas as pd

from flowdiag.streaming import monitor
from tests.test_streaming import SCHEMA, Memory, at, write


def frame(xs, a=0):
    return pd.DataFrame({"task": range(a, a + len(xs)), "run_ms": xs})


def test_stragglers_do_not_hide_each_other():
    found = list(monitor.flag_slow(("s",), iter([frame([20_000.0] * 7 + [200_000.0] * 3)]), Memory()))
    assert found[0]["task"].tolist() == [7, 8, 9]
    assert abs(found[0]["median_ms"].iloc[0] / 20_000 - 1) < 0.0051


def test_state_goes_on_and_stays_bounded():
    r = np.random.default_rng(1)
    xs, state = np.exp(r.normal(5, 3, 6000)), Memory()
    for part in np.split(xs, 6):
        found = list(monitor.flag_slow(("s",), iter([frame(part)]), state))
    assert abs(found[0]["median_ms"].iloc[0] / np.sort(xs)[2999] - 1) < 0.0051
    assert len(state.get[0]) <= monitor.BINS and sum(state.get[1]) == 6000
    assert list(monitor.flag_slow(("s",), iter([frame([None, float("nan")])]), state)) == [] and sum(state.get[1]) == 6000
    assert list(monitor.flag_slow(("z",), iter([frame([0.0, -1.0, 1e300])]), Memory()))[0]["task"].tolist() == [2]


def test_monitor_on_a_skewed_stage(spark, tmp_path):
    folder, alerts = f"{tmp_path}/live", []
    write(spark, folder, "a", [(i, "s", at(i), 20_000.0 if i < 7 else 200_000.0) for i in range(10)])
    q = monitor.monitor(spark, spark.readStream.schema(SCHEMA).option("recursiveFileLookup", "true").parquet(folder), lambda batch: alerts.extend(r["task"] for r in batch.collect()))
    try:
        q.processAllAvailable()
    finally:
        q.stop()
    assert sorted(alerts) == [7, 8, 9]


def test_groups_of_one_executor():
    t0, state = pd.Timestamp("2024-01-01"), Memory()
    rows = [(i, 1, t0 + pd.Timedelta(seconds=i), 10.0) for i in range(20)]
    rows += [(100 + i, 6, t0 + pd.Timedelta(milliseconds=5_000 + m), 200.0) for i, m in enumerate((0, 10, 30, 31))] + [(200, 7, t0 + pd.Timedelta(milliseconds=5_010), 200.0)]
    df = pd.DataFrame(rows, columns=["task", "executor", "launch", "run_ms"])
    found = pd.concat(monitor.flag_grouped(("s",), iter([df]), state))
    assert dict(zip(found["task"], found["group_size"])) == {100: 1, 101: 2, 102: 3, 103: 1, 200: 1}
    later = pd.DataFrame([(300, 6, t0 + pd.Timedelta(milliseconds=5_050), 200.0)], columns=df.columns)
    assert list(pd.concat(monitor.flag_grouped(("s",), iter([later]), state))["group_size"]) == [2]
