"""Checks on the plans Spark makes."""

from __future__ import annotations

from pyspark.sql import DataFrame


def plan_text(df: DataFrame) -> str:
    """The formatted physical plan."""
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def pushed_filters(df: DataFrame) -> list[str]:
    return [line.strip() for line in plan_text(df).splitlines() if "PushedFilters:" in line]


def has(df: DataFrame, *operators: str) -> bool:
    """Whether the plan has all these operators."""
    text = plan_text(df)
    return all(o in text for o in operators)


def io_bytes(spark, run) -> dict[str, int]:
    """Bytes read from tables and written to and read from shuffles by what run() executes, from the session's own status store."""
    import time

    gateway = spark.sparkContext._gateway
    store = spark.sparkContext._jsc.sc().statusStore()

    def stages() -> dict[int, tuple[int, int, int]]:
        none = gateway.jvm.java.util.ArrayList()
        rows = store.stageList(none, False, False, gateway.new_array(gateway.jvm.double, 0), none)
        return {(x.stageId(), x.attemptId()): (x.inputBytes(), x.shuffleWriteBytes(), x.shuffleReadBytes()) for x in (rows.apply(i) for i in range(rows.size()))}

    before = set(stages())
    run()
    time.sleep(0.5)  # the store hears of finished stages a moment later
    new = [v for k, v in stages().items() if k not in before]
    return {name: int(sum(v[i] for v in new)) for i, name in enumerate(("scanned", "shuffled", "fetched"))}
