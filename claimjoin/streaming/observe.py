"""What a running query tells: progress, late rows, observed metrics, and its state."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery, StreamingQueryListener


class ProgressLog(StreamingQueryListener):
    """Keeps one row a micro-batch, of the last ``keep``: rows in, rates, duration, late rows, state rows."""

    FIELDS = "query string, batch long, at string, input_rows long, rows_per_s double, millis long, late_rows long, state_rows long"

    def __init__(self, keep: int = 10_000):
        self.keep = keep
        self.rows: list[dict] = []

    def onQueryStarted(self, event) -> None:
        pass

    def onQueryProgress(self, event) -> None:
        p = json.loads(event.progress.json)
        operators = p.get("stateOperators") or []
        self.rows.append({
            "query": p.get("name") or p["id"],
            "batch": p["batchId"],
            "at": p["timestamp"],
            "input_rows": int(p.get("numInputRows") or 0),
            "rows_per_s": float(p.get("processedRowsPerSecond") or 0.0),
            "millis": int((p.get("durationMs") or {}).get("triggerExecution") or 0),
            "late_rows": sum(o.get("numRowsDroppedByWatermark") or 0 for o in operators),
            "state_rows": sum(o.get("numRowsTotal") or 0 for o in operators),
        })
        del self.rows[: -self.keep]

    def onQueryIdle(self, event) -> None:
        pass

    def onQueryTerminated(self, event) -> None:
        pass

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, self.FIELDS)


def late_rows(query: StreamingQuery) -> int:
    """Rows that the watermark has dropped, of the progress reports the query still has."""
    return sum(o.get("numRowsDroppedByWatermark") or 0 for p in (json.loads(p.json) if hasattr(p, "json") else p for p in query.recentProgress) for o in p.get("stateOperators") or [])


def counted(rows: DataFrame, fid: str) -> tuple[DataFrame, Observation]:
    """``rows`` that count themselves and those without an id as they pass; no pass of their own."""
    seen = Observation()
    return rows.observe(seen, F.count(F.lit(1)).alias("rows"), F.count(F.when(F.col(fid).isNull(), 1)).alias("without_id")), seen


def state_metadata(spark: SparkSession, checkpoint: str) -> DataFrame:
    """Stateful operators of a checkpoint, with their partitions and batches."""
    return spark.read.format("state-metadata").load(checkpoint)


def state_rows(spark: SparkSession, checkpoint: str, variable: str | None = None, **options: str) -> DataFrame:
    """Keys and values of a checkpoint's state: of one state variable of a stateful processor, or of a built-in operator."""
    reader = spark.read.format("statestore")
    if variable is not None:
        reader = reader.option("stateVarName", variable)
    return reader.options(**options).load(checkpoint)
