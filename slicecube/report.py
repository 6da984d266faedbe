"""Selection logs and reports as files, and as text."""

from __future__ import annotations

from pyspark.sql import DataFrame


def export(df: DataFrame, path: str, fmt: str = "csv", files: int = 1) -> None:
    """Small reports as CSV or JSON."""
    w = df.coalesce(files).write.mode("overwrite")
    w.option("header", True).csv(path) if fmt == "csv" else w.json(path)


def text(log: DataFrame) -> str:
    """A selection's stages, a line each; logs have as many rows as a selection has stages."""
    rows = log.orderBy("stage").collect()
    return "\n".join(f"{r.stage:3d}  {r.struct_keys}  saves {r.set_benefit}  takes {r.set_space}  used {r.used_space}" for r in rows)
