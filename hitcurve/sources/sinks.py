"""Writing curves, sketches and streams."""

from __future__ import annotations

from pyspark.sql import DataFrame


def write_curve(df: DataFrame, path: str, fmt: str = "parquet", by: str | None = "stream", mode: str = "overwrite") -> None:
    writer = df.write.mode(mode).format(fmt)
    if fmt == "csv":
        writer = writer.option("header", True)
    (writer.partitionBy(by) if by else writer).save(path)


def stream(df: DataFrame, kind: str, mode: str, checkpoint: str, path: str | None = None, name: str | None = None, each=None):
    """Start a streaming sink: memory (name), parquet (path) or foreach (each(batch, id))."""
    writer = df.writeStream.outputMode(mode).option("checkpointLocation", checkpoint)
    if kind == "memory":
        return writer.format("memory").queryName(name).start()
    if kind == "parquet":
        return writer.format("parquet").start(path)
    if kind == "foreach":
        return writer.foreachBatch(each).start()
    raise ValueError(f"unknown sink {kind}")
