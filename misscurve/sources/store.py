"""Histograms and traces in files: by program, for later composition; traces from CSV, JSON, ORC or text with a given schema."""

from __future__ import annotations

import re
import uuid
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TRACE_FILE = "program string, t long, block long"


def shared_folder(spark: SparkSession) -> str:
    """The folder that the session names for checkpoints; a local one only where it names none and runs in one process."""
    sc = spark.sparkContext
    found = sc.getCheckpointDir() or sc.getConf().get("spark.checkpoint.dir")
    if not found and not re.fullmatch(r"local(\[.*\])?", sc.master):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return found or "/tmp/misscurve-checkpoints"


CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def kept(df: DataFrame, compression: str = "snappy") -> DataFrame:
    """The rows, written to the shared folder and read again, for steps that many later ones start from. The shuffle files that
    led to them go as soon as they are written."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/step-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")
    try:
        df.select("*").write.parquet(path, compression=compression)
    finally:
        spark.conf.set(CLEANUP, before)
    return spark.read.schema(df.schema).parquet(path)


def save_histograms(hists: DataFrame, spark: SparkSession, path: str | None = None, mode: str = "errorifexists") -> str:
    path = path or f"{shared_folder(spark)}/hists-{uuid.uuid4().hex}"
    hists.write.mode(mode).partitionBy("program").parquet(path)
    return path


def load_histograms(spark: SparkSession, path: str, programs: Sequence[str] | None = None) -> DataFrame:
    rows = spark.read.schema("rt long, cnt long, program string").parquet(path)
    return rows if programs is None else rows.where(F.col("program").isin(*programs))


def read_trace(spark: SparkSession, path: str, form: str = "parquet", schema: str = TRACE_FILE) -> DataFrame:
    reader = spark.read.schema(schema)
    return reader.option("header", "true").csv(path) if form == "csv" else reader.format(form).load(path)


def write_trace(trace: DataFrame, path: str, form: str = "parquet") -> None:
    writer = trace.write.mode("errorifexists")
    writer.option("header", "true").csv(path) if form == "csv" else writer.format(form).save(path)
